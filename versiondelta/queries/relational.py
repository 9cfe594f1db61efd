"""Surrounding operators: scans, reshapes, joins, aggregates, windows, sets, scalars, recursion, SQL and UDF surface."""

from __future__ import annotations

import uuid
from collections.abc import Iterator

import pandas as pd
from pyspark.sql import Window
from pyspark.sql import functions as F

from .. import closure, lineage, sources, textnorm
from ..sources import load
from ..storage import shared_dir
from .base import TOKENS, _draw, all_small, part_names, prefix, query
from .methods import ALL, P
from .workload import ACTIVE, active


def T(name):
    return lambda spark, sf: load(spark, sf, name)


orders, line, part, customer, nation, region, events, supplier = (T(n) for n in ("orders", "lineitem", "part", "customer", "nation", "region", "events", "supplier"))


def simple(key: str, sql: str | None, f):
    query(key, sql)(f)


# ---- sources and sinks
simple("scan_parquet", "SELECT p_partkey, p_size FROM part WHERE p_size > 25", lambda s, d: part(s, d).filter("p_size > 25").select("p_partkey", "p_size"))
simple("scan_triples", prefix("brandtype") + " z AS (SELECT 1) SELECT onto, x AS s, p, e AS o, true AS o_is_iri FROM facts UNION ALL SELECT onto, e, 'type', kind, false FROM vocab", lambda s, d: sources.vocabulary_triples(s, d, "brandtype"))


def _there(spark, name):
    return f"{shared_dir(spark)}/{name}-{uuid.uuid4().hex}"


@query("scan_ntriples", "SELECT DISTINCT 'http://v/nation/' || n_nationkey AS s, 'http://v/inRegion' AS p, 'http://v/region/' || n_regionkey AS o, true AS o_is_iri FROM nation UNION ALL SELECT 'http://v/nation/' || n_nationkey, 'http://v/label', n_name, false FROM nation")
def scan_ntriples(spark, sf):
    path, n = _there(spark, "ntriples"), nation(spark, sf)
    iri = lambda x: F.concat(F.lit("<http://v/"), x, F.lit(">"))
    who = iri(F.concat(F.lit("nation/"), "n_nationkey"))
    a = n.select(F.concat_ws(" ", who, F.lit("<http://v/inRegion>"), iri(F.concat(F.lit("region/"), "n_regionkey")), F.lit(".")).alias("value"))
    b = n.select(F.concat(who, F.lit(' <http://v/label> "'), "n_name", F.lit('" .')).alias("value"))
    a.unionAll(b).write.text(path)
    return sources.read_ntriples(spark, path)


@query("scan_alignment_xml", "SELECT 'geo/' || n_name AS e1, 'alt/' || n_name AS e2, 'eq' AS rel, 0.95::DOUBLE AS conf FROM nation")
def scan_alignment_xml(spark, sf):
    path = _there(spark, "alignment")
    sources.write_alignment(nation(spark, sf).select(F.concat(F.lit("geo/"), "n_name").alias("e1"), F.concat(F.lit("alt/"), "n_name").alias("e2"), F.lit("eq").alias("rel"), F.lit(0.95).alias("conf")), path)
    return sources.read_alignment(spark, path)


def _log(spark, sf):
    return events(spark, sf).select(F.col("event_id").alias("seq"), F.col("ts").cast("timestamp").alias("ts"), F.col("event_type").alias("op"), F.concat(F.lit("user/"), "user_id").alias("e1"), F.lit("none").alias("e2"))


LOGSQL = "SELECT event_id AS seq, event_type AS op, 'user/' || user_id AS e1, 'none' AS e2 FROM events"


@query("scan_json_log", LOGSQL)
def scan_json(spark, sf):
    path = _there(spark, "json-log")
    _log(spark, sf).write.json(path)
    return sources.read_log(spark, path, "json").drop("ts")


@query("scan_csv_log", LOGSQL)
def scan_csv(spark, sf):
    path = _there(spark, "csv-log")
    _log(spark, sf).write.csv(path, header=True)
    return sources.read_log(spark, path, "csv").drop("ts")


@query("sink_bucketed", "SELECT o_custkey, count(*) AS n FROM orders JOIN customer ON o_custkey = c_custkey GROUP BY o_custkey")
def sink_bucketed(spark, sf):
    """Both sides bucketed alike: the join and the aggregate need no exchange."""
    tag = uuid.uuid4().hex[:8]
    o = sources.save_bucketed(orders(spark, sf).select("o_custkey"), f"versiondelta_o_{tag}", "o_custkey", 8)
    c = sources.save_bucketed(customer(spark, sf).select("c_custkey"), f"versiondelta_c_{tag}", "c_custkey", 8)
    return o.join(c, F.col("o_custkey") == F.col("c_custkey")).groupBy("o_custkey").agg(F.count("*").alias("n"))


# ---- projection, filter, reshape
simple("project_entities", "SELECT 'customer/' || c_custkey AS e, concat_ws(' ', c_mktsegment, c_name) AS name FROM customer", lambda s, d: customer(s, d).select(F.concat(F.lit("customer/"), "c_custkey").alias("e"), F.concat_ws(" ", "c_mktsegment", "c_name").alias("name")))
simple("filter_conf", "SELECT l_orderkey, l_discount FROM lineitem WHERE l_discount >= 0.05", lambda s, d: line(s, d).filter("l_discount >= 0.05").select("l_orderkey", "l_discount"))
simple("filter_rel", "SELECT o_orderkey FROM orders WHERE o_orderstatus IN ('F', 'P')", lambda s, d: orders(s, d).filter(F.col("o_orderstatus").isin("F", "P")).select("o_orderkey"))
simple("filter_code_names", "SELECT c_name FROM customer WHERE regexp_matches(c_name, '^([A-Za-z]+[#_/-]?)?[0-9][0-9A-Za-z#_-]*$')", lambda s, d: customer(s, d).filter(textnorm.is_code(F.col("c_name"))).select("c_name"))
simple("filter_nullsafe", "SELECT doc_id, quality IS NOT DISTINCT FROM NULL AS unknown FROM documents LEFT JOIN (SELECT doc_id, max(quality) AS quality FROM labels GROUP BY doc_id) USING (doc_id)", lambda s, d: load(s, d, "documents").select("doc_id").join(load(s, d, "labels").groupBy("doc_id").agg(F.max("quality").alias("quality")), "doc_id", "left").select("doc_id", F.col("quality").eqNullSafe(F.lit(None)).alias("unknown")))
simple("unpivot_props", "UNPIVOT (SELECT p_partkey, p_brand, p_type FROM part) ON p_brand, p_type INTO NAME p VALUE o", lambda s, d: part(s, d).select("p_partkey", "p_brand", "p_type").unpivot("p_partkey", ["p_brand", "p_type"], "p", "o"))
simple("pivot_props", "SELECT p_partkey, p_brand, p_type FROM part", lambda s, d: part(s, d).select("p_partkey", "p_brand", "p_type").unpivot("p_partkey", ["p_brand", "p_type"], "p", "o").groupBy("p_partkey").pivot("p", ["p_brand", "p_type"]).agg(F.first("o")))


@query("bgp_path", "SELECT s_suppkey, r_name FROM supplier JOIN nation ON n_nationkey = s_nationkey JOIN region ON r_regionkey = n_regionkey WHERE r_name = 'ASIA'")
def bgp_path(spark, sf):
    return supplier(spark, sf).join(nation(spark, sf), F.col("s_nationkey") == F.col("n_nationkey")).join(region(spark, sf).filter("r_name = 'ASIA'"), F.col("n_regionkey") == F.col("r_regionkey")).select("s_suppkey", "r_name")


# ---- joins
CO = "FROM customer JOIN orders ON c_custkey = o_custkey"


def _co(hint):
    return lambda s, d: customer(s, d).join(orders(s, d).hint(hint), F.col("c_custkey") == F.col("o_custkey")).select("c_custkey", "o_orderkey")


simple("join_inner_hash", f"SELECT c_custkey, o_orderkey {CO}", _co("shuffle_hash"))
simple("join_sort_merge", f"SELECT c_custkey, o_orderkey {CO}", _co("merge"))
simple("join_broadcast", "SELECT c_custkey, n_name FROM customer JOIN nation ON c_nationkey = n_nationkey", lambda s, d: customer(s, d).join(F.broadcast(nation(s, d)), F.col("c_nationkey") == F.col("n_nationkey")).select("c_custkey", "n_name"))
simple("join_left", "SELECT c_custkey, o_orderkey FROM customer LEFT JOIN orders ON c_custkey = o_custkey AND o_totalprice > 300000", lambda s, d: customer(s, d).join(orders(s, d).filter("o_totalprice > 300000"), F.col("c_custkey") == F.col("o_custkey"), "left").select("c_custkey", "o_orderkey"))
simple("join_right", "SELECT c_custkey, o_orderkey FROM (SELECT * FROM orders WHERE o_totalprice > 300000) RIGHT JOIN customer ON c_custkey = o_custkey", lambda s, d: orders(s, d).filter("o_totalprice > 300000").join(customer(s, d), F.col("c_custkey") == F.col("o_custkey"), "right").select("c_custkey", "o_orderkey"))
simple("join_full", "SELECT a.k AS a, b.k AS b FROM (SELECT DISTINCT o_custkey AS k FROM orders WHERE year(o_orderdate) = 1996) a FULL JOIN (SELECT DISTINCT o_custkey AS k FROM orders WHERE year(o_orderdate) = 1997) b USING (k)", lambda s, d: active(s, d).filter("v = 1996").select(F.col("e").alias("a")).join(active(s, d).filter("v = 1997").select(F.col("e").alias("b")), F.col("a") == F.col("b"), "full_outer"))
simple("join_semi", "SELECT c_custkey FROM customer WHERE c_custkey IN (SELECT o_custkey FROM orders)", lambda s, d: customer(s, d).join(orders(s, d), F.col("c_custkey") == F.col("o_custkey"), "left_semi").select("c_custkey"))
simple("join_anti", "SELECT c_custkey FROM customer WHERE NOT EXISTS (SELECT 1 FROM orders WHERE o_custkey = c_custkey AND o_orderstatus = 'P')", lambda s, d: customer(s, d).join(orders(s, d).filter("o_orderstatus = 'P'"), F.col("c_custkey") == F.col("o_custkey"), "left_anti").select("c_custkey"))


@query("join_anti_nullsafe", "WITH r AS (SELECT o_custkey AS k FROM orders WHERE o_orderstatus = 'P' UNION ALL SELECT NULL) SELECT (SELECT count(*) FROM customer WHERE NOT EXISTS (SELECT 1 FROM r WHERE k = c_custkey)) AS not_exists, (SELECT count(*) FROM customer WHERE c_custkey NOT IN (SELECT k FROM r)) AS not_in")
def join_anti_nullsafe(spark, sf):
    """A null on the right empties NOT IN and leaves NOT EXISTS alone: why anti-joins are used."""
    customer(spark, sf).createOrReplaceTempView("vd_customer")
    orders(spark, sf).filter("o_orderstatus = 'P'").select(F.col("o_custkey").alias("k")).unionAll(spark.sql("SELECT cast(null AS bigint) AS k")).createOrReplaceTempView("vd_right")
    return spark.sql("SELECT (SELECT count(*) FROM vd_customer WHERE NOT EXISTS (SELECT 1 FROM vd_right WHERE k = c_custkey)) AS not_exists, (SELECT count(*) FROM vd_customer WHERE c_custkey NOT IN (SELECT k FROM vd_right)) AS not_in")


simple("join_cross", "SELECT r_name, n_name FROM region CROSS JOIN nation", lambda s, d: region(s, d).crossJoin(nation(s, d)).select("r_name", "n_name"))
simple("join_theta", "WITH v AS (SELECT DISTINCT p_name AS n FROM part) SELECT a.n AS a, b.n AS b FROM v a JOIN v b ON abs(length(a.n) - length(b.n)) <= 1 AND a.n < b.n", lambda s, d: _theta(s, d))


def _theta(spark, sf):
    """Length-bounded pairs: bins of width two turn the range condition into an equi-join."""
    v = part(spark, sf).select("p_name").distinct()
    a = v.select(F.col("p_name").alias("a"), F.explode(F.array(*[F.floor(F.length("p_name") / 2) + k for k in (-1, 0, 1)])).alias("bin"))
    b = v.select(F.col("p_name").alias("b"), F.floor(F.length("p_name") / 2).alias("bin"))
    return a.join(b, "bin").filter((F.abs(F.length("a") - F.length("b")) <= 1) & (F.col("a") < F.col("b"))).select("a", "b")


VALID = "iv AS (SELECT o_orderkey, o_orderdate AS a, o_orderdate + INTERVAL 3 DAY AS b FROM orders WHERE o_orderdate >= TIMESTAMP '1998-01-01')"


@query("join_range", "WITH s AS (SELECT l_shipdate, count(*) AS k FROM lineitem GROUP BY l_shipdate), iv AS (SELECT o_orderkey, o_orderdate AS a, o_orderdate + INTERVAL 3 DAY AS b FROM orders) SELECT o_orderkey, sum(k)::BIGINT AS n FROM iv JOIN s ON l_shipdate >= a AND l_shipdate < b GROUP BY o_orderkey")
def join_range(spark, sf):
    """Points inside intervals: day bins, equi-join, residual condition; all lines and all orders.

    Lines of one time are counted before they are joined.
    """
    s = line(spark, sf).groupBy("l_shipdate").agg(F.count("*").alias("k")).withColumn("day", F.col("l_shipdate").cast("date"))
    iv = orders(spark, sf).select("o_orderkey", F.col("o_orderdate").alias("a"), (F.col("o_orderdate") + F.expr("interval 3 days")).alias("b"))
    bins = iv.withColumn("day", F.explode(F.sequence(F.col("a").cast("date"), F.col("b").cast("date"))))
    return bins.join(s, "day").filter("l_shipdate >= a and l_shipdate < b").groupBy("o_orderkey").agg(F.sum("k").alias("n"))


@query("join_interval", "SELECT a.event_id AS a, b.event_id AS b FROM events a JOIN events b ON a.user_id = b.user_id AND b.ts > a.ts AND b.ts <= a.ts + INTERVAL 1 HOUR AND a.event_type <> b.event_type")
def join_interval(spark, sf):
    e = events(spark, sf).select("event_id", "user_id", "ts", "event_type")
    a, b = e.select(*[F.col(c).alias(f"a_{c}") for c in e.columns]), e.select(*[F.col(c).alias(f"b_{c}") for c in e.columns])
    on = (F.col("a_user_id") == F.col("b_user_id")) & (F.col("b_ts") > F.col("a_ts")) & (F.col("b_ts") <= F.col("a_ts") + F.expr("interval 1 hour")) & (F.col("a_event_type") != F.col("b_event_type"))
    return a.join(b, on).select(F.col("a_event_id").alias("a"), F.col("b_event_id").alias("b"))


@query("join_asof", "WITH p AS (SELECT user_id, ts, arg_max(event_type, event_id) AS event_type FROM events WHERE event_type IN ('purchase', 'signup', 'error') GROUP BY user_id, ts), q AS (SELECT event_id, user_id, ts FROM events) SELECT q.event_id, p.event_type AS state FROM q ASOF LEFT JOIN p ON q.user_id = p.user_id AND q.ts >= p.ts")
def join_asof(spark, sf):
    """The state of a user at each event: one union, one window, no range join.

    Purchases, signups and errors set the state, views and clicks do not; every event asks.
    """
    e = events(spark, sf)
    state = e.filter("event_type in ('purchase', 'signup', 'error')").groupBy("user_id", "ts").agg(F.max_by("event_type", "event_id").alias("state")).select("user_id", "ts", F.lit(0).alias("kind"), "state", F.lit(None).cast("long").alias("event_id"))
    ask = e.select("user_id", "ts", F.lit(1).alias("kind"), F.lit(None).cast("string").alias("state"), "event_id")
    w = Window.partitionBy("user_id").orderBy("ts", "kind").rowsBetween(Window.unboundedPreceding, 0)
    return state.unionByName(ask).withColumn("state", F.last("state", ignorenulls=True).over(w)).filter("kind = 1").select("event_id", "state")


@query("join_lateral", "SELECT c_custkey, o_orderkey FROM (SELECT c_custkey, o_orderkey, row_number() OVER (PARTITION BY c_custkey ORDER BY o_totalprice DESC, o_orderkey) AS r FROM customer JOIN orders ON c_custkey = o_custkey) WHERE r <= 2")
def join_lateral(spark, sf):
    """The two dearest orders of a customer. A key of several customer rows has one such list: two of its rows are enough to fill it."""
    best = "ORDER BY o_totalprice DESC NULLS LAST, o_orderkey NULLS LAST"
    customer(spark, sf).createOrReplaceTempView("vd_customer")
    orders(spark, sf).createOrReplaceTempView("vd_orders")
    return spark.sql(f"""
        SELECT c_custkey, o_orderkey FROM (SELECT c_custkey, o_orderkey, row_number() OVER (PARTITION BY c_custkey {best}) AS r
        FROM (SELECT c_custkey, explode(sequence(1L, least(count(*), 2L))) FROM vd_customer GROUP BY c_custkey), LATERAL (SELECT o_totalprice, o_orderkey FROM vd_orders WHERE o_custkey = c_custkey {best} LIMIT 2))
        WHERE r <= 2""")


simple("join_self", "WITH v AS (SELECT DISTINCT year(o_orderdate) AS v, o_custkey AS e FROM orders) SELECT a.e, a.v::INT AS v FROM v a JOIN v b ON a.e = b.e AND b.v = a.v + 1", lambda s, d: active(s, d).join(active(s, d).select(F.col("e").alias("e2"), (F.col("v") - 1).alias("v2")), (F.col("e") == F.col("e2")) & (F.col("v") == F.col("v2"))).select("e", "v"))


@query("join_skewed", "SELECT event_type, count(*) AS n FROM events e JOIN (SELECT DISTINCT event_type AS t FROM events) ON t = event_type GROUP BY event_type")
def join_skewed(spark, sf):
    """A hot key salted on the large side and replicated on the small one."""
    salts = 8
    big = events(spark, sf).select("event_type", F.pmod("event_id", F.lit(salts)).alias("salt"))
    small = events(spark, sf).select(F.col("event_type").alias("t")).distinct().withColumn("s", F.explode(F.sequence(F.lit(0), F.lit(salts - 1))))
    return big.join(small, (F.col("event_type") == F.col("t")) & (F.col("salt") == F.col("s"))).groupBy("event_type").agg(F.count("*").alias("n"))


# ---- aggregation
simple("agg_hash", "SELECT o_orderstatus, count(*) AS n FROM orders GROUP BY 1", lambda s, d: orders(s, d).groupBy("o_orderstatus").agg(F.count("*").alias("n")))
simple("agg_sort", "SELECT c_nationkey, list_sort(list(c_custkey)) AS keys FROM customer GROUP BY 1", lambda s, d: customer(s, d).groupBy("c_nationkey").agg(F.sort_array(F.collect_list("c_custkey")).alias("keys")))
simple("agg_distinct", "SELECT l_returnflag, count(DISTINCT l_partkey) AS n FROM lineitem GROUP BY 1", lambda s, d: line(s, d).groupBy("l_returnflag").agg(F.countDistinct("l_partkey").alias("n")))
simple("agg_conditional", "SELECT count(*) FILTER (l_discount > 0.05) AS high, count(*) FILTER (l_returnflag = 'R') AS returned, count(*) AS n FROM lineitem", lambda s, d: line(s, d).agg(F.count_if(F.col("l_discount") > 0.05).alias("high"), F.count_if(F.col("l_returnflag") == "R").alias("returned"), F.count("*").alias("n")))
simple("agg_max_by", "SELECT o_custkey, arg_max(o_orderpriority, (o_orderdate, o_orderkey)) AS p FROM orders GROUP BY 1", lambda s, d: orders(s, d).groupBy("o_custkey").agg(F.max_by("o_orderpriority", F.struct("o_orderdate", "o_orderkey")).alias("p")))
simple("agg_listagg", "SELECT r_name, string_agg(n_name, ', ' ORDER BY n_name) AS nations FROM region JOIN nation ON r_regionkey = n_regionkey GROUP BY 1", lambda s, d: _listagg(s, d))


def _listagg(spark, sf):
    region(spark, sf).join(F.broadcast(nation(spark, sf)), F.col("r_regionkey") == F.col("n_regionkey")).createOrReplaceTempView("vd_geo")
    return spark.sql("SELECT r_name, listagg(n_name, ', ') WITHIN GROUP (ORDER BY n_name) AS nations FROM vd_geo GROUP BY r_name")


SETS = "SELECT l_returnflag, l_linestatus, count(*) AS n FROM lineitem GROUP BY {0}"
simple("agg_rollup", SETS.format("ROLLUP (l_returnflag, l_linestatus)"), lambda s, d: line(s, d).rollup("l_returnflag", "l_linestatus").agg(F.count("*").alias("n")))
simple("agg_cube", SETS.format("CUBE (l_returnflag, l_linestatus)"), lambda s, d: line(s, d).cube("l_returnflag", "l_linestatus").agg(F.count("*").alias("n")))
simple("agg_grouping_sets", SETS.format("GROUPING SETS ((l_returnflag), (l_linestatus), ())"), lambda s, d: line(s, d).groupingSets([[F.col("l_returnflag")], [F.col("l_linestatus")], []], "l_returnflag", "l_linestatus").agg(F.count("*").alias("n")))
simple("agg_pivot", "SELECT o_orderpriority, count(*) FILTER (o_orderstatus = 'F') AS \"F\", count(*) FILTER (o_orderstatus = 'O') AS \"O\" FROM orders GROUP BY 1", lambda s, d: orders(s, d).groupBy("o_orderpriority").pivot("o_orderstatus", ["F", "O"]).agg(F.count(F.lit(1))).na.fill(0))
simple("agg_approx_distinct", None, lambda s, d: orders(s, d).agg(F.approx_count_distinct("o_custkey", 0.02).alias("approx"), F.countDistinct("o_custkey").alias("exact"), F.hll_sketch_estimate(F.hll_sketch_agg("o_custkey")).alias("hll")))


@query("agg_theta")
def agg_theta(spark, sf):
    """Sizes of remain, add and delete estimated from two sketches, without a join; beside the exact ones."""
    a, b = (active(spark, sf).filter(f"v = {y}") for y in (1996, 1997))
    x = a.agg(F.theta_sketch_agg("e").alias("x")).select("x").scalar()
    y = b.agg(F.theta_sketch_agg("e").alias("y")).select("y").scalar()
    both = a.select("e").join(b.select("e"), "e").agg(F.count("*").alias("n")).select("n").scalar()
    est = F.theta_sketch_estimate
    return spark.range(1).select(x.alias("x"), y.alias("y"), both.alias("remain")).select(est(F.theta_intersection("x", "y")).alias("remain_est"), est(F.theta_difference("y", "x")).alias("add_est"), est(F.theta_difference("x", "y")).alias("delete_est"), "remain")


simple("agg_heavy", None, lambda s, d: events(s, d).agg(F.expr("approx_top_k(event_type, 3)").alias("top")))
simple("agg_quantile", "SELECT o_orderstatus, quantile_disc(o_totalprice, 0.5) AS median FROM orders GROUP BY 1", lambda s, d: _median(s, d))


def _median(spark, sf):
    orders(spark, sf).createOrReplaceTempView("vd_orders")
    return spark.sql("SELECT o_orderstatus, percentile_disc(0.5) WITHIN GROUP (ORDER BY o_totalprice) AS median FROM vd_orders GROUP BY o_orderstatus")


simple("agg_stats", "SELECT c_mktsegment, round(avg(c_acctbal), 4) AS mean, round(stddev_samp(c_acctbal), 4) AS spread FROM customer GROUP BY 1", lambda s, d: customer(s, d).groupBy("c_mktsegment").agg(F.round(F.avg("c_acctbal"), 4).alias("mean"), F.round(F.stddev_samp("c_acctbal"), 4).alias("spread")))

# ---- windows
PW = "OVER (PARTITION BY o_custkey ORDER BY o_orderdate, o_orderkey)"


def _w():
    return Window.partitionBy("o_custkey").orderBy("o_orderdate", "o_orderkey")


def windowed(key, sql_f, f, cast=None):
    simple(key, f"SELECT o_orderkey, {sql_f} AS v FROM orders", lambda s, d: orders(s, d).select("o_orderkey", (f().cast(cast) if cast else f()).alias("v")))


windowed("win_row_number", f"row_number() {PW}", lambda: F.row_number().over(_w()), "long")
windowed("win_rank", "rank() OVER (PARTITION BY o_custkey ORDER BY o_orderpriority)", lambda: F.rank().over(Window.partitionBy("o_custkey").orderBy("o_orderpriority")), "long")
windowed("win_dense_rank", "dense_rank() OVER (PARTITION BY o_custkey ORDER BY o_orderpriority)", lambda: F.dense_rank().over(Window.partitionBy("o_custkey").orderBy("o_orderpriority")), "long")
windowed("win_lag", f"lag(o_orderpriority) {PW}", lambda: F.lag("o_orderpriority").over(_w()))
windowed("win_lead", f"lead(o_orderpriority) {PW}", lambda: F.lead("o_orderpriority").over(_w()))
windowed("win_running", "count(*) OVER (PARTITION BY o_custkey ORDER BY o_orderdate, o_orderkey ROWS UNBOUNDED PRECEDING)", lambda: F.count("*").over(_w().rowsBetween(Window.unboundedPreceding, 0)))
windowed("win_range_frame", "count(*) OVER (PARTITION BY o_custkey ORDER BY epoch(o_orderdate)::BIGINT RANGE BETWEEN 7776000 PRECEDING AND CURRENT ROW)", lambda: F.count("*").over(Window.partitionBy("o_custkey").orderBy(F.unix_timestamp(F.col("o_orderdate").cast("timestamp"))).rangeBetween(-7776000, 0)))
windowed("win_first", f"first_value(o_orderkey) {PW}", lambda: F.first("o_orderkey").over(_w()))
windowed("win_last", "last_value(o_orderkey) OVER (PARTITION BY o_custkey ORDER BY o_orderdate, o_orderkey ROWS BETWEEN UNBOUNDED PRECEDING AND UNBOUNDED FOLLOWING)", lambda: F.last("o_orderkey").over(_w().rowsBetween(Window.unboundedPreceding, Window.unboundedFollowing)))
windowed("win_nth", f"nth_value(o_orderkey, 2) {PW}", lambda: F.nth_value("o_orderkey", 2).over(_w()))
windowed("win_ntile", f"ntile(4) {PW}", lambda: F.ntile(4).over(_w()), "long")
windowed("win_percent_rank", f"round(percent_rank() {PW}, 9)", lambda: F.round(F.percent_rank().over(_w()), 9))
windowed("win_cume_dist", f"round(cume_dist() {PW}, 9)", lambda: F.round(F.cume_dist().over(_w()), 9))
windowed("win_count_over", "count(*) OVER (PARTITION BY o_custkey)", lambda: F.count("*").over(Window.partitionBy("o_custkey")))
simple("win_islands", f"WITH {ACTIVE}, g AS (SELECT e, v, v - row_number() OVER (PARTITION BY e ORDER BY v) AS g FROM s) SELECT e, min(v)::INT AS from_v, max(v)::INT AS to_v FROM g GROUP BY e, g", lambda s, d: lineage.spells(active(s, d)))

# ---- sorting, limits, sets
simple("sort_global", "SELECT c_custkey, c_acctbal FROM customer ORDER BY c_acctbal DESC, c_custkey", lambda s, d: customer(s, d).select("c_custkey", "c_acctbal").orderBy(F.desc("c_acctbal"), "c_custkey"))
simple("limit_topk", "SELECT c_custkey, c_acctbal FROM customer ORDER BY c_acctbal DESC, c_custkey LIMIT 10", lambda s, d: customer(s, d).select("c_custkey", "c_acctbal").orderBy(F.desc("c_acctbal"), "c_custkey").limit(10))
simple("sort_within", "SELECT o_orderkey FROM orders", lambda s, d: orders(s, d).select("o_orderkey").sortWithinPartitions("o_orderkey"))
Y = "(SELECT DISTINCT o_custkey AS e FROM orders WHERE year(o_orderdate) = {0})"


def _y(v):
    return lambda s, d: active(s, d).filter(f"v = {v}").select("e")


simple("set_union", f"{Y.format(1996)} UNION {Y.format(1997)}", lambda s, d: _y(1996)(s, d).union(_y(1997)(s, d)).distinct())
simple("set_union_all", f"{Y.format(1996)} UNION ALL {Y.format(1997)}", lambda s, d: _y(1996)(s, d).unionByName(_y(1997)(s, d)))
simple("set_intersect", f"{Y.format(1996)} INTERSECT {Y.format(1997)}", lambda s, d: _y(1996)(s, d).intersect(_y(1997)(s, d)))
simple("set_except", f"{Y.format(1996)} EXCEPT {Y.format(1997)}", lambda s, d: _y(1996)(s, d).subtract(_y(1997)(s, d)))
BAG = "(SELECT o_custkey AS e FROM orders WHERE year(o_orderdate) = {0})"


def _bag(v):
    return lambda s, d: orders(s, d).filter(F.year("o_orderdate") == v).select(F.col("o_custkey").alias("e"))


simple("set_intersect_all", f"{BAG.format(1996)} INTERSECT ALL {BAG.format(1997)}", lambda s, d: _bag(1996)(s, d).intersectAll(_bag(1997)(s, d)))
simple("set_except_all", f"{BAG.format(1996)} EXCEPT ALL {BAG.format(1997)}", lambda s, d: _bag(1996)(s, d).exceptAll(_bag(1997)(s, d)))

# ---- scalar functions
simple("str_normalise", "SELECT DISTINCT p_type, lower(trim(regexp_replace(regexp_replace(p_type, '([a-z0-9])([A-Z])', '\\1 \\2', 'g'), '[^A-Za-z0-9]+', ' ', 'g'))) AS norm FROM part", lambda s, d: part(s, d).select("p_type", textnorm.normalise(F.col("p_type")).alias("norm")).distinct())
simple("str_tokens", f"SELECT DISTINCT p_name, list_sort({TOKENS.format('p_name')}) AS tokens FROM part", lambda s, d: part(s, d).select("p_name").distinct().select("p_name", F.array_sort(textnorm.tokens(F.col("p_name"))).alias("tokens")))
simple("str_grams", "SELECT n_name, list_sort(list_distinct(list_transform(generate_series(1, greatest(length(n_name) - 2, 1)), lambda i: substr(n_name, i, 3)))) AS grams FROM nation", lambda s, d: nation(s, d).select("n_name", F.array_sort(textnorm.grams(F.col("n_name"))).alias("grams")))
simple("str_edit", "SELECT a.n_name AS a, b.n_name AS b, levenshtein(a.n_name, b.n_name)::INT AS d FROM nation a JOIN nation b ON a.n_regionkey = b.n_regionkey", lambda s, d: nation(s, d).select(F.col("n_name").alias("a"), "n_regionkey").join(nation(s, d).select(F.col("n_name").alias("b"), "n_regionkey"), "n_regionkey").select("a", "b", F.levenshtein("a", "b").alias("d")))
simple("str_phonetic", None, lambda s, d: nation(s, d).select("n_name", F.soundex("n_name").alias("code")))
simple("str_hash", f"SELECT c_custkey, {_draw('42', 'c_name', 10000)} AS u FROM customer", lambda s, d: customer(s, d).select("c_custkey", textnorm.draw("42", F.col("c_name"), 10_000).alias("u")))
simple("str_parts", "SELECT c_name, split_part(c_name, '#', 1) AS head, starts_with(c_name, 'Cust') AS starts, contains(c_name, '#') AS has, reverse(c_name) AS back, lpad(c_custkey::VARCHAR, 9, '0') AS padded FROM customer", lambda s, d: customer(s, d).select("c_name", F.substring_index("c_name", "#", 1).alias("head"), F.startswith("c_name", F.lit("Cust")).alias("starts"), F.contains("c_name", F.lit("#")).alias("has"), F.reverse("c_name").alias("back"), F.lpad(F.col("c_custkey").cast("string"), 9, "0").alias("padded")))
simple("url_parts", "SELECT url, regexp_extract(url, '^[a-z]+://([^/?#]*)', 1) AS host, regexp_extract(url, '^[a-z]+://[^/?#]*([^?#]*)', 1) AS path FROM pages", lambda s, d: load(s, d, "pages").select("url", F.parse_url("url", F.lit("HOST")).alias("host"), F.parse_url("url", F.lit("PATH")).alias("path")))
simple("html_title", "SELECT page_id, regexp_extract(html, '<title>([^<]*)</title>', 1) AS title FROM pages", lambda s, d: load(s, d, "pages").select("page_id", F.regexp_extract("html", "<title>([^<]*)</title>", 1).alias("title")))
simple("date_parts", "SELECT o_orderkey, year(o_orderdate)::INT AS y, month(o_orderdate)::INT AS m, date_trunc('month', o_orderdate)::DATE AS month_start, date_diff('day', DATE '1995-01-01', o_orderdate::DATE)::INT AS days FROM orders", lambda s, d: orders(s, d).select("o_orderkey", F.year("o_orderdate").alias("y"), F.month("o_orderdate").alias("m"), F.trunc(F.col("o_orderdate").cast("date"), "month").alias("month_start"), F.datediff(F.col("o_orderdate").cast("date"), F.lit("1995-01-01").cast("date")).alias("days")))
simple("math_safe", "SELECT c_custkey, c_acctbal / nullif(c_nationkey, 0) AS ratio, least(c_acctbal, 0) AS low, abs(c_acctbal) AS size, c_custkey // 7 AS q FROM customer", lambda s, d: customer(s, d).select("c_custkey", F.try_divide("c_acctbal", F.col("c_nationkey").cast("double")).alias("ratio"), F.least("c_acctbal", F.lit(0.0)).alias("low"), F.abs("c_acctbal").alias("size"), F.expr("c_custkey div 7").alias("q")))
A2 = "string_split(a, ' ')"
SETSQL = "WITH v AS (SELECT DISTINCT p_name AS a FROM part), w AS (SELECT v.a, min(x.a) AS b FROM v, v x GROUP BY v.a) SELECT a, list_sort(list_intersect(string_split(a, ' '), string_split(b, ' '))) AS i, list_sort(list_distinct(list_concat(string_split(a, ' '), string_split(b, ' ')))) AS u, list_has_any(string_split(a, ' '), string_split(b, ' ')) AS o FROM w"
simple("arr_sets", SETSQL, lambda s, d: _arr_sets(s, d))


def _arr_sets(spark, sf):
    v = part(spark, sf).select(F.col("p_name").alias("a")).distinct()
    first = v.agg(F.min("a").alias("m")).select("m").scalar()
    w = v.select("a", first.alias("b")).select("a", F.split("a", " ").alias("x"), F.split("b", " ").alias("y"))
    return w.select("a", F.array_sort(F.array_intersect("x", "y")).alias("i"), F.array_sort(F.array_union("x", "y")).alias("u"), F.arrays_overlap("x", "y").alias("o"))


simple("arr_lambda", "SELECT vec_id, round(list_sum(list_transform(embedding, lambda x: x::DOUBLE * x::DOUBLE)), 6) AS norm2, len(list_filter(embedding, lambda x: x > 0))::INT AS positive FROM embeddings", lambda s, d: load(s, d, "embeddings").select("vec_id", F.round(F.aggregate("embedding", F.lit(0.0), lambda a, x: a + x.cast("double") * x.cast("double")), 6).alias("norm2"), F.size(F.filter("embedding", lambda x: x > 0)).alias("positive")))
simple("arr_explode", "SELECT name, i - 1 AS i, w[i] AS t FROM (SELECT DISTINCT p_name AS name, string_split(p_name, ' ') AS w FROM part), unnest(generate_series(1, len(w))) AS g(i)", lambda s, d: part(s, d).select(F.col("p_name").alias("name")).distinct().select("name", F.posexplode(F.split("name", " ")).alias("i", "t")).withColumn("i", F.col("i").cast("long")))
simple("map_annos", "SELECT p_partkey, p_brand AS label, p_type AS note FROM part", lambda s, d: part(s, d).select("p_partkey", F.map_concat(F.create_map(F.lit("label"), "p_brand"), F.create_map(F.lit("note"), "p_type")).alias("m")).select("p_partkey", F.element_at("m", "label").alias("label"), F.try_element_at("m", F.lit("note")).alias("note")))
simple("struct_pack", "SELECT o_custkey, max(o_orderkey) AS last_key FROM (SELECT *, rank() OVER (PARTITION BY o_custkey ORDER BY o_orderdate DESC) AS r FROM orders) WHERE r = 1 GROUP BY o_custkey", lambda s, d: orders(s, d).groupBy("o_custkey").agg(F.max(F.struct("o_orderdate", "o_orderkey")).alias("m")).select("o_custkey", F.col("m.o_orderkey").alias("last_key")))
simple("json_props", "SELECT event_id, (props->>'k')::INT AS k FROM events", lambda s, d: events(s, d).select("event_id", F.from_json("props", "k int")["k"].alias("k")))
simple("json_variant", "SELECT event_id, (props->>'k')::INT AS k FROM events", lambda s, d: events(s, d).select("event_id", F.variant_get(F.parse_json("props"), "$.k", "int").alias("k")))
simple("null_logic", "SELECT doc_id, coalesce(quality, -1) AS q, nullif(quality, 0) AS z FROM documents LEFT JOIN (SELECT doc_id, max(quality) AS quality FROM labels GROUP BY doc_id) USING (doc_id)", lambda s, d: load(s, d, "documents").select("doc_id").join(load(s, d, "labels").groupBy("doc_id").agg(F.max("quality").alias("quality")), "doc_id", "left").select("doc_id", F.coalesce("quality", F.lit(-1)).alias("q"), F.nullif("quality", F.lit(0)).alias("z")))

# ---- recursion, sampling, UDF and SQL surface
simple("rec_hierarchy", "WITH RECURSIVE e AS (SELECT 'geo/' || n_name AS c, 'geo/' || r_name AS p FROM nation JOIN region ON n_regionkey = r_regionkey UNION ALL SELECT 'geo/' || r_name, 'geo/WORLD' FROM region), up AS (SELECT c, p, 1 AS steps FROM e UNION ALL SELECT up.c, e.p, steps + 1 FROM up JOIN e ON e.c = up.p) SELECT c AS child, p AS ancestor, steps FROM up", lambda s, d: closure.ancestors(s, sources.hierarchy(s, d)))
simple("rec_components", None, lambda s, d: closure.equivalence_components(events(s, d).select(F.concat(F.lit("u"), "user_id").alias("a"), F.concat(F.lit("t"), "event_type").alias("b")).distinct()))
simple("sample_hash", f"SELECT o_orderkey FROM orders WHERE {_draw('42', 'o_orderkey', 10000)} < 1000", lambda s, d: orders(s, d).filter(textnorm.draw("42", F.col("o_orderkey").cast("string"), 10_000) < 1000).select("o_orderkey"))
simple("sample_by", None, lambda s, d: orders(s, d).select("o_orderkey", "o_orderstatus").sampleBy("o_orderstatus", {"F": 0.1, "O": 0.05}, seed=42))


@query("udf_map_batches", "SELECT c_custkey, length(c_name) AS n FROM customer")
def udf_map_batches(spark, sf):
    def run(batches: Iterator[pd.DataFrame]) -> Iterator[pd.DataFrame]:
        for b in batches:
            yield pd.DataFrame({"c_custkey": b.c_custkey, "n": b.c_name.str.len()})

    return customer(spark, sf).select("c_custkey", "c_name").mapInPandas(run, "c_custkey long, n long")


@query("udf_grouped")
def udf_grouped(spark, sf):
    """Optimal pairing inside small blocks: names of the same second word."""
    from .. import assign, classify
    from ..similarity import token_jaccard

    t = part_names(spark, sf)
    a, b = classify.residuals(t.old, t.new)
    noun = lambda c: F.element_at(F.split(c, " "), -1)
    pairs = a.select(F.col("e").alias("e1"), F.col("name").alias("x"), noun("name").alias("block")).join(b.select(F.col("e").alias("e2"), F.col("name").alias("y"), noun("name").alias("block")), "block")
    return assign.best_in_block(pairs.select("block", "e1", "e2", token_jaccard(F.col("x"), F.col("y")).alias("score_ppm")), "block")


@query("udaf_f1", "SELECT l_returnflag, round(2.0::DOUBLE * count(*) FILTER (l_linestatus = 'F' AND l_discount > 0.05) / (count(*) FILTER (l_linestatus = 'F') + count(*) FILTER (l_discount > 0.05)), 6) AS f1 FROM lineitem GROUP BY 1")
def udaf_f1(spark, sf):
    @F.pandas_udf("double")
    def f1(pred: pd.Series, gold: pd.Series) -> float:
        return round(2.0 * float((pred & gold).sum()) / float(pred.sum() + gold.sum()), 6)

    rows = line(spark, sf).select("l_returnflag", (F.col("l_linestatus") == "F").alias("pred"), (F.col("l_discount") > 0.05).alias("gold"))
    return rows.groupBy("l_returnflag").agg(f1("pred", "gold").alias("f1"))


@query("udtf_triples", "SELECT 'nation/' || n_nationkey AS s, 'name' AS p, n_name AS o FROM nation UNION ALL SELECT 'nation/' || n_nationkey, 'region', n_regionkey::VARCHAR FROM nation")
def udtf_triples(spark, sf):
    """One text line gives several triples."""

    class Triples:
        def eval(self, s: str, text: str):
            for pair in text.split(";"):
                p, o = pair.split("=")
                yield s, p, o

    spark.udtf.register("vd_triples", F.udtf(Triples, returnType="s string, p string, o string"))
    nation(spark, sf).select(F.concat(F.lit("nation/"), "n_nationkey").alias("k"), F.concat(F.lit("name="), "n_name", F.lit(";region="), "n_regionkey").alias("line")).createOrReplaceTempView("vd_lines")
    return spark.sql("SELECT t.s, t.p, t.o FROM vd_lines, LATERAL vd_triples(k, line) t")


@query("sql_function", "SELECT DISTINCT p_brand, lower(trim(regexp_replace(p_brand, '[^A-Za-z0-9]+', ' ', 'g'))) AS norm FROM part")
def sql_function(spark, sf):
    spark.sql("CREATE OR REPLACE TEMPORARY FUNCTION vd_norm(x STRING) RETURNS STRING RETURN lower(trim(regexp_replace(x, '[^A-Za-z0-9]+', ' ')))")
    part(spark, sf).createOrReplaceTempView("vd_part")
    return spark.sql("SELECT DISTINCT p_brand, vd_norm(p_brand) AS norm FROM vd_part")


@query("sql_diff", P + " ex AS (SELECT CASE WHEN n.e IS NULL THEN 'delete' WHEN o.e IS NULL THEN 'add' ELSE 'remain' END AS change, coalesce(o.onto, n.onto) AS onto, o.e AS e1, n.e AS e2 FROM olde o FULL JOIN newe n ON n.onto = o.onto AND n.e = o.e) SELECT * FROM ex")
def sql_diff(spark, sf):
    """The exact diff as SQL text over views."""
    t = part_names(spark, sf)
    t.old.createOrReplaceTempView("vd_old")
    t.new.createOrReplaceTempView("vd_new")
    return spark.sql("""
        SELECT CASE WHEN n.e IS NULL THEN 'delete' WHEN o.e IS NULL THEN 'add' ELSE 'remain' END AS change, coalesce(o.onto, n.onto) AS onto, o.e AS e1, n.e AS e2
        FROM vd_old o FULL OUTER JOIN vd_new n ON o.onto = n.onto AND o.e = n.e""")


simple("case_class", ALL + " z AS (SELECT 1) SELECT onto, drawn_class, count(*) AS n FROM d1 GROUP BY ALL", lambda s, d: _case_class(s, d))


def _case_class(spark, sf):
    from ..testbed import assign_classes

    t = all_small(spark, sf)
    return assign_classes(t.ents, t.spec).groupBy("onto", F.col("drawn").alias("drawn_class")).agg(F.count("*").alias("n"))
