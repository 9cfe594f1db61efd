"""Measures and counting laws, one key each, over the part-name testbed."""

from __future__ import annotations

from pyspark.sql import functions as F

from .. import classify, laws, metrics, sources, sweep, testbed, xref
from ..spec import RunSpec
from ..storage import written
from .base import STRUCTURE, all_small, classes, measures, part_names, prefix, query, resolved, token_ppm
from .methods import DIFF, NAMES, POST, XDIFF, xr

LOOSE_DIFF = NAMES + resolved(300_000) + classes()


def loose(t):
    return t.diff("name", RunSpec(threshold_ppm=300_000))


@query("q01_prf_overall", LOOSE_DIFF + f", a AS (SELECT 1::INT AS one, change, e1, e2 FROM changes), g AS (SELECT 1::INT AS one, change, e1, e2 FROM gold) SELECT pred, gold, hit, precision, recall, f1 FROM ({measures('one', 'a', 'g', 'change, e1, e2')})")
def q01(spark, sf):
    t = part_names(spark, sf)
    return metrics.with_measures(metrics.scored_counts(loose(t).withColumn("one", F.lit(1)), t.gold.withColumn("one", F.lit(1)), ["one"], ("change", "e1", "e2"))).drop("one")


@query("q04_prf_by_change", DIFF + " " + measures("change"))
def q04(spark, sf):
    t = part_names(spark, sf)
    return metrics.by_change(t.diff(), t.gold)


@query("q04_names_only_floor", LOOSE_DIFF + " " + measures("change"))
def q04n(spark, sf):
    t = part_names(spark, sf)
    return metrics.by_change(loose(t), t.gold)


UPD = "a AS (SELECT * FROM changes WHERE change = 'update'), g AS (SELECT * FROM gold WHERE change = 'update')"


@query("q04a_update_entity_level", LOOSE_DIFF + f", {UPD} " + measures("change", "a", "g", "e1"))
def q04a(spark, sf):
    t = part_names(spark, sf)
    return metrics.entity_level(loose(t), t.gold)


MIX = "a AS (SELECT 'matched' AS change, e1, e2 FROM changes WHERE change IN ('remain', 'update')), g AS (SELECT 'matched' AS change, e1, e2 FROM gold WHERE change IN ('remain', 'update'))"


@query("q05_pooled", LOOSE_DIFF + f", {MIX} " + measures("change", "a", "g"))
def q05(spark, sf):
    t = part_names(spark, sf)
    return metrics.pooled(loose(t), t.gold)


@query("q05a_pooling_skew", LOOSE_DIFF + f", {MIX}, p AS ({measures('change', 'a', 'g')}), u AS ({measures('change')}) SELECT p.f1 AS pooled_f1, u.f1 AS update_f1, round(p.f1 - u.f1, 6) AS skew FROM p, u WHERE u.change = 'update'")
def q05a(spark, sf):
    t = part_names(spark, sf)
    changes = written(loose(t), "changes")
    p = metrics.pooled(changes, t.gold).select("f1").scalar()
    return metrics.by_change(changes, t.gold).filter("change = 'update'").select(p.alias("pooled_f1"), F.col("f1").alias("update_f1"), F.round(p - F.col("f1"), 6).alias("skew"))


OM = f"""WITH v AS (SELECT DISTINCT p_name AS name FROM part), adj(was, now) AS (VALUES ('small', 'little'), ('hot', 'warm'), ('old', 'aged'), ('red', 'crimson'), ('cold', 'chilly'), ('blue', 'azure'), ('large', 'big'), ('new', 'fresh')),
t AS (SELECT name, now || substr(name, length(was) + 1) AS other FROM v JOIN adj ON split_part(name, ' ', 1) = was),
scored AS (SELECT 'om' AS onto, 'part/' || v.name AS e1, 'alt/' || t.other AS e2, ({token_ppm('v.name', 't.other')})::BIGINT AS score_ppm FROM v, t),{resolved(300_000)}
g AS (SELECT 'om' AS onto, 'part/' || name AS e1, 'alt/' || other AS e2 FROM t)"""


@query("q06_matching_prf", OM + " " + measures("onto", "upd", "g"))
def q06(spark, sf):
    """Part names against their synonym vocabulary: plain matching."""
    t = part_names(spark, sf)
    syn = testbed.synonyms_from_names(t.ents).select("e", F.substring_index("e_new", "/", -1).alias("b"))
    target = syn.select(F.lit("om").alias("onto"), F.concat(F.lit("alt/"), "b").alias("e"), F.col("b").alias("name"))
    source = t.ents.select(F.lit("om").alias("onto"), "e", "name")
    found = classify.updates(t.by_name(source, target), RunSpec(threshold_ppm=300_000))
    truth = syn.select(F.lit("om").alias("onto"), F.col("e").alias("e1"), F.concat(F.lit("alt/"), "b").alias("e2"))
    return metrics.with_measures(metrics.scored_counts(found, truth, ["onto"]))


LAW = """, n AS (SELECT (SELECT count(*) FROM olde) AS n_old, (SELECT count(*) FROM newe) AS n_new, count(*) FILTER (change = 'remain') AS remain, count(*) FILTER (change = 'update') AS update,
count(*) FILTER (change = 'add') AS add, count(*) FILTER (change = 'delete') AS delete FROM changes) SELECT *, n_old + n_new - 2 * (remain + update) - add - delete AS defect FROM n"""


@query("q07_count_law", DIFF + LAW)
def q07(spark, sf):
    t = part_names(spark, sf)
    return laws.count_law(t.diff(), t.old, t.new)


@query("q07_count_law_many", NAMES + resolved(300_000) + classes("upd_k") + LAW)
def q07m(spark, sf):
    t = part_names(spark, sf)
    return laws.count_law(t.diff("name", RunSpec(threshold_ppm=300_000, how="many")), t.old, t.new)


@query("q08_delta_law", NAMES + resolved(300_000, name="lo") + resolved(900_000, name="hi") + classes("lo", "c_lo") + "," + classes("hi", "c_hi") + """, d AS (SELECT
 (SELECT count(*) FILTER (change = 'remain') FROM c_lo) - (SELECT count(*) FILTER (change = 'remain') FROM c_hi) AS d_remain, (SELECT count(*) FILTER (change = 'update') FROM c_lo) - (SELECT count(*) FILTER (change = 'update') FROM c_hi) AS d_update,
 (SELECT count(*) FILTER (change = 'add') FROM c_lo) - (SELECT count(*) FILTER (change = 'add') FROM c_hi) AS d_add, (SELECT count(*) FILTER (change = 'delete') FROM c_lo) - (SELECT count(*) FILTER (change = 'delete') FROM c_hi) AS d_delete)
 SELECT *, d_remain + d_update = -d_add AND d_remain + d_update = -d_delete AS holds FROM d""")
def q08(spark, sf):
    t = part_names(spark, sf)
    return laws.delta_law(t.diff("name"), loose(t))


#: Lines of a supplier predicted to be returned, by discount: at a threshold of 0.05, and what one of 0.03 gains.
GAINS = """(SELECT l_suppkey, count(*) FILTER (l_discount > 0.05 AND l_returnflag = 'R') AS hit, count(*) FILTER (l_discount > 0.05) AS pred,
 count(*) FILTER (l_discount > 0.03 AND l_discount <= 0.05) AS d_pred, count(*) FILTER (l_discount > 0.03 AND l_discount <= 0.05 AND l_returnflag = 'R') AS d_hit FROM lineitem GROUP BY l_suppkey)"""


def gains(spark, sf):
    high, more, returned = F.col("l_discount") > 0.05, (F.col("l_discount") > 0.03) & (F.col("l_discount") <= 0.05), F.col("l_returnflag") == "R"
    n = lambda c, name: F.count_if(c).alias(name)
    return sources.load(spark, sf, "lineitem").groupBy("l_suppkey").agg(n(high & returned, "hit"), n(high, "pred"), n(more, "d_pred"), n(more & returned, "d_hit"))


@query("q09_recall_direction", f"SELECT l_suppkey, hit, d_hit, CASE WHEN d_hit > 0 THEN 'up' WHEN d_hit < 0 THEN 'down' ELSE 'unchanged' END AS recall FROM {GAINS}")
def q09(spark, sf):
    return gains(spark, sf).select("l_suppkey", "hit", "d_hit", laws.recall_direction(F.col("d_hit")).alias("recall"))


@query("q10_precision_direction", f"SELECT *, CASE WHEN hit * d_pred < d_hit * pred THEN 'up' WHEN hit * d_pred > d_hit * pred THEN 'down' ELSE 'unchanged' END AS gain, CASE WHEN hit * d_pred > d_hit * pred THEN 'up' WHEN hit * d_pred < d_hit * pred THEN 'down' ELSE 'unchanged' END AS loss FROM {GAINS}")
def q10(spark, sf):
    c = [F.col(x) for x in ("hit", "pred", "d_pred", "d_hit")]
    return gains(spark, sf).select("*", laws.precision_direction(*c).alias("gain"), laws.precision_direction_loss(*c).alias("loss"))


@query("q11_candidate_reduction", " UNION ALL ".join(
    f"SELECT * FROM ({xr(c)} n AS (SELECT {c}::BIGINT AS coverage, (SELECT count(*) FROM olde) * (SELECT count(*) FROM newe) AS before, (SELECT count(*) FROM oldu) * (SELECT count(*) FROM newu) AS after) SELECT coverage, before, after, (after * 1000000) // before AS left_ppm FROM n)"
    for c in (10_000, 5000, 2500, 0)
))
def q11(spark, sf):
    """Pair space before and after pruning with cross-references of falling coverage."""
    t = part_names(spark, sf)
    n = lambda d: d.agg(F.count("*").alias("n")).select("n").scalar()
    rows = []
    for c in (10_000, 5000, 2500, 0):
        x = t.xref(c)
        one = spark.range(1).select(F.lit(c).cast("long").alias("coverage"), (n(t.old) * n(t.new)).alias("before"), (n(xref.uncovered(t.old, x, "old")) * n(xref.uncovered(t.new, x, "new"))).alias("after"))
        rows.append(metrics.candidate_reduction(one, "before", "after"))
    return rows[0].unionByName(rows[1]).unionByName(rows[2]).unionByName(rows[3])


@query("q12_change_mix", DIFF + ", n AS (SELECT change, count(*) AS n FROM changes GROUP BY change) SELECT change, n, round(n::DOUBLE / (SELECT sum(n) FROM n), 6) AS share FROM n")
def q12(spark, sf):
    changes = part_names(spark, sf).diff().groupBy("change").agg(F.count("*").alias("n"))
    total = changes.agg(F.sum("n").alias("t")).select("t").scalar()
    return changes.select("change", "n", F.round(F.col("n") / total, 6).alias("share"))


@query("q14_replica_stats", prefix() + " r AS (SELECT seed, CASE WHEN v < 7000 THEN 'remain' WHEN v < 8000 THEN 'update' WHEN v < 9000 THEN 'add' ELSE 'delete' END AS drawn FROM (SELECT seed, ('0x' || substr(md5(seed || '|' || e), 1, 8))::BIGINT % 10000 AS v FROM vocab, (SELECT unnest([1, 2, 3, 4, 5]) AS seed))), c AS (SELECT seed, drawn, count(*) AS k FROM r GROUP BY ALL) SELECT drawn, count(*) AS n, round(avg(k), 6) AS mean, round(stddev_samp(k), 6) AS spread FROM c GROUP BY drawn")
def q14(spark, sf):
    t = all_small(spark, sf)
    rows = testbed.replicas(t.ents, [1, 2, 3, 4, 5], t.spec).groupBy("seed", "drawn").agg(F.count("*").alias("k"))
    return metrics.replica_stats(rows, ["drawn"], "k")


@query("q15_xref_gain", f"WITH f AS ({prefix('partname', drift=3000)}{STRUCTURE}{resolved()}{classes()} {measures('change')}), n AS ({xr(5000, prefix('partname', drift=3000))}{POST}{XDIFF} {measures('change', 'xchanges')}) SELECT round(n.precision - f.precision, 6) AS d_precision, round(n.recall - f.recall, 6) AS d_recall, round(n.f1 - f.f1, 6) AS d_f1 FROM f JOIN n USING (change) WHERE change = 'update'")
def q15(spark, sf):
    """What cross-references of half the entities add to update: same testbed, scorer and threshold."""
    t = part_names(spark, sf, drift=3000)
    on = xref.version_diff_xref(t.old, t.new, written(t.xref(5000), "xref"), t.by_structure, t.spec)
    both = sweep.compare_xref(metrics.by_change(t.diff(), t.gold), metrics.by_change(on, t.gold)).filter("change = 'update'")
    return both.select(*[F.round(F.col(f"on_{m}") - F.col(f"off_{m}"), 6).alias(f"d_{m}") for m in ("precision", "recall", "f1")])
