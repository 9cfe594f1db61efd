"""Scorers, candidate generators and baselines, one key each."""

from __future__ import annotations

from pyspark.sql import functions as F

from .. import baselines, candidates, classify, metrics, similarity, sources, textnorm, xref
from ..spec import RunSpec
from ..storage import written
from .base import STRUCTURE, TOKENS, _draw, measures, part_names, query, resolved, token_ppm
from .methods import DIFF, P, PAIRS, POST, _all_pairs, xr

CROSS = P + " ab AS (SELECT o.e AS e1, o.name AS a, n.e AS e2, n.name AS b FROM olde o CROSS JOIN newe n)"


def _cross(t):
    return candidates.brute_force(t.old, t.new)


def _scorer(key, expression, sql):
    @query(key, CROSS + f" SELECT e1, e2, ({sql})::BIGINT AS score_ppm FROM ab")
    def run(spark, sf):
        return _cross(part_names(spark, sf)).select("e1", "e2", expression(F.col("a"), F.col("b")).alias("score_ppm"))


GRAMS = "list_distinct(list_transform(generate_series(1, greatest(length({0}) - 2, 1)), lambda i: substr(lower({0}), i, 3)))"
GA, GB = GRAMS.format("a"), GRAMS.format("b")
NORM = "lower(trim(regexp_replace(regexp_replace({0}, '([a-z0-9])([A-Z])', '\\1 \\2', 'g'), '[^A-Za-z0-9]+', ' ', 'g')))"

_scorer("s01_exact_name", lambda a, b: F.when(a == b, 1_000_000).otherwise(0).cast("long"), "CASE WHEN a = b THEN 1000000 ELSE 0 END")
_scorer("s02_normalised_name", similarity.normalised_equal, f"CASE WHEN {NORM.format('a')} = {NORM.format('b')} THEN 1000000 ELSE 0 END")
_scorer("s03_token_jaccard", similarity.token_jaccard, token_ppm("a", "b"))
_scorer("s04_gram_jaccard", similarity.gram_jaccard, f"(len(list_intersect({GA}, {GB})) * 1000000) // (len({GA}) + len({GB}) - len(list_intersect({GA}, {GB})))")
_scorer("s04_gram_dice", similarity.gram_dice, f"(2 * len(list_intersect({GA}, {GB})) * 1000000) // (len({GA}) + len({GB}))")
_scorer("s05_edit_similarity", similarity.edit_similarity, "((greatest(length(a), length(b)) - levenshtein(a, b)) * 1000000) // greatest(length(a), length(b))")
_scorer("s12_ensemble_max", lambda a, b: similarity.ensemble_max(similarity.token_jaccard(a, b), similarity.edit_similarity(a, b)), f"greatest({token_ppm('a', 'b')}, ((greatest(length(a), length(b)) - levenshtein(a, b)) * 1000000) // greatest(length(a), length(b)))")
_scorer("s12_ensemble_mean", lambda a, b: similarity.ensemble_mean((similarity.token_jaccard(a, b), 2), (similarity.edit_similarity(a, b), 1)), f"(({token_ppm('a', 'b')}) * 2 + ((greatest(length(a), length(b)) - levenshtein(a, b)) * 1000000) // greatest(length(a), length(b))) // 3")
_scorer("s13_partial_lexicon", lambda a, b: similarity.synonym(a, b, {"small": "little", "red": "crimson"}), "CASE WHEN a = b THEN 1000000 WHEN CASE split_part(a, ' ', 1) WHEN 'small' THEN 'little' WHEN 'red' THEN 'crimson' END || substr(a, length(split_part(a, ' ', 1)) + 1) = b THEN 950000 ELSE 0 END")


@query("s06_jaro_winkler")
def s06(spark, sf):
    return similarity.jaro_winkler(_cross(part_names(spark, sf)), "a", "b").select("e1", "e2", "score_ppm")


@query("s07_soundex_blocks")
def s07(spark, sf):
    t = part_names(spark, sf)
    key = lambda d, e: d.select(F.col("e").alias(e), F.soundex("name").alias("code"))
    return key(t.old, "e1").join(key(t.new, "e2"), "code").select("code", "e1", "e2")


@query("s08_tfidf_cosine", P + f"""
w AS (SELECT 1 AS side, e, unnest({TOKENS.format('name')}) AS w FROM olde UNION ALL SELECT 2, e, unnest({TOKENS.format('name')}) FROM newe),
n AS (SELECT (SELECT count(*) FROM olde) + (SELECT count(*) FROM newe) AS n), idf AS (SELECT w, ln((n.n + 1)::DOUBLE / (count(*) + 1)) AS idf FROM w, n GROUP BY w, n.n),
x AS (SELECT side, e, w.w, idf FROM w JOIN idf ON idf.w = w.w), nm AS (SELECT side, e, sqrt(sum(idf * idf)) AS norm FROM x GROUP BY side, e), v AS (SELECT x.side, x.e, x.w, idf / norm AS v FROM x JOIN nm ON nm.side = x.side AND nm.e = x.e)
SELECT a.e AS e1, b.e AS e2, round(sum(a.v * b.v), 6) AS cosine FROM v a JOIN v b ON a.w = b.w AND a.side = 1 AND b.side = 2 GROUP BY a.e, b.e""")
def s08(spark, sf):
    t = part_names(spark, sf)
    return similarity.tfidf_cosine(t.old.select("e", F.col("name").alias("text")), t.new.select("e", F.col("name").alias("text"))).withColumn("cosine", F.round("cosine", 6))


VEC = """WITH v AS (SELECT 'vec/' || vec_id AS e, embedding AS v, {0} < 1000 AS moved FROM embeddings),
w AS (SELECT e, CASE WHEN moved THEN list_transform(v, lambda x, i: CASE WHEN i % 2 = 1 THEN (x * 1.1::DOUBLE)::FLOAT ELSE x END) ELSE v END AS v FROM v)""".format(_draw("42v", "vec_id", 10000))


def vectors(spark, sf):
    v = sources.load(spark, sf, "embeddings").select(F.concat(F.lit("vec/"), "vec_id").alias("e"), F.col("embedding").alias("v"), (textnorm.draw("42v", F.col("vec_id").cast("string"), 10_000) < 1000).alias("moved"))
    scaled = F.transform("v", lambda x, i: F.when(i % 2 == 0, (x.cast("double") * 1.1).cast("float")).otherwise(x))
    return v.select("e", "v"), v.select("e", F.when(F.col("moved"), scaled).otherwise(F.col("v")).alias("v"))


@query("s09_vector_cosine", VEC + " SELECT v.e AS e1, w.e AS e2, round(list_cosine_similarity(v.v::DOUBLE[], w.v::DOUBLE[]), 6) AS cosine FROM v JOIN w ON w.e = v.e")
def s09(spark, sf):
    old, new = vectors(spark, sf)
    return old.join(new.select(F.col("e").alias("e2"), F.col("v").alias("b")), F.col("e") == F.col("e2")).select(F.col("e").alias("e1"), "e2", F.round(similarity.cosine(F.col("v"), F.col("b")), 6).alias("cosine"))


@query("s10_structure", P + STRUCTURE + " z AS (SELECT 1) SELECT * FROM scored")
def s10(spark, sf):
    t = part_names(spark, sf)
    return t.by_structure(*classify.residuals(t.old, t.new))


@query("s11_domain_range_gate", "WITH n AS (SELECT c.c_custkey, c.c_mktsegment, n.n_regionkey FROM customer c JOIN nation n ON n.n_nationkey = c.c_nationkey) SELECT a.c_custkey AS e1, b.c_custkey AS e2 FROM n a JOIN n b ON a.c_mktsegment = b.c_mktsegment AND a.n_regionkey = b.n_regionkey AND a.c_custkey < b.c_custkey")
def s11(spark, sf):
    """Pairs gated by domain (segment) and range (region) before anything is scored; over all customers.

    There are only a few gates, so their customers meet in blocks: sorted runs of 512 customers, cut from stretches of keys
    of about 16384. A block is shuffled as one array, and only block pairs that may hold a pair are made. Pairs come block by block, so that their files stay small:
    an encoded column then repeats one short run of keys.
    """
    c, n = sources.load(spark, sf, "customer"), sources.load(spark, sf, "nation")
    rows = c.join(F.broadcast(n), F.col("c_nationkey") == F.col("n_nationkey")).filter("c_custkey is not null and c_mktsegment is not null and n_regionkey is not null").select("c_custkey", "c_mktsegment", "n_regionkey")
    gate, salts = ["c_mktsegment", "n_regionkey"], 16
    gates = rows.groupBy(*gate).agg(F.min("c_custkey").alias("lo"), F.max("c_custkey").alias("hi"), F.count("*").alias("n")).withColumn("width", F.expr("(hi - lo) div ((n + 16383) div 16384) + 1"))
    total = gates.agg(F.sum(F.col("n") * F.col("n"))).first()[0] or 0
    tasks = max(int(spark.conf.get("spark.sql.shuffle.partitions")), total // 100_000_000)
    stretches = rows.join(gates, gate).groupBy(*gate, F.expr("(c_custkey - lo) div width").alias("stretch")).agg(F.sort_array(F.collect_list("c_custkey")).alias("keys"))
    cut = F.transform(F.sequence(F.lit(0), F.expr("(size(keys) - 1) div 512")), lambda k: F.slice("keys", k * 512 + 1, 512))
    blocks = stretches.select(*gate, "stretch", F.posexplode(cut).alias("k", "keys")).withColumn("i", F.struct("stretch", "k"))
    a = blocks.select(*gate, "i", F.col("keys").alias("x"), F.explode(F.sequence(F.lit(0), F.lit(salts - 1))).alias("salt"))
    b = blocks.select(*gate, F.col("i").alias("j"), F.col("keys").alias("y"), F.pmod(F.xxhash64("i"), F.lit(salts)).cast("int").alias("salt"))
    on = [*gate, "salt"]
    met = a.repartition(tasks, *on).hint("merge").join(b.repartition(tasks, *on), on).filter("i <= j")
    pairs = met.select((F.element_at("x", -1) < F.element_at("y", 1)).alias("all"), "y", F.explode("x").alias("e1"))
    return pairs.select("e1", F.explode(F.when(F.col("all"), F.col("y")).otherwise(F.filter("y", lambda k: k > F.col("e1")))).alias("e2"))


@query("s12_rank_fusion", PAIRS + ", x AS (SELECT p.onto, p.e1, p.e2, p.score_ppm, ((greatest(length(e1), length(e2)) - levenshtein(e1, e2)) * 1000000) // greatest(length(e1), length(e2)) AS edit_ppm FROM pairs p) SELECT e1, e2, round(1.0::DOUBLE / (60 + rank() OVER (PARTITION BY e1 ORDER BY score_ppm DESC)) + 1.0::DOUBLE / (60 + rank() OVER (PARTITION BY e1 ORDER BY edit_ppm DESC)), 9) AS fused FROM x")
def s12(spark, sf):
    rows = _all_pairs(part_names(spark, sf)).withColumn("edit_ppm", similarity.edit_similarity(F.col("e1"), F.col("e2")))
    return similarity.rank_fusion(rows, ["score_ppm", "edit_ppm"]).select("e1", "e2", F.round("fused", 9).alias("fused"))


@query("s14_external_scores", "WITH scored AS (SELECT 'o' AS onto, 'part/' || l_partkey AS e1, 'supplier/' || l_suppkey AS e2, max(floor(l_quantity * 20000)::BIGINT) AS score_ppm FROM lineitem WHERE l_partkey IS NOT NULL AND l_suppkey IS NOT NULL GROUP BY ALL)," + resolved() + " z AS (SELECT 1) SELECT 'update' AS change, * FROM upd")
def s14(spark, sf):
    """Scores from elsewhere, the largest quantity of a part from a supplier, take the place of a scorer."""
    given = sources.load(spark, sf, "lineitem").filter("l_partkey is not null and l_suppkey is not null").groupBy("l_partkey", "l_suppkey").agg(F.max(F.floor(F.col("l_quantity") * 20_000)).cast("long").alias("score_ppm"))
    return classify.updates(given.select(F.lit("o").alias("onto"), F.concat(F.lit("part/"), "l_partkey").alias("e1"), F.concat(F.lit("supplier/"), "l_suppkey").alias("e2"), "score_ppm"), RunSpec())


@query("s14_plug_in_scorer", CROSS + " SELECT e1, e2, (CASE WHEN a = b THEN 1000000 ELSE 0 END)::BIGINT AS score_ppm FROM ab")
def s14p(spark, sf):
    def scorer(frame):
        return frame.assign(score_ppm=(frame.a == frame.b).astype("int64") * 1_000_000)[["e1", "e2", "score_ppm"]]

    return similarity.plug_in(_cross(part_names(spark, sf)), scorer, "e1 string, e2 string, score_ppm long")


@query("g1_brute_force", CROSS + " SELECT e1, e2 FROM ab")
def g1(spark, sf):
    return _cross(part_names(spark, sf)).select("e1", "e2")


TOK = P + f" x AS (SELECT e, unnest({TOKENS.format('name')}) AS w FROM olde), y AS (SELECT e, unnest({TOKENS.format('name')}) AS w FROM newe)"


@query("g2_token_blocking", TOK + " SELECT DISTINCT x.e AS e1, y.e AS e2 FROM x JOIN y ON y.w = x.w")
def g2(spark, sf):
    t = part_names(spark, sf)
    return candidates.token_blocking(t.old, t.new).select("e1", "e2")


@query("g2_block_cost", TOK + ", a AS (SELECT w, count(*) AS n FROM x GROUP BY w), b AS (SELECT w, count(*) AS m FROM y GROUP BY w) SELECT w, n, m, n * m AS pairs FROM a JOIN b USING (w)")
def g2c(spark, sf):
    t = part_names(spark, sf)
    return candidates.block_cost(t.old, t.new)


@query("g3_prefix_filter", PAIRS + " SELECT e1, e2, score_ppm FROM pairs WHERE score_ppm >= 600000")
def g3(spark, sf):
    """Prefix filtering and a check give just what brute force gives."""
    t = part_names(spark, sf)
    pairs = candidates.prefix_filter(t.old, t.new, 600_000)
    return pairs.select("e1", "e2", similarity.token_jaccard(F.col("a"), F.col("b")).alias("score_ppm")).filter("score_ppm >= 600000")


@query("g4_minhash")
def g4(spark, sf):
    t = part_names(spark, sf)
    return candidates.minhash(t.old, t.new).select("e1", "e2")


@query("g5_vector_hashing")
def g5(spark, sf):
    """Pairs at cosine 0.9 or more that share a bucket, between the least entities of equal vectors (``pair``), and which of them stands for an old or a new entity."""
    return candidates.similar_vectors(*vectors(spark, sf), 0.9)


@query("g6_xref_pruning", xr(5000) + " z AS (SELECT 1) SELECT o.e AS e1, n.e AS e2 FROM oldu o CROSS JOIN newu n")
def g6(spark, sf):
    t = part_names(spark, sf)
    x = t.xref(5000)
    return candidates.brute_force(xref.uncovered(t.old, x, "old"), xref.uncovered(t.new, x, "new")).select("e1", "e2")


@query("b1_plain_matching", PAIRS + ", upd AS (SELECT 'matched' AS change, e1, e2 FROM pairs WHERE score_ppm >= 900000), g AS (SELECT 'matched' AS change, e1, e2 FROM gold WHERE change IN ('remain', 'update')) " + measures("change", "upd", "g"))
def b1(spark, sf):
    t = part_names(spark, sf)
    found = classify.match_om(_all_pairs(t), RunSpec()).select(F.lit("matched").alias("change"), "e1", "e2")
    truth = t.gold.filter("change in ('remain', 'update')").withColumn("change", F.lit("matched"))
    return metrics.with_measures(metrics.scored_counts(found, truth, ["change"]))


@query("b2_without_xref", DIFF + " " + measures("change"))
def b2(spark, sf):
    t = part_names(spark, sf)
    return metrics.by_change(t.diff(), t.gold)


TAGS = "a AS (SELECT e, {0} % 10 AS tag FROM olde), b AS (SELECT e, {1} % 10 AS tag FROM newe)".format(_draw("42t", "e", 10000), "(" + _draw("42t", "e", 10000) + f" + CASE WHEN {_draw('42q', 'e', 10000)} < 1000 THEN 1 ELSE 0 END)")


@query("b4_version_tags", P + TAGS + " SELECT coalesce(a.e, b.e) AS e, CASE WHEN a.e IS NULL THEN 'add' WHEN b.e IS NULL THEN 'delete' WHEN a.tag = b.tag THEN 'remain' ELSE 'update' END AS change FROM a FULL JOIN b USING (e)")
def b4(spark, sf):
    t = part_names(spark, sf)
    tag = textnorm.draw("42t", F.col("e"), 10_000)
    bump = F.when(textnorm.draw("42q", F.col("e"), 10_000) < 1000, 1).otherwise(0)
    return baselines.by_version_tag(t.old.select("e", (tag % 10).alias("tag")), t.new.select("e", ((tag + bump) % 10).alias("tag")))


DEPR = "o AS (SELECT e, {0} < 500 AS d FROM olde), n AS (SELECT e, {0} < 1500 AS d FROM newe), lo AS (SELECT e FROM o WHERE NOT d), ln AS (SELECT e FROM n WHERE NOT d)".format(_draw("42d", "e", 10000))


@query("b5_deprecation_flags", P + DEPR + " SELECT e, 'delete' AS change FROM lo WHERE e NOT IN (SELECT e FROM ln) UNION ALL SELECT e, 'add' FROM ln WHERE e NOT IN (SELECT e FROM lo) UNION ALL SELECT e, 'remain' FROM lo WHERE e IN (SELECT e FROM ln)")
def b5(spark, sf):
    t = part_names(spark, sf)
    u = textnorm.draw("42d", F.col("e"), 10_000)
    return baselines.by_deprecation(t.old.select("e", (u < 500).alias("deprecated")), t.new.select("e", (u < 1500).alias("deprecated")))


QUADS = """q AS (SELECT 'customer/' || o_custkey AS s, 'priority' AS p, o_orderpriority AS o, o_orderdate AS valid_from, lead(o_orderdate) OVER (PARTITION BY o_custkey ORDER BY o_orderdate, o_orderkey) AS valid_to FROM orders),
a AS (SELECT s, p, o AS o1 FROM q WHERE valid_from <= TIMESTAMP '1998-01-01' AND (valid_to IS NULL OR valid_to > TIMESTAMP '1998-01-01')), b AS (SELECT s, p, o AS o2 FROM q WHERE valid_from <= TIMESTAMP '1999-01-01' AND (valid_to IS NULL OR valid_to > TIMESTAMP '1999-01-01'))"""


def quads(spark, sf):
    from pyspark.sql import Window

    w = Window.partitionBy("o_custkey").orderBy("o_orderdate", "o_orderkey")
    return sources.load(spark, sf, "orders").select(F.concat(F.lit("customer/"), "o_custkey").alias("s"), F.lit("priority").alias("p"), F.col("o_orderpriority").alias("o"), F.col("o_orderdate").alias("valid_from"), F.lead("o_orderdate").over(w).alias("valid_to"))


@query("b6_timestamps", f"WITH {QUADS} SELECT s, CASE WHEN o1 IS NULL THEN 'add' WHEN o2 IS NULL THEN 'delete' WHEN o1 = o2 THEN 'remain' ELSE 'update' END AS change, o1, o2 FROM a FULL JOIN b USING (s, p)")
def b6(spark, sf):
    return baselines.by_quads(quads(spark, sf), "1998-01-01 00:00:00", "1999-01-01 00:00:00")


LOG = "log AS (SELECT event_id AS seq, 'user/' || user_id AS e, event_type AS op FROM events)"


def event_log(spark, sf):
    return sources.load(spark, sf, "events").select(F.col("event_id").alias("seq"), F.concat(F.lit("user/"), "user_id").alias("e"), F.col("event_type").alias("op"))


@query("b7_change_log", f"WITH {LOG} SELECT e, arg_max(op, seq) AS op FROM log GROUP BY e")
def b7(spark, sf):
    return baselines.by_log(event_log(spark, sf))


@query("b7a_lossy_log", f"WITH {LOG}, l AS (SELECT * FROM log WHERE {_draw('42l', 'seq', 10000)} >= 1000), a AS (SELECT e, arg_max(op, seq) AS op FROM log GROUP BY e), b AS (SELECT e, arg_max(op, seq) AS op FROM l GROUP BY e) SELECT count(*) AS n, count(*) FILTER (b.op IS DISTINCT FROM a.op) AS wrong FROM a LEFT JOIN b USING (e)")
def b7a(spark, sf):
    log = event_log(spark, sf)
    whole, lost = baselines.by_log(log), baselines.by_log(baselines.lossy(log, 42, 1000)).withColumnRenamed("op", "seen")
    return whole.join(lost, "e", "left").agg(F.count("*").alias("n"), F.count_if(~F.col("op").eqNullSafe(F.col("seen"))).alias("wrong"))


@query("b8_name_difference", P + " z AS (SELECT 1) SELECT 'delete' AS change, e FROM oldr UNION ALL SELECT 'add', e FROM newr")
def b8(spark, sf):
    t = part_names(spark, sf)
    gone = t.old.select("e").exceptAll(t.new.select("e")).select(F.lit("delete").alias("change"), "e")
    return gone.unionByName(t.new.select("e").exceptAll(t.old.select("e")).select(F.lit("add").alias("change"), "e"))


@query("b9_pair_space", P + " z AS (SELECT 1) SELECT (SELECT count(*) FROM olde) * (SELECT count(*) FROM newe) AS pairs")
def b9(spark, sf):
    t = part_names(spark, sf)
    return _cross(t).agg(F.count("*").alias("pairs"))


@query("b10_nonmatches_ignored", xr(5000).replace("oldu AS (SELECT * FROM olde WHERE e NOT IN (SELECT e FROM xo)), newu AS (SELECT * FROM newe WHERE e NOT IN (SELECT e FROM xn))", "oldu AS (SELECT * FROM olde WHERE e NOT IN (SELECT e1 FROM prior)), newu AS (SELECT * FROM newe WHERE e NOT IN (SELECT e2 FROM prior))") + POST + """
xm AS (SELECT CASE WHEN e1 = e2 THEN 'remain' ELSE 'update' END AS change, onto, e1, e2 FROM prior UNION ALL SELECT 'remain', onto, e, e FROM rem2 UNION ALL SELECT 'update', onto, e1, e2 FROM upd),
c AS (SELECT * FROM xm UNION ALL SELECT 'delete', onto, e, NULL FROM olde WHERE e NOT IN (SELECT e1 FROM xm) UNION ALL SELECT 'add', onto, NULL, e FROM newe WHERE e NOT IN (SELECT e2 FROM xm)) SELECT change, count(*) AS n FROM c GROUP BY change""")
def b10(spark, sf):
    t = part_names(spark, sf)
    found = xref.version_diff_xref(t.old, t.new, written(t.xref(5000), "xref"), t.by_structure, t.spec, drop_nonmatches=False)
    return found.groupBy("change").agg(F.count("*").alias("n"))
