"""Matching, classes, testbed, cross-references, resolution, lineage: one key per method or variant."""

from __future__ import annotations

from pyspark.sql import functions as F

from .. import assign, classify, closure, lineage, sources, sweep, testbed, textnorm, xref
from ..metrics import by_change
from ..similarity import token_jaccard
from ..spec import RunSpec
from ..storage import written
from .base import BY_NAME, STRUCTURE, classes, part_names, prefix, all_small, measures, query, resolved, token_ppm, _draw, _vocabulary

P = prefix("partname")
ALL = prefix()
NAMES = P + BY_NAME
STRUCT = P + STRUCTURE
DIFF = STRUCT + resolved() + classes()


def _all_pairs(t):
    a = t.old.select("onto", F.col("e").alias("e1"), F.col("name").alias("a"))
    b = t.new.select("onto", F.col("e").alias("e2"), F.col("name").alias("b"))
    return a.join(b, "onto").select("onto", "e1", "e2", token_jaccard(F.col("a"), F.col("b")).alias("score_ppm"))


PAIRS = P + f" pairs AS (SELECT o.onto, o.e AS e1, n.e AS e2, ({token_ppm('o.name', 'n.name')})::BIGINT AS score_ppm FROM olde o JOIN newe n ON n.onto = o.onto)"


@query("m01_match_om", PAIRS + " SELECT onto, e1, e2, score_ppm, 'eq' AS rel FROM pairs WHERE score_ppm >= 300000")
def m01(spark, sf):
    return classify.match_om(_all_pairs(part_names(spark, sf)), RunSpec(threshold_ppm=300_000))


@query("m01a_keep_relations", "SELECT 'geo/' || n_name AS e1, 'geo/' || r_name AS e2, 'sub' AS rel FROM nation JOIN region ON n_regionkey = r_regionkey")
def m01a(spark, sf):
    edges = sources.hierarchy(spark, sf)
    ents = sources.vocabulary(spark, sf, "geo")
    both = classify.subsumption_pairs(edges, ents, ents).unionByName(ents.select(F.col("e").alias("e1"), F.col("e").alias("e2"), F.lit("eq").alias("rel")))
    return classify.keep_relations(both, ("sub",))


@query("m01b_subsumption", prefix("geo") + " edges AS (SELECT 'geo/' || n_name AS c, 'geo/' || r_name AS p FROM nation JOIN region ON n_regionkey = r_regionkey) SELECT c AS e1, p AS e2, 'sub' AS rel FROM edges WHERE c IN (SELECT e FROM olde) AND p IN (SELECT e FROM newe)")
def m01b(spark, sf):
    from .base import Track

    t = Track(spark, sf, "geo")
    return classify.subsumption_pairs(sources.hierarchy(spark, sf), t.old, t.new)


@query("m02_split_match", PAIRS + " SELECT *, score_ppm >= 500000 AS is_match FROM pairs")
def m02(spark, sf):
    return classify.split_match(_all_pairs(part_names(spark, sf)), 500_000)


@query("m03_remain", P + " z AS (SELECT 1) SELECT 'remain' AS change, onto, e AS e1, e AS e2, 1000000::BIGINT AS score_ppm FROM rem")
def m03(spark, sf):
    t = part_names(spark, sf)
    return classify.remain(t.old, t.new)


@query("m04_update", STRUCT + resolved() + " z AS (SELECT 1) SELECT 'update' AS change, * FROM upd")
def m04(spark, sf):
    t = part_names(spark, sf)
    return classify.updates(t.by_structure(*classify.residuals(t.old, t.new)), t.spec)


CONVENTION = "SELECT DISTINCT p_name AS name FROM part"


@query("m04a_convention", f"WITH v AS ({CONVENTION}) SELECT 'partname' AS onto, 'part/' || name AS e1, 'part/' || replace(name, ' ', '_') AS e2, 999000::BIGINT AS score_ppm FROM v WHERE contains(name, ' ')")
def m04a(spark, sf):
    v = sources.vocabulary(spark, sf, "partname")
    moved = v.select("onto", F.concat(F.lit("part/"), F.replace("name", F.lit(" "), F.lit("_"))).alias("e"), F.replace("name", F.lit(" "), F.lit("_")).alias("name"))
    return classify.convention_updates(v, moved, RunSpec().convention_ppm)


@query("m05_add", DIFF + " SELECT onto, e2 FROM changes WHERE change = 'add'")
def m05(spark, sf):
    return part_names(spark, sf).diff().filter("change = 'add'").select("onto", "e2")


@query("m06_delete", DIFF + " SELECT onto, e1 FROM changes WHERE change = 'delete'")
def m06(spark, sf):
    return part_names(spark, sf).diff().filter("change = 'delete'").select("onto", "e1")


@query("m07_version_diff", DIFF + " SELECT * FROM changes")
def m07(spark, sf):
    return part_names(spark, sf).diff()


EXACT = " ex AS (SELECT CASE WHEN n.e IS NULL THEN 'delete' WHEN o.e IS NULL THEN 'add' ELSE 'remain' END AS change, coalesce(o.onto, n.onto) AS onto, o.e AS e1, n.e AS e2 FROM olde o FULL JOIN newe n ON n.onto = o.onto AND n.e = o.e) SELECT * FROM ex"


@query("m07a_exact_diff", ALL + EXACT)
def m07a(spark, sf):
    t = all_small(spark, sf)
    return classify.exact_diff(t.old, t.new)


@query("m08_pick_intermediate", "WITH z AS (SELECT DISTINCT 'partname' AS onto, 'part/' || p_name AS e, 'name' AS kind, p_name AS name FROM part) SELECT * FROM z")
def m08(spark, sf):
    return testbed.pick_intermediate(sources.vocabulary(spark, sf, "geo"), sources.vocabulary(spark, sf, "partname"), "target")


def _drawn(r: int, u: int, a: int) -> str:
    return f"WITH vocab AS ({_vocabulary()}), d AS (SELECT onto, e, {_draw('42', 'e', 10000)} AS u FROM vocab) SELECT onto, e, u, CASE WHEN u < {r} THEN 'remain' WHEN u < {r + u} THEN 'update' WHEN u < {r + u + a} THEN 'add' ELSE 'delete' END AS drawn FROM d"


@query("m09_assign_classes", _drawn(7000, 1000, 1000))
def m09(spark, sf):
    t = all_small(spark, sf)
    return testbed.assign_classes(t.ents, t.spec).select("onto", "e", "u", "drawn")


@query("m09_uniform_weights", _drawn(2500, 2500, 2500))
def m09u(spark, sf):
    from ..spec import UNIFORM

    t = all_small(spark, sf, RunSpec(weights=UNIFORM))
    return testbed.assign_classes(t.ents, t.spec).select("onto", "e", "u", "drawn")


@query("m10_synonyms_from_reference", P + f" ref AS (SELECT e, e_new AS e3 FROM syn UNION ALL SELECT e, e || '/x' FROM vocab) SELECT e, e3 AS e_new FROM (SELECT *, row_number() OVER (PARTITION BY e ORDER BY {_draw('42s', 'e || chr(124) || e3', 1 << 31)}, e3) AS i FROM ref) WHERE i = 1")
def m10(spark, sf):
    t = part_names(spark, sf)
    ref = testbed.synonyms_from_names(t.ents).select("e", F.col("e_new").alias("e3")).unionByName(t.ents.select("e", F.concat("e", F.lit("/x")).alias("e3")))
    return testbed.synonyms_from_reference(ref, 42)


MEDIUM = """WITH nat AS (SELECT n_nationkey, n_name FROM nation),
ents AS (SELECT 'part' AS onto, 'part/' || p_partkey AS e, p_partkey::VARCHAR AS name, p_name AS label FROM part
 UNION ALL SELECT 'customer', 'customer/' || c_custkey, c_name, lower(c_mktsegment) || ' ' || lower(n_name) FROM customer JOIN nat ON n_nationkey = c_nationkey
 UNION ALL SELECT 'supplier', 'supplier/' || s_suppkey, s_name, lower(n_name) FROM supplier JOIN nat ON n_nationkey = s_nationkey)"""


@query("m10a_synonyms_from_annotations", MEDIUM + " SELECT e, CASE WHEN regexp_matches(name, '^([A-Za-z]+[#_/-]?)?[0-9][0-9A-Za-z#_-]*$') THEN label ELSE name END AS text FROM ents")
def m10a(spark, sf):
    ents = sources.medium(spark, sf).withColumn("annos", F.create_map(F.lit("label"), F.col("label")))
    return testbed.synonyms_from_annotations(ents)


@query("m10b_redraw_without_synonym", ALL + " z AS (SELECT 1) SELECT onto, e, change, e_new FROM labels")
def m10b(spark, sf):
    return all_small(spark, sf).labels


@query("m10c_meaning_guard", P + f" g AS (SELECT onto, e, e_new, ({token_ppm('name', 'split_part(e_new, chr(47), 2)')}) > 0 AS keeps FROM syn JOIN vocab USING (onto, e)) SELECT onto, e, e_new, keeps FROM g")
def m10c(spark, sf):
    t = part_names(spark, sf)
    both = testbed.synonyms_from_names(t.ents).join(t.ents, ["onto", "e"])
    return both.select("onto", "e", "e_new", testbed.specific_enough(F.col("name"), F.substring_index("e_new", "/", -1)).alias("keeps"))


@query("m11_gold", ALL + " z AS (SELECT 1) SELECT * FROM gold")
def m11(spark, sf):
    return all_small(spark, sf).gold


@query("m11_gold_files", ALL + " z AS (SELECT 1) SELECT * FROM gold")
def m11f(spark, sf):
    """Written as four references and read back."""
    import uuid

    from ..storage import shared_dir

    path = f"{shared_dir(spark)}/gold-{uuid.uuid4().hex}"
    testbed.write_gold(all_small(spark, sf).gold, path)
    return spark.read.parquet(path).select(F.col("change").cast("string").alias("change"), "onto", "e1", "e2")


@query("m11a_operation_lists", ALL + " z AS (SELECT 1) SELECT * FROM gold WHERE change <> 'remain'")
def m11a(spark, sf):
    return testbed.operation_lists(all_small(spark, sf).gold)


FACTS_ALL = " st AS (SELECT onto, x AS s, p, e AS o, true AS o_is_iri FROM facts UNION ALL SELECT onto, e, 'type', kind, false FROM vocab),"
GONE = "NOT EXISTS (SELECT 1 FROM labels l WHERE l.change = '{0}' AND l.onto = st.onto AND (l.e = st.s OR l.e = st.p OR l.e = st.o))"
REN = "SELECT DISTINCT st.onto, coalesce(a.e_new, s) AS s, coalesce(b.e_new, p) AS p, coalesce(c.e_new, o) AS o, o_is_iri{1} FROM {0} st LEFT JOIN up a ON a.onto = st.onto AND a.e = s LEFT JOIN up b ON b.onto = st.onto AND b.e = p LEFT JOIN up c ON c.onto = st.onto AND c.e = o"
UP = " up AS (SELECT onto, e, e_new FROM labels WHERE change = 'update'),"


@query("m12_build_old", P + FACTS_ALL + " z AS (SELECT 1) SELECT * FROM st WHERE " + GONE.format("add"))
def m12(spark, sf):
    t = part_names(spark, sf)
    return testbed.build_old(t.triples, t.labels).select("onto", "s", "p", "o", "o_is_iri")


@query("m13_build_new", P + FACTS_ALL + UP + " kept AS (SELECT * FROM st WHERE " + GONE.format("delete") + ") " + REN.format("kept", ""))
def m13(spark, sf):
    t = part_names(spark, sf)
    return testbed.build_new(t.triples, t.labels).select("onto", "s", "p", "o", "o_is_iri")


@query("m13a_build_new_literal", P + FACTS_ALL + UP + " kept AS (SELECT * FROM st WHERE " + GONE.format("delete") + "), moved AS (" + REN.format("st", "") + " WHERE a.e IS NOT NULL OR b.e IS NOT NULL OR c.e IS NOT NULL) SELECT * FROM kept UNION SELECT * FROM moved")
def m13a(spark, sf):
    t = part_names(spark, sf)
    return testbed.build_new(t.triples, t.labels, mode="literal").select("onto", "s", "p", "o", "o_is_iri")


@query("m13b_rename_once", P + FACTS_ALL + UP + " z AS (SELECT 1) " + REN.format("st", ", (a.e IS NOT NULL OR b.e IS NOT NULL OR c.e IS NOT NULL) AS touched"))
def m13b(spark, sf):
    t = part_names(spark, sf)
    names = t.labels.filter("change = 'update'").select("onto", F.col("e").alias("was"), F.col("e_new").alias("now"))
    return testbed.renamed(t.triples, names).select("onto", "s", "p", "o", "o_is_iri", "touched").distinct()


@query("m14_collision_counts", ALL + " z AS (SELECT 1) SELECT onto, count(*) FILTER (drawn_class = 'update') AS drawn_updates, count(*) FILTER (drawn_class = 'update' AND e_new IS NULL) AS no_synonym, count(*) FILTER (drawn_class = 'update' AND (taken OR rivals > 1)) AS collisions FROM d2 GROUP BY onto")
def m14(spark, sf):
    t = all_small(spark, sf)
    have = testbed.assign_classes(t.ents, t.spec).join(testbed.synonyms_from_names(t.ents), ["onto", "e"], "left").join(t.ents.select("onto", F.col("e").alias("e_new"), F.lit(True).alias("taken")), ["onto", "e_new"], "left")
    from pyspark.sql import Window

    up = F.col("drawn") == "update"
    rivals = F.count(F.when(up, F.col("e_new"))).over(Window.partitionBy("onto", F.coalesce("e_new", "e")))
    rows = have.withColumn("rivals", rivals)
    return rows.groupBy("onto").agg(F.count_if(up).alias("drawn_updates"), F.count_if(up & F.col("e_new").isNull()).alias("no_synonym"), F.count_if(up & (F.col("taken").isNotNull() | (F.col("rivals") > 1))).alias("collisions"))


@query("m15_replicas", ALL + " seeds AS (SELECT unnest([1, 2, 3, 4, 5]) AS seed), r AS (SELECT seed, onto, e, ('0x' || substr(md5(seed || '|' || e), 1, 8))::BIGINT % 10000 AS v FROM seeds, vocab) SELECT seed, onto, e, CASE WHEN v < 7000 THEN 'remain' WHEN v < 8000 THEN 'update' WHEN v < 9000 THEN 'add' ELSE 'delete' END AS drawn FROM r")
def m15(spark, sf):
    t = all_small(spark, sf)
    return testbed.replicas(t.ents, [1, 2, 3, 4, 5], t.spec)


def xr(coverage: int = 10_000, prefix_: str = P) -> str:
    return prefix_ + f"""
kept AS (SELECT 'alt' AS ref_id, onto, e, 'alt/' || e AS e3 FROM vocab WHERE {_draw("42x", "e", 10000)} < {coverage}),
xo AS (SELECT ref_id, kept.onto, kept.e, e3 FROM kept JOIN labels USING (onto, e) WHERE change <> 'add'),
xn AS (SELECT ref_id, kept.onto, coalesce(e_new, kept.e) AS e, e3 FROM kept JOIN labels USING (onto, e) WHERE change <> 'delete'),
prior AS (SELECT DISTINCT xo.onto, xo.e AS e1, xn.e AS e2 FROM xo JOIN xn USING (ref_id, onto, e3)),
non AS (SELECT 'old' AS side, onto, e FROM xo WHERE e NOT IN (SELECT e1 FROM prior) UNION SELECT 'new', onto, e FROM xn WHERE e NOT IN (SELECT e2 FROM prior)),
oldu AS (SELECT * FROM olde WHERE e NOT IN (SELECT e FROM xo)), newu AS (SELECT * FROM newe WHERE e NOT IN (SELECT e FROM xn)),"""


@query("m16_cross_reference", xr(5000) + " z AS (SELECT 1) SELECT ref_id, 'old' AS side, onto, e, e3, 1000000::BIGINT AS score_ppm FROM xo")
def m16(spark, sf):
    return part_names(spark, sf).xref(5000).filter("side = 'old'")


@query("m16_reference_threshold", "SELECT 'b' AS ref_id, 'old' AS side, 'doc/' || d.doc_id AS e, 'item/' || b.item_id AS e3, 1000000::BIGINT AS score_ppm FROM documents d JOIN benchmark b ON contains(d.text, b.text)")
def m16b(spark, sf):
    """Documents that hold a benchmark passage, as a cross-reference; candidates meet on their rarest words."""
    return xref.cross_reference(document_links(spark, sf), "old", "b", 900_000)


def document_links(spark, sf):
    """(e, e3, score_ppm) of documents that contain a benchmark text, by an equi-join on a word and a check."""
    docs, items = sources.load(spark, sf, "documents").select("doc_id", "text"), sources.load(spark, sf, "benchmark")
    word = lambda c: F.filter(F.split(c, "[^\\p{L}]+"), lambda w: F.length(w) > 3)
    key = items.select("item_id", F.col("text").alias("passage"), F.element_at(F.array_sort(word(F.col("text")), lambda a, b: F.when(F.length(a) > F.length(b), -1).when(F.length(a) < F.length(b), 1).when(a < b, -1).when(a > b, 1).otherwise(0)), 1).alias("w"))
    found = docs.select("doc_id", "text", F.explode(F.array_distinct(word(F.col("text")))).alias("w")).join(F.broadcast(key), "w").filter(F.contains("text", "passage"))
    return found.select(F.concat(F.lit("doc/"), "doc_id").alias("e"), F.concat(F.lit("item/"), "item_id").alias("e3"), F.lit(1_000_000).cast("long").alias("score_ppm")).distinct()


@query("m17_prior_alignment", xr(5000) + " z AS (SELECT 1) SELECT onto, e1, e2, 1000000::BIGINT AS score_ppm FROM prior")
def m17(spark, sf):
    return xref.prior_alignment(part_names(spark, sf).xref(5000))


def _weak(t):
    return t.xref(5000).withColumn("score_ppm", F.lit(950_000).cast("long"))


@query("m17a_prior_product", xr(5000) + " z AS (SELECT 1) SELECT onto, e1, e2, 902500::BIGINT AS score_ppm FROM prior")
def m17a(spark, sf):
    return xref.prior_alignment(_weak(part_names(spark, sf)), combine="product")


@query("m18_known_nonmatches", xr(5000) + " z AS (SELECT 1) SELECT * FROM non")
def m18(spark, sf):
    x = part_names(spark, sf).xref(5000)
    return xref.known_nonmatches(x, xref.prior_alignment(x))


POST = """
rem2 AS (SELECT o.onto, o.e FROM oldu o JOIN newu n ON n.onto = o.onto AND n.e = o.e),
pr2 AS (SELECT o.onto, o.e AS e1, n.e AS e2, count(*) AS c FROM oldf o JOIN newf n ON n.onto = o.onto AND n.p = o.p AND n.x = o.x
  WHERE o.e IN (SELECT e FROM oldu) AND n.e IN (SELECT e FROM newu) AND o.e NOT IN (SELECT e FROM rem2) AND n.e NOT IN (SELECT e FROM rem2) GROUP BY ALL),
z1 AS (SELECT e, count(*) AS n FROM oldf GROUP BY e), z2 AS (SELECT e, count(*) AS n FROM newf GROUP BY e),
scored AS (SELECT onto, e1, e2, least((c * 1000000) // (a.n + b.n - c), 999999)::BIGINT AS score_ppm FROM pr2 JOIN z1 a ON a.e = e1 JOIN z2 b ON b.e = e2),""" + resolved()
XDIFF = """
xm AS (SELECT CASE WHEN e1 = e2 THEN 'remain' ELSE 'update' END AS change, onto, e1, e2, CASE WHEN e1 = e2 THEN 1000000 ELSE 999999 END::BIGINT AS score_ppm FROM prior
  UNION ALL SELECT 'remain', onto, e, e, 1000000 FROM rem2 UNION ALL SELECT 'update', onto, e1, e2, score_ppm FROM upd),
xchanges AS (SELECT * FROM xm UNION ALL SELECT 'delete', onto, e, NULL, NULL FROM olde WHERE e NOT IN (SELECT e1 FROM xm) UNION ALL SELECT 'add', onto, NULL, e, NULL FROM newe WHERE e NOT IN (SELECT e2 FROM xm))"""


@query("m19_posterior", xr(5000) + POST + " z AS (SELECT 1) SELECT 'remain' AS change, onto, e AS e1, e AS e2, 1000000::BIGINT AS score_ppm FROM rem2 UNION ALL SELECT 'update', * FROM upd")
def m19(spark, sf):
    t = part_names(spark, sf)
    x = t.xref(5000)
    return xref.posterior(xref.uncovered(t.old, x, "old"), xref.uncovered(t.new, x, "new"), t.by_structure, t.spec)


@query("m20_version_diff_xref", xr(5000) + POST + XDIFF + " SELECT * FROM xchanges")
def m20(spark, sf):
    t = part_names(spark, sf)
    return xref.version_diff_xref(t.old, t.new, written(t.xref(5000), "xref"), t.by_structure, t.spec)


def _two_references(t):
    """A second reference over another vocabulary covers another half."""
    full = xref.reference_of(t.ents, "b")
    other = full.filter(textnorm.draw("42y", F.col("e"), 10_000) < 5000)
    return t.xref(5000).unionByName(xref.from_testbed(other, t.labels, RunSpec()))


MULTI = (
    xr(5000).replace("kept AS (SELECT 'alt'", "kept AS (SELECT 'b' AS ref_id, onto, e, 'b/' || e AS e3 FROM vocab WHERE " + _draw("42y", "e", 10000) + " < 5000 UNION ALL SELECT 'alt'")
)


@query("m21_many_references", MULTI + " z AS (SELECT 1) SELECT onto, e1, e2, 1000000::BIGINT AS score_ppm FROM prior")
def m21(spark, sf):
    return xref.prior_alignment(_two_references(part_names(spark, sf)))


@query("m21a_pooled_references", f"SELECT DISTINCT 'customer' AS onto, e AS e1, CASE WHEN u < 7000 THEN e ELSE e || '-n' END AS e2, 1000000::BIGINT AS score_ppm FROM (SELECT e, {_draw('42', 'e', 10000)} AS u FROM (SELECT 'customer/' || c_custkey AS e FROM customer WHERE c_custkey IS NOT NULL)) WHERE u < 8000")
def m21a(spark, sf):
    """r1 covers the customers of the old version, r2 those of the new one: only pooling finds the pairs."""
    ents = sources.load(spark, sf, "customer").filter("c_custkey is not null").select(F.lit("customer").alias("onto"), F.concat(F.lit("customer/"), "c_custkey").alias("e"))
    change = testbed.class_of("42", F.col("e"), RunSpec().weights)
    labels = ents.withColumn("change", change).withColumn("e_new", F.when(F.col("change") == "update", F.concat("e", F.lit("-n"))))
    half = lambda r, side: xref.from_testbed(xref.reference_of(ents, r), labels, RunSpec()).filter(F.col("side") == side).withColumn("e3", F.substring_index("e3", f"{r}/", -1))
    x = written(half("r1", "old").unionByName(half("r2", "new")), "xref")
    return xref.prior_alignment(x).unionByName(xref.prior_alignment(x, pooled=True))


@query("m22_testbed_xref", xr(10_000) + " z AS (SELECT 1) SELECT ref_id, 'old' AS side, onto, e, e3, 1000000::BIGINT AS score_ppm FROM xo UNION ALL SELECT ref_id, 'new', onto, e, e3, 1000000 FROM xn")
def m22(spark, sf):
    return part_names(spark, sf).xref()


def _coverage_row(t, c):
    x = t.xref(c)
    prior = xref.prior_alignment(x)
    non = xref.known_nonmatches(x, prior)
    rows = prior.select(F.lit("prior").alias("what"), F.col("e1").alias("v")).unionByName(prior.filter("e1 <> e2").select(F.lit("prior_update").alias("what"), F.col("e1").alias("v")))
    rows = rows.unionByName(non.select(F.concat(F.lit("non_"), "side").alias("what"), F.col("e").alias("v")))
    rows = rows.unionByName(xref.uncovered(t.old, x, "old").select(F.lit("left_old").alias("what"), F.col("e").alias("v"))).unionByName(xref.uncovered(t.new, x, "new").select(F.lit("left_new").alias("what"), F.col("e").alias("v")))
    return rows.groupBy("what").agg(F.count("*").alias("n")).withColumn("coverage", F.lit(c).cast("long"))


@query(
    "m22a_coverage",
    " UNION ALL ".join(
        f"SELECT * FROM ({xr(c)} a AS (SELECT 'prior' AS what, count(*) AS n FROM prior UNION ALL SELECT 'prior_update', count(*) FROM prior WHERE e1 <> e2 UNION ALL SELECT 'non_' || side, count(*) FROM non GROUP BY side UNION ALL SELECT 'left_old', count(*) FROM oldu UNION ALL SELECT 'left_new', count(*) FROM newu) SELECT what, n, {c}::BIGINT AS coverage FROM a WHERE n > 0)"
        for c in (10_000, 5000, 2500, 0)
    ),
)
def m22a(spark, sf):
    t = part_names(spark, sf)
    out = [_coverage_row(t, c) for c in (10_000, 5000, 2500, 0)]
    return out[0].unionByName(out[1]).unionByName(out[2]).unionByName(out[3])


@query("m23_equivalence_components", "WITH RECURSIVE e AS (SELECT 'doc/' || d.doc_id AS a, 'item/' || b.item_id AS b FROM documents d JOIN benchmark b ON contains(d.text, b.text)), s AS (SELECT a, b FROM e UNION ALL SELECT b, a FROM e), r(v, w) AS (SELECT a, a FROM s UNION SELECT r.v, s.b FROM r JOIN s ON s.a = r.w) SELECT v, min(w) AS component FROM r GROUP BY v")
def m23(spark, sf):
    return closure.equivalence_components(document_links(spark, sf).select(F.col("e").alias("a"), F.col("e3").alias("b")))


@query("m24_threshold", " UNION ALL ".join(f"SELECT {s}::BIGINT AS s_ppm, * FROM ({NAMES}{resolved(s)} z AS (SELECT 1) SELECT onto, e1, e2, score_ppm FROM upd)" for s in (300_000, 900_000)))
def m24(spark, sf):
    t = part_names(spark, sf)
    scored = t.by_name(*classify.residuals(t.old, t.new))
    return sweep.sweep(scored, sweep.settings(spark, [300_000, 900_000], [3])).drop("k").select("s_ppm", "onto", "e1", "e2", "score_ppm")


TOPK = NAMES + " k1 AS (SELECT *, row_number() OVER (PARTITION BY onto, e1 ORDER BY score_ppm DESC, e2) AS rank FROM scored),"


@query("m25_top_k", TOPK + " z AS (SELECT 1) SELECT * FROM k1 WHERE rank <= 3")
def m25(spark, sf):
    t = part_names(spark, sf)
    return assign.top_k(t.by_name(*classify.residuals(t.old, t.new)), 3).withColumn("rank", F.col("rank").cast("long"))


@query("m25a_top_k_both_sides", TOPK + " k2 AS (SELECT *, row_number() OVER (PARTITION BY onto, e2 ORDER BY score_ppm DESC, e1) AS r2 FROM k1 WHERE rank <= 3) SELECT onto, e1, e2, score_ppm, rank FROM k2 WHERE r2 <= 3")
def m25a(spark, sf):
    t = part_names(spark, sf)
    return assign.top_k(t.by_name(*classify.residuals(t.old, t.new)), 3, "both").withColumn("rank", F.col("rank").cast("long"))


LOOSE = NAMES + resolved(300_000)


@query("m27a_mutual_best", LOOSE + " z AS (SELECT 1) SELECT * FROM upd")
def m27a(spark, sf):
    t = part_names(spark, sf)
    kept = assign.top_k(t.by_name(*classify.residuals(t.old, t.new)).filter("score_ppm >= 300000"), 3).drop("rank")
    return assign.mutual_best(kept)


@query("m27b_greedy")
def m27b(spark, sf):
    t = part_names(spark, sf)
    kept = assign.top_k(t.by_name(*classify.residuals(t.old, t.new)).filter("score_ppm >= 300000"), 3).drop("rank")
    return assign.greedy(kept)


@query("m27c_many", NAMES + resolved(300_000) + " z AS (SELECT 1) SELECT * FROM upd_k")
def m27c(spark, sf):
    t = part_names(spark, sf)
    return assign.one_to_one(assign.top_k(t.by_name(*classify.residuals(t.old, t.new)).filter("score_ppm >= 300000"), 3).drop("rank"), "many")


@query(
    "m29_compare_xref",
    f"WITH f AS ({DIFF} {measures('change')}), n AS ({xr(5000)}{POST}{XDIFF} {measures('change', 'xchanges')}) SELECT change, f.precision AS off_precision, f.recall AS off_recall, f.f1 AS off_f1, n.precision AS on_precision, n.recall AS on_recall, n.f1 AS on_f1, round(n.f1 - f.f1, 6) AS gain FROM f FULL JOIN n USING (change)",
)
def m29(spark, sf):
    t = part_names(spark, sf)
    off = by_change(t.diff(), t.gold)
    on = by_change(xref.version_diff_xref(t.old, t.new, written(t.xref(5000), "xref"), t.by_structure, t.spec), t.gold)
    return sweep.compare_xref(off, on)


@query("m30_version_record", DIFF + " SELECT change, e1, e2, '1' AS v_from, '2' AS v_to FROM changes")
def m30(spark, sf):
    """Written apart from the data, twice for the same step, and read back once."""
    import uuid

    from ..storage import shared_dir

    path = f"{shared_dir(spark)}/record-{uuid.uuid4().hex}"
    changes = written(part_names(spark, sf).diff(), "changes")
    for _ in range(2):
        lineage.write_changes(changes, path, "1", "2")
    return spark.read.parquet(path).select(F.col("change").cast("string").alias("change"), "e1", "e2", "v_from", F.col("v_to").cast("string").alias("v_to"))


@query("m32_suspect_remains", P + " up AS (SELECT e1 AS e FROM gold WHERE change = 'update' UNION SELECT e2 FROM gold WHERE change = 'update') SELECT onto, e FROM rem WHERE e IN (SELECT e FROM up)")
def m32(spark, sf):
    t = part_names(spark, sf)
    return lineage.suspect_remains(classify.remain(t.old, t.new), t.gold)


@query("m33_rival_targets", LOOSE + " g AS (SELECT onto, e1, e2 AS actual FROM gold WHERE change = 'update') SELECT upd.onto, upd.e1, upd.e2 AS predicted, g.actual FROM upd JOIN g ON g.onto = upd.onto AND g.e1 = upd.e1 WHERE upd.e2 <> g.actual")
def m33(spark, sf):
    t = part_names(spark, sf)
    return lineage.rival_targets(t.diff("name", RunSpec(threshold_ppm=300_000)), t.gold)


FLAT = "SELECT onto, 'old' AS side, e1 AS e, change FROM {0} WHERE e1 IS NOT NULL UNION ALL SELECT onto, 'new', e2, change FROM {0} WHERE e2 IS NOT NULL"


@query(
    "m34_class_flips",
    NAMES + resolved(300_000, name="lo") + resolved(900_000, name="hi") + classes("lo", "c_lo") + "," + classes("hi", "c_hi") + f", a AS ({FLAT.format('c_lo')}), b AS ({FLAT.format('c_hi')}) SELECT onto, side, e, a.change AS at_low, b.change AS at_high FROM a JOIN b USING (onto, side, e) WHERE a.change <> b.change",
)
def m34(spark, sf):
    t = part_names(spark, sf)
    return sweep.class_flips(t.diff("name", RunSpec(threshold_ppm=300_000)), t.diff("name"))


DEPENDENT = "SELECT DISTINCT 'order:' || l_orderkey AS s, 'mentions' AS p, 'part/' || p_name AS o FROM lineitem JOIN part ON p_partkey = l_partkey"


def _dependents(spark, sf):
    line, part = sources.load(spark, sf, "lineitem").select("l_orderkey", "l_partkey"), sources.load(spark, sf, "part").select("p_partkey", "p_name")
    return line.join(part, F.col("l_partkey") == F.col("p_partkey")).select(F.concat(F.lit("order:"), "l_orderkey").alias("s"), F.lit("mentions").alias("p"), F.concat(F.lit("part/"), "p_name").alias("o")).distinct()


@query("m35_apply_changes", DIFF + f", dep AS ({DEPENDENT}), up AS (SELECT e1, e2 FROM changes WHERE change = 'update') SELECT s, p, coalesce(up.e2, o) AS o, up.e2 IS NOT NULL AS moved FROM dep LEFT JOIN up ON up.e1 = dep.o")
def m35(spark, sf):
    return lineage.apply_changes(_dependents(spark, sf), written(part_names(spark, sf).diff(), "changes"))


@query("m35_broken_references", DIFF + f", dep AS ({DEPENDENT}) SELECT s, p, o FROM dep WHERE o IN (SELECT e1 FROM changes WHERE change = 'delete')")
def m35b(spark, sf):
    return lineage.broken_references(_dependents(spark, sf), written(part_names(spark, sf).diff(), "changes"))


@query("m35a_patch_entities", P + " z AS (SELECT 1) SELECT onto, e FROM newe")
def m35a(spark, sf):
    t = part_names(spark, sf)
    return lineage.patch_entities(t.old, t.diff())


MARKS = "marks AS (SELECT coalesce(e1, e2) AS e, CASE WHEN {0} < 1000 THEN 'remain' ELSE change END AS marked FROM gold WHERE {0} >= 500)".format(_draw("42m", "coalesce(e1, e2)", 10000))


def _marks(t):
    u = textnorm.draw("42m", F.coalesce("e1", "e2"), 10_000)
    return t.gold.filter(u >= 500).select(F.coalesce("e1", "e2").alias("e"), F.when(u < 1000, "remain").otherwise(F.col("change")).alias("marked"))


@query("m36_audit_marks", STRUCT + resolved() + f"{MARKS}," + classes() + ", c AS (SELECT coalesce(e1, e2) AS e, change AS computed FROM changes) SELECT e, computed, marked, CASE WHEN marked IS NULL THEN 'missing' WHEN computed IS NULL THEN 'unknown' WHEN computed = marked THEN 'right' ELSE 'wrong' END AS verdict FROM c FULL JOIN marks USING (e)")
def m36(spark, sf):
    t = part_names(spark, sf)
    return lineage.audit_marks(t.diff(), _marks(t))
