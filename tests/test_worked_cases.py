"""Worked cases, laws and edge cases of the comparison."""

import itertools
import random

import pytest
from hypothesis import given, settings
from hypothesis import strategies as st
from pyspark.sql import functions as F

from versiondelta import assign, baselines, candidates, classify, closure, laws, lineage, metrics, similarity, sources, sweep, testbed, textnorm, xref
from versiondelta.queries.base import Track, part_names
from versiondelta.spec import RunSpec

ENT = "onto string, e string, name string"
PAIR = "onto string, e1 string, e2 string, score_ppm long"
CH = "change string, onto string, e1 string, e2 string"


def ents(spark, *names):
    return spark.createDataFrame([("o", n, n) for n in names], ENT)


def diff(spark, old, new, pairs, **spec):
    given_ = spark.createDataFrame([("o", *p) for p in pairs], PAIR)
    rows = classify.version_diff(ents(spark, *old), ents(spark, *new), lambda a, b: given_, RunSpec(**spec)).collect()
    return {(r.change, r.e1, r.e2) for r in rows}


def test_threshold_case(spark):
    pair = [("SubjectArea", "Topic", 920_000)]
    assert diff(spark, ["SubjectArea"], ["Topic"], pair) == {("update", "SubjectArea", "Topic")}
    assert diff(spark, ["SubjectArea"], ["Topic"], pair, threshold_ppm=950_000) == {("delete", "SubjectArea", None), ("add", None, "Topic")}


def test_boundary(spark):
    assert diff(spark, ["a"], ["b"], [("a", "b", 900_000)]) == {("update", "a", "b")}
    assert diff(spark, ["a"], ["b"], [("a", "b", 999_999)], threshold_ppm=1_000_000) == {("delete", "a", None), ("add", None, "b")}
    assert diff(spark, ["a"], ["a"], []) == {("remain", "a", "a")}


def test_rename_chain(spark):
    old, new = ents(spark, "hasAuthor", "writtenBy"), ents(spark, "writtenBy", "isWrittenBy")
    truth = spark.createDataFrame([("update", "o", "hasAuthor", "writtenBy"), ("update", "o", "writtenBy", "isWrittenBy")], CH)
    t = Track(spark, "", "partname")
    found = classify.version_diff(old, new, t.by_name)
    assert {(r.change, r.e1, r.e2) for r in found.collect()} == {("remain", "writtenBy", "writtenBy"), ("delete", "hasAuthor", None), ("add", None, "isWrittenBy")}
    assert laws.count_law(found, old, new).first().defect == 0
    assert [r.e for r in lineage.suspect_remains(found, truth).collect()] == ["writtenBy"]
    update = metrics.by_change(found, truth).filter("change = 'update'").first()
    assert (update.pred, update.gold, update.hit, update.precision, update.recall, update.f1) == (0, 2, 0, None, 0.0, 0.0)
    assert [tuple(r)[1:] for r in lineage.rename_chains(truth).collect()] == [("hasAuthor", "writtenBy", "isWrittenBy")]


def test_entity_level_is_more_lenient(spark):
    pred = spark.createDataFrame([("update", "o", "ConferenceChair", "Chair")], CH)
    truth = spark.createDataFrame([("update", "o", "ConferenceChair", "General_Chair"), ("update", "o", "Chairman", "Chair")], CH)
    assert metrics.by_change(pred, truth).first().hit == 0
    assert metrics.entity_level(pred, truth).first().hit == 1


def test_empty_measures(spark):
    none = spark.createDataFrame([], CH)
    one = spark.createDataFrame([("add", "o", None, "x")], CH)
    m = metrics.by_change(none, one).first()
    assert (m.precision, m.recall, m.f1) == (None, 0.0, 0.0)
    m = metrics.by_change(one, none).first()
    assert (m.precision, m.recall, m.f1) == (0.0, None, 0.0)
    assert metrics.by_change(none, none).count() == 0


def test_many_to_many_defect(spark):
    pairs = [(a, b, 950_000) for a in "ab" for b in "xy"]
    given_ = spark.createDataFrame([("o", *p) for p in pairs], PAIR)
    old, new = ents(spark, "a", "b"), ents(spark, "x", "y")
    found = classify.version_diff(old, new, lambda a, b: given_, RunSpec(how="many"))
    assert laws.count_law(found, old, new).first().defect == -4 == laws.many_defect(given_).first().defect


XR = "ref_id string, side string, onto string, e string, e3 string, score_ppm long"


def refs(spark, *rows):
    return spark.createDataFrame([(r, s, "o", e, e3, 1_000_000) for r, s, e, e3 in rows], XR)


def test_xref_toy(spark):
    x = refs(spark, ("r", "old", "a", "x"), ("r", "old", "b", "y"), ("r", "new", "a2", "x"), ("r", "new", "c", "z"))
    old, new = ents(spark, "a", "b", "d"), ents(spark, "a2", "c", "d", "f")
    nothing = spark.createDataFrame([], PAIR)
    found = xref.version_diff_xref(old, new, x, lambda a, b: nothing)
    assert {(r.change, r.e1, r.e2) for r in found.collect()} == {("update", "a", "a2"), ("remain", "d", "d"), ("delete", "b", None), ("add", None, "c"), ("add", None, "f")}
    assert laws.count_law(found, old, new).first().defect == 0
    assert {(r.side, r.e) for r in xref.known_nonmatches(x, xref.prior_alignment(x)).collect()} == {("old", "b"), ("new", "c")}


def test_xref_multi_and_pooled(spark):
    x = refs(spark, ("r1", "old", "a", "x"), ("r2", "new", "a2", "x"))
    assert xref.prior_alignment(x).count() == 0
    assert [(r.e1, r.e2) for r in xref.prior_alignment(x, pooled=True).collect()] == [("a", "a2")]


def test_xref_nonfunctional(spark):
    x = refs(spark, *[("r", s, e, "x") for s in ("old", "new") for e in "ab"])
    prior = xref.prior_alignment(x)
    assert prior.count() == 4 and xref.prior_alignment(x, functional=True).count() == 0
    assert {(r.e1, r.e2) for r in xref.one_to_one_prior(prior).collect()} == {("a", "a"), ("b", "b")}


def test_xref_match_wins_over_nonmatch(spark):
    x = refs(spark, ("r1", "old", "a", "x"), ("r1", "new", "a", "x"), ("r2", "old", "a", "q"))
    assert xref.known_nonmatches(x, xref.prior_alignment(x)).count() == 0


def labels(spark, *rows):
    return spark.createDataFrame([("o", *r) for r in rows], "onto string, e string, change string, e_new string")


def triples(spark, *rows):
    return spark.createDataFrame([("o", *r, True) for r in rows], "onto string, s string, p string, o string, o_is_iri boolean")


def test_delete_and_rename(spark):
    t, lab = triples(spark, ("u", "p", "d"), ("u", "p", "k")), labels(spark, ("u", "update", "u2"), ("d", "delete", None), ("k", "remain", None), ("p", "remain", None))
    got = lambda mode: {(r.s, r.p, r.o) for r in testbed.build_new(t, lab, mode).collect()}
    assert got("replace") == {("u2", "p", "k")}
    assert got("literal") == {("u", "p", "k"), ("u2", "p", "k"), ("u2", "p", "d")}


def test_swap_renames_once(spark):
    t, lab = triples(spark, ("a", "p", "b")), labels(spark, ("a", "update", "b"), ("b", "update", "a"))
    assert {(r.s, r.o) for r in testbed.build_new(t, lab).collect()} == {("b", "a")}


def test_orphan_survives_by_declaration(spark):
    t = triples(spark, ("a", "p", "b"), ("a", "type", "class"), ("b", "type", "class"))
    left = testbed.build_old(t, labels(spark, ("a", "remain", None), ("b", "add", None)))
    assert {r.s for r in left.collect()} == {"a"}


def test_collision_policies(spark):
    e = spark.createDataFrame([("o", "part/small x", "name", "small x"), ("o", "part/little x", "name", "little x")], "onto string, e string, kind string, name string")
    spec = RunSpec(weights=(0, 10_000, 0, 0))
    redrawn = testbed.labelled(e, testbed.synonyms_from_names(e), spec)
    assert redrawn.filter("change = 'update'").count() == 0
    allowed = testbed.labelled(e, testbed.synonyms_from_names(e), RunSpec(weights=(0, 10_000, 0, 0), collision="allow"))
    assert [r.e_new for r in allowed.filter("change = 'update'").collect()] == ["part/little x"]


def test_reference_numbers(spark, sf):
    t = part_names(spark, sf)
    assert {r.change: r["count"] for r in t.gold.groupBy("change").count().collect()} == {"remain": 49, "update": 7, "add": 3, "delete": 3}
    assert (t.old.count(), t.new.count()) == (59, 59)
    assert t.diff("name").filter("change = 'update'").count() == 0
    scored = t.by_structure(*classify.residuals(t.old, t.new)).filter("score_ppm >= 900000")
    assert scored.count() == 7


def test_classes_partition_both_versions(spark, sf):
    t = part_names(spark, sf)
    found = t.diff("name", RunSpec(threshold_ppm=300_000))
    assert sorted(r.e1 for r in found.filter("e1 is not null").collect()) == sorted(r.e for r in t.old.collect())
    assert sorted(r.e2 for r in found.filter("e2 is not null").collect()) == sorted(r.e for r in t.new.collect())
    assert {r.e for r in lineage.patch_entities(t.old, found).collect()} == {r.e for r in t.new.collect()}


def python_greedy(pairs):
    left, out = sorted(pairs, key=lambda p: (-p[2], p[0], p[1])), set()
    while left:
        a, b, _ = left[0]
        out.add((a, b))
        left = [p for p in left if p[0] != a and p[1] != b]
    return out


def test_greedy_is_global_greedy(spark):
    rng = random.Random(7)
    pairs = [(f"a{i}", f"b{j}", rng.choice([600_000, 700_000, 800_000, 900_000])) for i in range(6) for j in range(6) if rng.random() < 0.6]
    df = spark.createDataFrame([("o", *p) for p in pairs], PAIR)
    assert {(r.e1, r.e2) for r in assign.greedy(df).collect()} == python_greedy(pairs)


@settings(max_examples=200, deadline=None)
@given(st.lists(st.tuples(st.integers(0, 5), st.integers(0, 5), st.integers(1, 9)), max_size=20, unique_by=lambda p: p[:2]), st.integers(1, 9), st.integers(1, 9))
def test_matching_is_nested_in_threshold(pairs, s, t):
    low, high = min(s, t), max(s, t)
    assert python_greedy([p for p in pairs if p[2] >= high]) <= python_greedy([p for p in pairs if p[2] >= low])


def test_sweep_laws(spark, sf):
    t = part_names(spark, sf)
    scored = t.by_name(*classify.residuals(t.old, t.new))
    params = sweep.settings(spark, [300_000, 600_000, 900_000], [1, 3])
    rows = {(r.s_ppm, r.k): r for r in sweep.sweep_counts(sweep.sweep(scored, params), params, classify.remain(t.old, t.new), t.old, t.new, t.gold).collect()}
    for k in (1, 3):
        a, b, c = (rows[s, k] for s in (300_000, 600_000, 900_000))
        assert a["update"] >= b["update"] >= c["update"] and a["add"] <= b["add"] <= c["add"] and a["remain"] == c["remain"]


def test_hashing_recall_and_prefix_exactness(spark, sf):
    from versiondelta.queries.scoring import vectors

    old, new = vectors(spark, sf)
    found = candidates.vector_hashing(old, new).filter(similarity.cosine(F.col("a"), F.col("b")) >= 0.9).select("e1", "e2").collect()
    assert len({r.e1 for r in found if r.e1 == r.e2}) >= 0.9 * old.count()
    t = part_names(spark, sf)
    all_pairs = candidates.brute_force(t.old, t.new).filter(similarity.token_jaccard(F.col("a"), F.col("b")) >= 500_000).select("e1", "e2")
    kept = candidates.prefix_filter(t.old, t.new, 500_000).filter(similarity.token_jaccard(F.col("a"), F.col("b")) >= 500_000).select("e1", "e2")
    assert set(all_pairs.collect()) == set(kept.collect())
    hashed = candidates.minhash(t.old, t.new).select("e1", "e2").collect()
    exact = set(candidates.brute_force(t.old, t.new).filter("a = b").select("e1", "e2").collect())
    assert exact <= set(hashed)


def test_brute_force_refuses(spark, sf):
    t = part_names(spark, sf)
    with pytest.raises(ValueError):
        candidates.brute_force(t.old, t.new, most_pairs=10)


def test_components_chain(spark):
    edges = spark.createDataFrame([(f"v{i:03}", f"v{i + 1:03}") for i in range(60)] + [("x", "y")], "a string, b string")
    got = {r.v: r.component for r in closure.equivalence_components(edges).collect()}
    assert set(got[f"v{i:03}"] for i in range(61)) == {"v000"} and got["y"] == "x"


def test_precision_directions(spark):
    rows = spark.createDataFrame([(4, 5, 2, 2), (4, 5, 2, 1), (4, 8, 2, 1)], "hit long, pred long, dp long, dh long")
    c = [F.col(x) for x in ("hit", "pred", "dp", "dh")]
    assert [r.d for r in rows.select(laws.precision_direction(*c).alias("d")).collect()] == ["up", "down", "unchanged"]


def test_names(spark):
    rows = spark.createDataFrame([("inlineName",), ("inline_name",), ("Inline Name",), ("",), (None,)], "name string")
    assert [r.n for r in rows.select(textnorm.normalise(F.col("name")).alias("n")).collect()] == ["inline name"] * 3 + ["", None]
    assert [r.n for r in rows.select(F.size(textnorm.tokens(F.col("name"))).alias("n")).collect()][:4] == [2, 2, 2, 0]


def test_convention_pinned(spark):
    got = classify.convention_updates(ents(spark, "inlineName"), ents(spark, "inline_name"), 999_000).first()
    assert (got.e1, got.e2, got.score_ppm) == ("inlineName", "inline_name", 999_000)


def test_jaro_winkler():
    assert similarity.jaro_winkler_score("MARTHA", "MARHTA") == pytest.approx(0.9611, abs=1e-4)
    assert similarity.jaro_winkler_score("DWAYNE", "DUANE") == pytest.approx(0.84, abs=1e-4)
    assert similarity.jaro_winkler_score("abc", "xyz") == 0


def test_spec_is_checked():
    for bad in (dict(threshold_ppm=-1), dict(k=0), dict(how="best"), dict(weights=(1, 2, 3, 4)), dict(collision="no"), dict(coverage=-1)):
        with pytest.raises(ValueError):
            RunSpec(**bad)


def test_audit_and_logs(spark):
    changes = spark.createDataFrame([("remain", "o", "a", "a"), ("add", "o", None, "b"), ("delete", "o", "c", None)], CH)
    marks = spark.createDataFrame([("a", "remain"), ("b", "remain"), ("z", "add")], "e string, marked string")
    assert {r.e: r.verdict for r in lineage.audit_marks(changes, marks).collect()} == {"a": "right", "b": "wrong", "c": "missing", "z": "unknown"}
    log = spark.createDataFrame([(1, "a", "add"), (2, "a", "delete"), (3, "b", "add")], "seq long, e string, op string")
    assert {r.e: r.op for r in baselines.by_log(log).collect()} == {"a": "delete", "b": "add"}


def test_plans(spark, sf):
    """No cartesian product, no Python in the exact diff and the structural diff's plans."""
    t = part_names(spark, sf)
    plan = lambda d: d._jdf.queryExecution().executedPlan().toString()
    for df in (classify.exact_diff(t.old, t.new), t.diff()):
        assert "CartesianProduct" not in plan(df) and "Python" not in plan(df)
    scan = plan(sources.load(spark, sf, "part").filter("p_size > 25").select("p_partkey"))
    assert "PushedFilters: [IsNotNull(p_size), GreaterThan(p_size,25)]" in scan and "p_name" not in scan
