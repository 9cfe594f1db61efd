"""Set joins against brute force, long token sets, and the behaviour of the workloads."""

import random

from pyspark.sql import functions as F

from tests.conftest import SF
from versiondelta import assign, candidates, registry
from versiondelta.queries.workload import Large, document_sets


def sets_of(spark, sets):
    return spark.createDataFrame([("o", f"e{i:03d}", sorted(s)) for i, s in enumerate(sets)], "onto string, e string, t array<string>")


def test_similar_sets_are_those_of_brute_force(spark):
    rng = random.Random(2)
    base = [{f"w{rng.randrange(40)}" for _ in range(rng.randint(1, 30))} for _ in range(12)]
    near = lambda s: {w for w in s if rng.random() > 0.15} | {f"w{rng.randrange(40)}" for _ in range(rng.randint(0, 2))}
    x, y = [*base, *base[:3], set()], [near(b) for b in base for _ in range(3)] + base[:4] + [set()]
    for least in (1, 300_000, 800_000, 1_000_000):
        want = set()
        for i, a in enumerate(x):
            for j, b in enumerate(y):
                score = min(len(a & b) * 1_000_000 // max(1, len(a | b)), 999_999)
                if a and b and score >= least:
                    want.add((f"e{i:03d}", f"e{j:03d}", score))
        got = {(r.e1, r.e2, r.score_ppm) for r in candidates.similar_sets(sets_of(spark, x), sets_of(spark, y), least).collect()}
        assert got == want
        best = {(r.e1, r.e2) for r in assign.top_k(candidates.similar_sets(sets_of(spark, x), sets_of(spark, y), least, 2), 2).collect()}
        assert best == {(r.e1, r.e2) for r in assign.top_k(spark.createDataFrame([("o", *w) for w in want] or [], "onto string, e1 string, e2 string, score_ppm long"), 2).collect()}


def test_sets_of_many_thousand_tokens(spark):
    long = {f"w{i}" for i in range(5000)}
    other = (long - {f"w{i}" for i in range(200)}) | {"x"}
    got = candidates.similar_sets(sets_of(spark, [long]), sets_of(spark, [other]), 900_000).first()
    assert got.score_ppm == 4800 * 1_000_000 // 5001
    names = lambda s: spark.createDataFrame([("e", " ".join(sorted(s)))], "e string, name string")
    assert candidates.prefix_filter(names(long), names(other), 900_000).count() == 1


def test_greedy_resolution_of_documents(spark):
    x = Large(document_sets(spark, SF))
    pairs = assign.top_k(x.scored(500_000, 3), 3).drop("rank")
    want, used = set(), set()
    for s, a, b in sorted((-r.score_ppm, r.e1, r.e2) for r in pairs.collect()):
        if ("o", a) not in used and ("n", b) not in used:
            used |= {("o", a), ("n", b)}
            want.add((a, b))
    assert {(r.e1, r.e2) for r in assign.greedy(pairs).collect()} == want and want


def test_sub_measures_follow_the_reported_order(spark):
    rows = {r.change: r.f1 for r in registry.queries()["w04_submeasures"](spark, SF).filter("track is null").collect()}
    assert rows["remain"] == 1.0 and rows["remain"] > max(rows["add"], rows["delete"]) and min(rows["add"], rows["delete"]) > rows["update"]


def test_cross_references_raise_update(spark):
    gain = registry.queries()["q15_xref_gain"](spark, SF).first()
    assert gain.d_f1 > 0 and gain.d_recall >= 0


def test_sweep_moves_update_against_add_and_delete(spark):
    rows = sorted((r.s_ppm, r.update, r.add, r["delete"], r.remain) for r in registry.queries()["w07_sweep_documents"](spark, SF).filter(F.col("k") == 3).collect())
    for low, high in zip(rows, rows[1:]):
        assert low[1] >= high[1] and low[2] <= high[2] and low[3] <= high[3] and low[4] == high[4]
    assert rows[0][1] > rows[-1][1]


def test_similar_sets_shuffles_short_keys(spark, monkeypatch):
    kept = {}

    def seen(df, label, put=candidates.written):
        kept[label] = put(df, label)
        return kept[label]

    monkeypatch.setattr(candidates, "written", seen)
    got = candidates.similar_sets(sets_of(spark, [["a", "b"], ["c"]]), sets_of(spark, [["b", "a"], ["d"]]), 900_000).collect()
    assert len(got) == 1 and dict(kept["sets"].dtypes)["key"] == "binary"


def test_similar_sets_meet_in_blocks_and_shuffle_no_candidate(spark):
    rng = random.Random(5)
    base = [{f"w{int(60 * rng.random() ** 2)}" for _ in range(rng.randint(1, 40))} for _ in range(40)]
    x, y = base, [{w for w in s if rng.random() > 0.15} for s in base for _ in range(2)]
    for least in (200_000, 500_000, 900_000):
        want = {(f"e{i:03d}", f"e{j:03d}", min(len(a & b) * 1_000_000 // len(a | b), 999_999)) for i, a in enumerate(x) for j, b in enumerate(y) if a & b}
        want = {w for w in want if w[2] >= least}
        for block, most in ((1 << 20, 1 << 16), (30, 5), (30, 0)):
            found = candidates.similar_sets(sets_of(spark, x), sets_of(spark, y), least, block=block, most=most)
            assert {(r.e1, r.e2, r.score_ppm) for r in found.collect()} == want and want
            best = {(r.e1, r.e2) for r in assign.top_k(candidates.similar_sets(sets_of(spark, x), sets_of(spark, y), least, 2, block, most), 2).collect()}
            assert best == {(r.e1, r.e2) for r in assign.top_k(spark.createDataFrame([("o", *w) for w in want], "onto string, e1 string, e2 string, score_ppm long"), 2).collect()}
    plan = found._jdf.queryExecution().executedPlan().toString()
    assert "CartesianProduct" in plan and "t1" not in plan


def test_residuals_of_sets_shuffle_identifiers_and_keep_odd_rows(spark):
    from versiondelta import classify

    make = lambda ids: spark.createDataFrame([("o", i, [f"w{i}"]) for i in ids], "onto string, e string, t array<string>")
    ids = [f"e{i}" for i in range(300)]
    old, new = make([*ids[:200], ids[0], ids[50], ids[50], None, None]), make([*ids[100:], None])
    got = classify.residuals(old, new)
    for rows, want in zip(got, ([*ids[:100], ids[0], ids[50], ids[50], None, None], [*ids[200:], None])):
        assert sorted(str(r.e) for r in rows.collect()) == sorted(map(str, want))
    assert "getbit" in got[0]._jdf.queryExecution().optimizedPlan().toString() and "LeftAnti" not in got[0]._jdf.queryExecution().optimizedPlan().toString()


def test_orders_have_the_facts_of_their_triples(spark, tmp_path):
    import pandas as pd

    from tests.test_whole_jobs import tables
    from versiondelta import sources
    from versiondelta.queries.workload import order_sets

    o, li = (pd.read_parquet(f"{SF}/{t}.parquet").head(300) for t in ("orders", "lineitem"))
    path = tables(tmp_path, orders=pd.concat([o, o.head(5), o.tail(3).assign(o_custkey=pd.array([None] * 3, "Int64"))]), lineitem=pd.concat([li, li.head(20), li.tail(4).assign(l_partkey=pd.array([None] * 4, "Int64"))]))
    want = sources.order_triples(spark, path).groupBy("s").agg(F.sort_array(F.collect_list(F.concat_ws(" ", "p", "o"))).alias("t")).collect()
    got = order_sets(spark, path)
    assert sorted((r.s, r.t) for r in want) == sorted((r.e, sorted(r.t)) for r in got.collect())
    assert got._jdf.queryExecution().optimizedPlan().toString().count("Aggregate") == 1
