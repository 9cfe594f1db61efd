"""Jobs run over whole inputs: cases that a cap, a slice or a narrower rule would lose."""

import os
from collections import defaultdict

from tests.conftest import SF, duck
from versiondelta import registry
from versiondelta.queries.workload import Medium


def tables(path, **frames):
    """A folder of the smallest tables, some of them replaced."""
    for f in os.listdir(SF):
        if f[:-8] not in frames:
            os.symlink(f"{SF}/{f}", path / f)
    for name, frame in frames.items():
        frame.to_parquet(path / f"{name}.parquet")
    return str(path)


def test_medium_track_pairs_entities_of_frequent_values(spark, tmp_path):
    import pandas as pd

    n = range(1000)
    part = pd.DataFrame({"p_partkey": n, "p_name": [f"n{i % 3}" for i in n], "p_brand": [f"b{i // 3 % 3}" for i in n], "p_type": [f"t{i // 9 % 3}" for i in n], "p_size": [i // 27 % 3 for i in n], "p_retailprice": [float(i // 81 % 3) for i in n]})
    part["p_size"] = part.p_size.astype("int32")
    m = Medium(spark, tables(tmp_path, part=part))
    facts = defaultdict(set)
    for r in m.facts.filter("onto = 'part'").collect():
        facts[r.e].add((r.p, r.o))
    gold = m.gold.filter("onto = 'part'").collect()
    old = {r.e1: facts[r.e1] for r in gold if r.change in ("update", "delete")}
    new = {r.e2: facts[r.e1 or r.e2] for r in gold if r.change in ("update", "add")}
    count = lambda side: min(sum(f in s for s in side.values()) for f in set().union(*side.values()))
    assert count(old) > 50 and count(new) > 50
    scored = [(a, b, min(len(x & y) * 1_000_000 // len(x | y), 999_999)) for a, x in old.items() for b, y in new.items()]
    best = defaultdict(list)
    for a, b, s in scored:
        if s >= 900_000:
            best[a].append((-s, b))
    kept = [(a, b, s) for a, r in best.items() for s, b in sorted(r)[:3]]
    first1, first2 = {}, {}
    for a, b, s in sorted(kept, key=lambda p: (p[2], p[1])):
        first1.setdefault(a, b)
    for a, b, s in sorted(kept, key=lambda p: (p[2], p[0])):
        first2.setdefault(b, a)
    want = {(a, b) for a, b, _ in kept if first1[a] == b and first2[b] == a}
    assert len(want) > 20
    got = m.diff().filter("onto = 'part' and change = 'update'").collect()
    assert {(r.e1, r.e2) for r in got} == want


def test_domain_range_gate_meets_all_customers(spark, sf):
    rows = duck(sf).sql("SELECT c_custkey, c_mktsegment, n_regionkey FROM customer JOIN nation ON n_nationkey = c_nationkey").fetchall()
    want = {(a[0], b[0]) for a in rows for b in rows if a[0] < b[0] and a[1:] == b[1:]}
    got = [tuple(r) for r in registry.queries()["s11_domain_range_gate"](spark, sf).collect()]
    assert len(got) == len(set(got)) and set(got) == want


def test_components_of_all_events(spark, tmp_path):
    import pandas as pd

    n = range(600)
    events = pd.DataFrame({"event_id": n, "user_id": [i // 2 for i in n], "event_type": [f"k{i // 40}_{(i % 40 + 1) // 2}" for i in n]})
    up = {}

    def root(v):
        while up.setdefault(v, v) != v:
            v = up[v]
        return v

    for u, t in zip(events.user_id, events.event_type):
        x, y = sorted((root(f"u{u}"), root(f"t{t}")))
        up[y] = x
    want = {(v, root(v)) for v in list(up)}
    assert 1 < len({r for _, r in want}) < len(want)
    assert {tuple(r) for r in registry.queries()["rec_components"](spark, tables(tmp_path, events=events)).collect()} == want


def test_range_join_of_all_lines_and_orders(spark, sf):
    want = duck(sf).sql("SELECT o_orderkey, count(*) FROM orders JOIN lineitem ON l_shipdate >= o_orderdate AND l_shipdate < o_orderdate + INTERVAL 3 DAY GROUP BY o_orderkey").fetchall()
    got = [tuple(r) for r in registry.queries()["join_range"](spark, sf).select("o_orderkey", "n").collect()]
    assert len(want) > 1000 and sorted(got) == sorted(want)


def test_asof_join_answers_every_event(spark, sf):
    rows = duck(sf).sql("SELECT user_id, ts, event_id, event_type FROM events ORDER BY user_id, ts, event_id").fetchall()
    want = {}
    for user, ts, event, _ in rows:
        want[event] = next((t for u, at, _, t in reversed(rows) if u == user and at <= ts and t not in ("view", "click")), None)
    got = [tuple(r) for r in registry.queries()["join_asof"](spark, sf).collect()]
    assert len(got) == len(rows) and dict(got) == want


def test_lateral_join_ranks_a_key_of_several_customer_rows_once(spark, tmp_path):
    import pandas as pd

    from tests.conftest import rows_of

    c = pd.read_parquet(f"{SF}/customer.parquet")
    path = tables(tmp_path, customer=pd.concat([c, c[c.c_custkey % 3 == 0], c[c.c_custkey % 6 == 0]]))
    assert rows_of(registry.queries()["join_lateral"](spark, path)) == rows_of(duck(path).sql(registry.oracle_sql()["join_lateral"]))


def test_copies_of_a_vector_each_find_their_own_version(spark, tmp_path):
    import numpy as np
    import pandas as pd

    from tests.conftest import rows_of

    v = pd.read_parquet(f"{SF}/embeddings.parquet").head(40)
    zero = v.head(1).assign(embedding=[np.zeros(64, np.float32)])
    vectors = pd.concat([v, v.head(10), zero, zero], ignore_index=True)
    vectors["vec_id"] = range(len(vectors))
    vectors["label"] = vectors["label"].astype("int32")
    path = tables(tmp_path, embeddings=vectors)
    assert rows_of(registry.queries()["w16_vectors"](spark, path)) == rows_of(duck(path).sql(registry.oracle_sql()["w16_vectors"]))


def test_own_versions_are_those_among_the_pairs_of_hashing(spark, sf, monkeypatch):
    from pyspark.sql import functions as F

    from versiondelta import candidates

    want = {(r.e1, r.e2) for r in registry.queries()["w16_vectors"](spark, sf).collect()}
    one, met = min(want), []

    def without_one(old, new, *a, put=candidates.similar_vectors):
        met.append((old.count(), new.count()))
        return put(old, new, *a).filter((F.col("kind") != "pair") | (F.col("e1") != one[0]))

    monkeypatch.setattr(candidates, "similar_vectors", without_one)
    got = {(r.e1, r.e2) for r in registry.queries()["w16_vectors"](spark, sf).collect()}
    assert met == [(len(want), len(want))] and one not in got and got < want


def test_vectors_without_a_direction_are_their_own_version(spark, tmp_path):
    import numpy as np
    import pandas as pd

    from tests.conftest import rows_of

    v = pd.read_parquet(f"{SF}/embeddings.parquet").head(4)
    odd = v.head(1)
    vectors = pd.concat([v, *[odd.assign(embedding=[x]) for x in (np.zeros(64, np.float32), np.zeros(0, np.float32), np.zeros(0, np.float32), None)]], ignore_index=True)
    vectors["vec_id"] = range(len(vectors))
    vectors["label"] = vectors["label"].astype("int32")
    path = tables(tmp_path, embeddings=vectors)
    assert rows_of(registry.queries()["w16_vectors"](spark, path)) == rows_of(duck(path).sql(registry.oracle_sql()["w16_vectors"]))


def test_web_names_of_every_page(spark, tmp_path):
    import pandas as pd

    from tests.conftest import rows_of

    urls = ["https://www.a.org/x?q=1", "https://www.a.org/x?q=1", "a.org/x", "http://m.b.org/#top", None, "http://c.org/a?b\n", "http://c.org/a?b\nc"]
    path = tables(tmp_path, pages=pd.DataFrame({"page_id": range(len(urls)), "url": urls, "html": ["" for _ in urls]}))
    got = rows_of(registry.queries()["w17_web_names"](spark, path))
    assert got == rows_of(duck(path).sql(registry.oracle_sql()["w17_web_names"])) and len(got[1]) == len(urls)


def test_similar_vectors_are_those_of_hashing_without_squares_of_copies(spark, sf):
    from pyspark.sql import functions as F

    from versiondelta import candidates, similarity
    from versiondelta.queries.scoring import vectors

    old, new = vectors(spark, sf)
    copies = lambda d: d.unionByName(d.filter("e < 'vec/2'").withColumn("e", F.concat("e", F.lit("c"))))
    old, new = copies(old), copies(new)
    want = {tuple(r) for r in candidates.vector_hashing(old, new).filter(similarity.cosine(F.col("a"), F.col("b")) >= 0.9).select("e1", "e2").collect()}
    for block in (2048, 5):
        rows = candidates.similar_vectors(old, new, 0.9, block=block).collect()
        stands = {k: {} for k in ("old", "new")}
        for kind, e1, e2 in rows:
            if kind == "old":
                stands["old"].setdefault(e2, []).append(e1)
            elif kind == "new":
                stands["new"].setdefault(e1, []).append(e2)
        pairs = [(r.e1, r.e2) for r in rows if r.kind == "pair"]
        assert len(pairs) == len(set(pairs)) < len(want)
        assert {(a, b) for x, y in pairs for a in stands["old"][x] for b in stands["new"][y]} == want


def test_cross_reference_gain_is_no_union_of_whole_runs(spark, sf):
    found = registry.queries()["w06_xref_gain"](spark, sf)
    assert "Join" not in found._jdf.queryExecution().optimizedPlan().toString() and found.count() == 8


def test_gated_pairs_come_in_blocks_and_take_little_disk(spark, tmp_path):
    import pandas as pd

    n = 2000
    keys = [*range(1, n + 1), n // 2, None, 10**12]
    frame = pd.DataFrame({"c_custkey": pd.array(keys, dtype="Int64"), "c_mktsegment": ["m"] * len(keys), "c_nationkey": pd.array([3] * len(keys), dtype="int32")})
    sf = tables(tmp_path, customer=frame)
    out = f"{tmp_path}-pairs"
    registry.queries()["s11_domain_range_gate"](spark, sf).write.parquet(out)
    got = spark.read.parquet(out)
    want = duck(sf).execute("SELECT count(*), sum(e1), sum(e2), sum(e1::HUGEINT * e2) FROM (" + registry.oracle_sql()["s11_domain_range_gate"] + ")").fetchone()
    have = got.selectExpr("count(*)", "sum(e1)", "sum(e2)", "sum(cast(e1 as decimal(20,0)) * e2)").first()
    assert tuple(map(int, have)) == tuple(map(int, want))
    assert sum(os.path.getsize(f"{out}/{f}") for f in os.listdir(out)) < 0.6 * want[0]
