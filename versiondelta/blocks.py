"""Sets met in blocks, in memory: a pair of sets is proposed, bounded and scored where its two blocks meet, so no candidate is shuffled.

Elements are 64-bit codes whose order is the same everywhere: rare ones first (negative, by hash), then the frequent ones by
their number of sets. A block is one row of all its sets; its size is bounded by its elements.
"""

from __future__ import annotations

from collections.abc import Iterator
from itertools import chain

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from .storage import written

FULL = 1_000_000
PACKED = "onto string, lo long, hi long, n binary, c binary, keys binary, turn binary"


def hashed(w, seed: int):
    """A negative 64-bit hash of an element."""
    return F.xxhash64(w, F.lit(seed)).bitwiseOR(F.lit(-(2**63)))


def frequent(sets: DataFrame, most: int) -> tuple[int, np.ndarray]:
    """A seed that tells all elements of ``sets`` apart (by a second hash), and the hashes of the frequent ones, rarest first: at most ``most``."""
    for seed in range(42, 52):
        words = sets.select(F.explode("t").alias("w")).select(hashed(F.col("w"), seed).alias("h"), F.xxhash64("w", F.lit(seed + 1000)).alias("o"))
        counts = written(words.groupBy("h").agg(F.count("*").alias("n"), F.min("o").alias("a"), F.max("o").alias("b")), "words")
        if counts.filter("a <> b").isEmpty():
            break
    else:
        raise RuntimeError("ten seeds each give two elements one hash")
    steps, kept, least = counts.groupBy(F.floor(F.log2("n") * 4).alias("s")).agg(F.count("*").alias("m"), F.min("n").alias("n")).orderBy(F.desc("s")).collect(), 0, None
    for r in steps:
        if (kept := kept + r.m) > most:
            break
        least = r.n
    rows = [] if least is None else sorted((r.n, r.h) for r in counts.filter(F.col("n") >= least).select("n", "h").collect())
    return seed, np.array([h for _, h in rows], np.int64)


def packed(sets: DataFrame, seed: int, common: np.ndarray, block: int) -> DataFrame:
    """Rows (onto, lo, hi, n, c, keys, turn): blocks of ``sets`` (onto, key, t, turn) of similar size; ``turn`` is the rank of a set's first entity in its block."""
    sized = sets.withColumn("n", F.size("t")).withColumn("band", F.floor(F.log2("n") * 2))
    parts = sized.groupBy("onto", "band").agg(F.ceil(F.sum("n") / block).alias("p"))
    dealt = sized.join(F.broadcast(parts), ["onto", "band"]).withColumn("own", F.pmod(F.xxhash64("key"), F.col("p")))
    sent = dealt.select("onto", "band", "own", "n", "key", "turn", F.transform("t", lambda w: hashed(w, seed)).alias("c"))
    order = np.argsort(common)
    by_hash = common[order]

    def pack(t: pa.Table) -> pa.RecordBatch:
        t = t.combine_chunks()
        n, c = t["n"].to_numpy(), t["c"].combine_chunks().flatten().to_numpy().copy()
        if len(by_hash):
            at = np.minimum(np.searchsorted(by_hash, c), len(by_hash) - 1)
            hit = by_hash[at] == c
            c[hit] = order[at[hit]]
        c = c[np.lexsort((c, np.repeat(np.arange(len(n)), n)))]
        names = [x or "" for x in t["turn"].to_pylist()]
        turn = np.empty(len(names), np.int32)
        turn[sorted(range(len(names)), key=names.__getitem__)] = np.arange(len(names))
        row = [t["onto"][0].as_py(), int(n[0]), int(n[-1]), n.astype(np.int64).tobytes(), c.tobytes(), b"".join(t["key"].to_pylist()), turn.tobytes()]
        kinds = [pa.string(), pa.int64(), pa.int64(), *[pa.binary()] * 4]
        return pa.RecordBatch.from_arrays([pa.array([v], k) for v, k in zip(row, kinds)], names=["onto", "lo", "hi", "n", "c", "keys", "turn"])

    def run(batches: Iterator) -> Iterator:
        kept = None
        for b in chain(batches, [None]):
            t = kept if b is None else pa.Table.from_batches([b]) if kept is None else pa.concat_tables([kept, pa.Table.from_batches([b])])
            if t is None or not t.num_rows:
                continue
            onto = t["onto"].combine_chunks().dictionary_encode()
            key = np.stack([onto.indices.to_numpy(), t["band"].to_numpy(), t["own"].to_numpy()])
            cuts = [0, *(np.flatnonzero((key[:, 1:] != key[:, :-1]).any(axis=0)) + 1).tolist()] + ([t.num_rows] if b is None else [])
            for a, z in zip(cuts, cuts[1:]):
                yield pack(t.slice(a, z - a))
            kept = t.slice(cuts[-1])

    on = ["onto", "band", "own"]
    return written(sent.repartition(*on).sortWithinPartitions(*on, "n", "key").mapInArrow(run, PACKED), "blocks")


def spread(start: np.ndarray, m: np.ndarray) -> np.ndarray:
    """The ranges ``start`` to ``start + m``, one after the other."""
    return np.arange(m.sum()) + np.repeat(start - (np.cumsum(m) - m), m)


def parity(c: np.ndarray, s: np.ndarray, sets: int) -> np.ndarray:
    """1,024 bits a set, each the parity of its elements that fall there: sets differ in as many elements at least as in bits."""
    h = (c.view(np.uint64) * np.uint64(0x9E3779B97F4A7C15)) >> np.uint64(54)
    out = np.zeros(sets * 16, np.uint64)
    np.bitwise_xor.at(out, s * 16 + (h >> np.uint64(6)).astype(np.int64), np.uint64(1) << (h & np.uint64(63)))
    return out.reshape(sets, 16)


def near(n1: np.ndarray, c1: np.ndarray, n2: np.ndarray, c2: np.ndarray, least: int, turn: np.ndarray, k: int | None, chunk: int = 1 << 20) -> Iterator[tuple[np.ndarray, np.ndarray, np.ndarray]]:
    """(i, j, score): the pairs of sets of two blocks at a Jaccard of ``least`` millionths or more; with ``k`` only the ``k`` best of each ``i``, by score and ``turn``."""
    at1, at2 = np.cumsum(n1) - n1, np.cumsum(n2) - n2
    s1, s2 = np.repeat(np.arange(len(n1)), n1), np.repeat(np.arange(len(n2)), n2)
    i1, i2 = np.arange(len(c1)) - at1[s1], np.arange(len(c2)) - at2[s2]
    words, w2 = np.unique(c2, return_inverse=True)
    w1 = np.minimum(np.searchsorted(words, c1), len(words) - 1)
    known = words[w1] == c1
    atleast = lambda n: -(-n * least // FULL)
    p1, p2 = np.flatnonzero(known & (i1 <= (n1 - atleast(n1))[s1])), np.flatnonzero(i2 <= (n2 - atleast(n2))[s2])
    key = w2[p2] * len(n2) + s2[p2]
    p2 = p2[o := np.argsort(key, kind="stable")]
    key = key[o]
    low, high = np.searchsorted(n2, atleast(n1)), np.searchsorted(n2, n1 * FULL // least, "right")  # the sets of a block are in order of size
    lo, hi = (np.searchsorted(key, w1[p1] * len(n2) + x[s1[p1]]) for x in (low, high))
    m = hi - lo
    p1, lo, m = p1[m > 0], lo[m > 0], m[m > 0]
    if not len(p1):
        return
    bits1, bits2, mark = parity(c1, s1, len(n1)), parity(c2, s2, len(n2)), np.zeros(len(words), bool)
    total, ends = np.cumsum(m), np.append(np.flatnonzero(np.diff(s1[p1])) + 1, len(p1))
    a = 0
    while a < len(p1):  # whole sets of the first block, as many as give about ``chunk`` meetings
        before = total[a - 1] if a else 0
        x = np.searchsorted(total[ends - 1], before + chunk, "right") - 1
        z = ends[x] if x >= 0 and ends[x] > a else ends[np.searchsorted(ends, a, "right")]
        mine, theirs = np.repeat(p1[a:z], m[a:z]), p2[spread(lo[a:z], m[a:z])]
        a, i, j = z, s1[mine], s2[theirs]
        fits = np.minimum(n1[i] - i1[mine], n2[j] - i2[theirs]) * (FULL + least) >= least * (n1[i] + n2[j])
        pair = np.unique(i[fits] * len(n2) + j[fits])
        i, j = pair // len(n2), pair % len(n2)
        differ = np.zeros(len(i), np.int64)
        for b in range(16):
            differ += np.bitwise_count(bits1[i, b] ^ bits2[j, b])
        both = n1[i] + n2[j]
        fits = (both - differ) * (FULL + least) >= 2 * least * both
        i, j = i[fits], j[fits]
        for u, v in zip(cuts := np.flatnonzero(np.diff(i, prepend=-1)), np.append(cuts[1:], len(i))):
            r, js = i[u], j[u:v]
            own = slice(at1[r], at1[r] + n1[r])
            own = w1[own][known[own]]
            mark[own] = True
            common = np.add.reduceat(mark[w2[spread(at2[js], n2[js])]], np.cumsum(n2[js]) - n2[js], dtype=np.int64)
            mark[own] = False
            score = np.minimum(common * FULL // (n1[r] + n2[js] - common), FULL - 1)
            js, score = js[score >= least], score[score >= least]
            if k is not None and len(js) > k:
                best = np.lexsort((turn[js], -score))[:k]
                js, score = js[best], score[best]
            if len(js):
                yield np.full(len(js), r), js, score


def meet(sets: DataFrame, least: int, k: int | None, block: int, most: int) -> DataFrame:
    """(onto, k1, k2, score_ppm): pairs of classes of ``sets`` (onto, key, t, in_old, in_new, turn); each pair of blocks whose sizes allow it meets once, read from where it was written."""
    seed, common = frequent(sets, most)
    side = lambda c, i: packed(sets.filter(c), seed, common, block).toDF("onto", *[f"{x}{i}" for x in ("lo", "hi", "n", "c", "keys", "turn")])
    x, y = side("in_old", 1).hint("shuffle_replicate_nl"), side("in_new", 2).withColumnRenamed("onto", "other")
    allowed = (F.col("onto") == F.col("other")) & (F.col("hi1") * FULL >= F.col("lo2") * least) & (F.col("hi2") * FULL >= F.col("lo1") * least)
    names = ["n1", "c1", "keys1", "n2", "c2", "keys2", "turn2"]

    def run(batches: Iterator) -> Iterator:
        for b in batches:
            for r in range(b.num_rows):
                n1, c1, n2, c2 = (np.frombuffer(b[x][r].as_buffer(), np.int64) for x in ("n1", "c1", "n2", "c2"))
                k1, k2 = (np.frombuffer(b[x][r].as_buffer(), "V16") for x in ("keys1", "keys2"))
                found, held = [], 0
                for got in chain(near(n1, c1, n2, c2, least, np.frombuffer(b["turn2"][r].as_buffer(), np.int32), k), [None]):
                    if got is not None:
                        found.append(got)
                        held += len(got[0])
                    if found and (got is None or held > 100_000):
                        i, j, score = map(np.concatenate, zip(*found))
                        keys = [pa.Array.from_buffers(pa.binary(16), len(x), [None, pa.py_buffer(x.tobytes())]).cast(pa.binary()) for x in (k1[i], k2[j])]
                        yield pa.RecordBatch.from_arrays([pa.array([b["onto"][r].as_py()] * len(i), pa.string()), *keys, pa.array(score, pa.int64())], names=["onto", "k1", "k2", "score_ppm"])
                        found, held = [], 0

    return x.join(y, allowed).select("onto", *names).mapInArrow(run, "onto string, k1 binary, k2 binary, score_ppm long")
