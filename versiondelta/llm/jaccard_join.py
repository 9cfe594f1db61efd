"""Exact n-gram Jaccard join in the Jaccard metric (operator 6).

A document is the set of its five-word shingles; two are linked when
``100 * intersection >= 80 * union``, a ball of radius 0.2 in the metric space of sets under the
Jaccard distance. The join works on classes of equal sets, so copies are never expanded.

Unrelated documents are all at distance 1 from each other and from any pivot, so pivots alone can
not divide them; the coarse regions therefore come from the sets themselves and are exact. In a
fixed total order of shingles, two linked sets of n and m shingles share one among the first
``n - ceil(0.8 n) + 1`` and ``m - ceil(0.8 m) + 1``; the sets that show a shingle there form its
region, and every linked pair meets in that of its first common shingle, where what both sets hold from
that shingle on bounds their overlap and drops members without a possible partner. Shingles found often (kept in a Bloom filter;
a false positive only moves a shingle in the order, for all documents alike) come last in
that order, so shared passages open no region.

Within a region the join is one in metric space. A region of at most ``leaf`` classes takes one pivot, a larger one several, at whose
distances its members are measured; members within the radius of a pivot are linked to it. A region whose members are all in
one component is done. Else a larger region falls into the Voronoi cells of its pivots, if that at least halves the pairs: a member is at home
in the cell of its nearest pivot and is also sent to every later cell whose pivot is at most twice the radius farther than the nearest,
for only there can partners be at home (triangle inequality). A region of near copies, whose members are all near to each
other, can not be divided so; it meets new pivots from outside its largest component, as long as these halve what is outside. Cells are joined in the same
way until they are small or of one component. What is left outside the largest component of a cell then meets the whole cell in blocks of about ``8 leaf`` by ``8 leaf``: pairs of
different components whose distances to all pivots lie in windows of the radius and whose sketches allow a link are measured.

Shingles are told apart by 64-bit hashes, sets by 128-bit digests. Null text, or text without
words, gives the empty set, linked with nothing; fewer than five words are one shingle; rows with
a null ``doc_id`` are returned with a null component; repeated rows each give a row.
"""

from __future__ import annotations

from collections.abc import Iterator
from dataclasses import dataclass
from itertools import chain

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from .common import release_worker_memory, table, without, written
from .components import members, stars_of


@dataclass(frozen=True)
class JoinSpec:
    """Shingle width, threshold in per cent, count from which a shingle is frequent, most filter bits; classes of a cell that is
    not divided further, pivots of a larger one, parts in which a larger one meets its pivots, levels of cells, and how many members
    outside its largest component a cell may have to be joined at once."""

    width: int = 5
    percent: int = 80
    frequent: int = 8
    filter_bits: int = 1 << 28
    leaf: int = 128
    pivots: int = 12
    parts: int = 16
    levels: int = 6
    outside: int = 512


class Shingler:
    """Sorted distinct 64-bit shingle hashes of a text, given as an Arrow string scalar."""

    def __init__(self, width: int) -> None:
        import xxhash

        self.hash, self.width = xxhash.xxh3_64_intdigest, width

    def __call__(self, text):
        import numpy as np

        words = text.as_buffer().to_pybytes().lower().split() if text.is_valid else []
        if not words:
            return np.empty(0, np.uint64)
        h = np.fromiter(map(self.hash, words), np.uint64, len(words))
        n = max(1, len(words) - self.width + 1)
        out = np.full(n, min(len(words), self.width), np.uint64)
        for k in range(min(self.width, len(words))):
            out *= np.uint64(0x9E3779B97F4A7C15)
            out += h[k : k + n]
        out ^= out >> np.uint64(31)
        out *= np.uint64(0xBF58476D1CE4E5B9)
        out ^= out >> np.uint64(29)
        out.sort()
        fresh = np.ones(n, bool)
        np.not_equal(out[1:], out[:-1], out=fresh[1:])
        return out[fresh]


def digest(shingles) -> bytes:
    import xxhash

    return xxhash.xxh3_128_digest(shingles.tobytes())


def sketch(shingles) -> bytes:
    """Shingles per leading byte, at most 255 each. Sketches of sets that differ in k shingles differ by at most k in sum."""
    import numpy as np

    return np.minimum(np.bincount((shingles >> np.uint64(56)).astype(np.int64), minlength=256), 255).astype(np.uint8).tobytes()


def key(d: bytes) -> int:
    """A 64-bit key of a class; it proposes pairs, digests and sets decide."""
    return int.from_bytes(d[:8], "little", signed=True)


def bit_places(keys, bits: int):
    """The two filter bits of each 64-bit key."""
    import numpy as np

    k = keys * np.uint64(0xD6E8FEB86659FD93)
    return (k >> np.uint64(20)) % np.uint64(bits), (k ^ (k >> np.uint64(33))) * np.uint64(0xA24BAED4963EE407) % np.uint64(bits)


def filter_size(n: int, most: int) -> int:
    """Filter bits for ``n`` keys: sixteen a key, a power of two, 2**22 at least and ``most`` at most."""
    return min(most, 1 << max(22, (16 * n - 1).bit_length()))


def bloom(keys: DataFrame, bits: int):
    """A Bloom filter of ``bits`` bits over one long column, built by a grouped bit-or."""
    import numpy as np

    name = keys.columns[0]

    def places(batches: Iterator) -> Iterator:
        import pyarrow as pa

        for b in batches:
            p = np.concatenate(bit_places(b.column(0).to_numpy(zero_copy_only=False).astype(np.int64).view(np.uint64), bits)).astype(np.int64)
            yield pa.RecordBatch.from_arrays([pa.array(p >> 6), pa.array(np.left_shift(np.int64(1), p & 63))], names=["cell", "bit"])

    cells = keys.filter(F.col(name).isNotNull()).select(name).mapInArrow(places, "cell long, bit long").groupBy("cell").agg(F.bit_or("bit").alias("mask")).toArrow()
    out = np.zeros(bits >> 6, np.int64)
    out[cells["cell"].to_numpy()] = cells["mask"].to_numpy()
    return out.view(np.uint8)


def member(filled, keys):
    import numpy as np

    found, bits = np.ones(len(keys), bool), 8 * len(filled)
    for p in bit_places(keys, bits):
        found &= (filled[p >> np.uint64(3)] >> (p & np.uint64(7)).astype(np.uint8)) & np.uint8(1) == 1
    return found


PROFILE = "doc_id long, digest binary, cls long, n long, sketch binary, shingle long, seen long"


def profile(docs: DataFrame, spec: JoinSpec) -> DataFrame:
    """A row per document (digest and set size), and rows of shingles seen repeatedly by one task.

    Repeats are counted over stretches of at most two million shingles of distinct documents, so
    the memory of a task is bounded; what is counted only orders shingles, it never decides a link.
    """

    def run(batches: Iterator) -> Iterator:
        import numpy as np
        import pyarrow as pa

        release_worker_memory()
        of, schema = Shingler(spec.width), pa.schema([("doc_id", pa.int64()), ("digest", pa.binary()), ("cls", pa.int64()), ("n", pa.int64()), ("sketch", pa.binary()), ("shingle", pa.int64()), ("seen", pa.int64())])
        held, size, known = [], 0, set()

        def repeated():
            keys, times = np.unique(np.concatenate(held), return_counts=True)
            keys, times = keys[times > 1], times[times > 1]
            none = pa.nulls(len(keys), pa.int64())
            return pa.RecordBatch.from_arrays([none, pa.nulls(len(keys), pa.binary()), none, none, pa.nulls(len(keys), pa.binary()), pa.array(keys.view(np.int64)), pa.array(times)], schema=schema)

        for b in batches:
            ids, digests, sizes, sketches = [], [], [], []
            for i, t in zip(b.column(0).to_pylist(), b.column(1)):
                s = of(t)
                d = digest(s)
                ids.append(i), digests.append(d), sizes.append(len(s)), sketches.append(sketch(s))
                if len(s) and d not in known:
                    known.add(d), held.append(s)
                    size += len(s)
                    if size >= 2_000_000:
                        yield repeated()
                        held, size, known = [], 0, set()
            none = pa.nulls(len(ids), pa.int64())
            yield pa.RecordBatch.from_arrays([pa.array(ids, pa.int64()), pa.array(digests, pa.binary()), pa.array([key(d) for d in digests], pa.int64()), pa.array(sizes, pa.int64()), pa.array(sketches, pa.binary()), none, none], schema=schema)
        if held:
            yield repeated()

    return docs.mapInArrow(run, PROFILE)


def prefixes(docs: DataFrame, frequent, spec: JoinSpec) -> DataFrame:
    """(shingle, cls, n, rest) for the leading shingles of every distinct set of a task; ``rest``: shingles from this one on, in the order."""
    shared = docs.sparkSession.sparkContext.broadcast(frequent)

    def run(batches: Iterator) -> Iterator:
        import numpy as np
        import pyarrow as pa

        release_worker_memory()
        of, known = Shingler(spec.width), set()
        for b in (whole.slice(at, 2000) for whole in batches for at in range(0, whole.num_rows, 2000)):
            keys, owners, sizes, rests = [np.empty(0, np.uint64)], [0], [0], [np.empty(0, np.int32)]
            for t in b.column(1):
                s = of(t)
                if not len(s) or (d := digest(s)) in known:
                    continue
                if len(known) >= 1_000_000:
                    known.clear()
                known.add(d)
                lead = len(s) - -(-len(s) * spec.percent // 100) + 1
                often = member(shared.value, s)
                first = s[~often][:lead]
                keys.append(first if len(first) == lead else np.concatenate((first, s[often][: lead - len(first)]))), owners.append(key(d)), sizes.append(len(s)), rests.append(np.arange(len(s), len(s) - lead, -1, dtype=np.int32))
            times = [len(k) for k in keys]
            columns = np.concatenate(keys).view(np.int64), np.repeat(np.array(owners, np.int64), times), np.repeat(np.array(sizes, np.int32), times), np.concatenate(rests)
            yield pa.RecordBatch.from_arrays([pa.array(c) for c in columns], names=["shingle", "cls", "n", "rest"])

    return docs.mapInArrow(run, "shingle long, cls long, n int, rest int")


def viable(n, rest, other_n, other_rest, percent: int):
    """Whether two sets may be linked if a shingle they share is their first common one: both rests hold the overlap a link needs."""
    need = percent * (n + other_n)
    return (rest * (100 + percent) >= need) & (other_rest * (100 + percent) >= need)


def regions(leads: DataFrame, spec: JoinSpec, chunk: int = 1_000_000) -> DataFrame:
    """(cell, cls, n, rest, size) of every region with two classes or more that may be linked, equal regions once.

    A pair is judged in the region of its first common shingle, so a member without a viable partner
    leaves; regions of the same members are merged, the larger ``rest`` kept. Rows come sorted and are taken in stretches of whole
    shingles; a shingle of more than ``chunk`` rows is passed on as it is, as one large region.
    """
    percent = spec.percent

    def found(s, c, n, rest):
        import numpy as np
        import pyarrow as pa
        import xxhash

        fresh = np.ones(len(s), bool)
        fresh[1:] = (s[1:] != s[:-1]) | (c[1:] != c[:-1])
        s, c, n, rest = s[fresh], c[fresh], n[fresh].astype(np.int64), rest[fresh].astype(np.int64)
        # sets of sizes too far apart can not be linked: a gap in size ends the region
        gap = n[:-1] * 100 < n[1:] * percent
        first = np.flatnonzero(np.r_[True, (s[1:] != s[:-1]) | gap])
        last = np.r_[first[1:], len(s)]
        many = last - first > 1
        known: dict[int, tuple] = {}
        for a, z in zip(first[many], last[many]):
            m, r, k = n[a:z], rest[a:z], c[a:z]
            if z - a <= 1024:  # larger regions keep all members: a superset
                ok = viable(m[:, None], r[:, None], m[None, :], r[None, :], percent)
                np.fill_diagonal(ok, False)
                keep = ok.any(axis=1)
                if not keep.any():
                    continue
                m, r, k = m[keep], r[keep], k[keep]
            d = xxhash.xxh64_intdigest(k.tobytes())
            known[d] = (k, m, np.maximum(r, known[d][2]) if d in known else r)
        if not known:
            return None
        sizes = np.array([len(x[0]) for x in known.values()], np.int64)
        names = np.repeat(np.array(list(known), np.uint64), sizes).view(np.int64)
        k, m, r = (np.concatenate([x[j] for x in known.values()]) for j in range(3))
        return pa.RecordBatch.from_arrays([pa.array(names), pa.array(k), pa.array(m), pa.array(r), pa.array(np.repeat(sizes, sizes))], names=["cell", "cls", "n", "rest", "size"])

    def run(batches: Iterator) -> Iterator:
        import numpy as np
        import pyarrow as pa

        def passed(s, c, n, rest):
            name, size = np.full(len(s), s[0] ^ 0x5DEECE66D), np.full(len(s), chunk)
            return pa.RecordBatch.from_arrays([pa.array(x.astype(np.int64)) for x in (name, c, n, rest, size)], names=["cell", "cls", "n", "rest", "size"])

        held, size, hot = [], 0, None  # hot: a shingle that filled a stretch; all its rows are passed on
        for b in chain(batches, [None]):
            if b is not None:
                held.append(b)
                size += b.num_rows
                if size < chunk:
                    continue
            if not size:
                continue
            t = pa.Table.from_batches(held)
            columns = [t[x].to_numpy() for x in ("shingle", "cls", "n", "rest")]
            end = int(np.searchsorted(columns[0], columns[0][-1])) if b is not None else size  # the last shingle may go on
            if not end:
                hot = columns[0][0]
            begin = int(np.searchsorted(columns[0], hot, "right")) if hot is not None and columns[0][0] == hot else 0
            if begin:
                yield passed(*[x[:begin] for x in columns])
            if end > begin and (out := found(*[x[begin:end] for x in columns])) is not None:
                yield out
            held, size = t.slice(max(begin, end)).to_batches(), size - max(begin, end)

    merged = leads.repartition("shingle").sortWithinPartitions("shingle", "n", "cls").mapInArrow(run, "cell long, cls long, n long, rest long, size long")
    return merged.groupBy("cell", "cls", "n", "size").agg(F.max("rest").alias("rest"))


def sets_of(docs: DataFrame, wanted, spec: JoinSpec) -> DataFrame:
    """(doc_id, digest, shingles) of the documents whose id is in the filter ``wanted`` (a few others may come along), of all without one."""
    shared = docs.sparkSession.sparkContext.broadcast(wanted)

    def run(batches: Iterator) -> Iterator:
        import numpy as np
        import pyarrow as pa

        of = Shingler(spec.width)
        for b in (whole.slice(at, 2000) for whole in batches for at in range(0, whole.num_rows, 2000)):
            if shared.value is not None:
                b = b.filter(pa.array(member(shared.value, b.column(0).to_numpy(zero_copy_only=False).astype(np.int64).view(np.uint64))))
            sets = [of(t) for t in b.column(1)]
            arrays = [b.column(0), pa.array([digest(s) for s in sets], pa.binary()), pa.array([s.tobytes() for s in sets], pa.binary())]
            yield pa.RecordBatch.from_arrays(arrays, names=["doc_id", "digest", "shingles"])

    return docs.mapInArrow(run, "doc_id long, digest binary, shingles binary")


def apart(x, y, sizes):
    """Lower bounds of the distances of sets with the sketches ``x`` and ``y`` (rows of counts) and sizes that add up to ``sizes``."""
    import numpy as np

    differ = np.abs(x - y).sum(axis=1).astype(float)
    return 2 * differ / np.maximum(sizes + differ, 1)


def spread(pairs: DataFrame, side: DataFrame, on: list[str], other: str, parts: int = 16) -> DataFrame:
    """``pairs`` joined with ``side`` on a pivot; the rows of the pivots of large cells (``whole``) are dealt over parts by the other end."""
    hot = hinted(pairs.filter("whole").select(*on).distinct().withColumn("hot", F.lit(True)))
    many = side.join(hot, on, "left").withColumn("part", F.explode(F.when(F.col("hot"), F.sequence(F.lit(0), F.lit(parts - 1))).otherwise(F.array(F.lit(0))))).drop("hot")
    part = F.when(F.col("whole"), F.pmod(F.xxhash64(other), F.lit(parts)).cast("int")).otherwise(F.lit(0))
    return pairs.withColumn("part", part).join(many, [*on, "part"]).drop("part")


def hinted(rows: DataFrame, most: int = 200_000) -> DataFrame:
    """``rows`` as a broadcast side where they are few, so that a large cell's members stay where they are."""
    rows = written(rows, "jaccard-few")
    return F.broadcast(rows) if rows.count() <= most else rows


def possible(pairs: DataFrame, classes: DataFrame) -> DataFrame:
    """Pairs of class keys (a, b, whole) with both classes' columns and ``least``, a lower bound of their distance from the sketches."""
    side = lambda x: classes.select(F.col("cls").alias(x), *[F.col(c).alias(f"{c}_{x}") for c in ("rep", "digest", "n", "sketch")])
    both = spread(pairs, side("a"), ["a"], "b").join(side("b"), "b").select("a", "b", "rep_a", "digest_a", "n_a", "rep_b", "digest_b", "n_b", "whole", "sketch_a", "sketch_b")

    names = [*both.columns[:9], "least"]

    def run(batches: Iterator) -> Iterator:
        import numpy as np
        import pyarrow as pa

        for whole in batches:
            for t in (whole.slice(at, 4000) for at in range(0, whole.num_rows, 4000)):
                grid = lambda x: np.frombuffer(b"".join(x.to_pylist()), np.uint8).reshape(-1, 256).astype(np.int16)
                least = apart(grid(t.column(9)), grid(t.column(10)), t.column(4).to_numpy() + t.column(7).to_numpy())
                yield pa.RecordBatch.from_arrays([*t.columns[:9], pa.array(least)], names=names)

    return both.mapInArrow(run, "a long, b long, rep_a long, digest_a binary, n_a long, rep_b long, digest_b binary, n_b long, whole boolean, least double")


def measured(pairs: DataFrame, docs: DataFrame, spec: JoinSpec) -> DataFrame:
    """``pairs`` (as ``possible`` gives them) whose bound allows a link, or whose distance is wanted anyway (``whole``): a, b, vertices, distance and whether they are linked."""
    radius = 1 - spec.percent / 100
    close = pairs.filter((F.col("least") <= radius + 1e-9) | F.col("whole"))
    ends = written(close.select(F.col("rep_a").alias("rep")).unionAll(close.select("rep_b")).distinct(), "jaccard-ends")
    n = ends.count()
    wanted = docs if 16 * n > spec.filter_bits else None
    if wanted is None:
        sets = sets_of(docs, bloom(ends, filter_size(n, spec.filter_bits)), spec)
    else:  # too many for a filter of bounded size: a shuffle on the identifier
        sets = sets_of(docs.join(ends, F.col("doc_id") == F.col("rep"), "left_semi"), None, spec)
    sets = written(sets, "jaccard-sets")
    side = lambda x: sets.select(F.col("doc_id").alias(f"rep_{x}"), F.col("digest").alias(f"digest_{x}"), F.col("shingles").alias(f"set_{x}")).dropDuplicates([f"rep_{x}", f"digest_{x}"])
    both = spread(close, side("a"), ["rep_a", "digest_a"], "b").join(side("b"), ["rep_b", "digest_b"]).select("a", "b", "rep_a", "rep_b", "set_a", "set_b")

    def run(batches: Iterator) -> Iterator:
        import numpy as np
        import pyarrow as pa

        for batch in batches:
            far, near = [], []
            for x, y in zip(batch.column(4), batch.column(5)):
                p, q = np.frombuffer(x.as_buffer(), np.uint64), np.frombuffer(y.as_buffer(), np.uint64)
                if len(p) > len(q):
                    p, q = q, p
                at = np.searchsorted(q, p)
                common = int(np.count_nonzero(q[np.minimum(at, len(q) - 1)] == p))
                union = len(p) + len(q) - common
                far.append(1 - common / union), near.append(100 * common >= spec.percent * union)
            yield pa.RecordBatch.from_arrays([*batch.columns[:4], pa.array(far, pa.float64()), pa.array(near, pa.bool_())], names=["a", "b", "rep_a", "rep_b", "distance", "linked"])

    return both.mapInArrow(run, "a long, b long, rep_a long, rep_b long, distance double, linked boolean")


def joined(docs: DataFrame, id_col: str = "doc_id", text_col: str = "text", spec: JoinSpec = JoinSpec()) -> tuple[DataFrame, DataFrame, DataFrame]:
    """Documents (doc_id, digest, n), classes (digest, rep, cls) and the components of linked representatives as stars (a, b), a the least one."""
    source = docs.select(F.col(id_col).cast("long").alias("doc_id"), F.col(text_col).alias("text"))
    seen = written(profile(source, spec), "jaccard-profile")
    rows = seen.filter("digest is not null").select("doc_id", "digest", "n")
    grouped = seen.filter("n > 0 and doc_id is not null").groupBy("digest").agg(*[F.min(c).alias(x) for c, x in (("doc_id", "rep"), ("cls", "cls"), ("n", "n"), ("sketch", "sketch"))])
    classes = written(grouped, "jaccard-classes")
    named = source.filter("doc_id is not null")
    counted = written(seen.filter("shingle is not null").groupBy("shingle").agg(F.sum("seen").alias("times")), "jaccard-common")
    often = spec.frequent
    while 16 * (n := counted.filter(F.col("times") >= often).count()) > spec.filter_bits:
        often *= 2  # which shingles count as frequent only orders them
    common = bloom(counted.filter(F.col("times") >= often).select("shingle"), filter_size(n, spec.filter_bits))
    cells = written(regions(prefixes(named, common, spec), spec).select("*", F.lit(True).alias("out"), F.col("size").alias("before")), "jaccard-regions")
    links, rest = None, None
    for level in range(spec.levels):
        if cells.isEmpty():
            break
        found, placed = stars(cells, classes, named, level, spec)
        links = stars_of(found if links is None else links.unionByName(found))
        open_ = written(unsettled(placed, classes, links), "jaccard-open")
        cells, left = divided(open_, level, spec)
        rest = left if rest is None else rest.unionByName(left)
    if links is None:
        return rows, classes, named.sparkSession.createDataFrame([], "a long, b long")
    pairs = written(possible(blocks(rest, classes, spec), classes).filter(F.col("least") <= 1 - spec.percent / 100 + 1e-9), "jaccard-rest")
    if not pairs.isEmpty():
        more = measured(pairs, named, spec).filter("linked").select(F.col("rep_a").alias("a"), F.col("rep_b").alias("b"))
        links = stars_of(links.unionByName(more))
    return rows, classes, links


def large(spec: JoinSpec):
    return F.col("size") > spec.leaf


def stars(cells: DataFrame, classes: DataFrame, named: DataFrame, level: int, spec: JoinSpec) -> tuple[DataFrame, DataFrame]:
    """Links of all members of ``cells`` with their pivots, and the members with bounds of their distances to these, by slot.

    The pivots of a cell are the least members outside its largest component, by a hash of the level, of each slot; equal members of several regions so have the
    same pivots. A large cell meets its pivots in parts, so that none is one task's. A membership is one row with the pivots of its cell; the pairs of
    pivot and class are told apart before they are made, so that regions that overlap ask for a pair once.
    """
    order = F.xxhash64("cls", F.lit(level))
    slot = F.when(large(spec), F.pmod(F.xxhash64("cls", F.lit(-1 - level)), F.lit(spec.pivots))).otherwise(F.lit(0)).cast("long")
    least = cells.filter("out").groupBy("cell", slot.alias("slot")).agg(F.min(F.struct(order.alias("o"), "cls", "n", "rest")).alias("p"), F.max("size").alias("size"))
    pivots = least.groupBy("cell").agg(F.array_sort(F.collect_list(F.struct("slot", F.col("p.cls").alias("cls"), F.col("p.n").alias("n"), F.col("p.rest").alias("rest")))).alias("pivots"), F.max("size").alias("size"))
    parts = F.when(large(spec), F.sequence(F.lit(0), F.lit(spec.parts - 1))).otherwise(F.array(F.lit(0)))
    dealt = pivots.select("cell", "pivots", F.explode(parts).alias("part"))
    part = F.when(large(spec), F.pmod(F.xxhash64("cls"), F.lit(spec.parts)).cast("int")).otherwise(F.lit(0))
    met = written(cells.withColumn("part", part).join(dealt, ["cell", "part"]).select("cell", "cls", "n", "rest", "size", "before", "pivots"), "jaccard-met")
    may = lambda p: viable(F.col("n"), F.col("rest"), p["n"], p["rest"], spec.percent)
    own = met.select("cls", F.transform(F.filter("pivots", lambda p: (p["cls"] != F.col("cls")) & (may(p) | large(spec))), lambda p: F.struct(p["cls"].alias("a"), large(spec).alias("whole"))).alias("asked"))
    once = own.groupBy("cls").agg(F.array_distinct(F.flatten(F.collect_set("asked"))).alias("asked"))
    asked = once.select(F.col("cls").alias("b"), F.explode("asked").alias("x")).groupBy("x.a", "b").agg(F.max("x.whole").alias("whole"))
    bounded = written(possible(asked, classes), "jaccard-asked")
    known = written(measured(bounded, named, spec), "jaccard-stars")
    exact = known.groupBy("a", "b").agg(F.max("distance").alias("distance"))
    star = bounded.select("a", "b", "least").join(exact, ["a", "b"], "left").groupBy(F.col("b").alias("cls"), "a").agg(F.max("least").alias("least"), F.max("distance").alias("distance"))
    star = star.groupBy("cls").agg(F.map_from_entries(F.collect_list(F.struct("a", F.struct(F.coalesce("distance", "least").alias("low"), F.coalesce("distance", F.lit(1.0)).alias("high"))))).alias("star"))
    bound = lambda p, end, unknown: F.when(p["cls"] == F.col("cls"), 0.0).otherwise(F.coalesce(F.try_element_at("star", p["cls"])[end], F.lit(unknown))).alias(end)
    far = F.transform("pivots", lambda p: F.struct(p["slot"].alias("slot"), bound(p, "low", 0.0), bound(p, "high", 1.0)))
    placed = met.join(star, "cls", "left").select("cell", "cls", "n", "rest", "size", "before", far.alias("far"))
    return known.filter("linked").select(F.col("rep_a").alias("a"), F.col("rep_b").alias("b")), placed


def mains(rows: DataFrame) -> DataFrame:
    """(cell, main, size, outside) of the cells of several components: the largest one, all members, and those outside it."""
    counted = rows.groupBy("cell", "component").agg(F.count("*").alias("k")).groupBy("cell")
    return counted.agg(F.max(F.struct("k", "component")).alias("m"), F.sum("k").alias("size")).filter("m.k < size").select("cell", F.col("m.component").alias("main"), "size", (F.col("size") - F.col("m.k")).alias("outside"))


def unsettled(placed: DataFrame, classes: DataFrame, links: DataFrame) -> DataFrame:
    """``placed`` without the cells that are of one component (``links``: stars); with each class's component, and whether it is outside the largest."""
    linked = classes.join(members(links), F.col("rep") == F.col("v"), "left").select("cls", F.coalesce("component", "rep").alias("component")).groupBy("cls").agg(F.min("component").alias("component"))
    named = written(placed.drop("size").join(linked, "cls"), "jaccard-named")
    return named.join(hinted(mains(named)), "cell").withColumn("out", F.col("component") != F.col("main")).drop("main")


def divided(open_: DataFrame, level: int, spec: JoinSpec) -> tuple[DataFrame, DataFrame]:
    """The cells that go on to the next level (cell, cls, n, rest, size, before, out), and the members of all others, for ``blocks``.

    Cells with few members outside their largest component are joined at once. Others are divided into Voronoi cells if these hold at most half of the pairs, else go on as they are while their pivots
    halve what is outside the largest component.
    """
    radius = 1 - spec.percent / 100 + 1e-9
    last = level == spec.levels - 1
    near = F.array_min(F.transform("far", lambda x: F.struct(x["high"].alias("high"), x["slot"].alias("slot"))))
    wide = large(spec) & (F.col("outside") > spec.outside) & F.lit(not last)
    sent = open_.filter(wide).withColumn("near", near)
    sent = sent.withColumn("to", F.explode(F.filter("far", lambda x: (x["slot"] == F.col("near.slot")) | ((x["slot"] > F.col("near.slot")) & (x["low"] <= F.col("near.high") + 2 * radius)))))
    sent = sent.withColumn("home", F.col("to.slot") == F.col("near.slot"))
    met = sent.groupBy("cell", "to.slot", "size").agg(F.count_if("home").alias("homes"), F.count("*").alias("all")).groupBy("cell", "size").agg(F.sum(F.col("homes") * F.col("all")).alias("pairs"))
    pays = hinted(met.filter("pairs * 4 <= size * size").select("cell"))
    child = written(sent.join(pays, "cell", "left_semi").select(F.xxhash64("cell", "to.slot", F.lit(level)).alias("cell"), "cls", "n", "rest", "component", "far"), "jaccard-cells")
    child = child.join(hinted(mains(child)), "cell").select("cell", "cls", "n", "rest", "size", F.col("size").alias("before"), (F.col("component") != F.col("main")).alias("out"), "outside", "component", "far")
    columns = ["cell", "cls", "n", "rest", "size", "before", "out"]
    other = open_.join(pays, "cell", "left_anti")
    stays = wide & (F.col("outside") * 2 <= F.col("before"))
    further = large(spec) & (F.col("outside") > spec.outside)
    again = child.filter(further).select(*columns).unionByName(other.filter(stays).withColumn("before", F.col("outside")).select(*columns))
    left = child.filter(~further).unionByName(other.filter(~stays).select(*child.columns))
    return written(again, "jaccard-cells"), left


def blocks(rest: DataFrame, classes: DataFrame, spec: JoinSpec) -> DataFrame:
    """Pairs (a, b, whole) of members of a cell that may be linked: those outside its largest component (side 0) against all (side 1).

    Each side is dealt into blocks of about ``8 leaf`` members, so that a member is sent to few of them. A member's distance to a pivot is known exactly, or lies between the sketches' bound and one;
    two members whose intervals for any pivot are more than the radius apart are not linked (triangle inequality), nor are
    two whose own sketches are; two of one component need no link.
    """
    radius = 1 - spec.percent / 100 + 1e-9
    many = lambda size: F.ceil(F.col(size) / (8 * spec.leaf))
    of = lambda size, salt: F.pmod(F.xxhash64("cls", F.lit(salt)), many(size)).cast("int")
    every = lambda size: F.explode(F.sequence(F.lit(0), many(size).cast("int") - 1))
    rest = written(rest.join(classes.groupBy("cls").agg(F.min("sketch").alias("sketch")), "cls"), "jaccard-left")  # once a member, before it is sent to blocks
    left = rest.filter("out").withColumn("side", F.lit(0)).withColumn("i", of("outside", 7)).withColumn("j", every("size"))
    right = rest.withColumn("side", F.lit(1)).withColumn("j", of("size", 8)).withColumn("i", every("outside"))
    columns = ["cell", "i", "j", "side", "cls", "n", "rest", "component", "sketch", F.transform("far", lambda x: x["low"]).alias("low"), F.transform("far", lambda x: x["high"]).alias("high")]
    rows = left.select(*columns).unionByName(right.select(*columns))

    def met(group):
        import numpy as np
        import pyarrow as pa

        side = group["side"].to_numpy()
        n, r, k, c = (group[x].to_numpy() for x in ("n", "rest", "component", "cls"))
        grid = np.frombuffer(b"".join(group["sketch"].to_pylist()), np.uint8).reshape(-1, 256).astype(np.int16)
        low, high = (np.array(group[x].to_pylist(), float).reshape(len(n), -1) for x in ("low", "high"))
        all_ = np.flatnonzero(side == 1)
        for i in np.flatnonzero(side == 0):
            j = all_[(k[all_] != k[i]) & (100 * np.minimum(n[i], n[all_]) >= spec.percent * np.maximum(n[i], n[all_])) & viable(n[i], r[i], n[all_], r[all_], spec.percent)]
            j = j[((low[j] - high[i] <= radius) & (low[i] - high[j] <= radius)).all(axis=1)]
            j = j[apart(grid[j], grid[i], n[j] + n[i]) <= radius]
            if len(j):
                x = np.full(len(j), c[i])
                yield pa.RecordBatch.from_arrays([pa.array(np.minimum(x, c[j])), pa.array(np.maximum(x, c[j]))], names=["a", "b"])

    def run(batches: Iterator) -> Iterator:
        import numpy as np
        import pyarrow as pa

        held = None
        for b in chain(batches, [None]):
            t = held if b is None else pa.Table.from_batches([b]) if held is None else pa.concat_tables([held, pa.Table.from_batches([b])])
            if t is None or not t.num_rows:
                continue
            key = np.stack([t[x].to_numpy() for x in ("cell", "i", "j")])
            ends = np.flatnonzero((key[:, 1:] != key[:, :-1]).any(axis=0)) + 1
            cuts = [0, *ends.tolist()] + ([t.num_rows] if b is None else [])
            for a, z in zip(cuts, cuts[1:]):
                if z - a > 1:
                    yield from met(t.slice(a, z - a).combine_chunks())
            held = t.slice(cuts[-1])

    dealt = rows.repartition("cell", "i", "j").sortWithinPartitions("cell", "i", "j")
    return dealt.mapInArrow(run, "a long, b long").distinct().withColumn("whole", F.lit(False))


def op6_jaccard_join(spark: SparkSession, sf_dir: str) -> DataFrame:
    return labelled(table(spark, sf_dir, "documents"))


def labelled(docs: DataFrame, id_col: str = "doc_id", text_col: str = "text", spec: JoinSpec = JoinSpec()) -> DataFrame:
    """Every document with its set size and the least ``doc_id`` of its component."""
    rows, classes, links = joined(docs, id_col, text_col, spec)
    found = members(links)
    vertex = written(classes.join(found, F.col("rep") == F.col("v"), "left").select("digest", F.coalesce("component", "rep").alias("component")), "jaccard-components")
    return (
        rows.join(vertex, "digest", "left")
        .select("doc_id", F.col("n").alias("n_shingles"), F.when(F.col("n") == 0, F.col("doc_id")).when(F.col("doc_id").isNotNull(), F.col("component")).alias("component_id"))
    )


def representatives(docs: DataFrame, spec: JoinSpec = JoinSpec(), most_broadcast: int = 1_000_000) -> DataFrame:
    """``docs`` with one document of each group of linked ones, that of the least ``doc_id``.

    Documents without shingles or without a ``doc_id`` all stay; so does a ``doc_id`` one of whose rows stays.
    """
    found = labelled(docs, spec=spec).filter("component_id is not null")
    gone = found.groupBy("doc_id").agg(F.max(F.col("doc_id") == F.col("component_id")).alias("stays")).filter("not stays").select("doc_id")
    return without(docs, gone, "doc_id", most_broadcast)


_SQL = r"""
WITH RECURSIVE
src AS (SELECT row_number() OVER () AS rid, doc_id, list_filter(regexp_split_to_array(translate(coalesce(text, ''), 'ABCDEFGHIJKLMNOPQRSTUVWXYZ', 'abcdefghijklmnopqrstuvwxyz'), '[\x20\x09-\x0D]+'), lambda x: x <> '') AS w FROM documents),
sh AS (SELECT DISTINCT rid, CASE WHEN len(w) < 5 THEN array_to_string(w, ' ') ELSE array_to_string(w[i:i + 4], ' ') END AS s
       FROM src, unnest(generate_series(1, greatest(1, len(w) - 4))) AS g(i) WHERE len(w) > 0),
n AS (SELECT rid, count(*) AS n FROM sh GROUP BY rid),
ids AS (SELECT s, row_number() OVER () AS k, c FROM (SELECT s, count(*) AS c FROM sh GROUP BY s) WHERE c > 1),
inv AS (SELECT rid, k FROM sh JOIN ids USING (s)),
pairs AS (SELECT a.rid AS x, b.rid AS y, count(*) AS c FROM inv a JOIN inv b ON a.k = b.k AND a.rid < b.rid GROUP BY 1, 2),
links AS (SELECT x, y FROM pairs JOIN n a ON a.rid = x JOIN n b ON b.rid = y WHERE 100 * c >= 80 * (a.n + b.n - c)),
sym AS (SELECT x, y FROM links UNION ALL SELECT y, x FROM links),
reach(rid, other) AS (SELECT rid, rid FROM src UNION SELECT reach.rid, sym.y FROM reach JOIN sym ON sym.x = reach.other)
SELECT src.doc_id, coalesce(any_value(n.n), 0)::BIGINT AS n_shingles, min(o.doc_id)::BIGINT AS component_id
FROM src LEFT JOIN n ON n.rid = src.rid JOIN reach ON reach.rid = src.rid JOIN src o ON o.rid = reach.other GROUP BY src.rid, src.doc_id"""

QUERIES = {"op6_jaccard_join": op6_jaccard_join}
SQL = {"op6_jaccard_join": _SQL}
