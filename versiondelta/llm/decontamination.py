"""Benchmark decontamination by q-gram lemma filtering (operator 1).

A benchmark passage of m characters (code points of the normal form: lower case, every run of other
characters than letters and digits, of any script, one space) leaks into a document if some stretch of the document is within
``k = floor(rate * m)`` edits of it. By the q-gram lemma such a stretch shares at least
``m - q + 1 - q * k`` of the passage's q-grams, all on neighbouring diagonals. So

1. k edits cut a passage into k + 1 untouched pieces, the longest of at least ``(m - k) / (k + 1)``
   characters, so some run of neighbouring q-grams must all be grams of passages: q-grams at a
   stride are looked up in a bitmap, runs are grown around neighbouring hits, and only what a whole passage
   around a run spans goes on to the exact lookup;
2. the hits left are put on diagonals (place in the document minus place in the passage), which
   are cut into bands of width ``2 (k + 1)`` that overlap by half; a band keeps its passage only
   if it holds enough distinct q-grams of it;
3. each region left is verified by banded alignment: a row has the region's diagonals and k on either side, no more.

The passages are sent to the tasks in blocks of at most ``block_chars`` characters, the
documents are read once per block; a passage longer than a block is a block of its own. ``k`` is lowered where the bound would fall
below one; passages shorter than q are looked for as they are, at word borders.

Edge cases: null or empty texts and passages never match; a passage without item_id is not reported, but
its documents are left out by ``without_leaks``; equal passages under several item_ids
each report; repeated document rows each report; extra columns are ignored; a document matching
a passage several times reports the best (fewest edits, then leftmost) stretch.
"""

from __future__ import annotations

from collections.abc import Iterator
from dataclasses import dataclass
from functools import reduce

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from .common import once_per_worker, release_worker_memory, table, written

HIT = "doc_id long, item_id long, start long, stop long, edits long"


@dataclass(frozen=True)
class LeakSpec:
    """Edits allowed per passage character, and the characters of passages in one block."""

    rate: float = 0.05
    block_chars: int = 4_000_000


STRETCH = 1_000_000  # characters of documents that are searched at a time; a worker needs some fifty bytes for each
Q = 8  # characters of a gram, one byte each; eight bytes are one 64-bit number


def letters():
    """For each code point the byte that stands for it in grams: itself or, outside ASCII, one of the upper 128; 32 for what is no
    letter or digit, 0 for the mark between texts. Equal texts have equal bytes and an edit of a character is one of a byte, so the
    lemma holds; alignment compares code points."""
    import numpy as np

    table = np.full(0x110000, 32, np.uint8)
    known = np.fromiter((c for c in range(0x110000) if chr(c).isalnum()), np.int64)
    table[known] = np.where(known < 128, known, 128 + known % 128)
    table[0] = 0
    return table


def normalised(texts: list[str | None]):
    """All texts in normal form, one after the other with a mark between: code points, their bytes, and where each text starts and stops."""
    import numpy as np

    joined = "\0".join((t or "").replace("\0", " ") for t in texts).lower()
    points = np.frombuffer(joined.encode("utf-32-le", "surrogatepass"), np.uint32)
    data = once_per_worker(("letters",), letters)[points]
    solid = np.flatnonzero(data != 32)
    points, data = points[solid], data[solid]
    gap = (np.diff(solid) > 1) & (data[:-1] != 0) & (data[1:] != 0)
    at = np.arange(len(solid)) + np.concatenate(([0], np.cumsum(gap))) if len(solid) else solid
    size = int(at[-1]) + 1 if len(solid) else 0
    out, codes = np.full(size, 32, np.uint32), np.full(size, 32, np.uint8)
    out[at], codes[at] = points, data
    marks = np.flatnonzero(codes == 0)
    return out, codes, np.concatenate(([0], marks + 1)), np.concatenate((marks, [size]))


def text_of(points) -> str:
    return points.tobytes().decode("utf-32-le", "surrogatepass")


def normal(text: str | None) -> str:
    """The normal form of one text."""
    return text_of(normalised([text])[0])


def grams(data: bytes):
    """All overlapping q-grams of ``data`` as 64-bit numbers."""
    import numpy as np

    n = len(data) - Q + 1
    return np.ndarray((max(n, 0),), "<u8", data, strides=(1,)).astype(np.uint64) if n > 0 else np.empty(0, np.uint64)


def banded(pattern, text, low: int, high: int, most: int) -> tuple[int, int, int] | None:
    """Fewest edits (at most ``most``) of ``pattern`` against a stretch of ``text`` (code points): (edits, start, stop).

    Only alignments that start on a diagonal from ``low`` to ``high`` are asked for; with ``most`` edits they stay within ``most``
    diagonals of it, so a row has ``high - low + 2 most + 1`` cells, whatever the lengths. A row whose least value exceeds
    ``most`` ends the search.
    """
    import numpy as np

    first, width, n, far = low - most, high - low + 2 * most + 1, len(text), most + 1
    steps = np.arange(width)
    padded = np.full(len(pattern) + width + 1, 0xFFFFFFFF, np.uint32)  # text from column first - 1 on, nothing outside
    a, z = max(0, first - 1), min(n, first + len(pattern) + width)
    if z > a:
        padded[a - first + 1 : z - first + 1] = text[a:z]
    begin = first + steps
    row = np.where((begin >= 0) & (begin <= n), 0, far)
    for i in range(1, len(pattern) + 1):
        diagonal = row + (padded[i : i + width] != pattern[i - 1])
        above = np.append(row[1:] + 1, far)
        take = diagonal <= above
        best = np.where(take, diagonal, above)
        origin = np.where(take, begin, np.append(begin[1:], 0))
        column = first + i + steps
        best[(column < 0) | (column > n)] = far
        lowest = np.minimum.accumulate(best - steps)  # insertions run to the right
        source = np.maximum.accumulate(np.where(best - steps == lowest, steps, 0))
        row, begin = np.minimum(lowest + steps, far), origin[source]
        if row.min() > most:
            return None
    j = int(np.argmin(row))
    return (int(row[j]), int(begin[j]), first + len(pattern) + j) if row[j] <= most else None


class Passages:
    """The compiled block of passages: bitmap, sorted grams with their places, bounds and budgets."""

    def __init__(self, items: list[tuple[int, str]], rate: float) -> None:
        import numpy as np

        points, data, starts, stops = normalised([t for _, t in items])
        own = [(i, points[a:z], data[a:z].tobytes()) for (i, _), a, z in zip(items, starts, stops)]
        self.short = [(i, text_of(p)) for i, p, _ in own if 0 < len(p) < Q]
        own = [x for x in own if len(x[1]) >= Q]
        self.ids, self.text = [i for i, _, _ in own], [p for _, p, _ in own]
        size = np.array([len(p) for p in self.text], np.int64)
        self.budget = np.minimum((size * rate).astype(np.int64), (size - Q) // Q)
        self.bound = size - Q + 1 - Q * self.budget
        codes = np.concatenate([grams(d) for _, _, d in own] or [np.empty(0, np.uint64)])
        item = np.repeat(np.arange(len(own)), size - Q + 1)
        place = np.concatenate([np.arange(n - Q + 1) for n in size] or [np.empty(0, np.int64)])
        order = np.argsort(codes, kind="stable")
        self.codes, self.item, self.place = codes[order], item[order], place[order]
        self.flat, self.grams = codes, size - Q + 1
        self.base = np.concatenate(([0], np.cumsum(self.grams)))
        self.shift = np.uint64(64 - max(16, min(24, int(len(codes)).bit_length() + 6)))
        self.bits = np.zeros(1 << int(64 - self.shift), bool)
        self.bits[self.slot(self.codes)] = True
        # the run of neighbouring grams that every allowed region must show, and the stride that meets it twice
        self.runs = -(-(size - self.budget) // (self.budget + 1)) - Q + 1
        self.run = int(self.runs.min()) if len(own) else 1
        self.stride = max(1, self.run // 2)

    def slot(self, codes):
        import numpy as np

        return (codes * np.uint64(0x9E3779B97F4A7C15)) >> self.shift

    def seeds(self, buffer: bytes):
        """Places at the stride from which ``stride + 1`` neighbouring grams are in the bitmap, in long enough runs."""
        import numpy as np

        n = len(buffer) - Q + 1
        if n <= 0 or not len(self.codes):
            return np.empty(0, np.int64)
        every = np.ndarray((n,), "<u8", buffer, strides=(1,))
        hits = lambda at: self.bits[self.slot(every[at])]
        step = self.stride
        hit = self.bits[self.slot(np.ndarray((-(-n // step),), "<u8", buffer, strides=(step,)).astype(np.uint64))]
        seeds = np.flatnonzero(hit[:-1] & hit[1:]) * step if step > 1 else np.flatnonzero(hit)
        for k in sorted(range(1, step), key=lambda k: abs(k - step // 2)):
            seeds = seeds[hits(seeds + k)]
        if step > 1:
            grown, left, right = np.full(len(seeds), step + 1), np.ones(len(seeds), bool), np.ones(len(seeds), bool)
            for k in range(1, self.run - step):
                left &= (seeds >= k) & hits(np.maximum(seeds - k, 0))
                right &= (seeds + step + k < n) & hits(np.minimum(seeds + step + k, n - 1))
                grown += left.astype(np.int64) + right
            seeds = seeds[grown >= self.run]
        return seeds

    def find(self, buffer: bytes, starts, stops):
        """(document number, item number, low and high diagonal) of every region that keeps its passage's bound."""
        import numpy as np

        seeds, step = self.seeds(buffer), self.stride
        if not len(seeds):
            return []
        every = np.ndarray((len(buffer) - Q + 1,), "<u8", buffer, strides=(1,))
        a, z = np.searchsorted(self.codes, every[seeds]), np.searchsorted(self.codes, every[seeds], "right")
        found: set[tuple[int, int, int]] = set()
        ends = np.cumsum(z - a)
        for lo, hi in self.parts(ends):  # parts of a bounded number of occurrences
            times = (z - a)[lo:hi]
            at = np.repeat(a[lo:hi] - np.concatenate(([0], np.cumsum(times)[:-1])), times) + np.arange(int(times.sum()))
            seed, item, place = np.repeat(seeds[lo:hi], times), self.item[at], self.place[at]
            same = lambda k, seed, item, place: (
                (place + k >= 0) & (place + k < self.grams[item]) & (seed + k >= 0) & (seed + k < len(every))
                & (self.flat[np.clip(self.base[item] + place + k, 0, len(self.flat) - 1)] == every[np.clip(seed + k, 0, len(every) - 1)])
            )
            ok = same(step, seed, item, place) | (self.runs[item] <= 1)  # a passage may be due one gram only
            seed, item, place = seed[ok], item[ok], place[ok]
            grown, left, right = np.full(len(seed), step + 1), np.ones(len(seed), bool), np.ones(len(seed), bool)
            for k in range(1, int(self.runs.max()) - step):
                left &= same(-k, seed, item, place)
                right &= same(step + k, seed, item, place)
                grown += left.astype(np.int64) + right
            ok = grown >= self.runs[item]
            seed, item, place = seed[ok], item[ok], place[ok]
            doc = np.searchsorted(starts, seed, "right") - 1
            found.update(zip(doc.tolist(), item.tolist(), ((seed - starts[doc] - place) // (self.budget[item] + 1)).tolist()))
        return [r for d, i, band in sorted(found) if (r := self.region(every, int(starts[d]), int(stops[d]), d, i, band))]

    @staticmethod
    def parts(ends, most: int = 2_000_000):
        import numpy as np

        lo = 0
        while lo < len(ends):
            hi = max(lo + 1, int(np.searchsorted(ends, (ends[lo - 1] if lo else 0) + most, "right")))
            yield lo, hi
            lo = hi

    def region(self, every, begin: int, stop: int, d: int, i: int, band: int):
        """The lemma's count for one band and its two halves of overlap: the region, or None below the bound."""
        import numpy as np

        half, size = int(self.budget[i]) + 1, int(self.grams[i])
        low, high = (band - 1) * half, (band + 2) * half - 1
        first, last = max(begin, begin + low), min(stop - Q + 1, begin + high + size)
        own = self.flat[self.base[i] : self.base[i + 1]]
        order = np.argsort(own, kind="stable")
        codes = every[first:last].astype(np.uint64)
        a, z = np.searchsorted(own[order], codes), np.searchsorted(own[order], codes, "right")
        at = np.repeat(a - np.concatenate(([0], np.cumsum(z - a)[:-1])), z - a) + np.arange(int((z - a).sum()))
        place = order[at]
        diagonal = np.repeat(np.arange(first, last), z - a) - begin - place
        keep = (diagonal >= low) & (diagonal <= high)
        if len(np.unique(place[keep])) < self.bound[i]:
            return None
        return d, i, int(diagonal[keep].min()), int(diagonal[keep].max())

    def leaks(self, texts: list[str | None]):
        """(document number, item_id, start, stop, edits) of every leaking passage, positions in the normal form."""
        points, data, starts, stops = normalised(texts)
        best: dict[tuple[int, int], tuple[int, int, int]] = {}
        for d, i, low, high in self.find(data.tobytes(), starts, stops):
            if found := banded(self.text[i], points[starts[d] : stops[d]], low, high, int(self.budget[i])):
                best[d, self.ids[i]] = min(best.get((d, self.ids[i]), found), found)
        for d in range(len(texts)) if self.short else ():
            padded = f" {text_of(points[starts[d] : stops[d]])} "
            for i, p in self.short:
                if (at := padded.find(f" {p} ")) >= 0:
                    best[d, i] = (0, at, at + len(p))
        return [(d, i, start, stop, edits) for (d, i), (edits, start, stop) in sorted(best.items())]


def blocks(items: DataFrame, spec: LeakSpec, id_col: str = "item_id", text_col: str = "text") -> Iterator[list[tuple[int, str]]]:
    """The passages in blocks of a bounded number of characters, one block at a time on the driver."""
    held, size = [], 0
    for row in items.select(F.col(id_col).alias("i"), F.col(text_col).alias("t")).filter("t is not null and i is not null").distinct().toLocalIterator():
        if held and size + len(row.t) > spec.block_chars:
            yield held
            held, size = [], 0
        held.append((row.i, row.t))
        size += len(row.t)
    if held:
        yield held


def leaks(docs: DataFrame, items: DataFrame, id_col: str = "doc_id", text_col: str = "text", spec: LeakSpec = LeakSpec()) -> DataFrame:
    """One row per document row and passage that leaks into it."""
    spark = docs.sparkSession
    source = docs.select(F.col(id_col).cast("long").alias("doc_id"), F.col(text_col).alias("text")).filter("text is not null")

    def run_on(shared):
        def run(batches: Iterator) -> Iterator:
            import pyarrow as pa

            release_worker_memory()
            passages = Passages(shared.value, spec.rate)
            for b in batches:
                ids, texts = b.column(0).to_pylist(), b.column(1)
                rows, at = [], 0
                while at < len(ids):  # stretches of a bounded number of characters
                    part, size = [], 0
                    while at + len(part) < len(ids) and size < STRETCH:
                        part.append(texts[at + len(part)].as_py())
                        size += len(part[-1])
                    rows += [(ids[at + d], *rest) for d, *rest in passages.leaks(part)]
                    at += len(part)
                yield pa.RecordBatch.from_arrays([pa.array([r[j] for r in rows], pa.int64()) for j in range(5)], names=["doc_id", "item_id", "start", "stop", "edits"])

        return run

    parts = [source.mapInArrow(run_on(spark.sparkContext.broadcast(block)), HIT) for block in blocks(items, spec)]
    return reduce(DataFrame.unionAll, parts) if parts else spark.createDataFrame([], HIT)


def without_leaks(docs: DataFrame, items: DataFrame, id_col: str = "item_id", text_col: str = "text", spec: LeakSpec = LeakSpec()) -> DataFrame:
    """``docs`` (with a ``text`` column) without the rows into which a passage leaks; nothing is shuffled."""
    spark, at = docs.sparkSession, docs.columns.index("text")

    def run_on(shared):
        def run(batches: Iterator) -> Iterator:
            import pyarrow as pa

            release_worker_memory()
            passages = Passages(shared.value, spec.rate)
            for b in batches:
                begin = 0
                while begin < b.num_rows:  # stretches of a bounded number of characters
                    part, size = [], 0
                    while begin + len(part) < b.num_rows and size < STRETCH:
                        part.append(b.column(at)[begin + len(part)].as_py())
                        size += len(part[-1] or "")
                    leaking = {d for d, *_ in passages.leaks(part)}
                    yield b.slice(begin, len(part)).filter(pa.array([d not in leaking for d in range(len(part))], pa.bool_()))
                    begin += len(part)

        return run

    named = items.select(F.coalesce(F.col(id_col), F.lit(-1)).alias(id_col), text_col)
    for n, block in enumerate(blocks(named, spec, id_col, text_col)):
        if n:  # one block's worker a task at a time
            docs = written(docs, "unleaked")
        docs = docs.mapInArrow(run_on(spark.sparkContext.broadcast(block)), docs.schema)
    return docs


def op1_decontamination(spark: SparkSession, sf_dir: str) -> DataFrame:
    return leaks(table(spark, sf_dir, "documents"), table(spark, sf_dir, "benchmark"))


QUERIES = {"op1_decontamination": op1_decontamination}
SQL = {"op1_decontamination": None}
