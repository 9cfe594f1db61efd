"""What the operators share: table access, written intermediate tables, let-binding."""

from __future__ import annotations

from collections.abc import Callable

from pyspark.sql import Column, DataFrame, SparkSession
from pyspark.sql import functions as F

from ..storage import shared_dir, written

__all__ = ["PIECE_MODEL", "WHITE", "free_name", "let", "once_per_worker", "pieces_of", "release_worker_memory", "running", "shared_dir", "table", "without", "words_of", "written"]

#: The six ASCII white-space characters that end a word: \x20 and \x09 to \x0D.
WHITE = " \t\n\x0b\f\r"


def table(spark: SparkSession, sf_dir: str, name: str) -> DataFrame:
    return spark.read.parquet(f"{sf_dir}/{name}.parquet")


def free_name(df: DataFrame, wish: str) -> str:
    """``wish``, lengthened until no column of ``df`` has that name."""
    taken = {c.lower() for c in df.columns}
    while wish.lower() in taken:
        wish += "_"
    return wish


def without(docs: DataFrame, gone: DataFrame, key: str, most_broadcast: int) -> DataFrame:
    """``docs`` without the rows whose ``key`` is in the one column of ``gone``; null keys stay. Broadcast behind a count."""
    name = free_name(docs, "gone")
    gone = written(gone.toDF(name), "gone")
    if gone.count() <= most_broadcast:
        gone = F.broadcast(gone)
    return docs.join(gone, F.col(key) == F.col(name), "left_anti")


def let(value: Column, body: Callable[[Column], Column]) -> Column:
    """``body(value)`` with ``value`` evaluated once, also inside higher-order functions."""
    return F.element_at(F.transform(F.array(value), body), 1)


def words_of(text: Column) -> Column:
    """Maximal runs of characters outside ``WHITE``; null text has none."""
    spaced = F.translate(F.coalesce(text, F.lit("")), WHITE, " " * len(WHITE))
    return F.filter(F.split(spaced, " "), lambda w: w != "")


def running(lengths: Column, block: int = 256) -> Column:
    """Exclusive prefix sums of an int array, by blocks so that cost stays near linear."""

    def within(part: Column) -> Column:
        zero = F.struct(F.lit(0).alias("sum"), F.array().cast("array<int>").alias("out"))
        step = lambda acc, x: F.struct((acc["sum"] + x).alias("sum"), F.array_append(acc["out"], acc["sum"]).alias("out"))
        return F.aggregate(part, zero, step)

    def of_blocks(done: Column) -> Column:
        return let(
            within(F.transform(done, lambda b: b["sum"]))["out"],
            lambda starts: F.flatten(F.transform(done, lambda b, i: F.transform(b["out"], lambda x: x + F.get(starts, i)))),
        )

    parts = F.transform(F.sequence(F.lit(1), F.size(lengths), F.lit(block)), lambda i: within(F.slice(lengths, i, block)))
    return F.when(F.size(lengths) == 0, F.array().cast("array<int>")).otherwise(let(parts, of_blocks))


def once_per_worker(key: tuple, make: Callable):
    """``make()``, kept for later tasks of the same Python worker; the last few keys are kept."""
    import sys
    import types

    held = sys.modules.setdefault("_versiondelta_worker_cache", types.ModuleType("_versiondelta_worker_cache")).__dict__.setdefault("held", {})
    if key not in held:
        while len(held) >= 4:
            held.pop(next(iter(held)))
        held[key] = make()
    return held[key]


def release_worker_memory() -> None:
    """Drops what earlier tasks of another operator keep in this Python worker; called by tasks that need the room."""
    import sys

    if (held := sys.modules.get("_versiondelta_worker_cache")) is not None:
        held.__dict__.get("held", {}).clear()


def pieces_of(path: str) -> list[tuple[str, float, str]]:
    """(piece, score, kind) by identifier, of a sentencepiece model file; kinds: normal, byte, control, unknown, unused."""
    import sentencepiece

    sp = sentencepiece.SentencePieceProcessor(model_file=path)
    kind = lambda i: "byte" if sp.is_byte(i) else "control" if sp.is_control(i) else "unknown" if sp.is_unknown(i) else "unused" if sp.is_unused(i) else "normal"
    return [(sp.id_to_piece(i), sp.get_score(i), kind(i)) for i in range(sp.get_piece_size())]


#: Where the public vocabulary files are; a parameter of every function that reads one.
PIECE_MODEL = "/opt/tokenizers/piece_bpe_32k.model"
