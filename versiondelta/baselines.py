"""What the comparison is measured against: marks inside the data, logs, timestamps, plain matching."""

from __future__ import annotations

from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from .textnorm import draw


def by_version_tag(old: DataFrame, new: DataFrame) -> DataFrame:
    """(e, change) from entities with a version tag (e, tag)."""
    both = old.select("e", F.col("tag").alias("t1")).join(new.select("e", F.col("tag").alias("t2")), "e", "full_outer")
    change = F.when(F.col("t1").isNull(), "add").when(F.col("t2").isNull(), "delete").when(F.col("t1") == F.col("t2"), "remain").otherwise("update")
    return both.select("e", change.alias("change"))


def by_deprecation(old: DataFrame, new: DataFrame) -> DataFrame:
    """(e, change) from deprecation flags (e, deprecated): a flag set counts as deleted."""
    live = lambda d: d.filter(~F.col("deprecated")).select("e")
    gone = live(old).join(live(new), "e", "left_anti").select("e", F.lit("delete").alias("change"))
    fresh = live(new).join(live(old), "e", "left_anti").select("e", F.lit("add").alias("change"))
    return gone.unionByName(fresh).unionByName(live(old).join(live(new), "e").select("e", F.lit("remain").alias("change")))


def snapshot(quads: DataFrame, at: str) -> DataFrame:
    """Triples valid at a time: (s, p, o) with valid_from <= at < valid_to (null: still valid)."""
    t = F.lit(at).cast("timestamp_ntz")
    return quads.filter((F.col("valid_from") <= t) & (F.col("valid_to").isNull() | (F.col("valid_to") > t))).select("s", "p", "o")


def by_quads(quads: DataFrame, t1: str, t2: str) -> DataFrame:
    """(s, change, o1, o2) between two times, for one value per subject and predicate."""
    a, b = snapshot(quads, t1).withColumnRenamed("o", "o1"), snapshot(quads, t2).withColumnRenamed("o", "o2")
    change = F.when(F.col("o1").isNull(), "add").when(F.col("o2").isNull(), "delete").when(F.col("o1") == F.col("o2"), "remain").otherwise("update")
    return a.join(b, ["s", "p"], "full_outer").select("s", change.alias("change"), "o1", "o2")


def by_log(log: DataFrame) -> DataFrame:
    """(e, op): the last operation on an entity wins."""
    return log.groupBy("e").agg(F.max_by("op", "seq").alias("op"))


def lossy(log: DataFrame, seed: int, lost: int) -> DataFrame:
    """The log without a hashed share of ``lost`` basis points of its entries."""
    return log.filter(draw(f"{seed}l", F.col("seq").cast("string"), 10_000) >= lost)
