"""Connected components by alternating star contraction; nothing but counts reaches the driver."""

from __future__ import annotations

from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from .common import written


def _large(edges: DataFrame) -> DataFrame:
    """Every larger neighbour of a vertex is hung on the vertex' least neighbour or itself."""
    both = edges.select(F.col("a").alias("v"), F.col("b").alias("n")).unionAll(edges.select(F.col("b").alias("v"), F.col("a").alias("n")))
    least = both.groupBy("v").agg(F.least(F.min("n"), F.col("v")).alias("m"))
    larger = both.filter("n > v")
    return larger.join(least, "v").select(F.col("n").alias("b"), F.col("m").alias("a")).distinct()


def _small(edges: DataFrame) -> DataFrame:
    """Every smaller-or-equal neighbour of a vertex, and the vertex, are hung on the least of them."""
    least = edges.groupBy(F.col("b").alias("v")).agg(F.min("a").alias("m"))
    hung = edges.join(least, F.col("b") == F.col("v")).select(F.col("a").alias("b"), F.col("m").alias("a"))
    return hung.unionAll(least.select(F.col("v").alias("b"), F.col("m").alias("a"))).filter("a < b").distinct()


def _settled(edges: DataFrame) -> bool:
    """Whether ``edges`` are stars: every vertex hangs on one other or has others hung on it, not both."""
    ends = edges.select(F.col("b").alias("v"), F.lit(1).alias("hung"), F.lit(0).alias("root")).unionAll(edges.select(F.col("a").alias("v"), F.lit(0).alias("hung"), F.lit(1).alias("root")))
    return not ends.groupBy("v").agg(F.sum("hung").alias("hung"), F.max("root").alias("root")).agg(F.max(F.col("hung") + F.col("root") > 1)).first()[0]


def stars_of(edges: DataFrame, most_rounds: int = 60) -> DataFrame:
    """(a, b): every vertex b of the undirected ``edges`` (a, b) that reaches a lesser one, with the least vertex a it reaches.

    Self loops are ignored. Each round is written to the shared folder; the end is reached when the edges are stars.
    """
    now = written(edges.select(F.least("a", "b").alias("a"), F.greatest("a", "b").alias("b")).filter("a < b").distinct(), "cc")
    for _ in range(most_rounds):
        if _settled(now):
            return now
        now = written(_small(_large(now)).select("a", "b"), "cc")
    raise RuntimeError(f"components did not settle in {most_rounds} rounds")


def components(edges: DataFrame, most_rounds: int = 60) -> DataFrame:
    """(v, component) for every vertex of the undirected ``edges`` (a, b) that has another neighbour: the least vertex it reaches."""
    return members(stars_of(edges, most_rounds))


def members(stars: DataFrame) -> DataFrame:
    """(v, component) of every vertex of ``stars``, as ``stars_of`` gives them."""
    return stars.select(F.col("b").alias("v"), F.col("a").alias("component")).unionAll(stars.select(F.col("a").alias("v"), F.col("a").alias("component")).distinct())
