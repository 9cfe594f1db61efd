"""Equivalence classes over chains of references, and hierarchy closures."""

from __future__ import annotations

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from .storage import written


def equivalence_components(pairs: DataFrame, most_rounds: int = 100) -> DataFrame:
    """(v, component): least vertex reachable over ``pairs`` (a, b), by label propagation with pointer jumps.

    Each round is written to the shared folder; the driver reads one count a round. The cap raises.
    """
    edges = written(pairs.select("a", "b").unionByName(pairs.select(F.col("b").alias("a"), F.col("a").alias("b"))).distinct(), "closure")
    now = written(edges.select(F.col("a").alias("v")).distinct().select("v", F.col("v").alias("component")), "closure")
    for _ in range(most_rounds):
        seen = edges.join(now.withColumnRenamed("v", "b"), "b").groupBy(F.col("a").alias("v")).agg(F.min("component").alias("near"))
        step = now.join(seen, "v").select("v", F.least("component", "near").alias("to"), F.col("component").alias("was"))
        jump = step.select(F.col("v").alias("to"), F.col("to").alias("then"))
        after = written(step.join(jump, "to").select("v", F.least("to", "then").alias("component"), "was"), "closure")
        if after.filter("component <> was").isEmpty():
            return after.select("v", "component")
        now = after.select("v", "component")
    raise RuntimeError(f"labels still moved after {most_rounds} rounds")


def ancestors(spark: SparkSession, edges: DataFrame, depth: int = 50) -> DataFrame:
    """(child, ancestor, steps) by a recursive query over (child, parent) edges."""
    edges.createOrReplaceTempView("versiondelta_edges")
    return spark.sql(f"""
        WITH RECURSIVE up(child, ancestor, steps) AS (
          SELECT child, parent, 1 FROM versiondelta_edges
          UNION ALL
          SELECT up.child, e.parent, up.steps + 1 FROM up JOIN versiondelta_edges e ON e.child = up.ancestor WHERE up.steps < {depth})
        SELECT child, ancestor, steps FROM up""")
