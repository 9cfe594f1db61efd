"""The counting laws that tie the four classes together."""

from __future__ import annotations

from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F


def count_law(changes: DataFrame, old: DataFrame, new: DataFrame) -> DataFrame:
    """(n_old, n_new, remain, update, add, delete, defect): the defect is zero for one-to-one results."""
    n = old.agg(F.count("*").alias("n_old")).select("n_old").scalar()
    m = new.agg(F.count("*").alias("n_new")).select("n_new").scalar()
    per = [F.count_if(F.col("change") == c).alias(c) for c in ("remain", "update", "add", "delete")]
    row = changes.agg(*per).select(n.alias("n_old"), m.alias("n_new"), "remain", "update", "add", "delete")
    return row.withColumn("defect", F.col("n_old") + F.col("n_new") - 2 * (F.col("remain") + F.col("update")) - F.col("add") - F.col("delete"))


def many_defect(pairs: DataFrame) -> DataFrame:
    """What the defect must be for a many-to-many result: distinct ends minus twice the pairs."""
    return pairs.agg((F.countDistinct("e1") + F.countDistinct("e2") - 2 * F.count("*")).alias("defect"))


def delta_law(a: DataFrame, b: DataFrame) -> DataFrame:
    """Signed differences of class counts between two runs, and whether matches gained equal adds and deletes lost."""
    count = lambda d, x: d.groupBy().agg(*[F.count_if(F.col("change") == c).alias(f"{c}_{x}") for c in ("remain", "update", "add", "delete")])
    both = count(a, "a").join(count(b, "b"))
    d = {c: F.col(f"{c}_b") - F.col(f"{c}_a") for c in ("remain", "update", "add", "delete")}
    match = d["remain"] + d["update"]
    return both.select(*[v.alias(f"d_{c}") for c, v in d.items()], ((match == -d["add"]) & (match == -d["delete"])).alias("holds"))


def recall_direction(hit_delta: Column) -> Column:
    return F.when(hit_delta > 0, "up").when(hit_delta < 0, "down").otherwise("unchanged")


def precision_direction(hit: Column, pred: Column, d_pred: Column, d_hit: Column) -> Column:
    """For gains: hit * d_pred against d_hit * pred, cross-multiplied whole numbers."""
    left, right = hit * d_pred, d_hit * pred
    return F.when(left < right, "up").when(left > right, "down").otherwise("unchanged")


def precision_direction_loss(hit: Column, pred: Column, d_pred: Column, d_hit: Column) -> Column:
    """For losses of ``d_pred`` predictions and ``d_hit`` hits the direction is the opposite."""
    left, right = hit * d_pred, d_hit * pred
    return F.when(left > right, "up").when(left < right, "down").otherwise("unchanged")
