"""Threshold and top-k sweeps: pairs are scored once, every setting is a filter of them."""

from __future__ import annotations

from pyspark.sql import DataFrame, SparkSession, Window
from pyspark.sql import functions as F

from .metrics import with_measures


def settings(spark: SparkSession, thresholds: list[int], ks: list[int]) -> DataFrame:
    return spark.createDataFrame([(s, k) for s in thresholds for k in ks], "s_ppm long, k long")


def sweep(scored: DataFrame, params: DataFrame) -> DataFrame:
    """(s_ppm, k, onto, e1, e2, score_ppm): mutual-best updates for every setting.

    The rank within the old entity does not depend on the threshold, so one window serves all of them;
    the settings are a table of a few rows and are broadcast.
    """
    ranked = scored.withColumn("rank", F.row_number().over(Window.partitionBy("onto", "e1").orderBy(F.desc("score_ppm"), "e2")))
    rows = ranked.join(F.broadcast(params), (F.col("score_ppm") >= F.col("s_ppm")) & (F.col("rank") <= F.col("k")))
    first = lambda e, other: F.row_number().over(Window.partitionBy("s_ppm", "k", "onto", e).orderBy(F.desc("score_ppm"), other))
    return rows.withColumn("r1", first("e1", "e2")).withColumn("r2", first("e2", "e1")).filter("r1 = 1 and r2 = 1").select("s_ppm", "k", "onto", "e1", "e2", "score_ppm")


def sweep_counts(matches: DataFrame, params: DataFrame, n_remain: DataFrame, n_old: DataFrame, n_new: DataFrame, truth: DataFrame) -> DataFrame:
    """Per setting: sizes of the four classes and the update measures."""
    gold = truth.filter("change = 'update'").select("onto", "e1", "e2", F.lit(1).alias("is_gold"))
    found = matches.join(gold, ["onto", "e1", "e2"], "left").groupBy("s_ppm", "k").agg(F.count("*").alias("update"), F.count("is_gold").alias("hit"))
    same, n, m = (d.agg(F.count("*").alias("n")).select("n").scalar() for d in (n_remain, n_old, n_new))
    total = gold.agg(F.count("*").alias("n")).select("n").scalar()
    rows = params.join(found, ["s_ppm", "k"], "left").select("s_ppm", "k", same.alias("remain"), F.coalesce("update", F.lit(0)).alias("update"), F.coalesce("hit", F.lit(0)).alias("hit"), n.alias("n_old"), m.alias("n_new"), total.alias("gold"))
    sized = rows.select("s_ppm", "k", "remain", "update", (F.col("n_new") - F.col("remain") - F.col("update")).alias("add"), (F.col("n_old") - F.col("remain") - F.col("update")).alias("delete"), "hit", "gold", F.col("update").alias("pred"))
    return with_measures(sized).drop("pred")


def compare_xref(off: DataFrame, on: DataFrame) -> DataFrame:
    """Measures per class without and with cross-references side by side, and the gain in F1."""
    both = off.withColumn("xref", F.lit("off")).unionByName(on.withColumn("xref", F.lit("on")))
    wide = both.groupBy("change").pivot("xref", ["off", "on"]).agg(F.first("precision").alias("precision"), F.first("recall").alias("recall"), F.first("f1").alias("f1"))
    return wide.withColumn("gain", F.round(F.col("on_f1") - F.col("off_f1"), 6))


def class_flips(low: DataFrame, high: DataFrame) -> DataFrame:
    """Entities whose class differs between two runs: (onto, side, e, at_low, at_high)."""
    flat = lambda d, n: d.select("onto", F.explode(F.array(F.struct(F.lit("old").alias("side"), F.col("e1").alias("e")), F.struct(F.lit("new").alias("side"), F.col("e2").alias("e")))).alias("x"), F.col("change").alias(n)).select("onto", "x.side", "x.e", n).filter("e is not null")
    return flat(low, "at_low").join(flat(high, "at_high"), ["onto", "side", "e"]).filter("at_low <> at_high")
