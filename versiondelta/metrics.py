"""Precision, recall and F1 of change classes, and the candidate reduction.

Undefined values are null: precision without predictions, recall without truth, F1 without both.
"""

from __future__ import annotations

from pyspark.sql import DataFrame
from pyspark.sql import functions as F


def scored_counts(pred: DataFrame, truth: DataFrame, by: list[str], keys: tuple[str, ...] = ("e1", "e2")) -> DataFrame:
    """(by..., pred, gold, hit) from one null-safe full outer join."""
    cols = [*by, *keys]
    p, g = pred.select(*cols).distinct(), truth.select(*[F.col(c).alias(f"g_{c}") for c in cols]).distinct()
    on = [F.col(c).eqNullSafe(F.col(f"g_{c}")) for c in cols]
    both = p.withColumn("in_p", F.lit(True)).join(g.withColumn("in_g", F.lit(True)), on, "full_outer")
    named = both.select(*[F.coalesce(c, f"g_{c}").alias(c) for c in by], F.col("in_p").isNotNull().alias("in_p"), F.col("in_g").isNotNull().alias("in_g"))
    return named.groupBy(*by).agg(F.count_if("in_p").alias("pred"), F.count_if("in_g").alias("gold"), F.count_if(F.col("in_p") & F.col("in_g")).alias("hit"))


def with_measures(counts: DataFrame) -> DataFrame:
    """``precision``, ``recall`` and ``f1`` rounded to six digits."""
    hit, pred, gold = (F.col(c).cast("double") for c in ("hit", "pred", "gold"))
    return counts.select("*", F.round(F.try_divide(hit, pred), 6).alias("precision"), F.round(F.try_divide(hit, gold), 6).alias("recall"), F.round(F.try_divide(2 * hit, pred + gold), 6).alias("f1"))


def by_change(pred: DataFrame, truth: DataFrame, extra: tuple[str, ...] = ()) -> DataFrame:
    return with_measures(scored_counts(pred, truth, [*extra, "change"]))


def entity_level(pred: DataFrame, truth: DataFrame) -> DataFrame:
    """Update scored by the old entity only: a near but different target counts."""
    return with_measures(scored_counts(pred.filter("change = 'update'"), truth.filter("change = 'update'"), ["change"], ("e1",)))


def pooled(pred: DataFrame, truth: DataFrame) -> DataFrame:
    """Remain and update mixed in one measure, the pitfall."""
    mix = lambda d: d.filter("change in ('remain', 'update')").withColumn("change", F.lit("matched"))
    return with_measures(scored_counts(mix(pred), mix(truth), ["change"]))


def candidate_reduction(n: DataFrame, before: str, after: str) -> DataFrame:
    return n.withColumn("left_ppm", F.floor(F.try_divide(F.col(after) * 1_000_000, F.col(before))))


def replica_stats(rows: DataFrame, by: list[str], value: str) -> DataFrame:
    return rows.groupBy(*by).agg(F.count("*").alias("n"), F.round(F.avg(value), 6).alias("mean"), F.round(F.stddev_samp(value), 6).alias("spread"))
