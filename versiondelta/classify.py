"""The four change classes of two entity sets (onto, e, name).

Exact names are taken first (remain), so nothing about thresholds can touch them; the rest is
matched by score (update); what is left on either side is delete or add. ``e1`` is null for an added
entity and ``e2`` for a deleted one.
"""

from __future__ import annotations

from collections.abc import Callable

from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from .assign import one_to_one, top_k
from .similarity import FULL
from .spec import RunSpec
from .storage import written
from .textnorm import normalise

Scorer = Callable[[DataFrame, DataFrame], DataFrame]


def exact_diff(old: DataFrame, new: DataFrame) -> DataFrame:
    """(change, onto, e1, e2) by names alone: one full outer join gives remain, delete and add at once."""
    a, b = old.select(F.col("onto").alias("o1"), F.col("e").alias("e1")), new.select(F.col("onto").alias("o2"), F.col("e").alias("e2"))
    both = a.join(b, (F.col("o1") == F.col("o2")) & (F.col("e1") == F.col("e2")), "full_outer")
    change = F.when(F.col("e2").isNull(), "delete").when(F.col("e1").isNull(), "add").otherwise("remain")
    return both.select(change.alias("change"), F.coalesce("o1", "o2").alias("onto"), "e1", "e2")


def remain(old: DataFrame, new: DataFrame) -> DataFrame:
    return old.select("onto", "e").join(new.select("onto", "e"), ["onto", "e"]).select(F.lit("remain").alias("change"), "onto", F.col("e").alias("e1"), F.col("e").alias("e2"), F.lit(FULL).cast("long").alias("score_ppm"))


#: Bits of the filter that ``_only`` broadcasts (2 MB).
BITS = 1 << 24


def _only(rows: DataFrame, other: DataFrame) -> DataFrame:
    """``rows`` whose entity ``other`` lacks.

    Rows with sets are not shuffled to find that out: the identifiers are, and a filter of ``BITS`` bits over those that are left lets few
    other rows through to the join that decides.
    """
    on, keys = ["onto", "e"], rows.select("onto", "e").join(other.select("onto", "e"), ["onto", "e"], "left_anti")
    if not any(kind.startswith("array") for _, kind in rows.dtypes):
        return rows.join(other.select("onto", "e"), on, "left_anti")
    left = written(keys.select(F.col("onto").alias("o"), F.col("e").alias("i")).distinct(), "residual")
    place = lambda *c: F.pmod(F.xxhash64(*c), F.lit(BITS))
    at = left.select(place("o", "i").alias("h")).select(F.expr("h div 64").alias("w"), F.expr("shiftleft(1L, cast(h % 64 as int))").alias("b"))
    words = at.unionByName(rows.sparkSession.range(BITS // 64).select(F.col("id").alias("w"), F.lit(0).cast("long").alias("b"))).groupBy("w").agg(F.bit_or("b").alias("b"))
    bits = written(words.agg(F.sort_array(F.collect_list(F.struct("w", "b"))).alias("x")).select(F.col("x.b").alias("bits")), "bits")
    h = place("onto", "e")
    maybe = rows.join(F.broadcast(bits), F.getbit(F.element_at("bits", (F.floor(h / 64) + 1).cast("int")), (h % 64).cast("int")) == 1).select(*rows.columns)
    return maybe.join(left, F.col("onto").eqNullSafe(F.col("o")) & F.col("e").eqNullSafe(F.col("i")), "left_semi")


def residuals(old: DataFrame, new: DataFrame) -> tuple[DataFrame, DataFrame]:
    return _only(old, new), _only(new, old)


def convention_updates(old: DataFrame, new: DataFrame, conf_ppm: int) -> DataFrame:
    """Pairs of different names with one normal form (camel case, underscores and the like), score pinned."""
    a = old.select("onto", F.col("e").alias("e1"), F.col("name").alias("a"))
    b = new.select(F.col("onto").alias("onto2"), F.col("e").alias("e2"), F.col("name").alias("b"))
    same = (F.col("onto") == F.col("onto2")) & (normalise(F.col("a")) == normalise(F.col("b"))) & (F.col("e1") != F.col("e2"))
    return a.join(b, same).select("onto", "e1", "e2", F.lit(conf_ppm).cast("long").alias("score_ppm"))


def updates(scored: DataFrame, spec: RunSpec) -> DataFrame:
    """Top-k per old entity, threshold, one-to-one: (change, onto, e1, e2, score_ppm)."""
    kept = top_k(scored.filter(F.col("score_ppm") >= spec.threshold_ppm), spec.k)
    won = one_to_one(kept.select("onto", "e1", "e2", "score_ppm"), spec.how)
    return won.select(F.lit("update").alias("change"), "onto", "e1", "e2", "score_ppm")


def added(new: DataFrame, matched: DataFrame) -> DataFrame:
    left = new.join(matched.select("onto", F.col("e2").alias("e")), ["onto", "e"], "left_anti")
    return left.select(F.lit("add").alias("change"), "onto", F.lit(None).cast("string").alias("e1"), F.col("e").alias("e2"), F.lit(None).cast("long").alias("score_ppm"))


def deleted(old: DataFrame, matched: DataFrame) -> DataFrame:
    left = old.join(matched.select("onto", F.col("e1").alias("e")), ["onto", "e"], "left_anti")
    return left.select(F.lit("delete").alias("change"), "onto", F.col("e").alias("e1"), F.lit(None).cast("string").alias("e2"), F.lit(None).cast("long").alias("score_ppm"))


def version_diff(old: DataFrame, new: DataFrame, scorer: Scorer, spec: RunSpec = RunSpec()) -> DataFrame:
    """(change, onto, e1, e2, score_ppm): every entity of both versions in exactly one class.

    ``scorer(old_rest, new_rest)`` gives (onto, e1, e2, score_ppm) over what exact names leave.
    """
    same = remain(old, new)
    changed = updates(scorer(*residuals(old, new)), spec)
    matched = written(same.unionByName(changed), "matched")  # read three times
    return matched.unionByName(deleted(old, matched)).unionByName(added(new, matched))


def match_om(scored: DataFrame, spec: RunSpec, relations: tuple[str, ...] = ("eq",)) -> DataFrame:
    """Plain matching: scored pairs of the given relations at or above the threshold, many-to-many."""
    rows = scored if "rel" in scored.columns else scored.withColumn("rel", F.lit("eq"))
    return keep_relations(rows, relations).filter(F.col("score_ppm") >= spec.threshold_ppm)


def keep_relations(alignment: DataFrame, relations: tuple[str, ...]) -> DataFrame:
    return alignment.filter(F.col("rel").isin(*relations))


def split_match(scored: DataFrame, threshold_ppm: int) -> DataFrame:
    return scored.withColumn("is_match", F.col("score_ppm") >= threshold_ppm)


def subsumption_pairs(edges: DataFrame, old: DataFrame, new: DataFrame) -> DataFrame:
    """(e1, e2, rel): old entities below new ones by a hierarchy edge (child, parent)."""
    found = edges.join(old.select(F.col("e").alias("child")), "child").join(new.select(F.col("e").alias("parent")), "parent")
    return found.select(F.col("child").alias("e1"), F.col("parent").alias("e2"), F.lit("sub").alias("rel"))


def as_pairs(changes: DataFrame) -> DataFrame:
    """Single entities as idempotent pairs."""
    return changes.select("change", "onto", F.coalesce("e1", "e2").alias("e1"), F.coalesce("e2", "e1").alias("e2"))
