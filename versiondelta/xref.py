"""Cross-references to third ontologies: XREF (ref_id, side, e, e3, score_ppm), side old or new.

Entities of both versions that reach the same reference entity are matched beforehand (prior);
covered entities that are not are known non-matches; only uncovered ones are searched (posterior).
"""

from __future__ import annotations

from pyspark.sql import DataFrame, Window
from pyspark.sql import functions as F

from .classify import Scorer, added, deleted, remain, residuals, updates
from .similarity import FULL
from .spec import RunSpec
from .storage import written
from .textnorm import draw


def cross_reference(alignment: DataFrame, side: str, ref_id: str, threshold_ppm: int) -> DataFrame:
    return alignment.filter(F.col("score_ppm") >= threshold_ppm).select(F.lit(ref_id).alias("ref_id"), F.lit(side).alias("side"), "e", "e3", "score_ppm")


def from_testbed(reference: DataFrame, labels: DataFrame, spec: RunSpec) -> DataFrame:
    """XREF of both sides from ``reference`` (ref_id, onto, e, e3, score_ppm) and the testbed's labels.

    The old side loses pairs of added entities; the new side loses pairs of deleted ones and renames
    updates. ``spec.coverage`` keeps a hashed share of the reference, for the synonyms come from the same source.
    """
    kept = reference.filter(draw(f"{spec.seed}x", F.col("e"), 10_000) < spec.coverage)
    known = kept.join(labels.select("onto", "e", "change", "e_new"), ["onto", "e"])
    old = known.filter("change <> 'add'").select("ref_id", F.lit("old").alias("side"), "onto", "e", "e3", "score_ppm")
    new = known.filter("change <> 'delete'").select("ref_id", F.lit("new").alias("side"), "onto", F.coalesce("e_new", "e").alias("e"), "e3", "score_ppm")
    return old.unionByName(new)


def reference_of(ents: DataFrame, ref_id: str = "alt") -> DataFrame:
    """(ref_id, onto, e, e3, score_ppm): a full reference of an ontology to an outer vocabulary."""
    return ents.select(F.lit(ref_id).alias("ref_id"), "onto", "e", F.concat(F.lit(f"{ref_id}/"), "e").alias("e3"), F.lit(FULL).cast("long").alias("score_ppm"))


def sided(xref: DataFrame, side: str, name: str) -> DataFrame:
    return xref.filter(F.col("side") == side).select("ref_id", "onto", F.col("e").alias(name), "e3", F.col("score_ppm").alias(f"s_{name}"))


def prior_alignment(xref: DataFrame, combine: str = "min", pooled: bool = False, functional: bool = False) -> DataFrame:
    """(onto, e1, e2, score_ppm): one equi-join on the reference entity.

    ``pooled`` joins across references; ``functional`` keeps only links with one entity per side
    and reference entity, the others go to the posterior search.
    """
    a, b = sided(xref, "old", "e1"), sided(xref, "new", "e2")
    on = ["onto", "e3"] if pooled else ["ref_id", "onto", "e3"]
    if functional:
        one = lambda d, e: d.withColumn("n", F.count(e).over(Window.partitionBy(*on))).filter("n = 1").drop("n")
        a, b = one(a, "e1"), one(b, "e2")
    score = F.least("s_e1", "s_e2") if combine == "min" else F.floor(F.col("s_e1") * F.col("s_e2") / FULL)
    pairs = a.join(b.drop("ref_id") if pooled else b, on).select("onto", "e1", "e2", score.cast("long").alias("score_ppm"))
    return pairs.groupBy("onto", "e1", "e2").agg(F.max("score_ppm").alias("score_ppm"))


def label_prior(prior: DataFrame) -> DataFrame:
    """Class by name equality; the score of different names stays below the full one."""
    same = F.col("e1") == F.col("e2")
    return prior.select(F.when(same, "remain").otherwise("update").alias("change"), "onto", "e1", "e2", F.when(same, F.lit(FULL)).otherwise(F.least("score_ppm", F.lit(FULL - 1))).cast("long").alias("score_ppm"))


def one_to_one_prior(prior: DataFrame) -> DataFrame:
    """A matching out of the prior pairs, equal names first."""
    from .assign import mutual_best

    ranked = prior.withColumn("score_ppm", F.when(F.col("e1") == F.col("e2"), F.lit(FULL)).otherwise(F.least("score_ppm", F.lit(FULL - 1))).cast("long"))
    return mutual_best(ranked)


def covered(xref: DataFrame, side: str) -> DataFrame:
    return xref.filter(F.col("side") == side).select("onto", "e").distinct()


def known_nonmatches(xref: DataFrame, prior: DataFrame) -> DataFrame:
    """(side, onto, e): covered on one side only; a match through another reference wins."""
    old = covered(xref, "old").join(prior.select("onto", F.col("e1").alias("e")), ["onto", "e"], "left_anti")
    new = covered(xref, "new").join(prior.select("onto", F.col("e2").alias("e")), ["onto", "e"], "left_anti")
    return old.select(F.lit("old").alias("side"), "onto", "e").unionByName(new.select(F.lit("new").alias("side"), "onto", "e"))


def uncovered(ents: DataFrame, xref: DataFrame, side: str) -> DataFrame:
    return ents.join(covered(xref, side), ["onto", "e"], "left_anti")


def posterior(old: DataFrame, new: DataFrame, scorer: Scorer, spec: RunSpec) -> DataFrame:
    """Matches among uncovered entities only: exact names, then scores."""
    return remain(old, new).unionByName(updates(scorer(*residuals(old, new)), spec))


def version_diff_xref(old: DataFrame, new: DataFrame, xref: DataFrame, scorer: Scorer, spec: RunSpec = RunSpec(), pooled: bool = False, drop_nonmatches: bool = True) -> DataFrame:
    """Four-way diff with cross-references; add and delete come from the whole versions."""
    prior = label_prior(one_to_one_prior(prior_alignment(xref, pooled=pooled)))
    if drop_nonmatches:
        rest_old, rest_new = uncovered(old, xref, "old"), uncovered(new, xref, "new")
    else:
        rest_old = old.join(prior.select("onto", F.col("e1").alias("e")), ["onto", "e"], "left_anti")
        rest_new = new.join(prior.select("onto", F.col("e2").alias("e")), ["onto", "e"], "left_anti")
    matched = written(prior.unionByName(posterior(rest_old, rest_new, scorer, spec)), "matched")  # read three times
    return matched.unionByName(deleted(old, matched)).unionByName(added(new, matched))
