"""Version records kept apart from the data, histories, reports, and carrying changes into dependents."""

from __future__ import annotations

from pyspark.sql import DataFrame, Window
from pyspark.sql import functions as F


def write_changes(changes: DataFrame, path: str, v_from: str, v_to: str) -> None:
    """Appends one version step; writing it again replaces just that step."""
    rows = changes.withColumn("v_from", F.lit(v_from)).withColumn("v_to", F.lit(v_to))
    rows.write.mode("overwrite").option("partitionOverwriteMode", "dynamic").partitionBy("v_to", "change").parquet(path)


def history(states: DataFrame) -> DataFrame:
    """(v, change, n) of consecutive versions from (v, e): add where the version before lacks it, delete after the last.

    ``v`` are whole numbers without gaps. One window per entity; nothing compares versions pairwise.
    """
    w = Window.partitionBy("e").orderBy("v")
    last = states.agg(F.max("v").alias("m")).select("m").scalar()
    seen = states.select("e", "v").distinct().withColumn("before", F.lag("v").over(w)).withColumn("after", F.lead("v").over(w))
    kinds = seen.select(
        F.explode(
            F.array(
                F.struct(F.col("v").alias("v"), F.when(F.col("before") == F.col("v") - 1, "remain").otherwise("add").alias("change")),
                F.struct((F.col("v") + 1).alias("v"), F.when(F.coalesce(F.col("after"), F.lit(-1)) != F.col("v") + 1, "delete").alias("change")),
            )
        ).alias("x")
    )
    first = states.agg(F.min("v").alias("m")).select("m").scalar()
    rows = kinds.select("x.v", "x.change", first.alias("first"), last.alias("last")).filter("change is not null and v > first and v <= last")
    return rows.groupBy("v", "change").agg(F.count("*").alias("n"))


def spells(states: DataFrame) -> DataFrame:
    """(e, from_v, to_v): runs of consecutive versions in which an entity is present."""
    w = Window.partitionBy("e").orderBy("v")
    island = states.select("e", "v").distinct().withColumn("g", F.col("v") - F.row_number().over(w))
    return island.groupBy("e", "g").agg(F.min("v").alias("from_v"), F.max("v").alias("to_v")).drop("g")


def suspect_remains(pred: DataFrame, truth: DataFrame) -> DataFrame:
    """Exact matches of a name that the truth says was given up or taken by an update."""
    up = truth.filter("change = 'update'")
    names = up.select("onto", F.col("e1").alias("e")).unionByName(up.select("onto", F.col("e2").alias("e"))).distinct()
    return pred.filter("change = 'remain'").select("onto", F.col("e1").alias("e")).join(names, ["onto", "e"], "left_semi")


def rename_chains(changes: DataFrame) -> DataFrame:
    """(onto, e1, e2, e3): an update onto a name that another update gives up."""
    up = changes.filter("change = 'update'")
    a, b = up.select("onto", "e1", "e2"), up.select("onto", F.col("e1").alias("e2"), F.col("e2").alias("e3"))
    return a.join(b, ["onto", "e2"]).select("onto", "e1", "e2", "e3")


def rival_targets(pred: DataFrame, truth: DataFrame) -> DataFrame:
    """Updates of one entity whose predicted and true targets differ."""
    p = pred.filter("change = 'update'").select("onto", "e1", F.col("e2").alias("predicted"))
    g = truth.filter("change = 'update'").select("onto", "e1", F.col("e2").alias("actual"))
    return p.join(g, ["onto", "e1"]).filter("predicted <> actual")


def apply_changes(triples: DataFrame, changes: DataFrame) -> DataFrame:
    """Dependent triples (s, p, o) with renamed entities followed in subject and object."""
    up = changes.filter("change = 'update'").select(F.col("e1").alias("was"), F.col("e2").alias("now"))
    out = triples
    for position in ("s", "o"):
        out = out.join(up.select(F.col("was").alias(position), F.col("now").alias(f"n_{position}")), position, "left")
    return out.select(F.coalesce("n_s", "s").alias("s"), "p", F.coalesce("n_o", "o").alias("o"), (F.col("n_s").isNotNull() | F.col("n_o").isNotNull()).alias("moved"))


def broken_references(triples: DataFrame, changes: DataFrame) -> DataFrame:
    """Dependent triples that name a deleted entity."""
    gone = changes.filter("change = 'delete'").select(F.col("e1").alias("e"))
    return triples.join(gone, (F.col("e") == F.col("s")) | (F.col("e") == F.col("o")), "left_semi") if triples.isStreaming else (
        triples.join(gone.select(F.col("e").alias("s")), "s", "left_semi").select("s", "p", "o").unionByName(triples.join(gone.select(F.col("e").alias("o")), "o", "left_semi").select("s", "p", "o")).distinct()
    )


def patch_entities(old: DataFrame, changes: DataFrame) -> DataFrame:
    """The new version's entities from the old ones and the changes."""
    gone = changes.filter("change in ('delete', 'update')").select("onto", F.col("e1").alias("e"))
    come = changes.filter("change in ('add', 'update')").select("onto", F.col("e2").alias("e"))
    return old.select("onto", "e").join(gone, ["onto", "e"], "left_anti").unionByName(come).distinct()


def audit_marks(changes: DataFrame, marks: DataFrame) -> DataFrame:
    """(e, computed, marked, verdict): marks (e, marked) against the computed change of an entity."""
    mine = changes.select(F.coalesce("e1", "e2").alias("e"), F.col("change").alias("computed"))
    both = mine.join(marks, "e", "full_outer")
    verdict = F.when(F.col("marked").isNull(), "missing").when(F.col("computed").isNull(), "unknown").when(F.col("computed") == F.col("marked"), "right").otherwise("wrong")
    return both.select("e", "computed", "marked", verdict.alias("verdict"))
