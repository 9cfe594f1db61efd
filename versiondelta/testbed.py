"""Synthetic version pairs with known truth, from one ontology (onto, e, kind, name).

Every entity draws a class from a salted hash; updates take a replacement name from a synonym corpus,
entities without one are drawn again among the other three classes. The seed is the only
randomness, so a retried task makes the same testbed.
"""

from __future__ import annotations

from pyspark.sql import Column, DataFrame, Window
from pyspark.sql import functions as F

from .spec import CHANGES, RunSpec
from .textnorm import draw, is_code, swap_adjective


def pick_intermediate(a: DataFrame, b: DataFrame, side: str) -> DataFrame:
    return {"source": a, "target": b}[side]


def class_of(seed: Column | str, e: Column, weights: tuple[int, int, int, int]) -> Column:
    """remain, update, add or delete by cumulative basis points."""
    u, upto, out = draw(seed, e, 10_000), 0, None
    for name, w in list(zip(CHANGES, weights))[:-1]:
        upto += w
        out = F.when(u < upto, name) if out is None else out.when(u < upto, name)
    return out.otherwise(CHANGES[-1])


def assign_classes(ents: DataFrame, spec: RunSpec) -> DataFrame:
    return ents.withColumn("u", draw(str(spec.seed), F.col("e"), 10_000)).withColumn("drawn", class_of(str(spec.seed), F.col("e"), spec.weights))


def synonyms_from_names(ents: DataFrame) -> DataFrame:
    """(onto, e, e_new): replacement names from the adjective corpus, where it has one."""
    other = swap_adjective(F.col("name"))
    return ents.filter(other.isNotNull()).select("onto", "e", F.concat(F.expr("substring_index(e, '/', 1)"), F.lit("/"), other).alias("e_new"))


def synonyms_from_reference(reference: DataFrame, seed: int) -> DataFrame:
    """(e, e_new): of several reference partners (e, e3) one is picked by a seeded hash."""
    w = Window.partitionBy("e").orderBy(draw(f"{seed}s", F.concat_ws("|", "e", "e3"), 1 << 31), "e3")
    return reference.withColumn("i", F.row_number().over(w)).filter("i = 1").select("e", F.col("e3").alias("e_new"))


def synonyms_from_annotations(ents: DataFrame) -> DataFrame:
    """(e, text): what stands for a code-like name, from label, comment, preferred label or definition in that order."""
    order = [F.try_element_at("annos", F.lit(k)) for k in ("label", "comment", "prefLabel", "definition")]
    return ents.select("e", F.when(is_code(F.col("name")), F.coalesce(*order, F.col("name"))).otherwise(F.col("name")).alias("text"))


def specific_enough(old: Column, new: Column) -> Column:
    """A replacement must keep a content word of the name it replaces; a more general name is refused."""
    from .textnorm import tokens

    return F.size(F.array_intersect(tokens(old), tokens(new))) >= 1


def labelled(ents: DataFrame, synonyms: DataFrame, spec: RunSpec) -> DataFrame:
    """(onto, e, change, e_new): classes after the second draw and the collision policy."""
    have = assign_classes(ents, spec).join(synonyms, ["onto", "e"], "left")
    other = F.element_at(F.array(*[F.lit(c) for c in ("remain", "add", "delete")]), (draw(f"{spec.seed}r", F.col("e"), 3) + 1).cast("int"))
    if spec.collision == "redraw":
        names = ents.select(F.col("onto").alias("t_onto"), F.col("e").alias("t_e")).distinct()
        have = have.join(names, (F.col("onto") == F.col("t_onto")) & (F.col("e_new") == F.col("t_e")), "left")
        rivals = F.count(F.when(F.col("drawn") == "update", F.col("e_new"))).over(Window.partitionBy("onto", F.coalesce("e_new", "e")))
        free = F.col("e_new").isNotNull() & F.col("t_e").isNull() & (rivals <= 1)
    else:
        free = F.col("e_new").isNotNull()
    change = F.when((F.col("drawn") == "update") & ~free, other).otherwise(F.col("drawn"))
    return have.select("onto", "e", change.alias("change"), F.when(change == "update", F.col("e_new")).alias("e_new"))


def gold(labels: DataFrame) -> DataFrame:
    """(change, onto, e1, e2): the four references as one table."""
    e1 = F.when(F.col("change") != "add", F.col("e"))
    e2 = F.when(F.col("change") == "update", F.col("e_new")).when(F.col("change") != "delete", F.col("e"))
    return labels.select("change", "onto", e1.alias("e1"), e2.alias("e2"))


def versions(labels: DataFrame) -> tuple[DataFrame, DataFrame]:
    """Entities (onto, e, name) of the old and the new version."""
    name = F.substring_index("e", "/", -1)
    old = labels.filter("change <> 'add'").select("onto", "e")
    new = labels.filter("change <> 'delete'").select("onto", F.coalesce("e_new", "e").alias("e"))
    return old.withColumn("name", name), new.distinct().withColumn("name", name)


def build_old(triples: DataFrame, labels: DataFrame) -> DataFrame:
    """Triples that touch no added entity in any position."""
    return _without(triples, labels.filter("change = 'add'"))


def build_new(triples: DataFrame, labels: DataFrame, mode: str = "replace") -> DataFrame:
    """Triples that touch no deleted entity, updates renamed once in all three positions.

    ``literal`` keeps the old-named triples too and lets renaming re-admit triples of deleted entities.
    """
    names = labels.filter("change = 'update'").select("onto", F.col("e").alias("was"), F.col("e_new").alias("now"))
    kept = _without(triples, labels.filter("change = 'delete'"))
    if mode == "replace":
        return renamed(kept, names).select(*triples.columns).distinct()
    moved = renamed(triples, names).filter("touched").select(*triples.columns)
    return kept.unionByName(moved).distinct()


def _without(triples: DataFrame, entities: DataFrame) -> DataFrame:
    gone = entities.select("onto", F.col("e").alias("x"))
    for position in ("s", "p", "o"):
        triples = triples.join(gone.withColumnRenamed("x", position), ["onto", position], "left_anti")
    return triples


def renamed(triples: DataFrame, names: DataFrame) -> DataFrame:
    """``triples`` with every position looked up once in ``names`` (onto, was, now), and whether any changed."""
    out, touched = triples, F.lit(False)
    for position in ("s", "p", "o"):
        look = names.select("onto", F.col("was").alias(position), F.col("now").alias(f"new_{position}"))
        out = out.join(look, ["onto", position], "left")
        touched = touched | F.col(f"new_{position}").isNotNull()
    rest = [c for c in triples.columns if c not in ("s", "p", "o")]
    return out.select(*rest, *[F.coalesce(f"new_{x}", x).alias(x) for x in ("s", "p", "o")], touched.alias("touched"))


def drifted(seed: str, e: Column, fact: Column, most: int) -> Column:
    """Whether a fact of a renamed entity is lost in the new version.

    Every entity has a severity of its own below ``most`` basis points, drawn by hash; that share of its facts goes. Without
    drift the facts alone give every renamed entity away, and no threshold could miss one.
    """
    return draw(f"{seed}n", F.concat_ws("|", e, fact), 10_000) < draw(f"{seed}v", e, most)


def operation_lists(truth: DataFrame) -> DataFrame:
    """What has to be done: rows of the update, add and delete lists."""
    return truth.filter("change <> 'remain'")


def write_gold(truth: DataFrame, path: str) -> None:
    truth.write.mode("overwrite").partitionBy("change").parquet(path)


def replicas(ents: DataFrame, seeds: list[int], spec: RunSpec) -> DataFrame:
    """(seed, onto, e, drawn): fresh draws for every seed, one plan."""
    rows = ents.withColumn("seed", F.explode(F.array(*[F.lit(s) for s in seeds])))
    return rows.select("seed", "onto", "e", class_of(F.col("seed").cast("string"), F.col("e"), spec.weights).alias("drawn"))
