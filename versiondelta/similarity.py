"""Scorers in millionths (ppm). Non-identical names never score a full million."""

from __future__ import annotations

from collections.abc import Iterator

import pandas as pd
from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

from .textnorm import grams, normalise, tokens

FULL = 1_000_000


def ratio_ppm(part: Column, whole: Column) -> Column:
    """Whole millionths of part / whole, rounded down; zero where there is nothing to compare."""
    return F.when(whole > 0, F.floor(part.cast("long") * FULL / whole.cast("long"))).otherwise(F.lit(0)).cast("long")


def capped(score: Column, a: Column, b: Column) -> Column:
    """Only equal names may reach the full score, or they would be taken for remaining ones."""
    return F.when(a == b, F.lit(FULL)).otherwise(F.least(score, F.lit(FULL - 1))).cast("long")


def jaccard(x: Column, y: Column) -> Column:
    return ratio_ppm(F.size(F.array_intersect(x, y)), F.size(F.array_union(x, y)))


def token_jaccard(a: Column, b: Column) -> Column:
    return jaccard(tokens(a), tokens(b))


def gram_jaccard(a: Column, b: Column) -> Column:
    return jaccard(grams(F.lower(a)), grams(F.lower(b)))


def gram_dice(a: Column, b: Column) -> Column:
    x, y = grams(F.lower(a)), grams(F.lower(b))
    return ratio_ppm(2 * F.size(F.array_intersect(x, y)), F.size(x) + F.size(y))


def edit_similarity(a: Column, b: Column) -> Column:
    longest = F.greatest(F.length(a), F.length(b))
    return ratio_ppm(longest - F.levenshtein(a, b), longest)


def normalised_equal(a: Column, b: Column) -> Column:
    return F.when(normalise(a) == normalise(b), F.lit(FULL)).otherwise(F.lit(0)).cast("long")


def synonym(a: Column, b: Column, lexicon: dict[str, str], score: int = 950_000) -> Column:
    """Names that are equal once the first word is looked up in a partial lexicon."""
    known = F.create_map(*[F.lit(x) for pair in lexicon.items() for x in pair])
    first = F.substring_index(a, " ", 1)
    swapped = F.concat(F.try_element_at(known, first), F.substring(a, F.length(first) + 1, F.length(a)))
    return F.when(a == b, F.lit(FULL)).when(swapped == b, F.lit(score)).otherwise(F.lit(0)).cast("long")


def ensemble_max(*scores: Column) -> Column:
    return F.greatest(*scores)


def ensemble_mean(*weighted: tuple[Column, int]) -> Column:
    return F.floor(sum(s * w for s, w in weighted) / sum(w for _, w in weighted)).cast("long")


def cosine(x: Column, y: Column) -> Column:
    """Cosine of two float arrays, summed in double."""
    zero = F.lit(0.0)
    dot = F.aggregate(F.zip_with(x, y, lambda a, b: a.cast("double") * b.cast("double")), zero, lambda s, v: s + v)
    norm = lambda v: F.sqrt(F.aggregate(v, zero, lambda s, a: s + a.cast("double") * a.cast("double")))
    return F.try_divide(dot, norm(x) * norm(y))


def shared_neighbours(old: DataFrame, new: DataFrame) -> DataFrame:
    """(e1, e2, score_ppm): Jaccard of the (p, x) neighbour sets of ``old`` and ``new`` rows (e, p, x).

    Intersections are counted by a join on the neighbour, so no neighbour set is ever collected.
    """
    size = lambda d, n: d.groupBy("e").agg(F.count("*").alias(n))
    old, new = old.select("e", "p", "x").distinct(), new.select("e", "p", "x").distinct()
    both = old.select(F.col("e").alias("e1"), "p", "x").join(new.select(F.col("e").alias("e2"), "p", "x"), ["p", "x"])
    common = both.groupBy("e1", "e2").agg(F.count("*").alias("c"))
    sized = common.join(size(old, "n1").withColumnRenamed("e", "e1"), "e1").join(size(new, "n2").withColumnRenamed("e", "e2"), "e2")
    return sized.select("e1", "e2", ratio_ppm(F.col("c"), F.col("n1") + F.col("n2") - F.col("c")).alias("score_ppm"))


def tfidf_cosine(left: DataFrame, right: DataFrame) -> DataFrame:
    """(e1, e2, cosine) of rows (e, text) that share a token; idf over both sides' entities."""
    words = lambda d, side: d.select("e", F.explode(tokens(F.col("text"))).alias("w")).withColumn("side", F.lit(side))
    both = words(left, 1).unionByName(words(right, 2))
    total = left.select("e").unionByName(right.select("e")).agg(F.count("*").alias("n")).scalar()
    idf = both.groupBy("w").agg(F.count("*").alias("df")).select(F.col("w").alias("iw"), F.log((total + 1) / (F.col("df") + 1)).alias("idf"))
    weighted = both.join(idf, F.col("w") == F.col("iw")).select("side", "e", "w", "idf")
    norm = weighted.groupBy("side", "e").agg(F.sqrt(F.sum(F.col("idf") * F.col("idf"))).alias("norm"))
    scaled = weighted.join(norm, ["side", "e"]).select("side", "e", "w", F.try_divide("idf", "norm").alias("v"))
    a = scaled.filter("side = 1").select(F.col("e").alias("e1"), "w", F.col("v").alias("v1"))
    b = scaled.filter("side = 2").select(F.col("e").alias("e2"), "w", F.col("v").alias("v2"))
    return a.join(b, "w").groupBy("e1", "e2").agg(F.sum(F.col("v1") * F.col("v2")).alias("cosine"))


def rank_fusion(scored: DataFrame, score_columns: list[str], k: int = 60) -> DataFrame:
    """Reciprocal-rank fusion per old entity: ``fused`` is the sum of 1 / (k + rank) over the scores."""
    from pyspark.sql import Window

    ranks = [F.rank().over(Window.partitionBy("e1").orderBy(F.desc(c))) for c in score_columns]
    return scored.withColumn("fused", sum(1.0 / (F.lit(k) + r) for r in ranks))


def jaro_winkler_score(a: str, b: str, scale: float = 0.1) -> float:
    """Jaro-Winkler similarity of two strings."""
    if a == b:
        return 1.0
    reach = max(len(a), len(b)) // 2 - 1
    taken, matched = [False] * len(b), []
    for i, c in enumerate(a):
        for j in range(max(0, i - reach), min(len(b), i + reach + 1)):
            if not taken[j] and b[j] == c:
                taken[j] = True
                matched.append(c)
                break
    if not matched:
        return 0.0
    other = [c for c, t in zip(b, taken) if t]
    swaps = sum(x != y for x, y in zip(matched, other)) / 2
    m = len(matched)
    jaro = (m / len(a) + m / len(b) + (m - swaps) / m) / 3
    prefix = next((i for i, (x, y) in enumerate(zip(a, b)) if x != y), min(len(a), len(b)))
    return jaro + min(prefix, 4) * scale * (1 - jaro)


def jaro_winkler(pairs: DataFrame, a: str, b: str) -> DataFrame:
    """``pairs`` with ``score_ppm``; Arrow batches, for Spark has no such expression."""

    @F.pandas_udf("long")
    def score(x: pd.Series, y: pd.Series) -> pd.Series:
        return pd.Series([int(jaro_winkler_score(p or "", q or "") * FULL) for p, q in zip(x, y)])

    return pairs.withColumn("score_ppm", score(a, b))


def plug_in(pairs: DataFrame, scorer, schema: str) -> DataFrame:
    """Any batch scorer: ``scorer`` takes a pandas frame of pairs and returns one of ``schema``."""

    def run(batches: Iterator) -> Iterator:
        for b in batches:
            yield scorer(b)

    return pairs.mapInPandas(run, schema)
