"""Top-k and one-to-one resolution of scored pairs (onto, e1, e2, score_ppm).

The order is strict and total: score descending, then e1, then e2. A pair set without ``onto`` is
one group; helpers add the column where it is missing.
"""

from __future__ import annotations

from pyspark.sql import DataFrame, Window
from pyspark.sql import functions as F


def _grouped(pairs: DataFrame) -> DataFrame:
    return pairs if "onto" in pairs.columns else pairs.withColumn("onto", F.lit(""))


def top_k(pairs: DataFrame, k: int, sides: str = "one") -> DataFrame:
    """The k best partners of each old entity; with ``sides='both'`` also of each new one."""
    p = _grouped(pairs)
    w1 = Window.partitionBy("onto", "e1").orderBy(F.desc("score_ppm"), "e2")
    out = p.withColumn("rank", F.row_number().over(w1)).filter(F.col("rank") <= k)
    if sides == "both":
        w2 = Window.partitionBy("onto", "e2").orderBy(F.desc("score_ppm"), "e1")
        out = out.withColumn("rank2", F.row_number().over(w2)).filter(F.col("rank2") <= k).drop("rank2")
    return out.select(*pairs.columns, "rank")


def mutual_best(pairs: DataFrame) -> DataFrame:
    """Pairs that are first for both ends."""
    p = _grouped(pairs)
    first = lambda e, other: F.row_number().over(Window.partitionBy("onto", e).orderBy(F.desc("score_ppm"), other))
    return p.withColumn("r1", first("e1", "e2")).withColumn("r2", first("e2", "e1")).filter("r1 = 1 and r2 = 1").select(*pairs.columns)


def greedy(pairs: DataFrame, most_rounds: int = 200) -> DataFrame:
    """Mutual best repeated on what is left: the global greedy matching.

    Each round is written to the shared folder; the driver only learns whether edges are left. The cap on
    rounds raises, it never truncates.
    """
    from .storage import written
    left, taken = written(_grouped(pairs), "greedy"), None
    for _ in range(most_rounds):
        if left.isEmpty():
            break
        won = written(mutual_best(left), "greedy")
        taken = won if taken is None else taken.unionByName(won)
        rest = left.join(won.select("onto", "e1"), ["onto", "e1"], "left_anti").join(won.select("onto", "e2"), ["onto", "e2"], "left_anti")
        left = written(rest.select(*left.columns), "greedy")
    else:
        raise RuntimeError(f"edges are left after {most_rounds} rounds")
    return (left if taken is None else taken).select(*pairs.columns)


def one_to_one(pairs: DataFrame, how: str) -> DataFrame:
    return {"mutual_best": mutual_best, "greedy": greedy, "many": lambda p: p}[how](pairs)


def best_in_block(pairs: DataFrame, block: str) -> DataFrame:
    """Optimal pairing by total score inside small blocks (at most 8 entities a side), by exhaustive search."""
    import pandas as pd

    def solve(frame: pd.DataFrame) -> pd.DataFrame:
        import itertools

        left, right = sorted(frame.e1.unique()), sorted(frame.e2.unique())
        if len(left) > 8 or len(right) > 8:
            raise ValueError("a block has more than 8 entities on a side")
        score = {(a, b): s for a, b, s in zip(frame.e1, frame.e2, frame.score_ppm)}
        few, many, turned = (left, right, False) if len(left) <= len(right) else (right, left, True)
        best, chosen = -1, []
        for order in itertools.permutations(many, len(few)):
            own = [(b, a) if turned else (a, b) for a, b in zip(few, order)]
            own = [p for p in own if p in score]
            if (total := sum(score[p] for p in own)) > best:
                best, chosen = total, own
        return frame[[(a, b) in set(chosen) for a, b in zip(frame.e1, frame.e2)]]

    return pairs.groupBy(block).applyInPandas(solve, pairs.schema)
