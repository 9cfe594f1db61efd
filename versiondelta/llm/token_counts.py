"""Greedy word-piece lengths by a linear longest-match automaton (operator 5).

The vocabulary is a trie; a node carries a failure link (where matching goes on once the longest
piece ending on its path has been split off) and the number of pieces popped on the way. A word
is read once, character by character, and only counts are added up: no piece is built. A word
with a character that no piece covers counts as one unknown token, as in word-piece encoding.

Pieces that begin with the word-start mark open a word, all others continue one. Words are runs of
characters outside ASCII white space; counts per distinct word are kept in a bounded cache.

Null or empty text has no words and no tokens; repeated rows each give a row; a very long word
is linear in its length.
"""

from __future__ import annotations

from collections.abc import Iterator

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from .common import PIECE_MODEL, once_per_worker, pieces_of, table

MARK = "▁"


class LongestMatch:
    """The automaton. Node 0 opens a word, node 1 continues it; ``count`` gives pieces, or None if unknown."""

    def __init__(self, pieces: list[str]) -> None:
        self.next: list[dict[str, int]] = [{}, {}]
        final = [False, True]
        for piece in pieces:
            node, rest = (0, piece[1:]) if piece.startswith(MARK) else (1, piece)
            if not rest:
                continue
            for c in rest:
                node = self.next[node].setdefault(c, len(self.next))
                if node == len(self.next):
                    self.next.append({}), final.append(False)
            final[node] = True
        self.fail: list[int | None] = [None] * len(self.next)
        self.pops = [0] * len(self.next)
        # a word's first character may only be covered by a continuing piece after a lone mark
        self.lone_mark = MARK in pieces
        if self.lone_mark:
            self.fail[0], self.pops[0] = 1, 1
        level = [0, 1]
        while level:
            below = []
            for u in level:
                for c, v in self.next[u].items():
                    below.append(v)
                    if final[v]:
                        self.fail[v], self.pops[v] = 1, 1
                        continue
                    z, popped = self.fail[u], self.pops[u]
                    while z is not None and c not in self.next[z]:
                        popped += self.pops[z]
                        z = self.fail[z]
                    if z is not None:
                        self.fail[v], self.pops[v] = self.next[z][c], popped
            level = below

    def count(self, word: str) -> int | None:
        node, total, follow, fail, pops = 0, 0, self.next, self.fail, self.pops
        for c in word:
            while (to := follow[node].get(c)) is None:
                if fail[node] is None:
                    return None
                total += pops[node]
                node = fail[node]
            node = to
        while node != 1:
            if fail[node] is None:
                return None
            total += pops[node]
            node = fail[node]
        return total


class WordCounts(dict):
    """Tokens of a word given as bytes; unknown words count one and are told by ``unknown``."""

    def __init__(self, automaton: LongestMatch, most: int = 400_000) -> None:
        self.automaton, self.most = automaton, most

    def __missing__(self, word: bytes) -> int:
        if len(self) >= self.most:
            self.clear()
        n = self.automaton.count(word.decode("utf-8", "surrogatepass"))
        self[word] = n = (1 << 32) + 1 if n is None else n  # the high half counts unknown words
        return n


def counted(docs: DataFrame, id_col: str = "doc_id", text_col: str = "text", model: str = PIECE_MODEL) -> DataFrame:
    """(doc_id, n_words, n_tokens, n_unknown) of every whole text."""
    vocabulary = docs.sparkSession.sparkContext.broadcast([p for p, _, kind in pieces_of(model) if kind == "normal"])

    def run(batches: Iterator) -> Iterator:
        import pyarrow as pa

        get = once_per_worker(("token-counts", model), lambda: WordCounts(LongestMatch(vocabulary.value))).__getitem__
        for b in batches:
            words, sums = [], []
            for t in b.column(1):
                w = t.as_buffer().to_pybytes().split() if t.is_valid else []
                words.append(len(w)), sums.append(sum(map(get, w)))
            yield pa.RecordBatch.from_arrays(
                [b.column(0), pa.array(words, pa.int64()), pa.array([s & 0xFFFFFFFF for s in sums], pa.int64()), pa.array([s >> 32 for s in sums], pa.int64())],
                names=["doc_id", "n_words", "n_tokens", "n_unknown"],
            )

    return docs.select(F.col(id_col).cast("long").alias("doc_id"), F.col(text_col).alias("text")).mapInArrow(run, "doc_id long, n_words long, n_tokens long, n_unknown long")


def op5_token_counts(spark: SparkSession, sf_dir: str) -> DataFrame:
    return counted(table(spark, sf_dir, "documents"))


QUERIES = {"op5_token_counts": op5_token_counts}
SQL = {"op5_token_counts": None}
