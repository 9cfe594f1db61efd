"""SentencePiece encoding and decoding by weighted transducers (operator 7).

Three machines over the tropical semiring are compiled from a model: the normaliser (one mark in front, a space to the
space mark, every other character to itself), the pieces (the characters of a piece to its identifier) and byte fallback (an
uncovered character to its UTF-8 byte pieces, at a weight no path of pieces has). They are composed with an input, and the
path of least weight through the composition is the encoding. For a model with piece probabilities (``probabilities=True``)
a piece weighs minus its score. For a merge-ranked model the state after a piece is that piece, and the arc of piece b from state a
has weight zero if merging the characters of ``ab`` by rank gives back exactly ``[a, b]`` and infinity otherwise: a sequence is
the model's encoding just when all its neighbours are compatible.

``Fst``, ``compose`` and ``shortest`` state this for any machine, arc by arc. ``Transducer`` is the same composition compiled for speed:
the normaliser, of one state but for its start, is a replacement; the pieces, read from all starts at once, are an automaton with
failure links whose nodes list the pieces that end there; and one relaxation from left to right keeps, per position, the least
weight and the piece that reached it. One live state a position is enough for ranked models too, for the encoding of a prefix is unique.

The input is cut where no piece can reach across (before a space mark that follows another
character, and at characters outside all pieces), shortest paths of distinct cuts are kept
in caches bounded in characters. Decoding runs the byte and piece machines backwards.

Null or empty text has no pieces and decodes to the empty text; ``same`` is false only for texts
that hold the space mark itself or lone surrogates; repeated rows each give a row.
"""

from __future__ import annotations

import heapq
import re
from collections import deque
from collections.abc import Iterator
from itertools import chain

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from .common import PIECE_MODEL, once_per_worker, pieces_of, table

MARK = "▁"


class Fst:
    """A weighted transducer: ``arcs[state]`` are (input, output, weight, next state), None being the empty label."""

    def __init__(self, start, finals) -> None:
        self.start, self.finals, self.arcs = start, set(finals), {}

    def add(self, state, label, output, weight: float, then) -> None:
        self.arcs.setdefault(state, []).append((label, output, weight, then))


def linear(text: str) -> Fst:
    """The machine that accepts just ``text``."""
    f = Fst(0, [len(text)])
    for i, c in enumerate(text):
        f.add(i, c, c, 0.0, i + 1)
    return f


def compose(a: Fst, b: Fst) -> Fst:
    """Paths of ``a`` whose output ``b`` reads, reached states only; weights add up."""
    out, seen, queue = Fst((a.start, b.start), []), {(a.start, b.start)}, deque([(a.start, b.start)])
    while queue:
        x, y = here = queue.popleft()
        if x in a.finals and y in b.finals:
            out.finals.add(here)
        steps = [(i, None, w, (n, y)) for i, o, w, n in a.arcs.get(x, ()) if o is None] + [(None, o, w, (x, n)) for i, o, w, n in b.arcs.get(y, ()) if i is None]
        steps += [(i, o, w + v, (n, m)) for i, c, w, n in a.arcs.get(x, ()) if c is not None for d, o, v, m in b.arcs.get(y, ()) if d == c]
        for i, o, w, then in steps:
            out.add(here, i, o, w, then)
            if then not in seen:
                seen.add(then)
                queue.append(then)
    return out


def shortest(f: Fst) -> list | None:
    """Outputs along a path of least weight to a final state, by Dijkstra's order; None without one."""
    heap, done, n = [(0.0, 0, f.start, None)], set(), 0
    while heap:
        weight, _, state, back = heapq.heappop(heap)
        if state in done:
            continue
        done.add(state)
        if state in f.finals:
            out = []
            while back:
                back, o = back
                out += [o] if o is not None else []
            return out[::-1]
        for _, o, w, then in f.arcs.get(state, ()):
            if then not in done and w != float("inf"):
                n += 1
                heapq.heappush(heap, (weight + w, n, then, (back, o)))
    return None


def normaliser(characters: set[str]) -> Fst:
    f = Fst("start", ["start", "text"])
    f.add("start", None, MARK, 0.0, "text")
    for c in characters:
        f.add("text", c, MARK if c == " " else c, 0.0, "text")
    return f


class Transducer:
    """The composed machines of one model; ``most_chars`` bounds each generation of a cache of paths, ``most_pairs`` the known arc weights."""

    def __init__(self, pieces: list[tuple[str, float, str]], probabilities: bool = False, most_chars: int = 1_500_000, most_pairs: int = 600_000) -> None:
        self.pieces = [p for p, _, _ in pieces]
        self.rank = {p: (score, i) for i, (p, score, kind) in enumerate(pieces) if kind in ("normal", "unused")}
        self.ids = {p: i for p, (_, i) in self.rank.items()}
        self.covered = frozenset("".join(self.ids))
        self.byte = {int(p[3:5], 16): i for i, (p, _, kind) in enumerate(pieces) if kind == "byte"}
        self.unknown = next((i for i, (_, _, kind) in enumerate(pieces) if kind == "unknown"), 0)
        self.bytes = [bytes([int(p[3:5], 16)]) if kind == "byte" else b"" if kind == "control" else p.replace(MARK, " ").encode() for p, _, kind in pieces]
        self.crossing = any(MARK in p.lstrip(MARK) for p in self.ids)
        self.probabilities, self.most_chars, self.most_pairs = probabilities, most_chars, most_pairs
        self.far = 10.0 - min((s for s, _ in self.rank.values()), default=0.0)  # weight of a fallback arc
        self.size = [len(p) for p in self.pieces]
        self.n_pairs = 0
        self.allowed: dict[int, set[int]] = {}  # piece -> states from which its arc weighs nothing
        self.barred: dict[int, set[int]] = {}  # and from which it weighs infinity; -2 is the state never reached
        self.root = self._automaton()
        self.marked, self.plain = self._cache(MARK), self._cache("")

    def _automaton(self) -> dict:
        """The pieces as nodes: character to node, 0 to the arcs of the pieces that end here, longest first, and 1 to the failure node."""
        root: dict = {0: (), 1: None}
        for p, i in self.ids.items():
            node = root
            for c in p:
                node = node.setdefault(c, {0: (), 1: root})
            node[0] = ((i, len(p), self.allowed.setdefault(i, set()), self.barred.setdefault(i, {-2})),)
        queue = deque(n for c, n in root.items() if isinstance(c, str))
        while queue:
            node = queue.popleft()
            for c, then in node.items():
                if isinstance(c, str):
                    fail = node[1]
                    while fail is not None and c not in fail:
                        fail = fail[1]
                    then[1] = root if fail is None else fail[c]
                    then[0] += then[1][0]
                    queue.append(then)
        return root

    def _cache(self, before: str):
        machine = self

        class Paths(dict):
            """Paths of cuts; two generations, so that what is met often outlives the bound."""

            older: dict = {}
            held = 0

            def __missing__(self, word: str) -> tuple[int, ...]:
                path = self.older.get(word)
                if path is None:
                    path = tuple(machine.shortest(before + word))
                self.held += len(word) + 8
                if self.held > machine.most_chars:
                    self.older, self.held = dict(self), 0
                    self.clear()
                self[word] = path
                return path

        return Paths()

    def merged(self, text: str) -> list[str]:
        """The rank-ordered merging of the characters of ``text``: defines which arcs have weight zero."""
        parts = list(text)
        while len(parts) > 1:
            best, at = None, -1
            for i in range(len(parts) - 1):
                score = self.rank.get(parts[i] + parts[i + 1])
                if score is not None and (best is None or score[0] > best):
                    best, at = score[0], i
            if best is None:
                break
            parts[at : at + 2] = [parts[at] + parts[at + 1]]
        return parts

    def compatible(self, a: int, b: int) -> bool:
        """Whether the arc of piece ``b`` weighs nothing in state ``a`` (-1: the start)."""
        left, right = self.pieces[a] if a >= 0 else "", self.pieces[b]
        return self.merged(left + right) == ([left, right] if a >= 0 else [right])

    def _learn(self, a: int, b: int) -> bool:
        self.n_pairs += 1
        if self.n_pairs > self.most_pairs:
            self.n_pairs = 0
            for i, known in self.allowed.items():
                known.clear()
                self.barred[i].clear()
                self.barred[i].add(-2)
        ok = self.compatible(a, b)
        (self.allowed if ok else self.barred)[b].add(a)
        return ok

    def fallback(self, character: str) -> list[int]:
        data = character.encode("utf-8", "surrogatepass")
        return [self.byte[x] for x in data] if all(x in self.byte for x in data) else [self.unknown]

    def machine(self) -> Fst:
        """Pieces and byte fallback as one plain machine over normalised characters: the definition, for small models."""
        f = Fst(-1, [-1, *self.ids.values()])
        for a in [-1] if self.probabilities else [-1, *self.ids.values()]:
            for p, b in self.ids.items():
                weight = -self.rank[p][0] if self.probabilities else 0.0
                if self.probabilities or self.compatible(a, b):
                    spots = [a, *[(a, b, k) for k in range(1, len(p))], -1 if self.probabilities else b]
                    for k, c in enumerate(p):
                        f.add(spots[k], c, b if k == len(p) - 1 else None, weight if not k else 0.0, spots[k + 1])
        return f

    def with_fallback(self, f: Fst, characters: set[str]) -> Fst:
        """``f`` with an arc of byte pieces for each character that it may not read: outside all pieces, or no piece by itself in a model of probabilities."""
        for state in [-1, *self.ids.values()]:
            for c in characters:
                if c not in (self.ids if self.probabilities else self.covered):
                    out = self.fallback(c)
                    spots = [state, *[(state, c, k) for k in range(1, len(out))], -1]
                    for k, i in enumerate(out):
                        f.add(spots[k], None if k else c, i, 0.0 if k else self.far, spots[k + 1])
        return f

    def shortest(self, cut: str) -> list[int]:
        """Piece identifiers along the shortest path through the composition with one cut of the normalised input."""
        if self.probabilities:
            return self.cheapest(cut)
        if self.covered.issuperset(cut):
            return self.relaxed(cut)
        out: list[int] = []
        begin = 0
        for k, c in enumerate(cut):
            if c not in self.covered:
                out += self.relaxed(cut[begin:k]) + self.fallback(c)
                begin = k + 1
        return out + self.relaxed(cut[begin:])

    def relaxed(self, text: str) -> list[int]:
        """The path of weight zero through covered characters.

        Arcs into a position are those of the pieces that end there; the first of weight zero settles it, as none can be less.
        """
        node = root = self.root
        last, j = [-1], 0  # the state that each position is reached in; -2: none
        reach = last.append
        for c in text:
            j += 1
            while (then := node.get(c)) is None:
                node = node[1]
                if node is None:
                    then = root
                    break
            node = then
            for piece, k, allowed, barred in node[0]:
                before = last[j - k]
                if before in allowed or (before not in barred and self._learn(before, piece)):
                    reach(piece)
                    break
            else:
                reach(-2)
        if not j:
            return []
        if last[j] == -2:  # a covered character that is no piece itself: merging is the definition
            return [x for p in self.merged(text) for x in ([self.ids[p]] if p in self.ids else self.fallback(p))]
        out, size = [], self.size
        while j:
            out.append(last[j])
            j -= size[last[j]]
        out.reverse()
        return out

    def cheapest(self, cut: str) -> list[int]:
        """The same relaxation with the weights of a model of probabilities."""
        node = self.root
        best: list[tuple[float, int, list[int]]] = [(0.0, 0, [])]
        for j, c in enumerate(cut, 1):
            while node is not None and c not in node:
                node = node[1]
            node = self.root if node is None else node[c]
            ways = [(best[j - k][0] - self.rank[self.pieces[i]][0], j - k, [i]) for i, k, _, _ in node[0]]
            if c not in self.ids:
                ways.append((best[j - 1][0] + self.far, j - 1, self.fallback(c)))
            best.append(min(ways, key=lambda w: w[0]))
        out, j = [], len(cut)
        while j:
            out.append(best[j][2])
            j = best[j][1]
        return list(chain.from_iterable(reversed(out)))

    CUT = re.compile(f"{MARK}*[^{MARK}]+|{MARK}+")

    def encode(self, text: str) -> list[int]:
        if not text:
            return []
        if self.crossing or self.probabilities or MARK in text or "\n" in self.covered:
            whole = (MARK + text).replace(" ", MARK)
            return self.shortest(whole) if self.crossing else list(chain.from_iterable(map(self.plain.__getitem__, self.CUT.findall(whole))))
        out: list[int] = []
        marked, plain, feed = self.marked.__getitem__, self.plain.__getitem__, self.fallback("\n")
        for k, line in enumerate(text.split("\n")):
            words = line.split(" ")
            if k:
                out += feed
            if "" in words and len(words) > 1:  # runs of spaces
                for cut in self.CUT.findall((line if k else " " + line).replace(" ", MARK)):
                    out += plain(cut)
                continue
            if not k:
                out += marked(words[0])
            elif words[0]:
                out += plain(words[0])
            out.extend(chain.from_iterable(map(marked, words[1:])))
        return out

    def decode(self, ids) -> str:
        whole = b"".join(map(self.bytes.__getitem__, ids)).decode("utf-8", "replace")
        return whole[1:] if whole.startswith(" ") else whole


def encoded(docs: DataFrame, id_col: str = "doc_id", text_col: str = "text", model: str = PIECE_MODEL) -> DataFrame:
    """(doc_id, n_pieces, ids, same): the encoding of every whole text, and whether decoding gives it back."""
    pieces = docs.sparkSession.sparkContext.broadcast(pieces_of(model))

    def run(batches: Iterator) -> Iterator:
        import array

        import numpy as np
        import pyarrow as pa

        machine = once_per_worker(("sentencepiece", model), lambda: Transducer(pieces.value))
        for b in batches:
            at, size = 0, b.num_rows
            while at < size:  # stretches of a bounded number of characters
                flat, ends, same, held, begin = array.array("i"), [0], [], 0, at
                while at < size and held < 4_000_000:
                    text = b.column(1)[at].as_py() or ""
                    ids = machine.encode(text)
                    flat.extend(ids), ends.append(len(flat)), same.append(machine.decode(ids) == text)
                    held += len(text)
                    at += 1
                offsets = np.array(ends, np.int32)
                lists = pa.ListArray.from_arrays(pa.array(offsets), pa.array(np.frombuffer(flat, np.int32) if len(flat) else np.empty(0, np.int32)))
                yield pa.RecordBatch.from_arrays([b.column(0).slice(begin, at - begin), pa.array(np.diff(offsets).astype(np.int64)), lists, pa.array(same, pa.bool_())], names=["doc_id", "n_pieces", "ids", "same"])

    return docs.select(F.col(id_col).cast("long").alias("doc_id"), F.col(text_col).alias("text")).mapInArrow(run, "doc_id long, n_pieces long, ids array<int>, same boolean")


def decoded(rows: DataFrame, model: str = PIECE_MODEL) -> DataFrame:
    """(doc_id, text) from (doc_id, ids); a null list decodes to the empty text."""
    pieces = rows.sparkSession.sparkContext.broadcast(pieces_of(model))

    def run(batches: Iterator) -> Iterator:
        import pyarrow as pa

        machine = once_per_worker(("sentencepiece", model), lambda: Transducer(pieces.value))
        for b in batches:
            yield pa.RecordBatch.from_arrays([b.column(0), pa.array([machine.decode(i.as_py() or []) for i in b.column(1)], pa.string())], names=["doc_id", "text"])

    return rows.select(F.col("doc_id").cast("long").alias("doc_id"), "ids").mapInArrow(run, "doc_id long, text string")


def op7_sentencepiece(spark: SparkSession, sf_dir: str) -> DataFrame:
    return encoded(table(spark, sf_dir, "documents"))


QUERIES = {"op7_sentencepiece": op7_sentencepiece}
SQL = {"op7_sentencepiece": None}
