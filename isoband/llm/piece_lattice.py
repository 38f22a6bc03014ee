"""SentencePiece encoding and decoding with exact N-best segmentation.

A text becomes its escaped form (a leading and every blank is U+2581) and is cut into units that no piece can
span: before each run of blanks that follows other characters, and around characters that only byte pieces can
spell. Every unit is a small lattice of vocabulary pieces. A forward Viterbi pass gives the best score of each
prefix; a backward A* search from the unit's end uses those scores as its heuristic. They are exact, so paths
leave the queue in order of total score and the first N are the N best. Units are independent, so the N best
of a whole text combine units: only the N-1 units with the cheapest second choice can deviate in them. The best
segmentation of a text comes out whole, the others as the few swaps of pieces that make them from it. Totals that
agree to TIE_DIGITS digits count as equal in the search.

A piece's score is minus the logarithm of its rank in the vocabulary (a Zipf estimate of log-probability, since
the vocabulary file holds merge ranks, not probabilities); byte pieces take the last rank. Ties go to the path
whose last differing piece is longer, so results do not depend on the order of work.

Defined results: null and empty texts have no pieces, score 0 and decode to the empty text; texts of any length are encoded whole
(time grows linearly with length); a literal U+2581 is spelled in bytes, so decoding restores every text exactly.
Repeated rows are encoded alike; an empty table gives an empty result; other columns are left out.
"""

from __future__ import annotations

import gc
import hashlib
import heapq
import math
import re
from array import array
from collections.abc import Iterable, Iterator
from contextlib import contextmanager
from functools import lru_cache
from itertools import chain, islice

import ahocorasick
import numpy as np
import pandas as pd
from pyspark.sql import Column, DataFrame, SparkSession
from pyspark.sql import functions as F

from isoband.llm.common import bound_batches

BLANK = "▁"
#: Stands for a literal U+2581 among units; no unit of plain text looks like it.
LITERAL = BLANK + "\n"
DEFAULT_MODEL = "/opt/tokenizers/piece_bpe_32k.model"
CACHE_UNITS = 500_000
CACHE_NBEST = 20_000
TIE_DIGITS = 6
#: Rows encoded at a time: bounds what a worker holds beyond the batch it was sent.
ROWS_AT_ONCE = 128


def load_vocabulary(model_file: str = DEFAULT_MODEL) -> tuple[list[str], int]:
    """The pieces in id order and the id of byte piece 0; read on the driver."""
    import sentencepiece

    sp = sentencepiece.SentencePieceProcessor(model_file=model_file)
    pieces = [sp.id_to_piece(i) for i in range(sp.get_piece_size())]
    return pieces, next(i for i in range(len(pieces)) if sp.is_byte(i))


Choice = tuple[tuple[int, ...], float, float]
#: (place in the best ids, pieces there that go, ids that take their place)
Swap = tuple[int, int, tuple[int, ...]]


class Choices(dict):
    """unit -> its best segmentation, worked out on first sight. Two generations of CACHE_UNITS units at most:
    when the young one is full it becomes the old one, and units in use move over."""

    def __init__(self, work) -> None:
        super().__init__()
        self.work, self.old = work, {}

    def __missing__(self, unit: str) -> Choice:
        out = self.old.get(unit) or self.work(unit)
        if len(self) >= CACHE_UNITS:
            self.old = dict(self)
            self.clear()
        self[unit] = out
        return out


class Lattice:
    """Encoder and decoder for one vocabulary."""

    def __init__(self, pieces: list[str], first_byte: int) -> None:
        self.pieces, self.first_byte = pieces, first_byte
        special = set(range(first_byte + 256))
        self.scores = {p: (-math.log(i + 1.0), i) for i, p in enumerate(pieces) if i not in special}
        self.byte_score = -math.log(len(pieces) + 1.0)
        self.longest = max(map(len, self.scores), default=1)
        self.units = re.compile(f"{BLANK}+[^{BLANK}\n]*|[^{BLANK}\n]+|\n")
        self.spelled = [
            bytes([i - first_byte]) if first_byte <= i < first_byte + 256 else p.replace(BLANK, " ").encode() for i, p in enumerate(pieces)
        ]
        #: Finds all pieces in a unit in one pass: (score, ids, length) by rising end, longest first.
        self.matcher = ahocorasick.Automaton()
        for p, (w, i) in self.scores.items():
            self.matcher.add_word(p, (w, (i,), len(p)))
        self.matcher.make_automaton()
        self.singles = frozenset(p for p in self.scores if len(p) == 1)
        self.choices = Choices(self.best)
        self.nbest = lru_cache(CACHE_NBEST)(self._nbest)
        raw = BLANK.encode()
        self.choices_literal = (tuple(first_byte + b for b in raw), self.byte_score * len(raw), math.inf)

    # -- one unit ---------------------------------------------------------------------------------------------

    def _edges(self, unit: str, end: int) -> list[tuple[int, float, tuple[int, ...]]]:
        """Lattice edges that end at ``end``: (start, score, ids), longest piece first."""
        out, get = [], self.scores.get
        for start in range(max(0, end - self.longest), end):
            hit = get(unit[start:end])
            if hit is not None:
                out.append((start, hit[0], (hit[1],)))
        if not out or out[-1][0] != end - 1:  # no piece for the single character: its bytes
            ch = unit[end - 1].encode("utf-8", "surrogatepass")
            out.append((end - 1, self.byte_score * len(ch), tuple(self.first_byte + b for b in ch)))
        return out

    def _forward(self, unit: str) -> tuple[list[float], list]:
        best, edges = [0.0], [None, *([] for _ in unit)]
        for at, (w, ids, size) in self.matcher.iter(unit) if self.singles.issuperset(unit) else self._spelled_edges(unit):
            edges[at + 1].append((at + 1 - size, w, ids))
        for e in edges[1:]:
            best.append(max(best[s] + w for s, w, _ in e))
        return best, edges

    def _spelled_edges(self, unit: str) -> Iterable[tuple[int, tuple[float, tuple[int, ...], int]]]:
        """Edges as the matcher yields them, for units with characters that only bytes can spell."""
        for end in range(1, len(unit) + 1):
            for start, w, ids in self._edges(unit, end):
                yield end - 1, (w, ids, end - start)

    def best(self, unit: str) -> Choice:
        """(ids, score, loss of the second choice) of a unit by Viterbi with the two best scores of each prefix; the loss
        is infinite if there is one path only. Prefixes go by their last character; the empty one is place -1."""
        n, low = len(unit), -math.inf
        first, second, back = [low] * n + [0.0], [low] * (n + 1), [None] * n
        for at, edge in self.matcher.iter(unit) if self.singles.issuperset(unit) else self._spelled_edges(unit):
            w, _, size = edge
            start = at - size
            c, v = first[start] + w, first[at]
            if c > v:
                first[at], back[at] = c, edge
                d = second[start] + w
                second[at] = v if v > d else d
            elif c > second[at]:
                second[at] = c
        n -= 1
        score, loss = first[n], first[n] - second[n]
        steps: list[tuple[int, ...]] = []
        while n >= 0:
            _, piece, size = back[n]
            steps.append(piece)
            n -= size
        if len(steps) == 1:
            return steps[0], score, loss
        steps.reverse()
        return tuple(chain.from_iterable(steps)), score, loss

    def _nbest(self, unit: str, n: int) -> list[tuple[float, tuple[int, ...]]]:
        """The n best segmentations of a unit as (score, ids), best first: A* from the end to the start.

        Totals that agree to TIE_DIGITS are equal; among equals the path nearest to the start goes on, so a
        monotonous unit with countless equal paths yields its n paths in n walks instead of filling the queue.
        """
        ahead, edges = self._forward(unit)
        if not unit:
            return [(0.0, ())]
        queue, found, made = [(round(-ahead[-1], TIE_DIGITS), len(unit), 0, 0.0, None)], [], 0
        while queue and len(found) < n:
            _, at, _, behind, path = heapq.heappop(queue)
            if at == 0:
                ids: list[int] = []
                while path is not None:
                    ids += path[0]
                    path = path[1]
                found.append((behind, tuple(ids)))
                continue
            for start, score, piece in edges[at]:
                made += 1
                so_far = behind + score
                heapq.heappush(queue, (round(-(so_far + ahead[start]), TIE_DIGITS), start, made, so_far, (piece, path)))
        return sorted(found, key=lambda f: -f[0])

    # -- whole texts ------------------------------------------------------------------------------------------

    def split(self, text: str) -> list[str]:
        """Units of a text. A literal U+2581 is set apart by a private mark and spelled in bytes."""
        if not text:
            return []
        parts = []
        for k, plain in enumerate(text.split(BLANK)):
            if k:
                parts.append(LITERAL)
            escaped = plain.replace(" ", BLANK)
            parts += self.units.findall(escaped if k else BLANK + escaped)
        return parts

    def segment(self, text: str, n: int = 1) -> tuple[float, list[int], list[tuple[float, list[Swap]]]]:
        """Score and ids of the best segmentation, and the scores and swaps that turn it into the n - 1 that follow."""
        units = self.split(text)
        chosen = list(map(self.choices.__getitem__, units))
        if BLANK in text:
            chosen = [self.choices_literal if u == LITERAL else c for u, c in zip(units, chosen)]
        if not units:
            return 0.0, [], []
        pieces, scores, losses = zip(*chosen)
        total = sum(scores)
        ids = list(chain.from_iterable(pieces))
        if n == 1:
            return total, ids, []
        open_ = self._smallest(losses, n - 1)
        options = {}
        for k in open_:  # the chosen path stays first among equals
            others = [x for x in self.nbest(units[k], n + 1) if x[1] != chosen[k][0]]
            options[k] = [(chosen[k][1], chosen[k][0]), *others][:n]
        lost = [(0.0, {})]
        for k in open_:  # n smallest sums of one loss per open unit
            base = options[k][0][0]
            both = ((a + base - s, {**d, k: j} if j else d) for a, d in lost for j, (s, _) in enumerate(options[k]))
            lost = heapq.nsmallest(n, both, key=lambda x: x[0])
        place, at, before = {}, 0, 0
        for k in sorted(open_):
            before += sum(map(len, islice(pieces, at, k)))
            place[k], at = before, k
        after = [(loss, [(place[k], len(chosen[k][0]), options[k][j][1]) for k, j in sorted(d.items())]) for loss, d in lost if d]
        return total, ids, [(total - loss, swaps) for loss, swaps in after]

    def encode(self, text: str, n: int = 1) -> list[tuple[float, list[int]]]:
        """The n best segmentations of a text as (score, ids), best first."""
        score, ids, others = self.segment(text, n)
        return [(score, ids), *((s, swapped(ids, swaps)) for s, swaps in others)]

    @staticmethod
    def _smallest(losses: tuple[float, ...], m: int) -> list[int]:
        """Places of the ``m`` smallest finite losses, the first of equal ones first."""
        rest, out = list(losses), []
        for _ in range(min(m, len(rest))):
            least = min(rest)
            if least == math.inf:
                break
            out.append(rest.index(least))
            rest[out[-1]] = math.inf
        return out

    def decode(self, ids: list[int]) -> str:
        """The text whose encoding (any segmentation) is ``ids``."""
        return b"".join(map(self.spelled.__getitem__, ids)).decode("utf-8", "surrogatepass")[1:]


#: The lattice of the vocabulary in use, with the units it has seen: tasks of one worker share it.
_lattices: dict[str, Lattice] = {}


def _shared_lattice(key: str, vocabulary) -> Lattice:
    if key not in _lattices:
        _lattices.clear()
        _lattices[key] = Lattice(*vocabulary.value)
    return _lattices[key]


def _vocabulary_key(pieces: list[str], first_byte: int) -> str:
    return hashlib.sha256("\n".join([str(first_byte), *pieces]).encode("utf-8", "surrogatepass")).hexdigest()


@contextmanager
def uncollected() -> Iterator[None]:
    """Meanwhile Python does not look for cycles among the units it remembers; segments make none."""
    on = gc.isenabled()
    gc.disable()
    try:
        yield
    finally:
        if on:
            gc.enable()


def swapped(ids: list[int], swaps: list[Swap]) -> list[int]:
    """``ids`` with every swap made; swaps are in order of place."""
    out, at = [], 0
    for place, n, new in swaps:
        out += ids[at:place]
        out += new
        at = place + n
    return out + ids[at:]


def encode(
    spark: SparkSession, docs: DataFrame, *, n: int = 3, model_file: str = DEFAULT_MODEL, id_col: str = "doc_id", text_col: str = "text",
) -> DataFrame:
    """One row per document: id, n_pieces, ids (best segmentation), score, nbest_scores (best first), runner_ups, round_trip.

    runner_ups holds, for each segmentation after the best, the swaps (at, n, ids) that make it from the best ids;
    ``segmentation`` spells one out. The vocabulary (its size is fixed by the model file) is the only thing broadcast.
    """
    bound_batches(spark)
    loaded = load_vocabulary(model_file)
    vocabulary, name = spark.sparkContext.broadcast(loaded), _vocabulary_key(*loaded)

    def run(batches: Iterator[pd.DataFrame]) -> Iterator[pd.DataFrame]:
        lattice = _shared_lattice(name, vocabulary)
        for pdf in batches:
            for start in range(0, len(pdf), ROWS_AT_ONCE):
                part, rows = pdf.iloc[start : start + ROWS_AT_ONCE], []
                with uncollected():
                    for key, text in zip(part["k"], part["t"]):
                        score, ids, others = lattice.segment(text or "", n)
                        swaps = [[{"at": a, "n": m, "ids": new} for a, m, new in x] for _, x in others]
                        rows.append((key, len(ids), np.frombuffer(array("i", ids), np.int32), score, [score, *(s for s, _ in others)], swaps, lattice.decode(ids) == (text or "")))
                yield pd.DataFrame(rows, columns=["k", "n_pieces", "ids", "score", "nbest_scores", "runner_ups", "round_trip"])

    key = docs.schema[id_col].dataType.simpleString()
    narrow = docs.select(docs[id_col].alias("k"), docs[text_col].alias("t"))
    schema = f"k {key}, n_pieces long, ids array<int>, score double, nbest_scores array<double>, runner_ups array<array<struct<at:int,n:int,ids:array<int>>>>, round_trip boolean"
    return narrow.mapInPandas(run, schema).withColumnRenamed("k", id_col)


def segmentation(rank: int, ids: Column | None = None, runner_ups: Column | None = None) -> Column:
    """The ids of a document's segmentation of that rank (1: the best); null where it has fewer."""
    ids, runner_ups = F.col("ids") if ids is None else ids, F.col("runner_ups") if runner_ups is None else runner_ups
    if rank == 1:
        return ids
    start = F.struct(F.array().cast("array<int>").alias("out"), F.lit(0).alias("at"))

    def step(done: Column, swap: Column) -> Column:
        kept = F.slice(ids, done["at"] + 1, F.greatest(swap["at"] - done["at"], F.lit(0)))
        return F.struct(F.concat(done["out"], kept, swap["ids"]).alias("out"), (swap["at"] + swap["n"]).alias("at"))

    rest = lambda done: F.concat(done["out"], F.slice(ids, done["at"] + 1, F.greatest(F.size(ids) - done["at"], F.lit(0))))
    return F.aggregate(F.get(runner_ups, F.lit(rank - 2)), start, step, rest)


def decode(spark: SparkSession, encoded: DataFrame, *, model_file: str = DEFAULT_MODEL, id_col: str = "doc_id", ids_col: str = "ids") -> DataFrame:
    """One row per document: id and the text that its ids spell (null ids: null)."""
    loaded = load_vocabulary(model_file)
    vocabulary, name = spark.sparkContext.broadcast(loaded), _vocabulary_key(*loaded)

    def run(batches: Iterator[pd.DataFrame]) -> Iterator[pd.DataFrame]:
        lattice = _shared_lattice(name, vocabulary)
        for pdf in batches:
            yield pd.DataFrame({"k": pdf["k"], "text": [None if i is None else lattice.decode(list(i)) for i in pdf["i"]]})

    key = encoded.schema[id_col].dataType.simpleString()
    narrow = encoded.select(encoded[id_col].alias("k"), encoded[ids_col].alias("i"))
    return narrow.mapInPandas(run, f"k {key}, text string").withColumnRenamed("k", id_col)
