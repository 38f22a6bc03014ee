"""All matches of two sides with their rank by score, made range by range where they are many times the rows.

Both sides are sorted by key and preference once and sent to every task. A left row's matches in a range of scores are
then one stretch of the right side, so ranges of like size are found by exact counts, and each is joined and sorted by
itself, knowing how many results stand before its own. No result goes through an exchange.
"""

from __future__ import annotations

from dataclasses import dataclass

import numpy as np
import pyarrow as pa
from pyspark import Broadcast
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F
from pyspark.sql.types import LongType

from isoband.functions.scores import Linear
from isoband.operators.scored import Scored

#: Rows of both sides that are sent to tasks at most, and matches a row from which on this pays.
SIDE_ROWS, TIMES = 4_000_000, 8
#: Matches of a range, ranges of a task, rows of an Arrow batch.
RANGE_ROWS, RANGES, BATCH_ROWS = 1 << 19, 8, 1 << 16


@dataclass(frozen=True)
class Pairs:
    """Left rows by key and falling preference, right ones by key and rising preference. ``code`` numbers keys and right
    preferences in one order, ``base`` is where the codes of a left row's key begin, ``width`` how many each key has."""

    key: np.ndarray
    x: np.ndarray
    base: np.ndarray
    code: np.ndarray
    low: int
    width: int
    score: Linear

    def since(self, s: int, rows: slice = slice(None)) -> np.ndarray:
        """For left rows, the first right row with which they score ``s`` or more."""
        least = -((self.score.a * self.x[rows] - s) // self.score.b) - self.low
        return np.searchsorted(self.code, self.base[rows] + np.clip(least, 0, self.width - 1))

    def above(self, scores: np.ndarray) -> np.ndarray:
        """Matches that score as much or more, for each of ``scores``."""
        ends = int(np.searchsorted(self.code, self.base + self.width - 1).sum())
        return np.array([ends - int(self.since(s).sum()) for s in scores.tolist()], dtype=np.int64)

    def made(self, low: int, high: int, first: int, last: int) -> tuple[np.ndarray, np.ndarray, np.ndarray]:
        """key, x, y of the matches from ``low`` to ``high`` of some left rows, in order."""
        a, b, rows = self.score.a, self.score.b, slice(first, last)
        begin = self.since(low, rows)
        n = self.since(high + 1, rows) - begin
        upto = np.cumsum(n)
        nth = np.arange(int(upto[-1]))
        right = self.code[nth + np.repeat(begin - upto + n, n)]
        fall = np.repeat(high - a * self.x[rows] + b * (self.base[rows] - self.low), n) - (right if b == 1 else right * b)
        # left rows come in the order of ties, and ties of one left row are equal
        shift = len(nth).bit_length()
        if (high - low).bit_length() + shift < 63:
            both = np.sort((fall << shift) | nth)
            fall, nth = both >> shift, both & ((1 << shift) - 1)
        else:
            nth = np.argsort(fall, kind="stable")
            fall = fall[nth]
        row = np.repeat(np.arange(first, last, dtype=np.int32), n)[nth]
        x = self.x[row]
        rest = high - fall - a * x
        return self.key[row], x, rest if b == 1 else rest // b


def _batch(**columns: np.ndarray) -> pa.RecordBatch:
    return pa.RecordBatch.from_arrays([pa.array(c) for c in columns.values()], names=list(columns))


def _short(*values: np.ndarray) -> bool:
    return all(-(1 << 31) <= v.min() and v.max() < 1 << 31 for v in values)


def _rows(side: Scored) -> tuple[np.ndarray, np.ndarray]:
    got = side.df.select(F.col(side.keys[0]).alias("key"), F.col(side.pref).cast("long").alias("pref")).toArrow()
    return got["key"].to_numpy(), got["pref"].to_numpy()


def pairs_of(l: Scored, r: Scored, score) -> Pairs | None:
    """The sides, if they are few rows with many matches, one integer key and a rising linear score; else nothing."""
    if not isinstance(score, Linear) or score.a < 0 or score.b < 1 or len(l.keys) != 1:
        return None
    if any(s.df.schema[s.keys[0]].dataType != LongType() for s in (l, r)):
        return None
    if l.df.select(l.keys[0]).union(r.df.select(r.keys[0])).count() > SIDE_ROWS:
        return None
    many = [s.df.groupBy(s.keys[0]).agg(F.count("*").alias(n)) for s, n in ((l, "n_l"), (r, "n_r"))]
    found = many[0].join(many[1], l.keys[0]).agg(F.sum(F.col("n_l") * F.col("n_r")), F.sum(F.col("n_l") + F.col("n_r"))).first()
    if not found[0] or found[0] < TIMES * found[1]:
        return None
    (k_l, x), (k_r, y) = _rows(l), _rows(r)
    keys = np.intersect1d(k_l, k_r)
    here = lambda k: keys[np.minimum(np.searchsorted(keys, k), len(keys) - 1)] == k
    (k_l, x), (k_r, y) = ((k[h], p[h]) for k, p, h in ((k_l, x, here(k_l)), (k_r, y, here(k_r))))
    low, width = int(y.min()), int(y.max()) - int(y.min()) + 2
    if len(keys) * width >= 1 << 62:
        return None
    order = np.lexsort((-x, k_l))
    k_l, x = k_l[order], x[order]
    return Pairs(k_l, x, np.searchsorted(keys, k_l) * width, np.sort(np.searchsorted(keys, k_r) * width + y - low), low, width, score)


def _asked(spark: SparkSession, f, n: int, schema: str) -> np.ndarray:
    """What ``f`` finds for the numbers up to ``n``, in tasks; by columns."""
    ids = spark.range(0, n, 1, min(n, 4 * spark.sparkContext.defaultParallelism))
    got = ids.mapInArrow(lambda batches: (f(b.column("id").to_numpy()) for b in batches), schema).collect()
    return np.array(sorted(map(tuple, got)), dtype=np.int64).reshape(len(got), -1).T


def _ranges(spark: SparkSession, shared: Broadcast, size: int) -> np.ndarray:
    """low, high, first and last left row, matches before: ranges of about ``size`` matches by falling score."""
    pairs = shared.value
    count = lambda cuts: _asked(spark, lambda at: _batch(id=at, n=shared.value.above(cuts[at])), len(cuts), "id long, n long")[1]
    low, high = (int(pairs.score.a * x + pairs.score.b * y) for x, y in ((pairs.x.min(), pairs.low), (pairs.x.max(), pairs.low + pairs.width - 2)))
    cuts = np.array([low, high + 1])
    above = pairs.above(cuts)
    while True:
        n, wide = above[:-1] - above[1:], np.diff(cuts)
        parts = np.where(n > size, np.minimum(2 * -(-n // size), wide), 1)
        if (parts == 1).all():
            break
        at = np.repeat(np.arange(len(n)), parts)
        # widths as whole numbers: quotient and remainder apart, so that nothing overflows
        nth = np.arange(len(at)) - np.repeat(np.cumsum(parts) - parts, parts)
        new = cuts[at] + wide[at] // parts[at] * nth + wide[at] % parts[at] * nth // parts[at]
        new = np.setdiff1d(new, cuts)
        cuts, above = np.r_[cuts, new], np.r_[above, count(new)]
        order = np.argsort(cuts)
        cuts, above = cuts[order], above[order]
    low, high, before, n = cuts[:-1][::-1], cuts[1:][::-1] - 1, above[1:][::-1], n[::-1]
    # neighbours are put together, but a score of too many matches stays alone and is split by left rows
    hot, bucket = n > size, before // size
    begins = np.flatnonzero(np.r_[True, (bucket[1:] != bucket[:-1]) | hot[1:] | hot[:-1]])
    ends = np.r_[begins[1:], len(n)] - 1
    low, high, before, hot = low[ends], high[begins], before[begins], hot[begins]
    last = np.full(len(low), len(pairs.x))
    plain = np.stack([low, high, last * 0, last, before])[:, ~hot]
    if not hot.any():
        return plain
    scores, stand = high[hot], before[hot]

    def split(at: np.ndarray) -> pa.RecordBatch:
        p, out = shared.value, []
        for i in at.tolist():
            n = p.since(int(scores[i]) + 1) - p.since(int(scores[i]))
            upto = np.cumsum(n) - n
            part = upto // size
            first = np.flatnonzero(np.r_[True, part[1:] != part[:-1]])
            out.append(np.stack([first * 0 + i, first, np.r_[first[1:], len(n)], upto[first]]))
        return _batch(**dict(zip(("id", "first", "last", "n"), np.concatenate(out, axis=1))))

    i, first, last, n = _asked(spark, split, len(scores), "id long, first long, last long, n long")
    both = np.concatenate([plain, np.stack([scores[i], scores[i], first, last, stand[i] + n])], axis=1)
    return both[:, np.argsort(both[4], kind="stable")]


def ranked_pairs(spark: SparkSession, pairs: Pairs, key: str, x: str, y: str) -> DataFrame:
    """key, x, y, score and rank by falling score, then key and falling preferences; partitions follow that order."""
    shared = spark.sparkContext.broadcast(pairs)
    ranges, batch_rows = _ranges(spark, shared, RANGE_ROWS), BATCH_ROWS
    # what fits goes from Python to Spark in four bytes
    kinds = ["int" if _short(*v) else "long" for v in ([pairs.key], [pairs.x], [np.array([pairs.low, pairs.low + pairs.width])])]
    sent = [np.int32 if k == "int" else np.int64 for k in kinds]

    def make(batches):
        for batch in batches:
            for low, high, first, last, before in ranges[:, batch.column("id").to_numpy()].T.tolist():
                k, l, r = (c.astype(t, copy=False) for c, t in zip(shared.value.made(low, high, first, last), sent))
                out = _batch(k=k, l=l, r=r, rank=np.arange(before + 1, before + len(k) + 1))
                for at in range(0, len(k), batch_rows):
                    yield out.slice(at, batch_rows)

    n = ranges.shape[1]
    ids = spark.range(0, n, 1, max(min(n, spark.sparkContext.defaultParallelism), -(-n // RANGES)))
    out = ids.mapInArrow(make, ", ".join(f"{c} {k}" for c, k in zip("klr", kinds)) + ", rank long")
    left, right = F.col("l").cast("long"), F.col("r").cast("long")
    return out.select(F.col("k").cast("long").alias(key), left.alias(x), right.alias(y), pairs.score.column(left, right).alias("score"), "rank")
