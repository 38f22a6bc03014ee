"""Counted measures of the threshold join, on scaled series too, without keeping a row for each result.

A result leaves at the greater of its generation step and the first step whose bound its score reaches. The bound of a step
is known from the preferences read last, so results can be counted by ranges of steps: matches are enumerated in memory,
and only ranges that may hold the longest queue or a sought share are split and counted again, down to single steps.

No row is ranked. A range of steps ends with a certain row of each side, which is found by preference from counts, and by
key among the copies of that preference; a row's range follows from comparing it with those. Rows that can match are
dealt by key once, in packed blocks, and copies of a series are made behind the exchange.
"""

from __future__ import annotations

import zlib
from collections.abc import Callable, Iterator
from dataclasses import dataclass, replace

import numpy as np
import pyarrow as pa
from pyspark.sql import Column, DataFrame, Window
from pyspark.sql import functions as F

from isoband.functions.geometry import SCALE, floor_div
from isoband.functions.scores import Linear
from isoband.operators.scored import Scored
from isoband.plans import planner
from isoband.plans.durable import fresh_path, shuffles_removed
from isoband.workloads import SERIES, STEP

#: Cells of the preference that are counted, rows that one task deals, rows of a stored block, matches enumerated at once.
CELLS, TASK_ROWS, BLOCK_ROWS, PAIRS = 1 << 16, 500_000, 1 << 14, 1 << 20
#: Ranges of steps counted in a pass.
RANGES = 1 << 14
#: Rows dealt in one exchange, and exchanges at most: the files of one go before the next begins, but each reads the inputs.
SLICE_ROWS, SLICES = 12_000_000, 4
#: Keys have their share from what is left of their multiples by a prime, which Spark and numpy work out alike.
FACTOR, PRIME = 617, 1009

Rows = tuple[np.ndarray, np.ndarray]


def _as_they_are(key: np.ndarray, pref: np.ndarray) -> Rows:
    return key, pref


@dataclass(frozen=True)
class Side:
    """Originals (key, pref), how many copies of each, the keys of all copies by number, the (key, pref) to ship for
    originals so that every copy that can match is there, and how many copies are made of a shipped row. ``times`` is the
    factor of the key that an original is shipped with; originals that ``also`` holds for may be shipped with other keys."""

    df: DataFrame
    copies: int
    key: Callable[[np.ndarray, np.ndarray], np.ndarray]
    shipped: Callable[[np.ndarray, np.ndarray], Rows] = _as_they_are
    made: int = 1
    times: int = 1
    also: Column | None = None
    counts: DataFrame | None = None
    distinct: int = 0
    cells: np.ndarray | None = None

    @property
    def rows(self) -> int:
        return int(self.cells.sum())


def sides_of(l: Scored, r: Scored, name: str, m: int) -> tuple[Side, Side]:
    """The sides of a scaled series with (key, pref) named key and pref."""
    left, right = l.df.select(F.col("key").cast("long").alias("key"), F.col(l.pref).alias("pref")), r.df.select(F.col("key").cast("long").alias("key"), F.col(r.pref).alias("pref"))
    same = lambda k, c: k + c * 0
    if name == "e1":
        whole = F.call_function("div", F.col("key"), F.lit(m)).cast("long")
        return Side(left.withColumn("key", whole), 1, same), Side(right.withColumn("key", whole), 1, same)
    if name == "e2":  # odd keys never match, and of the right copies only the first has a key that a first left copy has
        even = lambda k, c: (k * m + c) * 2
        first = lambda k, p: (k * m * 2, p)
        return Side(left, m, lambda k, c: even(k, c) + (c > 0), first, times=2 * m), Side(right, m, even, first, times=2 * m)
    if name != "e3":
        raise ValueError(f"unknown series {name!r}; known: {SERIES}")
    low, high = right.agg(F.min("key"), F.max("key")).first()

    def near(k: np.ndarray, p: np.ndarray) -> Rows:
        # a later copy can match if its key lies between the least and the greatest right key
        if low is None:
            return k[:0], p[:0]
        first, last = np.maximum(1, -high - k * m), np.minimum(m - 1, -low - k * m)
        n = np.maximum(last - first + 1, 0)
        at = np.repeat(np.arange(len(k)), n)
        c = np.arange(len(at)) - np.repeat(np.cumsum(n) - n, n) + first[at]
        return np.concatenate([k, -(k[at] * m + c)]), np.concatenate([p, np.maximum(p[at] - c * STEP, 0)])

    later = F.lit(low is not None) & (F.col("key") >= F.lit(-(high or 0) // m - 1)) & (F.col("key") <= F.lit(-(low or 0) // m + 1))
    return Side(left, m, lambda k, c: np.where(c == 0, k, -(k * m + c)), near, also=later), Side(right, m, same, made=m)


def kept(*parts: DataFrame, what: str) -> DataFrame:
    """Frames of one schema stored in one table, one after the other."""
    spark = parts[0].sparkSession
    path = fresh_path(spark, what)
    for df in parts:
        df.write.mode("append").parquet(path)
    return spark.read.schema(parts[0].schema).parquet(path)


def _columns(batch: pa.RecordBatch, *names: str) -> list[np.ndarray]:
    return [batch.column(n).to_numpy() for n in names]


def _batch(**columns: np.ndarray) -> pa.RecordBatch:
    return pa.RecordBatch.from_arrays([pa.array(c) for c in columns.values()], names=list(columns))


def _runs(sorted_values: np.ndarray) -> np.ndarray:
    """Where runs of equal values begin, and the end."""
    return np.r_[0, np.flatnonzero(sorted_values[1:] != sorted_values[:-1]) + 1, len(sorted_values)] if len(sorted_values) else np.zeros(1, dtype=np.int64)


def _cell(pref: np.ndarray) -> np.ndarray:
    return (SCALE - pref) * CELLS // (SCALE + 1)


def _spread(value: np.ndarray, width: int) -> np.ndarray:
    """One of ``width`` parts for each value."""
    return ((value.view(np.uint64) * np.uint64(0x9E3779B97F4A7C15)) >> np.uint64(33)).astype(np.int64) % width


def _pack(key: np.ndarray, code: np.ndarray) -> bytes:
    """Rows sorted by key as bytes: differences of keys, bytes of equal weight side by side."""
    both = np.concatenate([np.diff(key, prepend=0), code])
    return zlib.compress(both.view(np.uint8).reshape(-1, 8).T.tobytes(), 1)


def _unpack(blob: bytes) -> Rows:
    both = np.ascontiguousarray(np.frombuffer(zlib.decompress(blob), dtype=np.uint8).reshape(8, -1).T).view(np.int64).ravel()
    half = len(both) // 2
    return np.cumsum(both[:half]), both[half:]


def _grouped(batches: Iterator[pa.RecordBatch], by: str, *names: str) -> Iterator[tuple[int, list[np.ndarray]]]:
    """Each value of the sorted column ``by`` with the other columns of its rows."""
    held: list[list[np.ndarray]] = []
    now = None
    for batch in batches:
        at, *rest = (batch.column(n).to_numpy(zero_copy_only=False) for n in (by, *names))
        cuts = _runs(at)
        for i, j in zip(cuts[:-1], cuts[1:]):
            if held and at[i] != now:
                yield int(now), [np.concatenate(c) for c in zip(*held)]
                held = []
            now = at[i]
            held.append([c[i:j].copy() for c in rest])
    if held:
        yield int(now), [np.concatenate(c) for c in zip(*held)]


def _by_pref(df: DataFrame) -> DataFrame:
    """pref, n: rows by preference. Tasks count their rows and ship packed blocks, since most preferences are rare."""
    task_rows, width = TASK_ROWS, int(df.sparkSession.conf.get("spark.sql.shuffle.partitions"))

    def pack(batches):
        held, n = [], 0

        def flush():
            pref, many = np.unique(np.concatenate(held), return_counts=True)
            to = _spread(pref, width)
            order = np.argsort(to, kind="stable")
            pref, many, to = pref[order], many[order], to[order]
            cuts = _runs(to)
            blobs = [_pack(pref[i:j], many[i:j]) for i, j in zip(cuts[:-1], cuts[1:])]
            return pa.RecordBatch.from_arrays([pa.array(to[cuts[:-1]]), pa.array(blobs, pa.binary())], names=["part", "rows"])

        for batch in batches:
            held.append(_columns(batch, "pref")[0].astype(np.int64))
            n += len(held[-1])
            if n >= task_rows:
                yield flush()
                held, n = [], 0
        if n:
            yield flush()

    def merge(batches):
        for _, (blobs,) in _grouped(batches, "part", "rows"):
            pref, many = (np.concatenate(c) for c in zip(*map(_unpack, blobs)))
            order = np.argsort(pref)
            pref, many = pref[order], many[order]
            start = _runs(pref)[:-1]
            yield _batch(pref=pref[start], n=np.add.reduceat(many, start))

    packed = df.select("pref").mapInArrow(pack, "part long, rows binary").repartition(width, "part").sortWithinPartitions("part")
    return packed.mapInArrow(merge, "pref long, n long")


def _counted(side: Side) -> Side:
    """The side with originals by preference, and all copies by cell (CELLS numbers)."""
    counts = kept(_by_pref(side.df), what="prefs")
    copies = side.copies

    def count(batches):
        total, rows = np.zeros(CELLS), 0
        for batch in batches:
            pref, n = _columns(batch, "pref", "n")
            rows += len(pref)
            for c in range(copies):
                total += np.bincount(_cell(np.maximum(pref - c * STEP, 0)), weights=n, minlength=CELLS)
        some = np.flatnonzero(total)
        yield _batch(at=np.r_[-1, some], n=np.r_[rows, total[some].astype(np.int64)])

    got = counts.mapInArrow(count, "at long, n long").groupBy("at").agg(F.sum("n").alias("n")).toPandas()
    cells = np.zeros(CELLS + 1, dtype=np.int64)
    # the number of distinct preferences comes last, as cell -1
    cells[got["at"]] = got["n"]
    return replace(side, counts=counts, distinct=int(cells[-1]), cells=cells[:-1])


def _prefs_at(side: Side, wanted: np.ndarray) -> tuple[np.ndarray, np.ndarray, np.ndarray]:
    """For ascending ranks: preference of the copy of that rank, copies that prefer more, copies of that preference."""
    copies, cells = side.copies, side.cells
    parts = max(1, -(-side.distinct * copies // (4 * TASK_ROWS)))
    upto = np.cumsum(cells)
    bucket = np.unique((upto - cells) * parts // upto[-1], return_inverse=True)[1]
    size = np.bincount(bucket, weights=cells).astype(np.int64)
    base = np.cumsum(size) - size
    asked = np.unique(np.searchsorted(base + size, wanted, "left"))
    needed = np.isin(np.arange(len(size)), asked)
    shared = side.df.sparkSession.sparkContext.broadcast((bucket, base, size, needed, wanted))

    def deal(batches):
        bucket, _, _, needed, _ = shared.value
        for batch in batches:
            pref, n = _columns(batch, "pref", "n")
            first, last = bucket[_cell(pref)], bucket[_cell(np.maximum(pref - (copies - 1) * STEP, 0))]
            # an original goes to every bucket that one of its copies falls into
            each = last - first + 1
            at = np.repeat(np.arange(len(pref)), each)
            to = np.arange(len(at)) - np.repeat(np.cumsum(each) - each, each) + first[at]
            at, to = at[needed[to]], to[needed[to]]
            yield _batch(bucket=to, pref=pref[at], n=n[at])

    def find(batches):
        bucket, base, size, _, wanted = shared.value
        for b, (pref, n) in _grouped(batches, "bucket", "pref", "n"):
            made = [np.maximum(pref - c * STEP, 0) for c in range(copies)]
            here = [bucket[_cell(q)] == b for q in made]
            q, w = np.concatenate([q[h] for q, h in zip(made, here)]), np.concatenate([n[h] for h in here])
            order = np.argsort(-q)
            q, w = q[order], w[order]
            start = _runs(q)[:-1]
            sums = np.add.reduceat(w, start)
            cum = base[b] + np.cumsum(sums)
            ask = wanted[np.searchsorted(wanted, base[b], "right") : np.searchsorted(wanted, base[b] + size[b], "right")]
            i = np.searchsorted(cum, ask, "left")
            yield _batch(rank=ask, pref=q[start[i]], before=cum[i] - sums[i], n=sums[i])

    dealt = side.counts.mapInArrow(deal, "bucket long, pref long, n long").repartition(len(asked), "bucket").sortWithinPartitions("bucket")
    got = dealt.mapInArrow(find, "rank long, pref long, before long, n long").toPandas().sort_values("rank")
    shared.unpersist()
    return tuple(got[c].to_numpy() for c in ("pref", "before", "n"))


def _keys_at(side: Side, prefs: np.ndarray, nth: np.ndarray) -> Rows:
    """For pairs ascending by (preference, number): the key of the copy of that number by key among the copies of that
    preference, and how many equal copies there are up to it."""
    copies, key_of = side.copies, side.key
    shared = side.df.sparkSession.sparkContext.broadcast((prefs, nth))

    def pick(batches):
        distinct = np.unique(shared.value[0])
        steps = np.arange(copies) * STEP
        near = np.unique(distinct[:, None] + steps)
        low = steps[-1] if distinct[0] == 0 else -1
        for batch in batches:
            key, pref = _columns(batch, "key", "pref")
            hit = (near[np.minimum(np.searchsorted(near, pref), len(near) - 1)] == pref) | (pref <= low)
            key, pref = key[hit], pref[hit]
            q = np.maximum(pref[:, None] - steps, 0)
            row, copy = np.nonzero(distinct[np.minimum(np.searchsorted(distinct, q), len(distinct) - 1)] == q)
            yield _batch(pref=q[row, copy], key=key_of(key[row], copy))

    def number(batches):
        prefs, nth = shared.value
        at_pref, at_key, n_pref, n_key = None, None, 0, 0
        for batch in batches:
            pref, key = _columns(batch, "pref", "key")
            if not len(pref):
                continue
            cuts = _runs(pref)
            # rows of the same preference, and of the same key too, went before in the last batch
            seen = np.repeat(cuts[:-1], np.diff(cuts))
            pos = np.arange(len(pref)) - seen + 1
            if pref[0] == at_pref:
                pos[: cuts[1]] += n_pref
            new = np.r_[True, (pref[1:] != pref[:-1]) | (key[1:] != key[:-1])]
            begin = np.flatnonzero(new)
            equal = np.arange(len(pref)) - begin[np.cumsum(new) - 1] + 1
            if (pref[0], key[0]) == (at_pref, at_key):
                equal[: begin[1] if len(begin) > 1 else None] += n_key
            out = []
            for i, j in zip(cuts[:-1], cuts[1:]):
                a, b = np.searchsorted(prefs, pref[i], "left"), np.searchsorted(prefs, pref[i], "right")
                ask = nth[a:b]
                out.append(i + ask[(ask >= pos[i]) & (ask <= pos[j - 1])] - pos[i])
            at_pref, at_key, n_pref, n_key = pref[-1], key[-1], pos[-1], equal[-1]
            out = np.concatenate(out)
            yield _batch(pref=pref[out], nth=pos[out], key=key[out], equal=equal[out])

    picked = side.df.mapInArrow(pick, "pref long, key long").repartition("pref").sortWithinPartitions("pref", "key")
    got = picked.mapInArrow(number, "pref long, nth long, key long, equal long").toPandas().sort_values(["pref", "nth"])
    shared.unpersist()
    return got["key"].to_numpy(), got["equal"].to_numpy()


#: The last row of each range of steps on one side: preference (negative, so ascending), key and how many equal rows.
Lasts = tuple[np.ndarray, np.ndarray, np.ndarray]


#: What is known of ranks on one side: rank, preference, key, how many equal rows up to it.
Known = tuple[np.ndarray, np.ndarray, np.ndarray, np.ndarray]


def _lasts(side: Side, ranks: np.ndarray, known: Known | None) -> tuple[np.ndarray, Lasts, Known]:
    """Preference at these ascending ranks (of rank 1 for rank 0), the rows of these ranks (none for rank 0), and all that
    is known now; only ranks that were not known are sought."""
    wanted = np.unique(np.maximum(ranks, 1))
    new = wanted if known is None else np.setdiff1d(wanted, known[0], assume_unique=True)
    if len(new):
        pref, before, n = _prefs_at(side, new)
        most = np.iinfo(np.int64).max
        key, equal = np.full(len(new), most), np.full(len(new), most)
        part = np.flatnonzero(new - before < n)
        if len(part):
            part = part[np.lexsort(((new - before)[part], pref[part]))]
            key[part], equal[part] = _keys_at(side, pref[part], (new - before)[part])
        found = (new, pref, key, equal)
        if known is not None:
            found = tuple(np.concatenate(c) for c in zip(known, found))
            order = np.argsort(found[0])
            found = tuple(c[order] for c in found)
        known = found
    at = np.searchsorted(known[0], np.maximum(ranks, 1))
    pref, key, equal = (c[at] for c in known[1:])
    return pref, (np.where(ranks > 0, -pref, -SCALE - 1), key, equal), known


def _placed(lasts: Lasts, key: np.ndarray, pref: np.ndarray) -> np.ndarray:
    """In which range each row is read: how many of the last rows go before it. Equal rows are numbered as they come."""
    falling, keys, equals = lasts
    lo = np.searchsorted(falling, -pref, "left")
    tied = np.flatnonzero(falling[np.minimum(lo, len(falling) - 1)] == -pref)
    if len(tied):
        order = np.lexsort((key[tied], pref[tied]))
        tied = tied[order]
        k, p = key[tied], pref[tied]
        new = np.r_[True, (k[1:] != k[:-1]) | (p[1:] != p[:-1])]
        number = np.arange(len(tied)) - np.flatnonzero(new)[np.cumsum(new) - 1]
        a, b = lo[tied], np.searchsorted(falling, -p, "right")
        while (open_ := a < b).any():
            mid = np.where(open_, (a + b) // 2, 0)
            inside = (k < keys[mid]) | ((k == keys[mid]) & (number < equals[mid]))
            b = np.where(open_ & inside, mid, b)
            a = np.where(open_ & ~inside, mid + 1, a)
        lo[tied] = a
    return lo


def dealt(left: Side, right: Side, rows: int) -> list[DataFrame]:
    """Blocks of whole keys that both sides have, as shipped: rows by key, right rows before left ones. ``rows`` are the
    originals of both sides together. Each frame has the blocks of a share of the keys; run one by one, within
    ``shuffles_removed``, their exchanges are not on disk together."""
    many = min(SLICES, max(1, -(-rows // SLICE_ROWS)))
    return [_dealt(left, right, -(-rows // many), at, many) for at in range(many)]


def _dealt(left: Side, right: Side, rows: int, at: int, many: int) -> DataFrame:
    """The blocks of share ``at`` of the keys, of ``many`` shares with about ``rows`` rows each."""
    spark = left.df.sparkSession
    task_rows, block_rows = TASK_ROWS, BLOCK_ROWS
    width = max(2 * spark.sparkContext.defaultParallelism, -(-rows // TASK_ROWS))

    def packed(side, no):
        shipped = side.shipped

        def pack(batches):
            held, n = [], 0

            def flush():
                key, pref, to = (np.concatenate(c) for c in zip(*held))
                order = np.lexsort((key, to))
                key, code, to = key[order], pref[order] * 2 + no, to[order]
                cuts = _runs(to)
                blobs = [_pack(key[i:j], code[i:j]) for i, j in zip(cuts[:-1], cuts[1:])]
                return pa.RecordBatch.from_arrays([pa.array(to[cuts[:-1]]), pa.array(blobs, pa.binary())], names=["part", "rows"])

            for batch in batches:
                key, pref = shipped(*(c.astype(np.int64) for c in _columns(batch, "key", "pref")))
                here = key % PRIME * FACTOR % PRIME % many == at
                if not here.any():
                    continue
                held.append((key[here], pref[here], _spread(key[here], width)))
                n += len(held[-1][0])
                if n >= task_rows:
                    yield flush()
                    held, n = [], 0
            if n:
                yield flush()

        # no row leaves Spark in vain
        own = F.pmod(F.pmod(F.pmod("key", F.lit(PRIME)) * (side.times * FACTOR), F.lit(PRIME)), F.lit(many)) == at
        needed = own if side.also is None else own | side.also
        return (side.df.where(needed) if many > 1 else side.df).mapInArrow(pack, "part long, rows binary")

    def meet(batches):
        for _, (blobs,) in _grouped(batches, "part", "rows"):
            key, code = (np.concatenate(c) for c in zip(*map(_unpack, blobs)))
            order = np.lexsort((code & 1, key))
            key, code = key[order], code[order]
            cuts = _runs(key)
            n_left = np.add.reduceat(code & 1, cuts[:-1])
            both = np.repeat((n_left > 0) & (n_left < np.diff(cuts)), np.diff(cuts))
            key, code = key[both], code[both]
            ends = _runs(key)[1:]
            i = 0
            while i < len(key):
                j = int(ends[min(np.searchsorted(ends, i + block_rows, "left"), len(ends) - 1)])
                yield pa.RecordBatch.from_arrays([pa.array([_pack(key[i:j], code[i:j])], pa.binary())], names=["rows"])
                i = j

    both = packed(left, 1).unionByName(packed(right, 0)).repartitionById(width, F.col("part").cast("int")).sortWithinPartitions("part")
    return both.mapInArrow(meet, "rows binary")


def copied(blob: bytes, made: tuple[int, int]) -> tuple[np.ndarray, np.ndarray, np.ndarray]:
    """Key, side (1 left, 0 right) and preference of a block's rows, with all copies (left, right)."""
    key, code = _unpack(blob)
    side, pref = code & 1, code >> 1
    if max(made) > 1:
        each = np.where(side == 1, made[0], made[1])
        copy = np.arange(each.sum()) - np.repeat(np.cumsum(each) - each, each)
        key, side, pref = np.repeat(key, each), np.repeat(side, each), np.maximum(np.repeat(pref, each) - copy * STEP, 0)
    return key, side, pref


def matches(key: np.ndarray, side: np.ndarray, pairs: int) -> Iterator[tuple[np.ndarray, np.ndarray]]:
    """Positions of the left and the right row of every match, about ``pairs`` at once."""
    cuts = _runs(key)
    start, group = cuts[:-1], np.repeat(np.arange(len(cuts) - 1), np.diff(cuts))
    n_right = np.add.reduceat(1 - side, start)
    rows = np.flatnonzero(side == 1)
    many = n_right[group[rows]]
    upto = np.cumsum(many)
    i = 0
    while i < len(rows):
        j = max(i + 1, int(np.searchsorted(upto, (upto[i - 1] if i else 0) + pairs, "right")))
        n = many[i:j]
        yield np.repeat(rows[i:j], n), np.arange(n.sum()) + np.repeat(start[group[rows[i:j]]] - (np.cumsum(n) - n), n)
        i = j


def _enumerated(blocks: DataFrame, made: tuple[int, int], score: Linear, lasts: tuple[Lasts, Lasts], bounds: np.ndarray) -> Rows:
    """Results generated and released in each range of steps; bounds and last rows are those of all but the last range."""
    shared = blocks.sparkSession.sparkContext.broadcast((lasts, -bounds))
    a, b, size, pairs = score.a, score.b, len(bounds) + 1, PAIRS

    def count(batches):
        lasts, falling = shared.value
        generated, out = np.zeros(size, dtype=np.int64), np.zeros(size, dtype=np.int64)

        for batch in batches:
            for blob in batch.column("rows"):
                key, side, pref = copied(blob.as_py(), made)
                at = np.empty(len(key), dtype=np.int64)
                for no in (0, 1):
                    rows = np.flatnonzero(side == no)
                    at[rows] = _placed(lasts[1 - no], key[rows], pref[rows])
                worth = pref * np.where(side == 1, a, b)
                for left, right in matches(key, side, pairs):
                    when = np.maximum(at[left], at[right])
                    safe = np.searchsorted(falling, -(worth[left] + worth[right]), "left")
                    generated += np.bincount(when, minlength=size)
                    out += np.bincount(np.maximum(when, safe), minlength=size)
        some = np.flatnonzero(generated | out)
        yield _batch(at=some, made=generated[some], out=out[some])

    got = blocks.mapInArrow(count, "at long, made long, out long").groupBy("at").agg(F.sum("made").alias("made"), F.sum("out").alias("out")).toPandas()
    generated, out = np.zeros(size, dtype=np.int64), np.zeros(size, dtype=np.int64)
    generated[got["at"]], out[got["at"]] = got["made"], got["out"]
    shared.unpersist()
    return generated, out


def series_summary(l: Scored, r: Scored, score: Linear, name: str, m: int, ranges: int = RANGES) -> DataFrame:
    """As ``baselines.threshold_summary`` of the threshold join (round robin) on a scaled series."""
    spark = l.df.sparkSession
    with shuffles_removed(spark):
        values = _measured(l, r, score, name, m, ranges)
    return spark.createDataFrame(values, "measure string, value long")


def _measured(l: Scored, r: Scored, score: Linear, name: str, m: int, ranges: int) -> list[tuple[str, int | None]]:
    left, right = (_counted(s) for s in sides_of(l, r, name, m))
    n_l, n_r = left.rows, right.rows
    total, early, peak, reached = 0, 0, None, {}
    if n_l and n_r:
        blocks = kept(*dealt(left, right, n_l // left.copies + n_r // right.copies), what="blocks")
        end = n_l + n_r
        # results that are never safe leave alone, one step after the last read
        known_l, known_r = None, None
        ends = np.r_[np.unique(np.linspace(1, end, min(end, ranges)).astype(np.int64)), end + 1]
        while True:
            steps = ends[:-1]
            read_l = np.minimum(n_l, np.maximum(np.minimum((steps + 1) // 2, n_r), steps - n_r))
            read_r = np.minimum(n_r, np.maximum(np.minimum(steps // 2, n_l), steps - n_l))
            x, last_l, known_l = _lasts(left, np.r_[1, read_l], known_l)
            y, last_r, known_r = _lasts(right, np.r_[1, read_r], known_r)
            # no unread pair scores more than the bound of a step
            bounds = np.maximum(score.a * x[0] + score.b * y[1:], score.a * x[1:] + score.b * y[0])
            lasts = tuple(tuple(c[1:] for c in last) for last in (last_l, last_r))
            made, out = _enumerated(blocks, (left.made, right.made), score, lasts, bounds)
            made, out, start = np.cumsum(made), np.cumsum(out), np.r_[0, ends[:-1]]
            total, early = int(made[-1]), int(out[-2])
            if not total:
                break
            # the queue is longest at most with all of a range's results and none of its releases
            most, least = made - np.r_[0, out[:-1]], np.r_[0, (made - out)[:-1]]
            single = ends - start == 1
            best = int(max(least.max(), most[single].max(initial=0)))
            firsts = {p: int(np.argmax(out * 100 >= total * p)) for p in (1, 10)}
            split = ~single & (most > best)
            split[[k for k in firsts.values() if not single[k]]] = True
            if not split.any():
                peak, reached = best, {p: int(ends[k]) for p, k in firsts.items()}
                break
            parts = max(2, ranges // int(split.sum()))
            inner = [np.unique(np.linspace(s, e, min(int(e - s), parts) + 1).astype(np.int64)) for s, e in zip(start[split], ends[split])]
            edges = np.unique(np.concatenate([ends, *inner]))
            ends = edges[edges > 0]
    return [("results", total), ("early", early), ("peak", peak), *((f"step_of_{p}", s) for p, s in reached.items())]


def early_summary(l: Scored, r: Scored, score: Linear) -> DataFrame:
    """As ``measures.early_yield`` of the threshold join, without a row for each result: a result leaves early if both
    sides hold a row that proves it safe, which is a score from the greater of two bounds on. Per key, right rows that
    reach it are counted for every left row in one merged order."""
    keys = list(l.keys)
    edge = l.df.agg(F.min(l.pref).alias("x1"), F.max(l.pref).alias("x0")).crossJoin(r.df.agg(F.min(r.pref).alias("y1"), F.max(r.pref).alias("y0")))
    least = F.greatest(F.col("x1") * score.a + F.col("y0") * score.b, F.col("y1") * score.b + F.col("x0") * score.a)
    asks = l.df.crossJoin(F.broadcast(edge.select(least.alias("least"))))
    asks = asks.select(*keys, (-floor_div(F.col(l.pref) * score.a - F.col("least"), score.b)).alias("v"), F.lit(1).alias("asks"))
    merged = asks.unionByName(r.df.select(*keys, F.col(r.pref).alias("v"), F.lit(0).alias("asks")))
    # equal values count, so right rows go first
    order = Window.partitionBy(*keys).orderBy(F.desc("v"), "asks").rowsBetween(Window.unboundedPreceding, Window.currentRow)
    reach = merged.withColumn("n", F.sum(1 - F.col("asks")).over(order)).where("asks = 1").agg(F.coalesce(F.sum("n"), F.lit(0)).alias("early"))
    all_of = planner.selectivity(l, r).select("n_results")
    return reach.crossJoin(all_of).select("early", (F.col("n_results") - F.col("early")).alias("drained"))
