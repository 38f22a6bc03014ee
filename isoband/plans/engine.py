"""The progressive loop: batches of zones in falling score, as many as the consumer wants.

A batch is computed from the stored sides alone: its range of scores says which preferences can take part, and only
those partitions are read. So a lost executor costs work inside one batch, and a batch can be run again.

Strategy ``both`` joins, for each batch, the preferences that its scores need, bounded from both ends. Strategy
``inputs`` reads every band once as new and joins it with what was read before (two joins of the increment);
results wait in files by the batch that they leave with. Batches are ranges of lines sized by the results that a
sample of keys foresees: a small first one, then growing, never beyond ``MOST_ROWS``.
"""

from __future__ import annotations

import time
import warnings
from collections.abc import Iterator
from dataclasses import dataclass, field, replace

import numpy as np
from pyspark.sql import Column, DataFrame, Row, SparkSession, Window
from pyspark.sql import functions as F

from isoband.functions.geometry import SCALE, band
from isoband.functions.scores import Linear, Max, Min, Monotone
from isoband.operators import banded
from isoband.operators.scored import Scored
from isoband.plans import layout, planner
from isoband.plans.durable import checked, cut, fresh_path
from isoband.plans.shapes import LinearShape, MinShape, MonotoneShape, OneSidedShape, band_range

STRATEGIES = ("both", "inputs")
#: Results of the first batch (or one in sixty, if that is more, up to a million), and the most of any batch.
FIRST_ROWS, FIRST_SHARE, GROWTH, MOST_ROWS = 1_000, 1 / 60, 12, 100_000_000
#: Results that one task sorts, and the least that a task of its own is worth.
TASK_ROWS, LEAST_ROWS = 500_000, 10_000
#: Tasks that the rows of a heavy key are dealt to, and the share of a side that makes a key heavy.
SALTS, HEAVY_SHARE = 16, 0.01


@dataclass
class Batch:
    """Zones first..last, released together: a DataFrame whose partitions are in delivery order."""

    step: int
    first: int
    last: int
    df: DataFrame


class Delivery:
    """Results in batches. Consume with ``batches``, ``rows``, ``take``, ``until``, ``to_table`` or ``positions``."""

    precise: bool
    spark: SparkSession
    log: list[dict]

    def batches(self) -> Iterator[Batch]:
        raise NotImplementedError

    def rows(self) -> Iterator[Row]:
        """Rows in delivery order, fetched partition by partition."""
        began, cum = time.perf_counter(), 0
        for batch in self.batches():
            n = 0
            for row in batch.df.toLocalIterator(prefetchPartitions=True):
                n += 1
                yield row
            cum += n
            self.log.append({"step": batch.step, "zones": (batch.first, batch.last), "n": n, "cum": cum, "wall_ms": int(1000 * (time.perf_counter() - began))})

    def take(self, k: int) -> list[Row]:
        """The first k results; later lines are never read."""
        out: list[Row] = []
        if k > 0:
            for row in self.rows():
                out.append(row)
                if len(out) == k:
                    break
        return out

    def to_table(self, path: str) -> None:
        """Every batch as a folder step=<n> with part and row, its place in the delivery; running it again replaces a
        step by the same rows."""
        for batch in self.batches():
            placed(batch.df).write.mode("overwrite").parquet(f"{path}/step={batch.step}")

    def delivered(self) -> DataFrame:
        """All results as delivered, with step, part and row: where they came out."""
        path = fresh_path(self.spark, "delivery")
        last = None
        for batch in self.batches():
            last = placed(batch.df)
            last.write.mode("overwrite").parquet(f"{path}/step={batch.step}")
        if last is None:
            raise ValueError("no batch")
        schema = ", ".join(f"`{f.name}` {f.dataType.simpleString()}" for f in last.schema.fields)
        return self.spark.read.schema(f"{schema}, step int").parquet(path)

    def positions(self) -> DataFrame:
        """As ``delivered``, with position: 1 for the result that came out first."""
        return with_position(self.delivered())

    def progress(self, work=None) -> list[dict]:
        """Step, results, running total and milliseconds, by running the loop to its end (``work``: count)."""
        out, cum, began = [], 0, time.perf_counter()
        for batch in self.batches():
            n = batch.df.count() if work is None else work(batch.df)
            cum += n or 0
            out.append({"step": batch.step, "n": n, "cum": cum, "wall_ms": int(1000 * (time.perf_counter() - began))})
        return out


def placed(df: DataFrame) -> DataFrame:
    """``df`` with part and row: partition and place within it."""
    return df.withColumn("part", F.spark_partition_id()).withColumn("row", F.monotonically_increasing_id().bitwiseAND(F.lit((1 << 33) - 1)))


def with_position(delivered: DataFrame) -> DataFrame:
    """Adds position from step, part and row: rows of earlier steps and parts, plus the row's own place."""
    parts = delivered.groupBy("step", "part").agg(F.count("*").alias("_n"))
    before = parts.withColumn("_before", F.sum("_n").over(Window.orderBy("step", "part").rowsBetween(Window.unboundedPreceding, -1))).select("step", "part", F.coalesce("_before", F.lit(0)).alias("_before"))
    # one row for each task that delivered
    return delivered.join(checked(before), ["step", "part"]).withColumn("position", F.col("_before") + F.col("row") + 1).drop("_before")


def address(shape, weight: np.ndarray, z0: int, z1: int, parts: int, x: Column, y: Column) -> Column:
    """Partition of a result among ``parts``: grows as scores fall and follows the foreseen rows, so that full zones
    are split by score and empty ones share a partition."""
    share = np.r_[0.0, np.cumsum(np.maximum(weight[z0 : z1 + 1], 1e-6))]
    share *= parts / share[-1]
    place = shape.place(x, y)
    at = F.least(F.greatest(F.floor(place).cast("int"), F.lit(z0)), F.lit(z1))
    # one literal for the whole table: thousands of them would be slow to send to the planner
    edges = F.split(F.lit(",".join(repr(float(v)) for v in share)), ",").cast("array<double>")
    low, high = F.element_at(edges, at - z0 + 1), F.element_at(edges, at - z0 + 2)
    inside = F.least(F.greatest(place - at, F.lit(0.0)), F.lit(1.0))
    return F.least(F.floor(low + inside * (high - low)).cast("int"), F.lit(parts - 1))


@dataclass
class ProgressiveResult(Delivery):
    """A two-way progressive join."""

    l: layout.Stored | layout.AdHoc
    r: layout.Stored | layout.AdHoc
    shape: LinearShape | OneSidedShape | MinShape | MonotoneShape
    strategy: str
    precise: bool
    groups: list[tuple[int, int]]
    weight: np.ndarray
    offset: int = 0
    local_join: str | None = None
    log: list[dict] = field(default_factory=list)
    floor: int | float | None = None
    heavy: DataFrame | None = None

    @property
    def spark(self) -> SparkSession:
        return self.l.spark

    @property
    def plan(self):
        return self.shape.plan

    def _zones(self, k0: int, k1: int) -> tuple[int, int]:
        return k0, k1 if k1 < self.shape.lines - 1 else self.shape.zones - 1

    def _joined(self, l: Scored, r: Scored) -> DataFrame:
        if self.heavy is not None:
            l, r = banded.salted(l, r, self.heavy, SALTS)
        right = r.df.hint(self.local_join) if self.local_join else r.df
        x, y = F.col(l.pref), F.col(r.pref)
        p_l, p_r = self.shape.bands
        out = l.df.join(right, list(l.keys)).drop("salt").withColumn("score", self.shape.score(x, y))
        zone = self.shape.zone(x, y, F.col("score")) if self.shape.name == "monotone" else self.shape.zone(x, y)
        return out.withColumns({"band_l": band(x, p_l), "band_r": band(y, p_r), "zone": zone})

    def _released(self, df: DataFrame, z0: int, z1: int) -> DataFrame:
        """The batch in delivery order, with its steps."""
        x, y = F.col(self.l.pref), F.col(self.r.pref)
        foreseen = float(self.weight[z0 : z1 + 1].sum())
        width = int(self.spark.conf.get("spark.sql.shuffle.partitions"))
        parts = max(1, -(-int(foreseen) // TASK_ROWS), min(width, -(-int(foreseen) // LEAST_ROWS)))
        df = df.withColumn("produced_step", self.shape.step(self.strategy, F.col("band_l"), F.col("band_r")))
        emit = F.least(F.col("zone"), F.lit(self.shape.lines - 1))
        df = df.withColumn("emit_step", F.greatest("produced_step", emit) if self.shape.name == "monotone" else emit)
        df = df.repartitionById(parts, address(self.shape, self.weight, z0, z1, parts, x, y))
        order = [F.desc("score"), *self.l.keys, F.desc(self.l.pref), F.desc(self.r.pref)] if self.precise else [F.col("zone")]
        df = df.sortWithinPartitions(*order)
        return df.withColumn("score", F.col("score") + self.offset) if self.offset else df

    def _within(self, low, high, z0: int, z1: int) -> tuple[Scored, Scored]:
        (xl, xh), (yl, yh) = self.shape.limits(low, high)
        return self.l.between(xl, xh), self.r.between(yl, yh)

    def batches(self) -> Iterator[Batch]:
        return self._inputs() if self.strategy == "inputs" else self._both()

    def _both(self) -> Iterator[Batch]:
        for step, (k0, k1) in enumerate(self.groups):
            z0, z1 = self._zones(k0, k1)
            low, high = self.shape.window(z0, z1)
            if self.floor is not None:
                if high is not None and high < self.floor:
                    return
                low = self.floor if low is None else max(low, self.floor)
            df = self._joined(*self._within(low, high, z0, z1)).where(F.col("zone").between(z0, z1))
            if self.floor is not None:
                df = df.where(F.col("score") >= self.floor)
            yield Batch(step, z0, z1, self._released(df, z0, z1))

    def _inputs(self) -> Iterator[Batch]:
        """The increment of each group of steps is joined once and its results wait in files partitioned by the batch
        they leave with; after the last band is read the rest drains in the batches that are left."""
        path = fresh_path(self.spark, "zones")
        p_l, p_r = self.shape.bands
        last_read = max(p_l, p_r) - 1
        ends = [self._zones(k0, k1)[1] for k0, k1 in self.groups]
        x, y = F.col(self.l.pref), F.col(self.r.pref)
        leaves = F.lit(len(ends) - 1)
        for g in range(len(ends) - 2, -1, -1):
            leaves = F.when(F.col("zone") <= ends[g], g).otherwise(leaves)
        # a floor keeps all rows that cannot reach it out of every read
        (fl, _), (fr, _) = self.shape.limits(self.floor, self.shape.window(0, 0)[1]) if self.floor is not None else ((0, 0), (0, 0))
        seen, schema, before = 0, None, (None, None)
        for step, (k0, k1) in enumerate(self.groups):
            z0, z1 = self._zones(k0, k1)
            if self.floor is not None and self.shape.window(z0, z1)[1] < self.floor:
                return
            if k0 <= last_read:
                fresh = []
                for side, p, least in ((self.l, p_l, fl), (self.r, p_r, fr)):
                    low, high = band_range(min(k0, p - 1), min(k1, p - 1), p) if k0 < p else (SCALE + 1, SCALE)
                    fresh.append((max(low, least), high, band_range(0, min(k1, p - 1), p)[0], side))
                (lo, hi, all_l, ls), (ro, rh, all_r, rs) = fresh
                new_l, new_r = ls.between(lo, hi), rs.between(ro, rh)
                delta = self._joined(new_l, rs.between(max(all_r, fr), SCALE))
                if k0:
                    delta = delta.unionByName(self._joined(ls.between(max(band_range(0, min(k0 - 1, p_l - 1), p_l)[0], fl), SCALE), new_r))
                if self.floor is not None:
                    delta = delta.where(F.col("score") >= self.floor)
                # a retried step overwrites its own folder only
                delta.withColumn("leaves", leaves).write.mode("overwrite").partitionBy("leaves").parquet(f"{path}/step={step}")
                schema = schema or ", ".join(f"`{f.name}` {f.dataType.simpleString()}" for f in delta.schema.fields)
                seen = step + 1
            held = self.spark.read.option("basePath", path).schema(f"{schema}, step int, leaves int").parquet(*[f"{path}/step={s}" for s in range(seen)])
            held = held.where(F.col("leaves") == step).drop("step", "leaves")
            yield Batch(step, z0, z1, self._released(held, z0, z1))

    def until(self, floor: int | float) -> Iterator[Row]:
        """Results down to a score (fixed point). Both sides are read no further than the floor allows."""
        yield from replace(self, floor=floor - self.offset, log=self.log).rows()

    def frame(self) -> DataFrame:
        """All results at once with zone and step columns, in no order."""
        out = self._joined(Scored(self.l.df, self.l.keys, self.l.pref), Scored(self.r.df, self.r.keys, self.r.pref))
        out = out.withColumn("produced_step", self.shape.step(self.strategy, F.col("band_l"), F.col("band_r")))
        return out.withColumn("emit_step", F.least("zone", F.lit(self.shape.lines - 1)))


@dataclass
class Blocking(Delivery):
    """The one batch of a score that allows no early result: join, then a full sort."""

    l: Scored
    r: Scored
    score: object
    precise: bool = True
    log: list[dict] = field(default_factory=list)

    @property
    def spark(self) -> SparkSession:
        return self.l.spark

    def batches(self) -> Iterator[Batch]:
        from isoband.operators import baselines

        yield Batch(0, 0, 0, baselines.blocking(Scored(self.l.df, self.l.keys, self.l.pref), Scored(self.r.df, self.r.keys, self.r.pref), self.score))

    def until(self, floor) -> Iterator[Row]:
        for row in self.rows():
            if row["score"] < floor:
                return
            yield row


def _sided(s, how: str):
    if not isinstance(s, Scored):
        return s
    return layout.store(s) if how == "stored" else layout.AdHoc(s)


def shape_of(score, l, r, *, epsilon, t_first, p, planning) -> object:
    """The shape of a (canonical) score: bands from the goals, or as given."""
    if isinstance(score, Min):
        return MinShape(p or (200 if epsilon is None else max(1, round(1 / epsilon))))
    if isinstance(score, Monotone):
        p_l, p_r = p if isinstance(p, tuple) else (p or 20, p or 20)
        return MonotoneShape(score, p_l, p_r)
    if score.a == 0 or score.b == 0:
        w = score.a or score.b
        return OneSidedShape(w, score.b == 0, p or (200 if epsilon is None else max(1, -(-w * 1000 // max(1, round(epsilon * 1000))))))
    if t_first is not None and p is None:
        planning = planner.measured(l, r, score, **planning)
    return LinearShape(planner.choose(score, epsilon=epsilon, t_first=t_first, p=p, **planning))


def progressive_join(
    l, r, score, *, strategy: str = "both", epsilon: float | None = None, t_first: float | None = None, p=None, grouping: str = "rows", group_size: int = 1,
    local_join: str | None = None, stored: str = "stored", salt: bool = False, **planning,
) -> Delivery:
    """Join two sides (scored relations, or stored ones) so that results come best first.

    epsilon None: exact order; else order up to that score difference and no sort by score. Negative weights are
    rewritten, a zero weight reads the other side whole, Min and Monotone have lines of their own; Max falls back to
    the blocking join with a warning. ``t_first`` seconds to the first response: costs are measured and sizes
    sampled unless given. ``strategy='auto'`` moves the fewer rows. ``stored='adhoc'`` reads the relations as they are.
    ``salt`` deals the left rows of keys that hold more than HEAVY_SHARE of them to SALTS tasks; their right rows go to all.
    """
    l, r = _sided(l, stored), _sided(r, stored)
    if isinstance(score, Max):
        warnings.warn("max(x, y): no result is safe before all input is read; running the blocking join", stacklevel=2)
        return Blocking(l, r, score)
    offset = 0
    if isinstance(score, Linear):
        score, flip_l, flip_r, offset = score.canonical()
        l, r = l.flipped() if flip_l else l, r.flipped() if flip_r else r
    if strategy not in (*STRATEGIES, "auto"):
        raise ValueError(f"unknown strategy {strategy!r}; known: {STRATEGIES} and 'auto'")
    shape = shape_of(score, l, r, epsilon=epsilon, t_first=t_first, p=p, planning=planning)
    weight = planner.zone_weights(l, r, shape)
    if grouping == "rows":
        first = min(max(FIRST_ROWS, weight.sum() * FIRST_SHARE), 1_000_000)
        groups = planner.groups_by_rows(weight, shape.lines, first, GROWTH, MOST_ROWS)
    else:
        groups = planner.line_groups(shape.lines, grouping, group_size)
    if strategy == "auto":
        strategy = planner.pick_strategy(l.rows, r.rows, float(weight.sum()), len(groups))
    if shape.name in ("monotone", "one-sided"):
        strategy = "both"
    # at most 1 / HEAVY_SHARE keys
    heavy = cut(planner.skewed_keys(l, HEAVY_SHARE)) if salt else None
    return ProgressiveResult(l, r, shape, strategy, epsilon is None, groups, weight, offset, local_join, heavy=heavy)


def as_fraction(score: int) -> float:
    return score / SCALE
