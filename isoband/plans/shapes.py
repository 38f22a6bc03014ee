"""What a score function means for a traversal: its zones, the scores in them, and which preferences can reach them.

A shape numbers zones from the best scores down. Zone z is complete once line z has been read; there may be one
zone more than lines, which leaves with the last line. ``window`` and ``limits`` turn a range of zones into a
range of scores and that into a range of each side's preference, which the stored layout prunes by.
"""

from __future__ import annotations

from dataclasses import dataclass, field

from pyspark.sql import Column
from pyspark.sql import functions as F

from isoband.functions.geometry import SCALE, band, zone
from isoband.functions.scores import Linear, Monotone
from isoband.plans.planner import BandPlan

Range = tuple[int | float | None, int | float | None]


def _ceil_div(a: int, b: int) -> int:
    return -(-a // b)


def band_range(k0: int, k1: int, p: int) -> tuple[int, int]:
    """Preferences (closed) of bands k0..k1 among ``p``."""
    high = SCALE - _ceil_div(k0 * SCALE, p)
    low = 0 if k1 >= p - 1 else SCALE - _ceil_div((k1 + 1) * SCALE, p) + 1
    return low, high


def _numbers(values: list[int]) -> Column:
    """A table as one literal."""
    return F.split(F.lit(",".join(map(str, values))), ",").cast("array<int>")


def falling(cuts: list[float], s: Column) -> Column:
    """Index of the first of the falling ``cuts`` that is at most ``s``; len(cuts) if none is. A binary search by
    built-in functions: halving strides move a place along an array literal."""
    if not cuts:
        return F.lit(0)
    strides = [1 << k for k in reversed(range(len(cuts).bit_length()))]
    padded = [*map(float, cuts), *[float("-inf")] * (2 * strides[0] - 1 - len(cuts))]
    table = F.split(F.lit(",".join("-Infinity" if v == float("-inf") else repr(v) for v in padded)), ",").cast("array<double>")
    step = lambda at, by: F.when(F.element_at(table, at + by) > s, at + by).otherwise(at)
    return F.aggregate(F.array(*map(F.lit, strides)), F.lit(0), step)


@dataclass(frozen=True)
class LinearShape:
    """A x + B y over bands of equal score width: line k holds the cells i + j = k."""

    plan: BandPlan
    name: str = "linear"

    @property
    def lines(self) -> int:
        return self.plan.lines

    @property
    def zones(self) -> int:
        return self.plan.zones

    @property
    def bands(self) -> tuple[int, int]:
        return self.plan.p_l, self.plan.p_r

    def score(self, x: Column, y: Column) -> Column:
        return Linear(self.plan.a, self.plan.b).column(x, y)

    def zone(self, x: Column, y: Column) -> Column:
        return zone(self.score(x, y), self.plan.a, self.plan.b, self.plan.p_l, self.plan.p_r)

    def place(self, x: Column, y: Column) -> Column:
        """Zone and share of the zone passed, as one number that grows as scores fall."""
        a, b = self.plan.a, self.plan.b
        return (F.lit((a + b) * SCALE) - self.score(x, y)).cast("double") * self.plan.p_l / float(a * SCALE)

    def window(self, z0: int, z1: int) -> Range:
        """Scores (closed) of zones z0..z1."""
        p = self.plan
        top, width = (p.a + p.b) * SCALE, p.a * SCALE
        low = 0 if z1 >= p.zones - 1 else top - _ceil_div((z1 + 1) * width, p.p_l) + 1
        return low, top - _ceil_div(z0 * width, p.p_l)

    def limits(self, low: int, high: int) -> tuple[Range, Range]:
        """Preferences of either side that a score in low..high can have: too little for it, or too much."""
        a, b = self.plan.a, self.plan.b
        return (max(0, _ceil_div(low - b * SCALE, a)), min(SCALE, high // a)), (max(0, _ceil_div(low - a * SCALE, b)), min(SCALE, high // b))

    def step(self, strategy: str, band_l: Column, band_r: Column) -> Column:
        return band_l + band_r if strategy == "both" else F.greatest(band_l, band_r)


@dataclass(frozen=True)
class OneSidedShape:
    """B y (or A x): a band of the weighted side is a zone, and complete when read; the other side is read whole."""

    weight: int
    left: bool
    p: int
    name: str = "one-sided"

    lines = property(lambda self: self.p)
    zones = property(lambda self: self.p)
    bands = property(lambda self: (self.p, 1) if self.left else (1, self.p))

    def _side(self, x: Column, y: Column) -> Column:
        return x if self.left else y

    def score(self, x: Column, y: Column) -> Column:
        return (self._side(x, y) * self.weight).cast("long")

    def zone(self, x: Column, y: Column) -> Column:
        return band(self._side(x, y), self.p)

    def place(self, x: Column, y: Column) -> Column:
        return (F.lit(SCALE) - self._side(x, y)).cast("double") * self.p / float(SCALE)

    def window(self, z0: int, z1: int) -> Range:
        low, high = band_range(z0, z1, self.p)
        return low * self.weight, high * self.weight

    def limits(self, low: int, high: int) -> tuple[Range, Range]:
        mine, other = (max(0, _ceil_div(low, self.weight)), min(SCALE, high // self.weight)), (0, SCALE)
        return (mine, other) if self.left else (other, mine)

    def step(self, strategy: str, band_l: Column, band_r: Column) -> Column:
        return band_l if self.left else band_r


@dataclass(frozen=True)
class MinShape:
    """min(x, y): cell (i, j) is on line max(i, j), which is also the zone of its results, so nothing is held back."""

    p: int
    name: str = "min"

    lines = property(lambda self: self.p)
    zones = property(lambda self: self.p)
    bands = property(lambda self: (self.p, self.p))

    def score(self, x: Column, y: Column) -> Column:
        return F.least(x, y)

    def zone(self, x: Column, y: Column) -> Column:
        return band(F.least(x, y), self.p)

    def place(self, x: Column, y: Column) -> Column:
        return (F.lit(SCALE) - F.least(x, y)).cast("double") * self.p / float(SCALE)

    def window(self, z0: int, z1: int) -> Range:
        return band_range(z0, z1, self.p)

    def limits(self, low: int, high: int) -> tuple[Range, Range]:
        return (low, SCALE), (low, SCALE)

    def step(self, strategy: str, band_l: Column, band_r: Column) -> Column:
        return F.greatest(band_l, band_r)


@dataclass(frozen=True)
class MonotoneShape:
    """Any score that grows with both preferences: cells are read by their best corner, one line each, and a result
    is out once no unread cell's corner beats it. Scores are doubles; a plan of some thousand cells at most."""

    f: Monotone
    p_l: int
    p_r: int
    name: str = "monotone"
    cells: list = field(init=False, compare=False)
    floors: list = field(init=False, compare=False)

    def __post_init__(self) -> None:
        from isoband.operators.monotone import cell_order

        cells = cell_order(self.f, self.p_l, self.p_r)
        object.__setattr__(self, "cells", cells)
        object.__setattr__(self, "floors", [c[2] for c in cells])

    lines = property(lambda self: len(self.cells))
    zones = property(lambda self: len(self.cells))
    bands = property(lambda self: (self.p_l, self.p_r))

    def score(self, x: Column, y: Column) -> Column:
        return self.f.column(x / SCALE, y / SCALE)

    def zone(self, x: Column, y: Column, score: Column | None = None) -> Column:
        """The first line after which nothing unread beats the score (a column of its own keeps the tree small)."""
        distinct, first = [], []
        for k, v in enumerate(self.floors[:-1]):
            if not distinct or v < distinct[-1]:
                distinct.append(v)
                first.append(k)
        found = falling(distinct, self.score(x, y) if score is None else score)
        # equal floors share their first line
        return F.element_at(_numbers([*first, len(self.floors) - 1]), found + 1).cast("int")

    def place(self, x: Column, y: Column) -> Column:
        return F.col("zone").cast("double")

    def window(self, z0: int, z1: int) -> Range:
        return (None if z1 >= self.zones - 1 else self.floors[z1]), (None if z0 == 0 else self.floors[z0 - 1])

    def limits(self, low: float | None, high: float | None) -> tuple[Range, Range]:
        if low is None:
            return (0, SCALE), (0, SCALE)
        reach_l = [i for i in range(self.p_l) if self.f.value(1 - i / self.p_l, 1.0) >= low]
        reach_r = [j for j in range(self.p_r) if self.f.value(1.0, 1 - j / self.p_r) >= low]
        return (band_range(0, max(reach_l, default=0), self.p_l)[0], SCALE), (band_range(0, max(reach_r, default=0), self.p_r)[0], SCALE)

    def step(self, strategy: str, band_l: Column, band_r: Column) -> Column:
        number = {(i, j): k for k, (i, j, _) in enumerate(self.cells)}
        return F.element_at(_numbers([number[i, j] for i in range(self.p_l) for j in range(self.p_r)]), band_l * self.p_r + band_r + 1).cast("int")


__all__ = ["LinearShape", "MinShape", "MonotoneShape", "OneSidedShape", "band_range", "falling"]
