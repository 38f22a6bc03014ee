"""Bands, lines, cells and zones of the score space, in fixed-point integers.

A preference is a long in 0..SCALE. Bands are half-open with a closed upper end; integer division keeps every
engine bit-equal where doubles would put a value on the wrong side of an edge.
"""

from __future__ import annotations

from pyspark.sql import Column
from pyspark.sql import functions as F

SCALE = 1_000_000_000


def _div(a: Column, b) -> Column:
    return F.call_function("div", a, F.lit(b) if isinstance(b, int) else b).cast("long")


def floor_div(a: Column, b: int) -> Column:
    """Floor division of longs, also for negative numerators."""
    return _div(a - F.pmod(a, F.lit(b)), b)


def band(x: Column, p: int) -> Column:
    """Band of a preference among ``p``: 0 holds the best; x = 0 falls into the last."""
    return F.least(_div((F.lit(SCALE) - x) * p, SCALE), F.lit(p - 1).cast("long")).cast("int")


def zone(score: Column, a: int, b: int, p_l: int, p_r: int) -> Column:
    """Zone of a score of weights a, b: scores between successive lines; 0 holds the best."""
    return F.least(_div((F.lit((a + b) * SCALE) - score) * p_l, a * SCALE), F.lit(p_l + p_r - 1).cast("long")).cast("int")


def n_lines(p_l: int, p_r: int) -> int:
    return p_l + p_r - 1


def n_zones(p_l: int, p_r: int) -> int:
    return p_l + p_r


def cells_on_line(k: int, p_l: int, p_r: int) -> list[tuple[int, int]]:
    """Cells (i, j) with i + j = k."""
    return [(i, k - i) for i in range(max(0, k - p_r + 1), min(k, p_l - 1) + 1)]


def line_bound(k: int, a: int, b: int, p_l: int) -> int:
    """No result of a line after ``k`` scores above this (fixed point); it does not depend on the data."""
    return (a + b) * SCALE - (k + 1) * a * SCALE // p_l


def band_sql(x: str, p: int) -> str:
    return f"least((({SCALE} - {x}) * {p}) // {SCALE}, {p - 1})::INTEGER"


def zone_sql(s: str, a: int, b: int, p_l: int, p_r: int) -> str:
    return f"least((({(a + b) * SCALE} - ({s})) * {p_l}) // {a * SCALE}, {p_l + p_r - 1})::INTEGER"
