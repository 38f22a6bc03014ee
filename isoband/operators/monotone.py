"""General monotone scores: cells in the order of their best corner; a result is out once no unread cell can beat it."""

from __future__ import annotations

from pyspark.sql import DataFrame

from isoband.functions.scores import Monotone
from isoband.operators.scored import Scored


def cell_order(score: Monotone, p_l: int, p_r: int) -> list[tuple[int, int, float]]:
    """(i, j, bound) in reading order; bound is the best corner of the cells still unread after this one."""
    cells = sorted(((score.value(1 - i / p_l, 1 - j / p_r), i, j) for i in range(p_l) for j in range(p_r)), key=lambda c: (-c[0], c[1], c[2]))
    after = [c[0] for c in cells[1:]] + [float("-inf")]
    return [(i, j, bound) for (_, i, j), bound in zip(cells, after)]


def frame(l: Scored, r: Scored, score: Monotone, p_l: int, p_r: int) -> DataFrame:
    """Matches with score (double), band_l, band_r, produced_step (cell number) and emit_step, as one plan.

    Cell numbers are an address in a table of the plan's size and the release step a tree of comparisons, both
    built-in expressions.
    """
    from pyspark.sql import functions as F

    from isoband.functions.geometry import band
    from isoband.plans.shapes import MonotoneShape

    shape = MonotoneShape(score, p_l, p_r)
    x, y = F.col(l.pref), F.col(r.pref)
    out = l.df.join(r.df, list(l.keys)).withColumn("score", shape.score(x, y))
    out = out.withColumns({"band_l": band(x, p_l), "band_r": band(y, p_r), "zone": shape.zone(x, y, F.col("score"))})
    out = out.withColumn("produced_step", shape.step("both", F.col("band_l"), F.col("band_r")))
    return out.withColumn("emit_step", F.greatest("produced_step", "zone")).drop("zone")
