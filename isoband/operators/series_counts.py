"""Counts of the banded join on scaled series, without keeping a row or a cell for each result.

Matches are enumerated in memory from packed blocks of whole keys, and each task returns no more numbers than the plan has
zones, lines and steps.
"""

from __future__ import annotations

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from isoband.functions.geometry import SCALE
from isoband.functions.scores import Linear
from isoband.operators import threshold_counts as T
from isoband.operators.scored import Scored
from isoband.plans.durable import shuffles_removed
from isoband.plans.planner import BandPlan


def banded_counts(l: Scored, r: Scored, score: Linear, plan: BandPlan, name: str, m: int, rows: int) -> DataFrame:
    """kind, at, n: results of a scaled series by zone (``zone``), line (``b``) and step of the input-driven strategy
    (``i``). ``rows`` are the originals of both sides together. Shares of the keys are counted one after the other."""
    left, right = T.sides_of(l, r, name, m)
    made, pairs, a, b = (left.made, right.made), T.PAIRS, score.a, score.b

    def count(batches):
        found = {"zone": np.zeros(plan.zones, dtype=np.int64), "b": np.zeros(plan.lines, dtype=np.int64), "i": np.zeros(max(plan.p_l, plan.p_r), dtype=np.int64)}
        for batch in batches:
            for blob in batch.column("rows"):
                key, side, pref = T.copied(blob.as_py(), made)
                p = np.where(side == 1, plan.p_l, plan.p_r)
                bands = np.minimum((SCALE - pref) * p // SCALE, p - 1)
                # what a row lacks to the best score: zones are counted from there
                lack = (SCALE - pref) * np.where(side == 1, a, b) * plan.p_l
                for x, y in T.matches(key, side, pairs):
                    i, j = bands[x], bands[y]
                    found["zone"] += np.bincount(np.minimum((lack[x] + lack[y]) // (plan.a * SCALE), plan.zones - 1), minlength=plan.zones)
                    found["b"] += np.bincount(i + j, minlength=plan.lines)
                    found["i"] += np.bincount(np.maximum(i, j), minlength=len(found["i"]))
        for kind, n in found.items():
            at = np.flatnonzero(n)
            yield pa.RecordBatch.from_arrays([pa.array([kind] * len(at), pa.string()), pa.array(at), pa.array(n[at])], names=["kind", "at", "n"])

    counted = [blocks.mapInArrow(count, "kind string, at long, n long").groupBy("kind", "at").agg(F.sum("n").alias("n")) for blocks in T.dealt(left, right, rows)]
    with shuffles_removed(l.df.sparkSession):
        stored = T.kept(*counted, what="counts")
    return stored.groupBy("kind", "at").agg(F.sum("n").alias("n"))
