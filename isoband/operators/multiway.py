"""Multi-way joins as trees of two-way joins. Every inner node is precise, the root precise or relaxed.

All nodes share one score width, so a child's zones are its parent's bands: with weight a = a1 + a2 and p = a / rho
bands, the band of a child's score is the zone it was released in.
"""

from __future__ import annotations

from collections.abc import Iterator
from dataclasses import dataclass, field

import numpy as np
from pyspark.sql import Column, DataFrame, Row, SparkSession
from pyspark.sql import functions as F

from isoband.functions.geometry import SCALE, band
from isoband.operators.scored import Scored
from isoband.plans.durable import cut
from isoband.plans.engine import FIRST_ROWS, FIRST_SHARE, GROWTH, LEAST_ROWS, MOST_ROWS, TASK_ROWS, Batch, Delivery, address
from isoband.plans.planner import BandPlan, groups_by_rows


@dataclass
class Node:
    """A leaf (scored relation) or an inner node; ``carry`` names the key that the parent joins on."""

    weight: int
    leaf: Scored | None = None
    left: Node | None = None
    right: Node | None = None
    carry: dict[str, str] = field(default_factory=dict)
    _made: dict[int, DataFrame] = field(default_factory=dict)

    def plan(self, per_unit: int) -> BandPlan:
        """``per_unit`` bands for each unit of weight."""
        return BandPlan(self.left.weight, self.right.weight, self.left.weight * per_unit, self.right.weight * per_unit)

    def ensure(self, last: int, per_unit: int) -> DataFrame:
        """Results of this node in its parent's bands 0..last: keys, the score as ``pref`` in units of 1 / weight, and band.

        Zones are computed once and kept in the shared folder; asking for more adds the missing ones.
        """
        if self.leaf is not None:
            p = self.weight * per_unit
            df = self.leaf.df.withColumnRenamed(self.leaf.pref, "pref").withColumn("raw", F.col("pref") * self.weight)
            df = df.withColumn("band", band(F.col("pref"), p))
            return df.where(F.col("band") <= last)
        done = max(self._made, default=-1)
        if last > done:
            self._made[last] = cut(self._zones(done + 1, last, per_unit))
        out = None
        for df in self._made.values():
            out = df if out is None else out.unionByName(df)
        return out.where(F.col("band") <= last)

    def _zones(self, b0: int, b1: int, per_unit: int) -> DataFrame:
        plan = self.plan(per_unit)
        l, r = self.left.ensure(min(b1, plan.p_l - 1), per_unit), self.right.ensure(min(b1, plan.p_r - 1), per_unit)
        on = [c for c in l.columns if c in r.columns and c not in ("pref", "raw", "band")]
        l = l.withColumnsRenamed({"raw": "_l", "band": "_bl"}).drop("pref")
        r = r.withColumnsRenamed({"raw": "_r", "band": "_br"}).drop("pref")
        out = l.join(r, on).where((F.col("_bl") + F.col("_br")).between(b0 - 1, b1)).withColumn("raw", F.col("_l") + F.col("_r"))
        total = self.weight * SCALE
        z = F.least(F.call_function("div", (F.lit(total) - F.col("raw")) * (self.weight * per_unit), F.lit(total)), F.lit(self.weight * per_unit - 1)).cast("int")
        return out.withColumn("band", z).where(F.col("band").between(b0, b1)).drop("_l", "_r", "_bl", "_br")


def leaf(s: Scored, weight: int) -> Node:
    return Node(weight, leaf=s)


def join(left: Node, right: Node) -> Node:
    return Node(left.weight + right.weight, left=left, right=right)


@dataclass
class TreeResult(Delivery):
    """The results of a tree in falling score; children are computed as far as the root's lines need them."""

    root: Node
    per_unit: int
    precise: bool
    groups: list[tuple[int, int]]
    weight: np.ndarray
    log: list[dict] = field(default_factory=list)

    @property
    def spark(self) -> SparkSession:
        return _leaves(self.root)[0].leaf.df.sparkSession

    def batches(self) -> Iterator[Batch]:
        total, bands = self.root.weight * SCALE, self.root.weight * self.per_unit
        for step, (b0, b1) in enumerate(self.groups):
            df = self.root._zones(b0, b1, self.per_unit).withColumnsRenamed({"band": "zone", "raw": "score"})
            foreseen = float(self.weight[b0 : b1 + 1].sum())
            parts = max(1, -(-int(foreseen) // TASK_ROWS), min(int(self.spark.conf.get("spark.sql.shuffle.partitions")), -(-int(foreseen) // LEAST_ROWS)))
            place = (F.lit(total) - F.col("score")).cast("double") * bands / float(total)
            keys = [c for c in df.columns if c not in ("score", "zone")]
            df = df.repartitionById(parts, address(_Place(place), self.weight, b0, b1, parts, F.lit(0), F.lit(0)))
            yield Batch(step, b0, b1, df.sortWithinPartitions(F.desc("score"), *keys) if self.precise else df.sortWithinPartitions("zone"))

    def until(self, floor: int) -> Iterator[Row]:
        """Results down to a raw score; zones below it are not computed."""
        for row in self.rows():
            if row["score"] < floor:
                if self.precise:
                    return
                continue
            yield row


@dataclass
class _Place:
    value: Column

    def place(self, x: Column, y: Column) -> Column:
        return self.value


def _leaves(node: Node) -> list[Node]:
    return [node] if node.leaf is not None else _leaves(node.left) + _leaves(node.right)


def run(root: Node, per_unit: int, *, precise: bool = True) -> TreeResult:
    """The tree as a delivery. Batches are sized as if the leaves' preferences were independent; only sizes depend on that."""
    weight, rows = np.ones(1), 0
    for node in _leaves(root):
        p = node.weight * per_unit
        counted = node.leaf.df.groupBy(band(F.col(node.leaf.pref), p).alias("band")).agg(F.count("*").alias("n")).collect()  # one row per band
        held = np.zeros(p)
        for k, n in counted:
            held[k] = n
        weight, rows = np.convolve(weight, held / max(held.sum(), 1.0)), max(rows, int(held.sum()))
    bands = root.weight * per_unit
    weight = np.r_[weight, np.zeros(max(0, bands - len(weight)))][:bands] * rows
    groups = groups_by_rows(weight, bands, max(FIRST_ROWS, rows * FIRST_SHARE), GROWTH, MOST_ROWS)
    return TreeResult(root, per_unit, precise, groups, weight)


def frame(root: Node, per_unit: int) -> DataFrame:
    """All results with raw score and zone, declared as one plan."""
    if root.leaf is not None:
        return root.ensure(root.weight * per_unit, per_unit)
    l, r = frame(root.left, per_unit), frame(root.right, per_unit)
    on = [c for c in l.columns if c in r.columns and c not in ("pref", "raw", "band")]
    out = l.withColumnRenamed("raw", "_l").drop("pref", "band").join(r.withColumnRenamed("raw", "_r").drop("pref", "band"), on)
    out = out.withColumn("raw", F.col("_l") + F.col("_r")).drop("_l", "_r")
    total = root.weight * SCALE
    z = F.call_function("div", (F.lit(total) - F.col("raw")) * (root.weight * per_unit), F.lit(total))
    return out.withColumn("band", F.least(z, F.lit(root.weight * per_unit - 1)).cast("int"))


__all__ = ["BandPlan", "Node", "TreeResult", "frame", "join", "leaf", "run"]
