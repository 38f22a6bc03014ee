"""Connected components of an undirected graph given as edges, by alternating large-star and small-star steps.

Every step keeps the components and shortens the paths; it ends when the edges form stars around the smallest
id of each component. Edges live in tables: nothing is gathered on the driver but two numbers per round. A node
with very many edges costs one row per map task in the grouped minimum; the join back to it may be split by AQE.
Rounds are cut in the shared checkpoint folder, so a lost executor costs one round at most. Up to ONE_TASK edges
(counted after every partition was reduced to a forest) are settled by one task in memory instead.
"""

from __future__ import annotations

from collections.abc import Iterator

import numpy as np
import pandas as pd
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from isoband.llm.common import cut


ONE_TASK = 500_000


class Forest:
    """Union-find over dense numbers; the smaller root wins."""

    def __init__(self, n: int) -> None:
        self.up = list(range(n))

    def find(self, i: int) -> int:
        up = self.up
        while up[i] != i:
            up[i] = up[up[i]]
            i = up[i]
        return i

    def join(self, a: int, b: int) -> bool:
        a, b = self.find(a), self.find(b)
        if a == b:
            return False
        self.up[max(a, b)] = min(a, b)
        return True

    def roots(self) -> np.ndarray:
        return np.array([self.find(i) for i in range(len(self.up))], np.int64)


def stars(pairs: np.ndarray) -> np.ndarray:
    """Edges (k, 2) reduced to (node, smallest node of its component) rows, without self rows."""
    nodes, dense = np.unique(pairs.ravel(), return_inverse=True)
    forest = Forest(len(nodes))
    for a, b in dense.reshape(-1, 2).tolist():
        forest.join(a, b)
    roots = nodes[forest.roots()]
    keep = roots != nodes
    return np.stack([nodes[keep], roots[keep]], axis=1)


def contract(edges: DataFrame, batch_rows: int = 1_000_000) -> DataFrame:
    """Edges (u, v long) with every batch of rows of a partition reduced to a spanning forest; same components."""

    def run(batches: Iterator[pd.DataFrame]) -> Iterator[pd.DataFrame]:
        held: list[np.ndarray] = []
        size = 0
        for pdf in batches:
            held.append(pdf[["u", "v"]].to_numpy(np.int64))
            size += len(pdf)
            if size >= batch_rows:
                yield pd.DataFrame(stars(np.concatenate(held)), columns=["u", "v"])
                held, size = [], 0
        if size:
            yield pd.DataFrame(stars(np.concatenate(held)), columns=["u", "v"])

    return edges.select(F.col("u").cast("long"), F.col("v").cast("long")).mapInPandas(run, "u long, v long")


def _pointed(edges: DataFrame, larger_only: bool) -> DataFrame:
    """One star step. Large: every larger neighbour of u points to the smallest of u and its neighbours.
    Small: u and its smaller neighbours point to the smallest of them."""
    if larger_only:
        both = edges.select("u", "v").unionByName(edges.select(F.col("v").alias("u"), F.col("u").alias("v")))
        low = both.groupBy("u").agg(F.least(F.min("v"), F.col("u")).alias("m"))
        return both.where("v > u").join(low, "u").select(F.col("v").alias("u"), F.col("m").alias("v")).where("u <> v")
    down = edges.select(F.greatest("u", "v").alias("u"), F.least("u", "v").alias("v"))
    low = down.groupBy("u").agg(F.min("v").alias("m"))
    moved = down.join(low, "u").select(F.col("v").alias("u"), F.col("m").alias("v")).where("u <> v")
    return moved.unionByName(low.select("u", F.col("m").alias("v")))


def _settled(batches: Iterator[pd.DataFrame]) -> Iterator[pd.DataFrame]:
    """All rows of a partition as (node, smallest node of its component), without self rows."""
    held = [pdf[["u", "v"]].to_numpy(np.int64) for pdf in batches]
    if held:
        yield pd.DataFrame(stars(np.concatenate(held)), columns=["u", "v"])


def components(edges: DataFrame) -> DataFrame:
    """(node, component): for every node with an edge, the smallest node it can reach. ``edges`` has u, v (long)."""
    now = cut(contract(edges.where("u <> v")).distinct())
    if now.limit(ONE_TASK + 1).count() <= ONE_TASK:
        now = now.coalesce(1).mapInPandas(_settled, "u long, v long")
    else:
        now = _by_stars(now)
    now = cut(now)
    found = now.select(F.col("u").alias("node"), F.col("v").alias("component"))
    heads = now.select(F.col("v").alias("node"), F.col("v").alias("component")).distinct()
    return found.unionByName(heads)


def _by_stars(now: DataFrame) -> DataFrame:
    before = None
    while True:
        state = now.agg(F.count("*"), F.sum(F.xxhash64("u", "v").cast("decimal(38,0)"))).first()
        if state[0] == 0 or state == before:
            return now
        before = state
        now = cut(_pointed(_pointed(now, True), False).distinct())
