"""Work on groups of nodes in bounded units: blocks of a group, joined to what they need and handled whole.

``linked`` finds the connections inside groups without comparing all pairs of a large one. A group of up to
``block`` nodes is one unit. A larger one is dealt into blocks, each compared within itself; then only one node
of each connected part of a block goes on, again in blocks, until that no longer brings parts together. What
is still apart is compared in full: every node outside the group's largest part against all its nodes. So a
group of a million near copies costs about a million comparisons of blocks with themselves, and still no link
between different parts is missed.
"""

from __future__ import annotations

from collections.abc import Callable, Iterator

import numpy as np
import pandas as pd
from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

from isoband.llm.common import cut
from isoband.llm.components import Forest, components

#: Small tables are broadcast only up to this many counted rows.
BROADCAST_ROWS = 400_000
SALTS = 64
BOTH, LEFT, RIGHT = 0, 1, 2

Work = Callable[[pd.DataFrame, np.ndarray], Iterator[pd.DataFrame]]


def checked(small: DataFrame) -> DataFrame:
    """``small`` marked for broadcast if it was counted to be within BROADCAST_ROWS."""
    return F.broadcast(small) if small.limit(BROADCAST_ROWS + 1).count() <= BROADCAST_ROWS else small


def with_parts(rows: DataFrame, group: str, block: int, how: str = "left") -> DataFrame:
    """``rows`` (group, node, ...) with parts: blocks that the group needs. The join is salted where the large
    groups are too many to broadcast, so a hot group is spread over SALTS tasks."""
    large = cut(rows.groupBy(group).agg(F.ceil(F.count("*") / block).cast("int").alias("parts")).where("parts > 1"))
    if large.limit(BROADCAST_ROWS + 1).count() <= BROADCAST_ROWS:
        return rows.join(F.broadcast(large), group, how)
    salted = large.withColumn("_salt", F.explode(F.sequence(F.lit(0), F.lit(SALTS - 1))))
    return rows.withColumn("_salt", F.pmod(F.xxhash64("node"), F.lit(SALTS)).cast("int")).join(salted, [group, "_salt"], how).drop("_salt")


def dealt(node: Column, parts: Column, turn: int = 0) -> Column:
    """The block of a node, dealt anew at each turn."""
    return F.pmod(F.xxhash64(F.lit(turn), node), parts).cast("int")


def by_unit(rows: DataFrame, group: str, work: Work, schema: str) -> DataFrame:
    """``work(pdf, starts)`` on whole units (group, a, b); units arrive sorted, so a task holds one unit and one batch at a time."""
    tasks = int(rows.sparkSession.conf.get("spark.sql.shuffle.partitions"))

    def run(batches: Iterator[pd.DataFrame]) -> Iterator[pd.DataFrame]:
        held: list[pd.DataFrame] = []
        for pdf in batches:
            if not len(pdf):
                continue
            ident = pdf[[group, "a", "b"]].to_numpy(np.int64)
            starts = np.flatnonzero(np.r_[True, (ident[1:] != ident[:-1]).any(1)])
            same = bool(held) and bool((held[-1][[group, "a", "b"]].to_numpy(np.int64)[-1] == ident[0]).all())
            if len(starts) == 1 and (same or not held):
                held.append(pdf)
                continue
            last = starts[-1]
            whole = pd.concat([*held, pdf.iloc[:last]], ignore_index=True)
            held = [pdf.iloc[last:]]
            if len(whole):
                yield from work(whole, _edges(whole, group))
        if held:
            whole = pd.concat(held, ignore_index=True)
            yield from work(whole, _edges(whole, group))

    return rows.repartition(tasks, group, "a", "b").sortWithinPartitions(group, "a", "b").mapInPandas(run, schema)


def _edges(pdf: pd.DataFrame, group: str) -> np.ndarray:
    ident = pdf[[group, "a", "b"]].to_numpy(np.int64)
    return np.r_[np.flatnonzero(np.r_[True, (ident[1:] != ident[:-1]).any(1)]), len(pdf)]


def sides(pdf: pd.DataFrame, starts: np.ndarray) -> Iterator[tuple[np.ndarray, np.ndarray, bool]]:
    """(left rows, right rows, whether both are the same) of each unit; repeated nodes count once."""
    side, node = pdf["side"].to_numpy(), pdf["node"].to_numpy(np.int64)
    for s, e in zip(starts[:-1], starts[1:]):
        if e - s < 2:
            continue
        at = np.arange(s, e)
        if side[s] == BOTH:
            left = _once(node, at)
            if len(left) > 1:
                yield left, left, True
        else:
            left, right = _once(node, at[side[s:e] == LEFT]), _once(node, at[side[s:e] == RIGHT])
            if len(left) and len(right):
                yield left, right, False


def _once(nodes: np.ndarray, rows: np.ndarray) -> np.ndarray:
    return rows[np.sort(np.unique(nodes[rows], return_index=True)[1])]


def forest_rows(nodes: np.ndarray, pairs: Iterator[tuple[int, int]], out: list) -> None:
    """Appends (node, node) of the pairs of rows that connect something new."""
    at: dict[int, int] = {}
    forest = Forest(0)
    for i, j in pairs:
        for k in (i, j):
            if k not in at:
                at[k] = len(at)
                forest.up.append(at[k])
        if forest.join(at[i], at[j]):
            out.append((nodes[i], nodes[j]))


def linked(rows: DataFrame, group: str, fetch: Callable[[DataFrame], DataFrame], work: Work, block: int) -> DataFrame:
    """(u, v long): edges that connect, inside each group, what ``work`` finds connected.

    rows: distinct (group long, node long). fetch adds to units (group, a, b, side, node) what ``work`` reads.
    ``work`` yields frames of u, v: a spanning forest of the connections between the two sides of each unit.
    """
    schema = "u long, v long"
    placed = with_parts(rows.select(group, "node"), group, block)
    part = F.when(F.col("parts").isNull(), 0).otherwise(dealt(F.col("node"), F.col("parts")))
    first = placed.select(group, part.alias("a"), part.alias("b"), F.lit(BOTH).alias("side"), "node")
    edges = cut(by_unit(fetch(first), group, work, schema))
    large = placed.where("parts IS NOT NULL").select(group, "node")
    if large.isEmpty():
        return edges
    large, turn, before = cut(large), 0, None
    # connections among nodes of large groups are what decides here; all others are done
    known = checked(cut(large.select("node").distinct()))
    among = lambda e: e.join(known.withColumnRenamed("node", "u"), "u", "left_semi").join(known.withColumnRenamed("node", "v"), "v", "left_semi").select("u", "v")
    near = cut(among(edges))
    while True:
        parts_of = components(near).withColumnRenamed("component", "comp")
        marked = cut(large.join(checked(parts_of), "node", "left").withColumn("comp", F.coalesce("comp", "node")))
        heads = marked.groupBy(group, "comp").agg(F.min("node").alias("node"), F.count("*").alias("n"))
        apart = heads.groupBy(group).agg(F.count("*").alias("parts_left"), F.max(F.struct("n", "comp"))["comp"].alias("main")).where("parts_left > 1")
        apart = cut(apart)
        left = apart.agg(F.sum("parts_left")).first()[0] or 0
        if not left:
            return edges
        turn += 1
        if before is not None and 2 * left > before:
            break
        before = left
        reps = with_parts(heads.join(checked(apart), group).select(group, "node"), group, block)
        part = F.when(F.col("parts").isNull(), 0).otherwise(dealt(F.col("node"), F.col("parts"), turn))
        again = reps.select(group, part.alias("a"), part.alias("b"), F.lit(BOTH).alias("side"), "node")
        more = cut(by_unit(fetch(again), group, work, schema))
        edges, near = edges.unionByName(more), near.unionByName(more)
    # the rest in full: nodes outside the largest part against all nodes
    whole = marked.join(checked(apart), group)
    outside = whole.where("comp <> main").select(group, "node")
    blocks = lambda df, name: df.groupBy(group).agg(F.ceil(F.count("*") / block).cast("int").alias(name))
    counts = checked(cut(blocks(outside, "n_a").join(blocks(whole, "n_b"), group)))
    span = lambda n: F.explode(F.sequence(F.lit(0), F.col(n) - 1))
    a_side = outside.join(counts, group).withColumn("a", dealt(F.col("node"), F.col("n_a"), turn)).withColumn("b", span("n_b")).withColumn("side", F.lit(LEFT))
    b_side = whole.join(counts, group).withColumn("b", dealt(F.col("node"), F.col("n_b"), turn + 1)).withColumn("a", span("n_a")).withColumn("side", F.lit(RIGHT))
    columns = [group, "a", "b", "side", "node"]
    rest = by_unit(fetch(a_side.select(columns).unionByName(b_side.select(columns))), group, work, schema)
    return edges.unionByName(cut(rest))
