"""Joins that Spark has no name for: as-of, range by buckets, interval."""

from __future__ import annotations

from pyspark.sql import Column, DataFrame, Window
from pyspark.sql import functions as F


def as_of(left: DataFrame, right: DataFrame, by: list[str], left_time: str, right_time: str, take: list[str]) -> DataFrame:
    """For each left row the last right row of the same key at or before its time; null where there is none.

    One union and one window per key; right rows come first among equal times, later ones of a tie win by ``take``.
    """
    marks = F.struct(*[F.col(c) for c in take])
    r = right.select(*by, F.col(right_time).alias("_t"), marks.alias("_r"), F.lit(0).alias("_side"), F.lit(None).cast(left_struct(left)).alias("_l"))
    l = left.select(*by, F.col(left_time).alias("_t"), F.lit(None).cast(r.schema["_r"].dataType).alias("_r"), F.lit(1).alias("_side"), F.struct(*left.columns).alias("_l"))
    w = Window.partitionBy(*by).orderBy("_t", "_side", "_r").rowsBetween(Window.unboundedPreceding, 0)
    seen = r.unionByName(l).withColumn("_last", F.last("_r", ignorenulls=True).over(w)).where("_side = 1")
    return seen.select("_l.*", *[F.col("_last")[c].alias(c) for c in take])


def left_struct(df: DataFrame):
    return df.select(F.struct(*df.columns).alias("s")).schema["s"].dataType


def range_join(points: DataFrame, value: Column, ranges: DataFrame, lo: str, hi: str, width: float) -> DataFrame:
    """Points with every range [lo, hi) they fall into, by buckets of ``width``: an equi-join and a residual filter."""
    p = points.withColumn("_v", value).withColumn("_b", F.floor(F.col("_v") / width))
    r = ranges.withColumn("_b", F.explode(F.sequence(F.floor(F.col(lo) / width), F.floor(F.col(hi) / width))))
    return p.join(r, "_b").where((F.col("_v") >= F.col(lo)) & (F.col("_v") < F.col(hi))).drop("_b", "_v")


def interval_join(points: DataFrame, at: str, spans: DataFrame, start: str, end: str, width: int) -> DataFrame:
    """Points with every closed span [start, end] of integers that covers them."""
    p = points.withColumn("_b", F.floor(F.col(at) / width))
    s = spans.withColumn("_b", F.explode(F.sequence(F.floor(F.col(start) / width), F.floor(F.col(end) / width))))
    return p.join(s, "_b").where(F.col(at).between(F.col(start), F.col(end))).drop("_b")
