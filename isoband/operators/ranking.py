"""Global ranks and as-of counts without a window over one partition.

Rows are range-partitioned by the order, numbered inside each partition, and shifted by the row counts of the
partitions before: a table of one row per partition. The ranged rows are written to the shared checkpoint folder,
so counting and numbering see the same partitions.
"""

from __future__ import annotations

from pyspark.sql import Column, DataFrame, Window
from pyspark.sql import functions as F

from isoband.plans.durable import cut


def running_count(df: DataFrame, order: list[Column], counted: Column, name: str) -> DataFrame:
    """``df`` with the number of counted rows at or before each row in ``order`` (ties broken by position)."""
    ranged = cut(df.withColumn("_c", counted.cast("long")).repartitionByRange(*order).sortWithinPartitions(*order).withColumn("_pid", F.spark_partition_id()).withColumn("_at", F.monotonically_increasing_id()))
    # one row for each partition
    sums = ranged.groupBy("_pid").agg(F.sum("_c").alias("_s"))
    before = sums.select("_pid", F.coalesce(F.sum("_s").over(Window.orderBy("_pid").rowsBetween(Window.unboundedPreceding, -1)), F.lit(0)).alias("_before"))
    inside = F.sum("_c").over(Window.partitionBy("_pid").orderBy("_at").rowsBetween(Window.unboundedPreceding, 0))
    out = ranged.withColumn("_in", inside).join(F.broadcast(before), "_pid")
    return out.withColumn(name, F.col("_before") + F.col("_in")).drop("_c", "_pid", "_at", "_in", "_before")


def global_rank(df: DataFrame, order: list[Column], name: str = "rnk") -> DataFrame:
    """Row number over the whole frame in ``order``."""
    return running_count(df, order, F.lit(1), name)


def share_at_or_below(df: DataFrame, value: str, name: str) -> DataFrame:
    """Share of rows whose value is at most the row's own."""
    counts = df.groupBy(value).agg(F.count("*").alias("_n"))
    upto = running_count(counts, [F.col(value)], F.col("_n"), "_upto").select(value, "_upto")
    total = counts.agg(F.sum("_n").alias("_all"))
    return df.join(upto, value).crossJoin(F.broadcast(total)).withColumn(name, F.col("_upto") / F.col("_all")).drop("_upto", "_all")


def count_above(points: DataFrame, value: str, bounds: DataFrame, bound: str, name: str) -> DataFrame:
    """For every distinct bound, how many points lie strictly above it: an as-of lookup by one merged order."""
    tagged = points.groupBy(F.col(value).alias("_v")).agg(F.count("*").alias("_n")).select("_v", "_n", F.lit(1).alias("_kind"))
    asked = bounds.select(F.col(bound).alias("_v")).where("_v IS NOT NULL").distinct().select("_v", F.lit(0).cast("long").alias("_n"), F.lit(0).alias("_kind"))
    merged = running_count(tagged.unionByName(asked), [F.col("_v").desc(), F.col("_kind")], F.col("_n"), name)
    return merged.where("_kind = 0").select(F.col("_v").alias(bound), name)
