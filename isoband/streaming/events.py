"""Operators on streams of events: windows under a watermark, sessions, deduplication, a join with a stored table and a
stateful operator. Each takes and returns a streaming DataFrame; ``run_to`` brings one to its end."""

from __future__ import annotations

from collections.abc import Iterator

import pandas as pd
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F
from pyspark.sql.streaming.state import GroupState, GroupStateTimeout


def stream_of(spark: SparkSession, path: str, schema, files_per_trigger: int = 1000) -> DataFrame:
    return spark.readStream.schema(schema).option("maxFilesPerTrigger", files_per_trigger).parquet(path)


def windowed(events: DataFrame, time: str, size: str, slide: str | None = None, *, late: str = "1 hour", by: tuple[str, ...] = ()) -> DataFrame:
    """start, end, by, n, total: tumbling windows, or sliding ones with ``slide``; rows later than ``late`` are dropped."""
    window = F.window(time, size, slide) if slide else F.window(time, size)
    out = events.withWatermark(time, late).groupBy(window.alias("w"), *by).agg(F.count("*").alias("n"), F.sum("value").alias("total"))
    return out.select(F.col("w.start").alias("start"), F.col("w.end").alias("end"), *by, "n", "total")


def sessions(events: DataFrame, time: str, gap: str, by: str, *, late: str = "1 hour") -> DataFrame:
    """by, start, end, n: runs of events of one key with less than ``gap`` between them."""
    out = events.withWatermark(time, late).groupBy(by, F.session_window(time, gap).alias("w")).agg(F.count("*").alias("n"))
    return out.select(by, F.col("w.start").alias("start"), F.col("w.end").alias("end"), "n")


def once_within(events: DataFrame, time: str, keys: list[str], late: str) -> DataFrame:
    """The first event of each key within ``late`` of event time; state older than that is forgotten."""
    return events.withWatermark(time, late).dropDuplicatesWithinWatermark(keys)


def enriched(events: DataFrame, stored: DataFrame, on: list[str], how: str = "left") -> DataFrame:
    """Events joined with a stored table, read anew for each micro-batch."""
    return events.join(stored, on, how)


def best_so_far(events: DataFrame, key: str, value: str) -> DataFrame:
    """key, n, best: a stateful operator that keeps a count and the best value of each key."""

    def update(k: tuple, batches: Iterator[pd.DataFrame], state: GroupState) -> Iterator[pd.DataFrame]:
        n, best = state.get if state.exists else (0, float("-inf"))
        for pdf in batches:
            n, best = n + len(pdf), max(best, float(pdf[value].max()) if pdf[value].notna().any() else best)
        state.update((n, best))
        yield pd.DataFrame({key: [k[0]], "n": [n], "best": [best]})

    kind = events.schema[key].dataType.simpleString()
    return events.groupBy(key).applyInPandasWithState(update, f"{key} {kind}, n long, best double", "n long, best double", "update", GroupStateTimeout.NoTimeout)


def run_to(stream: DataFrame, path: str, checkpoint: str, mode: str = "append") -> None:
    """Run a stream over all that is there and end; path/batch=<n> holds the rows of micro-batch n."""

    def write(batch: DataFrame, n: int) -> None:
        batch.write.mode("overwrite").parquet(f"{path}/batch={n}")

    stream.writeStream.foreachBatch(write).outputMode(mode).option("checkpointLocation", checkpoint).trigger(availableNow=True).start().awaitTermination()
