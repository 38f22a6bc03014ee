"""Strategy ``inputs`` as a stream: bands arrive as files, a stream-stream join matches them symmetrically, and zones
leave when both sides have been read as far as their line.

Every band file ends with a mark. Marks of the same band meet in the join like any other rows, so a joined mark says
that a band is complete on both sides; the last band up to which all marks have met is the frontier, and zones up to
it are released in order. All else waits in a table of arrived matches. Any seen row can still match, so neither
side's state may be evicted; use a state store on disk at scale.

Everything is keyed by the number of the micro-batch, so a replayed batch replaces its own folders and a restarted
query goes on where it stood.
"""

from __future__ import annotations

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from isoband.functions.geometry import zone
from isoband.functions.scores import Linear
from isoband.plans.engine import placed, with_position
from isoband.plans.planner import BandPlan

#: What becomes of a match whose zone had left before it arrived: dropped and counted, kept beside, or sent on out of order.
LATE_POLICIES = ("reject", "side_output", "emit_unordered")


def band_stream(spark: SparkSession, path: str, schema, files_per_trigger: int = 1) -> DataFrame:
    """Files written by ``layout.write_band_files`` as a stream, the oldest first."""
    return spark.readStream.schema(schema).option("maxFilesPerTrigger", files_per_trigger).parquet(path)


def symmetric_join(left: DataFrame, right: DataFrame, keys: list[str], score: Linear, plan: BandPlan) -> DataFrame:
    """Streaming matches, and the marks that met, with score, bands, zone and produced_step. Preferences are x and y."""
    l = left.withColumnRenamed("band", "band_l").drop("band_ts")
    r = right.withColumnRenamed("band", "band_r").drop("band_ts")
    out = l.join(r, [*keys, "mark"]).withColumn("score", score.column(F.col("x"), F.col("y")))
    return out.withColumn("zone", zone(F.col("score"), plan.a, plan.b, plan.p_l, plan.p_r)).withColumn("produced_step", F.greatest("band_l", "band_r"))


def frontier(arrived: DataFrame, upto: int) -> int:
    """The last band up to which every band's marks have met by micro-batch ``upto``; -1 if none."""
    seen = sorted(r[0] for r in arrived.where((F.col("mark") >= 0) & (F.col("batch") <= upto)).select("mark").distinct().collect())  # one row per band
    return next((k - 1 for k, m in enumerate(seen) if m != k), len(seen) - 1)


def released_by_marks(matches: DataFrame, path: str, checkpoint: str, keys: list[str], plan: BandPlan, *, late: str = "emit_unordered", precise: bool = True):
    """Start a query that appends, for each micro-batch n, the zones it completes to path/matches/batch=n in delivery
    order (part, row). Late matches are counted in path/rejected, kept in path/late, or sent on with late = true."""
    if late not in LATE_POLICIES:
        raise ValueError(f"unknown policy {late!r}; known: {LATE_POLICIES}")
    steps, columns = max(plan.p_l, plan.p_r), matches.columns
    schema = ", ".join(f"`{f.name}` {f.dataType.simpleString()}" for f in matches.schema.fields)

    def zones_at(k: int) -> int:
        return plan.zones - 1 if k >= steps - 1 else k

    def write(batch: DataFrame, n: int) -> None:
        spark = batch.sparkSession
        batch.write.mode("overwrite").parquet(f"{path}/arrived/batch={n}")
        arrived = spark.read.schema(f"{schema}, batch int").parquet(f"{path}/arrived")
        before, now = zones_at(frontier(arrived, n - 1)), zones_at(frontier(arrived, n))
        data = arrived.where((F.col("mark") < 0) & (F.col("batch") <= n))
        due = data.where(F.col("zone").between(before + 1, now)).withColumn("late", F.lit(False))
        tardy = data.where((F.col("batch") == n) & (F.col("zone") <= before)).withColumn("late", F.lit(True))
        if late == "emit_unordered":
            due = due.unionByName(tardy)
        elif late == "side_output":
            tardy.select(*columns).write.mode("overwrite").parquet(f"{path}/late/batch={n}")
        else:
            tardy.agg(F.count("*").alias("n")).write.mode("overwrite").parquet(f"{path}/rejected/batch={n}")
        parts = max(1, min(int(spark.conf.get("spark.sql.shuffle.partitions")), now - before))
        at = F.floor((F.greatest(F.col("zone"), F.lit(before + 1)) - (before + 1)) * parts / max(1, now - before)).cast("int")
        order = [F.desc("score"), *keys, F.desc("x"), F.desc("y")] if precise else [F.col("zone")]
        placed(due.drop("batch").repartitionById(parts, F.least(at, F.lit(parts - 1))).sortWithinPartitions(*order)).write.mode("overwrite").parquet(f"{path}/matches/batch={n}")

    return matches.writeStream.foreachBatch(write).option("checkpointLocation", checkpoint).trigger(availableNow=True).start()


def released(spark: SparkSession, path: str, matches_schema) -> DataFrame:
    """What ``released_by_marks`` wrote, with the position at which each match came out."""
    schema = ", ".join(f"`{f.name}` {f.dataType.simpleString()}" for f in matches_schema.fields)
    out = spark.read.schema(f"{schema}, late boolean, part int, row long, batch int").parquet(f"{path}/matches")
    return with_position(out.withColumnRenamed("batch", "step"))
