"""Helpers that several operators share."""

from __future__ import annotations

import tempfile

from pyspark.sql import Column, DataFrame, SparkSession
from pyspark.sql import functions as F

#: Words are maximal runs of characters other than ASCII white space.
SPACE = r"[\x20\x09-\x0D]+"


def words_of(text: Column) -> Column:
    """The words of a text as an array (null: none)."""
    return F.filter(F.split(F.coalesce(text, F.lit("")), SPACE), lambda w: w != "")


def ensure_checkpoint_dir(spark: SparkSession) -> str:
    """The cluster's shared checkpoint folder; a folder of our own only in local mode (tests)."""
    if spark.sparkContext.getCheckpointDir() is None:
        named = spark.sparkContext.getConf().get("spark.checkpoint.dir") or spark.conf.get("spark.checkpoint.dir", None)
        if not named and not spark.sparkContext.master.startswith("local"):
            raise ValueError("set spark.checkpoint.dir to a folder that the driver and all executors share")
        spark.sparkContext.setCheckpointDir(named or tempfile.mkdtemp(prefix="isoband-checkpoint-"))
    return spark.sparkContext.getCheckpointDir()


def cut(df: DataFrame) -> DataFrame:
    """Materialise ``df`` in the shared checkpoint folder: lineage ends there and survives lost executors."""
    ensure_checkpoint_dir(df.sparkSession)
    return df.checkpoint(eager=True)


#: Bytes of one batch on its way to a Python worker, which holds a few copies of it.
BATCH_BYTES = 8 << 20


def bound_batches(spark: SparkSession) -> None:
    """Keeps batches of long texts small, whatever their number of rows; a smaller bound of the session stays."""
    name = "spark.sql.execution.arrow.maxBytesPerBatch"
    if not spark.conf.get(name).isdigit() or int(spark.conf.get(name)) > BATCH_BYTES:
        spark.conf.set(name, str(BATCH_BYTES))


#: A key is hot if it holds this share of all rows, and this many; so there are at most 1 / HOT_SHARE hot keys.
HOT_SHARE, HOT_ROWS, SALTS = 0.001, 10_000, 64


def spread_join(rows: DataFrame, table: DataFrame, on: list[str], how: str = "inner") -> DataFrame:
    """``rows`` joined with ``table`` (stored; one row for each key, with its number of rows in ``n``): rows of hot
    keys are dealt to SALTS tasks, which their table row is repeated for. Keys are not null."""
    total = table.agg(F.sum("n")).first()[0] or 0
    hot = table.where(F.col("n") >= max(HOT_ROWS, HOT_SHARE * total)).select(*on, F.lit(True).alias("_hot"))
    if hot.isEmpty():
        return rows.join(table, on, how)
    hot = F.broadcast(cut(hot))
    salt = F.when(F.col("_hot"), F.pmod(F.xxhash64(*[c for c, t in rows.dtypes if not t.startswith("map")]), F.lit(SALTS)).cast("int")).otherwise(0)
    every = F.when(F.col("_hot"), F.sequence(F.lit(0), F.lit(SALTS - 1))).otherwise(F.array(F.lit(0)))
    left = rows.join(hot, on, "left").withColumn("_salt", salt).drop("_hot")
    right = table.join(hot, on, "left").withColumn("_salt", F.explode(every)).drop("_hot")
    return left.join(right, [*on, "_salt"], how).drop("_salt")
