"""Stored inputs: rows in falling preference, in partitions of adjacent preferences of about equal size.

One range shuffle per side, reused by every later run: a run reads the partitions whose preferences can reach the
scores it wants (partition pruning) and the rest is cut by the preference's row-group statistics. Logical bands can
be thousands and change with the score function; partitions cannot and need not.
"""

from __future__ import annotations

from dataclasses import dataclass, replace

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from isoband.functions.geometry import SCALE, band
from isoband.operators.scored import Scored
from isoband.plans.durable import fresh_path

SUPER_BANDS = 32


@dataclass(frozen=True)
class Stored:
    """A scored relation in files. ``ranges`` has one entry (band_p, lowest, highest preference, rows) per partition."""

    spark: SparkSession
    path: str
    schema: str
    keys: tuple[str, ...]
    pref: str
    ranges: tuple[tuple[int, int, int, int], ...]
    flip: bool = False

    @property
    def rows(self) -> int:
        return sum(r[3] for r in self.ranges)

    @property
    def df(self) -> DataFrame:
        return self.between(0, SCALE).df

    def flipped(self) -> Stored:
        return replace(self, flip=not self.flip)

    def between(self, low: int | None, high: int | None) -> Scored:
        """Rows whose preference lies in low..high (closed): prunes partitions and bounds the preference itself."""
        low, high = 0 if low is None else low, SCALE if high is None else high
        if self.flip:
            low, high = SCALE - high, SCALE - low
        some = [r[0] for r in self.ranges if r[1] <= high and r[2] >= low]
        df = self.spark.read.schema(f"{self.schema}, band_p int").parquet(self.path)
        df = df.where(F.col("band_p").between(min(some), max(some)) if some else F.lit(False))
        # a bound that every row of these partitions satisfies would only cost time
        held = [r for r in self.ranges if some and min(some) <= r[0] <= max(some)]
        if any(r[1] < low for r in held):
            df = df.where(F.col(self.pref) >= low)
        if any(r[2] > high for r in held):
            df = df.where(F.col(self.pref) <= high)
        out = Scored(df.drop("band_p"), self.keys, self.pref)
        return out.flipped() if self.flip else out


@dataclass(frozen=True)
class AdHoc:
    """A scored relation as it comes, with the interface of a stored one: ranges become filters."""

    source: Scored

    @property
    def keys(self) -> tuple[str, ...]:
        return self.source.keys

    @property
    def pref(self) -> str:
        return self.source.pref

    @property
    def df(self) -> DataFrame:
        return self.source.df

    @property
    def spark(self) -> SparkSession:
        return self.source.df.sparkSession

    @property
    def rows(self) -> int:
        return self.source.df.count()

    def flipped(self) -> AdHoc:
        return AdHoc(self.source.flipped())

    def between(self, low: int | None, high: int | None) -> Scored:
        df, c = self.source.df, F.col(self.source.pref)
        df = df if low is None or low <= 0 else df.where(c >= low)
        df = df if high is None or high >= SCALE else df.where(c <= high)
        return replace(self.source, df=df)


def store(s: Scored, path: str | None = None, *, super_bands: int = SUPER_BANDS, tasks: int | None = None) -> Stored:
    """Write ``s`` in falling preference. ``tasks`` (at least the session's shuffle partitions) bounds what one task sorts;
    ``super_bands`` bounds the folders."""
    spark = s.df.sparkSession
    path = path or fresh_path(spark, "side")
    tasks = tasks or max(super_bands, int(spark.conf.get("spark.sql.shuffle.partitions")))
    dealt = s.df.repartitionByRange(tasks, F.desc(s.pref)).withColumn("band_p", F.floor(F.spark_partition_id() * F.lit(super_bands) / F.lit(tasks)).cast("int"))
    dealt.sortWithinPartitions(F.desc(s.pref), *s.keys).write.mode("overwrite").partitionBy("band_p").parquet(path)
    schema = ", ".join(f"`{f.name}` {f.dataType.simpleString()}" for f in s.df.schema.fields)
    back = spark.read.schema(f"{schema}, band_p int").parquet(path)
    ranges = back.groupBy("band_p").agg(F.min(s.pref), F.max(s.pref), F.count("*")).collect()  # one row per super-band
    return Stored(spark, path, schema, s.keys, s.pref, tuple(sorted(tuple(r) for r in ranges)))


def write_banded(s: Scored, table: str, *, super_bands: int = 64, buckets: int = 16) -> None:
    """Save as a bucketed table partitioned by ``band_p``: joins on the key then need no exchange of inputs."""
    df = s.df.withColumn("band_p", band(F.col(s.pref), super_bands))
    (df.repartition(buckets, *s.keys).write.mode("overwrite").format("parquet").partitionBy("band_p").bucketBy(buckets, *s.keys).sortBy(s.pref).saveAsTable(table))


def read_bands(spark: SparkSession, table: str, keys: tuple[str, ...], pref: str, *, p: int, up_to: int, super_bands: int = 64) -> Scored:
    """Rows of logical bands 0..up_to of ``p``: prunes partitions and bounds the preference itself."""
    lowest = SCALE - ((up_to + 1) * SCALE) // p
    last = min(super_bands - 1, ((SCALE - lowest) * super_bands) // SCALE)
    df = spark.table(table).where((F.col("band_p") <= last) & (F.col(pref) >= lowest))
    return Scored(df.drop("band_p"), keys, pref)


@dataclass(frozen=True)
class Bucketed:
    """A table of ``write_banded`` with the interface of a stored side: partitions by preference, buckets by key."""

    spark: SparkSession
    table: str
    keys: tuple[str, ...]
    pref: str
    super_bands: int = 64
    flip: bool = False

    @property
    def df(self) -> DataFrame:
        return self.between(0, SCALE).df

    @property
    def rows(self) -> int:
        return self.spark.table(self.table).count()

    def flipped(self) -> Bucketed:
        return replace(self, flip=not self.flip)

    def between(self, low: int | None, high: int | None) -> Scored:
        low, high = 0 if low is None else low, SCALE if high is None else high
        if self.flip:
            low, high = SCALE - high, SCALE - low
        number = lambda x: min(((SCALE - x) * self.super_bands) // SCALE, self.super_bands - 1)
        df = self.spark.table(self.table).where(F.col("band_p").between(number(high), number(low)))
        c = F.col(self.pref)
        out = Scored(df.where(c.between(low, high)).drop("band_p"), self.keys, self.pref)
        return out.flipped() if self.flip else out


def write_band_files(s: Scored, path: str, p: int, steps: int | None = None, base: str = "2000-01-01 00:00:00") -> None:
    """One file for each band in falling preference, as the streaming form reads them, up to ``steps`` files.

    Row ``mark`` = -1 is data; every file ends with one row that carries its band as ``mark``, so that a reader knows
    the band is complete (also an empty one). File times follow the bands, where the file system lets them be set, so a
    stream takes them in order; a reader that gets them otherwise only has to wait.
    """
    spark, steps = s.df.sparkSession, max(p, steps or p)
    data = s.df.select(*s.keys, s.pref).withColumn("band", band(F.col(s.pref), p)).withColumn("mark", F.lit(-1))
    blank = [F.lit("0").cast(s.df.schema[k].dataType).alias(k) for k in s.keys]
    ends = spark.range(steps).select(*blank, F.lit(0).cast("long").alias(s.pref), F.col("id").cast("int").alias("band"), F.col("id").cast("int").alias("mark"))
    rows = data.unionByName(ends).withColumn("band_ts", F.expr(f"timestamp'{base}' + make_interval(0, 0, 0, 0, 0, 0, band)"))
    rows.repartitionById(steps, F.col("band")).sortWithinPartitions("mark", F.desc(s.pref)).write.mode("overwrite").parquet(path)
    folder = spark._jvm.org.apache.hadoop.fs.Path(path)
    fs = folder.getFileSystem(spark._jsc.hadoopConfiguration())
    files = sorted((f.getPath() for f in fs.listStatus(folder) if f.getPath().getName().startswith("part-")), key=lambda f: f.getName())
    for k, f in enumerate(files):
        fs.setTimes(f, 946_684_800_000 + 1000 * k, -1)
