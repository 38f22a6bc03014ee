"""Readers, writers and a Python data source that replays stored steps in order."""

from __future__ import annotations

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql.datasource import DataSource, DataSourceReader, InputPartition


def read(spark: SparkSession, path: str, fmt: str = "parquet", schema=None, **options) -> DataFrame:
    """Parquet, ORC, CSV or JSON; text formats take an explicit schema rather than a second scan to infer one."""
    reader = spark.read.format(fmt).options(**options)
    return (reader.schema(schema) if schema is not None else reader).load(path)


def write(df: DataFrame, path: str, fmt: str = "parquet", mode: str = "overwrite", partition_by: tuple[str, ...] = (), **options) -> None:
    writer = df.write.format(fmt).mode(mode).options(**options)
    (writer.partitionBy(*partition_by) if partition_by else writer).save(path)


class Step(InputPartition):
    def __init__(self, uri: str, files: list[str]) -> None:
        self.uri, self.files = uri, files


def _opened(uri: str):
    """The file system and path of a URI, as any task can open it."""
    from pyarrow import fs

    return fs.FileSystem.from_uri(uri)


class StepReader(DataSourceReader):
    """One partition per stored step, in order of step."""

    def __init__(self, uri: str, columns: list[str]) -> None:
        self.uri, self.columns = uri, columns

    def partitions(self):
        from pyarrow.fs import FileSelector

        store, root = _opened(self.uri)
        steps = sorted((int(d.base_name.split("=")[1]), d.path) for d in store.get_file_info(FileSelector(root)) if d.base_name.startswith("step="))
        return [Step(self.uri, sorted(f.path for f in store.get_file_info(FileSelector(path)) if f.path.endswith(".parquet"))) for _, path in steps]

    def read(self, partition):
        import pyarrow.parquet as pq

        store, _ = _opened(partition.uri)
        for name in partition.files:
            yield from pq.ParquetFile(store.open_input_file(name)).iter_batches(columns=self.columns)


class IsobandSource(DataSource):
    """spark.read.format('isoband').schema(...).load(path): rows of a folder written by ``to_table``, step by step.

    For stores that both Spark and Arrow open by URI; others are read with ``read`` and ordered by step.
    """

    @classmethod
    def name(cls) -> str:
        return "isoband"

    def schema(self) -> str:
        raise ValueError("give the schema of the stored rows")

    def reader(self, schema):
        path = self.options["path"]
        uri = "file://" + path.removeprefix("file:") if path.startswith("file:/") and not path.startswith("file://") else path
        return StepReader(uri, [f.name for f in schema.fields])


def register(spark: SparkSession) -> None:
    spark.dataSource.register(IsobandSource)
