"""Readers and writers around the methods, with explicit schemas."""

from __future__ import annotations

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import types as T
from pyspark.sql.datasource import DataSource, DataSourceReader, InputPartition

from rowbridge.sources.staging import fresh_dir


def load(spark: SparkSession, path: str, columns: list[str], schema: T.StructType | None = None, fmt: str = "parquet", **options) -> DataFrame:
    """Only the wanted columns; text formats need a schema."""
    if fmt in ("csv", "json") and schema is None:
        raise ValueError("csv and json need an explicit schema")
    reader = spark.read.format(fmt).options(**options)
    return (reader.schema(schema) if schema else reader).load(path).select(*columns)


def round_trip(spark: SparkSession, df: DataFrame, fmt: str, **options) -> DataFrame:
    """df written in a format and read back under its own schema."""
    path = fresh_dir(spark, fmt)
    df.write.format(fmt).options(**options).save(path)
    return spark.read.format(fmt).schema(df.schema).options(**options).load(path)


def partitioned(spark: SparkSession, df: DataFrame, by: str) -> DataFrame:
    """Written in directories by a column, found again by partition discovery."""
    path = fresh_dir(spark, "by")
    df.write.partitionBy(by).parquet(path)
    return spark.read.parquet(path)


def bucketed_index(spark: SparkSession, post: DataFrame, name: str, buckets: int) -> DataFrame:
    """Postings as a table bucketed by token: token joins against it need no exchange of this side."""
    spark.sql(f"DROP TABLE IF EXISTS {name}")
    post.write.bucketBy(buckets, "token").sortBy("token").format("parquet").option("path", fresh_dir(spark, name)).saveAsTable(name)
    return spark.table(name)


def jdbc(spark: SparkSession, url: str, table: str, key: str, low: int, high: int, parts: int, **options) -> DataFrame:
    """A live database table, read in key ranges."""
    return spark.read.format("jdbc").options(url=url, dbtable=table, partitionColumn=key, lowerBound=low, upperBound=high, numPartitions=parts, **options).load()


class _Groups(InputPartition):
    def __init__(self, file: str, groups: list[int]):
        self.file, self.groups = file, groups


class OpaquePair(DataSource):
    """A table's rows as an opaque table pair: options path (Parquet, a file or a folder), key and four columns.

    Columns side, tid, c00 .. c03; the right side names the columns the other way round.
    """

    @classmethod
    def name(cls) -> str:
        return "opaque_pair"

    def schema(self) -> str:
        return "side int, tid long, c00 string, c01 string, c02 string, c03 string"

    def reader(self, schema) -> DataSourceReader:
        return _PairReader(self.options["path"], self.options["key"], self.options["columns"].split(","))


class _PairReader(DataSourceReader):
    """One partition a row group, read in the tasks through pyarrow's file systems."""

    def __init__(self, path: str, key: str, columns: list[str]):
        self.path, self.key, self.columns = path, key, columns

    def opened(self):
        import pyarrow.dataset as ds
        from pyarrow import fs

        store, at = fs.FileSystem.from_uri(self.path)
        return ds.dataset(at, format="parquet", filesystem=store)

    def partitions(self):
        return [_Groups(f.path, [g.id for g in f.row_groups]) for whole in self.opened().get_fragments() for f in whole.split_by_row_group()]

    def read(self, partition):
        import pyarrow as pa

        for whole in self.opened().get_fragments():
            if whole.path != partition.file:
                continue
            for batch in whole.subset(row_group_ids=partition.groups).to_batches(columns=[self.key, *self.columns]):
                tid = batch.column(self.key).cast(pa.int64())
                texts = [self.text(batch.column(c)) for c in self.columns]
                for side, cells in ((0, texts), (1, texts[::-1])):
                    yield pa.RecordBatch.from_arrays([pa.array([side] * len(tid), pa.int32()), tid, *cells], names=["side", "tid", "c00", "c01", "c02", "c03"])

    @staticmethod
    def text(values):
        """Strings; fractions with two decimals."""
        import pyarrow as pa

        if pa.types.is_floating(values.type):
            return pa.array([None if v is None else f"{v:.2f}" for v in values.to_pylist()], pa.string())
        return values.cast(pa.string())
