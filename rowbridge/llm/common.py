"""Shared helpers of the training-data operators: the shared folder, staged tables, word rules."""

from __future__ import annotations

import sys
import tempfile
import uuid

from pyspark import cloudpickle
from pyspark.sql import Column, DataFrame, SparkSession
from pyspark.sql import functions as F

# Functions of this package travel by value, so executors need no copy of it.
cloudpickle.register_pickle_by_value(sys.modules[__name__.rpartition(".")[0]])

#: A word is a maximal run of characters other than space and U+0009 to U+000D.
WORD = r"[^\x20\x09-\x0D]+"


def small_batches(spark: SparkSession) -> None:
    """Bounds what one Arrow batch holds: texts can be long, and each side of the pipe keeps a copy."""
    spark.conf.set("spark.sql.execution.arrow.maxRecordsPerBatch", "512")
    spark.conf.set("spark.sql.execution.arrow.maxBytesPerBatch", str(8 << 20))


def table(spark: SparkSession, sf_dir: str, name: str) -> DataFrame:
    small_batches(spark)
    return spark.read.parquet(f"{sf_dir}/{name}.parquet")


def shared_dir(spark: SparkSession) -> str:
    """The folder all executors share; a temporary one only where the session names none."""
    base = spark.conf.get("spark.checkpoint.dir", None)
    if not base:
        base = spark.sparkContext.getCheckpointDir()
        if not base:
            if not spark.sparkContext.master.startswith("local"):
                raise RuntimeError("set spark.checkpoint.dir to a folder that all executors share")
            base = "file://" + tempfile.mkdtemp(prefix="rowbridge-")
            spark.sparkContext.setCheckpointDir(base)
    return base.rstrip("/")


def fresh_dir(spark: SparkSession, name: str) -> str:
    return f"{shared_dir(spark)}/{name}-{uuid.uuid4().hex}"


def staged(spark: SparkSession, df: DataFrame, name: str, by: list[str] | None = None, few_files: bool = False, path: str | None = None) -> DataFrame:
    """Writes df to the shared folder and reads it back: cuts lineage and survives lost executors.

    few_files deals a small table to a tenth of the shuffle partitions, so that it is not thousands of tiny files.
    """
    path = path or fresh_dir(spark, name)
    if few_files:
        df = df.repartition(max(8, int(spark.conf.get("spark.sql.shuffle.partitions")) // 10))
    writer = df.write.option("compression", "zstd")
    (writer.partitionBy(*by) if by else writer).parquet(path)
    return spark.read.schema(df.schema).parquet(path)


def swept(spark: SparkSession) -> None:
    """Lets Spark drop the shuffle files of jobs that are over: it does so only once the driver's heap was collected."""
    spark._jvm.System.gc()


def removed(spark: SparkSession, path: str) -> None:
    """Deletes a staged table, or a part of it, that no later plan reads."""
    target = spark._jvm.org.apache.hadoop.fs.Path(path)
    target.getFileSystem(spark._jsc.hadoopConfiguration()).delete(target, True)
    swept(spark)


def text_bytes(df: DataFrame, text: str) -> int:
    """Bytes of a text column over all rows, from which partition counts are derived."""
    return df.agg(F.sum(F.octet_length(text)).alias("b")).first().b or 0


def crc_mod(key: str, mod: int) -> Column:
    """crc32 of the id written as text, modulo mod."""
    return F.crc32(F.col(key).cast("string").cast("binary")) % mod


def md5_fraction(seed: int, key: str) -> Column:
    """A seeded number of 60 bits from the id, the same in any SQL engine that has md5."""
    k = F.concat(F.lit(f"{seed}:"), F.coalesce(F.col(key).cast("string"), F.lit("null")))
    return F.conv(F.substring(F.md5(k.cast("binary")), 1, 15), 16, 10).cast("long")
