"""Streaming forms: windows, duplicates, joins, a running top K, and per-key state.

Sources are file streams with a fixed schema; replays use the availableNow trigger, so that a batch of files gives one answer.
"""

from __future__ import annotations

from collections.abc import Callable, Iterator

import pandas as pd
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F
from pyspark.sql import types as T
from pyspark.sql.streaming import StatefulProcessor, StatefulProcessorHandle

from rowbridge.operators.pairs import topk_pairs
from rowbridge.sources.staging import fresh_dir, staged


def split_files(spark: SparkSession, df: DataFrame, order: str, files: int) -> str:
    """df in files whose names and times follow a column's order."""
    path = fresh_dir(spark, "stream")
    df.repartitionByRange(files, order).sortWithinPartitions(order).write.parquet(path)
    return path


def stream(spark: SparkSession, path: str, schema: T.StructType, per_trigger: int = 1000) -> DataFrame:
    return spark.readStream.schema(schema).option("maxFilesPerTrigger", per_trigger).parquet(path)


def replayed(spark: SparkSession, out: DataFrame, mode: str = "append") -> DataFrame:
    """Runs a stream over all that is there and returns what its sink then holds."""
    if mode == "append":
        path = fresh_dir(spark, "sink")
        q = out.writeStream.format("parquet").option("path", path).option("checkpointLocation", fresh_dir(spark, "wal")).outputMode("append").trigger(availableNow=True).start()
        q.awaitTermination()
        return spark.read.schema(out.schema).parquet(path)
    held: dict[str, DataFrame] = {}

    def keep(batch: DataFrame, _: int) -> None:
        held["last"] = staged(batch.sparkSession, batch, "complete")

    q = out.writeStream.foreachBatch(keep).option("checkpointLocation", fresh_dir(spark, "wal")).outputMode(mode).trigger(availableNow=True).start()
    q.awaitTermination()
    return held.get("last", spark.createDataFrame([], out.schema))


def deduplicated(events: DataFrame, key: str, ts: str, lateness: str) -> DataFrame:
    return events.withWatermark(ts, lateness).dropDuplicatesWithinWatermark([key])


def windowed(events: DataFrame, ts: str, size: str, slide: str | None, keys: list[str], lateness: str) -> DataFrame:
    w = F.window(ts, size, slide) if slide else F.window(ts, size)
    return events.withWatermark(ts, lateness).groupBy(w.alias("w"), *keys).agg(F.count("*").alias("n"), F.sum("value").alias("total"))


def sessions(events: DataFrame, ts: str, gap: str, key: str, lateness: str) -> DataFrame:
    return events.withWatermark(ts, lateness).groupBy(F.session_window(ts, gap).alias("w"), key).agg(F.count("*").alias("n"))


def interval_join(left: DataFrame, right: DataFrame, key: str, seconds: int, lateness: str) -> DataFrame:
    """Rows of both streams with one key, the right one at most so many seconds after the left."""
    l = left.withWatermark("lts", lateness)
    r = right.withWatermark("rts", lateness).withColumnRenamed(key, "_k")
    return l.join(r, (F.col(key) == F.col("_k")) & (F.col("rts") >= F.col("lts")) & (F.col("rts") <= F.col("lts") + F.expr(f"INTERVAL {seconds} SECONDS"))).drop("_k")


def running_topk(spark: SparkSession, rows: DataFrame, score: Callable[[DataFrame], DataFrame], k: int) -> DataFrame:
    """Scores each batch of new rows against a stored index and merges into the k best pairs so far."""
    best: dict[str, DataFrame] = {}

    def merge(batch: DataFrame, _: int) -> None:
        found = score(batch)
        if "top" in best:
            found = found.unionByName(best["top"].select("rid", "sid", "sim"))
        best["top"] = staged(spark, topk_pairs(found, k), "running-top")

    q = rows.writeStream.foreachBatch(merge).option("checkpointLocation", fresh_dir(spark, "wal")).trigger(availableNow=True).start()
    q.awaitTermination()
    return best.get("top", spark.createDataFrame([], "rid long, sid long, sim double, rank int"))


class RunningBest(StatefulProcessor):
    """Count and largest value of each key so far."""

    def init(self, handle: StatefulProcessorHandle) -> None:
        self.state = handle.getValueState("best", "n long, most double")

    def handleInputRows(self, key, rows: Iterator[pd.DataFrame], timerValues) -> Iterator[pd.DataFrame]:
        n, most = self.state.get() if self.state.exists() else (0, float("-inf"))
        for part in rows:
            n, most = n + len(part), max(most, float(part["value"].max()))
        self.state.update((n, most))
        yield pd.DataFrame({"user_id": [key[0]], "n": [n], "most": [most]})

    def close(self) -> None:
        pass


def counted(key, parts, state):
    """The same with the older state interface."""
    n, most = state.get if state.exists else (0, float("-inf"))
    for part in parts:
        n, most = n + len(part), max(most, float(part["value"].max()))
    state.update((n, most))
    yield pd.DataFrame({"user_id": [key[0]], "n": [n], "most": [most]})


def per_key_state(events: DataFrame) -> DataFrame:
    return events.groupBy("user_id").applyInPandasWithState(counted, "user_id long, n long, most double", "n long, most double", "update", "NoTimeout")


def per_key_processor(events: DataFrame) -> DataFrame:
    """Needs a state store that has column families (RocksDB)."""
    return events.groupBy("user_id").transformWithStateInPandas(RunningBest(), "user_id long, n long, most double", "Update", "None")
