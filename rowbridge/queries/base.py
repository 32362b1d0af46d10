"""Registry of queries, shared inputs and small helpers."""

from __future__ import annotations

from collections.abc import Callable
from functools import cache

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from rowbridge.operators.tokens import field_tokens, row_tokens
from rowbridge.operators.weights import postings
from rowbridge.sources.generator import Config, generated, generator_sql, truth_cols, truth_pairs

Query = Callable[[SparkSession, str], DataFrame]
QUERIES: dict[str, Query] = {}
SQL: dict[str, str] = {}


def query(sql: str | None = None, name: str | None = None):
    """Registers a query under its function's name, with the SQL that returns the same rows."""

    def wrap(fn: Query) -> Query:
        QUERIES[name or fn.__name__] = fn
        if sql:
            SQL[name or fn.__name__] = sql
        return fn

    return wrap


def read(spark: SparkSession, sf_dir: str, name: str) -> DataFrame:
    return spark.read.parquet(f"{sf_dir}/{name}.parquet")


BASE = (Config(),)
#: Rows a side where every pair of a pair list is returned or compared by brute force.
SMALL = 300


@cache
def _held(app: str, sf_dir: str, configs: tuple, size: int | None):
    """Generated fields, kept by the session for the queries that share them."""
    spark = SparkSession.getActiveSession()
    fields = generated(spark, sf_dir, list(configs), size).persist()
    return fields


def fields_for(spark: SparkSession, sf_dir: str, configs: tuple = BASE, size: int | None = 5000) -> DataFrame:
    return _held(spark.sparkContext.applicationId, sf_dir, tuple(configs), size)


def one(spark: SparkSession, sf_dir: str, size: int | None = 5000, config: Config = BASE[0]) -> DataFrame:
    """Fields (side, tid, col, value) of one configuration."""
    return fields_for(spark, sf_dir, (config,), size).drop("cfg")


def one_post(spark: SparkSession, sf_dir: str, size: int | None = 5000, config: Config = BASE[0]) -> DataFrame:
    return postings(row_tokens(field_tokens(one(spark, sf_dir, size, config))))


def gen_sql(configs: tuple = BASE, size: int | None = 5000) -> str:
    return generator_sql(list(configs), size)


def truths(spark: SparkSession, sf_dir: str, configs: tuple = BASE, size: int = 5000) -> tuple[DataFrame, DataFrame]:
    return truth_pairs(spark, sf_dir, list(configs), size), truth_cols(spark, list(configs))


def rounded(df: DataFrame, *cols: str, places: int = 6) -> DataFrame:
    return df.withColumns({c: F.round(c, places) for c in cols})
