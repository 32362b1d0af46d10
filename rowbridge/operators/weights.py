"""Corpus statistics and unit TF-IDF weights of rows and of fields."""

from __future__ import annotations

from pyspark.sql import Column, DataFrame, Window
from pyspark.sql import functions as F


def raw_weight(tf: Column, df: Column, n: Column, weighting: str = "tfidf") -> Column:
    """ln(tf + 1) ln(n / df + 1); ablations: tf only, plain ln(n / df), binary."""
    if weighting == "tf":
        return F.log1p(tf.cast("double"))
    if weighting == "plain_idf":
        return F.log1p(tf.cast("double")) * F.log(n / df)
    if weighting == "binary":
        return F.lit(1.0)
    return F.log1p(tf.cast("double")) * F.log(n / df + 1)


def copies_of(df: DataFrame) -> list[str]:
    """The column that says how many equal rows a row stands for, if there is one."""
    return ["copies"] if "copies" in df.columns else []


def counted(df: DataFrame) -> Column:
    return F.sum("copies") if copies_of(df) else F.count("*")


def unit_of(level: str) -> list[str]:
    """The columns that name one bag: a row or a field."""
    return ["side", "tid"] if level == "row" else ["side", "tid", "col"]


def vocab(bag: DataFrame, scope: str = "union", level: str = "row", by: list[str] = []) -> DataFrame:  # noqa: B006
    """(*scope keys, token, df, n); scope union takes both tables together, side each by itself, column each column."""
    keys = [*by, *{"union": [], "side": ["side"], "column": ["side", "col"]}[scope]]
    # Bags of the same corpus are counted once each, by partial counts.
    units = bag.select(*by, *unit_of(level), *copies_of(bag)).distinct()
    sizes = units.groupBy(*keys).agg(counted(bag).alias("n"))
    df = bag.groupBy(*keys, "token").agg(counted(bag).alias("df"))
    return df.join(F.broadcast(sizes), keys) if keys else df.crossJoin(F.broadcast(sizes))


def postings(bag: DataFrame, scope: str = "union", level: str = "row", by: list[str] = [], weighting: str = "tfidf", words: DataFrame | None = None) -> DataFrame:  # noqa: B006
    """(*by, side, tid[, col], token, w) of unit length a bag."""
    keys = [*by, *{"union": [], "side": ["side"], "column": ["side", "col"]}[scope]]
    words = vocab(bag, scope, level, by) if words is None else words
    raw = bag.join(words, [*keys, "token"]).withColumn("_w", raw_weight(F.col("tf"), F.col("df"), F.col("n"), weighting))
    norm = F.sqrt(F.sum(F.col("_w") * F.col("_w")).over(Window.partitionBy(*by, *unit_of(level))))
    return raw.withColumn("_n", norm).select(*by, *unit_of(level), "token", F.when(F.col("_n") > 0, F.col("_w") / F.col("_n")).otherwise(0.0).alias("w"))


def joinable(post: DataFrame, by: list[str] = []) -> DataFrame:  # noqa: B006
    """Postings whose token occurs on both sides."""
    both = post.groupBy(*by, "token").agg(F.min("side").alias("lo"), F.max("side").alias("hi")).filter("lo < hi").select(*by, "token")
    return post.join(both, [*by, "token"], "left_semi")
