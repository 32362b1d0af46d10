"""Row similarity and rankings of row pairs."""

from __future__ import annotations

from pyspark.sql import Column, DataFrame, Window
from pyspark.sql import functions as F

#: Similarities are compared after rounding to so many places, then by ids.
PLACES = 9


def sides(post: DataFrame, by: list[str] = []) -> tuple[DataFrame, DataFrame]:  # noqa: B006
    left = post.filter("side = 0").select(*by, F.col("tid").alias("rid"), "token", F.col("w").alias("wr"))
    right = post.filter("side = 1").select(*by, F.col("tid").alias("sid"), "token", F.col("w").alias("ws"))
    return left, right


def tupsim(post: DataFrame, by: list[str] = []) -> DataFrame:  # noqa: B006
    """(*by, rid, sid, sim) of all pairs that share a token."""
    left, right = sides(post, by)
    return left.join(right, [*by, "token"]).groupBy(*by, "rid", "sid").agg(F.sum(F.col("wr") * F.col("ws")).alias("sim"))


def vector(post: DataFrame) -> DataFrame:
    """(side, tid, vec): a row's weights as a map."""
    return post.groupBy("side", "tid").agg(F.map_from_entries(F.sort_array(F.collect_list(F.struct("token", "w")))).alias("vec"))


def dot(a: Column, b: Column) -> Column:
    """Inner product of two weight maps."""
    return F.aggregate(F.map_entries(a), F.lit(0.0), lambda s, e: s + e.value * F.coalesce(F.try_element_at(b, e.key), F.lit(0.0)))


def rescored(pairs: DataFrame, post: DataFrame, by: list[str] = [], few: bool = False) -> DataFrame:  # noqa: B006
    """Exact (*by, rid, sid, sim) of candidate pairs: each is met with its own postings only; few pairs go to all tasks."""
    left, right = sides(post, by)
    pairs = pairs.select(*by, "rid", "sid")
    if few:
        right = right.join(F.broadcast(pairs.select(*by, "sid").distinct()), [*by, "sid"], "left_semi")
        pairs = F.broadcast(pairs)
    met = pairs.join(left, [*by, "rid"]).join(right, [*by, "sid", "token"])
    return met.groupBy(*by, "rid", "sid").agg(F.sum(F.col("wr") * F.col("ws")).alias("sim"))


def topk_pairs(sim: DataFrame, k: int, by: list[str] = []) -> DataFrame:  # noqa: B006
    """(*by, rid, sid, sim, rank) of the k most similar pairs; no threshold."""
    order = [F.round("sim", PLACES).desc(), F.col("rid"), F.col("sid")]
    if by:
        # One list for each configuration.
        return sim.withColumn("rank", F.row_number().over(Window.partitionBy(*by).orderBy(*order))).filter(F.col("rank") <= k)
    best = sim.orderBy(*order).limit(k)
    return best.withColumn("rank", F.row_number().over(Window.orderBy(*order)))


def topk_per_row(sim: DataFrame, k: int) -> DataFrame:
    """The k best partners of each left row."""
    w = Window.partitionBy("rid").orderBy(F.round("sim", PLACES).desc(), "sid")
    return sim.withColumn("rank", F.row_number().over(w)).filter(F.col("rank") <= k)


def one_to_one(ranked: DataFrame) -> DataFrame:
    """Keeps a pair only where it is the first of both its rows."""
    left, right = Window.partitionBy("rid").orderBy("rank"), Window.partitionBy("sid").orderBy("rank")
    return ranked.withColumn("_l", F.row_number().over(left)).withColumn("_r", F.row_number().over(right)).filter("_l = 1 AND _r = 1").drop("_l", "_r")
