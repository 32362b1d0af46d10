"""Alternatives that the method is weighed against."""

from __future__ import annotations

import numpy as np
import pandas as pd
from pyspark.sql import DataFrame, Window
from pyspark.sql import functions as F
from pyspark.sql import types as T

from rowbridge.functions.text import termsim
from rowbridge.operators.assign import assign
from rowbridge.operators.fieldsim import field_postings, fieldsim, token_pairs
from rowbridge.operators.pairs import dot, rescored, sides, topk_pairs, tupsim, vector

#: All-pairs plans are baselines for small tables only; beyond this many pairs they refuse.
MAX_ALL_PAIRS = 50_000_000


def guarded(left: DataFrame, right: DataFrame) -> None:
    if (n := left.count() * right.count()) > MAX_ALL_PAIRS:
        raise ValueError(f"{n} pairs are too many for an all-pairs baseline")


def allpairs_topk(post: DataFrame, k: int) -> DataFrame:
    """Every pair compared by its weight vectors."""
    v = vector(post)
    left, right = v.filter("side = 0").select(F.col("tid").alias("rid"), F.col("vec").alias("vr")), v.filter("side = 1").select(F.col("tid").alias("sid"), F.col("vec").alias("vs"))
    guarded(left, right)
    return topk_pairs(left.crossJoin(right).select("rid", "sid", dot(F.col("vr"), F.col("vs")).alias("sim")).filter("sim > 0"), k)


def index_topk(post: DataFrame, k: int, max_df: int | None = None) -> DataFrame:
    """Pairs from the shared-token join; max_df drops frequent tokens as generators of candidates (lossy), scores stay exact."""
    if max_df is None:
        return topk_pairs(tupsim(post), k)
    rare = post.groupBy("token").agg(F.count("*").alias("df")).filter(F.col("df") <= max_df)
    left, right = sides(post.join(rare, "token", "left_semi"))
    cand = left.select("token", "rid").join(right.select("token", "sid"), "token").select("rid", "sid").distinct()
    return topk_pairs(rescored(cand, post), k)


def threshold_pairs(sim: DataFrame, t: float) -> DataFrame:
    """All pairs at or above a fixed similarity."""
    return sim.filter(F.round("sim", 9) >= t)


def editrow_topk(text_r: DataFrame, text_s: DataFrame, k: int) -> DataFrame:
    """Edit distance between whole rows as strings; every pair is compared."""
    guarded(text_r, text_s)
    both = text_r.select(F.col("tid").alias("rid"), F.col("text").alias("a")).crossJoin(text_s.select(F.col("tid").alias("sid"), F.col("text").alias("b")))
    return topk_pairs(both.select("rid", "sid", termsim(F.lower("a"), F.lower("b")).alias("sim")), k)


def block_moves(a: str, b: str, shortest: int = 2) -> float:
    """Similarity by greedy removal of longest common blocks: order-free, at a cost of the product of the lengths a block."""
    whole, cost = max(len(a), len(b)), 0
    while a and b:
        row, best, end_a, end_b = np.zeros(len(b) + 1, int), 0, 0, 0
        codes = np.array([ord(c) for c in b])
        for i, c in enumerate(a, 1):
            row = np.concatenate([[0], np.where(codes == ord(c), row[:-1] + 1, 0)])
            if row.max() > best:
                best, end_a, end_b = int(row.max()), i, int(row.argmax())
        if best < shortest:
            break
        a, b, cost = a[: end_a - best] + a[end_a:], b[: end_b - best] + b[end_b:], cost + 1
    cost = max(0, cost - 1) + max(len(a), len(b))
    return 1.0 - cost / whole if whole else 1.0


@F.pandas_udf(T.DoubleType())
def block_similarity(a: pd.Series, b: pd.Series) -> pd.Series:
    return pd.Series([block_moves(x, y) for x, y in zip(a, b, strict=True)], dtype=float)


def blockedit_topk(pairs: DataFrame, text_r: DataFrame, text_s: DataFrame, k: int) -> DataFrame:
    """Block-move similarity of candidate pairs."""
    met = pairs.select("rid", "sid").join(text_r.select(F.col("tid").alias("rid"), F.lower("text").alias("a")), "rid").join(text_s.select(F.col("tid").alias("sid"), F.lower("text").alias("b")), "sid")
    return topk_pairs(met.select("rid", "sid", block_similarity("a", "b").alias("sim")), k)


def recursive_field_topk(fields: DataFrame, candidates: DataFrame, k: int, theta: float = 0.6) -> DataFrame:
    """Mean over left fields of the best field similarity on the right, for candidate pairs."""
    cells = fieldsim(token_pairs(field_postings(fields, candidates), candidates, theta), "max")
    best = cells.groupBy("rid", "sid", "left_col").agg(F.max("fieldsim").alias("f")).groupBy("rid", "sid").agg(F.sum("f").alias("f"))
    width = fields.filter("side = 0").groupBy(F.col("tid").alias("rid")).agg(F.count("*").alias("m"))
    return topk_pairs(best.join(width, "rid").select("rid", "sid", (F.col("f") / F.col("m")).alias("sim")), k)


FEATURES = ("mean_len", "std_len", "digits", "letters", "spaces", "others", "distinct", "filled")


def column_profile(fields: DataFrame, exact: bool = True) -> DataFrame:
    """(side, col, features...) of every column, in one pass."""
    v, n = F.col("value"), F.length("value")
    share = lambda pattern: F.coalesce(F.sum(F.length(F.regexp_replace(v, pattern, ""))) / F.sum(n), F.lit(0.0))
    distinct = F.countDistinct(v) if exact else F.approx_count_distinct(v)
    rows = fields.select("side", "tid").distinct().groupBy("side").agg(F.count("*").alias("rows"))
    out = fields.groupBy("side", "col").agg(
        F.avg(n).alias("mean_len"), F.coalesce(F.stddev_pop(n), F.lit(0.0)).alias("std_len"), share("[^0-9]").alias("digits"), share("[^a-zA-Z]").alias("letters"), share("[^ ]").alias("spaces"),
        share("[0-9a-zA-Z ]").alias("others"), distinct.alias("nd"), F.count("*").alias("n"),
    )
    return out.join(F.broadcast(rows), "side").select("side", "col", "mean_len", "std_len", "digits", "letters", "spaces", "others", (F.col("nd") / F.col("n")).alias("distinct"), (F.col("n") / F.col("rows")).alias("filled"))


def vertical_matrix(fields: DataFrame, exact: bool = True) -> DataFrame:
    """Cosine of column profiles, lengths scaled by the longest column."""
    p = column_profile(fields, exact)
    top = p.agg(F.max("mean_len").alias("a"), F.max("std_len").alias("b"))
    scaled = p.crossJoin(F.broadcast(top)).withColumn("mean_len", F.col("mean_len") / F.col("a")).withColumn("std_len", F.when(F.col("b") > 0, F.col("std_len") / F.col("b")).otherwise(0.0))
    vec = scaled.select("side", "col", F.array(*FEATURES).alias("v"))
    a, b = vec.filter("side = 0").select(F.col("col").alias("left_col"), F.col("v").alias("a")), vec.filter("side = 1").select(F.col("col").alias("right_col"), F.col("v").alias("b"))
    ip = lambda x, y: F.aggregate(F.zip_with(x, y, lambda p, q: p * q), F.lit(0.0), lambda s, e: s + e)
    return a.crossJoin(b).select("left_col", "right_col", (ip("a", "b") / F.sqrt(ip("a", "a") * ip("b", "b"))).alias("sim"))


def overlap_matrix(fields: DataFrame) -> DataFrame:
    """Jaccard similarity of the columns' distinct values."""
    values = fields.select("side", "col", F.lower("value").alias("v")).distinct()
    size = values.groupBy("side", "col").agg(F.count("*").alias("n"))
    left, right = values.filter("side = 0").select(F.col("col").alias("left_col"), "v"), values.filter("side = 1").select(F.col("col").alias("right_col"), "v")
    common = left.join(right, "v").groupBy("left_col", "right_col").agg(F.count("*").alias("c"))
    nl, nr = size.filter("side = 0").select(F.col("col").alias("left_col"), F.col("n").alias("a")), size.filter("side = 1").select(F.col("col").alias("right_col"), F.col("n").alias("b"))
    grid = nl.crossJoin(nr).join(common, ["left_col", "right_col"], "left")
    return grid.select("left_col", "right_col", (F.coalesce("c", F.lit(0)) / (F.col("a") + F.col("b") - F.coalesce("c", F.lit(0)))).alias("sim"))


def name_matrix(left: DataFrame, right: DataFrame) -> DataFrame:
    """Similarity of column names; left(col), right(col)."""
    names = left.select(F.col("col").alias("left_col")).crossJoin(right.select(F.col("col").alias("right_col")))
    return names.withColumn("sim", termsim(F.lower("left_col"), F.lower("right_col")))


def structure_matrix(left: DataFrame, right: DataFrame) -> DataFrame:
    """Equal type and near position: all the structure that flat tables have; left(at, col, kind), right(at, col, kind)."""
    a, b = (c.select(*(F.col(x).alias(f"{s}_{x}") for x in ("at", "col", "kind"))) for s, c in (("left", left), ("right", right)))
    near = 1 - F.abs(F.col("left_at") - F.col("right_at"))
    return a.crossJoin(b).select("left_col", "right_col", (0.5 * (F.col("left_kind") == F.col("right_kind")).cast("int") + 0.5 * near).alias("sim"))


def vertical_match(fields: DataFrame, threshold: float = 0.3) -> DataFrame:
    return assign(vertical_matrix(fields), threshold=threshold)


def aligned_blocking(r: DataFrame, s: DataFrame, block: list[str], rule) -> DataFrame:
    """Classical detection on aligned tables: pairs of one block that satisfy a rule over columns prefixed r_ and s_."""
    left = r.select(*(F.col(c).alias("r_" + c) for c in r.columns))
    right = s.select(*(F.col(c).alias("s_" + c) for c in s.columns))
    on = [F.col("r_" + c) == F.col("s_" + c) for c in block]
    return left.join(right, on).filter(rule)


def sorted_neighbourhood(both: DataFrame, key: str, window: int) -> DataFrame:
    """(rid, sid) of rows of different sides at most window - 1 places apart in key order; both(side, tid, key)."""
    w = Window.orderBy(key, "side", "tid")
    placed = both.withColumn("at", F.row_number().over(w))
    left = placed.filter("side = 0").select(F.col("tid").alias("rid"), F.explode(F.sequence(F.col("at") - (window - 1), F.col("at") + (window - 1))).alias("at"))
    return left.join(placed.filter("side = 1").select(F.col("tid").alias("sid"), "at"), "at").select("rid", "sid")


def random_pairs(fields: DataFrame, k: int, seed: int = 0) -> DataFrame:
    """k pairs of rows that have nothing to do with each other: the i-th of each side in a seeded order."""
    ids = fields.select("side", "tid").distinct().withColumn("o", F.md5(F.concat_ws(":", F.lit(seed), "side", "tid").cast("binary")))
    out = []
    for side, name in ((0, "rid"), (1, "sid")):
        first = ids.filter(F.col("side") == side).orderBy("o").limit(k)
        out.append(first.select(F.col("tid").alias(name), F.row_number().over(Window.orderBy("o")).alias("rank")))
    return out[0].join(out[1], "rank").select("rid", "sid", "rank")
