"""Soft TF-IDF similarity of fields, by pair and averaged over pairs.

Only the rows of the few chosen pairs enter: their fields come through a semi-join, the field statistics are those of the
whole tables, cut down to the tokens that occur in the chosen rows.
"""

from __future__ import annotations

from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from rowbridge.functions.text import WORD, TokenProfile, close_term
from rowbridge.operators.tokens import field_tokens
from rowbridge.operators.weights import copies_of, counted, raw_weight


def field_postings(fields: DataFrame, pairs: DataFrame, profile: TokenProfile | tuple[TokenProfile, TokenProfile] = WORD, scope: str = "fields_of_side", by: list[str] = []) -> DataFrame:  # noqa: B006
    """(*by, side, tid, col, token, w) of the rows in pairs, weights by the whole tables' fields.

    scope: fields_of_side (a table's fields together), column (each column by itself) or row (rows as documents).
    """
    left_p, right_p = profile if isinstance(profile, tuple) else (profile, profile)
    more = [*by, *copies_of(fields)]
    tokens = field_tokens(fields.filter("side = 0"), left_p, more).unionByName(field_tokens(fields.filter("side = 1"), right_p, more)) if left_p != right_p else field_tokens(fields, left_p, more)
    keys = [*by, "side", *(["col"] if scope == "column" else [])]
    unit = ["tid"] if scope == "row" else ["tid", "col"]
    unit = [*(c for c in unit if c not in keys), *copies_of(fields)]
    docs = tokens.select(*keys, *unit, "token").distinct()
    sizes = docs.select(*keys, *unit).distinct().groupBy(*keys).agg(counted(fields).alias("n"))
    ids = pairs.select(*by, F.lit(0).alias("side"), F.col("rid").alias("tid")).union(pairs.select(*by, F.lit(1).alias("side"), F.col("sid").alias("tid"))).distinct()
    mine = tokens.join(ids, [*by, "side", "tid"], "left_semi")
    words = docs.join(mine.select(*keys, "token").distinct(), [*keys, "token"], "left_semi").groupBy(*keys, "token").agg(counted(fields).alias("df"))
    raw = mine.join(words, [*keys, "token"]).join(F.broadcast(sizes), keys).withColumn("w", raw_weight(F.col("tf"), F.col("df"), F.col("n")))
    norm = raw.groupBy(*by, "side", "tid", "col").agg(F.sqrt(F.sum(F.col("w") * F.col("w"))).alias("norm"))
    return raw.join(norm, [*by, "side", "tid", "col"]).select(*by, "side", "tid", "col", "token", (F.col("w") / F.col("norm")).alias("w"))


def token_pairs(post: DataFrame, pairs: DataFrame, theta: float | None, by: list[str] = [], known: DataFrame | None = None) -> DataFrame:  # noqa: B006
    """Tokens of both fields of a cell whose termsim exceeds theta (None: equal tokens); known limits the cells."""
    left = post.filter("side = 0").select(*by, F.col("tid").alias("rid"), F.col("col").alias("left_col"), F.col("token").alias("ta"), F.col("w").alias("wa"))
    right = post.filter("side = 1").select(*by, F.col("tid").alias("sid"), F.col("col").alias("right_col"), F.col("token").alias("tb"), F.col("w").alias("wb"))
    met = pairs.select(*by, "rid", "sid").join(left, [*by, "rid"])
    on = [*by, "sid"]
    if known is not None:
        met, on = met.join(F.broadcast(known.select(*by, "left_col", "right_col")), [*by, "left_col"]), [*on, "right_col"]
    if theta is None:
        return met.withColumn("tb", F.col("ta")).join(right, [*on, "tb"]).withColumn("ts", F.lit(1.0))
    return met.join(right, on).withColumn("ts", close_term(F.col("ta"), F.col("tb"), theta)).filter("ts IS NOT NULL")


def close_terms(close: DataFrame, by: list[str] = []) -> DataFrame:  # noqa: B006
    """The left field's terms that have a similar enough term in the right field."""
    return close.select(*by, "rid", "sid", "left_col", "right_col", "ta").distinct()


def one_way(close: DataFrame, source: str, by: list[str]) -> DataFrame:
    """Sum over the source side's terms, each with its closest partner: highest termsim, then smallest token."""
    a, b = ("a", "b") if source == "left" else ("b", "a")
    cell = [*by, "rid", "sid", "left_col", "right_col"]
    best = close.groupBy(*cell, f"t{a}").agg(F.min(F.struct((-F.col("ts")).alias("ts"), F.col(f"t{b}").alias("t"), F.col(f"w{b}").alias("w"), F.col(f"w{a}").alias("own"))).alias("p"))
    return best.groupBy(*cell).agg(F.sum(-F.col("p.ts") * F.col("p.w") * F.col("p.own")).alias("fieldsim"))


def fieldsim(close: DataFrame, direction: str = "max", by: list[str] = []) -> DataFrame:  # noqa: B006
    """(*by, rid, sid, left_col, right_col, fieldsim) of the cells that are not 0."""
    if direction in ("left", "right"):
        return one_way(close, direction, by)
    cell = [*by, "rid", "sid", "left_col", "right_col"]
    both = one_way(close, "left", by).unionByName(one_way(close, "right", by))
    return both.groupBy(*cell).agg((F.max("fieldsim") if direction == "max" else F.sum("fieldsim") / 2).alias("fieldsim"))


def full_grid(cells: DataFrame, pairs: DataFrame, left_cols: DataFrame, right_cols: DataFrame, by: list[str] = []) -> DataFrame:  # noqa: B006
    """Every cell of every pair, 0 where nothing is similar; left_cols(left_col), right_cols(right_col) are a table's columns."""
    grid = pairs.select(*by, "rid", "sid")
    grid = (grid.join(F.broadcast(left_cols), by) if by else grid.crossJoin(F.broadcast(left_cols)))
    grid = (grid.join(F.broadcast(right_cols), by) if by else grid.crossJoin(F.broadcast(right_cols)))
    key = [*by, "rid", "sid", "left_col", "right_col"]
    return grid.join(cells, key, "left").select(*key, F.coalesce("fieldsim", F.lit(0.0)).alias("fieldsim"))


def columns_of(fields: DataFrame, by: list[str] = []) -> tuple[DataFrame, DataFrame]:  # noqa: B006
    left = fields.filter("side = 0").select(*by, F.col("col").alias("left_col")).distinct()
    right = fields.filter("side = 1").select(*by, F.col("col").alias("right_col")).distinct()
    return left, right


def mean_matrix(cells: DataFrame, pairs: DataFrame, left_cols: DataFrame, right_cols: DataFrame, by: list[str] = []) -> DataFrame:  # noqa: B006
    """(*by, left_col, right_col, sim, support): mean over all pairs, zeros included."""
    k = pairs.groupBy(*by).agg(F.count("*").alias("k")) if by else pairs.agg(F.count("*").alias("k"))
    grid = left_cols.join(right_cols, by) if by else left_cols.crossJoin(right_cols)
    sums = cells.groupBy(*by, "left_col", "right_col").agg(F.sum("fieldsim").alias("s"), F.count_if(F.col("fieldsim") > 0).alias("support"))
    out = grid.join(sums, [*by, "left_col", "right_col"], "left")
    out = out.join(F.broadcast(k), by) if by else out.crossJoin(F.broadcast(k))
    return out.select(*by, "left_col", "right_col", F.when(F.col("k") > 0, F.coalesce("s", F.lit(0.0)) / F.col("k")).otherwise(0.0).alias("sim"), F.coalesce("support", F.lit(0)).cast("long").alias("support"))


def matrix_wide(matrix: DataFrame, columns: list[str] | None = None) -> DataFrame:
    """Right columns as rows, left columns across."""
    pivoted = matrix.groupBy("right_col").pivot("left_col", columns) if columns else matrix.groupBy("right_col").pivot("left_col")
    return pivoted.agg(F.first("sim"))


def threshold_matrix(matrix: DataFrame, t: float) -> DataFrame:
    return matrix.withColumn("sim", F.when(F.col("sim") < t, 0.0).otherwise(F.col("sim")))
