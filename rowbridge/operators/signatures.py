"""Pairs that reach a similarity, by sets of shared tokens instead of single ones.

A row's tokens are ordered by their pair work.  A pair's first shared tokens in this order are a set that both its rows
hold.  Starting from single tokens, a set that many rows of both tables are expected to hold is taken on by each later
token of the row with which the pair can still reach the goal; a set that few rows hold is a signature, and rows of equal
signatures are met.  A set that reaches the goal without any later token is met as it is, too.  Which sets are taken on
depends on numbers of rows only, which both tables see alike, so no pair that reaches the goal is lost; the bounds are
those of the search: weights times the other side's largest ones, and products of norms.
"""

from __future__ import annotations

import math
from collections.abc import Iterator

import numpy as np
import pyarrow as pa
from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

#: Logarithms of numbers of rows are whole sixteenths, so that all machines add them up alike.
PARTS = 16
#: Rows of a side that may be expected to hold a signature, as a logarithm: four.
FEW = 2 * PARTS
#: Signatures of a row that an estimate counts at most, and rows it looks at: one in so many.
COUNTED, EVERY = 5000, 64
#: Signatures that are written at once.
CHUNK = 20_000
SLACK = 1e-8


def logged(n: Column) -> Column:
    return F.floor(F.log2(n.cast("double")) * PARTS).cast("int")


def row_vectors(post: DataFrame, by: list[str]) -> DataFrame:
    """(*by, side, tid, u, norm, and lists work, hash, w, reach, few0, few1): a row's tokens in the order of their pair work."""
    other_df = F.round(F.col("work") / F.col("own"))
    df0, df1 = F.when(F.col("side") == 0, F.col("own")).otherwise(other_df), F.when(F.col("side") == 0, other_df).otherwise(F.col("own"))
    one = F.struct("work", F.xxhash64("token").alias("hash"), "w", (F.col("w") * F.col("other")).alias("reach"), logged(df0).alias("few0"), logged(df1).alias("few1"))
    rows = post.groupBy(*by, "side", "tid").agg(F.sort_array(F.collect_list(one)).alias("v"), F.sum(F.col("w") * F.col("other")).alias("u"), F.sqrt(F.sum(F.col("w") * F.col("w"))).alias("norm"))
    return rows.select(*by, "side", "tid", "u", "norm", *(F.col(f"v.{c}").alias(c) for c in ("work", "hash", "w", "reach", "few0", "few1")))


def sets_of(work, tokens, w, reach, few0, few1, goal: float, most: float, n0: int, n1: int, low: float, high: float, limit: float) -> list[tuple]:
    """(key, weights, reach of later tokens, norm of later tokens) of a row's signatures; low and high bound the pair work of the first token."""
    size = len(work)
    later, square = [0.0] * (size + 1), [0.0] * (size + 1)
    for i in range(size - 1, -1, -1):
        later[i], square[i] = later[i + 1] + reach[i], square[i + 1] + w[i] * w[i]
    goal -= SLACK
    out: list[tuple] = []
    # (next place, reach and squared weights so far, logarithms of the rows expected, key, weights)
    open_ = [(0, 0.0, 0.0, 0, 0, 0, ())]
    while open_ and len(out) < limit:
        at, got, squared, s0, s1, key, weights = open_.pop()
        for i in range(at, size):
            if got + later[i] < goal or math.sqrt(squared + square[i]) * most < goal:
                break
            if not weights:
                if work[i] < low:
                    continue
                if work[i] >= high:
                    break
            t0, t1 = (s0 + few0[i] - n0, s1 + few1[i] - n1) if weights else (few0[i], few1[i])
            name, held = ((key ^ tokens[i]) * 0x9E3779B97F4A7C15 + 0x632BE59BD9B4E019 & 0xFFFFFFFFFFFFFFFF), (*weights, w[i])
            if t0 <= FEW or t1 <= FEW:
                out.append((name, held, later[i + 1], math.sqrt(square[i + 1])))
                continue
            reached, sum_ = got + reach[i], squared + w[i] * w[i]
            if reached >= goal and math.sqrt(sum_) * most >= goal:
                out.append((name ^ 0x5555555555555555, held, 0.0, 0.0))
            open_.append((i + 1, reached, sum_, t0, t1, name, held))
    return out


def signatures(rows: DataFrame, by: list[str], low: float, high: float, count: bool = False) -> DataFrame:
    """(*by, side, tid, kth, key, ws, u, rest) of rows with kth, most, n0 and n1; with count only n, the number of signatures of every row, at most COUNTED."""
    lists, kept = ["work", "hash", "w", "reach", "few0", "few1"], [*by, "side", "tid", "kth"]
    fields = {f.name: f for f in rows.schema.fields}
    ddl = "n long" if count else ", ".join(f"`{c}` {fields[c].dataType.simpleString()}" for c in kept) + ", key long, ws array<double>, u double, rest double"

    def written(batch: pa.RecordBatch, at: list, keys: list, ws: list, u: list, rest: list) -> pa.RecordBatch:
        own = [batch.column(c).take(pa.array(at, pa.int64())) for c in kept]
        key = pa.array(np.array(keys, dtype=np.uint64).view(np.int64))
        return pa.RecordBatch.from_arrays([*own, key, pa.array(ws, pa.list_(pa.float64())), pa.array(u, pa.float64()), pa.array(rest, pa.float64())], [*kept, "key", "ws", "u", "rest"])

    def found(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in batches:
            cols = {c: batch.column(c) for c in [*lists, "kth", "most", "n0", "n1"]}
            goal, most, n0, n1 = (cols[c].to_pylist() for c in ("kth", "most", "n0", "n1"))
            numbers, (at, keys, ws, u, rest) = [], ([], [], [], [], [])
            for i in range(batch.num_rows):
                got = sets_of(*(cols[c][i].as_py() for c in lists), goal[i], most[i], n0[i], n1[i], low, high, COUNTED if count else math.inf)
                if count:
                    numbers.append(len(got))
                    continue
                for key, held, more, norm in got:
                    at.append(i), keys.append(key), ws.append(held), u.append(more), rest.append(norm)
                if len(at) >= CHUNK:
                    yield written(batch, at, keys, ws, u, rest)
                    at, keys, ws, u, rest = [], [], [], [], []
            if count:
                yield pa.RecordBatch.from_arrays([pa.array(numbers, pa.int64())], ["n"])
            elif at:
                yield written(batch, at, keys, ws, u, rest)

    return rows.mapInArrow(found, ddl)


def expected(rows: DataFrame, by: list[str], low: float, high: float) -> int:
    """About how many signatures the rows have, from one row in EVERY: tells which way to go, and no more."""
    few = rows.filter(F.pmod(F.xxhash64("tid", F.lit("few")), F.lit(EVERY)) == 0)
    return EVERY * (signatures(few, by, low, high, True).agg(F.sum("n").alias("n")).first().n or 0)


def met_by_signature(found: DataFrame, by: list[str]) -> DataFrame:
    """(*by, rid, sid, now, reach) of rows with a common signature: products so far, and with the bounds for the rest, which reach kth."""
    left = found.filter("side = 0").select(*by, "key", "kth", F.col("tid").alias("rid"), F.col("ws").alias("r_ws"), F.col("u").alias("r_u"), F.col("rest").alias("r_rest"))
    right = found.filter("side = 1").select(*by, "key", F.col("tid").alias("sid"), F.col("ws").alias("s_ws"), F.col("u").alias("s_u"), F.col("rest").alias("s_rest"))
    now = F.aggregate(F.zip_with("r_ws", "s_ws", lambda a, b: a * b), F.lit(0.0), lambda s, x: s + x)
    met = left.join(right, [*by, "key"]).withColumn("now", now).withColumn("reach", F.col("now") + F.least("r_u", "s_u", F.col("r_rest") * F.col("s_rest")))
    # A pair meets by each set of first tokens that its rows take on; that of its first shared ones bounds it, so the largest does.
    return met.filter(F.col("reach") >= F.col("kth") - SLACK).groupBy(*by, "rid", "sid").agg(F.max("now").alias("now"), F.max("reach").alias("reach"))
