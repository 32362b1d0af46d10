"""Mixing sources to target weights: capped water-filling and seeded repetitions.

Each source's target is its weighted share of the wanted size, but at most max_epochs times its own size; what
a clamped source leaves goes to the others by weight.  With the sources sorted by cap over weight, the clamped
ones are a prefix, so the level is found with running sums instead of rounds.

Each document is taken floor(target / source size) times; the rest of the target is filled in a seeded order of
documents, the last one in part.  The order is found in two steps, sums of hash slices first, so that no
source is ever sorted by one task.

Defined cases: a null or blank text has size 0 and is taken 0 times; a null source is a source, ranked last;
null ids are allowed; repeated rows are separate documents, each with its own share (which of two equal rows
is the one taken in part is open, the results are the same rows); an empty table gives no rows; further
columns are kept.
"""

from __future__ import annotations

from pyspark.sql import Column, DataFrame, SparkSession, Window
from pyspark.sql import functions as F

from rowbridge.llm.common import WORD, md5_fraction, staged, table


def word_count(text: str) -> Column:
    return F.coalesce(F.regexp_count(F.col(text), F.lit(WORD)), F.lit(0)).cast("long")


def source_targets(sizes: DataFrame, cycle: tuple[int, ...] = (1, 2, 3), share: float = 1.0, max_epochs: int = 3) -> DataFrame:
    """sizes(source, source_size) to source, source_size, target.  One row a source: the windows run over sources only."""
    rank = Window.orderBy(F.col("source").asc_nulls_last())
    k = (F.row_number().over(rank) - 1) % len(cycle)
    weigh = F.element_at(F.array(*map(F.lit, cycle)), (k + 1).cast("int"))
    w = sizes.withColumn("w", weigh.cast("long")).withColumn("cap", F.col("source_size") * max_epochs)
    order = Window.orderBy(F.col("cap") / F.col("w"), F.col("source").asc_nulls_last())
    before, everything = order.rowsBetween(Window.unboundedPreceding, -1), Window.partitionBy()
    wanted = F.sum("source_size").over(everything)
    wanted = wanted if share == 1.0 else wanted * share
    w = w.withColumn("left", wanted - F.coalesce(F.sum("cap").over(before), F.lit(0))).withColumn("w_left", F.sum("w").over(everything) - F.coalesce(F.sum("w").over(before), F.lit(0)))
    # The first source whose cap the level does not reach sets the level; all before it are clamped.
    level = F.min(F.when(F.col("left") * F.col("w") <= F.col("cap") * F.col("w_left"), F.struct(F.col("cap") / F.col("w"), F.col("left"), F.col("w_left")))).over(everything)
    w = w.withColumn("level", level)
    free = F.col("level").isNotNull() & (F.col("cap") * F.col("level.w_left") > F.col("level.left") * F.col("w"))
    return w.select("source", "source_size", F.when(free, F.col("level.left") * F.col("w") / F.col("level.w_left")).otherwise(F.col("cap").cast("double")).alias("target"))


def mix(spark: SparkSession, docs: DataFrame, doc_id: str = "doc_id", source: str = "source", text: str = "text", cycle: tuple[int, ...] = (1, 2, 3), share: float = 1.0, max_epochs: int = 3, seed: int = 17, slices: int = 4096) -> DataFrame:
    """docs with size, source_size, target, whole (repetitions of the whole document), part (words of a last, partial one) and taken."""
    sized = docs.withColumn("size", word_count(text)).withColumn("_h", md5_fraction(seed, doc_id)).withColumn("_slice", F.shiftright(F.col("_h"), 60 - (slices - 1).bit_length()))
    # (source, slice) sums are bounded by sources times slices, whatever the number of documents.
    sums = staged(spark, sized.groupBy(F.col(source).alias("source"), "_slice").agg(F.sum("size").alias("n")), "mix-slices")
    goals = source_targets(sums.groupBy("source").agg(F.sum("n").alias("source_size")), cycle, share, max_epochs)
    goals = goals.withColumn("whole", F.when(F.col("source_size") > 0, F.floor(F.col("target") / F.col("source_size"))).otherwise(0).cast("long")).withColumn("rest", F.round(F.col("target") - F.col("whole") * F.col("source_size")).cast("long"))
    before = Window.partitionBy("source").orderBy("_slice").rowsBetween(Window.unboundedPreceding, -1)
    goals = goals.withColumnRenamed("source", "_s")
    room = sums.withColumn("start", F.coalesce(F.sum("n").over(before), F.lit(0))).join(goals, F.col("source").eqNullSafe(F.col("_s")))
    room = staged(spark, room.select("_s", F.col("_slice").alias("_k"), "source_size", "target", "whole", F.greatest(F.lit(0), F.least("n", F.col("rest") - F.col("start"))).alias("room"), F.col("n").alias("slice_size")), "mix-room")
    joined = sized.join(room, F.col(source).eqNullSafe(F.col("_s")) & (F.col("_slice") == F.col("_k")))
    # Only the slice that the target cuts needs an order; all others are taken whole or not at all.
    cut = F.when((F.col("room") > 0) & (F.col("room") < F.col("slice_size")), F.struct("_s", "_k"))
    inside = joined.filter(cut.isNotNull())
    run = Window.partitionBy("_s", "_k").orderBy("_h", doc_id, "size").rowsBetween(Window.unboundedPreceding, -1)
    inside = inside.withColumn("part", F.greatest(F.lit(0), F.least(F.col("size"), F.col("room") - F.coalesce(F.sum("size").over(run), F.lit(0)))))
    outside = joined.filter(cut.isNull()).withColumn("part", F.when(F.col("room") > 0, F.col("size")).otherwise(F.lit(0)))
    both = outside.unionByName(inside)
    return both.withColumn("part", F.col("part").cast("long")).withColumn("taken", F.col("whole") * F.col("size") + F.col("part")).drop("_h", "_slice", "_s", "_k", "room", "slice_size")


def repeated(mixed: DataFrame, columns: list[str]) -> DataFrame:
    """The mix as rows: each document as often as its whole repetitions, once more where half of it or more is taken."""
    times = (F.col("whole") + F.when((F.col("part") > 0) & (F.col("part") * 2 >= F.col("size")), 1).otherwise(0)).cast("int")
    return mixed.withColumn("_n", times).filter("_n > 0 AND size > 0").withColumn("_i", F.explode(F.sequence(F.lit(1), F.col("_n")))).select(*columns)


def op2_mixing(spark: SparkSession, sf_dir: str) -> DataFrame:
    docs = table(spark, sf_dir, "documents").select("doc_id", "source", "text")
    return mix(spark, docs).select("doc_id", "size", "source_size", "target", "taken")


OP2_SQL = r"""
WITH d AS (
  SELECT doc_id, source, coalesce(len(regexp_extract_all(text, '[^\x20\x09-\x0D]+')), 0)::BIGINT AS size,
         ('0x' || left(md5('17:' || coalesce(doc_id::VARCHAR, 'null')), 15))::BIGINT AS h
  FROM documents),
s AS (SELECT source, sum(size)::BIGINT AS source_size FROM d GROUP BY source),
w AS (SELECT *, (1 + (row_number() OVER (ORDER BY source NULLS LAST) - 1) % 3)::BIGINT AS w, source_size * 3 AS cap FROM s),
l AS (SELECT *, (sum(source_size) OVER () - coalesce(sum(cap) OVER o, 0))::BIGINT AS room, (sum(w) OVER () - coalesce(sum(w) OVER o, 0))::BIGINT AS w_left
      FROM w WINDOW o AS (ORDER BY cap / w, source NULLS LAST ROWS BETWEEN UNBOUNDED PRECEDING AND 1 PRECEDING)),
v AS (SELECT room AS lr, w_left AS lw FROM l WHERE room * w <= cap * w_left ORDER BY cap / w, room, w_left LIMIT 1),
t AS (SELECT source, source_size, CASE WHEN cap * lw > lr * w THEN (lr * w) / lw ELSE cap::DOUBLE END AS target FROM l, v),
g AS (SELECT *, CASE WHEN source_size > 0 THEN floor(target / source_size) ELSE 0 END::BIGINT AS whole FROM t),
r AS (SELECT *, round(target - whole * source_size)::BIGINT AS rest FROM g),
x AS (SELECT d.*, r.source_size, r.target, r.whole, r.rest,
        coalesce(sum(size) OVER (PARTITION BY d.source ORDER BY h, doc_id, size ROWS BETWEEN UNBOUNDED PRECEDING AND 1 PRECEDING), 0)::BIGINT AS before
      FROM d JOIN r ON d.source IS NOT DISTINCT FROM r.source)
SELECT doc_id, size, source_size, target::DOUBLE AS target, (whole * size + greatest(0, least(size, rest - before)))::BIGINT AS taken FROM x
"""
