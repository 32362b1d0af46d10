"""Connected components of an edge table, by smallest neighbours and pointer jumping."""

from __future__ import annotations

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from rowbridge.llm.common import staged


def components(spark: SparkSession, edges: DataFrame, max_rounds: int = 100) -> DataFrame:
    """edges(a, b) to (v, comp), comp the smallest vertex reachable; vertices without edges do not appear.

    Each round a vertex takes the smallest label around it, then its label's label.  Rounds write their labels
    to the shared folder, so lineage stays short and a lost executor costs one round.
    """
    both = staged(spark, edges.select("a", "b").union(edges.select("b", "a")).toDF("x", "y").filter("x <> y").distinct(), "cc-edges", few_files=True)
    labels = staged(spark, both.groupBy("x").agg(F.least(F.col("x"), F.min("y")).alias("c")).withColumnRenamed("x", "v"), "cc-labels", few_files=True)
    for _ in range(max_rounds):
        near = both.join(labels.withColumnRenamed("v", "y"), "y").groupBy("x").agg(F.min("c").alias("m"))
        lower = labels.join(near, labels.v == near.x).select("v", F.least("c", "m").alias("n"), F.col("c").alias("old"))
        lower = staged(spark, lower, "cc-lower", few_files=True)
        jump = lower.select(F.col("v").alias("n"), F.col("n").alias("nn"))
        after = staged(spark, lower.join(jump, "n", "left").select("v", F.least("n", F.coalesce("nn", "n")).alias("c"), "old"), "cc-labels", few_files=True)
        if after.filter("c <> old").isEmpty():
            return after.select("v", F.col("c").alias("comp"))
        labels = after.select("v", "c")
    raise RuntimeError("components did not settle")
