"""The corpus pipeline: quality rules, toxicity, near duplicates, mixing, BPE.

Each stage takes (spark, docs, sf_dir) and returns a DataFrame; it is written as Parquet and read again as the next
one's docs.  All but the last keep the columns of documents.
"""

from __future__ import annotations

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from rowbridge.llm import bpe, mixing, partenum, quality, toxicity
from rowbridge.llm.common import small_batches, staged, table

COLUMNS = ["doc_id", "text", "lang", "source", "n_chars"]


def quality_stage(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """Keeps documents that the repetition rules keep."""
    small_batches(spark)
    return quality.repetition(docs.select(*COLUMNS)).filter("kept").select(*COLUMNS)


def toxicity_stage(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """Keeps documents that score under 0.5; the model learns from the labelled documents that have come so far."""
    model = toxicity.fit_toxicity(docs, table(spark, sf_dir, "labels").select("doc_id", "toxic"))
    return toxicity.score_toxicity(spark, docs.select(*COLUMNS), model).filter("score < 0.5").select(*COLUMNS)


def duplicates_stage(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """Keeps one document of each component of near duplicates, the one that names it; documents without a shingle stay."""
    small_batches(spark)
    groups = partenum.near_duplicates(spark, docs)
    names = F.col("doc_id").eqNullSafe(F.col("component_id"))
    of_id = staged(spark, groups.groupBy(F.col("doc_id").alias("_id")).agg(F.count("*").alias("n"), F.max(names).alias("stays")), "of-id")
    # A row that the bitmap does not mark has its id for itself and stays; the others' texts go to their ids.
    rows = partenum.marked(docs.select(*COLUMNS), of_id.filter("n > 1 OR NOT stays"))
    keep = of_id.filter("stays").select("_id")
    # Rows that repeat an id with the same text are copies of one another too.
    checked = rows.filter("_marked").select(*COLUMNS).join(keep, F.col("doc_id").eqNullSafe(F.col("_id")), "left_semi").dropDuplicates(["doc_id", "text"])
    return rows.filter("NOT _marked").select(*COLUMNS).unionByName(checked)


def mixing_stage(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """Repeats documents as often as the mix takes them; those it takes less than half of once are left out."""
    small_batches(spark)
    return mixing.repeated(mixing.mix(spark, docs.select(*COLUMNS)), COLUMNS)


def encoding_stage(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """Token ids of every document of the mix, with digests of the ids and of their decoding."""
    small_batches(spark)
    out = bpe.encoded(spark, docs.select("doc_id", "source", "text"), keep_ids=False)
    return out.select("doc_id", "source", "n_tokens", "ids_sha256", "decoded_sha256")


STAGES = [("quality_rules", quality_stage), ("toxicity", toxicity_stage), ("near_duplicates", duplicates_stage), ("mixing", mixing_stage), ("bpe", encoding_stage)]

#: The toxicity model and BPE have no SQL; tests compare the stages with brute force.
ORACLE_SQL = None


def run(spark: SparkSession, sf_dir: str) -> DataFrame:
    docs = table(spark, sf_dir, "documents")
    for number, (name, stage) in enumerate(STAGES):
        docs = stage(spark, docs, sf_dir)
        if number < len(STAGES) - 1:
            docs = staged(spark, docs, f"pipeline-{name}")
    return docs
