"""Toxicity: a linear classifier on character n-grams whose features are scaled by naive Bayes log-count ratios.

The labelled training rows are those whose crc32 of the id is not 0 modulo 5.  The fit uses at most
max_per_class of them for each class (documented bound; chosen by md5 order of the id), gathered as hashed
n-gram lists, with balanced classes; a quarter of the log odds of the classes over all training rows is then added
to the intercept, so that a text without evidence is clean but rare toxic words still decide.  Every whole text is scored.

Defined cases: a null or blank text has no features and gets the score of the intercept; documents whose label
is null or missing are scored only; a document labelled twice counts twice; with no training row of one class
every score is the (smoothed) share of toxic rows; an empty table gives no rows; further columns are kept out
of the score.
"""

from __future__ import annotations

import math

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from rowbridge.llm.common import crc_mod, table
from rowbridge.llm.ngrams import char_ngrams, row_sums, sigmoid

SIZES, BITS = (3, 4, 5), 18


def training_sample(docs: DataFrame, labels: DataFrame, label: str, max_per_class: int, classes: list[int]) -> DataFrame:
    """At most max_per_class labelled documents a class as (y, text); only ids and labels are ranked."""
    picked = None
    for c in classes:
        one = labels.filter(F.col(label) == c).select("doc_id", F.col(label).cast("int").alias("y")).orderBy(F.md5(F.col("doc_id").cast("string").cast("binary")), "doc_id").limit(max_per_class)
        picked = one if picked is None else picked.unionByName(one)
    return docs.select("doc_id", "text").join(F.broadcast(picked), "doc_id").select("doc_id", "y", "text")


def gathered(sample: DataFrame, sizes: tuple[int, ...], bits: int) -> tuple[np.ndarray, np.ndarray, np.ndarray]:
    """y, run starts and feature numbers of a bounded sample, in order of the ids, on the driver."""

    def extract(batches):
        for b in batches:
            texts = b.column("text").to_pylist()
            yield pa.RecordBatch.from_arrays([b.column("doc_id").cast(pa.int64()), b.column("y").cast(pa.int32()), pa.array([char_ngrams(t, sizes, bits).tobytes() for t in texts], pa.binary())], names=["doc_id", "y", "f"])

    found = sample.mapInArrow(extract, "doc_id long, y int, f binary").toArrow().sort_by([("doc_id", "ascending"), ("y", "ascending")])
    lists = [np.frombuffer(f.as_buffer(), np.uint32).astype(np.int32) for f in found.column("f")]
    return found.column("y").to_numpy().astype(float), np.cumsum([0, *map(len, lists)]), np.concatenate([np.zeros(0, np.int32), *lists])


def fit_nb_linear(y: np.ndarray, starts: np.ndarray, flat: np.ndarray, bits: int, steps: int = 60, reg: float = 1e-2, rate: float = 0.01) -> tuple[np.ndarray, float]:
    """Weights already multiplied by the log-count ratios, and the intercept at balanced classes."""
    size, lengths = 1 << bits, np.diff(starts)
    of_toxic = np.repeat(y.astype(np.float32), lengths)
    # Shares of documents that have a feature, as features are present or absent.
    toxic, clean = y.sum(), len(y) - y.sum()
    ratio = np.log((np.bincount(flat, of_toxic, size) + 1) / (toxic + 2)) - np.log((np.bincount(flat, 1 - of_toxic, size) + 1) / (clean + 2))
    scaled = ratio.astype(np.float32)[flat]
    balance = np.where(y == 1, 0.5 / y.mean(), 0.5 / (1 - y.mean())) / len(y)
    w, m, v, bias = np.zeros(size), np.zeros(size), np.zeros(size), 0.0
    for step in range(1, steps + 1):
        error = (sigmoid(row_sums(scaled * w.astype(np.float32)[flat], starts) + bias) - y) * balance
        grad = np.bincount(flat, np.repeat(error.astype(np.float32), lengths) * scaled, size) + reg * w
        m, v = 0.9 * m + 0.1 * grad, 0.999 * v + 0.001 * grad * grad
        w -= rate * (m / (1 - 0.9**step)) / (np.sqrt(v / (1 - 0.999**step)) + 1e-6)
        bias -= 0.1 * error.sum()
    return w * ratio, bias


def fit_toxicity(docs: DataFrame, labels: DataFrame, max_per_class: int = 1000, sizes: tuple[int, ...] = SIZES, bits: int = BITS) -> tuple[np.ndarray, float]:
    train = labels.filter("toxic IS NOT NULL AND doc_id IS NOT NULL").filter(crc_mod("doc_id", 5) != 0)
    counts = {r.toxic: r["count"] for r in train.groupBy("toxic").count().collect()}
    toxic, clean = counts.get(1, 0), counts.get(0, 0)
    prior = math.log((toxic + 1) / (clean + 1))
    y, starts, flat = gathered(training_sample(docs, train, "toxic", max_per_class, [0, 1]), sizes, bits)
    if not len(flat) or y.min() == y.max():
        return np.zeros(1 << bits), prior
    weights, bias = fit_nb_linear(y, starts, flat, bits)
    # Balanced classes were fitted; a part of the prior is put back, so that a text without evidence is clean.
    return weights, bias + min(0.0, prior) / 4


def score_toxicity(spark: SparkSession, docs: DataFrame, model: tuple[np.ndarray, float], sizes: tuple[int, ...] = SIZES, bits: int = BITS) -> DataFrame:
    """docs with a column score, in place of one of that name; the model is 2**bits numbers, whatever the data."""
    docs = docs.drop("score")
    shared = spark.sparkContext.broadcast((model[0].astype(np.float32), model[1]))
    schema = docs.withColumn("score", F.lit(0.0)).schema

    def score(batches):
        weights, bias = shared.value
        for b in batches:
            z = [float(weights[char_ngrams(t, sizes, bits)].sum(dtype=np.float64)) + bias for t in b.column("text").to_pylist()]
            yield pa.RecordBatch.from_arrays([*b.columns, pa.array(sigmoid(np.array(z)), pa.float64())], names=[*b.schema.names, "score"])

    return docs.mapInArrow(score, schema)


def op5_toxicity(spark: SparkSession, sf_dir: str) -> DataFrame:
    docs = table(spark, sf_dir, "documents").select("doc_id", "text")
    model = fit_toxicity(docs, table(spark, sf_dir, "labels").select("doc_id", "toxic"))
    scored = score_toxicity(spark, docs, model)
    return scored.select("doc_id", F.coalesce(crc_mod("doc_id", 5) == 0, F.lit(False)).alias("held_out"), "score", (F.col("score") >= 0.5).cast("int").alias("predicted"))
