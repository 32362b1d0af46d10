"""Quality by ordinal cumulative-link regression.

P(grade <= k) = sigmoid(t_k - w.x) with one weight vector over hashed character n-grams and ordered thresholds
t_1 < t_2 < ...; ordering is kept by fitting the first threshold and the logarithms of the gaps.  From the model
come the expected grade and the probability of the best grades.

Grades here: 0 for quality 0, 1 for quality 1 with toxic 1, 2 for quality 1 otherwise.

The fit uses at most max_per_class training rows a grade (documented bound), the shares of all training rows
being put back by weights.  Defined cases: null or blank texts have no features; null labels or ids are not
learned from; grades that do not occur get no probability beyond the prior; an empty table gives no rows.
"""

from __future__ import annotations

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from rowbridge.llm.common import crc_mod, table
from rowbridge.llm.ngrams import char_ngrams, row_sums, sigmoid
from rowbridge.llm.toxicity import gathered, training_sample

SIZES, BITS, GRADES = (2, 3), 18, 3


def graded(labels: DataFrame) -> DataFrame:
    grade = F.when(F.col("quality") == 0, 0).when(F.col("toxic") == 1, 1).when(F.col("quality") == 1, 2)
    return labels.select("doc_id", grade.alias("grade")).filter("grade IS NOT NULL AND doc_id IS NOT NULL")


def cut_points(free: np.ndarray) -> np.ndarray:
    return free[0] + np.concatenate([[0.0], np.cumsum(np.exp(free[1:]))])


def probabilities(z: np.ndarray, cuts: np.ndarray) -> np.ndarray:
    """A row of grade probabilities for each z."""
    below = np.concatenate([np.zeros((len(z), 1)), sigmoid(cuts[None, :] - z[:, None]), np.ones((len(z), 1))], axis=1)
    return np.diff(below, axis=1)


def fit_ordinal(y: np.ndarray, starts: np.ndarray, flat: np.ndarray, weight: np.ndarray, bits: int, grades: int, steps: int = 80, reg: float = 1e-4, rate: float = 0.02) -> tuple[np.ndarray, np.ndarray]:
    size, lengths, y = 1 << bits, np.diff(starts), y.astype(int)
    scale = 1 / np.sqrt(np.maximum(lengths, 1))
    w, m, v = np.zeros(size), np.zeros(size), np.zeros(size)
    free = np.zeros(grades - 1)
    fm, fv = np.zeros_like(free), np.zeros_like(free)
    for step in range(1, steps + 1):
        z, cuts = row_sums(w.astype(np.float32)[flat], starts) * scale, cut_points(free)
        low = np.where(y == 0, 0.0, sigmoid(cuts[np.maximum(y - 1, 0)] - z))
        high = np.where(y == grades - 1, 1.0, sigmoid(cuts[np.minimum(y, grades - 2)] - z))
        mass = np.maximum(high - low, 1e-9)
        # d(-log mass): each sigmoid's slope is s(1-s).
        d_low, d_high = low * (1 - low) / mass * weight, high * (1 - high) / mass * weight
        grad = np.bincount(flat, np.repeat(((d_high - d_low) * scale).astype(np.float32), lengths), size) + reg * w
        at_cut = np.bincount(np.maximum(y - 1, 0), np.where(y > 0, d_low, 0), grades - 1)[: grades - 1] - np.bincount(np.minimum(y, grades - 2), np.where(y < grades - 1, d_high, 0), grades - 1)[: grades - 1]
        tail = np.cumsum(at_cut[::-1])[::-1]
        free_grad = np.concatenate([[tail[0]], tail[1:] * np.exp(free[1:])])
        m, v = 0.9 * m + 0.1 * grad, 0.999 * v + 0.001 * grad * grad
        fm, fv = 0.9 * fm + 0.1 * free_grad, 0.999 * fv + 0.001 * free_grad**2
        w -= rate * (m / (1 - 0.9**step)) / (np.sqrt(v / (1 - 0.999**step)) + 1e-8)
        free -= 0.1 * (fm / (1 - 0.9**step)) / (np.sqrt(fv / (1 - 0.999**step)) + 1e-8)
    return w, cut_points(free)


def fit_quality(docs: DataFrame, labels: DataFrame, max_per_class: int = 1000, sizes: tuple[int, ...] = SIZES, bits: int = BITS) -> tuple[np.ndarray, np.ndarray]:
    train = graded(labels).filter(crc_mod("doc_id", 5) != 0)
    counts = {r.grade: r["count"] for r in train.groupBy("grade").count().collect()}
    y, starts, flat = gathered(training_sample(docs, train, "grade", max_per_class, list(range(GRADES))), sizes, bits)
    if not len(flat):
        return np.zeros(1 << bits), np.linspace(-1, 1, GRADES - 1)
    held = np.bincount(y.astype(int), minlength=GRADES)
    # Square-root shares: rare grades keep a say, common ones their lead.
    share = np.sqrt([counts.get(g, 0) for g in range(GRADES)])
    weight = (share / share.sum() / np.maximum(held, 1))[y.astype(int)]
    return fit_ordinal(y, starts, flat, weight, bits, GRADES)


def score_quality(spark: SparkSession, docs: DataFrame, model: tuple[np.ndarray, np.ndarray], tail_from: int = 1, sizes: tuple[int, ...] = SIZES, bits: int = BITS) -> DataFrame:
    """docs with expected_grade and tail_probability, P(grade >= tail_from), in place of columns of these names."""
    docs = docs.drop("expected_grade", "tail_probability")
    shared = spark.sparkContext.broadcast((model[0].astype(np.float32), model[1]))
    schema = docs.withColumn("expected_grade", F.lit(0.0)).withColumn("tail_probability", F.lit(0.0)).schema

    def score(batches):
        w, cuts = shared.value
        for b in batches:
            z = []
            for t in b.column("text").to_pylist():
                f = char_ngrams(t, sizes, bits)
                z.append(float(w[f].sum(dtype=np.float64)) / max(len(f), 1) ** 0.5)
            p = probabilities(np.array(z, float), cuts)
            yield pa.RecordBatch.from_arrays([*b.columns, pa.array(p @ np.arange(p.shape[1]), pa.float64()), pa.array(p[:, tail_from:].sum(axis=1), pa.float64())], names=[*b.schema.names, "expected_grade", "tail_probability"])

    return docs.mapInArrow(score, schema)


def op9_ordinal(spark: SparkSession, sf_dir: str) -> DataFrame:
    docs = table(spark, sf_dir, "documents").select("doc_id", "text")
    model = fit_quality(docs, table(spark, sf_dir, "labels").select("doc_id", "quality", "toxic"))
    scored = score_quality(spark, docs, model)
    return scored.select("doc_id", F.coalesce(crc_mod("doc_id", 5) == 0, F.lit(False)).alias("held_out"), "expected_grade", "tail_probability", (F.col("tail_probability") >= 0.5).alias("kept"))
