"""Quality rules: repetition coverage by rolling hashes of several n-gram lengths.

Words become numbers within their document, windows of n numbers a rolling 64-bit hash; a window found twice or
more covers its words, and what counts is the share of the text's word characters so covered.  Repeated lines
are measured the same way.

Defined cases: a null or blank text has no words and fails the base rule; texts shorter than a window have no
window; rows are independent, so repeated rows and ties need no rule; an empty table gives no rows; further
columns are kept.
"""

from __future__ import annotations

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F
from pyspark.sql import types as T

from rowbridge.llm.common import table

#: Largest share of word characters inside repeated n-grams, and inside repeated lines.
NGRAM_LIMITS = {5: 0.35, 6: 0.33, 7: 0.32, 8: 0.30, 9: 0.29, 10: 0.28}
LINE_LIMIT = 0.30
SYMBOLS = b"#*$%&|<>"
COLUMNS = {"n_words": pa.int64(), "word_chars": pa.int64(), "n_symbols": pa.int64(), "n_dup_lines": pa.int64(), "n_repeat_words": pa.int64(), "dup_line_share": pa.float64(), "dup_ngram_shares": pa.list_(pa.float64()), "base_failed": pa.bool_(), "kept": pa.bool_()}
BASE = np.uint64(0x9E3779B97F4A7C15)


def covered(numbers: np.ndarray, n: int) -> np.ndarray:
    """Marks the words inside windows of n words that occur twice or more, the first included."""
    marks = np.zeros(len(numbers), bool)
    windows = len(numbers) - n + 1
    if windows < 2:
        return marks
    h = np.zeros(windows, np.uint64)
    for j in range(n):
        h = h * BASE + numbers[j : j + windows]
    order = np.argsort(h, kind="stable")
    same = h[order][1:] == h[order][:-1]
    if not same.any():
        return marks
    again = np.zeros(windows + n, np.int64)
    hits = np.unique(np.concatenate([order[1:][same], order[:-1][same]]))
    again[hits] += 1
    again[hits + n] -= 1
    return np.cumsum(again)[: len(numbers)] > 0


def measured(text: str | None, repeat_window: int = 8) -> tuple:
    """The measures and verdicts of one whole text, in the order of COLUMNS."""
    raw = (text or "").encode("utf-8", "surrogatepass")
    words = raw.split()  # of bytes: at space and U+0009 to U+000D only
    n_symbols = sum(raw.count(bytes([s])) for s in SYMBOLS)
    seen: dict[bytes, int] = {}
    ids = [seen.setdefault(w, len(seen)) for w in words]
    chars_of = np.array([len(w.decode("utf-8", "surrogatepass")) for w in seen], np.int64)
    # A fixed mix spreads the small numbers over 64 bits before they enter the rolling hash.
    numbers = np.array(ids, np.uint64)
    numbers = (numbers + np.uint64(1)) * np.uint64(0xD6E8FEB86659FD93)
    numbers ^= numbers >> np.uint64(32)
    numbers *= np.uint64(0xD6E8FEB86659FD93)
    chars = chars_of[ids] if ids else np.zeros(0, np.int64)
    word_chars = int(chars.sum())
    lines: set[bytes] = set()
    dup_lines = dup_chars = 0
    for line in raw.split(b"\n"):
        parts = line.split()
        if parts:
            if line in lines:
                dup_lines += 1
                dup_chars += sum(len(p.decode("utf-8", "surrogatepass")) for p in parts)
            lines.add(line)
    shares, repeat_words = [], 0
    for n in sorted({*NGRAM_LIMITS, repeat_window}):
        mark = covered(numbers, n)
        if n == repeat_window:
            repeat_words = int(mark.sum())
        if n in NGRAM_LIMITS:
            shares.append(float(chars[mark].sum()) / max(word_chars, 1))
    line_share = dup_chars / max(word_chars, 1)
    base_failed = len(words) < 20 or 100 * repeat_words > 30 * len(words)
    verdict = line_share <= LINE_LIMIT and all(s <= NGRAM_LIMITS[n] for n, s in zip(sorted(NGRAM_LIMITS), shares, strict=True))
    return len(words), word_chars, n_symbols, dup_lines, repeat_words, line_share, shares, base_failed, verdict and not base_failed


def repetition(docs: DataFrame, text: str = "text") -> DataFrame:
    """docs without any columns of these names, with the measures added."""
    docs = docs.drop(*COLUMNS)
    kinds = {pa.int64(): T.LongType(), pa.float64(): T.DoubleType(), pa.bool_(): T.BooleanType(), pa.list_(pa.float64()): T.ArrayType(T.DoubleType())}
    schema = T.StructType([*docs.schema.fields, *(T.StructField(k, kinds[v]) for k, v in COLUMNS.items())])

    def run(batches):
        for b in batches:
            rows = [measured(t) for t in b.column(text).to_pylist()]
            more = [pa.array([r[i] for r in rows], kind) for i, kind in enumerate(COLUMNS.values())]
            yield pa.RecordBatch.from_arrays([*b.columns, *more], names=[*b.schema.names, *COLUMNS])

    return docs.mapInArrow(run, schema)


def op6_quality_rules(spark: SparkSession, sf_dir: str) -> DataFrame:
    out = repetition(table(spark, sf_dir, "documents").select("doc_id", "text"))
    return out.select("doc_id", "n_words", "word_chars", "n_symbols", "n_dup_lines", "n_repeat_words", "base_failed", "kept", "dup_line_share", F.array_max("dup_ngram_shares").alias("most_ngram_share"))
