"""Exact top-k search by columnar branch and bound.

Vectors are stored by dimension (one row of a matrix a dimension).  For a block of queries the inner products
are accumulated dimension block by dimension block; after each block a pair's score lies within the product of the
norms of what remains, and pairs that cannot reach the query's k-th best so far are dropped and the rest
compacted.  Dimensions run from the largest spread to the smallest, so bounds close early.

Queries are packed in blocks of bounded size, one stored row each, in the shared folder.  One pass goes over the vectors;
each task holds one block of them and reads the query blocks from the folder in turn, so plan, driver and memory are the
same for one query block and for thousands, and nothing is broadcast.  A first, exact search among a query block's
own vectors gives every query a score that its k-th best reaches at least; it starts the pruning, and within a
task each block of vectors raises it for the next (kept for floors_kept queries at most: speed only).

Components too large for exact doubles take the same way with rounded sums: what their error bounds cannot exclude is
computed again in whole numbers.

Components become floor(1024 * x).  Defined cases: vectors that are null or hold a null or non-finite component, and
null ids, take no part; an empty vector scores 0 everywhere, shorter vectors count as filled with zeros; scores outside 64 bits are
cut to their limits; fewer than k candidates give all; ties go to the smaller id; a repeated row is a candidate like any other (rows with
the query's own id never are) and a repeated query id is asked once, with its first vector in order; an empty table gives
no rows; further columns are ignored.
"""

from __future__ import annotations

import pickle
from collections.abc import Iterable, Iterator

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame, SparkSession, Window
from pyspark.sql import functions as F

from rowbridge.llm.common import fresh_dir, table

SCALE = 1024
#: Sums of products up to this size are exact in doubles.
EXACT = 2**53
#: Scores are cut to 64 bits.
LOW, HIGH = -(2**63), 2**63 - 1
#: Most components that a block of queries or vectors holds.
BLOCK_ITEMS = 1 << 22


def quantised(vectors: list) -> np.ndarray | None:
    """Integer components as a matrix, a column a vector; objects where they are too large for exact doubles."""
    width = max((len(v) for v in vectors), default=0)
    out = np.zeros((len(vectors), width))
    for i, v in enumerate(vectors):
        out[i, : len(v)] = v
    with np.errstate(over="ignore"):
        whole = np.floor(out * SCALE)
    if out.size and np.abs(whole).max() ** 2 > EXACT / width:
        exact = [[int(n) if np.isfinite(n) else int(x) * SCALE for n, x in zip(*rows, strict=True)] for rows in zip(whole, out, strict=True)]
        return np.array(exact, object).reshape(out.shape).T
    return np.ascontiguousarray(whole.T)


def same_height(queries: np.ndarray, vectors: np.ndarray) -> list[np.ndarray]:
    dims = max(queries.shape[0], vectors.shape[0])
    return [np.vstack([m, np.zeros((dims - m.shape[0], m.shape[1]), m.dtype)]) if m.shape[0] < dims else m for m in (queries, vectors)]


def pruned_scores(queries: np.ndarray, vectors: np.ndarray, floor: np.ndarray, own: np.ndarray, k: int, block: int = 16) -> tuple[np.ndarray, np.ndarray, np.ndarray, list[int]]:
    """(query, vector, score) of all pairs that may be among a query's k best, and how many pairs each block left.

    floor holds scores that each query's k-th best reaches; own marks pairs (query, vector) to leave out.
    """
    queries, vectors = same_height(queries, vectors)
    dims = len(queries)
    order = np.argsort(-(np.abs(queries).sum(axis=1)), kind="stable")
    queries, vectors = queries[order], vectors[order]
    rest_q = np.sqrt(np.cumsum((queries**2)[::-1], axis=0)[::-1])
    rest_v = np.sqrt(np.cumsum((vectors**2)[::-1], axis=0)[::-1])
    left, floor = [], floor.astype(float).copy()
    q = c = part = None
    for at in range(0, dims, block):
        if q is None:
            dense = queries[at : at + block].T @ vectors[at : at + block]
            dense[own] = -np.inf
        else:
            part = part + np.einsum("dp,dp->p", queries[at : at + block][:, q], vectors[at : at + block][:, c])
        end = at + block
        if end < dims:
            if q is None:
                slack = np.outer(rest_q[end], rest_v[end]) * (1 + 1e-9) + 1e-6
                # The k-th largest lower bound is reached by k vectors at least.
                if dense.shape[1] > k:
                    floor = np.maximum(floor, np.partition(dense - slack, -k, axis=1)[:, -k])
                q, c = np.nonzero((dense + slack >= floor[:, None]) & ~own)
                part = dense[q, c]
            else:
                slack = rest_q[end][q] * rest_v[end][c] * (1 + 1e-9) + 1e-6
                keep = part + slack >= floor[q]
                q, c, part = q[keep], c[keep], part[keep]
            left.append(len(q))
    if q is None:
        q, c = np.nonzero(~own)
        part = dense[q, c] if dims else np.zeros(len(q))
        left.append(len(q))
    keep = part >= floor[q]
    return q[keep], c[keep], part[keep], left


def rounded(matrix: np.ndarray) -> tuple[np.ndarray, int]:
    """Whole numbers as doubles of at most 400 bits, and by how many bits they were cut."""
    if matrix.dtype != object:
        return matrix, 0
    cut = max(0, max((abs(x).bit_length() for x in matrix.flat), default=0) - 400)
    return np.array([float(x >> cut) for x in matrix.flat]).reshape(matrix.shape), cut


def large_scores(queries: np.ndarray, vectors: np.ndarray, floor: np.ndarray, own: np.ndarray, k: int) -> Iterator[tuple[np.ndarray, np.ndarray]]:
    """For each query (positions, scores cut to 64 bits) of the vectors that may be among its k best."""
    queries, vectors = same_height(queries, vectors)
    (q, q_cut), (v, v_cut), dims = rounded(queries), rounded(vectors), len(queries)
    q_norm, v_norm = (np.sqrt(((np.abs(m) + 1) ** 2).sum(axis=0)) for m in (q, v))
    whole_q, whole_v = (np.frompyfunc(int, 1, 1)(m) if m.size else m for m in (queries, vectors))
    for i in range(q.shape[1]):
        about = q[:, i] @ v
        error = (dims + 4) * 2.0**-50 * q_norm[i] * v_norm + (dims * (q_norm[i] + v_norm) if q_cut or v_cut else 0)
        with np.errstate(over="ignore"):
            least, most = (np.clip(np.ldexp(x, q_cut + v_cut), LOW, HIGH) for x in (about - error, about + error))
        at = np.flatnonzero(~own[i])
        if len(at) > k:
            at = at[most[at] >= np.partition(least[at], -k)[-k]]
        at = at[most[at] >= floor[i]]
        exact = whole_q[:, i].dot(whole_v[:, at]) if dims else np.zeros(len(at), int)
        yield at, np.array([max(LOW, min(HIGH, int(x))) for x in exact], np.int64)


def k_best(queries, query_ids, vectors, ids, floor, k) -> tuple[np.ndarray, np.ndarray, np.ndarray]:
    """Places of queries, vector ids and scores, k at most a query."""
    own = query_ids[:, None] == ids[None, :]
    if queries.dtype == object or vectors.dtype == object:
        found = large_scores(queries, vectors, floor, own, k)
    else:
        q, c, score, _ = pruned_scores(queries, vectors, floor, own, k)
        cuts = np.searchsorted(q, np.arange(len(query_ids) + 1))
        found = ((c[a:b], score[a:b].astype(np.int64)) for a, b in zip(cuts[:-1], cuts[1:], strict=True))
    out = [(np.zeros(0, np.int64),) * 3]
    for i, (at, scores) in enumerate(found):
        # Ones' complement turns the order without leaving 64 bits.
        take = np.lexsort((ids[at], ~scores))[:k]
        out.append((np.full(len(take), i), ids[at[take]], scores[take]))
    return tuple(np.concatenate(x) for x in zip(*out, strict=True))


def raised(floor: np.ndarray, places: np.ndarray, scores: np.ndarray, k: int) -> np.ndarray:
    """floor with the k-th best of every query that has k; scores lie best first."""
    last = np.flatnonzero(np.diff(places, append=-1) != 0)
    last = last[np.bincount(places, minlength=len(floor))[places[last]] == k]
    out = floor.copy()
    # Scores beyond exact doubles are rounded down.
    out[places[last]] = np.maximum(out[places[last]], np.nextafter(scores[last].astype(float), -np.inf))
    return out


def held_vectors(batches: Iterable[pa.RecordBatch], most: int) -> Iterator[tuple[np.ndarray, np.ndarray]]:
    """(ids, matrix) of blocks of vectors, bounded in number and in components."""
    ids, held, items = [], [], 0
    for b in batches:
        column = b.column("v")
        flat, cuts = column.flatten().to_numpy(zero_copy_only=False), column.offsets.to_numpy()
        cuts = cuts - cuts[0]
        for i, x, y in zip(b.column("id").to_pylist(), cuts[:-1], cuts[1:], strict=True):
            if held and (len(held) >= most or max(items, y - x) * (len(held) + 1) > BLOCK_ITEMS):
                yield np.array(ids, np.int64), quantised(held)
                ids, held, items = [], [], 0
            ids.append(i)
            held.append(flat[x:y])
            items = max(items, y - x)
    if held:
        yield np.array(ids, np.int64), quantised(held)


def stored_blocks(path: str) -> Iterator[tuple[str, tuple[np.ndarray, np.ndarray, np.ndarray]]]:
    """Query blocks of the shared folder, one file and one in memory at a time."""
    from pyarrow import fs, parquet

    store, root = fs.FileSystem.from_uri(path)
    for name in sorted(i.path for i in store.get_file_info(fs.FileSelector(root)) if i.path.endswith(".parquet")):
        with store.open_input_file(name) as file:
            for n, row in enumerate(parquet.read_table(file, columns=["packed"]).column("packed")):
                yield f"{name}:{n}", pickle.loads(row.as_buffer())


def top_k(spark: SparkSession, vectors: DataFrame, queries: DataFrame, k: int = 10, id_col: str = "vec_id", vector_col: str = "embedding", query_block: int = 2048, vector_block: int = 4096, floors_kept: int = 1 << 22) -> DataFrame:
    """query_id, rank, vec_id, score of the k highest integer inner products; queries has the columns of vectors."""

    def clean(df: DataFrame) -> DataFrame:
        x = F.col(vector_col)
        whole = F.forall(x, lambda e: e.isNotNull() & ~F.isnan(e) & (F.abs(e) != float("inf")))
        return df.filter(F.col(id_col).isNotNull() & x.isNotNull() & whole).select(F.col(id_col).cast("long").alias("id"), x.cast("array<double>").alias("v"))

    asked = clean(queries).groupBy("id").agg(F.min("v").alias("v"))
    size = clean(queries).agg(F.count("*").alias("n"), F.max(F.size("v")).alias("w")).first()
    blocks = max(1, -(-size.n // max(1, min(query_block, BLOCK_ITEMS // max(size.w or 1, 1)))))

    def pack(group: pa.Table) -> pa.Table:
        ids, matrix = group.column("id").to_numpy(), quantised([np.array(v, float) for v in group.column("v").to_pylist()])
        places, _, scores = k_best(matrix, ids, matrix, ids, np.full(len(ids), -np.inf), k)
        block = pickle.dumps((ids, matrix, raised(np.full(len(ids), -np.inf), places, scores, k)))
        return pa.table({"block": group.column("block").slice(0, 1), "packed": pa.array([block], pa.binary())})

    path = fresh_dir(spark, "query-blocks")
    asked.withColumn("block", F.pmod(F.xxhash64("id"), F.lit(blocks))).groupBy("block").applyInArrow(pack, "block long, packed binary").write.option("maxRecordsPerFile", 1).parquet(path)

    def search(batches):
        floors: dict[str, np.ndarray] = {}
        for ids, matrix in held_vectors(batches, vector_block):
            for name, (query_ids, asked_for, floor) in stored_blocks(path):
                floor = floors.get(name, floor)
                places, found, scores = k_best(asked_for, query_ids, matrix, ids, floor, k)
                if name in floors or sum(map(len, floors.values())) + len(floor) <= floors_kept:
                    floors[name] = raised(floor, places, scores, k)
                yield pa.RecordBatch.from_arrays([pa.array(c, pa.int64()) for c in (query_ids[places], found, scores)], names=["query_id", "vec_id", "score"])

    found = clean(vectors).mapInArrow(search, "query_id long, vec_id long, score long")
    best = Window.partitionBy("query_id").orderBy(F.desc("score"), "vec_id")
    return found.withColumn("rank", F.row_number().over(best)).filter(F.col("rank") <= k).select("query_id", "rank", "vec_id", "score")


def op10_topk(spark: SparkSession, sf_dir: str) -> DataFrame:
    vectors = table(spark, sf_dir, "embeddings").select("vec_id", "embedding")
    return top_k(spark, vectors, vectors.filter("vec_id % 100 = 0"))


OP10_SQL = r"""
WITH v AS (SELECT vec_id, list_transform(embedding, lambda x: floor(1024 * x::DOUBLE)) AS e FROM embeddings
           WHERE embedding IS NOT NULL AND len(list_filter(embedding, lambda x: x IS NULL OR NOT isfinite(x))) = 0),
s AS (SELECT q.vec_id AS query_id, c.vec_id, list_sum(list_transform(list_zip(q.e, c.e), lambda p: p[1] * p[2]))::BIGINT AS score
      FROM v q JOIN v c ON q.vec_id % 100 = 0 AND q.vec_id <> c.vec_id),
r AS (SELECT *, row_number() OVER (PARTITION BY query_id ORDER BY score DESC, vec_id)::INT AS rank FROM s)
SELECT query_id, rank, vec_id, score FROM r WHERE rank <= 10
"""
