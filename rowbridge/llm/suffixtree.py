"""Language-model scores by a probabilistic suffix tree over word tokens.

A text is a start mark, its lower-cased words and an end mark; a state is a run of up to `depth` symbols just before the
one to be scored, across any word boundary but not beyond the text's start.  A context becomes a state if training texts
hold it MIN_COUNT times, at any size of the table, and if its next-symbol distribution diverges from that of its own
suffix (count times relative entropy of at least min_gain nats).  Next-symbol distributions are smoothed by those of the
suffix: P(x|s) = (n(s, x) + mass P(x|suffix)) / (n(s) + mass), down to add-one at the root.  A symbol is scored in the
state of its longest suffix that was retained.

Counting and looking up go by blocks.  Texts are read once and become chunks of word numbers with the chunk's own
list of words; the lists are exchanged by hash range, added up and answered chunk by chunk with counts and with ids that
follow frequency, so that ids of common words are short.  Contexts are exchanged by range of their last word, so a
state, its suffixes and all that is scored in them meet in one range: states are never collected, and only sums by
document go back.  Contexts with a word that is rarer than MIN_COUNT cannot be states and are not exchanged.  No token
travels as a row; numbers travel by byte planes, which compress better than whole numbers.

A last word is one range: one with a large share of all tokens is solved by one task.

Defined cases: null, empty and blank texts have the end mark only; a null id is held out never and is kept;
repeated rows count each time; with no training rows every count is 0; an empty table gives no rows; further columns are
ignored; of very long texts a chunk holds one at least.
"""

from __future__ import annotations

import math
import zlib

import numpy as np
import pyarrow as pa
import zstandard
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from rowbridge.llm.common import staged, table, text_bytes

BLOCK = {"grp": pa.int64(), "kind": pa.string(), "chunk": pa.int64(), "a": pa.binary(), "b": pa.binary()}
BLOCK_DDL = "grp long, kind string, chunk long, a binary, b binary"
SCORES = {"doc_id": pa.int64(), "held_out": pa.bool_(), "n_tokens": pa.int64(), "n_known": pa.int64(), "train_tokens": pa.int64(), "base_score": pa.float64(), "score": pa.float64()}
SCORES_DDL = "doc_id long, held_out boolean, n_tokens long, n_known long, train_tokens long, base_score double, score double"
MIN_COUNT = 2  # occurrences that make a context of words a candidate, at any size of the table
END_ID, START_ID, FIRST_ID = 0, 1, 2
FIXED = 1 << 26  # sums of logs travel as whole numbers of this fraction


def block_rows(rows: list[tuple]) -> pa.RecordBatch:
    columns = list(zip(*rows, strict=True)) if rows else [[]] * len(BLOCK)
    return pa.RecordBatch.from_arrays([pa.array(c, t) for c, t in zip(columns, BLOCK.values(), strict=True)], names=list(BLOCK))


def table_of(rows: list[tuple]) -> pa.Table:
    return pa.Table.from_batches([block_rows(rows)])


def packed(*arrays: np.ndarray) -> bytes:
    """Arrays of numbers from 0 on, each by the byte planes that its largest number needs."""
    press, parts = zstandard.ZstdCompressor(level=1), []
    for x in arrays:
        width = max(1, (int(x.max(initial=0)).bit_length() + 7) // 8)
        planes = np.ascontiguousarray(x.astype("<u8").view(np.uint8).reshape(-1, 8)[:, :width].T)
        body = b"".join(press.compress(p.tobytes()) for p in planes) if len(x) else b""
        sizes = [len(x), width, len(body)]
        parts += [np.array(sizes, np.int64).tobytes(), body]
    return b"".join(parts)


def unpacked(blob: bytes) -> list[np.ndarray]:
    found, at = [], 0
    while at < len(blob):
        n, width, size = np.frombuffer(blob, np.int64, 3, at)
        at += 24
        raw = np.zeros((n, 8), np.uint8)
        if n:
            read = zstandard.ZstdDecompressor().stream_reader(blob[at : at + size], read_across_frames=True)
            for k in range(width):
                raw[:, k] = np.frombuffer(read.read(int(n)), np.uint8)
        found.append(raw.view("<i8").ravel())
        at += size
    return found


def listed(words: list[bytes]) -> bytes:
    return zstandard.ZstdCompressor(level=3).compress(b"\n".join(words))


def words_of(blob: bytes) -> list[bytes]:
    return zstandard.ZstdDecompressor().decompress(blob).split(b"\n")


def chunks(docs: DataFrame, buckets: int, held_mod: int, held_rest: int, chunk_tokens: int) -> DataFrame:
    """Chunks of documents as word numbers (kind d) and their lists of words with training counts by hash range (kind v)."""

    def run(batches):
        from pyspark import TaskContext

        part, made = TaskContext.get().partitionId(), 0
        number: dict[bytes, int] = {}
        ids, held, lengths, tokens, total = [], [], [], [], 0

        def flush():
            nonlocal number, ids, held, lengths, tokens, total, made
            chunk, made = (part << 24) | made, made + 1
            flat = np.concatenate([*tokens, np.zeros(0, np.int32)])
            train = np.repeat(~np.array(held, bool), lengths)
            counts = np.bincount(flat[train], minlength=len(number))
            known = [i is not None for i in ids]
            head = np.array([(i or 0, h, n, k) for i, h, n, k in zip(ids, held, lengths, known, strict=True)], np.int64)
            yield block_rows([(None, "d", chunk, head.tobytes(), packed(flat))])
            words = list(number)
            at = np.array([zlib.crc32(w) for w in words], np.uint64) * np.uint64(buckets) >> np.uint64(32)
            order = np.argsort(at, kind="stable")
            cuts = np.searchsorted(at[order], np.arange(buckets + 1))
            rows = []
            for k in range(buckets):
                mine = order[cuts[k] : cuts[k + 1]]
                if len(mine):
                    rows.append((k, "v", chunk, listed([words[i] for i in mine]), packed(counts[mine], mine)))
                if len(rows) == 32:
                    yield block_rows(rows)
                    rows = []
            yield block_rows(rows)
            number, ids, held, lengths, tokens, total = {}, [], [], [], [], 0

        for batch in batches:
            for doc, text in zip(batch.column("doc_id").to_pylist(), batch.column("text").to_pylist(), strict=True):
                words = text.encode("utf-8", "surrogatepass").lower().split() if text else []
                for w in set(words).difference(number):
                    number[w] = len(number)
                ids.append(doc)
                held.append(doc is not None and zlib.crc32(str(doc).encode()) % held_mod == held_rest)
                lengths.append(len(words))
                tokens.append(np.array([number[w] for w in words], np.int32))
                total += len(words)
                if total >= chunk_tokens:
                    yield from flush()
        if ids:
            yield from flush()

    return docs.select("doc_id", "text").mapInArrow(run, BLOCK_DDL)


def counted(buckets: int):
    """Of one hash range, counts and ids of each chunk's words (kind r) and the sums of the range (kind w)."""

    def run(lists: pa.Table) -> pa.Table:
        place: dict[bytes, int] = {}
        rows, seen = lists.select(["grp", "chunk", "a", "b"]).to_pylist(), []
        for r in rows:
            n, number = unpacked(r["b"])
            seen.append((np.array([place.setdefault(w, len(place)) for w in words_of(r["a"])], np.int64), n, number))
        count = np.zeros(len(place), np.int64)
        for at, n, _ in seen:
            count[at] += n  # a list names each word once
        # The order of equal counts is that of the words, the same in each run.
        names = list(place)
        order = sorted(range(len(names)), key=lambda i: (-count[i], names[i]))
        rank = np.empty(len(place), np.int64)
        rank[order] = np.arange(len(place))
        grp = rows[0]["grp"]
        out = [(r["chunk"], "r", r["chunk"], packed(number, count[at], FIRST_ID + rank[at] * buckets + grp), None) for r, (at, _, number) in zip(rows, seen, strict=True)]
        return table_of([*out, (grp, "w", None, np.array([count.sum(), (count > 0).sum()], np.int64).tobytes(), None)])

    return run


def sizes(read: DataFrame, sums: DataFrame) -> tuple[int, int, int]:
    """Training documents, their words, and their distinct words."""

    def summed(batches):
        for b in batches:
            both = np.array([np.frombuffer(x, np.int64) for x in b.column("a").to_pylist()]).reshape(-1, 2)
            yield pa.RecordBatch.from_arrays([pa.array(both[:, 0]), pa.array(both[:, 1])], names=["n", "v"])

    def trained(batches):
        for b in batches:
            heads = [np.frombuffer(x, np.int64).reshape(-1, 4) for x in b.column("a").to_pylist()]
            yield pa.RecordBatch.from_arrays([pa.array([int((h[:, 1] == 0).sum()) for h in heads], pa.int64())], names=["n"])

    words = sums.select("a").mapInArrow(summed, "n long, v long").agg(F.sum("n").alias("n"), F.sum("v").alias("v")).first()
    documents = read.filter("kind = 'd'").select("a").mapInArrow(trained, "n long").agg(F.sum("n").alias("n")).first().n or 0
    return documents, words.n or 0, words.v or 0


def dropped(spark: SparkSession, df: DataFrame, part: str) -> None:
    """Deletes one partition of a staged table, and the shuffle files that nothing refers to any more."""
    jvm = spark.sparkContext._jvm
    folder = jvm.org.apache.hadoop.fs.Path(df.inputFiles()[0]).getParent().getParent() if df.inputFiles() else None
    if folder is not None:
        at = jvm.org.apache.hadoop.fs.Path(folder, part)
        at.getFileSystem(spark.sparkContext._jsc.hadoopConfiguration()).delete(at, True)
    jvm.System.gc()


def context_logs(symbol: np.ndarray, before: list[np.ndarray], root: np.ndarray, train: np.ndarray, min_gain: float, mass: float, state: np.ndarray | None = None) -> np.ndarray:
    """Natural logs of P(symbol | longest retained suffix) by position.

    before[d-1] is the symbol d places back, -1 where contexts of d symbols end; root is P(symbol | no context).  All
    positions of a last context symbol must be given at once.  With state, a context that positions already have, root is
    P(symbol | state) and before goes on from there.
    """
    p = root.copy()
    at, state = np.arange(len(symbol)), np.zeros(len(symbol), np.int64) if state is None else state.astype(np.int64)
    span = np.int64(max([symbol.max(initial=0), *(b.max(initial=0) for b in before)]) + 1)
    for back in before:
        go = back[at] >= 0
        at = at[go]
        if not len(at):
            break
        names, state = np.unique(state[go] * span + back[at], return_inverse=True)
        edges, edge = np.unique(state * span + symbol[at], return_inverse=True)
        n, total = np.bincount(edge, train[at], len(edges)), np.bincount(state, train[at], len(names))
        below = np.ones(len(edges))
        below[edge] = p[at]
        owner, seen = edges // span, n > 0
        gain = np.bincount(owner[seen], n[seen] * (np.log(n[seen] / total[owner[seen]]) - np.log(below[seen])), len(names))
        kept = (total >= MIN_COUNT) & (gain >= min_gain)
        smooth = np.where(kept[owner], (n + mass * below) / (total[owner] + mass), below)
        p[at] = smooth[edge]
    return np.log(p)


def last_word_level(symbol: np.ndarray, last: np.ndarray, p: np.ndarray, train: np.ndarray, min_gain: float, mass: float, step: int = 500_000) -> None:
    """P(symbol | last word) in place of p = P(symbol | no context), where that state is retained.

    A last word can have most of the positions, so these are gone through a step at a time; held are the distinct
    (last word, symbol) only.
    """
    span = np.int64(symbol.max(initial=0)) + 1
    edges = lambda lo: last[lo : lo + step].astype(np.int64) * span + symbol[lo : lo + step]
    parts, held, merged = [], 0, 0
    for lo in range(0, len(symbol), step):
        key, first, at = np.unique(edges(lo), return_index=True, return_inverse=True)
        parts.append((key, np.bincount(at, train[lo : lo + step], len(key)), p[lo : lo + step][first]))
        held += len(key)
        if held > 2 * merged + step or lo + step >= len(symbol):
            key, first, at = np.unique(np.concatenate([x[0] for x in parts]), return_index=True, return_inverse=True)
            n, below = np.bincount(at, np.concatenate([x[1] for x in parts]), len(key)), np.concatenate([x[2] for x in parts])[first]
            parts, held, merged = [(key, n, below)], len(key), len(key)
    if not parts:
        return
    (key, n, below), parts = parts[0], []
    owner = np.unique(key // span, return_inverse=True)[1]
    total, seen = np.bincount(owner, n), n > 0
    gain = np.bincount(owner[seen], n[seen] * (np.log(n[seen] / total[owner[seen]]) - np.log(below[seen])), len(total))
    kept = (total >= MIN_COUNT) & (gain >= min_gain)
    smooth = np.where(kept[owner], (n + mass * below) / (total[owner] + mass), below)
    for lo in range(0, len(symbol), step):
        p[lo : lo + step] = smooth[np.searchsorted(key, edges(lo))]


def range_sums(blocks: list[tuple], depth: int, scale: float, min_gain: float, mass: float) -> list[np.ndarray]:
    """Of one range of last words, given as pairs of functions that read a block's two parts, the sums of logs by document.

    What is held at once decides an executor's memory: blocks are read one by one into arrays of the range's size, and
    the logs take the place of the counts that they come from, 31 bytes a position if ids fit in 32 bits.
    """
    owned = [unpacked(b())[0].astype(np.int32) for _, b in blocks]
    ends = np.cumsum([0, *(int(n.sum()) for n in owned)])
    logs, train, parts = np.empty(ends[-1]), np.empty(ends[-1], bool), [np.empty(ends[-1], np.int32) for _ in range(depth + 1)]
    for i, (a, b) in enumerate(blocks):
        here, (per_doc, held, counts) = slice(ends[i], ends[i + 1]), unpacked(b())
        for j, column in enumerate(unpacked(a())):
            if j == 0:
                logs[here] = (counts + 1)[np.unique(column, return_inverse=True)[1]]
            elif j > 1:
                column -= 1
            if parts[j].dtype == np.int32 and column.max(initial=0) >= 1 << 31:
                parts[j] = parts[j].astype(np.int64)
            parts[j][here] = column
        train[here] = np.repeat(held == 0, per_doc)
    logs /= scale
    last_word_level(parts[0], parts[1], logs, train, min_gain, mass)
    # Below the last word, subtrees of different last two words are apart: some at a time bound what is held beside the input.
    turns, turn = 0, np.zeros(1, np.uint16)
    if depth > 1:
        turns = min(max(1, len(logs) // 500_000), 1 << 15)
        turn = np.empty(len(logs), np.uint16)
        for lo in range(0, len(logs), 500_000):
            two = parts[1][lo : lo + 500_000].astype(np.uint64) * np.uint64(0x9E3779B97F4A7C15) + parts[2][lo : lo + 500_000].astype(np.uint64)
            turn[lo : lo + 500_000] = np.where(parts[2][lo : lo + 500_000] < 0, turns, (two * np.uint64(0xC2B2AE3D27D4EB4F) >> np.uint64(33)) % np.uint64(turns))
        for k in range(turns):
            mine = np.flatnonzero(turn == k)
            logs[mine] = context_logs(parts[0][mine], [p[mine] for p in parts[2:]], logs[mine], train[mine], min_gain, mass, parts[1][mine])
    np.log(logs, out=logs, where=turn == turns)
    logs /= math.log(10)
    del parts, train, turn
    sums = []
    for i, per_doc in enumerate(owned):
        owner = np.repeat(np.arange(len(per_doc), dtype=np.int32), per_doc)
        sums.append(np.rint(np.bincount(owner, logs[ends[i] : ends[i + 1]], len(per_doc)) * -FIXED).astype(np.int64))
    return sums


def word_scores(spark: SparkSession, docs: DataFrame, held_mod: int = 7, held_rest: int = 2, depth: int = 3, min_gain: float = 8.0, mass: float = 4.0, chunk_tokens: int = 1_500_000, block_bytes: int = 4 << 20) -> DataFrame:
    """docs(doc_id, text) to doc_id, held_out, n_tokens, n_known, train_tokens, base_score, score, by a tree over words."""
    size = text_bytes(docs, "text")
    buckets, ranges = max(32, math.ceil(size / block_bytes / 2)), max(32, math.ceil(size / block_bytes / 4))
    read = staged(spark, chunks(docs, buckets, held_mod, held_rest, chunk_tokens), "lm-chunks", by=["kind"])
    answers = staged(spark, read.filter("kind = 'v'").groupBy("grp").applyInArrow(counted(buckets), BLOCK_DDL), "lm-answers", by=["kind"])
    dropped(spark, read, "kind=v")
    documents, tokens, words = sizes(read, answers.filter("kind = 'w'"))
    all_tokens, distinct = tokens + documents, words + (documents > 0)
    scale = float(all_tokens + distinct + 1)

    def dealt(texts: pa.Table, back: pa.Table) -> pa.Table:
        """A chunk's documents with what needs no context (kind s), and its contexts by range of their last word (kind o)."""
        found = [unpacked(x) for x in back.column("a").to_pylist()]
        n = sum(len(f[0]) for f in found)
        count, ids = np.full(n + 2, documents, np.int64), np.zeros(n + 2, np.int64)
        ids[n:] = END_ID, START_ID
        for number, c, i in found:
            count[number], ids[number] = c, i
        base, rare, home = np.log10((count + 1) / scale), count < MIN_COUNT, (ids % ranges).astype(np.int32)
        rows = []
        for r in texts.select(["chunk", "a", "b"]).to_pylist():
            head, (flat,) = np.frombuffer(r["a"], np.int64).reshape(-1, 4), unpacked(r["b"])
            lengths = head[:, 2] + 2
            starts = np.cumsum(lengths) - lengths
            line = np.empty(lengths.sum(), np.int32)
            inner = np.ones(len(line), bool)
            inner[starts] = inner[starts + lengths - 1] = False
            line[inner], line[starts], line[starts + lengths - 1] = flat, n + 1, n
            doc = np.repeat(np.arange(len(head), dtype=np.int32), lengths)
            offset = np.arange(len(line), dtype=np.int32) - np.repeat(starts.astype(np.int32), lengths)
            scored = np.flatnonzero(offset > 0).astype(np.int32)
            before, open_ = [], np.ones(len(scored), bool)
            for d in range(1, depth + 1):
                # At most as many places back as the text has; a rare word ends the context.
                back_ = np.where(offset[scored] >= d, line[scored - np.minimum(d, offset[scored])], n)
                open_ = open_ & (offset[scored] >= d) & ~rare[back_]
                before.append(np.where(open_, back_, -1).astype(np.int32))
            x, owner = line[scored], doc[scored]
            alone = before[0] < 0
            known = np.bincount(owner, count[x] > 0, len(head)).astype(np.int64)
            sums = np.stack([np.bincount(owner, base[x], len(head)), np.bincount(owner[alone], base[x[alone]], len(head))])
            rows.append((r["chunk"] % ranges, "s", r["chunk"], r["a"], known.tobytes() + sums.tobytes()))
            shared = np.flatnonzero(~alone).astype(np.int32)
            to = home[before[0][shared]]
            order = np.argsort(to, kind="stable").astype(np.int32)
            cuts = np.searchsorted(to[order], np.arange(ranges + 1))
            del line, inner, doc, offset, scored, open_, back_, alone, to
            for k in range(ranges):
                mine = shared[order[cuts[k] : cuts[k + 1]]]
                if not len(mine):
                    continue
                met, local = np.unique(x[mine], return_inverse=True)
                by_id = np.argsort(ids[met], kind="stable")
                # The range is known, so its part of the last word's id need not travel; 0 ends a context.
                contexts = [ids[before[0][mine]] // ranges, *(np.where(b[mine] >= 0, ids[b[mine]] + 1, 0) for b in before[1:])]
                per_doc = np.bincount(owner[mine], minlength=len(head))
                rows.append((k, "o", r["chunk"], packed(ids[met][local], *contexts), packed(per_doc, head[:, 1], count[met][by_id])))
        pa.default_memory_pool().release_unused()
        return table_of(rows)

    exchanged = read.filter("kind = 'd'").groupBy("chunk").cogroup(answers.filter("kind = 'r'").groupBy("chunk")).applyInArrow(dealt, BLOCK_DDL)

    def solved(t: pa.Table) -> pa.Table:
        """Of one range of last words, the states and the sums of logs by document of each chunk (kind p); kind s passes."""
        is_head = np.array(t.column("kind").to_pylist()) == "s"
        heads, t = t.filter(pa.array(is_head)), t.filter(pa.array(~is_head))
        if not t.num_rows:
            return heads
        grp, of = t.column("grp")[0].as_py(), t.column("chunk").to_pylist()
        sums = range_sums([(t.column("a")[i].as_py, t.column("b")[i].as_py) for i in range(t.num_rows)], depth, scale, min_gain, mass)
        sums = [(grp, "p", chunk, packed(s), None) for chunk, s in zip(of, sums, strict=True)]
        pa.default_memory_pool().release_unused()
        return pa.concat_tables([heads.cast(table_of([]).schema), table_of(sums)])

    def joined(t: pa.Table) -> pa.Table:
        out, rows = [], t.select(["grp", "kind", "a", "b"]).to_pylist()
        # Whole numbers, so that sums are the same in any order.
        parts = [unpacked(r["a"])[0] for r in rows if r["kind"] == "p"]
        for r in (r for r in rows if r["kind"] == "s"):
            head = np.frombuffer(r["a"], np.int64).reshape(-1, 4)
            known, (base, score) = np.frombuffer(r["b"], np.int64, len(head)), np.frombuffer(r["b"], float, offset=8 * len(head)).reshape(2, -1).copy()
            score -= sum(parts, np.zeros(len(head), np.int64)) / FIXED
            out += zip([int(i) if k else None for i, k in head[:, [0, 3]]], (head[:, 1] == 1).tolist(), (head[:, 2] + 1).tolist(), known.tolist(), [int(all_tokens)] * len(head), base.tolist(), score.tolist(), strict=True)
        columns = list(zip(*out, strict=True)) if out else [[]] * len(SCORES)
        return pa.Table.from_arrays([pa.array(c, t) for c, t in zip(columns, SCORES.values(), strict=True)], names=list(SCORES))

    return exchanged.groupBy("grp").applyInArrow(solved, BLOCK_DDL).groupBy("chunk").applyInArrow(joined, SCORES_DDL)


def op8_suffix_tree(spark: SparkSession, sf_dir: str) -> DataFrame:
    return word_scores(spark, table(spark, sf_dir, "documents"))
