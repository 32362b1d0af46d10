"""Near-duplicate documents by an n-gram Jaccard join with PartEnum signatures.

A document's set holds the 64-bit hashes of its distinct word shingles.  Two sets of a and b elements have a
Jaccard similarity of t percent or more only if at most (a + b)(100 - t) / (100 + t) elements differ.  For a band
of sizes the hash domain is cut into first-level partitions and each of these into n2 = 3 cells; a signature is the
content of a subset of n2 - k2 = 2 of them.  A partition in which at most k2 = 1 elements differ leaves a subset
untouched, and there are so many partitions that similar sets of a band cannot spoil them all.  Signatures of empty
subsets say nothing and are not made; whether enough others remain is checked set by set ("strength": what must
differ to spoil all of them), and a set for which too few remain is compared with all sets directly; band_plan
makes that rarer than one in 10**9.  A set near the lower edge of its band also signs for the band below.

Signatures never travel as rows.  A task sorts those of a chunk of documents and sends each range of the hash
space as one packed block; the receiving task finds those that two or more sets share and answers by chunk.
There each set is judged: to spoil a partition costs at most k2 + 1 differing elements, so similar sets agree in at
least `need` partitions.  A set with fewer shared ones has no partner, and any need - 1 may be ignored.  The most
frequent are, which takes common passages out.

Within a signature's group every set is checked against one hub, the set with the most company, so copies and near
copies make as many pairs as members; those that the hub does not take are checked against a second one.  What is
left are pairs across components within a hub's groups.  The members' sets of a hub of bounded work meet in one task,
which counts what is common; for larger ones every member is written as its difference from their core, the elements that more than half of the members have: two members differ by the difference of their differences.
Members whose differences are together no more than may differ are linked for certain, and all such by a star from the
nearest to the core; others must share elements of their differences, and from the place of a first common one
in rarity order follows how many can be common at most.  So members join on rare differences, not on what the
group has in common, neither what most have nor what most lack, nor on what members of one component alone have.  Similarities are exact counts on the sets.

Equal sets are one entity (64-bit key; two different sets of one key have probability 2**-64 a pair).

Defined cases: letters A-Z are folded; a text with fewer words than a shingle is one shingle; null, empty and
blank texts have no shingle and link with nothing; a null doc_id is kept and never names a component unless it
is alone; repeated rows are copies; an empty table gives no rows; further columns are ignored.
"""

from __future__ import annotations

import functools
import itertools
import math

import numpy as np
import pyarrow as pa
import xxhash
from pyspark.sql import DataFrame, SparkSession, Window
from pyspark.sql import functions as F

from rowbridge.llm.common import fresh_dir, removed, staged, swept, table, text_bytes
from rowbridge.llm.components import components

MULT, SPREAD = np.uint64(0x9E3779B97F4A7C15), np.uint64(0xC2B2AE3D27D4EB4F)
SIG_BITS, TAG_BITS, FINE, BAND_RATIO = 48, 10, 16, 2
#: Cells of a partition, and differing elements that a partition may have.
CELLS, SPOILT = 3, 1
#: Bits of the map of wanted ids: at most a million words are broadcast; where it fills up, more sets are made and exchanged.
MAP_BITS = 1 << 26
#: Hubs of at most so many members times elements, and elements, have their sets compared in one task; larger ones go by their differences.
HUB_WORK, HUB_HELD = 100_000_000, 1 << 19


def mixed(x: np.ndarray) -> np.ndarray:
    x = (x ^ (x >> np.uint64(32))) * MULT
    x = (x ^ (x >> np.uint64(29))) * SPREAD
    return x ^ (x >> np.uint64(32))


class Shingler:
    """Hashed shingle sets; words are hashed once per task while a bounded table remembers them."""

    def __init__(self, width: int = 5, remember: int = 500_000):
        self.width, self.remember, self.known = width, remember, {}

    def __call__(self, text: str | None) -> np.ndarray:
        words = text.encode("utf-8", "surrogatepass").lower().split() if text else []
        if not words:
            return np.zeros(0, np.uint64)
        known = self.known
        if len(known) > self.remember:
            known.clear()
        for w in set(words).difference(known):
            known[w] = xxhash.xxh3_64_intdigest(w)
        ids = np.array([known[w] for w in words], np.uint64)
        n = min(self.width, len(ids))
        h = np.full(len(ids) - n + 1, n, np.uint64)
        for j in range(n):
            h = (h * MULT) + ids[j : len(ids) - n + 1 + j]
        return np.unique(mixed(h))


def set_key(s: np.ndarray) -> int:
    """One number for a whole set, as a signed 64-bit value."""
    total = mixed(np.array([s.sum(dtype=np.uint64), np.bitwise_xor.reduce(s), len(s)], np.uint64))
    key = mixed(np.sum(total * np.array([1, int(MULT), int(SPREAD)], np.uint64), dtype=np.uint64, keepdims=True))
    return int(key.view(np.int64)[0])


def band_of(n: int) -> int:
    """0 for sets under FINE elements, then one band for each doubling."""
    band, top = 0, FINE
    while n >= top:
        band, top = band + 1, top * BAND_RATIO
    return band


def band_top(band: int) -> int:
    return FINE * BAND_RATIO**band


def strength_least(n: int, n1: int, sigmas: float = 7.0) -> float:
    """What a random set of n elements falls short of so rarely: mean strength of n1 partitions less that many deviations."""
    x = n / n1
    e0, e1 = math.exp(-x), math.exp(-2 * x / 3)
    mean, slope, one = 2 + e0 - 3 * e1, 2 * e1 - e0, 3 * e1 - 3 * e0
    # Elements are dealt, not drawn, so their number adds no variance.
    variance = n1 * (one + 4 * (1 - e0 - one) - mean * mean) - n * slope * slope
    return n1 * mean - sigmas * math.sqrt(max(variance, 0.0))


@functools.cache
def band_plan(band: int, percent: int = 75) -> tuple[int, int, int]:
    """(first-level partitions, cells in each, allowed differences in each): the fewest partitions that serve the whole band."""
    if band == 0:
        return 1 << 16, CELLS, SPOILT
    low, top = band_top(band - 1), band_top(band)
    reach = lambda n, other: (n + other) * (100 - percent) // (100 + percent)
    cases = [(n, reach(n, n * 100 // percent)) for n in (low, (low + top) // 2, top - 1)] + [(top * 100 // percent, reach(top * 100 // percent, top - 1))]
    n1 = max(4, top // 8)
    while any(strength_least(n, n1) < differ + 1 for n, differ in cases):
        n1 = n1 * 17 // 16 + 1
    return n1, CELLS, SPOILT


def contexts(n: int, percent: int) -> list[tuple[int, int]]:
    """(band, allowed differences) in which a set of n elements signs: its own band, and the one below if a smaller partner may be there."""
    own = band_of(n)
    largest = n * 100 // percent
    found = [(own, (n + largest) * (100 - percent) // (100 + percent))]
    if own and n * percent <= 100 * (band_top(own - 1) - 1):
        found.append((own - 1, (n + band_top(own - 1) - 1) * (100 - percent) // (100 + percent)))
    return found


def signatures(s: np.ndarray, band: int, plan: tuple[int, int, int] | None = None) -> tuple[np.ndarray, int, int]:
    """Signatures of a set in a band, their partition in the last TAG_BITS; its strength; the strength that partitions of one tag hold at most."""
    salt = np.uint64((band * 2 + 1) * 0x51_7C_C1_B7_27_22_0A_95 & 0xFFFFFFFFFFFFFFFF)
    n1, n2, k2 = plan or band_plan(band)
    cell = ((s >> np.uint64(24)) % np.uint64(n1 * n2)).astype(np.int64)
    order = np.argsort(cell, kind="stable")
    cell = cell[order]
    first = np.flatnonzero(np.concatenate([[True], cell[1:] != cell[:-1]]))
    used = cell[first]
    # Partitions that hold anything, and the contents of their cells.
    part = used // n2
    fresh = np.concatenate([[True], part[1:] != part[:-1]])
    row, part = np.cumsum(fresh) - 1, part[fresh]
    content, full = np.zeros((len(part), n2), np.uint64), np.zeros((len(part), n2), bool)
    at = row * n2 + used % n2
    content.ravel()[at] = mixed(np.add.reduceat(mixed(s[order] + salt), first) + used.astype(np.uint64) * MULT)
    full.ravel()[at] = True
    tag = part.astype(np.uint64) & np.uint64((1 << TAG_BITS) - 1)
    own = part.astype(np.uint64) * SPREAD
    found = []
    for subset in itertools.combinations(range(n2), n2 - k2):
        some, body = full[:, subset[0]], content[:, subset[0]]
        for j in subset[1:]:
            some, body = some | full[:, j], body + content[:, j]
        name = np.uint64(sum(1 << j for j in subset) * int(SPREAD) & 0xFFFFFFFFFFFFFFFF)
        found.append((mixed(body + own + name) >> np.uint64(64 - SIG_BITS + TAG_BITS) << np.uint64(TAG_BITS) | tag)[some])
    weight = np.minimum(full.sum(axis=1), k2 + 1)
    most = weight.max() if n1 <= 1 << TAG_BITS else np.bincount(tag.astype(np.int64), weight).max()
    return np.concatenate(found), int(weight.sum()), int(most)


def packed(names_types: dict, rows: list[tuple]) -> pa.RecordBatch:
    columns = list(zip(*rows, strict=True)) if rows else [[]] * len(names_types)
    return pa.RecordBatch.from_arrays([pa.array(c, t) for c, t in zip(columns, names_types.values(), strict=True)], names=list(names_types))


BLOCK = {"grp": pa.int64(), "kind": pa.string(), "chunk": pa.int64(), "a": pa.binary(), "b": pa.binary(), "c": pa.binary(), "d": pa.binary()}
BLOCK_DDL = "grp long, kind string, chunk long, a binary, b binary, c binary, d binary"


def signed_blocks(docs: DataFrame, percent: int, buckets: int, width: int, chunk_sets: int = 8000, chunk_signatures: int = 1_000_000) -> DataFrame:
    """Blocks of sorted signatures by hash range (kind s), and by chunk its documents (m) and signing sets (e)."""

    def run(batches):
        from pyspark import TaskContext

        assert 2 * chunk_sets <= 1 << 16, "places in a chunk take 16 bits"
        part, made = TaskContext.get().partitionId(), 0
        shingle = Shingler(width)
        ids, keys, sizes = [], [], []
        seen: set[int] = set()
        entries: list[tuple[int, int, int]] = []
        sigs: list[np.ndarray] = []
        held = 0

        def flush():
            nonlocal ids, keys, sizes, seen, entries, sigs, held, made
            chunk, made = (part << 24) | made, made + 1
            where = -1 - chunk % buckets
            known = np.array([i is not None for i in ids], np.uint8)
            rows = [(where, "m", chunk, np.array([i if i is not None else 0 for i in ids], np.int64).tobytes(), np.array(keys, np.int64).tobytes(), np.array(sizes, np.int32).tobytes(), known.tobytes())]
            if entries:
                e = np.array(entries, np.int64)
                rows.append((where, "e", chunk, e[:, 0].tobytes(), e[:, 1].astype(np.int32).tobytes(), e[:, 2].astype(np.int32).tobytes(), None))
                # A set signs at most twice, so its place in the chunk fits beside the signature's bits and one sort in place does.
                flat = np.concatenate([x << np.uint64(16) | np.uint64(i) for i, x in enumerate(sigs)])
                sigs.clear()
                flat.sort()
                owner = (flat & np.uint64(0xFFFF)).astype(np.uint16)
                flat >>= np.uint64(16)
                bucket = (flat >> np.uint64(16)) * np.uint64(buckets) >> np.uint64(SIG_BITS - 16)
                cuts = np.searchsorted(bucket, np.arange(buckets + 1, dtype=np.uint64))
                for k in range(buckets):
                    lo, hi = cuts[k], cuts[k + 1]
                    if hi > lo:
                        step = np.diff(flat[lo:hi], prepend=flat[lo])
                        # Differences of sorted values, four bytes each unless one is too wide.
                        wide = bool((step >> np.uint64(32)).any())
                        rows.append((k, "s", chunk, flat[lo : lo + 1].tobytes(), step.astype(np.uint64 if wide else np.uint32).tobytes(), owner[lo:hi].tobytes(), b"w" if wide else b""))
            for i in range(0, len(rows), 64):
                yield packed(BLOCK, rows[i : i + 64])
            ids, keys, sizes, seen, entries, sigs, held = [], [], [], set(), [], [], 0

        for batch in batches:
            for doc, text in zip(batch.column("doc_id").to_pylist(), batch.column("text").to_pylist(), strict=True):
                s = shingle(text)
                key = set_key(s) if len(s) else 0
                ids.append(doc)
                keys.append(key)
                sizes.append(len(s))
                if len(s) and key not in seen:
                    seen.add(key)
                    for band, differ in contexts(len(s), percent):
                        sig, strength, unit = signatures(s, band)
                        # Similar sets agree in partitions of strength - differ together, so in so many tags at least.
                        entries.append((key, -(-(strength - differ) // unit), len(s)))
                        sigs.append(sig)
                        held += len(sig)
                if len(ids) >= chunk_sets or held >= chunk_signatures:
                    yield from flush()
        if ids:
            yield from flush()

    return docs.select("doc_id", "text").mapInArrow(run, BLOCK_DDL)


def shared_only(table_: pa.Table) -> pa.Table:
    """Of one hash range, the signatures that two or more different blocks entries hold, back by chunk (kind r)."""
    kinds = table_.column("kind").to_pylist()
    passed = table_.filter(pa.array([k != "s" for k in kinds]))
    rows = [r for r, k in zip(table_.select(["chunk", "a", "b", "c", "d"]).to_pylist(), kinds, strict=True) if k == "s"]
    out = [(b["chunk"], b["kind"], b["chunk"], b["a"], b["b"], b["c"], b["d"]) for b in passed.to_pylist()]
    if rows:
        rows.sort(key=lambda r: r["chunk"])
        sig, block, owner = [], [], []
        for i, r in enumerate(rows):
            step = np.frombuffer(r["b"], np.uint64 if r["d"] else np.uint32).astype(np.uint64)
            sig.append(np.frombuffer(r["a"], np.uint64)[0] + np.cumsum(step, dtype=np.uint64))
            owner.append(np.frombuffer(r["c"], np.uint16))
            block.append(np.full(len(step), i, np.int32))
        sig, block, owner = map(np.concatenate, (sig, block, owner))
        order = np.argsort(sig)
        sig, block, owner = sig[order], block[order], owner[order]
        first = np.flatnonzero(np.concatenate([[True], sig[1:] != sig[:-1]]))
        count = np.diff(np.append(first, len(sig)))
        times = np.repeat(count, count)
        keep = times > 1
        sig, block, owner, times = sig[keep], block[keep], owner[keep], times[keep]
        by = np.argsort(block, kind="stable")
        cuts = np.searchsorted(block[by], np.arange(len(rows) + 1))
        for i, r in enumerate(rows):
            at = by[cuts[i] : cuts[i + 1]]
            if len(at):
                step = np.diff(sig[at], prepend=sig[at[:1]])
                wide = bool((step >> np.uint64(32)).any())
                # Frequencies only order signatures; all from 65,535 on rank alike.
                out.append((r["chunk"], "r", r["chunk"], sig[at[:1]].tobytes(), step.astype(np.uint64 if wide else np.uint32).tobytes(), owner[at].tobytes(), np.minimum(times[at], 65535).astype(np.uint16).tobytes()))
    return pa.Table.from_batches([packed(BLOCK, out)])


def judged(buckets: int):
    """Of one chunk: sets that share enough signatures, with the rarest of these, by hash range (kind k); sets with too few signatures to rely on (kind f); documents passed on (kind m)."""

    def run(t: pa.Table) -> pa.Table:
        rows = t.to_pylist()
        out = [tuple(r[c] for c in BLOCK) for r in rows if r["kind"] == "m"]
        mine = next((r for r in rows if r["kind"] == "e"), None)
        if mine is None:
            return pa.Table.from_batches([packed(BLOCK, out)])
        chunk = mine["chunk"]
        key, need, size = np.frombuffer(mine["a"], np.int64), np.frombuffer(mine["b"], np.int32), np.frombuffer(mine["c"], np.int32)
        weak = np.unique(key[need < 1])
        if len(weak):
            out.append((-1, "f", chunk, weak.tobytes(), None, None, None))
        back = [r for r in rows if r["kind"] == "r"]
        if back:
            times = [np.frombuffer(r["d"], np.uint16) for r in back]
            sig = np.concatenate([np.frombuffer(r["a"], np.uint64)[0] + np.cumsum(np.frombuffer(r["b"], np.uint32 if len(r["b"]) == 4 * len(n) else np.uint64), dtype=np.uint64) for r, n in zip(back, times, strict=True)])
            owner = np.concatenate([np.frombuffer(r["c"], np.uint16) for r in back])
            times = np.concatenate(times)
            company = np.bincount(owner, times.astype(np.float64), len(key))
            # What is counted, and ignored from the most frequent on, are the partitions of a set.
            place = owner.astype(np.int64) << TAG_BITS | (sig & np.uint64((1 << TAG_BITS) - 1)).astype(np.int64)
            places, at = np.unique(place, return_inverse=True)
            often = np.zeros(len(places))
            np.maximum.at(often, at, times)
            of = places >> TAG_BITS
            shared = np.bincount(of, minlength=len(key))
            order = np.lexsort((places, often, of))
            turn = np.empty(len(places), np.int64)
            turn[order] = np.arange(len(places)) - np.searchsorted(of[order], of[order])
            stays = (shared[of] >= need[of]) & (turn < np.maximum(1, shared[of] - np.maximum(need[of], 1) + 1))
            sig, owner = sig[stays[at]], owner[stays[at]]
            order = np.argsort(sig, kind="stable")
            sig, owner = sig[order], owner[order]
            bucket = (sig >> np.uint64(16)) * np.uint64(buckets) >> np.uint64(SIG_BITS - 16)
            cuts = np.searchsorted(bucket, np.arange(buckets + 1, dtype=np.uint64))
            for k in range(buckets):
                lo, hi = cuts[k], cuts[k + 1]
                if hi > lo:
                    of = owner[lo:hi]
                    out.append((k, "k", chunk, sig[lo:hi].tobytes(), key[of].tobytes(), size[of].tobytes(), company[of].astype(np.float32).tobytes()))
        return pa.Table.from_batches([packed(BLOCK, out)])

    return run


GROUPED = {"kind": pa.string(), "sig": pa.int64(), "x": pa.int64(), "y": pa.int64(), "nx": pa.int32(), "ny": pa.int32()}
GROUPED_DDL = "kind string, sig long, x long, y long, nx int, ny int"


def hubs_of(percent: int):
    """Of one hash range: (hub, member) pairs of sizes that can be similar (kind p) and the members x of groups of three or more, with the hub y and the company ny (kind g), equal groups once."""

    def run(t: pa.Table) -> pa.Table:
        rows = t.to_pylist()
        sig = np.concatenate([np.frombuffer(r["a"], np.uint64) for r in rows])
        key = np.concatenate([np.frombuffer(r["b"], np.int64) for r in rows])
        size = np.concatenate([np.frombuffer(r["c"], np.int32) for r in rows])
        company = np.concatenate([np.frombuffer(r["d"], np.float32) for r in rows])
        # A set may come from several chunks; its largest company counts.
        order = np.lexsort((company, key, sig))
        sig, key, size, company = sig[order], key[order], size[order], company[order]
        last = np.concatenate([(sig[1:] != sig[:-1]) | (key[1:] != key[:-1]), [True]])
        sig, key, size, company = sig[last], key[last], size[last], company[last]
        order = np.lexsort((-key, company, sig))
        sig, key, size, company = sig[order], key[order], size[order], company[order]
        first = np.flatnonzero(np.concatenate([[True], sig[1:] != sig[:-1]]))
        count = np.diff(np.append(first, len(sig)))
        hub = np.repeat(first + count - 1, count)
        pair = np.flatnonzero((np.arange(len(sig)) != hub) & (np.minimum(size, size[hub]) * np.int64(100) >= np.maximum(size, size[hub]) * np.int64(percent)))
        a, b = key[pair], key[hub[pair]]
        low, high = np.minimum(a, b), np.maximum(a, b)
        _, at = np.unique(np.stack([low, high], axis=1), axis=0, return_index=True) if len(low) else (None, np.zeros(0, int))
        # Groups of the same members and hub say the same: the first stands for all (told by 64 bits, as sets are).
        same = mixed(np.add.reduceat(mixed(key.view(np.uint64)), first)) + key[first + count - 1].view(np.uint64) * MULT
        once = np.zeros(len(first), bool)
        once[np.unique(same, return_index=True)[1]] = True
        many = np.flatnonzero(np.repeat(once & (count > 2), count))
        batches = [
            pa.RecordBatch.from_arrays([pa.array(["p"] * len(at), pa.string()), pa.array(np.zeros(len(at), np.int64)), pa.array(low[at]), pa.array(high[at]), pa.array(np.zeros(len(at), np.int32)), pa.array(np.zeros(len(at), np.int32))], names=list(GROUPED)),
            pa.RecordBatch.from_arrays([pa.array(["g"] * len(many), pa.string()), pa.array(sig[many].astype(np.int64)), pa.array(key[many]), pa.array(key[hub[many]]), pa.array(size[many]), pa.array(np.minimum(company[many], 2**31 - 128).astype(np.int32))], names=list(GROUPED)),
        ]
        return pa.Table.from_batches(batches, schema=pa.schema(GROUPED))

    return run


def marked(docs: DataFrame, ids: DataFrame) -> DataFrame:
    """docs with _marked: whether a bitmap of hashed ids, of fixed size, has the row's doc_id; never false for one in ids(_id)."""
    spot = lambda c: F.xxhash64(F.col(c).cast("long")).bitwiseAND(MAP_BITS - 1)
    word, bit = F.shiftright("_spot", 6), F.expr("shiftleft(1L, cast(_spot & 63 AS int))")
    marks = ids.select(spot("_id").alias("_spot")).groupBy(word.alias("_word")).agg(F.bit_or(bit).alias("_bits"))
    near = docs.withColumn("_spot", spot("doc_id")).withColumn("_word", word).join(F.broadcast(marks), "_word", "left")
    return near.select(*docs.columns, (F.coalesce("_bits", F.lit(0)).bitwiseAND(bit) != 0).alias("_marked"))


def likely(docs: DataFrame, wanted: DataFrame) -> DataFrame:
    """docs without most rows whose id is not in wanted(_id), so that their texts need no exchange."""
    return marked(docs, wanted).filter("_marked").select(*docs.columns)


def sets_of(docs: DataFrame, wanted: DataFrame, width: int) -> DataFrame:
    """(key, s) for wanted(doc_id), made again from the texts where these are; a few further sets may come too, and one twice."""

    def run(batches):
        shingle = Shingler(width)
        for b in batches:
            keys, sets = [], []
            for text in b.column("text").to_pylist():
                s = shingle(text)
                if len(s):
                    keys.append(set_key(s))
                    sets.append(s.view(np.int64))
            yield pa.RecordBatch.from_arrays([pa.array(keys, pa.int64()), pa.array(sets, pa.list_(pa.int64()))], names=["key", "s"])

    return likely(docs.select("doc_id", "text"), wanted.select(F.col("doc_id").alias("_id"))).select("text").mapInArrow(run, "key long, s array<long>")


def verified(spark: SparkSession, docs: DataFrame, first: DataFrame, pairs: DataFrame, percent: int, width: int) -> DataFrame:
    """Of pairs(x, y) of set keys those that link, as (a, b); first(key, doc_id) names a document for each set."""
    ends = pairs.select(F.col("x").alias("key")).union(pairs.select(F.col("y").alias("key"))).distinct()
    # One row a set even where a doc_id is repeated; the exchange by key serves the join too.
    sets = staged(spark, sets_of(docs, first.join(ends, "key").select("doc_id"), width), "sets").dropDuplicates(["key"])
    left = staged(spark, pairs.join(sets.select(F.col("key").alias("x"), F.col("s").alias("sx")), "x"), "pair-left")
    swept(spark)
    both = left.join(sets.select(F.col("key").alias("y"), F.col("s").alias("sy")), "y")
    common = F.size(F.array_intersect("sx", "sy")).cast("long")
    return both.filter(common * 100 >= (F.size("sx") + F.size("sy") - common) * percent).select(F.col("x").alias("a"), F.col("y").alias("b"))


def split_groups(spark: SparkSession, groups: DataFrame, comps: DataFrame) -> DataFrame:
    """(sig, x, hub, nx, company, comp, hub_comp) of the groups whose members are in more than one component."""
    at = groups.join(comps.withColumnRenamed("v", "x"), "x", "left").withColumn("comp", F.coalesce("comp", "x"))
    group, found = Window.partitionBy("sig"), {"lo": F.min("comp"), "hi": F.max("comp"), "hub_comp": F.max(F.when(F.col("x") == F.col("hub"), F.col("comp")))}
    split = at.select("*", *(c.over(group).alias(name) for name, c in found.items())).filter("lo <> hi")
    return staged(spark, split.drop("lo", "hi"), "open-groups")


def fitting(a: str, b: str, percent: int):
    return F.least(a, b).cast("long") * 100 >= F.greatest(a, b).cast("long") * percent


def second_star(spark: SparkSession, docs: DataFrame, sets: DataFrame, open_: DataFrame, percent: int, width: int) -> DataFrame:
    """(x, y): members outside the hub's component with the one among them that has most company."""
    outside = open_.filter(F.col("comp") != F.col("hub_comp")).select("sig", "x", "nx", "comp", "company")
    hubs = staged(spark, outside.groupBy("sig").agg(F.max(F.struct("company", "x", "nx", "comp")).alias("h")).select("sig", F.col("h.x").alias("h"), F.col("h.nx").alias("nh"), F.col("h.comp").alias("hc")), "second-hubs", few_files=True)
    met = outside.join(hubs, "sig").filter((F.col("comp") != F.col("hc")) & fitting("nx", "nh", percent))
    return met.select(F.least("x", "h").alias("x"), F.greatest("x", "h").alias("y")).distinct()


def hub_members(spark: SparkSession, open_: DataFrame) -> DataFrame:
    """(hub, x, nx, comp, hub_comp, many, held) of hubs whose members are in more than one component; held: elements of all their sets."""
    members = staged(spark, open_.select("hub", "x", "nx", "comp", "hub_comp").distinct(), "hub-members", few_files=True)
    several = members.groupBy("hub").agg(F.min("comp").alias("lo"), F.max("comp").alias("hi"), F.count("*").alias("many"), F.sum("nx").alias("held")).filter("lo <> hi").select("hub", "many", "held")
    return staged(spark, members.join(staged(spark, several, "open-hubs", few_files=True), "hub"), "open-hub-members", few_files=True)


def linked_in_hub(percent: int):
    """Of one hub's members (x, comp, hub_comp, sx): links (a, b) that join all its components that similar members join, each once."""

    def run(t: pa.Table) -> pa.Table:
        key, (_, at) = t.column("x").to_numpy(), np.unique(t.column("comp").to_numpy(), return_inverse=True)
        outside = np.flatnonzero(t.column("comp").to_numpy() != t.column("hub_comp").to_numpy())
        lists = t.column("sx").combine_chunks()
        size = lists.value_lengths().to_numpy().astype(np.int64)
        owner = np.repeat(np.arange(len(key)), size)
        _, element, times = np.unique(lists.flatten().to_numpy(), return_inverse=True, return_counts=True)
        # An element that one member alone has is common to no pair.
        some = times[element] > 1
        owner, element = owner[some], element[some]
        by = np.argsort(element, kind="stable")
        holders, first = owner[by], np.searchsorted(element[by], np.arange(len(times) + 1))
        cuts, found = np.searchsorted(owner, np.arange(len(key) + 1)), []
        for i in outside:
            mine = element[cuts[i] : cuts[i + 1]]
            n = first[mine + 1] - first[mine]
            common = np.bincount(holders[np.repeat(first[mine] - np.cumsum(n) + n, n) + np.arange(n.sum())], minlength=len(key))
            for j in np.flatnonzero((at != at[i]) & (common * 100 >= (size[i] + size - common) * percent)):
                if at[j] != at[i]:
                    found.append((int(key[i]), int(key[j])))
                    at[at == at[j]] = at[i]
        return pa.Table.from_batches([packed({"a": pa.int64(), "b": pa.int64()}, found)])

    return run


def across_in_hubs(spark: SparkSession, docs: DataFrame, sets: DataFrame, members: DataFrame, percent: int, width: int) -> DataFrame:
    """Links (a, b) across the components of hubs of bounded work, by exact counts on their members' sets, a hub at a time."""
    once = sets_of(docs, sets.join(members.select(F.col("x").alias("key")).distinct(), "key").select("doc_id"), width)
    once = staged(spark, once, "hub-sets").dropDuplicates(["key"]).select(F.col("key").alias("x"), F.col("s").alias("sx"))
    return members.select("hub", "x", "comp", "hub_comp").join(once, "x").groupBy("hub").applyInArrow(linked_in_hub(percent), "a long, b long")


def across_by_differences(spark: SparkSession, docs: DataFrame, sets: DataFrame, members: DataFrame, percent: int, width: int) -> DataFrame:
    """(x, y): members of a hub's groups, of different components, whose differences from the core leave a similarity possible.

    With d the size of a member's difference from the core and n its own: x and m are similar if and only if
    (100 + t) |x - m| <= (100 - t) (nx + nm), and |x - m| = dx + dm less twice what their differences share.  With
    c = (100 + t) d - (100 - t) n they are linked for certain where cx + cm <= 0, and otherwise share at least
    (cx + cm) / (2 (100 + t)) elements of their differences, which is more than none.
    """
    whole, less = 100 + percent, 100 - percent
    sets_at, near_at = fresh_dir(spark, "open-sets"), fresh_dir(spark, "open-members")
    once = staged(spark, sets_of(docs, sets.join(members.select(F.col("x").alias("key")).distinct(), "key").select("doc_id"), width), "open-sets", path=sets_at).dropDuplicates(["key"])
    near = staged(spark, members.join(once.select(F.col("key").alias("x"), F.col("s").alias("sx")), "x"), "open-members", path=near_at)
    removed(spark, sets_at)
    held = near.select("hub", "many", F.explode("sx").alias("e")).groupBy("hub", "many", "e").agg(F.count("*").alias("f"))
    core = staged(spark, held.filter(F.col("f") * 2 > F.col("many")).groupBy("hub").agg(F.collect_list("e").alias("core")), "cores", few_files=True)
    both = near.join(core, "hub", "left").withColumn("core", F.coalesce("core", F.array().cast("array<bigint>")))
    differ = F.concat(F.array_except("core", "sx"), F.array_except("sx", "core"))
    far = staged(spark, both.select("hub", "x", "nx", "comp", "hub_comp", differ.alias("d")).withColumn("nd", F.size("d")).withColumn("c", (whole * F.col("nd") - less * F.col("nx")).cast("long")), "far")
    removed(spark, near_at)
    nearest = staged(spark, far.groupBy("hub").agg(F.min(F.struct("c", "x", "comp")).alias("z")).select("hub", F.col("z.c").alias("least"), F.col("z.x").alias("z"), F.col("z.comp").alias("zcomp")), "nearest", few_files=True)
    placed_in = far.join(nearest, "hub")
    star = placed_in.filter((F.col("comp") != F.col("zcomp")) & (F.col("c") + F.col("least") <= 0)).select(F.least("x", "z").alias("x"), F.greatest("x", "z").alias("y"))
    # What the members of one component alone have is common to no pair that is looked for: it only takes the first places.
    same, own = Window.partitionBy("hub", "e"), Window.partitionBy("hub", "x")
    each = far.select("hub", "x", "comp", F.explode("d").alias("e")).select("hub", "x", "e", F.count("*").over(same).alias("often"), F.min("comp").over(same).alias("lo"), F.max("comp").over(same).alias("hi"))
    each = each.filter("lo <> hi").select("hub", "x", "e", "often")
    turned = each.withColumn("kept", F.count("*").over(own)).withColumn("turn", F.row_number().over(own.orderBy("often", "e")))
    placed = turned.join(placed_in.select("hub", "x", "nx", "comp", "hub_comp", "nd", "c", "least"), ["hub", "x"]).withColumn("at", F.col("nd") - F.col("kept") + F.col("turn"))
    least_common = lambda c: F.greatest(F.lit(1), F.ceil(c / (2.0 * whole) - 1e-9))
    placed = staged(spark, placed.filter(F.col("at") <= F.col("nd") - least_common(F.col("c") + F.col("least")) + 1), "placed-differences")
    m = placed.select("hub", "e", "x", "nx", "comp", "nd", "at", "c")
    o = placed.filter(F.col("comp") != F.col("hub_comp")).select("hub", "e", F.col("x").alias("y"), F.col("nx").alias("ny"), F.col("comp").alias("comp2"), F.col("nd").alias("nd2"), F.col("at").alias("at2"), F.col("c").alias("c2"))
    possible = 1 + F.least(F.col("nd") - F.col("at"), F.col("nd2") - F.col("at2")) >= least_common(F.col("c") + F.col("c2"))
    met = m.join(o, ["hub", "e"]).filter((F.col("comp") != F.col("comp2")) & possible & fitting("nx", "ny", percent))
    return star.union(met.select(F.least("x", "y").alias("x"), F.greatest("x", "y").alias("y"))).distinct()


def unreliable_pairs(spark: SparkSession, docs: DataFrame, weak: DataFrame, percent: int, width: int, block: int = 500) -> DataFrame | None:
    """(x, y) of each set in weak(key, doc_id) with every similar set, by a scan of all documents a block of sets; such sets are about one in 10**9."""
    found = None
    rest = sorted({(r.key, r.doc_id) for r in weak.collect()})
    for at in range(0, len(rest), block):
        part = spark.createDataFrame(rest[at : at + block], "key long, doc_id long")
        some = sets_of(docs, part, width).join(F.broadcast(part.select("key")), "key", "left_semi").dropDuplicates(["key"])
        sets = [(r.key, np.array(r.s, np.int64).view(np.uint64)) for r in some.collect()]
        shared = spark.sparkContext.broadcast(sets)

        def run(batches, shared=shared):
            shingle = Shingler(width)
            for b in batches:
                hits = []
                for t in b.column("text").to_pylist():
                    s = shingle(t)
                    for key, other in shared.value if len(s) else ():
                        if min(len(s), len(other)) * 100 >= max(len(s), len(other)) * percent and (mine := set_key(s)) != key:
                            hits.append((min(mine, key), max(mine, key)))
                yield packed({"x": pa.int64(), "y": pa.int64()}, hits)

        one = docs.select("text").mapInArrow(run, "x long, y long").distinct()
        found = one if found is None else found.union(one)
    return found


def near_duplicates(spark: SparkSession, docs: DataFrame, percent: int = 75, width: int = 5, block_bytes: int = 4 << 20) -> DataFrame:
    """docs(doc_id, text) to doc_id, n_shingles, component_id."""
    docs = docs.select("doc_id", "text")
    buckets = max(64, math.ceil(text_bytes(docs, "text") / block_bytes))
    blocks = signed_blocks(docs, percent, buckets, width)
    answers = blocks.groupBy("grp").applyInArrow(shared_only, BLOCK_DDL)
    kept_at = fresh_dir(spark, "kept-signatures")
    kept = staged(spark, answers.groupBy("chunk").applyInArrow(judged(buckets), BLOCK_DDL), "kept-signatures", by=["kind"], path=kept_at)
    swept(spark)
    grouped = staged(spark, kept.filter("kind = 'k'").groupBy("grp").applyInArrow(hubs_of(percent), GROUPED_DDL), "groups", by=["kind"])
    # The signatures themselves (kind k) are in their groups now; only members and weak sets are read again.
    removed(spark, f"{kept_at}/kind=k")

    def members(batches):
        for b in batches:
            for ids, keys, sizes, known in zip(*(b.column(c).to_pylist() for c in "abcd"), strict=True):
                yield pa.RecordBatch.from_arrays([pa.array(np.frombuffer(ids, np.int64), mask=np.frombuffer(known, np.uint8) == 0), pa.array(np.frombuffer(keys, np.int64)), pa.array(np.frombuffer(sizes, np.int32).astype(np.int64))], names=["doc_id", "key", "n_shingles"])

    docs_of = staged(spark, kept.filter("kind = 'm'").select("a", "b", "c", "d").mapInArrow(members, "doc_id long, key long, n_shingles long"), "members", few_files=True)
    sets = staged(spark, docs_of.filter("n_shingles > 0").groupBy("key").agg(F.min("doc_id").alias("doc_id")), "sets-first", few_files=True)

    pairs = grouped.filter("kind = 'p'").select("x", "y").distinct()
    weak = kept.filter("kind = 'f'")
    if not weak.isEmpty():
        keys = weak.select(F.col("a")).mapInArrow(lambda it: (pa.RecordBatch.from_arrays([pa.array(np.concatenate([np.frombuffer(x, np.int64) for x in b.column("a").to_pylist()]))], names=["key"]) for b in it if b.num_rows), "key long").distinct()
        more = unreliable_pairs(spark, docs, sets.join(keys, "key"), percent, width)
        pairs = pairs.union(more).distinct() if more is not None else pairs
    pairs = staged(spark, pairs, "pairs", few_files=True)
    links = staged(spark, verified(spark, docs, sets, pairs, percent, width), "links", few_files=True)
    comps = components(spark, links)
    swept(spark)

    # Groups that the hubs' links leave in several components; what is one component stays one.
    open_ = split_groups(spark, grouped.filter("kind = 'g'").select("sig", "x", F.col("y").alias("hub"), "nx", F.col("ny").alias("company")), comps)
    more = staged(spark, second_star(spark, docs, sets, open_, percent, width).join(pairs, ["x", "y"], "left_anti"), "more-pairs", few_files=True)
    if not more.isEmpty():
        fresh = staged(spark, verified(spark, docs, sets, more, percent, width), "more-links", few_files=True)
        pairs = pairs.unionByName(more)
        if not fresh.isEmpty():
            links = links.unionByName(fresh)
            comps = components(spark, links)
            open_ = split_groups(spark, open_.select("sig", "x", "hub", "nx", "company"), comps)
    members = hub_members(spark, open_)
    swept(spark)
    small = (F.col("many") * F.col("held") <= HUB_WORK) & (F.col("held") <= HUB_HELD)
    fresh = staged(spark, across_in_hubs(spark, docs, sets, members.filter(small), percent, width), "hub-links", few_files=True)
    large = members.filter(~small)
    if not large.isEmpty():
        more = staged(spark, across_by_differences(spark, docs, sets, large, percent, width).join(pairs, ["x", "y"], "left_anti"), "more-pairs", few_files=True)
        if not more.isEmpty():
            fresh = fresh.unionByName(staged(spark, verified(spark, docs, sets, more, percent, width), "more-links", few_files=True))
    if not fresh.isEmpty():
        comps = components(spark, links.unionByName(fresh))

    linked = comps.withColumnRenamed("v", "key").join(sets, "key")
    names = linked.groupBy("comp").agg(F.min("doc_id").alias("component_id"))
    by_set = sets.join(linked.select("key", "comp").join(names, "comp").select("key", "component_id"), "key", "left").select("key", F.coalesce("component_id", "doc_id").alias("component_id"))
    by_set = staged(spark, by_set, "set-components", few_files=True)
    some = docs_of.filter("n_shingles > 0").join(by_set, "key").select("doc_id", "n_shingles", "component_id")
    none = docs_of.filter("n_shingles = 0").select("doc_id", "n_shingles", F.col("doc_id").alias("component_id"))
    return some.unionByName(none)


def op4_ngram_jaccard(spark: SparkSession, sf_dir: str) -> DataFrame:
    return near_duplicates(spark, table(spark, sf_dir, "documents"))


OP4_SQL = r"""
WITH RECURSIVE w AS (SELECT doc_id, regexp_extract_all(translate(coalesce(text, ''), 'ABCDEFGHIJKLMNOPQRSTUVWXYZ', 'abcdefghijklmnopqrstuvwxyz'), '[^\x20\x09-\x0D]+') AS words FROM documents),
s AS (SELECT DISTINCT doc_id, array_to_string(words[i:i + 4], ' ') AS shingle FROM (SELECT doc_id, words, unnest(range(1, greatest(len(words) - 4, 1) + 1)) AS i FROM w WHERE len(words) > 0)),
n AS (SELECT doc_id, count(*) AS n FROM s GROUP BY doc_id),
c AS (SELECT a.doc_id AS x, b.doc_id AS y, count(*) AS common FROM s a JOIN s b ON a.shingle = b.shingle AND a.doc_id < b.doc_id GROUP BY 1, 2),
l AS (SELECT x, y FROM c JOIN n p ON p.doc_id = x JOIN n q ON q.doc_id = y WHERE 100 * common >= 75 * (p.n + q.n - common)),
e AS (SELECT x, y FROM l UNION ALL SELECT y, x FROM l),
r AS (SELECT doc_id, doc_id AS reached FROM documents UNION SELECT r.doc_id, e.y FROM r JOIN e ON e.x = r.reached)
SELECT d.doc_id, coalesce(n.n, 0)::BIGINT AS n_shingles, d.c AS component_id
FROM (SELECT doc_id, min(reached) AS c FROM r GROUP BY 1) d LEFT JOIN n USING (doc_id)
"""
