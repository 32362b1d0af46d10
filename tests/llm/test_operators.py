"""Each operator against brute force, a round trip or a reference library, and on odd inputs."""

import hashlib
import math
import random
import zlib
from collections import Counter

import numpy as np
import pyarrow as pa
import pytest
from pyspark.sql import functions as F

from rowbridge.llm import bpe, chat, mixing, ordinal, partenum, quality, suffixtree, topk, toxicity, warc
from rowbridge.llm.common import fresh_dir
from rowbridge.llm.components import components

SF = "/root/testdata/sf0.001"
DOC = "doc_id long, text string, lang string, source string, n_chars long, key long, size long, score double, kind string"


def docs_of(spark, rows):
    """Rows (doc_id, text[, source]) with extra columns whose names clash with internal ones."""
    return spark.createDataFrame([(r[0], r[1], "en", r[2] if len(r) > 2 else "s", 0, 1, 2, 3.0, "x") for r in rows], DOC)


def words(text):
    return (text or "").encode().lower().split()


def shingles(text):
    w = words(text)
    if not w:
        return set()
    return {tuple(w[i : i + 5]) for i in range(max(1, len(w) - 4))} if len(w) >= 5 else {tuple(w)}


ODD = [(0, None), (1, ""), (2, "  \n\t "), (3, "one"), (3, "one"), (None, "one two"), (5, "a b c d e f " * 3000), (6, "ünï Ⅷ  x \x1c y"), (7, "A B C D"), (8, "a b c d")]


# --- archives
def test_warc_round_trip_and_revisits(spark):
    rows = [(1, "u", "<p>x</p>"), (2, "u 2\n", "<p>x</p>"), (2, "u 2\n", "<p>x</p>"), (3, None, None), (4, "v", ""), (5, "w", "é" * 5000), (None, "n", "only"), (7, "z", "y\r\n\r\nWARC/1.1")]
    df = spark.createDataFrame([(*r, 9) for r in rows], "page_id long, url string, html string, sha long")
    out = fresh_dir(spark, "t")
    manifest = warc.write_warc(spark, df, out, roll_bytes=200, shard_bytes=4000)
    assert manifest.agg(F.sum("records")).first()[0] == len(rows)
    got = warc.read_warc(spark, out).collect()
    assert len(got) == len(rows) and all(r.digest_ok for r in got)
    kinds = Counter((r.key, r.record_type, r.refers_key) for r in got)
    assert kinds[("1", "response", None)] == 1 and kinds[("2", "revisit", "1")] == 2
    assert kinds[("3", "response", None)] == 1 and kinds[("4", "revisit", "3")] == 1 and kinds[(None, "response", None)] == 1
    payload = {r.key: bytes(r.payload).decode() for r in got if r.record_type == "response"}
    assert payload["5"] == "é" * 5000 and payload["7"] == "y\r\n\r\nWARC/1.1" and payload["3"] == ""
    again = fresh_dir(spark, "t")
    second = warc.write_warc(spark, df, again, roll_bytes=200, shard_bytes=4000)
    assert sorted(r.sha256 for r in manifest.collect()) == sorted(r.sha256 for r in second.collect())


def test_warc_small_payloads_may_all_be_responses(spark):
    df = spark.createDataFrame([(1, "u", "ab"), (2, "u", "ab")], "page_id long, url string, html string")
    out = fresh_dir(spark, "t")
    warc.write_warc(spark, df, out, revisit_min_bytes=10)
    assert {r.record_type for r in warc.read_warc(spark, out).collect()} == {"response"}


def test_warc_empty(spark):
    out = fresh_dir(spark, "t")
    assert warc.write_warc(spark, spark.createDataFrame([], "page_id long, url string, html string"), out).count() == 0
    assert warc.read_warc(spark, out).count() == 0


# --- mixing
def filled(sizes, cycle=(1, 2, 3), cap=3):
    """Water-filling by rounds: clamp what is above its cap, share the rest again."""
    names = sorted((s for s in sizes if s is not None)) + ([None] if None in sizes else [])
    w = {s: cycle[i % len(cycle)] for i, s in enumerate(names)}
    target, open_, left = {}, set(names), sum(sizes.values())
    while open_:
        total = sum(w[s] for s in open_)
        over = [s for s in open_ if left * w[s] / total > cap * sizes[s]]
        if not over:
            target |= {s: left * w[s] / total for s in open_}
            break
        for s in over:
            target[s] = cap * sizes[s]
            open_.discard(s)
        left = sum(sizes.values()) - sum(target.values())
    return target


def test_mixing_reaches_targets(spark):
    rng = random.Random(1)
    rows = [(i, " ".join(["w"] * rng.randint(0, 60)), rng.choice(["a", "a", "a", "b", "c", "é", None])) for i in range(400)] + [(None, "x y", "a"), (5, None, "zz"), (6, "one", "tiny"), (6, "one", "tiny")]
    got = mixing.mix(spark, docs_of(spark, rows).drop("size")).collect()
    assert len(got) == len(rows)
    sizes = Counter()
    for r in rows:
        sizes[r[2]] += len((r[1] or "").split())
    goal = filled(dict(sizes))
    taken = Counter()
    for r in got:
        assert abs(r.target - goal[r.source]) < 1e-6 and r.source_size == sizes[r.source] and r.taken <= 3 * r["size"]
        taken[r.source] += r.taken
    assert all(abs(taken[s] - goal[s]) <= 1 for s in goal)
    again = mixing.mix(spark, docs_of(spark, rows).drop("size")).collect()
    assert Counter((r.doc_id, r.taken) for r in got) == Counter((r.doc_id, r.taken) for r in again)


def test_mixing_empty_and_all_blank(spark):
    assert mixing.mix(spark, docs_of(spark, []).drop("size")).count() == 0
    assert [r.taken for r in mixing.mix(spark, docs_of(spark, [(1, None)]).drop("size")).collect()] == [0]


# --- chats
def test_chat_round_trip(spark):
    rows = [(1, 0, "user", "hi <|im_end|> \\p \\s <\\p"), (1, 1, "assistant", "a"), (1, 2, "assistant", None), (1, 3, "us\ner|<|x", "z"), (2, None, None, ""), (None, 1, "assistant", "<|im_part|>"), (3, 1, "assistant", "same"), (3, 1, "assistant", "same")]
    df = spark.createDataFrame([(*r, 1) for r in rows], "conv_id long, turn long, role string, text string, turns long")
    out = chat.format_chats(df).withColumn("back", chat.parsed_turns(F.col("formatted"))).withColumn("loss", chat.loss_text(F.col("formatted"), F.col("loss_spans"))).collect()
    got = {r.conv_id: r for r in out}
    assert [(t.role, t.text) for t in got[1].back] == [("user", rows[0][3]), ("assistant", "a"), ("assistant", ""), ("us\ner|<|x", "z")]
    assert got[1].loss == "a" and got[1].n_messages == 3
    assert [(t.role, t.text) for t in got[2].back] == [("", "")] and got[None].loss == "<|im_part|>"
    assert len(got[3].back) == 2 and got[3].loss == "samesame" and got[3].n_messages == 1
    assert chat.format_chats(df.limit(0)).count() == 0


# --- near duplicates
def brute_components(rows):
    sets = [shingles(r[1]) for r in rows]
    of = list(range(len(rows)))

    def top(i):
        while of[i] != i:
            i = of[i]
        return i

    for i in range(len(rows)):
        for j in range(i):
            a, b = sets[i], sets[j]
            if a and b and 100 * len(a & b) >= 75 * len(a | b):
                of[top(i)] = top(j)
    groups = {}
    for i, r in enumerate(rows):
        if sets[i]:
            groups.setdefault(top(i), []).append(r[0])
    return Counter((r[0], len(sets[i]), min((x for x in groups[top(i)] if x is not None), default=None) if sets[i] else r[0]) for i, r in enumerate(rows))


def corpus(seed, n=260):
    """Copies, near copies of several strengths, and texts that share a long passage."""
    rng = random.Random(seed)
    word = lambda: "".join(rng.choice("abcdefg") for _ in range(4))
    passage, base, rows = [word() for _ in range(60)], [[word() for _ in range(rng.choice([6, 30, 90, 300]))] for _ in range(8)], []
    for i in range(n):
        kind = rng.random()
        if kind < 0.5:
            w = list(rng.choice(base))
            for _ in range(int(len(w) * rng.choice([0, 0.01, 0.02, 0.03, 0.05]))):
                w[rng.randrange(len(w))] = word()
        elif kind < 0.75:
            w = passage + [word() for _ in range(rng.choice([2, 10, 20, 60]))]
        else:
            w = [word() for _ in range(rng.randint(1, 120))]
        rows.append((i, " ".join(w)))
    return rows


@pytest.mark.parametrize("seed", [1, 2, 3])
def test_near_duplicates_equal_brute_force(spark, seed):
    rows = corpus(seed)
    got = partenum.near_duplicates(spark, docs_of(spark, rows), block_bytes=2000).collect()
    assert Counter((r.doc_id, r.n_shingles, r.component_id) for r in got) == brute_components(rows)


@pytest.mark.parametrize("work", [0, 20_000, None])
def test_near_duplicates_of_small_and_large_hubs_equal_brute_force(spark, monkeypatch, work):
    """Small hubs go without the joins on single elements, large ones through them; either way, and mixed, no link is lost."""
    if work is not None:
        monkeypatch.setattr(partenum, "HUB_WORK", work)
    seen, plain = set(), partenum.staged
    monkeypatch.setattr(partenum, "staged", lambda spark, df, name, **how: (seen.add(name), plain(spark, df, name, **how))[1])
    rows = corpus(2)
    got = partenum.near_duplicates(spark, docs_of(spark, rows), block_bytes=2000).collect()
    assert Counter((r.doc_id, r.n_shingles, r.component_id) for r in got) == brute_components(rows)
    assert ("placed-differences" in seen) == (work is not None)


def test_links_in_a_hub_join_what_is_similar():
    rng = np.random.default_rng(8)
    base = [rng.integers(-(2**62), 2**62, n) for n in (40, 41, 200)]
    sets = [np.unique(np.concatenate([rng.permutation(b)[: int(len(b) * rng.choice([0.8, 0.9, 1.0]))], rng.integers(-(2**62), 2**62, rng.integers(0, 9))])) for b in base for _ in range(12)]
    comp = [i if i % 3 else 0 for i in range(len(sets))]
    t = pa.table({"x": pa.array(range(len(sets)), pa.int64()), "comp": pa.array(comp, pa.int64()), "hub_comp": pa.array([0] * len(sets), pa.int64()), "sx": pa.array([s.tolist() for s in sets], pa.list_(pa.int64()))})
    similar = {(a, b) for a in range(len(sets)) for b in range(len(sets)) if comp[a] != comp[b] and 100 * len(np.intersect1d(sets[a], sets[b])) >= 75 * len(np.union1d(sets[a], sets[b]))}

    def groups(links):
        of = list(comp)
        for a, b in links:
            of = [of[b] if c == of[a] else c for c in of]
        return {frozenset(i for i, c in enumerate(of) if c == d) for d in of}

    got = [tuple(r.values()) for r in partenum.linked_in_hub(75)(t).to_pylist()]
    assert got and set(got) <= similar and groups(got) == groups(similar) and len(got) < len(sets)


def test_near_duplicates_odd_rows(spark):
    got = partenum.near_duplicates(spark, docs_of(spark, ODD)).collect()
    assert Counter((r.doc_id, r.n_shingles, r.component_id) for r in got) == brute_components(ODD)
    assert partenum.near_duplicates(spark, docs_of(spark, [])).count() == 0


def test_similar_sets_share_a_signature_or_are_flagged():
    rng = np.random.default_rng(5)
    for size in (1, 3, 7, 40, 63, 64, 100, 255, 300, 1100):
        for _ in range(10):
            a = np.unique(rng.integers(1, 2**63, size, dtype=np.uint64))
            keep = rng.random(len(a)) > 0.1
            b = np.unique(np.concatenate([a[keep], rng.integers(1, 2**63, size // 20, dtype=np.uint64)]))
            common = len(np.intersect1d(a, b))
            if not len(b) or 100 * common < 75 * (len(a) + len(b) - common):
                continue
            ca, cb = dict(partenum.contexts(len(a), 75)), dict(partenum.contexts(len(b), 75))
            best = []
            for band in ca.keys() & cb.keys():
                (sa, pa_, ua), (sb, pb, ub) = partenum.signatures(a, band), partenum.signatures(b, band)
                shared = len(np.unique(np.intersect1d(sa, sb) & np.uint64((1 << partenum.TAG_BITS) - 1)))
                assert shared * ua >= pa_ - ca[band] >= 1 and shared * ub >= pb - cb[band] >= 1
                best.append(shared)
            assert max(best) >= 1


def test_subsets_of_several_cells():
    a = np.unique(np.random.default_rng(1).integers(1, 2**63, 200, dtype=np.uint64))
    sig, strength, unit = partenum.signatures(a, 1, (40, 4, 2))
    other = partenum.signatures(a[2:], 1, (40, 4, 2))[0]
    assert unit == 3 and strength > 60 and len(np.intersect1d(sig, other)) > 0
    # Signatures hold several cells: one element taken out spoils two of three subsets in its partition alone.
    n1, n2, k2 = partenum.band_plan(partenum.band_of(200))
    sig, less = partenum.signatures(a, partenum.band_of(200))[0], partenum.signatures(a[1:], partenum.band_of(200))[0]
    assert n2 - k2 == 2 and 1 <= len(np.setdiff1d(sig, less)) <= 2 and len(sig) <= 3 * n1


def test_templated_documents_join_in_proportion(spark, monkeypatch):
    """Documents of one template share 80 % of their words, yet nothing links: what is joined grows as they do."""
    rng = random.Random(3)
    word = lambda: "".join(rng.choice("abcdefghij") for _ in range(6))
    template = [word() for _ in range(240)]
    joined, plain = {}, partenum.staged

    def counting(spark, df, name, **how):
        out = plain(spark, df, name, **how)
        if name in ("more-pairs", "placed-differences", "pairs"):
            joined[n] = joined.get(n, 0) + out.count()
        return out

    monkeypatch.setattr(partenum, "staged", counting)
    for n in (400, 800):
        rows = [(i, " ".join(template + [word() for _ in range(60)])) for i in range(n)]
        got = partenum.near_duplicates(spark, docs_of(spark, rows)).collect()
        assert all(r.component_id == r.doc_id for r in got) and len(got) == n
    assert joined[800] <= 2.2 * max(joined[400], 400) and joined[800] < 50 * 800


def test_unreliable_sets_are_compared_directly(spark):
    rows = corpus(4, 40)
    df = docs_of(spark, rows)
    shingle = partenum.Shingler()
    weak = spark.createDataFrame([(partenum.set_key(shingle(rows[i][1])), rows[i][0]) for i in range(5)], "key long, doc_id long")
    got = partenum.unreliable_pairs(spark, df, weak, 75, 5, block=2).collect()
    sizes = {partenum.set_key(shingle(t)): len(shingle(t)) for _, t in rows}
    expected = set()
    for i in range(5):
        k = partenum.set_key(shingle(rows[i][1]))
        expected |= {(min(k, o), max(k, o)) for o in sizes if o != k and min(sizes[o], sizes[k]) * 100 >= max(sizes[o], sizes[k]) * 75}
    assert {(r.x, r.y) for r in got} == expected


def test_components_of_a_long_chain(spark):
    edges = spark.createDataFrame([(i, i + 1) for i in range(60)] + [(100, 101), (200, 200)], "a long, b long")
    got = {r.v: r.comp for r in components(spark, edges).collect()}
    assert all(got[i] == 0 for i in range(61)) and got[101] == 100 and 200 not in got


# --- classifiers
def test_toxicity_learns_planted_words(spark):
    docs, labels = spark.read.parquet(f"{SF}/../sf0.01/documents.parquet"), spark.read.parquet(f"{SF}/../sf0.01/labels.parquet")
    got = {r.doc_id: r for r in toxicity.op5_toxicity(spark, f"{SF}/../sf0.01").collect()}
    assert len(got) == docs.count()
    held = [r for r in labels.collect() if got[r.doc_id].held_out]
    assert all((zlib.crc32(str(i).encode()) % 5 == 0) == r.held_out for i, r in got.items())
    right = sum(got[r.doc_id].predicted == r.toxic for r in held)
    assert len(held) > 50 and right / len(held) > 0.95  # 45 toxic rows to learn from


def test_classifiers_on_odd_rows(spark):
    model = np.zeros(1 << toxicity.BITS), -2.0
    got = toxicity.score_toxicity(spark, docs_of(spark, ODD), model).collect()
    assert len(got) == len(ODD) and all(abs(r.score - 1 / (1 + math.exp(2))) < 1e-9 for r in got)
    labels = spark.createDataFrame([(1, None), (None, 1)], "doc_id long, toxic int")
    w, b = toxicity.fit_toxicity(docs_of(spark, ODD), labels)
    assert not w.any() and b == 0.0
    q = ordinal.fit_quality(docs_of(spark, ODD), spark.createDataFrame([], "doc_id long, quality int, toxic int"))
    assert all(0 <= r.tail_probability <= 1 for r in ordinal.score_quality(spark, docs_of(spark, ODD), q).collect())


def test_first_step_follows_the_log_count_ratios():
    lists, y = [[0, 1], [0, 2], [1, 2, 3], [3], [0]], [1, 1, 0, 0, 0]
    starts, flat = np.cumsum([0, *map(len, lists)]), np.concatenate(lists).astype(np.int32)
    got, bias = toxicity.fit_nb_linear(np.array(y, float), starts, flat, 2, steps=1, reg=0.0, rate=0.01)
    slope = 0.0
    for f in range(4):
        p, n = (sum(f in d and c == k for d, c in zip(lists, y)) for k in (1, 0))
        ratio, grad = math.log((p + 1) / 4) - math.log((n + 1) / 5), 0.0
        for d, c in zip(lists, y):
            grad += (f in d) * (0.5 - c) * (0.5 / 2 if c else 0.5 / 3) * ratio
        assert abs(got[f] + 0.01 * grad / (abs(grad) + 1e-6) * ratio) < 1e-5
    for c in y:
        slope += (0.5 - c) * (0.5 / 2 if c else 0.5 / 3)
    assert abs(bias + 0.1 * slope) < 1e-9


def test_ordinal_fit_is_the_likeliest():
    rng = np.random.default_rng(1)
    lists = [list(rng.choice(4, rng.integers(1, 4), replace=False)) for _ in range(80)]
    y = np.array([min(2, max(0, int(rng.normal(1 + (0 in d) - (3 in d), 0.8) + 0.5))) for d in lists], float)
    starts, flat = np.cumsum([0, *map(len, lists)]), np.concatenate(lists).astype(np.int32)
    w, cuts = ordinal.fit_ordinal(y, starts, flat, np.full(80, 1 / 80), 2, 3, steps=3000, reg=1e-2)

    def loss(w, cuts):
        total = 0.005 * sum(x * x for x in w)
        for d, g in zip(lists, y):
            z = sum(w[f] for f in d) / math.sqrt(len(d))
            below = [0.0, *(1 / (1 + math.exp(z - c)) for c in cuts), 1.0]
            total -= math.log(below[int(g) + 1] - below[int(g)]) / 80
        return total

    best = loss(w, cuts)
    for i in range(6):
        for move in (-0.1, 0.1):
            other = np.concatenate([w, cuts])
            other[i] += move
            assert loss(other[:4], other[4:]) > best


def test_ordinal_orders_grades(spark):
    got = {r.doc_id: r for r in ordinal.op9_ordinal(spark, f"{SF}/../sf0.01").collect()}
    labels = spark.read.parquet(f"{SF}/../sf0.01/labels.parquet").collect()
    mean = {q: np.mean([got[r.doc_id].expected_grade for r in labels if r.quality == q and got[r.doc_id].held_out]) for q in (0, 1)}
    assert mean[1] > mean[0] + 0.3
    cuts = ordinal.cut_points(np.array([-1.0, 0.3, -0.2]))
    assert (np.diff(cuts) > 0).all() and np.allclose(ordinal.probabilities(np.array([0.3, -5.0]), cuts).sum(axis=1), 1)


# --- quality
def brute_quality(text):
    text = text or ""
    w = [x.decode() for x in text.encode().split()]
    windows = Counter(tuple(w[i : i + 8]) for i in range(len(w) - 7))
    hit = set()
    for i in range(len(w) - 7):
        if windows[tuple(w[i : i + 8])] > 1:
            hit |= set(range(i, i + 8))
    seen, dup = set(), 0
    for line in text.split("\n"):
        if line.encode().split():
            dup += line in seen
            seen.add(line)
    return len(w), sum(map(len, w)), sum(text.count(c) for c in "#*$%&|<>"), dup, len(hit), len(w) < 20 or 100 * len(hit) > 30 * len(w)


def test_quality_equals_brute_force(spark):
    rng = random.Random(3)
    rows = ODD + [(100 + i, "\n".join(rng.choice(["a b c", "x y z * #", "q w e r t y u i o p", "", " "]) for _ in range(rng.randint(1, 40)))) for i in range(60)]
    rows += [(r.doc_id + 1000, r.text) for r in spark.read.parquet(f"{SF}/documents.parquet").collect()]
    got = quality.repetition(docs_of(spark, rows)).collect()
    mine = Counter((r.doc_id, r.n_words, r.word_chars, r.n_symbols, r.n_dup_lines, r.n_repeat_words, r.base_failed) for r in got)
    assert mine == Counter((r[0], *brute_quality(r[1])) for r in rows)
    assert all(not (r.base_failed and r.kept) for r in got)
    assert quality.repetition(docs_of(spark, [])).count() == 0


# --- BPE
def test_bpe_equals_the_library(spark):
    tokenizers = pytest.importorskip("tokenizers")
    spec = bpe.tokenizer_spec()
    library, mine = tokenizers.Tokenizer.from_str(spec), bpe.WordBpe(spec, cache_words=50)
    texts = [t or "" for _, t in ODD] + [r.text for r in spark.read.parquet(f"{SF}/documents.parquet").collect()]
    texts += ["<|endoftext|>x<|startoftext|> <|ENDOFTEXT|> it's WE'LL 123 ΣΑΣ İ ǅ 漢字 😀 \x00 \x85 é 'S", "a" * 3000]
    for t in texts:
        ids = library.encode(t, add_special_tokens=False).ids
        assert mine.encode(t) == ids and mine.decode(ids) == library.decode(ids, skip_special_tokens=False)
    got = bpe.encoded(spark, docs_of(spark, ODD)).collect()
    for r in got:
        ids = library.encode(r.text or "", add_special_tokens=False).ids
        assert r.ids == ids and r.n_tokens == len(ids) and r.ids_sha256 == hashlib.sha256(" ".join(map(str, ids)).encode()).hexdigest()
        assert r.decoded_sha256 == hashlib.sha256(library.decode(ids, skip_special_tokens=False).encode()).hexdigest()


# --- language model
def brute_base(rows):
    train = [r for r in rows if r[0] is None or zlib.crc32(str(r[0]).encode()) % 7 != 2]
    c = Counter(w for r in train for w in words(r[1]))
    c["\n"] = len(train)
    n, v = sum(c.values()), sum(x > 0 for x in c.values())
    out = Counter()
    for i, t in rows:
        tokens = [*words(t), "\n"]
        out[(i, len(tokens), sum(c[w] > 0 for w in tokens), n, round(sum(math.log10((c[w] + 1) / (n + 1 * (v + 1))) for w in tokens), 6))] += 1
    return out


def test_suffix_tree_base_scores(spark):
    rows = ODD + [(r.doc_id + 50, r.text) for r in spark.read.parquet(f"{SF}/documents.parquet").collect()]
    got = suffixtree.word_scores(spark, docs_of(spark, rows), chunk_tokens=3000, block_bytes=1 << 16).collect()
    assert Counter((r.doc_id, r.n_tokens, r.n_known, r.train_tokens, round(r.base_score, 6)) for r in got) == brute_base(rows)
    assert all(r.score < 0 and math.isfinite(r.score) for r in got)
    assert suffixtree.word_scores(spark, docs_of(spark, [])).count() == 0


def brute_word_tree(texts, depth, gain=8.0, mass=4.0):
    """P(x | the tokens before it) by the definition, over word tokens with a start and an end mark."""
    lines = [["", *words(t), "\n"] for t in texts]
    counts = {}
    for s in lines:
        for i in range(1, len(s)):
            for d in range(0, min(i, depth) + 1):
                counts.setdefault(tuple(s[i - d : i]), Counter())[s[i]] += 1
    root = counts.get((), Counter())
    total, kept = sum(root.values()), set()

    def p(ctx, x):
        if not ctx:
            return (root[x] + 1) / (total + len(root) + 1)
        below = p(ctx[1:], x)
        return (counts[ctx][x] + mass * below) / (sum(counts[ctx].values()) + mass) if ctx in kept else below

    for c in sorted(counts, key=len):
        n = sum(counts[c].values())
        if c and n >= 2 and sum(k * (math.log(k / n) - math.log(p(c[1:], x))) for x, k in counts[c].items()) >= gain:
            kept.add(c)

    def score(text):
        s = ["", *words(text), "\n"]
        return sum(math.log10(p(tuple(s[max(0, i - depth) : i]), s[i])) for i in range(1, len(s)))

    return kept, score


def test_word_tree_equals_brute_force(spark):
    rows = ODD[:6] + ODD[7:] + [(r.doc_id + 50, r.text) for r in spark.read.parquet(f"{SF}/documents.parquet").limit(40).collect()]
    rows += [(900, rows[-1][1]), (901, rows[-1][1]), (902, "p x y q r x y s " * 30)]
    kept, score = brute_word_tree([t for i, t in rows if i is None or zlib.crc32(str(i).encode()) % 7 != 2], 3)
    assert {len(c) for c in kept} == {1, 2, 3}
    got = suffixtree.word_scores(spark, docs_of(spark, rows), chunk_tokens=700, block_bytes=1 << 12).collect()
    assert Counter((r.doc_id, r.n_tokens, r.n_known, r.train_tokens, round(r.base_score, 6)) for r in got) == brute_base(rows)
    assert Counter((r.doc_id, round(r.score, 5)) for r in got) == Counter((i, round(score(t), 5)) for i, t in rows)
    assert suffixtree.word_scores(spark, docs_of(spark, [])).count() == 0
    held = [(i, "a b a b") for i in range(200) if zlib.crc32(str(i).encode()) % 7 == 2]
    assert all(r.score == r.base_score and r.n_known == 0 for r in suffixtree.word_scores(spark, docs_of(spark, held)).collect())


def test_suffix_tree_range_holds_few_bytes_a_position():
    """An executor's memory is that of two ranges at once: arrays of the range's size, no second copy of them."""
    import tracemalloc

    rng, n, docs, per = np.random.default_rng(0), 40_000, 20, 20
    blocks = []
    for _ in range(docs):
        symbol = rng.integers(0, 50, n)
        a = suffixtree.packed(symbol, rng.integers(0, 300, n), rng.integers(0, 9, n), rng.integers(0, 9, n))
        b = suffixtree.packed(np.full(per, n // per), np.zeros(per, np.int64), np.arange(50))
        blocks.append((lambda a=a: a, lambda b=b: b))
    tracemalloc.start()
    try:
        sums = suffixtree.range_sums(blocks, 3, 1e6, 8.0, 4.0)
        peak = tracemalloc.get_traced_memory()[1]
    finally:
        tracemalloc.stop()
    assert len(sums) == docs and all(len(s) == per and (s > 0).all() for s in sums)
    # 500,000 positions at a time in `context_logs` take up to 90 MB beside the 31 bytes a position.
    assert peak < 31 * n * docs + 90_000_000, peak


def test_only_wanted_texts_are_exchanged(spark):
    """The sets of a few documents are made without an exchange of all texts; none that is wanted is lost, a null id neither."""
    docs = docs_of(spark, [(i, f"text {i}") for i in [None, *range(-50, 2000)]]).select("doc_id", "text")
    ids = [None, -50, -1, 0, 7, 63, 64, 1999]
    got = [r.doc_id for r in partenum.likely(docs, spark.createDataFrame([(i,) for i in ids], "_id long")).collect()]
    assert set(ids) <= set(got) and len(got) <= len(ids) + 2
    assert partenum.likely(docs, spark.createDataFrame([], "_id long")).count() == 0


def test_sets_are_made_where_the_texts_are(spark):
    """However many sets are wanted, no join exchanges texts to tell their keys."""
    docs = docs_of(spark, [(i, f"text {i}") for i in [None, *range(500)]])
    shingle, ids = partenum.Shingler(), [None, 3, 499]
    keys = {partenum.set_key(shingle(f"text {i}")) for i in ids}
    wanted = spark.createDataFrame([(i, partenum.set_key(shingle(f"text {i}"))) for i in ids], "doc_id long, key long")
    before = spark.conf.get("spark.sql.autoBroadcastJoinThreshold")
    spark.conf.set("spark.sql.autoBroadcastJoinThreshold", "-1")
    try:
        sets = partenum.sets_of(docs, wanted, 5)
        assert "SortMergeJoin" not in sets._jdf.queryExecution().executedPlan().toString()
        got = [r.key for r in sets.collect()]
    finally:
        spark.conf.set("spark.sql.autoBroadcastJoinThreshold", before)
    assert keys <= set(got) and len(got) <= len(keys) + 2


def test_groups_of_the_same_members_go_on_once():
    sig, key = [5, 5, 5, 9, 9, 9, 12, 12, 12], [1, 2, 3, 1, 2, 3, 1, 2, 4]
    t = pa.table({"a": [np.array(sig, np.uint64).tobytes()], "b": [np.array(key, np.int64).tobytes()], "c": [np.full(9, 40, np.int32).tobytes()], "d": [np.ones(9, np.float32).tobytes()]})
    got = partenum.hubs_of(75)(t).to_pylist()
    assert sorted((r["sig"], r["x"], r["y"]) for r in got if r["kind"] == "g") == [(5, 1, 1), (5, 2, 1), (5, 3, 1), (12, 1, 1), (12, 2, 1), (12, 4, 1)]
    assert {(r["x"], r["y"]) for r in got if r["kind"] == "p"} == {(1, 2), (1, 3), (1, 4)}


def test_groups_are_split_in_one_exchange_by_group(spark, monkeypatch):
    groups = spark.createDataFrame([(s, x, h, 40, 9) for s, h, m in ((1, 7, (7, 8, 9)), (2, 7, (7, 8)), (3, 8, (5, 8)), (4, 6, (6, 5))) for x in m], "sig long, x long, hub long, nx int, company int")
    comps = spark.createDataFrame([(7, 7), (8, 7), (6, 5), (5, 5)], "v long, comp long")
    exchanges, plain = [], partenum.staged

    def counting(spark, df, name, few_files=False, **how):
        exchanges.append(df._jdf.queryExecution().executedPlan().toString().count("Exchange hashpartitioning") + few_files)
        return plain(spark, df, name, few_files=few_files, **how)

    monkeypatch.setattr(partenum, "staged", counting)
    before = spark.conf.get("spark.sql.autoBroadcastJoinThreshold")
    spark.conf.set("spark.sql.autoBroadcastJoinThreshold", "-1")
    try:
        got = {(r.sig, r.x, r.comp, r.hub_comp) for r in partenum.split_groups(spark, groups, comps).collect()}
    finally:
        spark.conf.set("spark.sql.autoBroadcastJoinThreshold", before)
    assert got == {(1, 7, 7, 7), (1, 8, 7, 7), (1, 9, 9, 7), (3, 5, 5, 7), (3, 8, 7, 7)}
    # Both sides of the join with components, then the groups.
    assert sum(exchanges) <= 3


def test_suffix_tree_range_of_one_last_word_is_gone_through_in_parts():
    """All positions of a frequent last word meet in one range; its sums are those of the whole range at once, in less memory."""
    import tracemalloc

    rng, n, docs = np.random.default_rng(1), 150_000, 10
    blocks, columns, lengths = [], [[], [], []], np.full(10, n // 10)
    for _ in range(docs):
        symbol, second = np.minimum(rng.zipf(1.3, n), 5000), np.minimum(rng.zipf(1.3, n), 5000) - 1
        third = np.where(second > 0, np.minimum(rng.zipf(1.3, n), 5000) - 1, 0)
        a, b = suffixtree.packed(symbol, np.zeros(n, np.int64), second, third), suffixtree.packed(lengths, np.zeros(10, np.int64), np.arange(len(np.unique(symbol))))
        blocks.append((lambda a=a: a, lambda b=b: b))
        for column, x in zip(columns, ((np.unique(symbol, return_inverse=True)[1] + 1) / 1e6, symbol, np.stack([second, third])), strict=True):
            column.append(x)
    root, symbol, (second, third) = np.concatenate(columns[0]), np.concatenate(columns[1]), np.concatenate(columns[2], axis=1)
    # No block's counts may contradict another's: a symbol has one count.
    root = root[np.unique(symbol, return_index=True)[1]][np.unique(symbol, return_inverse=True)[1]]
    blocks = [(a, lambda x=np.unique(symbol[i * n : (i + 1) * n], return_index=True)[1], i=i: suffixtree.packed(lengths, np.zeros(10, np.int64), np.rint(root[i * n : (i + 1) * n][x] * 1e6).astype(np.int64) - 1)) for i, (a, _) in enumerate(blocks)]
    whole = suffixtree.context_logs(symbol, [np.zeros(len(symbol), np.int64), second - 1, third - 1], root, np.ones(len(symbol), bool), 8.0, 4.0) / np.log(10)
    tracemalloc.start()
    try:
        sums = suffixtree.range_sums(blocks, 3, 1e6, 8.0, 4.0)
        peak = tracemalloc.get_traced_memory()[1]
    finally:
        tracemalloc.stop()
    assert np.allclose(np.concatenate(sums) / -suffixtree.FIXED, whole.reshape(-1, n // 10).sum(axis=1))
    assert peak < 31 * len(symbol) + 90_000_000, peak


def op8(spark, rows, at):
    docs_of(spark, rows).select("doc_id", "text").write.parquet(f"{at}/documents.parquet")
    return {r.doc_id: r.score for r in suffixtree.op8_suffix_tree(spark, str(at)).collect()}


def test_suffix_tree_keeps_rare_contexts_on_large_tables(spark, tmp_path):
    train = [i for i in range(400) if zlib.crc32(str(i).encode()) % 7 != 2]
    rare = "zyxwv quokka ramble tunket"
    # 400,000 further symbols: two occurrences of a context stay enough.
    held = [i for i in range(1000, 1050) if zlib.crc32(str(i).encode()) % 7 == 2]
    rows = [(train[0], rare), (train[1], rare), (held[0], rare), (held[1], "quokka zyxwv tunket ramble")] + [(i, f"filler{i % 7} text " * 500) for i in train[2:]]
    got = op8(spark, rows, tmp_path)
    assert got[held[0]] > got[held[1]] + 5


def test_suffix_tree_tells_shuffled_words(spark, tmp_path):
    train = [i for i in range(60) if zlib.crc32(str(i).encode()) % 7 != 2]
    held, other = [i for i in range(1000, 1050) if zlib.crc32(str(i).encode()) % 7 == 2][:2]
    text = "one after another the remarkable sentences came in their proper order today"
    shuffled = " ".join(sorted(text.split(), key=lambda w: w[::-1]))
    got = op8(spark, [(i, text) for i in train] + [(held, text), (other, shuffled)], tmp_path)
    assert got[held] > got[other] + 10


# --- search
def test_top_k_equals_brute_force(spark):
    rng = np.random.default_rng(2)
    rows = [(i, [float(x) for x in rng.normal(size=24).astype(np.float32)]) for i in range(330)]
    rows += [(400, None), (401, [1.0, None]), (402, [float("nan")] * 24), (403, [float("inf")] * 24), (None, [1.0] * 24), (500, rows[0][1]), (501, rows[0][1]), (600, []), (700, [3.0])]
    df = spark.createDataFrame([(*r, 5) for r in rows], "vec_id long, embedding array<float>, score long")
    got = topk.top_k(spark, df, df.filter("vec_id % 100 = 0"), query_block=2, vector_block=64).collect()
    clean = {i: [math.floor(1024 * x) for x in v] for i, v in rows if i is not None and v is not None and all(x is not None and math.isfinite(x) for x in v)}
    expected = set()
    for q in (x for x in clean if x % 100 == 0):
        s = sorted(((-sum(a * b for a, b in zip(clean[q], v)), i) for i, v in clean.items() if i != q))[:10]
        expected |= {(q, k + 1, i, -x) for k, (x, i) in enumerate(s)}
    assert {(r.query_id, r["rank"], r.vec_id, r.score) for r in got} == expected and len(got) == len(expected)
    assert topk.top_k(spark, df.limit(0), df.limit(0)).count() == 0


def test_top_k_has_one_plan_whatever_the_number_of_query_blocks(spark):
    rng = np.random.default_rng(4)
    df = spark.createDataFrame([(i, [float(x) for x in rng.normal(size=8)]) for i in range(600)], "vec_id long, embedding array<double>").repartition(3)
    few, many = (topk.top_k(spark, df, df, k=3, query_block=b, vector_block=50, floors_kept=300) for b in (1000, 5))
    shape = lambda d: [x.split("#")[0].strip(" :+-*()0123456789") for x in d._jdf.queryExecution().optimizedPlan().toString().splitlines()]
    assert [x.split()[0] for x in shape(few)] == [x.split()[0] for x in shape(many)]
    assert {tuple(r) for r in few.collect()} == {tuple(r) for r in many.collect()} and few.count() == 1800


def test_top_k_large_components_and_pruning(spark):
    df = spark.createDataFrame([(0, [1e7, 1.0]), (1, [1e5, 2.0]), (2, [-1e5, 5.0]), (3, [1e9, 0.0])], "vec_id long, embedding array<double>")
    got = sorted(topk.top_k(spark, df, df.filter("vec_id = 0")).collect(), key=lambda r: r["rank"])
    assert [(r.vec_id, r.score) for r in got] == [(3, 2**63 - 1), (1, 1024**2 * (10**12 + 2)), (2, 1024**2 * (5 - 10**12))]
    huge = [(i, [1.5 * 10.0 ** (300 if i % 7 == 0 else 5), -(2.0 ** (i % 40)), float(i)]) for i in range(60)]
    table = spark.createDataFrame(huge, "vec_id long, embedding array<double>")
    whole = {i: [int(math.floor(x * 1024)) if x < 1e300 else int(x) * 1024 for x in v] for i, v in huge}
    cut = lambda n: max(-(2**63), min(2**63 - 1, n))
    expected = set()
    for q in (0, 7, 33):
        s = sorted((-cut(sum(a * b for a, b in zip(whole[q], v))), i) for i, v in whole.items() if i != q)[:10]
        expected |= {(q, n + 1, i, -x) for n, (x, i) in enumerate(s)}
    assert {tuple(r) for r in topk.top_k(spark, table, table.filter("vec_id IN (0, 7, 33)"), vector_block=16).collect()} == expected
    rng = np.random.default_rng(0)
    q, v = np.floor(rng.normal(size=(64, 5)) * 1024), np.floor(rng.normal(size=(64, 4000)) * 1024)
    q[:8] *= 20
    v[:8] *= 20
    *_, left = topk.pruned_scores(q, v, np.full(5, -np.inf), np.zeros((5, 4000), bool), 10)
    assert left[-1] < 0.5 * 5 * 4000
