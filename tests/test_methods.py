"""The worked example, invariants and exactness of the row-pair search and the column matching."""

import itertools
import random

import pytest
from pyspark.sql import functions as F

from rowbridge.functions.edit import gap_distance
from rowbridge.functions.text import close_term
from rowbridge.operators.assign import greedy, matched, solve, total
from rowbridge.operators.fieldsim import columns_of, field_postings, fieldsim, full_grid, mean_matrix, token_pairs
from rowbridge.operators.pairs import topk_pairs, tupsim
from rowbridge.operators.partial import etupsim, etupsim_best, known_from_user
from rowbridge.operators import search
from rowbridge.operators.search import best_first_topk, resume_topk, salted_join
from rowbridge.operators.tokens import field_tokens, fields_of, opaque, row_tokens
from rowbridge.operators.weights import postings
from rowbridge.plans.baselines import allpairs_topk, block_moves
from rowbridge.plans.config import MatchConfig
from rowbridge.plans.pipeline import cells_of, match_fields, match_schemas
from rowbridge.queries.studies import ad_pairs, docs_groups
from rowbridge.plans.metrics import interpolated_curve, match_quality, pair_quality

# The two small tables of the worked example.
R = [
    (1, "John", "Doe", "m", "(408) 7573339", "(408) 7573338"), (2, "Joe", "Smith", "m", "(249) 3615616", "(249) 2342366"), (3, "Suzy", "Klein", "f", "(358) 2436321", "(358) 2436321"),
    (4, "Sam", "Adams", "m", "(541) 8127100", "(541) 8121164"), (5, "Mark", "Spitz", "m", "(901) 8319311", "(901) 8612382"), (6, "Jim", "Beam", "-", "(782) 1238957", "(781) 1883744"),
    (7, "Kate", "Moss", "f", "(124) 9654565", "-"), (8, "Sam", "Wong", "f", "(124) 4955670", "(999) 9999999"), (9, "John", "Dean", "m", "(369) 3663624", "(367) 3663625"),
]
S = [(1, "Doe", "jdoe", "408-9182043", "XP"), (2, "Deen", "jdean", "369-3663625", "XP"), (3, "Klein", "suzy", "358-2436321", "UNIX"), (4, "Adams", "adams", "541-8121164", "W2000"), (5, "Wong", "kate", "923-6363443", "Linux"), (6, "Kurz", "itsme", "-", "UNIX")]
TRUE_PAIRS = [(3, 3), (4, 4), (9, 2)]
CELLS = {
    (3, 3): {"B2": (0, 1, 0, 0, 0), "F": (1, 0, 0, 0, 0), "E2": (0, 0, 0, 0.6667, 0.6667), "G": (0, 0.2, 0, 0, 0)},
    (4, 4): {"B2": (0.4, 1, 0.2, 0, 0), "F": (0.4, 1, 0.2, 0, 0), "E2": (0, 0, 0, 0.4667, 0.6667), "G": (0, 0, 0, 0.2121, 0.0707)},
    (9, 2): {"B2": (0.25, 0.75, 0, 0, 0), "F": (0.4, 0.8, 0, 0, 0), "E2": (0, 0, 0, 0.6, 0.6), "G": (0, 0, 0, 0, 0)},
}
MEAN = {"B2": (0.22, 0.92, 0.07, 0, 0), "F": (0.60, 0.60, 0.07, 0, 0), "E2": (0, 0, 0, 0.58, 0.64), "G": (0, 0.07, 0, 0.07, 0.02)}


@pytest.fixture(scope="module")
def example(spark):
    r = spark.createDataFrame(R, "rid long, A string, B string, C string, D string, E string")
    s = spark.createDataFrame(S, "sid long, B2 string, F string, E2 string, G string")
    return fields_of(r, "rid", 0).unionByName(fields_of(s, "sid", 1)).cache()


def test_worked_example_cells_and_matrix(spark, example):
    config = MatchConfig.worked_example()
    pairs = spark.createDataFrame(TRUE_PAIRS, "rid long, sid long")
    cells = cells_of(example, pairs, config)
    left, right = columns_of(example)
    got = {(r.rid, r.sid, r.left_col, r.right_col): r.fieldsim for r in full_grid(cells, pairs, left, right).collect()}
    for (rid, sid), rows in CELLS.items():
        for col, values in rows.items():
            for a, v in zip("ABCDE", values, strict=True):
                assert got[rid, sid, a, col] == pytest.approx(v, abs=6e-5), (rid, sid, a, col)
    matrix = {(r.left_col, r.right_col): r.sim for r in mean_matrix(cells, pairs, left, right).collect()}
    for col, values in MEAN.items():
        for a, v in zip("ABCDE", values, strict=True):
            assert round(matrix[a, col], 2) == pytest.approx(v, abs=0.0051)


def test_worked_example_classes():
    cells = [(a, col, v) for col, values in MEAN.items() for a, v in zip("ABCDE", values, strict=True)]
    got = {(m[0], m[1]): m for m in matched(cells, 0.1, "after")}
    assert {k: m[5] for k, m in got.items()} == {("B", "B2"): "certain", ("A", "F"): "possible", ("E", "E2"): "possible", ("D", "G"): "non"}
    assert [round(got[k][3], 2) for k in (("B", "B2"), ("A", "F"), ("E", "E2"), ("D", "G"))] == [0.70, 0.53, 0.11, 0.07]
    assert {m[5] for m in matched(cells, 0.3)} == {"certain", "possible"}


def test_worked_example_row_similarity(spark, example):
    post = postings(row_tokens(field_tokens(example)))
    top = topk_pairs(tupsim(post), 6).orderBy("rank").collect()
    assert [(r.rid, r.sid) for r in top] == [(3, 3), (4, 4), (1, 1), (9, 2), (7, 5), (8, 5)]
    assert [round(r.sim, 4) for r in top] == [0.8318, 0.6075, 0.3561, 0.2728, 0.1532, 0.1276]


def tiny(spark, seed, rows=30):
    rng = random.Random(seed)
    words = ["ant", "bee", "cat", "dog", "eel", "fox", "gnu", "hen", "ibis", "jay", "koi", "lynx"]
    out = [(side, tid, f"c{c}", " ".join(rng.choice(words) for _ in range(rng.randint(0, 3)))) for side in (0, 1) for tid in range(rng.randint(1, rows)) for c in range(3) if rng.random() > 0.2]
    return spark.createDataFrame(out or [(0, 0, "c0", "x")], "side int, tid long, col string, value string")


@pytest.mark.parametrize("seed", range(4))
def test_best_first_equals_full_ranking_and_resumes(spark, seed):
    post = postings(row_tokens(field_tokens(tiny(spark, seed)))).cache()
    full = [(r.rid, r.sid, round(r.sim, 9)) for r in topk_pairs(tupsim(post), 25).orderBy("rank").collect()]
    got, state = best_first_topk(spark, post, 5, bands=4, first_budget=20.0)
    assert [(r.rid, r.sid, round(r.sim, 9)) for r in got.orderBy("rank").collect()] == full[:5]
    more, state = resume_topk(spark, state, 10)
    assert [(r.rid, r.sid, round(r.sim, 9)) for r in more.orderBy("rank").collect()] == full[5:15]
    brute = [(r.rid, r.sid, round(r.sim, 9)) for r in allpairs_topk(post, 25).orderBy("rank").collect()]
    assert brute == full


@pytest.mark.parametrize("seed", range(2))
def test_first_round_scores_only_pairs_that_can_be_among_the_best(spark, seed, monkeypatch):
    """Of the pairs that the first round meets a few are scored to get a K-th score, and the others only if they can reach it."""
    from rowbridge.operators import search

    monkeypatch.setattr(search, "FIRST_PAIRS", 4)
    parts = [tiny(spark, 3 * seed + i).withColumn("cfg", F.lit(f"c{i}")) for i in range(2)]
    post = postings(row_tokens(field_tokens(parts[0].unionByName(parts[1]), by=["cfg"]), ["cfg"]), by=["cfg"]).cache()
    one = post.filter("cfg = 'c0'").drop("cfg")
    key = lambda df, by: sorted((*(r[c] for c in by), r["rank"], r.rid, r.sid, round(r.sim, 9)) for r in df.collect())
    for table, by in ((one, []), (post, ["cfg"])):
        sim = tupsim(table, by).cache()
        full = topk_pairs(sim, 12, by)
        got, state = best_first_topk(spark, table, 2, bands=2, first_budget=1e9, by=by)
        assert key(got, by) == key(full.filter("rank <= 2"), by)
        assert state.counters()["scored"] < sim.count()
        assert key(resume_topk(spark, state, 10)[0], by) == key(full.filter("rank > 2"), by)


def test_unit_length_and_column_order(spark):
    fields = tiny(spark, 9)
    post = postings(row_tokens(field_tokens(fields)))
    norms = post.groupBy("side", "tid").agg(F.sum(F.col("w") * F.col("w")).alias("n")).collect()
    assert all(abs(r.n - 1) < 1e-9 for r in norms)
    turned = fields.withColumn("col", F.translate("col", "012", "201"))
    a = {(r.rid, r.sid): round(r.sim, 9) for r in tupsim(post).collect()}
    assert a == {(r.rid, r.sid): round(r.sim, 9) for r in tupsim(postings(row_tokens(field_tokens(turned)))).collect()}
    assert all(0 <= s <= 1 + 1e-9 for s in a.values())


def test_salted_join_equals_plain_join(spark):
    post = postings(row_tokens(field_tokens(tiny(spark, 3))))
    salts = F.when(F.length("token") == 3, 5).otherwise(1)
    left = post.filter("side = 0").select("token", F.col("tid").alias("rid"))
    right = post.filter("side = 1").select("token", F.col("tid").alias("sid"))
    assert sorted(map(tuple, salted_join(left, right, ["token"], salts).collect())) == sorted(map(tuple, left.join(right, "token").select("token", "rid", "sid").collect()))


def test_a_hot_token_is_dealt_over_tasks(spark, monkeypatch):
    monkeypatch.setattr(search, "SALT_WORK", 40)
    rows = spark.range(60).selectExpr("cast(id % 2 as int) AS side", "id AS tid", "concat('hot w', id % 7) AS value").withColumn("col", F.lit("c"))
    post = postings(row_tokens(field_tokens(rows)))
    state = search.start(spark, post, 900, bands=1)
    hot = state.post.filter("token = 'hot' AND side = 1").select(F.pmod(F.xxhash64("tid"), F.ceil(F.col("work") / search.SALT_WORK)).alias("s")).distinct().count()
    assert hot > 10
    got, _ = best_first_topk(spark, post, 900, bands=1)
    assert sorted((r.rid, r.sid, round(r.sim, 9)) for r in got.collect()) == sorted((r.rid, r.sid, round(r.sim, 9)) for r in tupsim(post).collect())


def test_best_first_over_configurations(spark):
    fields = None
    for seed in range(3):
        part = tiny(spark, seed).withColumn("cfg", F.lit(f"c{seed}"))
        fields = part if fields is None else fields.unionByName(part)
    post = postings(row_tokens(field_tokens(fields, by=["cfg"]), ["cfg"]), by=["cfg"]).cache()
    full = topk_pairs(tupsim(post, ["cfg"]), 15, ["cfg"])
    key = lambda df: sorted((r.cfg, r["rank"], r.rid, r.sid, round(r.sim, 9)) for r in df.collect())
    got, state = best_first_topk(spark, post, 5, bands=4, first_budget=60.0, growth=4.0, by=["cfg"])
    assert key(got) == key(full.filter("rank <= 5"))
    assert key(resume_topk(spark, state, 10)[0]) == key(full.filter("rank > 5"))


def test_known_columns(spark):
    fields = tiny(spark, 5)
    none = spark.createDataFrame([], "left_col string, right_col string")
    plain = {(r.rid, r.sid): round(r.sim, 9) for r in tupsim(postings(row_tokens(field_tokens(fields)))).collect()}
    assert {(r.rid, r.sid): round(r.sim, 9) for r in etupsim(fields, none).collect()} == plain
    assert etupsim(fields, known_from_user(spark, [("c0", "c0")])).count() > 0


@pytest.mark.parametrize("theta", [None, 0.6])
def test_bounded_search_with_known_columns_equals_all_pairs(spark, theta):
    rng = random.Random(7)
    word = lambda: "".join(rng.choice("abc") for _ in range(rng.randint(1, 6)))
    rows = [(side, tid, f"c{c}", f"{word()} {word()}") for side in (0, 1) for tid in range(25) for c in range(3) if rng.random() > 0.1]
    fields = spark.createDataFrame(rows, "side int, tid long, col string, value string")
    known = known_from_user(spark, [("c0", "c1"), ("c1", "c0")])
    every = fields.filter("side = 0").select(F.col("tid").alias("rid")).distinct().crossJoin(fields.filter("side = 1").select(F.col("tid").alias("sid")).distinct())
    full = {(r.rid, r.sid): r.sim for r in every.join(etupsim(fields, known, theta, soft_q=1 if theta else 0), ["rid", "sid"]).collect()}
    best = sorted(full.items(), key=lambda x: (-round(x[1], 9), x[0]))[:40]
    got, state = etupsim_best(fields, known, 20, theta, bands=5, first_budget=30.0, growth=3.0)
    assert [(r.rid, r.sid, round(r.sim, 9)) for r in got.orderBy("rank").collect()] == [(*p, round(s, 9)) for p, s in best[:20]]
    assert state.counters()["scored"] < len(full)
    more, _ = resume_topk(spark, state, 20)
    assert [(r.rid, r.sid, round(r.sim, 9)) for r in more.orderBy("rank").collect()] == [(*p, round(s, 9)) for p, s in best[20:]]


def test_assignment_equals_brute_force():
    rng = random.Random(0)
    for _ in range(200):
        m, n = rng.randint(1, 6), rng.randint(1, 6)
        w = [[rng.choice([0, rng.random()]) for _ in range(n)] for _ in range(m)]
        small, big = min(m, n), max(m, n)
        grid = w if m <= n else [list(c) for c in zip(*w, strict=True)]
        best = max(sum(grid[i][p[i]] for i in range(small)) for p in itertools.permutations(range(big), small))
        match = solve(w)
        used = [j for j in match if j >= 0]
        assert total(w, match) == pytest.approx(best) and len(set(used)) == len(used) == small
        assert total(w, greedy(w)) <= best + 1e-12
        cells = [(f"l{i}", f"r{j}", w[i][j]) for i in range(m) for j in range(n)]
        assert all(x[3] >= 0 for x in matched(cells))


def test_field_similarity_rules(spark):
    rows = [(0, 1, "a", "Joe Smith"), (1, 1, "b", "Smith, Joe"), (0, 1, "n", None), (1, 1, "u", "ünïcode")]
    fields = spark.createDataFrame(rows, "side int, tid long, col string, value string").filter("value IS NOT NULL")
    pairs = spark.createDataFrame([(1, 1)], "rid long, sid long")
    post = field_postings(fields, pairs)
    cells = {(r.left_col, r.right_col): r.fieldsim for r in fieldsim(token_pairs(post, pairs, 0.6)).collect()}
    assert cells == {("a", "b"): pytest.approx(1.0)}
    assert fieldsim(token_pairs(post, pairs, None)).collect()[0].fieldsim == pytest.approx(1.0)


def test_whole_method_on_a_planted_mapping(spark):
    rng = random.Random(2)
    word = lambda: "".join(rng.choice("abcdefghij") for _ in range(7))
    people = [(i, word(), word(), f"{rng.randint(1940, 2000)}-0{rng.randint(1, 9)}-1{rng.randint(0, 9)}", rng.choice("mf")) for i in range(200)]
    r = spark.createDataFrame(people[:120], "id long, first string, last string, born string, sex string")
    s = spark.createDataFrame([(i + 1000, c[::-1].replace("-", "."), b, a, d) for i, a, b, c, d in people[110:]], "k long, x string, y string, z string, w string").withColumn("x", F.reverse("x"))
    hidden, names = opaque(r, "id", "left", 3)
    result = match_schemas(hidden, s, "id", "k", MatchConfig(k0=5, step=5))
    back = {o: c for c, o in names.items()}
    got = {(back[m.left_col], m.right_col) for m in result.matches.filter("klass <> 'non'").collect()}
    assert {("first", "z"), ("last", "y"), ("born", "x")} <= got
    assert result.rounds[-1]["stopped"] in ("certain", "stable", "no more pairs", "rounds")


def test_refinement_stops_when_pairs_run_out(spark, example):
    result = match_fields(spark, example, MatchConfig(k0=2, step=10, max_rounds=6))
    assert result.rounds[-1]["stopped"] and result.rounds[-1]["k"] <= 6


def test_measures(spark):
    pairs = spark.createDataFrame([(1, 1, 1), (2, 9, 2), (3, 3, 3), (4, 8, 4)], "rid long, sid long, rank int")
    truth = spark.createDataFrame([(1, 1), (3, 3), (5, 5), (6, 6)], "rid long, sid long")
    q = pair_quality(pairs, truth).first()
    assert (q.precision, q.recall, q.f1) == (0.5, 0.5, 0.5)
    curve = {round(r.recall, 1): round(r.precision, 4) for r in interpolated_curve(pairs, truth).collect()}
    assert curve[0.0] == curve[0.2] == 1.0 and curve[0.3] == curve[0.5] == 0.6667 and curve[0.6] == 0
    none = spark.createDataFrame([], "left_col string, right_col string, klass string")
    assert match_quality(none, spark.createDataFrame([("a", "b")], "left_col string, right_col string")).first().recall == 0


def test_edit_costs_and_block_moves():
    assert gap_distance("kitten", "sitting", 1, 0, 1) == 3 and gap_distance("", "abc", 1, 0.5, 1) == 3.5
    assert gap_distance("abcd", "ad", 1, 1, 0.1) == pytest.approx(1.2)
    assert block_moves("joe smith", "smith joe") > 0.7 and block_moves("", "") == 1.0


def test_plans_have_no_python_and_one_top_k(spark):
    post = postings(row_tokens(field_tokens(tiny(spark, 1))))
    plan = topk_pairs(tupsim(post), 10)._jdf.queryExecution().executedPlan().toString()
    assert plan.count("TakeOrderedAndProject") == 1 and "Python" not in plan and "Cartesian" not in plan and "NestedLoopJoin Cross" not in plan


# --- natural table pairs
def docs_at(spark, rows, at):
    spark.createDataFrame([(i, t, "en", s, len(t)) for i, t, s in rows], "doc_id long, text string, lang string, source string, n_chars long").write.parquet(f"{at}/documents.parquet")
    return str(at)


def test_document_tables_hold_whole_documents_of_all_sources(spark, tmp_path):
    long = "word " * 500
    got = {r.doc_id: r for r in docs_groups(spark, docs_at(spark, [(1, long + "tail", "src3"), (2, long + "other", "src27"), (3, "a", "web"), (4, "b", None)], tmp_path)).collect()}
    assert got[1].last_word == "tail" and got[2].last_word == "other" and got[1].text != got[2].text and got[1].words == "501"
    assert got[1].grp == 0 and got[2].grp == 1 and all(r.grp in range(4) for r in got.values())


def test_many_copies_are_found_as_pairs(spark, tmp_path):
    rng = random.Random(1)
    name = lambda: "".join(rng.choice("abcdefghij") for _ in range(6))
    copy = " ".join(name() for _ in range(12))
    rows = [(i, copy, f"src{i % 2 * 5}") for i in range(120)]
    rows += [(i, " ".join(name() for _ in range(12)), f"src{i % 2 * 5}") for i in range(200, 400)]
    _, pairs, marked, _ = ad_pairs(spark, docs_at(spark, rows, tmp_path))
    got = marked.filter("cfg = '0-1'").collect()
    assert len(got) == 10 and all(r.hit == 1 and r.rid < 120 and r.sid < 120 for r in got)


def test_close_terms_of_any_length(spark):
    rows = [("a" * 400, "a" * 300 + "b" * 100), ("a" * 400, "a" * 200 + "b" * 200), ("abcde", "abcdx"), ("abcde", "vwxyz"), ("", "")]
    got = [r.s for r in spark.createDataFrame(rows, "a string, b string").coalesce(1).select(close_term(F.col("a"), F.col("b"), 0.6).alias("s")).collect()]
    assert got == [0.75, None, 0.8, None, 1.0]


def test_tied_assignments_are_settled_as_by_the_sql():
    """The greatest right column for the last left one, then for the one before, which is what the SQL's walk returns."""
    import duckdb

    from rowbridge.queries.sql import assign_cte

    # Cells of 1.0 in two right columns of one left column, as in b_k1 on large tables.
    ones = {("c02", "c00"), ("c02", "c05"), ("c03", "c06"), ("c04", "c04"), ("c05", "c07"), ("c06", "c01"), ("c07", "c03")}
    cells = [(f"c{i:02d}", f"c{j:02d}", 1.0 if (f"c{i:02d}", f"c{j:02d}") in ones else 0.0) for i in range(8) for j in range(8)]
    con = duckdb.connect()
    con.execute("CREATE TABLE matrix(cfg VARCHAR, left_col VARCHAR, right_col VARCHAR, sim DOUBLE)")
    con.executemany("INSERT INTO matrix VALUES ('x', ?, ?, ?)", cells)
    expected = con.execute(f"WITH RECURSIVE {assign_cte(0.3)} SELECT left_col, right_col FROM matches").fetchall()
    assert sorted(r[:2] for r in matched(cells)) == sorted(expected) and ("c02", "c05") in expected
    rnd = random.Random(3)
    for _ in range(200):
        m = rnd.randint(1, 5)
        w = [[rnd.choice([0, 0, 0.25, 0.5, 1.0]) for _ in range(rnd_n)] for rnd_n in [rnd.randint(m, 5)] for _ in range(m)]
        every = list(itertools.permutations(range(len(w[0])), m))
        best = max(total(w, list(p)) for p in every)
        assert tuple(solve(w)) == max((p for p in every if total(w, list(p)) == best), key=lambda p: p[::-1])


def test_copies_of_rows_are_gone_through_once(spark, monkeypatch):
    """Rows of equal texts enter the search as one, and pairs and matches are those of the plain way over all rows."""
    from rowbridge.plans import pipeline
    from rowbridge.sources.staging import staged

    rnd = random.Random(5)
    people = [(f"name{rnd.randrange(30)} x{rnd.randrange(9)}", str(1940 + rnd.randrange(30)), rnd.choice(["m", "f", None])) for _ in range(25)]
    r = spark.createDataFrame([(100 * c + i, *p) for c in range(4) for i, p in enumerate(people)], "rid long, a string, b string, c string")
    s = spark.createDataFrame([(100 * c + i, p[2], p[0], p[1]) for c in range(3) for i, p in enumerate(people[5:] + [("only y", "1", "m")])], "sid long, u string, v string, w string")
    config = MatchConfig(k0=15, refine=False)
    plain = match_fields(spark, staged(spark, fields_of(r, "rid", 0).unionByName(fields_of(s, "sid", 1)), "plain"), config)
    seen, old = [], pipeline.best_first_topk
    monkeypatch.setattr(pipeline, "best_first_topk", lambda spark, post, *a, **k: seen.append(post.select("side", "tid").distinct().count()) or old(spark, post, *a, **k))
    got = match_schemas(r, s, "rid", "sid", config)
    shown = lambda m: sorted((x.left_col, x.right_col, round(x.sim, 9), round(x.delta, 9), x.klass) for x in m.collect())
    ranks = lambda p: [(x.rid, x.sid, round(x.sim, 9), x["rank"]) for x in p.orderBy("rank").collect()]
    assert shown(got.matches) == shown(plain.matches) and ranks(got.pairs) == ranks(plain.pairs) and len(ranks(got.pairs)) == 15
    assert seen == [len(set(people)) + len({*people[5:], ("only y", "1", "m")})]


@pytest.mark.parametrize("seed", range(2))
def test_rows_met_by_sets_of_tokens_give_the_full_ranking(spark, seed, monkeypatch):
    """With little pair work allowed, the best pairs come from common sets of tokens; no band is joined, and resuming is exact."""
    from rowbridge.operators import search, signatures

    monkeypatch.setattr(search, "LEAP_WORK", 0)
    monkeypatch.setattr(search, "FIRST_PAIRS", 4)
    monkeypatch.setattr(search, "LOWERED", 0.5)
    monkeypatch.setattr(search, "expected", lambda *a: 0)
    monkeypatch.setattr(signatures, "FEW", [-100, 16][seed])
    parts = [tiny(spark, 3 * seed + i).withColumn("cfg", F.lit(f"c{i}")) for i in range(2)]
    post = postings(row_tokens(field_tokens(parts[0].unionByName(parts[1]), by=["cfg"]), ["cfg"]), by=["cfg"]).cache()
    one = post.filter("cfg = 'c0'").drop("cfg")
    key = lambda df, by: sorted((*(r[c] for c in by), r["rank"], r.rid, r.sid, round(r.sim, 9)) for r in df.collect())
    for table, by in ([(one, [])], [(post, ["cfg"])])[seed]:
        full = topk_pairs(tupsim(table, by), 30, by).cache()
        got, state = best_first_topk(spark, table, 3, bands=3, first_budget=20.0, by=by)
        assert key(got, by) == key(full.filter("rank <= 3"), by)
        assert not state.floors and state.leapt
        assert key(resume_topk(spark, state, 9)[0], by) == key(full.filter("rank > 3 AND rank <= 12"), by)


def test_a_frequent_token_is_not_joined(spark, monkeypatch):
    """Rows that share one frequent token each, and in few pairs a second one: only the latter are scored."""
    from rowbridge.operators import search

    monkeypatch.setattr(search, "LEAP_WORK", 1000)
    text = F.concat_ws(" ", F.concat(F.lit("a"), F.col("id") % 4), F.concat(F.lit("b"), F.floor(F.col("id") / 4) % 40), F.concat(F.lit("c"), F.floor(F.col("id") / 2 + F.col("side") * F.col("id") % 3)))
    rows = spark.range(400).crossJoin(spark.createDataFrame([(0,), (1,)], "side int")).select("side", F.col("id").alias("tid"), F.lit("c").alias("col"), text.alias("value"))
    post = postings(row_tokens(field_tokens(rows))).cache()
    sim = tupsim(post).cache()
    got, state = best_first_topk(spark, post, 10)
    key = lambda df: sorted((r["rank"], r.rid, r.sid, round(r.sim, 9)) for r in df.collect())
    assert key(got) == key(topk_pairs(sim, 10))
    assert not state.floors and state.counters()["scored"] < sim.count() / 10
