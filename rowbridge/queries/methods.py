"""Queries of the core methods and their variants."""

from __future__ import annotations

from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from rowbridge.functions.text import LETTERS_DIGITS_PUNCT, WHITESPACE, WORD, WORD_PUNCT, qgrams, termsim, tokenised
from rowbridge.operators.assign import assign, assign_groups, classified
from rowbridge.operators.fieldsim import close_terms, columns_of, field_postings, fieldsim, full_grid, matrix_wide, mean_matrix, threshold_matrix, token_pairs
from rowbridge.operators.pairs import dot, topk_pairs, topk_per_row, tupsim, vector
from rowbridge.operators.partial import etupsim_best, known_from_names, known_from_user
from rowbridge.operators.review import align_union, inject_false, review
from rowbridge.operators.search import SAMPLE_RATE, best_first_topk, counters_frame, resume_topk, sampled_candidates, sampled_topk
from rowbridge.operators.tokens import field_tokens, filled_columns, frequent_tokens, opaque, opaque_names, row_text, row_tokens, standardised, stemmed, without_tokens, ENDINGS
from rowbridge.operators.weights import raw_weight, vocab
from rowbridge.plans.config import MatchConfig
from rowbridge.plans.pipeline import match_fields
from rowbridge.queries.base import BASE, SMALL, gen_sql, one, one_post, query, read, rounded
from rowbridge.queries.sql import assign_cte, best_sim_ctes, chain, close_cte, dots_cte, field_postings_cte, fieldsim_cte, filled_sql, known_sim_ctes, matrix_cte, postings_cte, topk_cte, tokens_cte, tupsim_cte
from rowbridge.sources.staging import staged

G, G_SMALL = gen_sql(), gen_sql(size=SMALL)
TOK, POST, SIM = tokens_cte(), postings_cte(), tupsim_cte()
TOP10 = (G, TOK, POST, SIM, topk_cte("10"))
CUSTOMER = ["c_name", "c_nationkey", "c_acctbal", "c_mktsegment"]
_names = opaque_names(CUSTOMER, "left", 7)


@query("SELECT c_custkey, " + ", ".join(f"{c} AS {o}" for c, o in _names.items()) + " FROM customer")
def opaque_view(spark, sf):
    return opaque(read(spark, sf, "customer"), "c_custkey", "left", 7)[0]


@query("SELECT c_custkey AS tid, concat_ws(' ', c_name, c_nationkey::VARCHAR, printf('%.2f', c_acctbal), c_mktsegment) AS text FROM customer", "row_text")
def row_text_query(spark, sf):
    return row_text(read(spark, sf, "customer"), "c_custkey")


@query(chain(G, TOK, select="SELECT side, tid, token, sum(tf)::BIGINT AS tf FROM tokens GROUP BY ALL"))
def tokens_row(spark, sf):
    return row_tokens(field_tokens(one(spark, sf)))


@query(chain(G, TOK, select="SELECT side, tid, col, token, tf FROM tokens"))
def tokens_field(spark, sf):
    return field_tokens(one(spark, sf))


_PROFILE_SQL = {"word": r"[\p{L}\p{N}]+", "whitespace": r"\S+", "word_punct": r"[\p{L}\p{N}]+|[^\s\p{L}\p{N}]", "letters_digits_punct": r"\p{L}+|\p{N}+|[^\s\p{L}\p{N}]"}


@query(
    "WITH t AS (SELECT o_orderkey AS id, lower(o_orderpriority || ' ' || strftime(o_orderdate, '%Y-%m-%d')) AS v FROM orders) "
    + " UNION ALL ".join(f"SELECT '{n}' AS profile, token, count(*) AS n FROM (SELECT unnest(regexp_extract_all(v, '{p}')) AS token FROM t) GROUP BY token" for n, p in _PROFILE_SQL.items())
    + " UNION ALL SELECT 'joined', token, count(*) FROM (SELECT regexp_replace(v, '[^\\p{L}\\p{N}]+', '', 'g') AS token FROM t) GROUP BY token"
    + " UNION ALL SELECT 'qgram3', token, count(*) FROM (SELECT substr(v, unnest(range(1, length(v) - 1))::INT, 3) AS token FROM t) GROUP BY token"
)
def tokens_profiles(spark, sf):
    from rowbridge.functions.text import JOINED

    v = read(spark, sf, "orders").select(F.concat_ws(" ", "o_orderpriority", F.date_format("o_orderdate", "yyyy-MM-dd")).alias("v"))
    out = None
    for p in (WORD, WHITESPACE, WORD_PUNCT, LETTERS_DIGITS_PUNCT, JOINED, qgrams(3)):
        part = v.select(F.explode(tokenised(F.col("v"), p)).alias("token")).groupBy("token").agg(F.count("*").alias("n")).select(F.lit(p.name).alias("profile"), "token", "n")
        out = part if out is None else out.unionByName(part)
    return out


@query(chain(G, TOK, "bag AS (SELECT side, tid, token, sum(tf)::BIGINT AS tf FROM tokens GROUP BY ALL)", "n AS (SELECT count(*) AS n FROM (SELECT DISTINCT side, tid FROM bag))", select="SELECT token, count(*) AS df FROM bag GROUP BY token HAVING count(*) > (SELECT n FROM n) * 0.05"))
def stop_by_df(spark, sf):
    return frequent_tokens(row_tokens(field_tokens(one(spark, sf))), 0.05)


@query(chain(G, TOK, "bag AS (SELECT side, tid, token, sum(tf)::BIGINT AS tf FROM tokens GROUP BY ALL)", "n AS (SELECT count(*) AS n FROM (SELECT DISTINCT side, tid FROM bag))", "stop AS (SELECT token FROM bag GROUP BY token HAVING count(*) > (SELECT n FROM n) * 0.05)", select="SELECT side, tid, token, tf FROM bag WHERE token NOT IN (SELECT token FROM stop)"))
def clean_stop(spark, sf):
    bag = row_tokens(field_tokens(one(spark, sf)))
    return without_tokens(bag, frequent_tokens(bag, 0.05))


@query(f"SELECT stem, count(*) AS n FROM (SELECT regexp_replace(w, '^(.{{3,}}?)({'|'.join(ENDINGS)})$', '\\1') AS stem FROM (SELECT unnest(regexp_extract_all(lower(text), '[a-z]+')) AS w FROM documents WHERE lang = 'en')) GROUP BY stem")
def clean_stem(spark, sf):
    w = read(spark, sf, "documents").filter("lang = 'en'").select(F.explode(F.regexp_extract_all(F.lower("text"), F.lit("([a-z]+)"), 1)).alias("w"))
    return w.groupBy(stemmed(F.col("w")).alias("stem")).agg(F.count("*").alias("n"))


@query("SELECT o_orderkey, strftime(o_orderdate, '%Y-%m-%d') AS d1, strftime(o_orderdate, '%Y-%m-%d') AS d2, CASE WHEN o_orderkey % 2 = 0 THEN 'm' ELSE 'f' END AS sex FROM orders")
def clean_std(spark, sf):
    o = read(spark, sf, "orders")
    return o.select("o_orderkey", standardised(F.date_format("o_orderdate", "dd.MM.yyyy")).alias("d1"), standardised(F.date_format("o_orderdate", "MM/dd/yyyy")).alias("d2"), standardised(F.when(F.col("o_orderkey") % 2 == 0, "Male").otherwise("woman")).alias("sex"))


@query(chain(G, TOK, POST, select="SELECT token, df, n FROM vocab JOIN size USING (cfg)"))
def vocab_df(spark, sf):
    return vocab(row_tokens(field_tokens(one(spark, sf))))


@query(chain(G, TOK, POST, select="SELECT side, tid, token, round(w0, 6) AS w FROM raw"))
def tfidf_raw(spark, sf):
    bag = row_tokens(field_tokens(one(spark, sf)))
    return bag.join(vocab(bag), "token").select("side", "tid", "token", F.round(raw_weight(F.col("tf"), F.col("df"), F.col("n")), 6).alias("w"))


@query(chain(G, TOK, POST, select="SELECT token, round(avg(ln(tf + 1.0)), 6) AS tf_only, round(avg(ln(tf + 1.0) * ln(n::DOUBLE / df)), 6) AS plain, 1.0::DOUBLE AS bin FROM raw GROUP BY token"))
def tfidf_variants(spark, sf):
    bag = row_tokens(field_tokens(one(spark, sf)))
    w = {n: F.avg(raw_weight(F.col("tf"), F.col("df"), F.col("n"), v)) for n, v in (("tf_only", "tf"), ("plain", "plain_idf"), ("bin", "binary"))}
    return rounded(bag.join(vocab(bag), "token").groupBy("token").agg(*(c.alias(n) for n, c in w.items())), *w)


@query(chain(G, TOK, POST, select="SELECT side, tid, token, round(w, 6) AS w FROM post"))
def tfidf_unit(spark, sf):
    return rounded(one_post(spark, sf), "w")


#: All pairs that share a token, told by left row: their number, the sum and the highest of their similarities.
ROW_SUMS = "SELECT rid, count(*) AS partners, round(sum(sim), 6) AS total, round(max(sim), 6) AS best FROM sim GROUP BY rid"


@query(chain(G, TOK, POST, SIM, select=ROW_SUMS))
def tupsim_all(spark, sf):
    """Every pair of the whole tables that shares a token, summed up by left row."""
    return rounded(tupsim(one_post(spark, sf)).groupBy("rid").agg(F.count("*").alias("partners"), F.sum("sim").alias("total"), F.max("sim").alias("best")), "total", "best")


@query(chain(*TOP10, select="SELECT rid, sid, round(sim, 6) AS sim FROM pairs"))
def tupsim_dot(spark, sf):
    post = one_post(spark, sf)
    top = topk_pairs(tupsim(post), 10)
    v = vector(post)
    met = top.join(v.filter("side = 0").select(F.col("tid").alias("rid"), F.col("vec").alias("a")), "rid").join(v.filter("side = 1").select(F.col("tid").alias("sid"), F.col("vec").alias("b")), "sid")
    return met.select("rid", "sid", F.round(dot(F.col("a"), F.col("b")), 6).alias("sim"))


@query(chain(*TOP10, select="SELECT rid, sid, round(sim, 6) AS sim, rank FROM pairs"), "topk_pairs")
def topk_pairs_query(spark, sf):
    return rounded(topk_pairs(tupsim(one_post(spark, sf)), 10), "sim")


@query(chain(G, TOK, POST, SIM, select="SELECT rid, sid, round(sim, 6) AS sim, rank FROM (SELECT *, row_number() OVER (PARTITION BY rid ORDER BY round(sim, 9) DESC, sid)::INT AS rank FROM sim) WHERE rank <= 3"), "topk_per_row")
def topk_per_row_query(spark, sf):
    return rounded(topk_per_row(tupsim(one_post(spark, sf)), 3), "sim").select("rid", "sid", "sim", "rank")


@query(chain(*TOP10, select="SELECT rid, sid, round(sim, 6) AS sim, rank FROM pairs"), "best_first_topk")
def best_first_query(spark, sf):
    return rounded(best_first_topk(spark, one_post(spark, sf), 10)[0], "sim").select("rid", "sid", "sim", "rank")


@query(chain(G, TOK, POST, SIM, topk_cte("25"), select="SELECT rid, sid, round(sim, 6) AS sim, rank FROM pairs WHERE rank > 10"), "resume_topk")
def resume_query(spark, sf):
    _, state = best_first_topk(spark, one_post(spark, sf), 10)
    return rounded(resume_topk(spark, state, 15)[0], "sim").select("rid", "sid", "sim", "rank")


@query(chain(gen_sql(size=None), TOK, POST, *best_sim_ctes(10), topk_cte("10"), select="SELECT rid, sid, round(sim, 6) AS sim, rank FROM pairs"))
def best_first_all(spark, sf):
    """The ten best pairs of two tables that all orders are dealt over."""
    return rounded(best_first_topk(spark, one_post(spark, sf, None), 10)[0], "sim").select("rid", "sid", "sim", "rank")


@query(None, "m_pairs_cost")
def pairs_cost(spark, sf):
    """What the search scored against what the plain token join would make."""
    return counters_frame(spark, best_first_topk(spark, one_post(spark, sf), 10)[1])


_U = "('0x' || left(md5('0:' || side || ':' || tid || ':' || token), 7))::BIGINT::DOUBLE / 268435456"


def sampled_ctes(rate: float, out: str = "sim") -> tuple[str, ...]:
    return (f"kept_{out} AS (SELECT p.* FROM post p, (SELECT avg(w) AS mw FROM post) m WHERE {_U} < least(1.0, {rate} * w / mw))", f"cand_{out} AS (SELECT DISTINCT r.cfg, r.tid AS rid, s.tid AS sid FROM kept_{out} r JOIN kept_{out} s ON r.token = s.token AND r.side = 0 AND s.side = 1)", dots_cte(f"cand_{out}", out))


@query(chain(G, TOK, POST, *sampled_ctes(SAMPLE_RATE), topk_cte("10"), select="SELECT rid, sid, round(sim, 6) AS sim, rank FROM pairs"), "sampled_topk")
def sampled_query(spark, sf):
    return rounded(sampled_topk(one_post(spark, sf), 10), "sim")


RATES = (0.1, 0.2, 0.3, 0.5, 0.7)


@query(chain(G, TOK, POST, *best_sim_ctes(10), topk_cte("10"), *(c for i, r in enumerate(RATES) for c in (*sampled_ctes(r, f"sim{i}"), topk_cte("10", f"sim{i}", f"pairs{i}"))),
             select=" UNION ALL ".join(f"SELECT {r}::DOUBLE AS rate, (SELECT count(*) FROM cand_sim{i}) AS scored, round((SELECT count(*) FROM pairs JOIN pairs{i} USING (rid, sid)) / 10.0, 6) AS recall" for i, r in enumerate(RATES))))
def m_sample_recall(spark, sf):
    """Share of the ten best pairs that sampling finds, and the pairs it scores, by rate."""
    post = staged(spark, one_post(spark, sf), "postings")
    best = staged(spark, best_first_topk(spark, post, 10)[0].select("rid", "sid"), "best")
    out = None
    for rate in RATES:
        found = sampled_candidates(post, rate).agg(F.count("*").alias("scored"))
        hits = sampled_topk(post, 10, rate).join(F.broadcast(best), ["rid", "sid"]).agg(F.round(F.count("*") / 10.0, 6).alias("recall"))
        one_rate = found.crossJoin(hits).select(F.lit(rate).alias("rate"), "scored", "recall")
        out = one_rate if out is None else out.unionByName(one_rate)
    return out


@query("SELECT a, b, round(1.0 - levenshtein(a, b) / greatest(length(a), length(b))::DOUBLE, 6) AS sim FROM (SELECT DISTINCT p_name AS a FROM part), (SELECT DISTINCT p_type AS b FROM part)", "termsim")
def termsim_query(spark, sf):
    p = read(spark, sf, "part")
    return p.select(F.col("p_name").alias("a")).distinct().crossJoin(F.broadcast(p.select(F.col("p_type").alias("b")).distinct())).select("a", "b", F.round(termsim(F.col("a"), F.col("b")), 6).alias("sim"))


@query(None)
def edit_costs(spark, sf):
    """Edit distance with gap and letter costs, by an Arrow UDF."""
    from rowbridge.functions.edit import costed_distance

    p = read(spark, sf, "part").select("p_name").distinct()
    return p.crossJoin(F.broadcast(read(spark, sf, "part").select("p_type").distinct())).select("p_name", "p_type", costed_distance(1.0, 0.5, 1.0)("p_name", "p_type").alias("distance"))


TOP10_F = (*TOP10, field_postings_cte())


def _top10(spark, sf) -> DataFrame:
    return staged(spark, topk_pairs(tupsim(one_post(spark, sf)), 10), "top10")


def _close(spark, sf, theta: float | None = 0.6):
    f, pairs = one(spark, sf), _top10(spark, sf)
    return token_pairs(field_postings(f, pairs), pairs, theta), f, pairs


@query(chain(*TOP10_F, close_cte(0.6), select="SELECT DISTINCT rid, sid, left_col, right_col, ta FROM close"), "close_terms")
def close_query(spark, sf):
    return close_terms(_close(spark, sf)[0])


for _direction in ("left", "right", "max", "mean"):

    def _make(direction):
        def run(spark, sf):
            return rounded(fieldsim(_close(spark, sf)[0], direction), "fieldsim")

        return run

    query(chain(*TOP10_F, close_cte(0.6), fieldsim_cte(_direction), select="SELECT rid, sid, left_col, right_col, round(fieldsim, 6) AS fieldsim FROM cells"), {"left": "fieldsim", "right": "fieldsim_right", "max": "fieldsim_sym", "mean": "fieldsim_mean"}[_direction])(_make(_direction))


@query(chain(*TOP10_F, close_cte(None), fieldsim_cte("left"), select="SELECT rid, sid, left_col, right_col, round(fieldsim, 6) AS fieldsim FROM cells"))
def fieldsim_hard(spark, sf):
    return rounded(fieldsim(_close(spark, sf, None)[0], "left"), "fieldsim")


@query(chain(*TOP10_F, close_cte(0.6), fieldsim_cte(), matrix_cte(), select="SELECT rid, sid, left_col, right_col, round(coalesce(fieldsim, 0.0), 6) AS fieldsim FROM (SELECT * FROM pairs WHERE rank = 1) JOIN lcols USING (cfg) JOIN rcols USING (cfg) LEFT JOIN cells USING (cfg, rid, sid, left_col, right_col)"))
def pair_matrix(spark, sf):
    close, f, pairs = _close(spark, sf)
    left, right = columns_of(f)
    return rounded(full_grid(fieldsim(close), pairs.filter("rank = 1"), left, right), "fieldsim")


MATRIX = (*TOP10_F, close_cte(0.6), fieldsim_cte(), matrix_cte())


def _matrix(spark, sf):
    close, f, pairs = _close(spark, sf)
    return mean_matrix(fieldsim(close), pairs, *columns_of(f))


@query(chain(*MATRIX, select="SELECT left_col, right_col, round(sim, 6) AS sim, support FROM matrix"), "mean_matrix")
def mean_matrix_query(spark, sf):
    return rounded(_matrix(spark, sf), "sim")


_COLS = [f"c{i:02d}" for i in range(8)]


@query(chain(*MATRIX, select="SELECT right_col, " + ", ".join(f"round(max(sim) FILTER (WHERE left_col = '{c}'), 6) AS {c}" for c in _COLS) + " FROM matrix GROUP BY right_col"))
def matrix_pivot(spark, sf):
    return rounded(matrix_wide(_matrix(spark, sf), _COLS), *_COLS)


@query(chain(*MATRIX, select="SELECT left_col, right_col, round(CASE WHEN sim < 0.3 THEN 0.0 ELSE sim END, 6) AS sim, support FROM matrix"))
def matrix_threshold(spark, sf):
    return rounded(threshold_matrix(_matrix(spark, sf), 0.3), "sim")


_MATCH = "SELECT left_col, right_col, round(sim, 6) AS sim, round(delta, 6) AS delta, round(rel_delta, 6) AS rel_delta, klass FROM matches"
_M3 = ("sim", "delta", "rel_delta")


@query(chain(*MATRIX, assign_cte(0.3, stage="after"), select=_MATCH + " WHERE klass <> 'non'", recursive=True))
def match_after_thr(spark, sf):
    return rounded(assign(_matrix(spark, sf), stage="after").filter("klass <> 'non'"), *_M3)


@query(chain(*MATRIX, assign_cte(0.3), select="SELECT left_col, right_col, round(sim, 6) AS sim FROM matches", recursive=True))
def assignment(spark, sf):
    return rounded(assign(_matrix(spark, sf)).select("left_col", "right_col", "sim"), "sim")


@query(chain(*MATRIX, assign_cte(0.3), select=_MATCH.replace(", klass", ""), recursive=True))
def certainty(spark, sf):
    return rounded(assign(_matrix(spark, sf)).drop("klass"), *_M3)


@query(chain(*MATRIX, assign_cte(0.3), select="SELECT left_col, right_col, CASE WHEN sim < 0.3 THEN 'non' WHEN rel_delta >= 0.15 THEN 'certain' ELSE 'possible' END AS klass FROM matches", recursive=True))
def classify(spark, sf):
    """Classes by the drop relative to the optimum."""
    return classified(assign(_matrix(spark, sf)), 0.3, 0.15, "relative").select("left_col", "right_col", "klass")


@query(chain(*MATRIX, assign_cte(0.3), select=_MATCH, recursive=True), "match_schemas")
def match_query(spark, sf):
    """The whole method at K = 10 without refinement."""
    return rounded(match_fields(spark, one(spark, sf), MatchConfig(refine=False)).matches, *_M3)


@query(chain(*MATRIX, assign_cte(0.3), select=_MATCH, recursive=True))
def udaf_assign(spark, sf):
    """Assignment as a grouped aggregate, for many matrices at once."""
    m = _matrix(spark, sf).withColumn("cfg", F.lit("x"))
    return rounded(assign_groups(m, ["cfg"]).drop("cfg"), *_M3)


@query(None)
def refine_rounds(spark, sf):
    """The log of rounds from two pairs on."""
    return spark.createDataFrame(match_fields(spark, one(spark, sf), MatchConfig(k0=2, step=4)).rounds, "round int, k int, matches int, possible int, stopped string")


@query(None)
def assign_1n(spark, sf):
    """Right columns that may take two left ones."""
    return rounded(assign(_matrix(spark, sf), capacity=2), *_M3)


def known_columns(config, roles: tuple[str, ...]) -> list[tuple[str, str]]:
    from rowbridge.sources.generator import labels

    rows = labels([config])
    left = {r: o for _, side, _, r, o in rows if side == 0}
    return [(left[r], o) for _, side, _, r, o in rows if side == 1 and r in roles]


_KNOWN = known_columns(BASE[0], ("surname", "birth_date"))


@query(chain(G, TOK, *known_sim_ctes([("x", a, b) for a, b in _KNOWN], 25, 0.6), topk_cte("25"), select="SELECT rid, sid, round(sim, 6) AS sim, rank FROM pairs"))
def etupsim_topk(spark, sf):
    """The 25 best pairs by extended similarity with two known column pairs, by the bounded search."""
    return rounded(etupsim_best(one(spark, sf), known_from_user(spark, _KNOWN), 25)[0], "sim").select("rid", "sid", "sim", "rank")


@query(chain(G, TOK, POST, *best_sim_ctes(25), topk_cte("25"), select="SELECT rid, sid, round(sim, 6) AS sim, rank FROM pairs"))
def etupsim_k0(spark, sf):
    """Without known columns the extended similarity is the plain one."""
    none = spark.createDataFrame([], "left_col string, right_col string")
    return rounded(etupsim_best(one(spark, sf), none, 25)[0], "sim").select("rid", "sid", "sim", "rank")


_KNOWN_SOFT = known_columns(BASE[0], ("given", "birth_place", "sex"))


@query(chain(G, TOK, *known_sim_ctes([("x", a, b) for a, b in _KNOWN_SOFT], 50, 0.5), topk_cte("50"), select="SELECT rid, sid, round(sim, 6) AS sim, rank FROM pairs"))
def etupsim_soft(spark, sf):
    """Three known column pairs, one of two values only, at a lower theta: similar but unequal tokens count."""
    return rounded(etupsim_best(one(spark, sf), known_from_user(spark, _KNOWN_SOFT), 50, 0.5)[0], "sim").select("rid", "sid", "sim", "rank")


@query(None)
def m_known_cost(spark, sf):
    """Pairs that the bounded search for the extended similarity scores, against those of the plain token join."""
    return counters_frame(spark, etupsim_best(one(spark, sf), known_from_user(spark, _KNOWN), 25)[1])


_NAMED = ["c_custkey", "c_name", "c_nationkey", "c_acctbal"], ["s_suppkey", "s_name", "s_nationkey", "s_acctbal"]
_NAME_SQL = f"""WITH n AS (SELECT l AS left_col, r AS right_col, 1.0 - levenshtein(l, r) / greatest(length(l), length(r))::DOUBLE AS sim FROM {filled_sql('customer', _NAMED[0], 'l')}, {filled_sql('supplier', _NAMED[1], 'r')}),
f AS (SELECT * FROM n WHERE sim >= 0.5)
SELECT left_col, right_col, round(sim, 6) AS sim FROM f WHERE (sim, right_col) = (SELECT (sim, right_col) FROM f g WHERE g.left_col = f.left_col ORDER BY sim DESC, right_col DESC LIMIT 1) AND (sim, left_col) = (SELECT (sim, left_col) FROM f g WHERE g.right_col = f.right_col ORDER BY sim DESC, left_col DESC LIMIT 1)"""


@query(_NAME_SQL)
def known_by_name(spark, sf):
    """Of the columns that hold a value, those whose names are similar."""
    c, s = filled_columns(read(spark, sf, "customer"), _NAMED[0]), filled_columns(read(spark, sf, "supplier"), _NAMED[1])
    return rounded(known_from_names(c, s, 0.5), "sim")


@query(chain(*TOP10, select="SELECT rid, sid, round(sim, 6) AS sim, rank FROM pairs WHERE (rid, sid) IN (SELECT (rid, sid) FROM truth_pairs)"))
def review_pairs(spark, sf):
    """A reviewer who knows the truth rejects the false pairs."""
    from rowbridge.queries.base import truths

    pairs = _top10(spark, sf)
    true = truths(spark, sf)[0].drop("cfg")
    verdicts = pairs.select("rid", "sid").join(true.withColumn("accepted", F.lit(True)), ["rid", "sid"], "left").fillna(False, ["accepted"])
    return rounded(review(pairs, verdicts), "sim").select("rid", "sid", "sim", "rank")


@query(chain(G, TOK, POST, SIM, topk_cte("60"), "m AS (SELECT p.*, t.rid IS NOT NULL AS hit FROM pairs p LEFT JOIN truth_pairs t USING (cfg, rid, sid))",
             select="SELECT rid, sid FROM (SELECT * FROM m WHERE hit ORDER BY rank LIMIT 10) UNION ALL SELECT rid, sid FROM (SELECT * FROM m WHERE NOT hit ORDER BY rank LIMIT 5)"), "inject_false")
def inject_query(spark, sf):
    from rowbridge.plans.metrics import marked
    from rowbridge.queries.base import truths

    ranked = marked(staged(spark, topk_pairs(tupsim(one_post(spark, sf)), 60), "top60"), truths(spark, sf)[0].drop("cfg"))
    return inject_false(ranked.filter("hit = 1").orderBy("rank").limit(10), ranked.filter("hit = 0"), 5)


@query("""SELECT c_custkey, c_name, c_nationkey, c_acctbal, c_mktsegment, 'r' AS _source FROM customer
UNION ALL SELECT s_suppkey, s_name, s_nationkey, s_acctbal, NULL, 's' FROM supplier""", "align_union")
def align_query(spark, sf):
    found = [("c_custkey", "s_suppkey"), ("c_name", "s_name"), ("c_nationkey", "s_nationkey"), ("c_acctbal", "s_acctbal")]
    return align_union(read(spark, sf, "customer"), read(spark, sf, "supplier"), found)
