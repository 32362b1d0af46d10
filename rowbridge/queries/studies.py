"""Queries of baselines, measures and workloads."""

from __future__ import annotations

import re

from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from rowbridge.operators.assign import assign, assign_groups
from rowbridge.operators.fieldsim import columns_of, field_postings, fieldsim, mean_matrix, token_pairs
from rowbridge.operators.pairs import topk_pairs, tupsim
from rowbridge.operators.partial import etupsim_best
from rowbridge.operators.search import best_first_topk
from rowbridge.operators.tokens import field_tokens, fields_of, filled_columns, row_tokens
from rowbridge.operators.weights import postings
from rowbridge.plans import baselines as B
from rowbridge.plans import metrics as M
from rowbridge.plans.config import MatchConfig
from rowbridge.plans.pipeline import match_fields, match_schemas
from rowbridge.queries.base import SMALL, fields_for, gen_sql, one, one_post, query, read, rounded, truths
from rowbridge.queries.methods import G_SMALL, MATRIX, POST, SIM, TOK, TOP10, G, known_columns
from rowbridge.queries.sql import assign_cte, best_sim_ctes, chain, close_cte, field_postings_cte, fieldsim_cte, filled_sql, known_sim_ctes, matrix_cte, topk_cte
from rowbridge.sources.generator import Config
from rowbridge.sources.staging import staged

PAIRS = "SELECT rid, sid, round(sim, 6) AS sim, rank FROM pairs"
MATCHES = "SELECT left_col, right_col, round(sim, 6) AS sim, round(delta, 6) AS delta, round(rel_delta, 6) AS rel_delta, klass FROM matches"
M3 = ("sim", "delta", "rel_delta")
STUDY = 5000  # rows a side of the workload queries, as published; fewer where a third of the orders is less


def shown(df: DataFrame) -> DataFrame:
    return rounded(df, "sim").select("rid", "sid", "sim", "rank")


# --- baselines
@query(chain(G_SMALL, TOK, POST, SIM, topk_cte("20"), select=PAIRS))
def b_allpairs(spark, sf):
    return shown(B.allpairs_topk(one_post(spark, sf, SMALL), 20))


@query(chain(*TOP10, select=PAIRS))
def b_index(spark, sf):
    return shown(B.index_topk(one_post(spark, sf), 10))


@query(chain(G, TOK, POST, "rare AS (SELECT token FROM post GROUP BY token HAVING count(*) <= 400)",
             "cand AS (SELECT DISTINCT r.cfg, r.tid AS rid, s.tid AS sid FROM post r JOIN post s ON r.token = s.token AND r.side = 0 AND s.side = 1 JOIN rare ON rare.token = r.token)",
             "sim AS (SELECT c.cfg, rid, sid, sum(a.w * b.w) AS sim FROM cand c JOIN post a ON a.side = 0 AND a.tid = rid JOIN post b ON b.side = 1 AND b.tid = sid AND b.token = a.token GROUP BY 1, 2, 3)", topk_cte("10"), select=PAIRS))
def b_index_maxdf(spark, sf):
    return shown(B.index_topk(one_post(spark, sf), 10, max_df=400))


@query(chain(G, TOK, POST, SIM, select="SELECT rid, sid, round(sim, 6) AS sim FROM sim WHERE round(sim, 9) >= 0.4"))
def b_threshold(spark, sf):
    return rounded(B.threshold_pairs(tupsim(one_post(spark, sf)), 0.4), "sim")


_TEXTS = ("txt AS (SELECT cfg, side, tid, lower(string_agg(value, ' ' ORDER BY col)) AS t FROM fields GROUP BY 1, 2, 3)",)


def _text(spark, sf, side: int) -> DataFrame:
    rows = one(spark, sf, 100).filter(F.col("side") == side)
    return rows.groupBy("tid").agg(F.array_join(F.transform(F.sort_array(F.collect_list(F.struct("col", "value"))), lambda x: x.value), " ").alias("text"))


@query(chain(gen_sql(size=100), *_TEXTS, "sim AS (SELECT a.cfg, a.tid AS rid, b.tid AS sid, 1.0 - levenshtein(a.t, b.t) / greatest(length(a.t), length(b.t))::DOUBLE AS sim FROM txt a JOIN txt b ON a.side = 0 AND b.side = 1)", topk_cte("10"), select=PAIRS))
def b_editrow(spark, sf):
    return shown(B.editrow_topk(_text(spark, sf, 0), _text(spark, sf, 1), 10))


@query(None)
def b_blockedit(spark, sf):
    """Block-move similarity of the pairs that share a token, on a generated pair of 100 rows."""
    pairs = tupsim(one_post(spark, sf, 100))
    return shown(B.blockedit_topk(pairs, _text(spark, sf, 0), _text(spark, sf, 1), 10))


@query(chain(*TOP10, field_postings_cte(), close_cte(0.6), fieldsim_cte(), "best AS (SELECT cfg, rid, sid, sum(f) AS f FROM (SELECT cfg, rid, sid, left_col, max(fieldsim) AS f FROM cells GROUP BY 1, 2, 3, 4) GROUP BY 1, 2, 3)",
             "rec AS (SELECT b.cfg, rid, sid, f / m AS sim FROM best b JOIN (SELECT tid, count(*) AS m FROM fields WHERE side = 0 GROUP BY tid) w ON w.tid = rid)", topk_cte("10", "rec", "top"), select="SELECT rid, sid, round(sim, 6) AS sim, rank FROM top"))
def b_recfield(spark, sf):
    """Recursive field matching of the ten candidates that row similarity ranks first."""
    return shown(B.recursive_field_topk(one(spark, sf), staged(spark, topk_pairs(tupsim(one_post(spark, sf)), 10), "cand"), 10))


_FEATURE = """share AS (SELECT side, col, avg(length(value)) AS mean_len, coalesce(stddev_pop(length(value)), 0) AS std_len,
  sum(length(regexp_replace(value, '[^0-9]', '', 'g'))) / sum(length(value)) AS digits, sum(length(regexp_replace(value, '[^a-zA-Z]', '', 'g'))) / sum(length(value)) AS letters,
  sum(length(regexp_replace(value, '[^ ]', '', 'g'))) / sum(length(value)) AS spaces, sum(length(regexp_replace(value, '[0-9a-zA-Z ]', '', 'g'))) / sum(length(value)) AS others,
  count(DISTINCT value) / count(*) AS distinct_, count(*) AS n FROM fields GROUP BY side, col),
rows_ AS (SELECT side, count(DISTINCT tid) AS r FROM fields GROUP BY side),
scaled AS (SELECT s.side, col, [mean_len / (SELECT max(mean_len) FROM share), std_len / (SELECT max(std_len) FROM share), digits, letters, spaces, others, distinct_, n / r] AS v FROM share s JOIN rows_ USING (side)),
matrix AS (SELECT 'x' AS cfg, a.col AS left_col, b.col AS right_col, list_sum(list_transform(list_zip(a.v, b.v), lambda p: p[1] * p[2])) / sqrt(list_sum(list_transform(a.v, lambda x: x * x)) * list_sum(list_transform(b.v, lambda x: x * x))) AS sim
  FROM scaled a JOIN scaled b ON a.side = 0 AND b.side = 1)"""


@query(chain(G, _FEATURE, select="SELECT left_col, right_col, round(sim, 6) AS sim FROM matrix"))
def b_vertical(spark, sf):
    """Column profiles compared: confuses columns of like content."""
    return rounded(B.vertical_matrix(one(spark, sf)), "sim")


@query(chain(G, "v AS (SELECT DISTINCT side, col, lower(value) AS v FROM fields)", "n AS (SELECT side, col, count(*) AS n FROM v GROUP BY 1, 2)", "c AS (SELECT a.col AS left_col, b.col AS right_col, count(*) AS c FROM v a JOIN v b ON a.v = b.v AND a.side = 0 AND b.side = 1 GROUP BY 1, 2)",
             select="SELECT a.col AS left_col, b.col AS right_col, round(coalesce(c, 0) / (a.n + b.n - coalesce(c, 0)), 6) AS sim FROM n a JOIN n b ON a.side = 0 AND b.side = 1 LEFT JOIN c ON c.left_col = a.col AND c.right_col = b.col"))
def b_overlap(spark, sf):
    return rounded(B.overlap_matrix(one(spark, sf)), "sim")


_C, _S = ["c_name", "c_nationkey", "c_acctbal", "c_mktsegment"], ["s_name", "s_nationkey", "s_acctbal"]


@query(f"SELECT l AS left_col, r AS right_col, round(1.0 - levenshtein(l, r) / greatest(length(l), length(r))::DOUBLE, 6) AS sim FROM {filled_sql('customer', _C, 'l')}, {filled_sql('supplier', _S, 'r')}")
def b_names(spark, sf):
    """Names of the columns that hold a value."""
    return rounded(B.name_matrix(filled_columns(read(spark, sf, "customer"), _C), filled_columns(read(spark, sf, "supplier"), _S)), "sim")


@query(None)
def b_struct(spark, sf):
    """Types and places of the columns that hold a value."""
    return B.structure_matrix(filled_columns(read(spark, sf, "customer")), filled_columns(read(spark, sf, "supplier")))


@query("SELECT c_custkey, s_suppkey FROM customer JOIN supplier ON c_nationkey = s_nationkey WHERE abs(c_acctbal - s_acctbal) < 50")
def b_blocking(spark, sf):
    """Rules within blocks on aligned columns."""
    r = read(spark, sf, "customer").select("c_custkey", F.col("c_nationkey").alias("nation"), F.col("c_acctbal").alias("bal"))
    s = read(spark, sf, "supplier").select("s_suppkey", F.col("s_nationkey").alias("nation"), F.col("s_acctbal").alias("bal"))
    return B.aligned_blocking(r, s, ["nation"], F.abs(F.col("r_bal") - F.col("s_bal")) < 50).select(F.col("r_c_custkey").alias("c_custkey"), F.col("s_s_suppkey").alias("s_suppkey"))


@query("WITH u AS (SELECT 0 AS side, c_custkey AS tid, c_acctbal AS k FROM customer UNION ALL SELECT 1, s_suppkey, s_acctbal FROM supplier), p AS (SELECT *, row_number() OVER (ORDER BY k, side, tid) AS at FROM u) SELECT a.tid AS rid, b.tid AS sid FROM p a JOIN p b ON a.side = 0 AND b.side = 1 AND abs(a.at - b.at) < 4")
def b_sortednbr(spark, sf):
    r = read(spark, sf, "customer").select(F.lit(0).alias("side"), F.col("c_custkey").alias("tid"), F.col("c_acctbal").alias("k"))
    s = read(spark, sf, "supplier").select(F.lit(1).alias("side"), F.col("s_suppkey").alias("tid"), F.col("s_acctbal").alias("k"))
    return B.sorted_neighbourhood(r.unionByName(s), "k", 4)


@query(chain(G, TOK, POST, SIM, topk_cte("1"), field_postings_cte(), close_cte(0.6), fieldsim_cte(), matrix_cte(), assign_cte(0.3), select=MATCHES, recursive=True))
def b_k1(spark, sf):
    return rounded(match_fields(spark, one(spark, sf), MatchConfig(k0=1, refine=False)).matches, *M3)


def _top(spark, sf, k: int = 10) -> DataFrame:
    return staged(spark, topk_pairs(tupsim(one_post(spark, sf)), k), "top")


def _matrix(spark, sf) -> DataFrame:
    f, pairs = one(spark, sf), _top(spark, sf)
    return mean_matrix(fieldsim(token_pairs(field_postings(f, pairs), pairs, 0.6)), pairs, *columns_of(f))


@query(None)
def b_greedy(spark, sf):
    return rounded(assign(_matrix(spark, sf), method="greedy"), *M3)


@query(chain(G, *[f"o{s} AS (SELECT tid, row_number() OVER (ORDER BY md5('0:{s}:' || tid))::INT AS rank FROM (SELECT DISTINCT tid FROM fields WHERE side = {s}))" for s in (0, 1)], select="SELECT a.tid AS rid, b.tid AS sid, rank FROM o0 a JOIN o1 b USING (rank) WHERE rank <= 10"))
def b_random(spark, sf):
    return B.random_pairs(one(spark, sf), 10)


# --- measures
_HITS = "hits AS (SELECT p.*, (t.rid IS NOT NULL)::INT AS hit FROM pairs p LEFT JOIN truth_pairs t USING (cfg, rid, sid))"
_PR = "round(hits / found, 6) AS precision, round(hits / existing, 6) AS recall, round(CASE WHEN hits > 0 THEN 2.0 * hits / (found + existing) ELSE 0 END, 6) AS f1"
TOP50 = (G, TOK, POST, SIM, topk_cte("50"), _HITS)


@query(chain(*TOP50, select=f"SELECT existing, found, hits, {_PR} FROM (SELECT count(*) AS found, sum(hit)::BIGINT AS hits FROM hits), (SELECT count(*) AS existing FROM truth_pairs)"))
def m_pair_pr(spark, sf):
    return rounded(M.pair_quality(_top(spark, sf, 50), truths(spark, sf)[0].drop("cfg")), "precision", "recall", "f1")


@query(chain(*TOP50, select="SELECT rank, round(sum(hit) OVER (ORDER BY rank) / rank, 6) AS precision FROM hits"))
def m_prec_at_k(spark, sf):
    return rounded(M.precision_at(_top(spark, sf, 50), truths(spark, sf)[0].drop("cfg")), "precision")


def curve_ctes() -> tuple[str, ...]:
    return (
        _HITS, "ex AS (SELECT cfg, count(*) AS existing FROM truth_pairs GROUP BY cfg)",
        "pt AS (SELECT cfg, rank, sum(hit) OVER (PARTITION BY cfg ORDER BY rank) AS h FROM hits)",
        "lv AS (SELECT cfg, unnest(range(11)) AS level FROM ex)",
        "curve AS (SELECT l.cfg, l.level / 10 AS recall, coalesce(max(h / rank) FILTER (WHERE floor(h * 10 / existing + 1e-9) >= l.level), 0) AS precision FROM lv l JOIN ex USING (cfg) LEFT JOIN pt USING (cfg) GROUP BY l.cfg, l.level)",
    )


@query(chain(G, TOK, POST, SIM, topk_cte("150"), *curve_ctes(), select="SELECT round(recall, 6) AS recall, round(precision, 6) AS precision FROM curve"))
def m_curve(spark, sf):
    return rounded(M.interpolated_curve(_top(spark, sf, 150), truths(spark, sf)[0].drop("cfg")), "recall", "precision")


_MPR = f"SELECT existing, found, hits, {_PR} FROM (SELECT count(*) AS found, count(t.cfg) AS hits FROM (SELECT * FROM matches WHERE klass <> 'non') LEFT JOIN truth_cols t USING (cfg, left_col, right_col)), (SELECT count(*) AS existing FROM truth_cols)"


@query(chain(*MATRIX, assign_cte(0.3), select=_MPR, recursive=True))
def m_match_pr(spark, sf):
    return rounded(M.match_quality(assign(_matrix(spark, sf)), truths(spark, sf)[1].drop("cfg")), "precision", "recall", "f1")


# --- workloads: one plan over all configurations
def swept_pairs(spark, sf, configs: tuple, k: int, size: int = STUDY) -> DataFrame:
    fields = fields_for(spark, sf, configs, size)
    post = postings(row_tokens(field_tokens(fields, by=["cfg"]), ["cfg"]), by=["cfg"])
    return staged(spark, best_first_topk(spark, post, k, by=["cfg"])[0], "swept-pairs")


def swept_curve(spark, sf, configs: tuple, k: int = 300, size: int = STUDY) -> DataFrame:
    pairs = swept_pairs(spark, sf, configs, k, size)
    return M.interpolated_curve(pairs, truths(spark, sf, configs, size)[0], ["cfg"])


def by_group(curve: DataFrame) -> DataFrame:
    """Means over seeds; a configuration is named group.seed."""
    return rounded(M.averaged(curve.withColumn("grp", F.split("cfg", "/")[0]), ["grp", "recall"], ["precision"]), "recall", "precision")


def curve_sql(configs: tuple, k: int = 300) -> str:
    return chain(gen_sql(configs, STUDY), TOK, POST, *best_sim_ctes(k), topk_cte(str(k)), *curve_ctes(), select="SELECT split_part(cfg, '/', 1) AS grp, round(recall, 6) AS recall, count(*) AS runs, round(avg(precision), 6) AS precision FROM curve GROUP BY ALL")


SEEDS = range(5)
#: SQL of the sweeps, too slow at 5,000 rows a side and many configurations: tests hold the queries against it on small tables.
SMALL_SQL: dict[str, str] = {}
W2 = tuple(Config(f"d{d}/{s}", s, d) for d in (10, 50, 100) for s in SEEDS)
W3 = tuple(Config(f"overlap{o}/{s}", s, 50, o) for o in (6, 5, 4, 3) for s in SEEDS)


SMALL_SQL |= {"w2_curve": curve_sql(W2), "w3_curve": curve_sql(W3)}


@query(None)
def w2_curve(spark, sf):
    """Precision over recall for 10, 50 and 100 duplicates."""
    return by_group(swept_curve(spark, sf, W2))


@query(None)
def w3_curve(spark, sf):
    """Precision over recall for 6, 5, 4 and 3 common columns."""
    return by_group(swept_curve(spark, sf, W3))


@query(curve_sql(W2[5:10]))
def m_avg5(spark, sf):
    """Means over five freshly generated pairs of databases."""
    return by_group(swept_curve(spark, sf, W2[5:10]))


KNOWN_ORDER = ("surname", "birth_date", "given", "birth_place")


def known_frame(spark, configs: list[tuple[Config, int]]) -> DataFrame:
    rows = [(c.cfg, a, b) for c, k in configs for r in KNOWN_ORDER[:k] for a, b in known_columns(c, (r,))]
    return spark.createDataFrame(rows, "cfg string, left_col string, right_col string")


W4 = tuple((Config(f"known{k}/{s}", s, 50, 4), k) for k in range(5) for s in SEEDS)


def known_curve(spark, sf, configs: tuple = W4, size: int = STUDY) -> DataFrame:
    plain = tuple(c for c, _ in configs)
    best = etupsim_best(fields_for(spark, sf, plain, size), known_frame(spark, list(configs)), 300, by=["cfg"])[0]
    return by_group(M.interpolated_curve(staged(spark, best, "known-pairs"), truths(spark, sf, plain, size)[0], ["cfg"]))


def _w4_sql() -> str:
    known = [(c.cfg, a, b) for c, k in W4 for r in KNOWN_ORDER[:k] for a, b in known_columns(c, (r,))]
    return chain(gen_sql(tuple(c for c, _ in W4), STUDY), TOK, *known_sim_ctes(known, 300, 0.6), topk_cte("300"), *curve_ctes(), select="SELECT split_part(cfg, '/', 1) AS grp, round(recall, 6) AS recall, count(*) AS runs, round(avg(precision), 6) AS precision FROM curve GROUP BY ALL")


SMALL_SQL["w4_curve"] = _w4_sql()


@query(None)
def w4_curve(spark, sf):
    """Precision over recall for 0 to 4 known column pairs, four common columns."""
    return known_curve(spark, sf)


W5 = tuple((Config(f"d{d} k{k}/{s}", s, d, 4), k) for d, k in ((3, 2), (5, 3), (5, 5), (10, 5), (10, 10), (20, 10)) for s in range(5, 10))


def swept_matches(fields: DataFrame, pairs: DataFrame, threshold: float, by: list[str]) -> DataFrame:
    """Matches of every configuration from its own pairs: one plan up to the matrices."""
    cells = fieldsim(token_pairs(field_postings(fields, pairs, by=by), pairs, 0.6, by), "max", by)
    return assign_groups(mean_matrix(cells, pairs, *columns_of(fields, by), by), by, threshold=threshold)


THRESHOLDS = (0.1, 0.3)


def few_duplicates(spark, sf, configs: tuple = W5, thresholds: tuple = THRESHOLDS, size: int = STUDY) -> DataFrame:
    plain = tuple(c for c, _ in configs)
    limits = spark.createDataFrame([(c.cfg, k) for c, k in configs], "cfg string, k int")
    pairs = staged(spark, swept_pairs(spark, sf, plain, 10, size).join(F.broadcast(limits), "cfg").filter("rank <= k").drop("k"), "few-pairs")
    fields = fields_for(spark, sf, plain, size)
    cells = fieldsim(token_pairs(field_postings(fields, pairs, by=["cfg"]), pairs, 0.6, ["cfg"]), "max", ["cfg"])
    matrix = staged(spark, mean_matrix(cells, pairs, *columns_of(fields, ["cfg"]), ["cfg"]), "few-matrix")
    return match_means(matrix, truths(spark, sf, plain, size)[1], ["cfg"], ["grp"], thresholds).withColumnRenamed("grp", "config")


def match_means(matrix: DataFrame, truth: DataFrame, by: list[str], keys: list[str], thresholds: tuple) -> DataFrame:
    """(*keys, threshold, runs, precision, recall): means over seeds; a configuration is named group/seed."""
    out = None
    for t in thresholds:
        q = M.match_quality(assign_groups(matrix, by, threshold=t), truth, by).withColumn("grp", F.split("cfg", "/")[0]).withColumn("threshold", F.lit(t))
        out = q if out is None else out.unionByName(q)
    return rounded(M.averaged(out, [*keys, "threshold"], ["precision", "recall"]), "precision", "recall")


def chosen_cte(matrix: str, threshold: float, tag: str) -> tuple[str, ...]:
    """got_<tag>(cfg, found, hits): the best one-to-one assignment's cells that reach the threshold, counted against the truth."""
    parts = assign_cte(threshold, matrix).split("\nalt AS (")[0].rstrip(",")
    for name in ("mx", "dims", "walk", "done", "best", "chosen"):
        parts = re.sub(rf"\b{name}\b(?!\()", f"{name}_{tag}", parts) if name != "walk" else re.sub(r"\bwalk\b", f"walk_{tag}", parts)
    return (parts, f"got_{tag} AS (SELECT c.cfg, count(*) AS found, count(t.cfg) AS hits FROM (SELECT * FROM chosen_{tag} WHERE raw >= {threshold}) c LEFT JOIN truth t USING (cfg, left_col, right_col) GROUP BY c.cfg)")


def _match_sql(configs: tuple, k: int, pairs: str, keys: str, grid: tuple[str, ...]) -> str:
    """Means of match quality over seeds and thresholds; grid ends in matrix2 and truth."""
    limits = ", ".join(f"('{c.cfg}', {k_})" for c, k_ in configs)
    means = " UNION ALL ".join(f"SELECT {keys}, {t}::DOUBLE AS threshold, coalesce(hits / nullif(found, 0), 0) AS p, coalesce(hits, 0) / existing AS r FROM ex LEFT JOIN got_t{i} USING (cfg)" for i, t in enumerate(THRESHOLDS))
    return chain(
        gen_sql(tuple(c for c, _ in configs), STUDY), TOK, POST, *best_sim_ctes(k), f"lim(cfg, k) AS (VALUES {limits})", pairs, field_postings_cte(), close_cte(0.6), fieldsim_cte(), *grid,
        *(c for i, t in enumerate(THRESHOLDS) for c in chosen_cte("matrix2", t, f"t{i}")), "ex AS (SELECT cfg, count(*) AS existing FROM truth GROUP BY cfg)",
        select=f"SELECT * EXCLUDE (p, r), count(*) AS runs, round(avg(p), 6) AS precision, round(avg(r), 6) AS recall FROM ({means}) GROUP BY ALL", recursive=True,
    )


_RANKED = "SELECT *, row_number() OVER (PARTITION BY cfg ORDER BY round(sim, 9) DESC, rid, sid)::INT AS rank FROM sim"


SMALL_SQL["w5_match"] = _match_sql(W5, 10, f"pairs AS MATERIALIZED (SELECT p.* FROM ({_RANKED}) p JOIN lim USING (cfg) WHERE rank <= k)", "split_part(cfg, '/', 1) AS config", (matrix_cte(), "matrix2 AS (SELECT * FROM matrix)", "truth AS (SELECT * FROM truth_cols)"))


@query(None)
def w5_match(spark, sf):
    """Match quality with very few duplicates, four common columns, seeds that tuned nothing."""
    return few_duplicates(spark, sf)


W6 = tuple(Config(f"overlap{o}/{s}", s, 50, o) for o in (6, 4, 3) for s in range(5, 10))
FALSE_STEPS = tuple(range(0, 21, 2))


SMALL_SQL["w6_match"] = _match_sql(
    tuple((c, 200) for c in W6), 200,
    f"nth AS MATERIALIZED (SELECT p.*, t.rid IS NOT NULL AS hit, row_number() OVER (PARTITION BY p.cfg, t.rid IS NOT NULL ORDER BY rank) AS nth FROM (SELECT * FROM ({_RANKED}) WHERE rank <= 200) p LEFT JOIN truth_pairs t ON t.cfg = p.cfg AND t.rid = p.rid AND t.sid = p.sid), pairs AS MATERIALIZED (SELECT * FROM nth WHERE nth <= CASE WHEN hit THEN 10 ELSE 20 END)",
    "split_part(cfg, '/', 1) AS overlap, split_part(cfg, '+', 2)::INT AS f",
    (
        f"grid AS (SELECT unnest({list(FALSE_STEPS)}) AS f)", "probe AS MATERIALIZED (SELECT cfg || '+' || f AS cfg, p.cfg AS c, rid, sid FROM pairs p, grid WHERE hit OR nth <= f)",
        "cells2 AS (SELECT p.cfg, c.rid, c.sid, left_col, right_col, fieldsim FROM probe p JOIN cells c ON c.cfg = p.c AND c.rid = p.rid AND c.sid = p.sid)", "fields2 AS (SELECT DISTINCT p.cfg, side, col FROM (SELECT DISTINCT cfg, c FROM probe) p JOIN (SELECT DISTINCT cfg, side, col FROM fields) f ON f.cfg = p.c)",
        matrix_cte("probe", "cells2", "matrix2", "fields2"), "truth AS (SELECT t.cfg || '+' || f AS cfg, left_col, right_col FROM truth_cols t, grid)",
    ),
)


@query(None)
def w6_match(spark, sf):
    """Ten true pairs and 0 to 20 false ones, by overlap and threshold."""
    return false_pairs(spark, sf)


def false_pairs(spark, sf, configs: tuple = W6, steps: tuple = FALSE_STEPS, thresholds: tuple = THRESHOLDS, size: int = STUDY) -> DataFrame:
    """The cells of the true and false pairs are made once; each number of false pairs averages its part of them."""
    from pyspark.sql import Window

    marked = M.marked(swept_pairs(spark, sf, configs, 200, size), truths(spark, sf, configs, size)[0], ["cfg"])
    nth = marked.withColumn("nth", F.row_number().over(Window.partitionBy("cfg", "hit").orderBy("rank")))
    pairs = staged(spark, nth.filter(F.col("nth") <= F.when(F.col("hit") == 1, 10).otherwise(max(steps))).select("cfg", "rid", "sid", "hit", "nth"), "probe-pairs")
    fields = fields_for(spark, sf, configs, size)
    cells = staged(spark, fieldsim(token_pairs(field_postings(fields, pairs, by=["cfg"]), pairs, 0.6, ["cfg"]), "max", ["cfg"]), "probe-cells")
    grid = F.broadcast(spark.createDataFrame([(f,) for f in steps], "f int"))
    probe = pairs.crossJoin(grid).filter("hit = 1 OR nth <= f").select("cfg", "f", "rid", "sid")
    left, right = (c.crossJoin(grid) for c in columns_of(fields, ["cfg"]))
    matrix = staged(spark, mean_matrix(probe.join(cells, ["cfg", "rid", "sid"]), probe, left, right, ["cfg", "f"]), "probe-matrix")
    return match_means(matrix, truths(spark, sf, configs, size)[1].crossJoin(grid), ["cfg", "f"], ["grp", "f"], thresholds).withColumnRenamed("grp", "overlap")


@query(None)
def w8_rounds(spark, sf):
    """Rounds until the matches stay, for several steps."""
    rows = []
    for d in (10, 50):
        for step in (2, 5, 10):
            for r in match_fields(spark, one(spark, sf, STUDY, Config(duplicates=d)), MatchConfig(k0=2, step=step)).rounds:
                rows.append((d, step, r["round"], r["k"], r["matches"], r["possible"], r["stopped"]))
    return spark.createDataFrame(rows, "d int, step int, round int, k int, matches int, possible int, stopped string")


# --- natural and constructed table pairs
def docs_groups(spark, sf) -> DataFrame:
    """Four tables of documents by source number, with eleven derived columns; sources without a number are dealt by hash."""
    d = read(spark, sf, "documents").select("doc_id", "text", "lang", "source", "n_chars")
    number = F.expr("try_cast(regexp_extract(source, '([0-9]+)', 1) AS bigint)")
    group = F.coalesce(F.floor(number / 5), F.crc32(F.col("source").cast("binary")), F.lit(0)) % 4
    lines = F.filter(F.split("text", "\n"), lambda x: F.trim(x) != "")
    ws = F.filter(F.split("text", r"\s+"), lambda x: x != "")
    longest = lambda a: F.aggregate(a, F.lit(""), lambda s, x: F.when(F.length(x) > F.length(s), x).otherwise(s))
    return d.withColumn("grp", group.cast("int")).select(
        "grp", "doc_id", F.get(lines, F.lit(0)).alias("first_line"), F.element_at(lines, F.when(F.size(lines) > 0, -1).otherwise(None)).alias("last_line"), longest(lines).alias("longest_line"), F.get(ws, F.lit(0)).alias("first_word"),
        F.element_at(ws, F.when(F.size(ws) > 0, -1).otherwise(None)).alias("last_word"), "lang", F.col("n_chars").cast("string").alias("chars"), F.size(ws).cast("string").alias("words"), F.size(lines).cast("string").alias("lines"), longest(ws).alias("longest_word"), F.get(F.split("text", r"[.!?]\s+"), F.lit(1)).alias("second_sentence"), "text",
    )


def ad_pairs(spark, sf, k: int = 10):
    """(cfg, fields, pairs) of all six pairs of the four tables; a pair is true if its texts are equal or share 80 % of their words."""
    rows = staged(spark, docs_groups(spark, sf), "ads")
    couples = spark.createDataFrame([(f"{a}-{b}", a, b) for a in range(4) for b in range(a + 1, 4)], "cfg string, a int, b int")
    left = rows.join(F.broadcast(couples), F.col("grp") == F.col("a")).drop("a", "b", "grp")
    right = rows.join(F.broadcast(couples), F.col("grp") == F.col("b")).drop("a", "b", "grp")
    cols = [c for c in left.columns if c not in ("cfg", "doc_id", "text")]
    fields = staged(spark, fields_of(left, "doc_id", 0, ["cfg"], cols).unionByName(fields_of(right, "doc_id", 1, ["cfg"], cols)), "ad-fields")
    post = postings(row_tokens(field_tokens(fields, by=["cfg"]), ["cfg"]), by=["cfg"])
    pairs = staged(spark, best_first_topk(spark, post, k, by=["cfg"])[0], "ad-pairs")
    bag = rows.select("doc_id", "text", F.array_distinct(F.filter(F.split(F.lower("text"), r"\s+"), lambda x: x != "")).alias("bag"))
    both = pairs.join(bag.select(F.col("doc_id").alias("rid"), F.col("text").alias("ta"), F.col("bag").alias("a")), "rid").join(bag.select(F.col("doc_id").alias("sid"), F.col("text").alias("tb"), F.col("bag").alias("b")), "sid")
    hit = (F.col("ta") == F.col("tb")) | (F.size(F.array_intersect("a", "b")) >= 0.8 * F.size(F.array_union("a", "b")))
    return fields, pairs, both.withColumn("hit", hit.cast("int")), cols


@query(None)
def w1_pairs(spark, sf):
    """Precision at K of the six pairs of document tables."""
    _, _, marked, _ = ad_pairs(spark, sf)
    return rounded(marked.groupBy("cfg").agg(F.count("*").alias("k"), F.avg("hit").alias("precision")), "precision")


@query(None)
def w1_match(spark, sf):
    """Match quality of the six pairs: all eleven columns correspond."""
    fields, pairs, _, cols = ad_pairs(spark, sf)
    truth = pairs.select("cfg").distinct().crossJoin(spark.createDataFrame([(c, c) for c in cols], "left_col string, right_col string"))
    return rounded(M.match_quality(swept_matches(fields, pairs, 0.3, ["cfg"]), truth, ["cfg"]), "precision", "recall", "f1")


def _natural(spark, r: DataFrame, s: DataFrame, rid: str, sid: str, **how) -> DataFrame:
    result = match_schemas(r, s, rid, sid, MatchConfig(refine=False, **how))
    return rounded(result.matches, *M3)


@query(None)
def n1_match(spark, sf):
    """Customers and suppliers share no objects: the assumption is broken."""
    return _natural(spark, read(spark, sf, "customer"), read(spark, sf, "supplier"), "c_custkey", "s_suppkey")


@query(None)
def n2_match(spark, sf):
    """Documents and benchmark items that some of them contain."""
    return _natural(spark, read(spark, sf, "documents"), read(spark, sf, "benchmark"), "doc_id", "item_id")


@query(None)
def n3_match(spark, sf):
    """A denormalised order view and a reformatted one; every order is in both."""
    o, c, n, l = (read(spark, sf, t) for t in ("orders", "customer", "nation", "lineitem"))
    left = o.join(c, F.col("o_custkey") == F.col("c_custkey")).join(F.broadcast(n), F.col("c_nationkey") == F.col("n_nationkey"))
    left = left.select("o_orderkey", "o_orderstatus", "o_totalprice", F.to_date("o_orderdate").cast("string").alias("d"), "o_orderpriority", "c_name", "n_name")
    last = l.groupBy("l_orderkey").agg(F.max(F.struct("l_shipdate", "l_quantity")).alias("x"))
    right = o.join(last, F.col("o_orderkey") == F.col("l_orderkey")).join(c, F.col("o_custkey") == F.col("c_custkey"))
    right = right.select((F.col("o_orderkey") + 1).alias("k"), F.col("c_name").alias("who"), F.date_format("o_orderdate", "dd.MM.yyyy").alias("day"), F.round("o_totalprice").cast("long").alias("whole"), F.col("o_orderpriority").alias("prio"), F.to_date("x.l_shipdate").cast("string").alias("ship"), F.col("x.l_quantity").alias("qty"))
    return _natural(spark, left, right, "o_orderkey", "k")


@query(None)
def n4_match(spark, sf):
    """An event log and a re-keyed copy with other formats."""
    e = read(spark, sf, "events").withColumn("k", F.get_json_object("props", "$.k"))
    right = e.select((F.col("event_id") * 7 + 3).alias("id"), F.upper("event_type").alias("a"), F.col("value").alias("b"), F.date_format("ts", "dd.MM.yyyy HH:mm:ss").alias("c"), F.col("k").alias("d"), F.col("user_id").alias("e"))
    return _natural(spark, e.drop("props"), right, "event_id", "id")


@query(chain(gen_sql((Config(same_city=80),), STUDY), TOK, POST, *best_sim_ctes(10), topk_cte("10"), field_postings_cte(), close_cte(0.6), fieldsim_cte(), matrix_cte(), assign_cte(0.3), select=MATCHES, recursive=True))
def n5_match(spark, sf):
    """City equals birth place for most people: equal values in two columns of a row."""
    return rounded(match_fields(spark, one(spark, sf, STUDY, Config(same_city=80)), MatchConfig(refine=False)).matches, *M3)


@query(None)
def n6_match(spark, sf):
    """Values taken from web pages against documents."""
    p = read(spark, sf, "pages").select("page_id", F.parse_url("url", F.lit("HOST")).alias("host"), F.parse_url("url", F.lit("PATH")).alias("path"), F.regexp_extract("html", 'lang="([^"]*)"', 1).alias("page_lang"), F.regexp_extract("html", "<title>([^<]*)</title>", 1).alias("title"))
    d = read(spark, sf, "documents").select("doc_id", F.substring_index("text", "\n", 1).alias("first_line"), "lang", "source", "n_chars")
    return _natural(spark, p, d, "page_id", "doc_id")


@query(None)
def n7_match(spark, sf):
    """Conversations and labels have nothing in common: no match is right."""
    c = read(spark, sf, "conversations").select((F.col("conv_id") * 1000 + F.col("turn")).alias("id"), "role", "text")
    return _natural(spark, c, read(spark, sf, "labels"), "id", "doc_id")
