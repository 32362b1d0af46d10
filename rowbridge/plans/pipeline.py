"""The whole method: pairs, cells, mean matrix, assignment, certainty, and rounds until the matches stay."""

from __future__ import annotations

from collections.abc import Callable

from pyspark.sql import DataFrame, SparkSession, Window
from pyspark.sql import functions as F

from rowbridge.functions.text import canonical_text
from rowbridge.operators.assign import MATCH_DDL, matched
from rowbridge.operators.fieldsim import columns_of, field_postings, fieldsim, mean_matrix, token_pairs
from rowbridge.operators.pairs import one_to_one, topk_pairs
from rowbridge.operators.partial import etupsim, etupsim_best, known_from_user
from rowbridge.operators.search import SearchState, best_first_topk, sampled_topk
from rowbridge.operators.tokens import field_tokens, fields_of, frequent_tokens, row_tokens, without_tokens
from rowbridge.operators.weights import copies_of, postings
from rowbridge.plans.config import MatchConfig, MatchResult
from rowbridge.sources.staging import staged


def row_postings(fields: DataFrame, config: MatchConfig) -> DataFrame:
    copies = copies_of(fields)
    bag = row_tokens(field_tokens(fields, config.profile, copies), copies)
    if config.stop_frac is not None:
        bag = without_tokens(bag, frequent_tokens(bag, config.stop_frac))
    return postings(bag, scope=config.row_scope, weighting=config.weighting)


def cells_of(fields: DataFrame, pairs: DataFrame, config: MatchConfig) -> DataFrame:
    post = field_postings(fields, pairs, config.field_profile, config.field_scope)
    return fieldsim(token_pairs(post, pairs, config.theta), config.direction)


def pair_cells(fields: DataFrame, pairs: DataFrame, config: MatchConfig) -> DataFrame:
    """The cells of every pair; pairs of copies have those of the rows that stand for them."""
    if "left_row" not in pairs.columns:
        return cells_of(fields, pairs, config)
    rows = pairs.select(F.col("left_row").alias("rid"), F.col("right_row").alias("sid"))
    return cells_of(fields, rows.distinct(), config).join(F.broadcast(rows), ["rid", "sid"])


def match_pairs(fields: DataFrame, pairs: DataFrame, config: MatchConfig) -> tuple[DataFrame, DataFrame]:
    """(matches, matrix) from given pairs."""
    left, right = columns_of(fields)
    matrix = mean_matrix(cells_of(fields, pairs, config), pairs, left, right)
    cells = [(r.left_col, r.right_col, r.sim) for r in matrix.collect()]
    rows = matched(cells, config.match_threshold, config.threshold_stage, config.certain_mode, config.certain_min)
    return matrix.sparkSession.createDataFrame(rows, MATCH_DDL), matrix


def next_pairs(spark: SparkSession, fields: DataFrame, k: int, config: MatchConfig, state: SearchState | None, post: DataFrame | None) -> tuple[DataFrame, SearchState | None]:
    if config.known and (config.theta is None or config.theta >= 0.5):
        if state is None:
            return etupsim_best(fields, known_from_user(spark, list(config.known)), k, config.theta, config.direction, config.profile, bands=config.bands, first_budget=config.first_budget)
        return best_first_topk(spark, state.post, k, state)
    if config.known:  # terms that are close at a low theta need share no 2-gram
        return topk_pairs(etupsim(fields, known_from_user(spark, list(config.known)), config.theta, config.direction, config.soft_q, config.profile), k), None
    if config.sample_rate is not None:
        return sampled_topk(post, k, config.sample_rate, config.seed), None
    return best_first_topk(spark, post, k, state, **({} if state else {"bands": config.bands, "first_budget": config.first_budget}))


def match_fields(spark: SparkSession, fields: DataFrame, config: MatchConfig = MatchConfig(), expand: Callable[[DataFrame, int], DataFrame] | None = None) -> MatchResult:  # noqa: B008
    """Rounds of more pairs while a match is only possible; stops when the reported matches repeat.

    Cells of earlier pairs are kept: a round adds the new pairs' cells and divides by the new number of pairs.  expand makes
    the pairs of all rows from those of the distinct rows that fields hold (left_row, right_row).
    """
    post = None if config.known else row_postings(fields, config)
    left, right = columns_of(fields)
    grid = [(a.left_col, b.right_col) for a in left.collect() for b in right.collect()]
    sums = dict.fromkeys(grid, 0.0)
    support = dict.fromkeys(grid, 0)
    state, done, before, rounds = None, 0, None, []
    k = config.k0
    while True:
        ranked, state = next_pairs(spark, fields, k, config, state, post)
        ranked = staged(spark, one_to_one(ranked) if config.one_to_one_pairs else ranked, "ranked")
        fresh = ranked.filter(F.col("rank") > done) if done else ranked
        if expand:
            ranked = fresh = staged(spark, expand(ranked, k), "expanded")
        found = ranked.count()
        for r in pair_cells(fields, fresh, config).groupBy("left_col", "right_col").agg(F.sum("fieldsim").alias("s"), F.count("*").alias("n")).collect():
            sums[r.left_col, r.right_col] += r.s
            support[r.left_col, r.right_col] += r.n
        cells = [(a, b, s / found if found else 0.0) for (a, b), s in sums.items()]
        matches = matched(cells, config.match_threshold, config.threshold_stage, config.certain_mode, config.certain_min)
        now = {(m[0], m[1]) for m in matches if m[5] != "non"}
        open_ = any(m[5] == "possible" for m in matches)
        reason = "certain" if not open_ else "stable" if now == before else "no more pairs" if found < k else "rounds" if len(rounds) + 1 >= config.max_rounds else ""
        rounds.append({"round": len(rounds) + 1, "k": found, "matches": len(now), "possible": sum(m[5] == "possible" for m in matches), "stopped": reason if config.refine else "one round"})
        if reason or not config.refine:
            matrix = spark.createDataFrame([(a, b, s, support[a, b]) for a, b, s in cells], "left_col string, right_col string, sim double, support long")
            return MatchResult(spark.createDataFrame(matches, MATCH_DDL), matrix, ranked, rounds, state)
        before, done, k = now, k, k + config.step


def texts_of(df: DataFrame, id_col: str) -> DataFrame:
    """The id as tid, and every other column as text."""
    types = {f.name: f.dataType for f in df.schema.fields}
    return df.select(F.col(id_col).cast("long").alias("tid"), *(canonical_text(F.col(c), types[c]).alias(f"t_{c}") for c in df.columns if c != id_col))


def distinct_rows(df: DataFrame, id_col: str) -> DataFrame:
    """One row for rows of equal texts: the smallest id, and how many there are (copies)."""
    texts = texts_of(df, id_col)
    names = [c for c in texts.columns if c != "tid"]
    one = texts.groupBy(*names).agg(F.min("tid").alias("tid"), F.count("*").alias("copies"))
    return one.select(F.col("tid").alias(id_col), "copies", *(F.col(c).alias(c[2:]) for c in names))


def expanded(ranked: DataFrame, r: DataFrame, s: DataFrame, rid: str, sid: str, k: int) -> DataFrame:
    """The k best pairs of all rows from the k best of distinct ones; of a row's copies only the k smallest ids can be among them."""
    out = ranked.select(F.col("rid").alias("left_row"), F.col("sid").alias("right_row"), "sim")
    for df, id_col, row, name in ((r, rid, "left_row", "rid"), (s, sid, "right_row", "sid")):
        texts = texts_of(df, id_col)
        names = [c for c in texts.columns if c != "tid"]
        wanted = texts.join(F.broadcast(ranked.select(F.col(name).alias("tid")).distinct()), "tid").select(F.col("tid").alias("row"), *(F.col(c).alias("w" + c) for c in names))
        same = texts.join(F.broadcast(staged(df.sparkSession, wanted.dropDuplicates(["row"]), "wanted")), [F.col(c).eqNullSafe(F.col("w" + c)) for c in names])
        first = same.select("row", "tid").withColumn("_n", F.row_number().over(Window.partitionBy("row").orderBy("tid"))).filter(F.col("_n") <= k)
        out = out.join(F.broadcast(staged(df.sparkSession, first.select(F.col("row").alias(row), F.col("tid").alias(name)), "copies")), row)
    return topk_pairs(out, k)


def match_schemas(r: DataFrame, s: DataFrame, rid: str, sid: str, config: MatchConfig = MatchConfig()) -> MatchResult:  # noqa: B008
    """Which columns of r and s correspond; rid and sid name the rows and are not compared.

    Without refinement and known columns rows of equal texts are gone through as one: the search and the weights count them,
    and pairs of copies are made for the best pairs only.
    """
    spark = r.sparkSession
    if not (config.refine or config.known or config.sample_rate is not None or config.stop_frac is not None or config.one_to_one_pairs):
        one = [fields_of(distinct_rows(df, i), i, side, ["copies"]) for side, (df, i) in enumerate(((r, rid), (s, sid)))]
        fields = staged(spark, one[0].unionByName(one[1]), "fields")
        return match_fields(spark, fields, config, lambda ranked, k: expanded(ranked, r, s, rid, sid, k))
    fields = staged(spark, fields_of(r, rid, 0).unionByName(fields_of(s, sid, 1)), "fields")
    return match_fields(spark, fields, config)
