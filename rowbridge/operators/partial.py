"""Row similarity when some column pairs are already known to correspond.

etupsim scores every pair that shares anything.  etupsim_best finds the K best without that: the rest's weights and
the field weights of each known column pair are one long vector a row, whose inner product over 1 + the number of known pairs is
the extended similarity where tokens must be equal, and no less than it where they need only be close (each left token is
then also posted under the close tokens of the other column, by its share).  So the best-first search goes over these
postings, skips frequent tokens by its bound, and scores the pairs it meets exactly."""

from __future__ import annotations

from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from rowbridge.functions.text import WORD, TokenProfile, close_term, qgrams, termsim
from rowbridge.operators.fieldsim import field_postings, fieldsim, token_pairs
from rowbridge.operators.pairs import rescored, tupsim
from rowbridge.operators.search import SearchState, best_first_topk
from rowbridge.operators.tokens import field_tokens, row_tokens
from rowbridge.operators.weights import postings
from rowbridge.sources.staging import staged


def known_from_user(spark, pairs: list[tuple[str, str]]) -> DataFrame:
    return spark.createDataFrame(pairs, "left_col string, right_col string")


def known_from_names(left_cols: DataFrame, right_cols: DataFrame, min_sim: float) -> DataFrame:
    """Column pairs whose names are similar, each the best of both its columns; left_cols(col), right_cols(col)."""
    names = left_cols.select(F.col("col").alias("left_col")).crossJoin(right_cols.select(F.col("col").alias("right_col")))
    scored = names.withColumn("sim", termsim(F.lower("left_col"), F.lower("right_col"))).filter(F.col("sim") >= min_sim)
    left = scored.groupBy("left_col").agg(F.max_by("right_col", F.struct("sim", "right_col")).alias("right_col"))
    right = scored.groupBy("right_col").agg(F.max_by("left_col", F.struct("sim", "left_col")).alias("left_col"))
    return left.join(right, ["left_col", "right_col"]).join(scored, ["left_col", "right_col"])


def unmatched(fields: DataFrame, known: DataFrame, by: list[str] = []) -> DataFrame:  # noqa: B006
    """The fields outside the known columns."""
    cols = known.select(*by, F.lit(0).alias("side"), F.col("left_col").alias("col")).union(known.select(*by, F.lit(1).alias("side"), F.col("right_col").alias("col")))
    return fields.join(F.broadcast(cols), [*by, "side", "col"], "left_anti")


def candidates(fields: DataFrame, known: DataFrame, rest_sim: DataFrame, soft_q: int = 0, profile: TokenProfile = WORD, by: list[str] = []) -> DataFrame:  # noqa: B006
    """(rid, sid) that share a token in the rest, or a token (soft_q: a q-gram) in a known column pair."""
    found = rest_sim.select(*by, "rid", "sid")
    tokens = field_tokens(fields, qgrams(soft_q) if soft_q else profile, by)
    left = tokens.filter("side = 0").select(*by, F.col("tid").alias("rid"), F.col("col").alias("left_col"), "token").join(F.broadcast(known.select(*by, "left_col", "right_col")), [*by, "left_col"])
    right = tokens.filter("side = 1").select(*by, F.col("tid").alias("sid"), F.col("col").alias("right_col"), "token")
    return found.union(left.join(right, [*by, "right_col", "token"]).select(*by, "rid", "sid")).distinct()


def etupsim(fields: DataFrame, known: DataFrame, theta: float | None = 0.6, direction: str = "max", soft_q: int = 0, profile: TokenProfile = WORD, by: list[str] = [], min_rest: float = 0.0) -> DataFrame:  # noqa: B006
    """(*by, rid, sid, sim): mean of the rest's row similarity and the known columns' field similarities.

    Weights of the rest are made anew from the rest.  Exact for equal tokens; with soft similarity exact where the
    candidates' q-grams are complete for theta.
    """
    rest = row_tokens(field_tokens(unmatched(fields, known, by), profile, by), by)
    sim_rest = tupsim(postings(rest, by=by), by).filter(F.col("sim") > min_rest)
    cand = candidates(fields, known, sim_rest, soft_q, profile, by)
    mine = fields.join(F.broadcast(known.select(*by, F.lit(0).alias("side"), F.col("left_col").alias("col")).union(known.select(*by, F.lit(1).alias("side"), F.col("right_col").alias("col"))).distinct()), [*by, "side", "col"], "left_semi")
    post = known_postings(fields, mine, profile, by)
    cells = fieldsim(token_pairs(post, cand, theta, by, known), direction, by)
    sums = cells.groupBy(*by, "rid", "sid").agg(F.sum("fieldsim").alias("known_sum"))
    k = known.groupBy(*by).agg(F.count("*").alias("k")) if by else known.agg(F.count("*").alias("k"))
    out = cand.join(sim_rest, [*by, "rid", "sid"], "left").join(sums, [*by, "rid", "sid"], "left")
    out = out.join(F.broadcast(k), by, "left") if by else out.crossJoin(F.broadcast(k))
    return out.select(*by, "rid", "sid", ((F.coalesce("sim", F.lit(0.0)) + F.coalesce("known_sum", F.lit(0.0))) / (F.coalesce("k", F.lit(0)) + 1)).alias("sim"))


def known_postings(fields: DataFrame, mine: DataFrame, profile: TokenProfile, by: list[str]) -> DataFrame:
    """Field weights of the known columns, by the statistics of all fields of a table."""
    everything = field_tokens(fields, profile, by)
    keys = [*by, "side"]
    sizes = everything.select(*keys, "tid", "col").distinct().groupBy(*keys).agg(F.count("*").alias("n"))
    df = everything.groupBy(*keys, "token").agg(F.count("*").alias("df"))
    words = df.join(F.broadcast(sizes), keys)
    return postings(field_tokens(mine, profile, by), scope="side", level="field", by=by, words=words)


def close_vocabulary(left: DataFrame, right: DataFrame, theta: float, by: list[str]) -> DataFrame:
    """(*by, slot, ta, tb, ts) of the tokens of a known column pair that are unequal and closer than theta.

    Works on distinct tokens.  Two such tokens differ in under (1 - theta) times the longer length; each edit spoils at
    most two of that length + 1 padded 2-grams, so at theta of 0.5 and more some stay common.
    """
    if theta < 0.5:
        raise ValueError("padded 2-grams meet all close tokens only from theta = 0.5 on")
    key = [*by, "slot"]
    grams = lambda t: F.array_distinct(F.transform(F.sequence(F.lit(1), F.length(t) + 1), lambda i: F.substring(F.concat(F.lit("\u0002"), t, F.lit("\u0003")), i, 2)))
    one = left.select(*key, F.col("token").alias("ta")).distinct().withColumn("la", F.length("ta")).withColumn("g", F.explode(grams(F.col("ta"))))
    two = right.select(*key, F.col("token").alias("tb")).distinct().withColumn("lb", F.length("tb")).withColumn("g", F.explode(grams(F.col("tb"))))
    near = F.abs(F.col("la") - F.col("lb")) < (1 - theta) * F.greatest("la", "lb") + 1e-9
    met = one.join(two, [*key, "g"]).filter(near & (F.col("ta") != F.col("tb"))).groupBy(*key, "ta", "tb").agg(F.count("*").alias("common"), F.max(F.greatest("la", "lb")).alias("l"))
    # Repeated 2-grams count once, so the least number of common ones is kept at 1.
    return met.withColumn("ts", close_term(F.col("ta"), F.col("tb"), theta)).filter("ts IS NOT NULL").select(*key, "ta", "tb", "ts")


def scoped_postings(fields: DataFrame, known: DataFrame, theta: float | None, profile: TokenProfile, by: list[str]) -> tuple[DataFrame, DataFrame, DataFrame]:
    """(scoped, rest, field): the long vectors (*by, side, tid, token, w) whose product bounds the similarity, and their two parts."""
    spark = fields.sparkSession
    rest = staged(spark, postings(row_tokens(field_tokens(unmatched(fields, known, by), profile, by), by), by=by), "rest-postings")
    cols = known.select(*by, F.lit(0).alias("side"), F.col("left_col").alias("col"), F.concat_ws("=", "left_col", "right_col").alias("slot")).union(known.select(*by, F.lit(1).alias("side"), F.col("right_col").alias("col"), F.concat_ws("=", "left_col", "right_col").alias("slot")))
    mine = fields.join(F.broadcast(cols.select(*by, "side", "col").distinct()), [*by, "side", "col"], "left_semi")
    field = staged(spark, known_postings(fields, mine, profile, by), "known-postings")
    slotted = field.join(F.broadcast(cols), [*by, "side", "col"]).select(*by, "side", "tid", "slot", "token", "w")
    if theta is not None:
        left, right = slotted.filter("side = 0"), slotted.filter("side = 1")
        close = staged(spark, close_vocabulary(left, right, theta, by), "close-tokens")
        more = left.join(close.withColumnRenamed("ta", "token"), [*by, "slot", "token"]).select(*by, "side", "tid", "slot", F.col("tb").alias("token"), (F.col("w") * F.col("ts")).alias("w"))
        slotted = slotted.unionByName(more).groupBy(*by, "side", "tid", "slot", "token").agg(F.sum("w").alias("w"))
    named = slotted.select(*by, "side", "tid", F.concat_ws("\u0001", "slot", "token").alias("token"), "w")
    scoped = rest.select(*by, "side", "tid", "token", "w").unionByName(named)
    k = known.groupBy(*by).agg(F.count("*").alias("k")) if by else known.agg(F.count("*").alias("k"))
    scoped = scoped.join(F.broadcast(k), by, "left") if by else scoped.crossJoin(F.broadcast(k))
    return scoped.withColumn("w", F.col("w") / F.sqrt(F.coalesce("k", F.lit(0)) + 1)).drop("k"), rest, field


def etupsim_best(fields: DataFrame, known: DataFrame, k: int, theta: float | None = 0.6, direction: str = "max", profile: TokenProfile = WORD, by: list[str] = [], **how) -> tuple[DataFrame, SearchState]:  # noqa: B006
    """The k best pairs (*by, rid, sid, sim, rank) by extended similarity, exactly, and the state to resume from."""
    spark = fields.sparkSession
    scoped, rest, field = scoped_postings(fields, known, theta, profile, by)
    counted = known.groupBy(*by).agg(F.count("*").alias("k")) if by else known.agg(F.count("*").alias("k"))

    def score(pairs: DataFrame) -> DataFrame:
        pairs = staged(spark, pairs, "met-pairs")
        sums = fieldsim(token_pairs(field, pairs, theta, by, known), direction, by).groupBy(*by, "rid", "sid").agg(F.sum("fieldsim").alias("known_sum"))
        key = [*by, "rid", "sid"]
        out = pairs.join(rescored(pairs, rest, by), key, "left").join(sums, key, "left")
        out = out.join(F.broadcast(counted), by, "left") if by else out.crossJoin(F.broadcast(counted))
        return out.select(*key, ((F.coalesce("sim", F.lit(0.0)) + F.coalesce("known_sum", F.lit(0.0))) / (F.coalesce("k", F.lit(0)) + 1)).alias("sim"))

    return best_first_topk(spark, scoped, k, by=by, score=score, **how)


__all__ = ["candidates", "etupsim", "etupsim_best", "field_postings", "known_from_names", "known_from_user", "unmatched"]
