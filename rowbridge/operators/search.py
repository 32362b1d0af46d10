"""Best-first search for the K most similar row pairs, set at a time, exact and resumable.

Tokens are put into bands by the number of pairs they would make; rare, heavy tokens come first.  A round joins one band's
tokens over the rows that can still matter, scores the new pairs exactly, and bounds what is left: a pair not met
yet shares tokens of later bands only, so its similarity is at most the smaller of its rows' sums of weight
times the other side's largest weight, and at most the product of the norms of the rows' later parts.  When the
K-th score beats that bound the answer is final.  A pair's products over the band's tokens and its rows' bounds for
later bands are added up before it is scored, and pairs that cannot reach the K-th score are dropped; in the first
round this score is that of the pairs with the largest products so far, which are scored before the others.  Budgets grow geometrically, so rounds are few and each is a
job of the whole cluster; tokens that a large share of the rows have are normally never joined.

Postings are kept with what a round needs of their token (its pair work, the other side's largest weight), and only where
the token is on both sides; a round then is one scan of a range of pair work, one join and one exact score, and its
bound one aggregate.  Tokens of much pair work are dealt over salts by that work.  `by` names columns that tell
configurations apart: all are searched in one plan, and each leaves when its own answer is final.

Scores found stay in a pool in the shared folder.  A round leaves out rows that cannot reach the K-th score of that
time; the score is kept with the band.  Resuming for more pairs lowers the K-th score, so bands whose rows were left
out by a higher one are gone through again for these rows; then the search goes on at the next band.  Nothing
scored is scored again.

Where the bands that are left make too many pairs, rows are met by sets of shared tokens instead (`signatures`): a goal is
set below what can be reached at most, all pairs that reach it are found, and it is lowered until the K-th score is
no less.  Where such sets are too many (long rows, low scores), the bands are gone through.
"""

from __future__ import annotations

import math
from collections.abc import Callable
from dataclasses import dataclass, field

from pyspark.sql import Column, DataFrame, SparkSession, Window
from pyspark.sql import functions as F

from rowbridge.operators.pairs import rescored, sides, topk_pairs
from rowbridge.operators.signatures import expected, logged, met_by_signature, row_vectors, signatures
from rowbridge.sources.staging import fresh_dir, removed, staged

SLACK = 1e-8
BINS_PER_DOUBLING = 4
#: Pair work from which a token's join is dealt over several tasks.
SALT_WORK = 4_000_000
#: Pairs, a group, that are scored first where no K-th score is known; bands of less pair work are scored as a whole.
FIRST_PAIRS = 1000
#: Pair work a group of the bands that are left from which rows are met by sets of tokens; what a goal is lowered by, and its least value.
LEAP_WORK, LOWERED, LEAST_GOAL = 100_000_000, 0.85, 0.02
#: Pairs up to which their scoring broadcasts them, whatever the size of the tables.
FEW_PAIRS = 100_000

Group = tuple
Score = Callable[[DataFrame], DataFrame]


@dataclass
class SearchState:
    """Where a search stands; the pool and postings are tables in the shared folder.  Groups are those of `by`, () without."""

    post: DataFrame
    by: list[str]
    cuts: list[float]
    band_work: list[float]
    score: Score
    next_band: dict[Group, int]
    bound: dict[Group, float]
    kth: dict[Group, float]
    emitted: int = 0
    rounds: int = 0
    pools: list[DataFrame] = field(default_factory=list)
    floors: dict[int, dict[Group, float]] = field(default_factory=dict)
    #: Rows as vectors, made once; the band from which a group's rows are met by sets of tokens, and its goal; groups with too many sets.
    rows: DataFrame | None = None
    leapt: dict[Group, int] = field(default_factory=dict)
    goal: dict[Group, float] = field(default_factory=dict)
    dense: set[Group] = field(default_factory=set)

    def pool(self) -> DataFrame | None:
        out = None
        for p in self.pools:
            out = p if out is None else out.unionByName(p)
        return out

    def open(self) -> list[Group]:
        """Groups whose K-th score does not yet beat what is left."""
        return [g for g, b in self.next_band.items() if b <= len(self.cuts) and not self.kth[g] > self.bound[g] + SLACK]

    def counters(self) -> dict:
        bands = [b for b, met in self.floors.items() if met]
        return {"rounds": self.rounds, "scored": sum(p.count() for p in self.pools), "work": sum(self.band_work[b] for b in bands), "full_work": sum(self.band_work)}


def token_profile(post: DataFrame, by: list[str] = []) -> DataFrame:  # noqa: B006
    """(*by, token, df_r, df_s, max_w_r, max_w_s, work) of the tokens on both sides."""
    left, right = F.col("side") == 0, F.col("side") == 1
    both = post.groupBy(*by, "token").agg(F.count_if(left).alias("df_r"), F.count_if(right).alias("df_s"), F.max(F.when(left, F.col("w"))).alias("max_w_r"), F.max(F.when(right, F.col("w"))).alias("max_w_s"))
    return both.filter("df_r > 0 AND df_s > 0").withColumn("work", F.col("df_r").cast("double") * F.col("df_s"))


def plan_bands(bins: list[tuple[int, float]], first_budget: float, growth: float, bands: int) -> tuple[list[float], list[float]]:
    """Work limits of the bands but the last, and each band's work, from (bin, work) of at most a few hundred bins."""
    cuts, sums, done, budget = [], [0.0], 0.0, first_budget
    for b, w in sorted(bins):
        if done and done + w > budget and len(cuts) < bands - 1:
            cuts.append(2.0 ** (b / BINS_PER_DOUBLING) * (1 - 1e-12))
            sums.append(0.0)
            while done + w > budget:
                budget *= growth
        sums[-1] += w
        done += w
    return cuts, sums


def scored(spark: SparkSession, pairs: DataFrame, post: DataFrame, by: list[str]) -> DataFrame:
    """Exact scores; a few pairs are broadcast, so that no posting of other rows is exchanged."""
    pairs = staged(spark, pairs, "pairs")
    return rescored(pairs, post, by, few=pairs.count() <= FEW_PAIRS)


def start(spark: SparkSession, post: DataFrame, k: int, bands: int = 6, first_budget: float | None = None, growth: float = 4.0, by: list[str] = [], score: Score | None = None) -> SearchState:  # noqa: B006
    """The first budget of pair work is an eighth of the postings."""
    post_at = fresh_dir(spark, "postings")
    post = staged(spark, post.select(*by, "side", "tid", "token", "w"), "postings", post_at)
    other = F.when(F.col("side") == 0, F.col("max_w_s")).otherwise(F.col("max_w_r"))
    own = F.when(F.col("side") == 0, F.col("df_r")).otherwise(F.col("df_s"))
    met = post.join(token_profile(post, by), [*by, "token"]).select(*by, "side", "tid", "token", "w", other.alias("other"), own.alias("own"), "work")
    met = staged(spark, met, "joinable")
    removed(spark, post_at)
    # A token's work is counted by its left postings, each with its part.
    bin_ = F.floor(F.log2("work") * BINS_PER_DOUBLING)
    found = met.filter("side = 0").groupBy(*by, bin_.alias("b")).agg(F.sum(F.col("work") / F.col("own")).alias("w"), F.count("*").alias("n")).collect()
    groups = sorted({tuple(r[c] for c in by) for r in found}, key=repr) or ([] if by else [()])
    bins: dict[int, float] = {}
    for r in found:
        bins[r.b] = bins.get(r.b, 0.0) + r.w
    cuts, work = plan_bands(list(bins.items()), first_budget or max(10.0 * k, sum(r.n for r in found) / 8), growth, bands)
    return SearchState(met, by, cuts, work, score or (lambda pairs: scored(spark, pairs, met, by)), dict.fromkeys(groups, 0), dict.fromkeys(groups, math.inf), dict.fromkeys(groups, -math.inf))


def from_band(state: SearchState, first: int, last: int | None = None) -> DataFrame:
    """Postings of tokens of bands from first to last: a range of pair work, which reaches the scan."""
    out = state.post.filter(F.col("work") >= state.cuts[first - 1]) if first else state.post
    return out.filter(F.col("work") < state.cuts[last]) if last is not None and last < len(state.cuts) else out


def with_goal(state: SearchState, df: DataFrame, groups: list[Group], goals: dict[Group, float] | None = None) -> DataFrame:
    """df of the given groups with their present K-th score or other goals; one row a configuration is broadcast."""
    goals = state.kth if goals is None else goals
    if not state.by:
        return df.withColumn("kth", F.lit(goals[()]))
    fields = [df.schema[c] for c in state.by]
    ddl = ", ".join(f"`{f.name}` {f.dataType.simpleString()}" for f in fields) + ", kth double"
    return df.join(F.broadcast(df.sparkSession.createDataFrame([(*g, goals[g]) for g in groups], ddl)), state.by)


def salted_join(left: DataFrame, right: DataFrame, keys: list[str], salts: Column) -> DataFrame:
    """Join on keys in which a key's right rows are dealt over `salts` tasks and its left rows go to each of them."""
    r = right.withColumn("_salt", F.pmod(F.xxhash64("sid"), salts.cast("long")))
    each = left.withColumn("_salt", F.explode(F.sequence(F.lit(0).cast("long"), salts.cast("long") - 1)))
    more = [c for c in right.columns if c not in (*keys, "sid", "work")]
    return each.join(r.select(*keys, "_salt", "sid", *more), [*keys, "_salt"]).drop("_salt")


def bounds(state: SearchState, first: int) -> DataFrame:
    """(*by, side, tid, u, rest): what a row can reach at most with tokens of bands from first on."""
    return from_band(state, first).groupBy(*state.by, "side", "tid").agg(F.sum(F.col("w") * F.col("other")).alias("u"), F.sqrt(F.sum(F.col("w") * F.col("w"))).alias("rest"))


def reaching(state: SearchState, band: int, groups: list[Group]) -> DataFrame:
    """(*by, side, tid, u, rest, later, later_rest): the rows that reach the present K-th score by tokens from this band on.

    A row reaches at most the smaller of its sum of weights times the other side's largest ones and the product of its norm
    with the other side's largest norm; later and later_rest are the same sums for the bands after this one.
    """
    after = F.col("work") >= state.cuts[band] if band < len(state.cuts) else F.lit(False)
    w, reach = F.col("w") * F.col("w"), F.col("w") * F.col("other")
    both = from_band(state, band).groupBy(*state.by, "side", "tid").agg(
        F.sum(reach).alias("u"), F.sqrt(F.sum(w)).alias("rest"), F.sum(F.when(after, reach).otherwise(0.0)).alias("later"), F.sqrt(F.sum(F.when(after, w).otherwise(0.0))).alias("later_rest")
    )
    if not any(state.kth[g] > -math.inf for g in groups):
        return with_goal(state, both, groups)
    most = both.groupBy(*state.by, (1 - F.col("side")).alias("side")).agg(F.max("rest").alias("most"))
    return with_goal(state, both.join(F.broadcast(most), [*state.by, "side"]), groups).filter(F.least("u", F.col("rest") * F.col("most")) >= F.col("kth") - SLACK).drop("most")


def strongest(pairs: DataFrame, n: int, by: list[str]) -> DataFrame:
    """(*by, rid, sid) of the n pairs, a group, with the largest products so far."""
    if not by:
        return pairs.orderBy(F.desc("now")).limit(n).select("rid", "sid")
    return pairs.withColumn("_r", F.row_number().over(Window.partitionBy(*by).orderBy(F.desc("now")))).filter(F.col("_r") <= n).select(*by, "rid", "sid")


def unknown(state: SearchState, pairs: DataFrame) -> DataFrame:
    """pairs without those that are scored."""
    known, keys = state.pool(), [*state.by, "rid", "sid"]
    return pairs if known is None else pairs.join(known.select(*keys), keys, "left_anti")


def expand(spark: SparkSession, state: SearchState, band: int, groups: list[Group], k: int) -> None:
    """Scores the band's pairs that are new, over the rows and pairs whose bound from this band on reaches the present K-th score."""
    by, rows = state.by, from_band(state, band, band)
    fresh = any(state.kth[g] == -math.inf for g in groups) and state.band_work[band] > FIRST_PAIRS
    cut = fresh or any(state.kth[g] > -math.inf for g in groups)
    salts = F.ceil(F.col("work") / SALT_WORK)
    if cut:
        rows = rows.join(reaching(state, band, groups), [*by, "side", "tid"])
    elif by:
        rows = with_goal(state, rows, groups)
    kept = ["w", "later", "later_rest"] if cut else []
    left = rows.filter("side = 0").select(*by, "token", "work", F.col("tid").alias("rid"), *(["kth"] if cut else []), *(F.col(c).alias("r_" + c) for c in kept))
    right = rows.filter("side = 1").select(*by, "token", "work", F.col("tid").alias("sid"), *(F.col(c).alias("s_" + c) for c in kept))
    met = salted_join(left, right, [*by, "token"], salts)
    if cut:
        # A pair met for the first time shares no earlier token; one met before and left out could not reach the score then.
        shared = met.groupBy(*by, "rid", "sid").agg(F.sum(F.col("r_w") * F.col("s_w")).alias("now"), F.min(F.least("r_later", "s_later", F.col("r_later_rest") * F.col("s_later_rest"))).alias("then"), F.min("kth").alias("kth"))
        if fresh:
            shared = staged(spark, unknown(state, shared), "met")
            state.pools.append(staged(spark, state.score(strongest(shared, max(FIRST_PAIRS, k), by)), "scored"))
            score_at(state, k)
            shared = with_goal(state, shared.drop("kth"), groups)
        found = shared.filter(F.col("now") + F.col("then") >= F.col("kth") - SLACK).select(*by, "rid", "sid")
    else:
        found = met.select(*by, "rid", "sid").distinct()
    # The highest score by which rows or pairs were left out.
    state.floors.setdefault(band, {}).update({g: state.kth[g] for g in groups})
    state.pools.append(staged(spark, state.score(unknown(state, found)), "scored"))
    state.rounds += 1


def advance(spark: SparkSession, state: SearchState, k: int) -> None:
    """One round: the next band of the groups that are furthest behind, then the bound on what is left for them."""
    open_ = state.open()
    band = min(state.next_band[g] for g in open_)
    now = [g for g in open_ if state.next_band[g] == band]
    if sum(state.band_work[band:]) > LEAP_WORK * len(state.next_band):
        sparse = [g for g in now if g not in state.dense]
        if sparse and leap(spark, state, band, sparse, k):
            return
        state.dense.update(sparse)
        for g in sparse:
            state.leapt.pop(g, None)
    expand(spark, state, band, now, k)
    most: dict = {}
    if band < len(state.cuts):
        for r in bounds(state, band + 1).groupBy(*state.by, "side").agg(F.max("u").alias("u"), F.max("rest").alias("rest")).collect():
            most.setdefault(tuple(r[c] for c in state.by), {})[r.side] = (r.u, r.rest)
    for g in now:
        state.next_band[g] = band + 1
        side = most.get(g, {})
        state.bound[g] = min(side[0][0], side[1][0], side[0][1] * side[1][1]) if len(side) == 2 else 0.0
    score_at(state, k)


def vectors(spark: SparkSession, state: SearchState, groups: list[Group]) -> DataFrame:
    """The groups' rows as vectors, with kth (their present goal), the other side's largest norm, and the numbers of rows."""
    by = state.by
    if state.rows is None:
        state.rows = staged(spark, row_vectors(state.post, by), "rows")
    sizes = state.rows.groupBy(*by).agg(*(f(F.when(F.col("side") == side, F.col(c))).alias(n) for side in (0, 1) for f, c, n in ((F.count, "side", f"n{side}"), (F.max, "norm", f"norm{side}"))))
    sizes = sizes.select(*by, *(logged(F.col(c)).alias(c) for c in ("n0", "n1")), "norm0", "norm1")
    goals = {g: state.goal[g] for g in groups}
    held = with_goal(state, state.rows, groups, goals).join(F.broadcast(sizes), by) if by else with_goal(state, state.rows, groups, goals).crossJoin(F.broadcast(sizes))
    most = F.when(F.col("side") == 0, F.col("norm1")).otherwise(F.col("norm0"))
    return held.withColumn("most", most).filter(F.least("u", F.col("norm") * F.col("most")) >= F.col("kth") - SLACK)


def leap(spark: SparkSession, state: SearchState, band: int, groups: list[Group], k: int) -> bool:
    """Scores all pairs that reach the groups' goals by tokens from this band on, unless the sets of tokens are too many.

    A group whose K-th score is no less than its goal is done, as pairs that were scored reach it before this band only.
    """
    if any(g not in state.goal for g in groups):
        most: dict = {}
        for r in bounds(state, band).groupBy(*state.by, "side").agg(F.max("u").alias("u"), F.max("rest").alias("rest")).collect():
            most.setdefault(tuple(r[c] for c in state.by), {})[r.side] = (r.u, r.rest)
        for g in groups:
            side = most.get(g, {})
            top = min(side[0][0], side[1][0], side[0][1] * side[1][1]) if len(side) == 2 else 0.0
            state.goal.setdefault(g, max(state.kth[g], LOWERED * top))
    if max(state.goal[g] for g in groups) < LEAST_GOAL:
        return False
    groups = [g for g in groups if state.goal[g] >= LEAST_GOAL]
    low = state.cuts[band - 1] if band else 0.0
    rows = vectors(spark, state, groups)
    if expected(rows, state.by, low, math.inf) > max(LEAP_WORK / 5, sum(state.band_work[band:]) / 16):
        return False
    met = staged(spark, unknown(state, met_by_signature(staged(spark, signatures(rows, state.by, low, math.inf), "signatures"), state.by)), "met")
    state.pools.append(staged(spark, state.score(strongest(met, max(FIRST_PAIRS, k), state.by)), "scored"))
    score_at(state, k)
    rest = unknown(state, with_goal(state, met, groups).filter(F.col("reach") >= F.col("kth") - SLACK).select(*state.by, "rid", "sid"))
    state.pools.append(staged(spark, state.score(rest), "scored"))
    state.rounds += 1
    score_at(state, k)
    for g in groups:
        state.leapt[g] = band
        if state.kth[g] >= state.goal[g]:
            # Pairs below the K-th score were left out, so it is what a resumed search starts from.
            state.next_band[g], state.goal[g] = len(state.cuts) + 1, state.kth[g]
        else:
            state.goal[g] = max(state.kth[g], LOWERED * state.goal[g])
    return True


def score_at(state: SearchState, k: int) -> None:
    """The K-th scores of the pool."""
    if not state.by:
        best = state.pool().select("sim").orderBy(F.desc("sim")).limit(k).collect()
        state.kth[()] = best[-1].sim if len(best) == k else -math.inf
        return
    order = Window.partitionBy(*state.by).orderBy(F.desc("sim"))
    best = state.pool().withColumn("_r", F.row_number().over(order)).filter(F.col("_r") <= k)
    found = {tuple(r[c] for c in state.by): r for r in best.groupBy(*state.by).agg(F.min("sim").alias("s"), F.count("*").alias("n")).collect()}
    for g in state.kth:
        state.kth[g] = found[g].s if g in found and found[g].n == k else -math.inf


def best_first_topk(spark: SparkSession, post: DataFrame, k: int, state: SearchState | None = None, **how) -> tuple[DataFrame, SearchState]:
    """The k best pairs (*by, rid, sid, sim, rank), exactly those of the full ranking, and the state to go on from."""
    state = state or start(spark, post, k, **how)
    if state.pools:
        score_at(state, k)
        for band, floors in sorted(state.floors.items()):
            lower = [g for g, floor in floors.items() if floor > state.kth[g]]
            if lower:
                expand(spark, state, band, lower, k)
                score_at(state, k)
        for g, band in state.leapt.items():
            if state.next_band[g] > len(state.cuts) and state.kth[g] < state.goal[g]:
                state.next_band[g], state.bound[g] = band, math.inf
                state.goal[g] = max(state.kth[g], LOWERED * state.goal[g])
    while state.open():
        advance(spark, state, k)
    state.emitted = k
    if not state.pools:
        none = state.post.select(*state.by, F.col("tid").alias("rid"), F.col("tid").alias("sid"), F.col("w").alias("sim")).limit(0)
        return topk_pairs(none, k, state.by), state
    return topk_pairs(state.pool(), k, state.by), state


def resume_topk(spark: SparkSession, state: SearchState, extra: int) -> tuple[DataFrame, SearchState]:
    """The next pairs in rank order after those already given out."""
    before = state.emitted
    ranked, state = best_first_topk(spark, state.post, before + extra, state)
    return ranked.filter(F.col("rank") > before), state


def counters_frame(spark: SparkSession, state: SearchState) -> DataFrame:
    c = state.counters()
    return spark.createDataFrame([(c["rounds"], c["scored"], float(c["work"]), float(c["full_work"]))], "rounds long, scored long, work double, full_work double")


#: Share of an average posting that sampling keeps; chosen for a recall of 0.9 and more (query m_sample_recall).
SAMPLE_RATE = 0.5


def sampled_candidates(post: DataFrame, rate: float = SAMPLE_RATE, seed: int = 0) -> DataFrame:
    """(rid, sid) that share a token in a sample of the postings, in which heavier ones are likelier."""
    mean = post.agg(F.avg("w").alias("mean_w"))
    u = F.conv(F.substring(F.md5(F.concat_ws(":", F.lit(seed), "side", "tid", "token").cast("binary")), 1, 7), 16, 10).cast("double") / float(16**7)
    kept = post.crossJoin(F.broadcast(mean)).filter(u < F.least(F.lit(1.0), rate * F.col("w") / F.col("mean_w")))
    left, right = sides(kept)
    return left.select("token", "rid").join(right.select("token", "sid"), "token").select("rid", "sid").distinct()


def sampled_topk(post: DataFrame, k: int, rate: float = SAMPLE_RATE, seed: int = 0) -> DataFrame:
    """Approximate top k for oversized inputs: candidates from a sample of the postings get exact scores."""
    return topk_pairs(rescored(sampled_candidates(post, rate, seed), post), k)
