"""Queries of the relational, streaming and user-defined surface around the methods."""

from __future__ import annotations

from pyspark.sql import DataFrame, Window
from pyspark.sql import functions as F
from pyspark.sql import types as T

from rowbridge.functions.text import canonical_text, flattened, termsim
from rowbridge.operators.pairs import tupsim
from rowbridge.operators.tokens import fields_of
from rowbridge.queries.base import one_post, query, read, rounded
from rowbridge.queries.methods import POST, ROW_SUMS, SIM, TOK, G
from rowbridge.queries.sql import chain
from rowbridge.sources import readers
from rowbridge.sources.staging import staged
from rowbridge.streaming import streams

# --- scans and sinks
ORDERS = ["o_orderkey", "o_custkey", "o_orderstatus"]
_ORD = "SELECT o_orderkey, o_custkey, o_orderstatus FROM orders"


@query("SELECT o_orderkey, o_orderstatus FROM orders WHERE o_orderkey % 3 = 0 AND o_totalprice > 1000")
def scan_parquet(spark, sf):
    return read(spark, sf, "orders").filter("o_orderkey % 3 = 0 AND o_totalprice > 1000").select("o_orderkey", "o_orderstatus")


def _format(name: str, fmt: str, **options):
    @query(_ORD, name)
    def run(spark, sf):
        return readers.round_trip(spark, read(spark, sf, "orders").select(*ORDERS), fmt, **options)


_format("src_csv", "csv", header="true")
_format("src_json", "json")
_format("src_orc", "orc")


@query("SELECT o_orderstatus || ' ' || o_orderpriority AS value FROM orders")
def src_text(spark, sf):
    return readers.round_trip(spark, read(spark, sf, "orders").select(F.concat_ws(" ", "o_orderstatus", "o_orderpriority").alias("value")), "text")


@query("SELECT o_orderkey, o_custkey, o_orderstatus FROM orders WHERE o_orderstatus = 'F'")
def src_partitioned(spark, sf):
    return readers.partitioned(spark, read(spark, sf, "orders").select(*ORDERS), "o_orderstatus").filter("o_orderstatus = 'F'").select(*ORDERS)


_CELLS = ["c_name", "c_nationkey::VARCHAR", "printf('%.2f', c_acctbal)", "c_mktsegment"]


@query(" UNION ALL ".join(f"SELECT {side} AS side, c_custkey AS tid, {', '.join(f'{c} AS c{i:02d}' for i, c in enumerate(cells))} FROM customer" for side, cells in ((0, _CELLS), (1, _CELLS[::-1]))))
def src_pair(spark, sf):
    """Customers as an opaque table pair, by a data source of our own."""
    spark.dataSource.register(readers.OpaquePair)
    path = spark._jvm.org.apache.hadoop.fs.Path(f"{sf}/customer.parquet")
    uri = path.getFileSystem(spark._jsc.hadoopConfiguration()).makeQualified(path).toString().replace("file:/", "file:///", 1)
    return spark.read.format("opaque_pair").options(path=uri, key="c_custkey", columns="c_name,c_nationkey,c_acctbal,c_mktsegment").load()


@query(chain(G, TOK, POST, select="SELECT token, count(*) AS n, round(sum(w), 6) AS w FROM post GROUP BY token"))
def sink_index(spark, sf):
    index = readers.bucketed_index(spark, one_post(spark, sf), "postings_index", 8)
    return rounded(index.groupBy("token").agg(F.count("*").alias("n"), F.sum("w").alias("w")), "w")


@query("SELECT c_nationkey AS a, c_custkey AS b FROM customer")
def sink_matches(spark, sf):
    df = read(spark, sf, "customer").select(F.col("c_nationkey").alias("a"), F.col("c_custkey").alias("b"))
    return readers.round_trip(spark, staged(spark, df, "matches"), "json")


# --- projection, filters, reshaping
@query("SELECT event_id, strftime(ts, '%Y-%m-%d %H:%M:%S') AS ts, event_type, printf('%.2f', value) AS value FROM events WHERE ts <> date_trunc('day', ts)")
def proj_canonical(spark, sf):
    e = read(spark, sf, "events").filter(F.col("ts") != F.date_trunc("day", "ts"))
    types = {f.name: f.dataType for f in e.schema.fields}
    return e.select("event_id", *(canonical_text(F.col(c), types[c]).alias(c) for c in ("ts", "event_type", "value")))


@query("SELECT p_partkey FROM part WHERE (p_size BETWEEN 5 AND 20 AND p_type IN ('SMALL', 'LARGE')) OR NOT (p_retailprice < 1500)")
def filt_compound(spark, sf):
    return read(spark, sf, "part").filter((F.col("p_size").between(5, 20) & F.col("p_type").isin("SMALL", "LARGE")) | ~(F.col("p_retailprice") < 1500)).select("p_partkey")


@query("SELECT p_partkey FROM part WHERE p_name LIKE '%an%' AND regexp_matches(p_brand, '[0-9]$')")
def filt_like(spark, sf):
    return read(spark, sf, "part").filter(F.col("p_name").like("%an%") & F.col("p_brand").rlike("[0-9]$")).select("p_partkey")


@query("SELECT doc_id FROM documents LEFT JOIN labels USING (doc_id) WHERE toxic IS NULL")
def filt_null(spark, sf):
    return read(spark, sf, "documents").select("doc_id").join(read(spark, sf, "labels"), "doc_id", "left").filter("toxic IS NULL").select("doc_id")


@query("SELECT s_suppkey AS tid, col, value FROM (SELECT s_suppkey, s_name, s_nationkey::VARCHAR AS s_nationkey, printf('%.2f', s_acctbal) AS s_acctbal FROM supplier) UNPIVOT (value FOR col IN (s_name, s_nationkey, s_acctbal))")
def unpivot_fields(spark, sf):
    return fields_of(read(spark, sf, "supplier"), "s_suppkey", 0).select("tid", "col", "value")


# --- joins
for _hint, _short in (("broadcast", "bhj"), ("merge", "smj"), ("shuffle_hash", "shj")):

    def _join(hint):
        def run(spark, sf):
            n = read(spark, sf, "nation").select("n_nationkey", "n_name").hint(hint)
            return read(spark, sf, "customer").select("c_custkey", "c_nationkey").join(n, F.col("c_nationkey") == F.col("n_nationkey")).select("c_custkey", "n_name")

        return run

    query("SELECT c_custkey, n_name FROM customer JOIN nation ON c_nationkey = n_nationkey", f"join_inner_{_short}")(_join(_hint))


@query("SELECT c_custkey, count(o_orderkey) AS n FROM customer LEFT JOIN orders ON c_custkey = o_custkey GROUP BY c_custkey")
def join_left(spark, sf):
    return read(spark, sf, "customer").join(read(spark, sf, "orders"), F.col("c_custkey") == F.col("o_custkey"), "left").groupBy("c_custkey").agg(F.count("o_orderkey").alias("n"))


@query("SELECT coalesce(doc_id, item_id) AS id, doc_id IS NOT NULL AS l, item_id IS NOT NULL AS r FROM documents FULL JOIN benchmark ON doc_id = item_id + 990")
def join_full(spark, sf):
    d, b = read(spark, sf, "documents").select("doc_id"), read(spark, sf, "benchmark").select("item_id")
    return d.join(b, F.col("doc_id") == F.col("item_id") + 990, "full").select(F.coalesce("doc_id", "item_id").alias("id"), F.col("doc_id").isNotNull().alias("l"), F.col("item_id").isNotNull().alias("r"))


@query("SELECT doc_id FROM documents WHERE doc_id IN (SELECT doc_id FROM labels)")
def join_semi(spark, sf):
    return read(spark, sf, "documents").select("doc_id").join(read(spark, sf, "labels"), "doc_id", "left_semi")


@query("SELECT doc_id FROM documents WHERE doc_id NOT IN (SELECT doc_id FROM labels)")
def join_anti(spark, sf):
    return read(spark, sf, "documents").select("doc_id").join(read(spark, sf, "labels").select("doc_id"), "doc_id", "left_anti")


@query("SELECT a.p_partkey AS a, b.p_partkey AS b FROM part a JOIN part b ON a.p_brand = b.p_brand AND a.p_size = b.p_size AND a.p_partkey < b.p_partkey WHERE 1.0 - levenshtein(a.p_name, b.p_name) / greatest(length(a.p_name), length(b.p_name))::DOUBLE > 0.6")
def join_theta(spark, sf):
    p = read(spark, sf, "part").select("p_partkey", "p_name", "p_brand", "p_size")
    a, b = p.select(F.col("p_partkey").alias("a"), F.col("p_name").alias("na"), "p_brand", "p_size"), p.select(F.col("p_partkey").alias("b"), F.col("p_name").alias("nb"), "p_brand", "p_size")
    return a.join(b, ["p_brand", "p_size"]).filter((F.col("a") < F.col("b")) & (termsim(F.col("na"), F.col("nb")) > 0.6)).select("a", "b")


@query("SELECT c_custkey, s_suppkey FROM customer JOIN supplier ON abs(c_acctbal - s_acctbal) <= 5")
def join_range(spark, sf):
    """Bins of the width of the range: each row meets its own and its neighbours' bins."""
    c = read(spark, sf, "customer").select("c_custkey", "c_acctbal", F.floor(F.col("c_acctbal") / 5).alias("bin"))
    s = read(spark, sf, "supplier").select("s_suppkey", "s_acctbal", F.explode(F.transform(F.array(F.lit(-1), F.lit(0), F.lit(1)), lambda d: F.floor(F.col("s_acctbal") / 5) + d)).alias("bin"))
    return c.join(s, "bin").filter(F.abs(F.col("c_acctbal") - F.col("s_acctbal")) <= 5).select("c_custkey", "s_suppkey")


@query("SELECT event_id, max_by(o_orderkey, (o_orderdate, o_orderkey)) AS last_order FROM events LEFT JOIN orders ON o_custkey = user_id AND o_orderdate <= ts GROUP BY event_id")
def join_asof(spark, sf):
    """The customer's latest order before each event: one sort of the union, no join."""
    e = read(spark, sf, "events").select("user_id", "ts", F.lit(1).alias("kind"), "event_id", F.lit(None).cast("long").alias("o"))
    o = read(spark, sf, "orders").select(F.col("o_custkey").alias("user_id"), F.col("o_orderdate").alias("ts"), F.lit(0).alias("kind"), F.lit(None).cast("long").alias("event_id"), F.col("o_orderkey").alias("o"))
    w = Window.partitionBy("user_id").orderBy("ts", "kind", "o").rowsBetween(Window.unboundedPreceding, 0)
    return e.unionByName(o).withColumn("last_order", F.last("o", ignorenulls=True).over(w)).filter("kind = 1").select("event_id", "last_order")


@query("WITH i AS (SELECT o_orderkey AS k, o_custkey AS c, o_orderdate AS s, o_orderdate + INTERVAL 20 DAY AS e FROM orders) SELECT a.k AS a, b.k AS b FROM i a JOIN i b ON a.c = b.c AND a.k < b.k AND a.s <= b.e AND b.s <= a.e")
def join_interval(spark, sf):
    """Overlapping intervals of one customer: met in the bins that both cover, reported in the first."""
    day = lambda c: F.floor(F.unix_timestamp(c) / (20 * 86400))
    i = read(spark, sf, "orders").select(F.col("o_orderkey").alias("k"), F.col("o_custkey").alias("c"), F.col("o_orderdate").alias("s"), F.expr("o_orderdate + INTERVAL 20 DAYS").alias("e"))
    i = i.withColumn("bin", F.explode(F.sequence(day("s"), day("e"))))
    a, b = (i.select("c", "bin", *(F.col(x).alias(x + n) for x in ("k", "s", "e"))) for n in "ab")
    met = a.join(b, ["c", "bin"]).filter((F.col("ka") < F.col("kb")) & (F.col("sa") <= F.col("eb")) & (F.col("sb") <= F.col("ea")) & (F.col("bin") == day(F.greatest("sa", "sb"))))
    return met.select(F.col("ka").alias("a"), F.col("kb").alias("b"))


# --- aggregation
@query("SELECT l_returnflag, l_linestatus, count(*) AS n, sum(l_quantity) AS q, round(avg(l_extendedprice), 4) AS p, min(l_discount) AS lo, max(l_tax) AS hi, round(stddev_samp(l_quantity), 6) AS sd FROM lineitem GROUP BY 1, 2")
def agg_basic(spark, sf):
    g = read(spark, sf, "lineitem").groupBy("l_returnflag", "l_linestatus")
    return g.agg(F.count("*").alias("n"), F.sum("l_quantity").alias("q"), F.round(F.avg("l_extendedprice"), 4).alias("p"), F.min("l_discount").alias("lo"), F.max("l_tax").alias("hi"), F.round(F.stddev_samp("l_quantity"), 6).alias("sd"))


@query("SELECT l_returnflag, count(DISTINCT l_partkey) AS parts, count(DISTINCT l_suppkey) AS supps FROM lineitem GROUP BY 1")
def agg_distinct(spark, sf):
    return read(spark, sf, "lineitem").groupBy("l_returnflag").agg(F.countDistinct("l_partkey").alias("parts"), F.countDistinct("l_suppkey").alias("supps"))


@query(None)
def agg_approx(spark, sf):
    return read(spark, sf, "lineitem").groupBy("l_returnflag").agg(F.approx_count_distinct("l_partkey", 0.02).alias("parts"))


@query("SELECT o_custkey, max_by(o_orderkey, (o_totalprice, o_orderkey)) AS top, min_by(o_orderkey, (o_totalprice, o_orderkey)) AS low FROM orders GROUP BY 1")
def agg_maxby(spark, sf):
    by = F.struct("o_totalprice", "o_orderkey")
    return read(spark, sf, "orders").groupBy("o_custkey").agg(F.max_by("o_orderkey", by).alias("top"), F.min_by("o_orderkey", by).alias("low"))


@query("SELECT event_type, count(*) FILTER (WHERE value > 50) AS high, coalesce(round(sum(value) FILTER (WHERE value <= 50), 4), 0) AS low FROM events GROUP BY 1")
def agg_filter(spark, sf):
    return read(spark, sf, "events").groupBy("event_type").agg(F.count_if(F.col("value") > 50).alias("high"), F.coalesce(F.round(F.sum(F.when(F.col("value") <= 50, F.col("value"))), 4), F.lit(0.0)).alias("low"))


@query("SELECT p_brand, array_to_string(list_sort(list(DISTINCT p_type)), ',') AS types FROM part GROUP BY 1")
def agg_collect(spark, sf):
    return read(spark, sf, "part").groupBy("p_brand").agg(F.array_join(F.sort_array(F.collect_set("p_type")), ",").alias("types"))


for _kind, _clause in (("rollup", "ROLLUP (o_orderstatus, o_orderpriority)"), ("cube", "CUBE (o_orderstatus, o_orderpriority)"), ("gsets", "GROUPING SETS ((o_orderstatus), (o_orderpriority))")):

    def _grouped(kind):
        def run(spark, sf):
            o = read(spark, sf, "orders")
            if kind == "gsets":
                g = o.groupingSets([["o_orderstatus"], ["o_orderpriority"]], "o_orderstatus", "o_orderpriority")
            else:
                g = getattr(o, kind)("o_orderstatus", "o_orderpriority")
            return g.agg(F.count("*").alias("n"))

        return run

    query(f"SELECT o_orderstatus, o_orderpriority, count(*) AS n FROM orders GROUP BY {_clause}", f"agg_{_kind}")(_grouped(_kind))


@query("SELECT event_type, round(quantile_cont(value, 0.5), 6) AS med, round(quantile_cont(value, 0.9), 6) AS p90 FROM events GROUP BY 1")
def agg_percentile(spark, sf):
    return read(spark, sf, "events").groupBy("event_type").agg(F.round(F.percentile("value", 0.5), 6).alias("med"), F.round(F.percentile("value", 0.9), 6).alias("p90"))


# --- windows
@query("SELECT o_orderkey, row_number() OVER w AS rn, rank() OVER (PARTITION BY o_custkey ORDER BY o_orderstatus) AS rk, dense_rank() OVER (PARTITION BY o_custkey ORDER BY o_orderstatus) AS dr, ntile(3) OVER w AS nt, round(percent_rank() OVER (PARTITION BY o_custkey ORDER BY o_orderstatus), 6) AS pr FROM orders WINDOW w AS (PARTITION BY o_custkey ORDER BY o_orderdate, o_orderkey)")
def win_rank(spark, sf):
    w, s = Window.partitionBy("o_custkey").orderBy("o_orderdate", "o_orderkey"), Window.partitionBy("o_custkey").orderBy("o_orderstatus")
    n = {"rn": F.row_number().over(w), "rk": F.rank().over(s), "dr": F.dense_rank().over(s), "nt": F.ntile(3).over(w), "pr": F.round(F.percent_rank().over(s), 6)}
    return read(spark, sf, "orders").select("o_orderkey", *(c.alias(k) for k, c in n.items()))


@query("SELECT o_orderkey, lag(o_orderkey) OVER w AS before, lead(o_orderkey, 2) OVER w AS after, first_value(o_orderkey) OVER w AS first, nth_value(o_orderkey, 2) OVER (PARTITION BY o_custkey ORDER BY o_orderdate, o_orderkey ROWS BETWEEN UNBOUNDED PRECEDING AND UNBOUNDED FOLLOWING) AS second FROM orders WINDOW w AS (PARTITION BY o_custkey ORDER BY o_orderdate, o_orderkey)")
def win_analytic(spark, sf):
    w = Window.partitionBy("o_custkey").orderBy("o_orderdate", "o_orderkey")
    every = w.rowsBetween(Window.unboundedPreceding, Window.unboundedFollowing)
    return read(spark, sf, "orders").select("o_orderkey", F.lag("o_orderkey").over(w).alias("before"), F.lead("o_orderkey", 2).over(w).alias("after"), F.first("o_orderkey").over(w).alias("first"), F.nth_value("o_orderkey", 2).over(every).alias("second"))


@query("SELECT event_id, round(sum(value) OVER (PARTITION BY user_id ORDER BY ts, event_id ROWS UNBOUNDED PRECEDING), 4) AS run, max(value) OVER (PARTITION BY user_id ORDER BY ts DESC, event_id DESC ROWS UNBOUNDED PRECEDING) AS rev FROM events")
def win_running(spark, sf):
    up = Window.partitionBy("user_id").orderBy("ts", "event_id").rowsBetween(Window.unboundedPreceding, 0)
    down = Window.partitionBy("user_id").orderBy(F.desc("ts"), F.desc("event_id")).rowsBetween(Window.unboundedPreceding, 0)
    return read(spark, sf, "events").select("event_id", F.round(F.sum("value").over(up), 4).alias("run"), F.max("value").over(down).alias("rev"))


@query("SELECT event_id, count(*) OVER (PARTITION BY user_id ORDER BY epoch(ts) RANGE BETWEEN 86400 PRECEDING AND CURRENT ROW) AS n FROM events")
def win_range(spark, sf):
    w = Window.partitionBy("user_id").orderBy(F.unix_micros(F.col("ts").cast("timestamp"))).rangeBetween(-86_400_000_000, 0)
    return read(spark, sf, "events").select("event_id", F.count("*").over(w).alias("n"))


# --- order, sets, sampling
@query("SELECT o_orderkey, o_totalprice FROM orders ORDER BY o_totalprice DESC, o_orderkey LIMIT 20 OFFSET 5")
def sort_topk(spark, sf):
    return read(spark, sf, "orders").select("o_orderkey", "o_totalprice").orderBy(F.desc("o_totalprice"), "o_orderkey").offset(5).limit(20)


@query("SELECT doc_id, toxic FROM documents LEFT JOIN labels USING (doc_id) ORDER BY toxic NULLS FIRST, doc_id LIMIT 30")
def sort_nulls(spark, sf):
    return read(spark, sf, "documents").select("doc_id").join(read(spark, sf, "labels"), "doc_id", "left").select("doc_id", "toxic").orderBy(F.col("toxic").asc_nulls_first(), "doc_id").limit(30)


def _keys(spark, sf) -> tuple[DataFrame, DataFrame]:
    return read(spark, sf, "customer").select(F.col("c_nationkey").alias("k")), read(spark, sf, "supplier").select(F.col("s_nationkey").alias("k"))


@query("SELECT c_nationkey AS k FROM customer UNION SELECT s_nationkey FROM supplier")
def set_union(spark, sf):
    a, b = _keys(spark, sf)
    return a.unionByName(b).distinct()


@query("SELECT c_nationkey AS k FROM customer INTERSECT ALL SELECT s_nationkey FROM supplier")
def set_intersect(spark, sf):
    a, b = _keys(spark, sf)
    return a.intersectAll(b)


@query("SELECT c_nationkey AS k FROM customer EXCEPT ALL SELECT s_nationkey FROM supplier")
def set_except(spark, sf):
    a, b = _keys(spark, sf)
    return a.exceptAll(b)


@query("SELECT o_orderkey FROM orders WHERE ('0x' || left(md5('7:' || o_orderkey), 7))::BIGINT % 10 < 2")
def sample_hash(spark, sf):
    h = F.conv(F.substring(F.md5(F.concat(F.lit("7:"), F.col("o_orderkey").cast("string")).cast("binary")), 1, 7), 16, 10).cast("long")
    return read(spark, sf, "orders").filter(h % 10 < 2).select("o_orderkey")


# --- functions
@query("SELECT p_partkey, lower(p_name) AS lo, regexp_replace(p_name, '[aeiou]', '', 'g') AS cons, string_split(p_name, ' ')[1] AS first, substr(p_name, 2, 3) AS sub, length(p_name) AS len, levenshtein(p_name, p_type) AS lev, translate(p_name, 'ae', 'xy') AS tr, concat_ws('-', p_brand, p_type) AS cw FROM part")
def fn_string(spark, sf):
    n = F.col("p_name")
    return read(spark, sf, "part").select("p_partkey", F.lower(n).alias("lo"), F.regexp_replace(n, "[aeiou]", "").alias("cons"), F.split(n, " ")[0].alias("first"), F.substring(n, 2, 3).alias("sub"), F.length(n).cast("long").alias("len"), F.levenshtein(n, F.col("p_type")).cast("long").alias("lev"), F.translate(n, "ae", "xy").alias("tr"), F.concat_ws("-", "p_brand", "p_type").alias("cw"))


@query("SELECT o_orderkey, strftime(o_orderdate, '%d.%m.%Y') AS d, date_diff('day', DATE '1992-01-01', o_orderdate::DATE) AS days, year(o_orderdate) AS y, strftime(date_trunc('month', o_orderdate), '%Y-%m-%d') AS m FROM orders")
def fn_date(spark, sf):
    d = F.col("o_orderdate")
    return read(spark, sf, "orders").select("o_orderkey", F.date_format(d, "dd.MM.yyyy").alias("d"), F.datediff(d, F.lit("1992-01-01").cast("date")).cast("long").alias("days"), F.year(d).cast("long").alias("y"), F.date_format(F.trunc(d, "month"), "yyyy-MM-dd").alias("m"))


@query("SELECT o_orderkey, round(ln(o_totalprice), 6) AS l, round(ln(1 + o_totalprice), 6) AS l1, round(sqrt(o_totalprice), 6) AS s, greatest(o_totalprice, 5000.0) AS g, least(o_totalprice, 5000.0) AS e, (o_orderkey % 7)::BIGINT AS m FROM orders")
def fn_math(spark, sf):
    p = F.col("o_totalprice")
    return read(spark, sf, "orders").select("o_orderkey", F.round(F.log(p), 6).alias("l"), F.round(F.log1p(p), 6).alias("l1"), F.round(F.sqrt(p), 6).alias("s"), F.greatest(p, F.lit(5000.0)).alias("g"), F.least(p, F.lit(5000.0)).alias("e"), F.pmod(F.col("o_orderkey"), F.lit(7)).cast("long").alias("m"))


@query("SELECT vec_id, round(list_sum(list_transform(embedding, lambda x: x::DOUBLE * x::DOUBLE)), 6) AS sq, len(list_filter(embedding, lambda x: x > 0)) AS pos FROM embeddings")
def fn_array(spark, sf):
    x = F.transform("embedding", lambda e: e.cast("double"))
    return read(spark, sf, "embeddings").select("vec_id", F.round(F.aggregate(x, F.lit(0.0), lambda s, e: s + e * e), 6).alias("sq"), F.size(F.filter("embedding", lambda e: e > 0)).cast("long").alias("pos"))


@query("SELECT p_brand, max(n) AS most, count(*) AS types FROM (SELECT p_brand, p_type, count(*) AS n FROM part GROUP BY 1, 2) GROUP BY 1")
def fn_map(spark, sf):
    m = read(spark, sf, "part").groupBy("p_brand", "p_type").agg(F.count("*").alias("n")).groupBy("p_brand").agg(F.map_from_entries(F.collect_list(F.struct("p_type", "n"))).alias("m"))
    return m.select("p_brand", F.array_max(F.map_values("m")).alias("most"), F.size(F.map_keys(F.map_filter("m", lambda k, v: v > 0))).cast("long").alias("types"))


@query("SELECT event_id, json_extract_string(props, '$.k') AS k FROM events")
def fn_json(spark, sf):
    return read(spark, sf, "events").select("event_id", F.from_json("props", "k string").k.alias("k"))


@query("SELECT c_custkey, c_name, c_nationkey FROM customer")
def fn_flatten(spark, sf):
    nested = read(spark, sf, "customer").select("c_custkey", F.struct(F.col("c_name").alias("c_name"), F.struct("c_nationkey").alias("b")).alias("a"))
    return nested.select(*(F.col(p).alias(p.rpartition(".")[2]) for p, _ in flattened(nested.schema)))


@query("SELECT o_orderkey, md5(o_orderkey::VARCHAR) AS m, sha256(o_orderkey::VARCHAR) AS s FROM orders")
def fn_hash(spark, sf):
    k = F.col("o_orderkey").cast("string").cast("binary")
    return read(spark, sf, "orders").select("o_orderkey", F.md5(k).alias("m"), F.sha2(k, 256).alias("s"))


@query("SELECT page_id, regexp_extract(url, '^https?://([^/]+)', 1) AS host, regexp_extract(html, '<title>([^<]*)</title>', 1) AS title FROM pages")
def fn_url(spark, sf):
    return read(spark, sf, "pages").select("page_id", F.parse_url("url", F.lit("HOST")).alias("host"), F.regexp_extract("html", "<title>([^<]*)</title>", 1).alias("title"))


@query("WITH v AS (SELECT vec_id, list_transform(embedding, lambda x: x::DOUBLE) AS e FROM embeddings), s AS (SELECT a.vec_id AS q, b.vec_id AS v, list_sum(list_transform(list_zip(a.e, b.e), lambda p: p[1] * p[2])) / sqrt(list_sum(list_transform(a.e, lambda x: x * x)) * list_sum(list_transform(b.e, lambda x: x * x))) AS sim FROM v a JOIN v b ON a.vec_id % 100 = 0 AND a.vec_id <> b.vec_id), r AS (SELECT *, row_number() OVER (PARTITION BY q ORDER BY round(sim, 9) DESC, v) AS rank FROM s) SELECT q, v, round(sim, 6) AS sim, rank::INT AS rank FROM r WHERE rank <= 5")
def vec_cosine_topk(spark, sf):
    """Cosine of dense vectors: a stated query set against all rows."""
    ip = lambda a, b: F.aggregate(F.zip_with(a, b, lambda x, y: x * y), F.lit(0.0), lambda s, e: s + e)
    v = read(spark, sf, "embeddings").select("vec_id", F.transform("embedding", lambda e: e.cast("double")).alias("e"))
    q = v.filter("vec_id % 100 = 0").select(F.col("vec_id").alias("q"), F.col("e").alias("qe"))
    s = q.join(v.select(F.col("vec_id").alias("v"), "e"), F.col("q") != F.col("v")).select("q", "v", (ip("qe", "e") / F.sqrt(ip("qe", "qe") * ip("e", "e"))).alias("sim"))
    w = Window.partitionBy("q").orderBy(F.round("sim", 9).desc(), "v")
    return rounded(s.withColumn("rank", F.row_number().over(w)).filter("rank <= 5"), "sim")


@query("SELECT min(doc_id) AS doc_id, md5(text) AS h FROM documents GROUP BY md5(text)")
def dedup_exact(spark, sf):
    d = read(spark, sf, "documents").select("doc_id", F.md5(F.col("text").cast("binary")).alias("h"))
    return d.groupBy("h").agg(F.min("doc_id").alias("doc_id"))


@query(chain(G, TOK, POST, SIM, "e AS MATERIALIZED (SELECT rid AS x, sid AS y FROM sim WHERE sim > 0.3 UNION ALL SELECT sid, rid FROM sim WHERE sim > 0.3)", "r AS (SELECT x AS node, x AS reached FROM e UNION SELECT r.node, e.y FROM r JOIN e ON e.x = r.reached)", select="SELECT node AS row, min(reached) AS cluster FROM r GROUP BY node", recursive=True))
def dedup_clusters(spark, sf):
    """Connected row pairs as groups: smallest neighbours and label jumping, tables between rounds."""
    edges = tupsim(one_post(spark, sf)).filter("sim > 0.3").select(F.col("rid").alias("x"), F.col("sid").alias("y"))
    edges = staged(spark, edges.union(edges.select("y", "x")), "edges")
    labels = staged(spark, edges.groupBy("x").agg(F.least(F.col("x"), F.min("y")).alias("c")), "labels")
    done = edges.isEmpty()
    while not done:  # the label moves at least one step a round, and jumps double it
        near = edges.join(labels.select(F.col("x").alias("y"), "c"), "y").groupBy("x").agg(F.min("c").alias("m"))
        step = labels.join(near, "x").select("x", "c", F.least("c", "m").alias("n"))
        jump = step.select(F.col("x").alias("n"), F.col("n").alias("nn"))
        after = staged(spark, step.join(jump, "n", "left").select("x", "c", F.least("n", F.coalesce("nn", "n")).alias("new")), "labels")
        done = after.filter("new <> c").isEmpty()
        labels = after.select("x", F.col("new").alias("c"))
    return labels.select(F.col("x").alias("row"), F.col("c").alias("cluster"))


# --- streams, replayed over files
EVENTS = T.StructType([T.StructField("event_id", T.LongType()), T.StructField("ts", T.TimestampType()), T.StructField("user_id", T.LongType()), T.StructField("event_type", T.StringType()), T.StructField("value", T.DoubleType())])


def _events(spark, sf, files: int = 10, per_trigger: int = 1000, twice: bool = False) -> DataFrame:
    e = read(spark, sf, "events").select(*(F.col(f.name).cast(f.dataType) for f in EVENTS.fields))
    e = e.unionByName(e) if twice else e
    return streams.stream(spark, streams.split_files(spark, e, "event_id", files), EVENTS, per_trigger)


@query("SELECT DISTINCT event_id, event_type FROM events")
def st_dedupe(spark, sf):
    return streams.replayed(spark, streams.deduplicated(_events(spark, sf, twice=True), "event_id", "ts", "1 hour").select("event_id", "event_type"))


_BUCKET = "SELECT strftime(time_bucket(INTERVAL '1 hour', ts), '%Y-%m-%d %H:%M:%S') AS start, event_type, count(*) AS n, round(sum(value), 4) AS total FROM events GROUP BY 1, 2"


@query(_BUCKET)
def st_tumbling(spark, sf):
    out = streams.windowed(_events(spark, sf), "ts", "1 hour", None, ["event_type"], "1 day")
    return streams.replayed(spark, out.select(F.date_format("w.start", "yyyy-MM-dd HH:mm:ss").alias("start"), "event_type", "n", F.round("total", 4).alias("total")), "complete")


@query("WITH h AS (SELECT time_bucket(INTERVAL '1 hour', ts) - INTERVAL 1 HOUR * d AS start FROM events, (SELECT unnest([0, 1]) AS d)) SELECT strftime(start, '%Y-%m-%d %H:%M:%S') AS start, count(*) AS n FROM h GROUP BY 1")
def st_sliding(spark, sf):
    out = streams.windowed(_events(spark, sf), "ts", "2 hours", "1 hour", [], "1 day")
    return streams.replayed(spark, out.select(F.date_format("w.start", "yyyy-MM-dd HH:mm:ss").alias("start"), "n"), "complete")


@query("WITH g AS (SELECT *, CASE WHEN ts < lag(ts) OVER (PARTITION BY user_id ORDER BY ts) + INTERVAL 6 HOUR THEN 0 ELSE 1 END AS new FROM events), s AS (SELECT *, sum(new) OVER (PARTITION BY user_id ORDER BY ts, event_id) AS s FROM g) SELECT user_id, strftime(min(ts), '%Y-%m-%d %H:%M:%S') AS start, count(*) AS n FROM s GROUP BY user_id, s")
def st_session(spark, sf):
    out = streams.sessions(_events(spark, sf), "ts", "6 hours", "user_id", "1 day")
    return streams.replayed(spark, out.select("user_id", F.date_format("w.start", "yyyy-MM-dd HH:mm:ss").alias("start"), "n"), "complete")


@query(None)
def st_late(spark, sf):
    """Append mode: windows come out once the watermark has passed them; the last ones stay open."""
    out = streams.windowed(_events(spark, sf, per_trigger=1), "ts", "1 day", None, [], "1 day")
    return streams.replayed(spark, out.select(F.col("w.start").alias("start"), "n"))


@query(chain(G, TOK, POST, SIM, select="SELECT rid, sid, round(sim, 6) AS sim, row_number() OVER (ORDER BY round(sim, 9) DESC, rid, sid)::INT AS rank FROM sim QUALIFY rank <= 10"))
def st_topk(spark, sf):
    """New rows' postings against the stored other side, one batch of rows after the other."""
    post = staged(spark, one_post(spark, sf), "index")
    left = post.filter("side = 0")
    rows = streams.stream(spark, streams.split_files(spark, left, "tid", 4), left.schema, 1)
    right = post.filter("side = 1")
    return rounded(streams.running_topk(spark, rows, lambda batch: tupsim(batch.unionByName(right)), 10), "sim").select("rid", "sid", "sim", "rank")


@query("SELECT a.event_id AS a, b.event_id AS b FROM events a JOIN events b ON a.user_id = b.user_id AND a.event_type = 'view' AND b.event_type = 'purchase' AND b.ts BETWEEN a.ts AND a.ts + INTERVAL 1 HOUR")
def st_join(spark, sf):
    e = _events(spark, sf)
    l = e.filter("event_type = 'view'").select("user_id", F.col("ts").alias("lts"), F.col("event_id").alias("a"))
    r = _events(spark, sf).filter("event_type = 'purchase'").select("user_id", F.col("ts").alias("rts"), F.col("event_id").alias("b"))
    return streams.replayed(spark, streams.interval_join(l, r, "user_id", 3600, "1 day").select("a", "b"))


@query("SELECT user_id, count(*) AS n, max(value) AS most FROM events GROUP BY 1")
def st_state(spark, sf):
    return streams.replayed(spark, streams.per_key_state(_events(spark, sf)), "update")


# --- user-defined
@query("SELECT a, b, levenshtein(a, b)::DOUBLE AS d FROM (SELECT DISTINCT p_name AS a FROM part), (SELECT DISTINCT p_type AS b FROM part)")
def udf_edit(spark, sf):
    """Unit costs make the costed distance the plain one."""
    from rowbridge.functions.edit import costed_distance

    p = read(spark, sf, "part")
    return p.select(F.col("p_name").alias("a")).distinct().crossJoin(F.broadcast(p.select(F.col("p_type").alias("b")).distinct())).select("a", "b", costed_distance()("a", "b").alias("d"))


@query("SELECT c_custkey, unnest(regexp_extract_all(lower(c_name), '[a-z0-9]+')) AS token FROM customer")
def udtf_tokens(spark, sf):
    """Row to tokens as a table function, callable from SQL."""
    from rowbridge.functions.table import register_table_functions

    register_table_functions(spark)
    read(spark, sf, "customer").createOrReplaceTempView("rb_customer")
    return spark.sql("SELECT c_custkey, t.token FROM rb_customer, LATERAL text_tokens(c_name) t")


@query(chain(G, TOK, POST, SIM, select=ROW_SUMS))
def sql_tupsim(spark, sf):
    """Row similarity written in SQL over views and SQL functions."""
    from rowbridge.functions.table import register_sql_functions
    from rowbridge.queries.base import one

    register_sql_functions(spark)
    one(spark, sf).createOrReplaceTempView("rb_fields")
    return spark.sql("""
        WITH bag AS (SELECT side, tid, token, count(*) AS tf FROM (SELECT side, tid, explode(tokens) AS token FROM (SELECT side, tid, rb_tokens(value) AS tokens FROM rb_fields)) GROUP BY ALL),
        df AS (SELECT token, count(*) AS df FROM bag GROUP BY token), n AS (SELECT count(*) AS n FROM (SELECT DISTINCT side, tid FROM bag)),
        raw AS (SELECT side, tid, token, rb_weight(tf, df, n) AS w FROM bag JOIN df USING (token) CROSS JOIN n),
        post AS (SELECT side, tid, token, w / sqrt(sum(w * w) OVER (PARTITION BY side, tid)) AS w FROM raw),
        sim AS (SELECT r.tid AS rid, s.tid AS sid, sum(r.w * s.w) AS sim FROM post r JOIN post s ON r.token = s.token AND r.side = 0 AND s.side = 1 GROUP BY 1, 2)
        SELECT rid, count(*) AS partners, round(sum(sim), 6) AS total, round(max(sim), 6) AS best FROM sim GROUP BY rid""")
