"""Generated pairs of databases: two tables of people with opaque columns and injected fuzzy duplicates.

Everything is a pure function of md5 over (seed, purpose, key), so any SQL engine with md5 builds the same tables.
Values come from word lists taken from `documents`, one entity an `orders` row.  Any number of configurations is
generated in one plan; `cfg` tells them apart.
"""

from __future__ import annotations

from dataclasses import dataclass
from functools import cache

from pyspark.sql import Column, DataFrame, SparkSession, Window
from pyspark.sql import functions as F

from rowbridge.operators.tokens import opaque_names
from rowbridge.sources.staging import staged

#: Sizes of the word lists and domains.
LISTS = {"en": 3000, "fr": 800, "es": 600, "de": 120}
SLOTS_LEFT = ("ssn", "profession", "surname", "given", "birth_date", "birth_place", "birth_district", "sex")
SLOTS_RIGHT = ("surname", "given", "birth_date", "birth_place", "birth_district", "sex", "city", "district")
#: Which slot of the right table gives way to which new column when fewer than so many are common.
SWAPS = (("sex", "street_number", 6), ("birth_district", "address", 5), ("birth_place", "postal_code", 4))


@dataclass(frozen=True)
class Config:
    cfg: str = "x"
    seed: int = 0
    duplicates: int = 50
    overlap: int = 6
    replace: int = 10
    delete: int = 5
    same_city: int = 0


def roles_right(overlap: int) -> dict[str, str]:
    """Slot to role of the right table."""
    swap = {slot: new for slot, new, least in SWAPS if overlap < least}
    return {s: swap.get(s, s) for s in SLOTS_RIGHT}


def labels(configs: list[Config]) -> list[tuple[str, int, str, str, str]]:
    """(cfg, side, slot, role, opaque column)."""
    out = []
    for c in configs:
        left, right = opaque_names(list(SLOTS_LEFT), "left", c.seed), opaque_names(list(SLOTS_RIGHT), "right", c.seed)
        out += [(c.cfg, 0, s, s, left[s]) for s in SLOTS_LEFT]
        out += [(c.cfg, 1, s, r, right[s]) for s, r in roles_right(c.overlap).items()]
    return out


def truth_columns(configs: list[Config]) -> list[tuple[str, str, str]]:
    """(cfg, left_col, right_col) of the shared roles."""
    rows = labels(configs)
    left = {(c, r): o for c, side, _, r, o in rows if side == 0}
    return [(c, left[c, r], o) for c, side, _, r, o in rows if side == 1 and (c, r) in left]


def hashed(purpose: Column | str, key: str = "k") -> Column:
    """28 bits of md5(seed:purpose:key)."""
    what = F.lit(purpose) if isinstance(purpose, str) else purpose
    return F.conv(F.substring(F.md5(F.concat_ws(":", F.col("seed"), what, F.col(key)).cast("binary")), 1, 7), 16, 10).cast("long")


def word_lists(documents: DataFrame) -> DataFrame:
    """(lang, at, word): the first words of each language in md5 order, a few thousand rows."""
    words = documents.filter(F.col("lang").isin(*LISTS)).select("lang", F.explode(F.array_distinct(F.regexp_extract_all(F.lower("text"), F.lit("([a-z]{5,12})"), 1))).alias("word")).distinct()
    first = Window.partitionBy("lang").orderBy(F.md5(F.col("word").cast("binary")), "word")
    cut = F.element_at(F.create_map(*(F.lit(x) for kv in LISTS.items() for x in kv)), F.col("lang"))
    return words.withColumn("at", F.row_number().over(first)).filter(F.col("at") <= cut)


#: List, length and start of the roles whose values are words.
WORD_ROLES = {"profession": ("de", 100, 0), "surname": ("en", LISTS["en"], 0), "given": ("fr", LISTS["fr"], 0), "birth_place": ("es", LISTS["es"], 0), "birth_district": ("de", 20, 100), "city": ("es", LISTS["es"], 0), "district": ("de", 20, 100), "address": ("fr", LISTS["fr"], 0)}


def drawn(h: Column) -> Column:
    """The value of a role, from its hash and its word."""
    role = F.col("role")
    return (
        F.when(role == "ssn", F.substring(F.md5(F.concat_ws(":", F.col("seed"), F.lit("ssn"), F.col("k")).cast("binary")), 1, 9))
        .when(role == "birth_date", F.date_format(F.date_add(F.lit("1940-01-01").cast("date"), (h % 18000).cast("int")), "yyyy-MM-dd"))
        .when(role == "sex", F.when(h % 2 == 0, "m").otherwise("f"))
        .when(role == "street_number", (h % 200 + 1).cast("string"))
        .when(role == "postal_code", F.lpad((h % 5000 + 10000).cast("string"), 5, "0"))
        .when(role == "address", F.concat("word", F.lit(" street")))
        .otherwise(F.col("word"))
    )


def damaged(value: Column) -> Column:
    """A replacement of one character or a deletion, with the configuration's probabilities in per cent."""
    of = lambda kind: hashed(F.concat(F.lit(f"{kind}:"), "role"))
    u = of("err") % 100
    at = (of("pos") % F.length(value) + 1).cast("int")
    letter = F.char((of("chr") % 26 + 97).cast("int"))
    replaced = F.concat(F.substring(value, F.lit(1), at - 1), letter, F.substring(value, at + 1, F.length(value)))
    return F.when(u < F.col("replace"), replaced).when(u >= F.col("replace") + F.col("delete"), value)


CONFIG_DDL = "cfg string, seed int, d int, overlap int, replace int, delete int, same_city int"
OFFSET = 1_000_000_000  # right ids are entity ids moved by this much


def entities(spark: SparkSession, sf_dir: str, configs: list[Config], size: int | None) -> DataFrame:
    """(cfg ..., k, pos, n): the entities each configuration needs, in md5 order; without a size all orders are entities."""
    orders = spark.read.parquet(f"{sf_dir}/orders.parquet").select(F.col("o_orderkey").alias("k"))
    total = orders.count()
    rows = spark.createDataFrame([(c.cfg, c.seed, c.duplicates, c.overlap, c.replace, c.delete, c.same_city) for c in configs], CONFIG_DDL)
    n = F.least(F.lit(total), F.floor((F.lit(total) + F.col("d") + 1) / 2)) if size is None else F.lit(min(total // 3, size))
    last = F.lit(total) if size is None else 2 * n - F.col("d")
    every = orders.crossJoin(F.broadcast(rows)).withColumn("o", F.md5(F.concat_ws(":", "seed", F.lit("ent"), "k").cast("binary"))).withColumn("part", F.substring("o", 1, 3))
    # Places are counted by parts of the md5 order, so no task sorts all orders and parts beyond the last place are left out.
    before = F.sum("in_part").over(Window.partitionBy("cfg").orderBy("part").rowsBetween(Window.unboundedPreceding, -1))
    parts = every.groupBy("cfg", "d", "part").agg(F.count("*").alias("in_part")).withColumn("start", F.coalesce(before, F.lit(0)))
    parts = F.broadcast(parts.filter(F.col("start") < last).select("cfg", "part", "start"))
    first = every.join(parts, ["cfg", "part"]).withColumn("pos", F.row_number().over(Window.partitionBy("cfg", "part").orderBy("o", "k")) + F.col("start"))
    return first.filter(F.col("pos") <= last).withColumn("n", n).drop("o", "part", "start")


@cache
def _placed(app: str, sf_dir: str, configs: tuple, size: int | None) -> DataFrame:
    spark = SparkSession.getActiveSession()
    return staged(spark, entities(spark, sf_dir, list(configs), size), "entities")


def placed(spark: SparkSession, sf_dir: str, configs: list[Config], size: int | None) -> DataFrame:
    """The entities; those of many configurations are kept, as each of them goes over all orders."""
    return _placed(spark.sparkContext.applicationId, sf_dir, tuple(configs), size) if len(configs) > 1 else entities(spark, sf_dir, configs, size)


def generated(spark: SparkSession, sf_dir: str, configs: list[Config], size: int | None = 5000) -> DataFrame:
    """Fields (cfg, side, tid, col, value) of both tables; columns are opaque."""
    docs = spark.read.parquet(f"{sf_dir}/documents.parquet").select("lang", "text")
    base = placed(spark, sf_dir, configs, size)
    rows = [(c, side, role, col, *WORD_ROLES.get(role, (None, 1, 0))) for c, side, _, role, col in labels(configs)]
    names = F.broadcast(spark.createDataFrame(rows, "cfg string, side int, role string, col string, lang string, modulus int, first int"))
    left = base.filter("pos <= n").withColumn("side", F.lit(0)).withColumn("copy", F.lit(False))
    fresh = base.filter("pos > n").withColumn("side", F.lit(1)).withColumn("copy", F.lit(False))
    copies = base.filter("pos <= d").withColumn("side", F.lit(1)).withColumn("copy", F.lit(True))
    own = F.when((F.col("role") == "city") & (hashed("same") % 100 < F.col("same_city")), "birth_place").otherwise(F.col("role"))
    cells = left.unionByName(fresh).unionByName(copies).join(names, ["cfg", "side"]).withColumn("h", hashed(own))
    cells = cells.withColumn("at", (F.col("h") % F.col("modulus") + 1 + F.col("first")).cast("int")).join(F.broadcast(word_lists(docs)), ["lang", "at"], "left")
    cells = cells.withColumn("value", drawn(F.col("h")))
    value = F.when(F.col("copy"), damaged(F.col("value"))).otherwise(F.col("value"))
    tid = F.when(F.col("side") == 1, F.col("k") + OFFSET).otherwise(F.col("k")).cast("long")
    return cells.select("cfg", "side", tid.alias("tid"), "col", value.alias("value")).filter("value IS NOT NULL")


def truth_pairs(spark: SparkSession, sf_dir: str, configs: list[Config], size: int = 5000) -> DataFrame:
    return placed(spark, sf_dir, configs, size).filter("pos <= d").select("cfg", F.col("k").cast("long").alias("rid"), (F.col("k") + OFFSET).cast("long").alias("sid"))


def truth_cols(spark: SparkSession, configs: list[Config]) -> DataFrame:
    return spark.createDataFrame(truth_columns(configs), "cfg string, left_col string, right_col string")


def wide(fields: DataFrame, side: int, id_name: str) -> DataFrame:
    """One configuration's table as a wide DataFrame."""
    cols = [f"c{i:02d}" for i in range(8)]
    return fields.filter(F.col("side") == side).groupBy(F.col("tid").alias(id_name)).pivot("col", cols).agg(F.first("value"))


def generator_sql(configs: list[Config], size: int | None = 5000) -> str:
    """CTEs cfg, ent, fields, truth_pairs, truth_cols that build the same tables."""
    rows = "SELECT cfg AS c, least(count(*), (count(*) + d + 1) // 2)::BIGINT AS n, count(*) AS last FROM orders, cfg GROUP BY cfg, d" if size is None else f"SELECT least(count(*) // 3, {size})::BIGINT AS n FROM orders"
    reach = "c = cfg AND pos <= last" if size is None else "pos <= 2 * n - d"
    h = lambda p: f"('0x' || left(md5(seed || ':{p}:' || k), 7))::BIGINT"
    pick = lambda words, role, n, start=0: f"{words}[({h(role)} % {n} + {1 + start})::INT]"
    value = {
        "ssn": "left(md5(seed || ':ssn:' || k), 9)", "profession": pick("de", "profession", 100), "surname": pick("en", "surname", 3000), "given": pick("fr", "given", 800),
        "birth_date": f"strftime(DATE '1940-01-01' + ({h('birth_date')} % 18000)::INT, '%Y-%m-%d')", "birth_place": pick("es", "birth_place", 600), "birth_district": pick("de", "birth_district", 20, 100),
        "sex": f"CASE WHEN {h('sex')} % 2 = 0 THEN 'm' ELSE 'f' END", "city": f"CASE WHEN {h('same')} % 100 < same_city THEN {pick('es', 'birth_place', 600)} ELSE {pick('es', 'city', 600)} END",
        "district": pick("de", "district", 20, 100), "street_number": f"({h('street_number')} % 200 + 1)::VARCHAR", "address": pick("fr", "address", 800) + " || ' street'", "postal_code": f"({h('postal_code')} % 5000 + 10000)::VARCHAR",
    }

    def hurt(role: str) -> str:
        v = f"({value[role]})"
        at = f"({h('pos:' + role)} % length({v}) + 1)::INT"
        return f"CASE WHEN {h('err:' + role)} % 100 < repl THEN substr({v}, 1, {at} - 1) || chr(({h('chr:' + role)} % 26 + 97)::INT) || substr({v}, {at} + 1) WHEN {h('err:' + role)} % 100 >= repl + del THEN {v} END"

    def slot_value(slot: str, wrap) -> str:
        for s, new, least in SWAPS:
            if s == slot:
                return f"CASE WHEN overlap < {least} THEN {wrap(new)} ELSE {wrap(slot)} END"
        return wrap(slot)

    plain = lambda r: value[r]
    part = lambda side, tid, slots, wrap, where: " UNION ALL ".join(f"SELECT cfg, {side} AS side, {tid} AS tid, '{s}' AS slot, {slot_value(s, wrap) if side else value[s]} AS value FROM base WHERE {where}" for s in slots)
    quote = lambda rows: ", ".join("(" + ", ".join(repr(x) for x in r) + ")" for r in rows)
    return f"""
cfg(cfg, seed, d, overlap, repl, del, same_city) AS (VALUES {quote([(c.cfg, c.seed, c.duplicates, c.overlap, c.replace, c.delete, c.same_city) for c in configs])}),
label(cfg, side, slot, role, col) AS (VALUES {quote(labels(configs))}),
truth_cols(cfg, left_col, right_col) AS (VALUES {quote(truth_columns(configs))}),
nn AS ({rows}),
words AS (SELECT DISTINCT lang, unnest(regexp_extract_all(lower(text), '[a-z]{{5,12}}')) AS w FROM documents WHERE lang IN ('en', 'fr', 'es', 'de')),
ranked AS (SELECT lang, w, row_number() OVER (PARTITION BY lang ORDER BY md5(w), w) AS r FROM words),
lists AS (SELECT list(w ORDER BY r) FILTER (WHERE lang = 'en' AND r <= 3000) AS en, list(w ORDER BY r) FILTER (WHERE lang = 'fr' AND r <= 800) AS fr,
  list(w ORDER BY r) FILTER (WHERE lang = 'es' AND r <= 600) AS es, list(w ORDER BY r) FILTER (WHERE lang = 'de' AND r <= 120) AS de FROM ranked),
ent AS (SELECT cfg.*, o_orderkey AS k, row_number() OVER (PARTITION BY cfg ORDER BY md5(seed || ':ent:' || o_orderkey), o_orderkey) AS pos FROM orders, cfg),
base AS MATERIALIZED (SELECT ent.*, n, lists.* FROM ent, nn, lists WHERE {reach}),
slots AS ({part(0, "k", SLOTS_LEFT, plain, "pos <= n")} UNION ALL {part(1, f"k + {OFFSET}", SLOTS_RIGHT, plain, "pos > n")} UNION ALL {part(1, f"k + {OFFSET}", SLOTS_RIGHT, hurt, "pos <= d")}),
fields AS MATERIALIZED (SELECT slots.cfg, slots.side, tid::BIGINT AS tid, col, value FROM slots JOIN label USING (cfg, side, slot) WHERE value IS NOT NULL),
truth_pairs AS (SELECT cfg, k::BIGINT AS rid, (k + {OFFSET})::BIGINT AS sid FROM base WHERE pos <= d)"""
