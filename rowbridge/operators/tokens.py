"""From wide tables to fields and tokens, and optional cleaning.

The long form fields(*by, side, tid, col, value) carries any number of table pairs at once: `by` names the
columns that tell them apart, so a sweep over configurations is one plan.
"""

from __future__ import annotations

import hashlib

from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

from rowbridge.functions.text import WORD, TokenProfile, canonical_text, tokenised


def opaque_names(columns: list[str], prefix: str = "c", seed: int = 0) -> dict[str, str]:
    """Original to opaque name; the order is that of md5(seed, prefix, name)."""
    order = sorted(columns, key=lambda c: hashlib.md5(f"{seed}:{prefix}:{c}".encode()).hexdigest())
    return {c: f"c{i:02d}" for i, c in enumerate(order)}


def opaque(df: DataFrame, id_col: str, prefix: str = "c", seed: int = 0) -> tuple[DataFrame, dict[str, str]]:
    """Hides column names and shuffles columns; the mapping is kept aside as truth."""
    names = opaque_names([c for c in df.columns if c != id_col], prefix, seed)
    return df.select(id_col, *(F.col(c).alias(o) for c, o in sorted(names.items(), key=lambda x: x[1]))), names


def row_text(df: DataFrame, id_col: str, cols: list[str] | None = None) -> DataFrame:
    """A row as one string; NULL fields are skipped."""
    cols = cols or [c for c in df.columns if c != id_col]
    types = {f.name: f.dataType for f in df.schema.fields}
    return df.select(F.col(id_col).alias("tid"), F.concat_ws(" ", *(canonical_text(F.col(c), types[c]) for c in cols)).alias("text"))


def fields_of(df: DataFrame, id_col: str, side: int, by: list[str] = [], cols: list[str] | None = None) -> DataFrame:  # noqa: B006
    """(*by, side, tid, col, value) of the non-NULL fields."""
    cols = cols or [c for c in df.columns if c != id_col and c not in by]
    types = {f.name: f.dataType for f in df.schema.fields}
    cells = F.explode(F.array(*(F.struct(F.lit(c).alias("col"), canonical_text(F.col(c), types[c]).alias("value")) for c in cols))).alias("f")
    return df.select(*by, F.lit(side).alias("side"), F.col(id_col).cast("long").alias("tid"), cells).select(*by, "side", "tid", "f.col", "f.value").filter("value IS NOT NULL")


def field_tokens(fields: DataFrame, profile: TokenProfile = WORD, by: list[str] = []) -> DataFrame:  # noqa: B006
    """(*by, side, tid, col, token, tf)."""
    each = fields.select(*by, "side", "tid", "col", F.explode(tokenised(F.col("value"), profile)).alias("token"))
    return each.groupBy(*by, "side", "tid", "col", "token").agg(F.count("*").alias("tf"))


def row_tokens(tokens: DataFrame, by: list[str] = []) -> DataFrame:  # noqa: B006
    """(*by, side, tid, token, tf): the bag of a row, whatever the column."""
    return tokens.groupBy(*by, "side", "tid", "token").agg(F.sum("tf").alias("tf"))


def filled_columns(df: DataFrame, cols: list[str] | None = None) -> DataFrame:
    """(at, col, kind) of the columns that hold a value: place from 0 to 1, name and type; an empty column corresponds to none."""
    last = max(len(df.columns) - 1, 1)
    each = [F.struct(F.lit(i / last).alias("at"), F.lit(f.name).alias("col"), F.lit(f.dataType.simpleString()).alias("kind"), F.count(f.name).alias("n")) for i, f in enumerate(df.schema.fields) if cols is None or f.name in cols]
    return df.agg(F.array(*each).alias("f")).select(F.explode("f").alias("f")).select("f.*").filter("n > 0").drop("n")


def frequent_tokens(bag: DataFrame, max_df_frac: float) -> DataFrame:
    """Tokens in more than a fraction of the rows: a stop list taken from the data."""
    n = bag.select("side", "tid").distinct().agg(F.count("*").alias("n"))
    return bag.groupBy("token").agg(F.count("*").alias("df")).crossJoin(F.broadcast(n)).filter(F.col("df") > F.col("n") * max_df_frac).select("token", "df")


def without_tokens(tokens: DataFrame, stop: DataFrame) -> DataFrame:
    return tokens.join(stop.select("token"), "token", "left_anti")


# Endings that the light stemmer removes, longest first.
ENDINGS = ("ingly", "edly", "ment", "tion", "ness", "ing", "ies", "ed", "ly", "es", "s")


def stemmed(c: Column) -> Column:
    """Removes one ending where at least three letters stay."""
    return F.regexp_replace(c, "^(.{3,}?)(" + "|".join(ENDINGS) + ")$", "$1")


# Codes and spellings that name the same sex or country.
STANDARD = {"male": "m", "man": "m", "female": "f", "woman": "f", "germany": "de", "deutschland": "de", "france": "fr", "spain": "es"}


def standardised(c: Column) -> Column:
    """Dates dd.mm.yyyy and mm/dd/yyyy as yyyy-MM-dd; known spellings of sex and country as codes."""
    code = F.create_map(*(F.lit(x) for kv in STANDARD.items() for x in kv))[F.lower(F.trim(c))]
    german = F.when(c.rlike(r"^\d{2}\.\d{2}\.\d{4}$"), F.concat_ws("-", F.substring(c, 7, 4), F.substring(c, 4, 2), F.substring(c, 1, 2)))
    american = F.when(c.rlike(r"^\d{2}/\d{2}/\d{4}$"), F.concat_ws("-", F.substring(c, 7, 4), F.substring(c, 1, 2), F.substring(c, 4, 2)))
    return F.coalesce(code, german, american, c)
