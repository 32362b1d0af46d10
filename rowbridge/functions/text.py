"""Canonical text of any column type, token profiles and term similarity, all as native columns."""

from __future__ import annotations

from dataclasses import dataclass

from pyspark.sql import Column
from pyspark.sql import functions as F
from pyspark.sql import types as T


@dataclass(frozen=True)
class TokenProfile:
    """How a string becomes tokens: by a pattern, as one alphanumeric token, or as q-grams."""

    name: str
    pattern: str = ""
    q: int = 0
    lower: bool = True


WORD = TokenProfile("word", r"([\p{L}\p{N}]+)")
WHITESPACE = TokenProfile("whitespace", r"(\S+)")
WORD_PUNCT = TokenProfile("word_punct", r"([\p{L}\p{N}]+|[^\s\p{L}\p{N}])")
LETTERS_DIGITS_PUNCT = TokenProfile("letters_digits_punct", r"(\p{L}+|\p{N}+|[^\s\p{L}\p{N}])")
JOINED = TokenProfile("joined")
PROFILES = {p.name: p for p in (WORD, WHITESPACE, WORD_PUNCT, LETTERS_DIGITS_PUNCT, JOINED)}


def qgrams(q: int) -> TokenProfile:
    return TokenProfile(f"qgram{q}", q=q)


def tokenised(c: Column, profile: TokenProfile = WORD) -> Column:
    """Array of tokens; NULL and blank give none."""
    c = F.lower(c) if profile.lower else c
    if profile.q:
        q = profile.q
        return F.when(F.length(c) >= q, F.transform(F.sequence(F.lit(1), F.length(c) - q + 1), lambda i: F.substring(c, i, F.lit(q)))).otherwise(F.array().cast("array<string>"))
    if not profile.pattern:
        one = F.regexp_replace(c, r"[^\p{L}\p{N}]+", "")
        return F.when(F.length(one) > 0, F.array(one)).otherwise(F.array().cast("array<string>"))
    return F.coalesce(F.regexp_extract_all(c, F.lit(profile.pattern), 1), F.array().cast("array<string>"))


def canonical_text(c: Column, dtype: T.DataType) -> Column:
    """The string under which a value of any type is compared; NULL stays NULL."""
    if isinstance(dtype, (T.DoubleType, T.FloatType)):
        return F.when(c.isNotNull(), F.format_string("%.2f", c.cast("double")))
    if isinstance(dtype, (T.TimestampType, T.TimestampNTZType)):
        midnight = c == F.date_trunc("day", c)
        return F.when(midnight, F.date_format(c, "yyyy-MM-dd")).otherwise(F.date_format(c, "yyyy-MM-dd HH:mm:ss"))
    if isinstance(dtype, T.BinaryType):
        return F.lower(F.hex(c))
    if isinstance(dtype, T.ArrayType):
        return F.array_join(F.transform(c, lambda x: canonical_text(x, dtype.elementType)), " ")
    if isinstance(dtype, T.MapType):
        entries = F.array_sort(F.transform(F.map_entries(c), lambda e: F.concat_ws(" ", canonical_text(e.key, dtype.keyType), canonical_text(e.value, dtype.valueType))))
        return F.array_join(entries, " ")
    if isinstance(dtype, T.StructType):
        return F.concat_ws(" ", *(canonical_text(c.getField(f.name), f.dataType) for f in dtype.fields))
    if isinstance(dtype, T.VariantType):
        return F.to_json(c)
    return c.cast("string")


def flattened(schema: T.StructType, prefix: str = "") -> list[tuple[str, T.DataType]]:
    """(path, type) of every leaf of nested structs."""
    out: list[tuple[str, T.DataType]] = []
    for f in schema.fields:
        path = f"{prefix}{f.name}"
        out += flattened(f.dataType, path + ".") if isinstance(f.dataType, T.StructType) else [(path, f.dataType)]
    return out


def termsim(a: Column, b: Column) -> Column:
    """1 minus edit distance over the longer length; 1 for two empty terms."""
    longest = F.greatest(F.length(a), F.length(b))
    return F.when(longest == 0, F.lit(1.0)).otherwise(1.0 - F.levenshtein(a, b) / longest)


def close_term(a: Column, b: Column, theta: float) -> Column:
    """termsim where it exceeds theta, else NULL.  Where no useful distance exceeds 64 the banded distance gives up beyond that."""
    longest = F.greatest(F.length(a), F.length(b))
    if theta <= 0:
        sim = termsim(a, b)
        return F.when(sim > theta, sim)
    distance = F.when(longest * (1 - theta) <= 64, F.levenshtein(a, b, threshold=64)).otherwise(F.levenshtein(a, b))
    sim = F.when(longest == 0, F.lit(1.0)).otherwise(1.0 - distance / longest)
    return F.when((distance >= 0) & (sim > theta), sim)
