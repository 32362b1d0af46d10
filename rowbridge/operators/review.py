"""Human checks of pairs, robustness probes, and the use of a finished mapping."""

from __future__ import annotations

from pyspark.sql import DataFrame
from pyspark.sql import functions as F


def review(pairs: DataFrame, verdicts: DataFrame) -> DataFrame:
    """Drops pairs that a reviewer rejected; verdicts(rid, sid, accepted)."""
    return pairs.join(verdicts.filter("NOT accepted").select("rid", "sid"), ["rid", "sid"], "left_anti")


def accepted_only(pairs: DataFrame, verdicts: DataFrame) -> DataFrame:
    return pairs.join(verdicts.filter("accepted").select("rid", "sid"), ["rid", "sid"], "left_semi")


def inject_false(pairs: DataFrame, false_pairs: DataFrame, f: int) -> DataFrame:
    """A clean set with the f best false pairs added."""
    return pairs.select("rid", "sid").unionByName(false_pairs.orderBy("rank").limit(f).select("rid", "sid"))


def align(s: DataFrame, matches: list[tuple[str, str]], r_schema, source: str = "s") -> DataFrame:
    """s under r's column names and types, with its provenance; unmatched columns of s are left out."""
    types = {f.name: f.dataType for f in r_schema.fields}
    return s.select(*(F.col(b).cast(types[a]).alias(a) for a, b in matches if a in types), F.lit(source).alias("_source"))


def align_union(r: DataFrame, s: DataFrame, matches: list[tuple[str, str]]) -> DataFrame:
    """Both tables under r's schema; what s lacks is NULL."""
    return r.withColumn("_source", F.lit("r")).unionByName(align(s, matches, r.schema), allowMissingColumns=True)
