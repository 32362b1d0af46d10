"""Table functions and SQL functions that make the methods callable from SQL text."""

from __future__ import annotations

from pyspark.sql import SparkSession
from pyspark.sql.functions import udtf


def register_table_functions(spark: SparkSession) -> None:
    """text_tokens(text): lower-cased runs of ASCII letters and digits.  match_cells(json): matches of a matrix given as JSON rows."""
    import json
    import re

    @udtf(returnType="token string")
    class TextTokens:
        def eval(self, text: str):
            for t in re.findall("[a-z0-9]+", (text or "").lower()):
                yield (t,)

    @udtf(returnType="left_col string, right_col string, sim double, klass string")
    class MatchCells:
        def eval(self, cells: str):
            from rowbridge.operators.assign import matched

            for left, right, sim, _, _, klass in matched([tuple(c) for c in json.loads(cells)]):
                yield left, right, sim, klass

    spark.udtf.register("text_tokens", TextTokens)
    spark.udtf.register("match_cells", MatchCells)


def register_sql_functions(spark: SparkSession) -> None:
    spark.sql(r"CREATE OR REPLACE TEMPORARY FUNCTION rb_tokens(s STRING) RETURNS ARRAY<STRING> RETURN regexp_extract_all(lower(s), r'([\p{L}\p{N}]+)', 1)")
    spark.sql("CREATE OR REPLACE TEMPORARY FUNCTION rb_weight(tf BIGINT, df BIGINT, n BIGINT) RETURNS DOUBLE RETURN ln(tf + 1.0D) * ln(n / df + 1)")
