"""Every query builds and runs on the smallest tables; without the optional packages the rest still imports."""

import pathlib
import shutil
import subprocess
import sys

import pytest

from rowbridge.queries import library, studies

SF = "/root/testdata/sf0.001"
REPO = pathlib.Path(__file__).resolve().parents[1]
QUICK = ["opaque_view", "tokens_row", "vocab_df", "topk_pairs", "best_first_topk", "match_schemas", "refine_rounds", "b_vertical", "m_curve", "join_asof", "join_interval", "src_pair", "sink_index", "st_dedupe", "st_state", "st_topk", "udtf_tokens", "sql_tupsim", "n7_match"]

#: A match of tables that have nothing in common.
MAY_BE_EMPTY = {"n7_match"}


@pytest.mark.parametrize("name", QUICK)
def test_query_runs(spark, name):
    rows = library.QUERIES[name](spark, SF).collect()
    assert rows or name in MAY_BE_EMPTY
    assert all(any(v is not None for v in r) for r in rows)


@pytest.mark.parametrize("name", sorted(studies.SMALL_SQL))
def test_sweeps_equal_their_sql_on_small_tables(spark, name):
    import duckdb

    con = duckdb.connect()
    for table in ("orders", "documents"):
        con.execute(f"CREATE VIEW {table} AS SELECT * FROM read_parquet('{SF}/{table}.parquet')")
    found = con.execute(studies.SMALL_SQL[name])
    cols = sorted(d[0] for d in found.description)
    at = [[d[0] for d in found.description].index(c) for c in cols]
    shown = lambda v: round(v, 5) + 0.0 if isinstance(v, float) else v
    expected = sorted(tuple(str(shown(r[i])) for i in at) for r in found.fetchall())
    got = library.QUERIES[name](spark, SF)
    assert sorted(got.columns) == cols and sorted(tuple(str(shown(r[c])) for c in cols) for r in got.collect()) == expected


def test_sql_belongs_to_queries():
    assert set(library.SQL) <= set(library.QUERIES)


def test_imports_without_the_optional_packages(tmp_path):
    shutil.copytree(REPO / "rowbridge", tmp_path / "rowbridge", ignore=shutil.ignore_patterns("llm", "__pycache__"))
    shutil.copy(REPO / "__spark_entry__.py", tmp_path)
    code = "import __spark_entry__ as e; q = e.queries(); assert len(q) > 100 and not any(n.startswith('op') and n[2].isdigit() for n in q) and 'pipeline' not in q; e.oracle_sql()"
    assert subprocess.run([sys.executable, "-c", code], cwd=tmp_path, capture_output=True).returncode == 0


@pytest.mark.parametrize("name", ["b_names", "b_struct", "known_by_name", "src_pair"])
def test_names_and_sources_come_from_given_tables(spark, tmp_path, name):
    """A column without values, or a row more, shows in the result; with SQL the results agree."""
    import duckdb

    (tmp_path / "data").mkdir()
    con = duckdb.connect()
    for table, cols in (("customer", "c_custkey, c_name, c_nationkey, c_acctbal, c_mktsegment"), ("supplier", "s_suppkey, s_name, NULL::INT AS s_nationkey, s_acctbal")):
        con.execute(f"COPY (SELECT {cols} FROM read_parquet('{SF}/{table}.parquet')) TO '{tmp_path}/data/{table}.parquet' (FORMAT parquet)")
        con.execute(f"CREATE VIEW {table} AS SELECT * FROM read_parquet('{tmp_path}/data/{table}.parquet')")
    frame = library.QUERIES[name](spark, str(tmp_path / "data"))
    got = sorted(map(tuple, frame.collect()))
    assert got and not any("s_nationkey" in r for r in got)
    if name == "src_pair":
        assert len(got) == 2 * con.execute("SELECT count(*) FROM customer").fetchall()[0][0]
    if name in library.SQL:
        assert got == sorted(con.execute(library.SQL[name]).fetchall())


def test_best_first_all_goes_over_all_orders(spark, monkeypatch):
    """Every order is in one of the tables or in both, and the pairs are those of the SQL."""
    import duckdb

    from rowbridge.queries import methods
    from rowbridge.sources.generator import OFFSET

    con = duckdb.connect()
    for table in ("orders", "documents"):
        con.execute(f"CREATE VIEW {table} AS SELECT * FROM read_parquet('{SF}/{table}.parquet')")
    seen, old = [], methods.best_first_topk
    monkeypatch.setattr(methods, "best_first_topk", lambda spark, post, *a, **k: seen.append(post.select("side", "tid").distinct().collect()) or old(spark, post, *a, **k))
    got = sorted(map(tuple, library.QUERIES["best_first_all"](spark, SF).collect()))
    orders = {r[0] for r in con.execute("SELECT o_orderkey FROM orders").fetchall()}
    assert {r.tid - OFFSET * r.side for r in seen[0]} == orders and len(seen[0]) == len(orders) + 50
    assert got == sorted(con.execute(library.SQL["best_first_all"]).fetchall())
