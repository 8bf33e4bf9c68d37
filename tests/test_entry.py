"""The driver's contract."""

import os
import re
from collections import Counter

import pytest

import __spark_entry__ as entry

ROOT = os.path.dirname(os.path.dirname(os.path.abspath(__file__)))


def test_entry_returns_rows(spark):
    df = entry.entry(spark)
    assert df.columns == ["seq", "ord", "n_objects", "n_core"] and df.count() > 0


def test_every_sql_has_a_query():
    assert set(entry.oracle_sql()) <= set(entry.queries())


def test_library_does_not_import_the_document_operators():
    for folder, _, names in os.walk(os.path.join(ROOT, "ordermine")):
        if os.path.basename(folder) == "llm":
            continue
        for name in names:
            if name.endswith(".py"):
                text = open(os.path.join(folder, name)).read()
                assert not re.search(r"^\s*(from|import) .*\bllm\b", text, re.M), name


def test_a_few_queries_run(spark, data):
    queries = entry.queries()
    for name in ("order_space", "hierarchy_ratio", "strict_closed__supp_year", "matrix_cells__user_type", "agg_rollup__orders"):
        df = queries[name](spark, data)
        assert len(set(df.columns)) == len(df.columns) and df.count() > 0


def test_whole_table_queries_agree_with_their_sql(spark, data):
    duckdb = pytest.importorskip("duckdb")
    queries, sql = entry.queries(), entry.oracle_sql()
    base = duckdb.connect()
    for t in ("lineitem", "orders", "documents", "labels"):
        base.execute(f"create view {t} as select * from '{data}/{t}.parquet'")
    for name in ("join_interval_whole__lineitem", "join_full_outer_whole__labels", "join_null_safe_whole__labels", "sets_intersect_all_whole__labels", "sets_except_all_whole__labels"):
        want = Counter(map(repr, base.execute(sql[name]).fetchall()))
        assert want == Counter(repr(tuple(r)) for r in queries[name](spark, data).collect()), name
    raw = "select count(*) from lineitem join orders on o_orderdate >= l_shipdate and o_orderdate < l_shipdate + interval 2 day"
    assert base.execute(raw).fetchone()[0] == sum(r.n for r in queries["join_interval_whole__lineitem"](spark, data).collect())


def test_made_up_inputs_come_from_given_tables(spark, data):
    duckdb = pytest.importorskip("duckdb")
    queries, sql = entry.queries(), entry.oracle_sql()
    for name, table in (("hierarchy_ratio", "lineitem"), ("join_lateral__orders", "orders")):
        base = duckdb.connect()
        base.execute(f"create view {table} as select * from '{data}/{table}.parquet'")
        df = queries[name](spark, data)
        assert [os.path.basename(f) for f in df.inputFiles()] == [f"{table}.parquet"]
        shown = lambda rows: Counter(tuple(f"{v:.9g}" if isinstance(v, float) else v for v in r) for r in rows)
        got = shown(df.collect())
        assert len(got) > 100 and got == shown(base.execute(sql[name]).fetchall()), name
