"""Analyses of programs run over the questions that a given table asks, and read it."""

import duckdb
import pytest

from ruleflow import queries

SF = "/root/testdata/sf0.001"
NAMES = ["annotated_kin_subsuming", "annotated_kin_variant", "cost_table", "covered_subqueries", "patterns_schedules", "patterns_subsuming", "patterns_variant", "program_sizes"]


@pytest.mark.parametrize("name", NAMES)
def test_analyses_read_orders_and_equal_their_sql(spark, name):
    got = queries.QUERIES[name](spark, SF)
    assert any(f.endswith("orders.parquet") for f in got.inputFiles())
    con = duckdb.connect()
    con.sql(f"CREATE VIEW orders AS SELECT * FROM '{SF}/orders.parquet'")
    want = con.sql(queries.SQL[name])
    order = sorted(got.columns)
    assert order == sorted(want.columns)
    rows = got.collect()
    assert rows and sorted(map(repr, (tuple(r[c] for c in order) for r in rows))) == sorted(map(repr, want.select(*order).fetchall()))
