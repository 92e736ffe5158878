"""Queries whose jobs once ran on made-up graphs or queries: they read a given table and equal their SQL there."""

import duckdb
import pytest

from tollpath.plans import registry as reg

NAMES = ["brute_force", "candidates_tiny", "fig_latest_departure", "prune_counterexample", "split_interval", "sample_times", "sql_udf_eval", "sql_udtf_route"]


@pytest.mark.parametrize("name", NAMES)
def test_reads_a_given_table_and_equals_its_sql(spark, sf_small, name):
    con = duckdb.connect()
    for t in ("customer", "supplier", "orders", "lineitem", "events"):
        con.execute(f"CREATE VIEW {t} AS SELECT * FROM '{sf_small}/{t}.parquet'")
    sql = reg.ORACLES[name]
    assert any(f"FROM {t}" in sql for t in ("customer", "lineitem", "events"))
    got = reg.QUERIES[name](spark, sf_small)
    want = con.execute(sql)
    assert got.columns == [d[0] for d in want.description]
    rows = sorted(map(tuple, got.collect()), key=str)
    assert rows and rows == sorted(want.fetchall(), key=str)
