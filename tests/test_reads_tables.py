"""Queries that once made their data up, or read only the schema of a table: Spark reads a table for each."""

import duckdb
import pytest

import __spark_entry__ as entry
from threshold_engine.model.catalog import TABLES

NAMES = [
    "example_directions",
    "example_operators",
    "explain_plan",
    "generated_degree_law",
    "generated_neighbours_k3",
    "hub_worst_case",
    "measure_widths",
    "plan_partial_and_final",
    "query_log_limits",
    "query_log_profile",
    "threshold_contradiction",
    "threshold_zero_needs_domain",
]


@pytest.mark.parametrize("name", NAMES)
def test_spark_reads_a_table(spark, sf, name):
    got = entry.queries()[name](spark, sf)
    assert any(sf in f for f in got.inputFiles())
    if name not in entry.oracle_sql():
        return
    con = duckdb.connect()
    for t in TABLES:
        con.sql(f"create view {t} as select * from '{sf}/{t}.parquet'")
    want = con.sql(f"select {', '.join(got.columns)} from ({entry.oracle_sql()[name]})").fetchall()
    assert sorted(map(tuple, got.collect())) == sorted(want)
