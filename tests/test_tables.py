"""Queries that once made their data up: they read a given table, and their rows are the SQL's."""

import duckdb
import pytest

import __spark_entry__ as entry

FOLDER = "/root/testdata/sf0.001"
NAMES = [
    "cost_point",
    "cost_predictions",
    "cost_range_sum",
    "cost_shift_split",
    "cost_shift_split_tiles",
    "cost_utilisation",
    "cubic_cover",
    "dyadic_cover_ranges",
    "join_cross_indices",
    "join_lateral_cover",
    "udtf_cover",
]  # queries


@pytest.mark.parametrize("name", NAMES)
def test_reads_a_table(spark, name):
    got = entry.queries()[name](spark, FOLDER)
    assert got.inputFiles()
    con = duckdb.connect()
    for table in ("events", "lineitem"):
        con.execute(f"CREATE VIEW {table} AS SELECT * FROM '{FOLDER}/{table}.parquet'")
    want = con.execute(f"SELECT {', '.join(got.columns)} FROM ({entry.oracle_sql()[name]}) z").fetchall()
    assert want and sorted(map(tuple, got.collect())) == sorted(want)
