"""Joins of whole tables against their SQL."""

import duckdb
import pytest

from fewpass import catalog

SF = "/root/testdata/sf0.001"


@pytest.mark.parametrize("name", ["interval_join", "full_join_labels"])
def test_whole_tables(spark, name):
    c = duckdb.connect()
    for t in ("events", "documents", "labels"):
        c.execute(f"create view {t} as select * from read_parquet('{SF}/{t}.parquet')")
    want = c.execute(catalog.ORACLES[name]).fetchall()
    assert sorted(map(str, map(tuple, catalog.QUERIES[name](spark, SF).collect()))) == sorted(map(str, want)) and want
