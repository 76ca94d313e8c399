"""Registered queries against their SQL at the smallest size, and entry()."""

import datetime
import decimal

import duckdb
import numpy as np
import pytest

from fewpass import catalog
from fewpass.streaming import order, sources, windows

SF = "/root/testdata/sf0.001"
TABLES = "region nation customer supplier part orders lineitem events documents embeddings pages benchmark labels conversations".split()
SOME = ["weave_3p_orders", "lean_2p_lineitem", "lean_2p_presorted_fallback", "mesh_tiles_step", "mesh_columns_step", "weave_merge_step", "radix_partkey", "radix_strings_url", "bucket_compaction", "bucket_pass_write_steps", "column_sort_lean", "nulls_descending", "double_radix", "capacity_table", "capacity_sql_function", "expected_passes", "pass_lower_bound", "rank_pmf", "shuffle_trials", "zero_one_shares", "order_check", "inversions", "pass_ledger", "udtf_rolling_settle", "asof_join", "interval_join", "salted_join", "cube_rollup", "sessions", "radix_select", "csv_json_roundtrip", "striped_source", "stream_windows", "stream_runs", "stream_order_alarm"]


@pytest.fixture(scope="module")
def con():
    c = duckdb.connect()
    c.execute("set timezone='UTC'")
    for t in TABLES:
        c.execute(f"create view {t} as select * from read_parquet('{SF}/{t}.parquet')")
    return c


def plain(v):
    if isinstance(v, (list, tuple, np.ndarray)):
        return tuple(plain(x) for x in v)
    if isinstance(v, (decimal.Decimal, np.floating)):
        return float(v)
    if isinstance(v, datetime.datetime):
        return v.replace(tzinfo=None)
    return v


@pytest.mark.parametrize("name", SOME)
def test_against_oracle(spark, con, name):
    df = catalog.QUERIES[name](spark, SF)
    cols = sorted(df.columns)
    got = sorted(str(tuple(plain(r[c]) for c in cols)) for r in df.collect())
    found = con.execute(catalog.ORACLES[name])
    names = [c[0] for c in found.description]
    assert sorted(names) == cols
    assert got == sorted(str(tuple(plain(x[names.index(c)]) for c in cols)) for x in found.fetchall())
    spark.catalog.clearCache()


def test_entry(spark):
    import __spark_entry__ as e

    assert e.entry(spark).count() == 1500 and set(e.oracle_sql()) <= set(e.queries())


def test_reorder_stream_puts_late_rows_in_order(spark, tmp_path):
    raw = spark.read.parquet(f"{SF}/events.parquet").select("user_id", "ts", "event_id").orderBy("event_id").toPandas()
    rng = np.random.default_rng(1)
    place = np.arange(len(raw)) + rng.uniform(0, 20, len(raw))
    shaken = raw.iloc[np.argsort(place, kind="stable")].reset_index(drop=True)
    for i in range(4):
        shaken.iloc[i * 250 : (i + 1) * 250].to_parquet(tmp_path / f"events-{i}.parquet", index=False, coerce_timestamps="us")
    schema = "user_id long, ts timestamp_ntz, event_id long"
    stream = spark.readStream.schema(schema).option("maxFilesPerTrigger", 1).parquet(str(tmp_path)).selectExpr("user_id", "cast(ts as timestamp) as ts", "event_id")
    out = sources.run_to_end(order.reorder_stream(stream, "user_id", "ts", "event_id", 25)).toPandas().sort_values(["user_id", "place"])
    for _, g in out.groupby("user_id"):
        assert g.event_id.is_monotonic_increasing and g.place.tolist() == list(range(len(g)))


def test_sessions_and_interval_join_of_streams(spark):
    s = sources.stream_table(spark, SF, "events")
    n = sources.run_to_end(windows.session_counts(s, "1 hour", "user_id", "30 days"), "complete").groupBy().sum("n").first()[0]
    assert n == spark.read.parquet(f"{SF}/events.parquet").count()
    views = s.where("event_type = 'view'").selectExpr("user_id", "ts", "event_id as view_id")
    clicks = sources.stream_table(spark, SF, "events").where("event_type = 'click'").selectExpr("user_id as r_user_id", "ts as click_ts", "event_id as click_id")
    got = sources.run_to_end(windows.join_stream(views, clicks, "user_id", "ts", "click_ts", "2 hours")).count()
    b = spark.read.parquet(f"{SF}/events.parquet")
    v, c = b.where("event_type = 'view'").alias("v"), b.where("event_type = 'click'").alias("c")
    from pyspark.sql import functions as F

    assert got == v.join(c, F.expr("v.user_id = c.user_id and c.ts >= v.ts and c.ts <= v.ts + interval 2 hours")).count()


def test_library_stands_without_the_training_data_subpackage():
    import pathlib

    root = pathlib.Path(__file__).resolve().parents[1] / "fewpass"
    for path in root.rglob("*.py"):
        if "llm" not in path.relative_to(root).parts:
            assert "fewpass.llm" not in path.read_text()
