"""Measures and cost tables: they read a given table and give the rows of their SQL."""

import duckdb
import pytest

from fewpass import catalog

SF = "/root/testdata/sf0.01"
NAMES = ["bucket_chances", "capacity_sql_function", "capacity_table", "expected_passes", "multiway_passes", "optimal_cost", "optimality_gap", "pass_ledger", "pass_lower_bound", "peak_rows_per_task", "plan_choice", "random_inputs"]


def rows_read(spark, run) -> int:
    """Rows of input that Spark's tasks read meanwhile."""
    store = spark.sparkContext._jsc.sc().statusStore()

    def total() -> int:
        spark.sparkContext._jsc.sc().listenerBus().waitUntilEmpty()
        return sum(s.inputRecords() for s in (stages.apply(i) for stages in [store.stageList(None, False, False, spark.sparkContext._gateway.new_array(spark.sparkContext._jvm.double, 0), None)] for i in range(stages.size())))

    before = total()
    run()
    return total() - before


@pytest.mark.parametrize("name", NAMES)
def test_reads_a_table(spark, name):
    c = duckdb.connect()
    c.execute(f"create view orders as select * from read_parquet('{SF}/orders.parquet')")
    found = c.execute(catalog.ORACLES[name])
    names = [x[0] for x in found.description]
    got = []
    read = rows_read(spark, lambda: got.extend(tuple(r[x] for x in names) for r in catalog.QUERIES[name](spark, SF).collect()))
    assert sorted(map(str, got)) == sorted(map(str, found.fetchall())) and got
    assert read >= 15_000
