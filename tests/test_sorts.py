"""Every plan sorts what it promises: random, sorted, reversed, constant, few values, organ pipe and 0/1 inputs, padded or exact."""

import random

import pytest
from pyspark.sql import functions as F

from fewpass.plans import cleanup, columnsort, integer, oblivious
from fewpass.plans.baselines import global_rank, multiway_merge_sort
from fewpass.plans.integer import tie_spread
from fewpass.plans.layout import pad_to, places_by_bucket, split_hot, with_place
from fewpass.plans.model import MemoryModel
from fewpass.plans.planner import few_pass_sort, plan_sort
from fewpass.plans.run import Key, check_sorted, execute, is_sorted, observe, with_fallback
from fewpass.sources.tables import random_keys


def rows(spark, xs):
    return spark.createDataFrame([(i, i, x) for i, x in enumerate(xs)], "pos long, id long, x int")


def sorts(spark, plan, xs):
    got = [(r.x, r.id) for r in execute(rows(spark, xs), plan, "x", ["id"]).orderBy("pos").collect()]
    return got == sorted((x, i) for i, x in enumerate(xs))


def inputs(n, seed=1):
    rng = random.Random(seed)
    return {"random": [rng.randrange(n) for _ in range(n)], "reversed": list(range(n, 0, -1)), "constant": [3] * n, "binary": [int(i >= n // 3) for i in rng.sample(range(n), n)], "organ": [min(i, n - i) for i in range(n)]}


@pytest.mark.parametrize("kind", ["random", "reversed", "constant", "binary", "organ"])
@pytest.mark.parametrize("n", [64, 57])
def test_worst_case_plans(spark, kind, n):
    xs, mem = inputs(n)[kind], MemoryModel(16)
    assert sorts(spark, oblivious.mesh_sort(n, mem), xs) and sorts(spark, oblivious.weave_sort_3p(n, mem), xs)


@pytest.mark.parametrize("kind", ["random", "reversed", "binary"])
def test_seven_pass_plan(spark, kind):
    for n, bound in ((256, False), (201, True)):
        assert sorts(spark, oblivious.weave_sort_7p(n, MemoryModel(16), bound), inputs(n)[kind])


@pytest.mark.parametrize(("l", "m", "base", "n"), [(2, 2, 4, 30), (3, 2, 9, 100), (4, 2, 16, 120)])
def test_recursive_weave(spark, l, m, base, n):  # noqa: E741
    assert sorts(spark, oblivious.weave_sort(n, l, m, base), inputs(n)["random"])


def test_lean_plans_on_random_inputs(spark):
    xs = inputs(900)["random"]
    mem = MemoryModel(100)
    for plan in (oblivious.lean_sort_2p(900, mem), oblivious.lean_sort_3p(900, mem, outers=3), oblivious.lean_sort_6p(900, mem), oblivious.mesh_sort_lean(900, mem)):
        assert sorts(spark, plan, xs)


def test_presorted_input_falls_back_and_comes_out_right(spark):
    df, mem = rows(spark, list(range(400))), MemoryModel(100)
    out = few_pass_sort(df, "x", ["id"], mem, "lean_sort_2p", 400)
    assert out.report["fell_back"] and out.ledger.passes() == 5 and is_sorted(out.df, "x", ["id"], 50)
    good = with_fallback(rows(spark, inputs(400)["random"]), oblivious.lean_sort_2p(400, mem), oblivious.weave_sort_3p(400, mem), "x", ["id"], mem, keep="parquet")
    assert not good.report["fell_back"] and good.ledger.passes() == 2


def test_columnsort_family(spark):
    xs = inputs(1000)["random"]
    assert sorts(spark, columnsort.column_sort(1000, 128, 8), xs) and sorts(spark, columnsort.subblock_column_sort(1000, 256, 4), xs)
    assert sorts(spark, columnsort.subblock_column_sort(4096, 256, 16), inputs(4096)["binary"])
    with pytest.raises(ValueError):
        columnsort.column_sort(512, 64, 8)
    with pytest.raises(ValueError):
        columnsort.subblock_column_sort(4096, 192, 16)
    assert sorts(spark, columnsort.snake_sort(100, 10, columnsort.snake_rounds(10)), inputs(100)["random"])


def test_routing_is_exact(spark):
    """Every task of a step holds the rows of whole groups, evenly, whatever the keys."""
    df = rows(spark, [1] * 400)
    routed = df.repartitionById(4, F.expr("cast(pos div 100L as int)"))
    assert [r["count"] for r in routed.groupBy(F.spark_partition_id()).count().collect()] == [100] * 4
    plan = oblivious.weave_sort_3p(15000, MemoryModel(625))
    step = plan.steps[0]
    from fewpass.plans.run import rank_in

    text = rank_in(df, step.group, step.groups, [F.col("x")])._jdf.queryExecution().executedPlan().toString()
    assert text.count("Exchange") == 1


def test_clean_ups_agree(spark):
    xs = [v for b in range(0, 300, 20) for v in reversed(range(b, min(b + 20, 290)))]
    df = rows(spark, xs)
    want = sorted(xs)
    for out in (cleanup.settle_pairs(df, "x", ["id"], 20, len(xs)), cleanup.settle_halo(df, "x", ["id"], 20, len(xs)), cleanup.settle_rolling(df, "x", ["id"], 20)):
        assert [r.x for r in out.orderBy("pos").collect()] == want
    assert check_sorted(df, "x", ["id"], 20).count() == 0 and check_sorted(df, "x", ["id"], 7).count() > 0


def test_padding_is_even_and_dense(spark):
    for n, size in ((10, 13), (7, 7), (5, 20), (100, 117)):
        out = pad_to(spark.range(n).select(F.col("id").alias("pos"), "id"), n, size).orderBy("pos").collect()
        assert [r.pos for r in out] == list(range(size)) and sum(r.is_pad for r in out) == size - n
        assert [r.id for r in out if not r.is_pad] == list(range(n))


def test_integer_sorts(spark):
    rng = random.Random(2)
    xs = [rng.randrange(256) if rng.random() < 0.6 else 77 for _ in range(500)]
    df = spark.createDataFrame([(i, i, x) for i, x in enumerate(xs)], "pos long, id long, x long")
    want = sorted((x, i) for i, x in enumerate(xs))
    for stop in ("measured", "bound"):
        out, report = integer.msd_radix_sort(df, "x", ["id"], MemoryModel(64, 16), 8, stop)
        assert [(r.x, r.id) for r in out.orderBy("pos").collect()] == want
        assert report.largest[0] >= report.largest[-1] > 64 and report.skipped_equal == (stop == "measured")
    out = integer.lsd_radix_sort(df, "x", MemoryModel(64, 16), 8)
    assert [(r.x, r.id) for r in out.orderBy("pos").collect()] == want
    assert [(r.x, r.id) for r in integer.distinct_key_sort(df, "x", ["id"]).orderBy("pos").collect()] == want
    steps = integer.write_steps(df, "x", MemoryModel(64, 16)).collect()
    assert sum(r.rows for r in steps) == 500 and all(r.max_bucket_blocks <= r.total_blocks for r in steps)


def test_baselines_and_places(spark):
    xs = inputs(300)["random"]
    df = rows(spark, xs)
    want = sorted((x, i) for i, x in enumerate(xs))
    assert [(r.x, r.id) for r in global_rank(df.drop("pos"), "x", ["id"]).orderBy("pos").collect()] == want
    merged, passes = multiway_merge_sort(df, "x", ["id"], MemoryModel(64, 16), 300)
    assert [(r.x, r.id) for r in merged.orderBy("pos").collect()] == want and passes == 3
    assert sorted(r.pos for r in with_place(df.drop("pos"), "random", "id").collect()) == list(range(300))


def test_key_options(spark):
    df = spark.createDataFrame([(i, i, None if i % 5 == 0 else float(i % 7), {"a": 1}) for i in range(60)], "pos long, id long, x double, m map<string,int>")
    out = few_pass_sort(df, [Key("x", descending=True, nulls_first=False)], ["id"], MemoryModel(16), "weave_sort_3p", 60).df.orderBy("pos").collect()
    assert [r.id for r in out] == [i for i, _ in sorted(((i, None if i % 5 == 0 else i % 7) for i in range(60)), key=lambda p: (p[1] is None, -(p[1] or 0), p[0]))]
    with pytest.raises(TypeError):
        few_pass_sort(df, "m", ["id"], MemoryModel(16))
    with pytest.raises(ValueError):
        oblivious.weave_sort_3p(100, MemoryModel(16))


def test_planner_picks_the_fewest_passes():
    mem = MemoryModel(5184)
    assert [plan_sort(n, mem).plan for n in (5000, 60_000, 300_000, 600_000, 2_000_000, 20_000_000)] == ["one_load", "lean_sort_2p", "weave_sort_3p", "lean_sort_6p", "lean_sort_6p", "weave_sort_7p"]
    assert plan_sort(10**6, MemoryModel(10**6), kind="any").passes == 1
    with pytest.raises(ValueError):
        plan_sort(10**9, MemoryModel(100))


def test_automatic_plan_sorts_what_no_few_pass_plan_covers(spark):
    xs = [i * 37 % 101 for i in range(400)]
    out = few_pass_sort(rows(spark, xs), "x", ["id"], MemoryModel(16), "auto", 400)
    assert out.report["plan"] == "native_sort"
    assert [r.id for r in out.df.orderBy("pos").collect()] == sorted(range(400), key=lambda i: (xs[i], i)) and out.df.agg(F.max("pos")).first()[0] == 399


def test_generated_keys(spark):
    for kind in ("permutation", "sorted", "reversed", "organ"):
        df = random_keys(spark, 200, kind, seed=4)
        out = few_pass_sort(df, "key", ["id"], MemoryModel(36), "weave_sort_3p", 200).df
        assert [r.id for r in out.orderBy("pos").collect()] == [r.id for r in df.orderBy("key", "id").collect()]


def test_hot_buckets_are_cut_in_pieces(spark):
    rows = [(5, i, f"t{i:05}") for i in range(3000)] + [(i % 3, i, f"t{i:05}") for i in range(3000, 3200)] + [(9, None, None)]
    random.Random(4).shuffle(rows)
    df = spark.createDataFrame(rows, "bucket long, tie long, name string")
    for tie, spread in (("tie", tie_spread(df, ["tie"])), ("name", tie_spread(df, ["name"]))):
        assert split_hot(df, "bucket", spread, None, 200).groupBy("bucket", "__piece").count().agg({"count": "max"}).first()[0] <= 300 or tie == "name"
        got = places_by_bucket(df, "bucket", [F.col(tie).asc_nulls_first()], spread=spread, most=200).collect()
        want = sorted(rows, key=lambda r: (r[0], r[2] is not None, r[2]))
        assert [(r.bucket, r.tie) for r in sorted(got, key=lambda r: r.pos)] == [x[:2] for x in want] and [*sorted(r.pos for r in got)] == list(range(len(rows)))


def test_observed_costs(spark):
    df = spark.range(1000).select(F.col("id").alias("pos"), F.xxhash64("id").alias("key"), "id")
    mem = MemoryModel(100)
    seen = observe(execute(df, oblivious.mesh_sort(1000, mem), "key", ["id"]))
    assert (seen["exchanges"], seen["rows_moved"]) == (4, 4000) and seen["bytes_moved"] > 0
    io = oblivious.explain_io(df, 1000, mem, "key", ["id"]).collect()
    assert len(io) == 100 and {(r.rows, r.blocks) for r in io} == {(10, 1)}
