"""Every sort method, variant and baseline on the tables; the oracle is a plain window over the whole table."""

from __future__ import annotations

import dataclasses
import math

from pyspark.sql import functions as F

from fewpass.functions.keys import BITS, ordered_bits
from fewpass.functions.udf import settle_block_arrow
from fewpass.plans import baselines, cleanup, columnsort, integer, oblivious, principle
from fewpass.plans.layout import places_by_bucket
from fewpass.plans.model import MemoryModel
from fewpass.plans.planner import few_pass_sort
from fewpass.plans.run import Key, apply_step, execute, sure, with_fallback
from fewpass.sources.tables import read_table
from fewpass.workloads import query
from fewpass.workloads.inputs import LINE_DIGEST, events, line, line_sql, orders, sorted_sql, square_memory, told, told_sql

ORDERS = sorted_sql("orders", "o_orderkey", "o_totalprice")
EVENTS_TS = sorted_sql("events", "event_id", "epoch_us(ts)")
EVENTS_VALUE = sorted_sql("events", "event_id", "value")


@query("mesh_sort_orders", ORDERS)
def _(spark, d):
    df, n = orders(spark, d)
    mem = square_memory("mesh_sort", n)
    return sure(df, oblivious.mesh_sort(n, mem), "key", ["o_orderkey"], mem).df


@query("mesh_lean_orders", told_sql(ORDERS, 2))
def _(spark, d):
    """Columns of a random input, then blocks of M, at the lean form's own capacity."""
    df, n = orders(spark, d, shuffled=True)
    mem = square_memory("mesh_sort_lean", n)
    return told(with_fallback(df, oblivious.mesh_sort_lean(n, mem, strict=True), oblivious.mesh_sort(n, mem), "key", ["o_orderkey"], mem))


@query("weave_3p_orders", ORDERS)
def _(spark, d):
    df, n = orders(spark, d)
    mem = square_memory("weave_sort_3p", n)
    return sure(df, oblivious.weave_sort_3p(n, mem), "key", ["o_orderkey"], mem).df


@query("weave_3p_events_value", EVENTS_VALUE)
def _(spark, d):
    df, n = events(spark, d, "value")
    mem = square_memory("weave_sort_3p", n)
    return sure(df, oblivious.weave_sort_3p(n, mem), "key", ["event_id"], mem).df


@query("mesh_events_value", EVENTS_VALUE)
def _(spark, d):
    df, n = events(spark, d, "value")
    mem = square_memory("mesh_sort", n)
    return sure(df, oblivious.mesh_sort(n, mem), "key", ["event_id"], mem).df


@query("weave_7p_lineitem", line_sql())
def _(spark, d):
    df, n = line(spark, d)
    mem = square_memory("weave_sort_7p", n)
    return sure(df, oblivious.weave_sort_7p(n, mem, block_bound=True), "key", ["h"], mem).df


@query("weave_7p_short_form", line_sql())
def _(spark, d):
    df, n = line(spark, d)
    mem = square_memory("weave_sort_7p", n)
    return sure(df, oblivious.weave_sort_7p(n, mem), "key", ["h"], mem).df


@query("lean_2p_lineitem", told_sql(line_sql(), 2))
def _(spark, d):
    df, n = line(spark, d)
    mem = square_memory("lean_sort_2p", n)
    return told(few_pass_sort(df, "key", ["h"], mem, "lean_sort_2p", n))


@query("lean_3p_lineitem", told_sql(line_sql(), 3))
def _(spark, d):
    df, n = line(spark, d)
    mem = square_memory("lean_sort_3p", n)
    return told(few_pass_sort(df, "key", ["h"], mem, "lean_sort_3p", n))


@query("lean_3p_orders", told_sql(ORDERS, 3))
def _(spark, d):
    df, n = orders(spark, d, shuffled=True)
    mem = square_memory("lean_sort_3p", n)
    return told(few_pass_sort(df, "key", ["o_orderkey"], mem, "lean_sort_3p", n))


@query("lean_6p_lineitem", told_sql(line_sql(), 6))
def _(spark, d):
    df, n = line(spark, d)
    mem = square_memory("lean_sort_6p", n)
    return told(few_pass_sort(df, "key", ["h"], mem, "lean_sort_6p", n))


def _presorted(spark, d, place):
    df, n = events(spark, d, place=place)
    mem = MemoryModel((math.isqrt(n) // 2) ** 2)  # four runs or so: three or more presorted runs break the riffle
    return few_pass_sort(df, "key", ["event_id"], mem, "lean_sort_2p", n)


@query("lean_2p_presorted_fallback", "select * from (" + EVENTS_TS + ") cross join (select true as fell_back)")
def _(spark, d):
    out = _presorted(spark, d, "event_id")
    return out.df.withColumn("fell_back", F.lit(out.report["fell_back"]))


@query("lean_2p_reversed_fallback", "select * from (" + EVENTS_TS + ") cross join (select true as fell_back)")
def _(spark, d):
    out = _presorted(spark, d, "reversed")
    return out.df.withColumn("fell_back", F.lit(out.report["fell_back"]))


@query("lean_2p_randomised_first", told_sql(EVENTS_TS, 2))
def _(spark, d):
    df, n = events(spark, d, shuffled=True)
    return told(few_pass_sort(df, "key", ["event_id"], square_memory("lean_sort_2p", n), "lean_sort_2p", n))


@query("weave_sort_recursive", ORDERS)
def _(spark, d):
    df, n = orders(spark, d)
    return execute(df, oblivious.weave_sort(n, 4, 4, max(64, n // 16)), "key", ["o_orderkey"])


@query("odd_even_merge_sort", ORDERS)
def _(spark, d):
    df, n = orders(spark, d)
    return execute(df, oblivious.odd_even_merge_sort(n, max(64, n // 4)), "key", ["o_orderkey"])


@query("square_way_merge", ORDERS)
def _(spark, d):
    df, n = orders(spark, d)
    return execute(df, oblivious.square_way_merge_sort(n, 3, max(64, n // 9)), "key", ["o_orderkey"])


_MERGE_SQL = """with m as (select {c} as l, count(*) as n from orders), r as (select o_orderkey, o_totalprice as key, o_orderkey // ((m.n + l - 1) // l) as run from orders, m)
select o_orderkey, key, row_number() over (order by key, o_orderkey) - 1 as pos from r"""


@query("weave_merge_step", _MERGE_SQL.format(c=16))
def _(spark, d):
    """Merge sixteen runs that are sorted first."""
    df, n = orders(spark, d)
    runs, q = 16, -(-n // 16)
    formed = places_by_bucket(df.drop("pos").withColumn("run", F.expr(f"o_orderkey div {q}")), "run", [F.col("key"), F.col("o_orderkey")]).drop("run")
    plan = oblivious.weave_merge_plan(n, runs, max(2, math.isqrt(n) // 8))
    if plan.size > n:  # runs keep their length only without pads, so pads go to the last run
        formed = formed.withColumn("pos", F.expr(f"(pos div {q}L) * {plan.size // runs}L + pos % {q}L"))
        holes = spark.range(plan.size).select(F.col("id").alias("pos")).where(f"pos % {plan.size // runs}L >= {q}L or (pos div {plan.size // runs}L) * {q}L + pos % {plan.size // runs}L >= {n}L").withColumn("is_pad", F.lit(1))
        formed = formed.withColumn("is_pad", F.lit(0)).unionByName(holes, allowMissingColumns=True)
    out = formed if plan.size > n else formed.withColumn("is_pad", F.lit(0))
    for step in plan.steps:
        out = apply_step(out, step, [F.col("is_pad"), F.col("key"), F.col("o_orderkey")])
    return out.where("is_pad = 0").select("o_orderkey", "key", "pos")


_TILES_SQL = """with p as (select cast(ceil(pow((select count(*) from orders), 1.0 / 3) - 1e-9) as bigint) as s),
t as (select o_orderkey, o_totalprice as key, row_number() over (partition by o_orderkey // (s * s) order by o_totalprice, o_orderkey) - 1 as k, o_orderkey // (s * s) as tile, s from orders, p)
select o_orderkey, key, tile, case when tile % 2 = 1 then s - 1 - k % s else k % s end as col from t"""


@query("mesh_tiles_step", _TILES_SQL)
def _(spark, d):
    """The first step of the mesh on unpadded places."""
    df, n = orders(spark, d)
    mem = square_memory("mesh_sort", n)
    out = apply_step(df.withColumn("tile", F.expr(f"pos div {mem.M}L")), oblivious.mesh_sort(n, mem).steps[0], [F.col("key"), F.col("o_orderkey")])
    return out.select("o_orderkey", "key", "tile", F.col("col").cast("long").alias("col"))


@query("mesh_columns_step", f"with q as ({_TILES_SQL}), p as (select cast(ceil(pow((select count(*) from orders), 1.0 / 3) - 1e-9) as bigint) as s) select o_orderkey, key, (row_number() over (partition by col order by key, o_orderkey) - 1) * s + col as pos from q, p")
def _(spark, d):
    df, n = orders(spark, d)
    mem = square_memory("mesh_sort", n)
    steps = oblivious.mesh_sort(n, mem).steps
    order = [F.col("key"), F.col("o_orderkey")]
    return apply_step(apply_step(df, steps[0], order), steps[1], order).select("o_orderkey", "key", F.col("pos").cast("long").alias("pos"))


@query("explain_io", f"select tile, col, count(*) as rows, (count(*) + any_value(s) - 1) // any_value(s) as blocks from (select q.*, s from ({_TILES_SQL}) q, (select cast(ceil(pow((select count(*) from orders), 1.0 / 3) - 1e-9) as bigint) as s)) group by tile, col")
def _(spark, d):
    """What the tile step writes to every column: one block of the root of M rows from each full tile."""
    df, n = orders(spark, d)
    return oblivious.explain_io(df, n, square_memory("mesh_sort", n), "key", ["o_orderkey"])


_TURNS_SQL = f"""with p as (select cast(ceil(pow((select count(*) from orders), 1.0 / 3) - 1e-9) as bigint) as s, (select count(*) from orders) as n),
r as (select o_orderkey, row_number() over (order by o_totalprice, o_orderkey) - 1 as rank from orders),
t as (select o_orderkey, o_totalprice as key, row_number() over (partition by o_orderkey // (s * s) order by o_totalprice, o_orderkey) - 1 as k, o_orderkey // (s * s) as tile, s, n from orders, p),
a as (select unnest([true, false]) as turns), c as (select turns, o_orderkey, key, s, n, case when turns and tile % 2 = 1 then s - 1 - k % s else k % s end as col from t, a),
w as (select turns, o_orderkey, n, row_number() over (partition by turns, col order by key, o_orderkey) - 1 as line from c),
g as (select turns, line, min(rank) as low, max(rank) as high, any_value(n) as n from w join r using (o_orderkey) group by all), l as (select unnest(range(0, 20)) as step)
select turns, step, count(*) filter (low < step * n // 20 and high >= step * n // 20) as dirty from g, l group by all"""


@query("mesh_turns", _TURNS_SQL)
def _(spark, d):
    """Rows of the mesh that hold both zeros and ones after the column step, with and without the change of direction."""
    df, n = orders(spark, d)
    mem = square_memory("mesh_sort", n)
    ranks = baselines.global_rank(df.drop("pos"), "key", ["o_orderkey"], out="rank").select(F.col("o_orderkey").alias("id"), "rank")
    out, order = None, [F.col("key"), F.col("o_orderkey")]
    for turns in (True, False):
        steps = oblivious.mesh_sort(n, mem, alternate=turns).steps
        rows = apply_step(apply_step(df, steps[0], order), steps[1], order).withColumnRenamed("o_orderkey", "id")
        dirty = principle.dirty_profile(rows, f"pos div {mem.side}", ranks, [i * n // 20 for i in range(20)])
        dirty = dirty.select(F.lit(turns).alias("turns"), F.expr(f"(threshold * 20 + {n - 1}) div {n}").alias("step"), "dirty")
        out = dirty if out is None else out.unionByName(dirty)
    return out


@query("mesh_without_turns", ORDERS)
def _(spark, d):
    """The mesh without the change of direction, whose clean-up may fail: checked, with the three-pass weave behind it."""
    df, n = orders(spark, d)
    mem = square_memory("mesh_sort", n)
    plan = oblivious.mesh_sort(n, mem, alternate=False)
    return with_fallback(df, dataclasses.replace(plan, check=mem.side), oblivious.weave_sort_3p(n, mem), "key", ["o_orderkey"], mem).df


# clean-ups: rows moved by at most d places and put back

_NEAR_SQL = EVENTS_TS


def _nearly_sorted(spark, d):
    """events, sorted by time, reversed inside blocks of 50 places: nobody is more than 49 places away."""
    df, n = events(spark, d)
    return df.withColumn("pos", F.expr(f"(pos div 50) * 50 + (least(50L, {n}L - (pos div 50) * 50) - 1 - pos % 50)")), n


@query("settle_pairs", _NEAR_SQL)
def _(spark, d):
    df, n = _nearly_sorted(spark, d)
    return cleanup.settle_pairs(df, "key", ["event_id"], 50, n)


@query("settle_halo", _NEAR_SQL)
def _(spark, d):
    df, n = _nearly_sorted(spark, d)
    return cleanup.settle_halo(df, "key", ["event_id"], 50, n)


@query("settle_rolling", "with e as (select event_id, epoch_us(ts) as key, event_id // 2500 as g from events) select event_id, key, g, row_number() over (partition by g order by key, event_id) - 1 as pos from e")
def _(spark, d):
    df, _n = _nearly_sorted(spark, d)
    grouped = df.withColumn("g", F.expr("event_id div 2500")).withColumn("pos", F.expr("pos - g * 2500"))
    return cleanup.settle_rolling(grouped, "key", ["event_id"], 50, "g")


@query("arrow_settle", _NEAR_SQL)
def _(spark, d):
    df, _n = _nearly_sorted(spark, d)
    return settle_block_arrow(df, "key", "event_id", 50)


# integers

_LINE_INT = "with t as (select {h} as h, {key} as key from lineitem) select h, key, row_number() over (order by key, h) - 1 as pos from t"


def _radix(spark, d, key, bits, stop="measured"):
    df, _n = line(spark, d, key, place=False)
    return integer.msd_radix_sort(df.withColumn("key", F.col("key").cast("long")), "key", ["h"], MemoryModel(256), bits, stop)[0]


@query("radix_partkey", _LINE_INT.format(h=LINE_DIGEST, key="l_partkey"))
def _(spark, d):
    return _radix(spark, d, "l_partkey", 24)


@query("radix_partkey_bound", _LINE_INT.format(h=LINE_DIGEST, key="l_partkey"))
def _(spark, d):
    return _radix(spark, d, "l_partkey", 24, "bound")


@query("radix_price_cents", _LINE_INT.format(h=LINE_DIGEST, key="cast(round(l_extendedprice * 100) as bigint)"))
def _(spark, d):
    return _radix(spark, d, "round(l_extendedprice * 100)", 40)


@query("radix_ts", EVENTS_TS)
def _(spark, d):
    df, _n = events(spark, d)
    return integer.msd_radix_sort(df.drop("pos"), "key", ["event_id"], MemoryModel(400, 20), BITS["timestamp"])[0]


@query("radix_strings_url", "select page_id, url, row_number() over (order by encode(url), page_id) - 1 as pos from pages")
def _(spark, d):
    """Strings by their leading bytes; ties inside a bucket are settled by the whole string."""
    df = read_table(spark, d, "pages").select("page_id", "url").withColumn("lead", ordered_bits(F.col("url"), "string"))
    return integer.msd_radix_sort(df, "lead", ["url", "page_id"], MemoryModel(100), BITS["string"])[0].select("page_id", "url", "pos")


@query("radix_skewed", "select event_id, event_type, row_number() over (order by event_type, event_id) - 1 as pos from events")
def _(spark, d):
    """Five values: buckets outgrow the memory, but hold one key each and need no further split."""
    df = read_table(spark, d, "events").select("event_id", "event_type").withColumn("lead", ordered_bits(F.col("event_type"), "string"))
    return integer.msd_radix_sort(df, "lead", ["event_type", "event_id"], MemoryModel(400, 20), BITS["string"])[0].select("event_id", "event_type", "pos")


@query("hash32_customers", "with t as (select c_custkey, md5(cast(c_custkey as varchar)) as h from customer) select c_custkey, substr(h, 1, 8) as digits, row_number() over (order by substr(h, 1, 8), c_custkey) - 1 as pos from t")
def _(spark, d):
    """Identity-number-like 32-bit keys."""
    df = read_table(spark, d, "customer").select("c_custkey", F.md5(F.col("c_custkey").cast("string").cast("binary")).alias("h"))
    df = df.withColumn("key", ordered_bits(F.col("h"), "hash32")).withColumn("digits", F.substring("h", 1, 8))
    return integer.msd_radix_sort(df, "key", ["c_custkey"], MemoryModel(64), 32)[0].select("c_custkey", "digits", "pos")


_PASS_SQL = f"""with t as (select {LINE_DIGEST} as h, cast(l_quantity as bigint) as b from lineitem), p as (select h, b, row_number() over (order by h) - 1 as pos from t)
select h, b, pos // 2500 as load, row_number() over (partition by pos // 2500, b order by pos) - 1 as slot"""


def _quantity(spark, d):
    df, n = line(spark, d, "cast(l_quantity as bigint)")
    return df.withColumnRenamed("key", "b"), MemoryModel(2500), n


@query("bucket_pass_quantity", _PASS_SQL + ", (row_number() over (partition by pos // 2500, b order by pos) - 1) // 50 as block from p")
def _(spark, d):
    df, mem, _n = _quantity(spark, d)
    out = integer.bucket_pass(df, "b", mem, compact=False)
    return out.select("h", "b", F.col("load").cast("long").alias("load"), "slot", "block")


@query("bucket_compaction", _PASS_SQL + ", row_number() over (order by b, pos // 2500, pos) - 1 as pos_out from p")
def _(spark, d):
    df, mem, _n = _quantity(spark, d)
    return integer.bucket_pass(df, "b", mem).select("h", "b", F.col("load").cast("long").alias("load"), "slot", "pos_out")


@query("bucket_pass_write_steps", f"""with t as (select {LINE_DIGEST} as h, cast(l_quantity as bigint) as b from lineitem), p as (select b, (row_number() over (order by h) - 1) // 2500 as load from t),
c as (select load, b, count(*) as n from p group by all) select load, cast(sum(n) as bigint) as rows, max((n + 49) // 50) as max_bucket_blocks, cast(sum((n + 49) // 50) as bigint) as total_blocks from c group by load""")
def _(spark, d):
    df, mem, _n = _quantity(spark, d)
    return integer.write_steps(df, "b", mem).withColumn("load", F.col("load").cast("long"))


@query("lsd_radix", sorted_sql("orders", "o_orderkey", "o_custkey"))
def _(spark, d):
    df, n = orders(spark, d, "o_custkey")
    mem = MemoryModel(max(256, 1 << (n.bit_length() // 2 * 2)))
    return integer.lsd_radix_sort(df, "key", mem, max(1, int(df.agg(F.max("key")).first()[0]).bit_length()))


@query("one_key", "select event_id, 7::bigint as key, event_id as pos from events")
def _(spark, d):
    """All keys equal: the one bucket is cut into pieces by the tie, so that no task ranks them all."""
    df, n = events(spark, d, "7L")
    return places_by_bucket(df.drop("pos"), "key", [F.col("event_id")], spread=F.col("event_id"), most=max(1, n // 16))


@query("distinct_key_sort", _LINE_INT.format(h=LINE_DIGEST, key="cast(l_quantity as bigint)"))
def _(spark, d):
    df, _n = line(spark, d, "cast(l_quantity as bigint)", place=False)
    return integer.distinct_key_sort(df, "key", ["h"])


# the columnsort family and other baselines


@query("column_sort_orders", ORDERS)
def _(spark, d):
    df, n = orders(spark, d, shuffled=True)
    s = 8
    r = -(-n // s // 16) * 16
    while r * s < n:
        r += 16
    return execute(df, columnsort.column_sort(n, r, s), "key", ["o_orderkey"])


@query("column_sort_3p_orders", ORDERS)
def _(spark, d):
    df, n = orders(spark, d, shuffled=True)
    r = -(-n // 6 // 12) * 12 + 12
    return execute(df, columnsort.column_sort_3p(n, MemoryModel(r)), "key", ["o_orderkey"])


@query("column_sort_lean", told_sql(ORDERS, 2))
def _(spark, d):
    df, n = orders(spark, d, shuffled=True)
    s = 4
    r = -(-n // s // 8) * 8 + 8
    mem = MemoryModel(r, D=1)
    return told(with_fallback(df, columnsort.column_sort_lean(n, r, s), columnsort.column_sort(n, r, s), "key", ["o_orderkey"], mem))


@query("subblock_orders", ORDERS)
def _(spark, d):
    """25 columns of a length that the block step makes enough and the plain form does not."""
    df, n = orders(spark, d)
    r = max(550, -(-n // 25 // 50) * 50)
    while r * 25 < n:
        r += 50
    return execute(df, columnsort.subblock_column_sort(n, r, 25), "key", ["o_orderkey"])


@query("snake_sort", "select page_id, url, row_number() over (order by encode(url), page_id) - 1 as pos from pages")
def _(spark, d):
    raw = read_table(spark, d, "pages").select("page_id", "url")
    n = raw.count()
    side = math.isqrt(n - 1) + 1
    return execute(raw.withColumn("pos", F.col("page_id")), columnsort.snake_sort(n, side, columnsort.snake_rounds(side)), "url", ["page_id"])


@query("multiway_merge", ORDERS)
def _(spark, d):
    df, n = orders(spark, d)
    return baselines.multiway_merge_sort(df, "key", ["o_orderkey"], MemoryModel(625), n)[0].select("o_orderkey", "key", "pos")


@query("native_sort", ORDERS)
def _(spark, d):
    df, _n = orders(spark, d)
    return baselines.global_rank(df.drop("pos"), "key", ["o_orderkey"])


@query("native_order_by", "select o_orderkey, o_totalprice as key from orders")
def _(spark, d):
    df, _n = orders(spark, d)
    return baselines.native_sort(df.drop("pos"), "key", ["o_orderkey"])


@query("global_rank", line_sql())
def _(spark, d):
    df, _n = line(spark, d, place=False)
    return baselines.global_rank(df, "key", ["h"])


# other keys


def _sorted(df, n, keys, tie, plan="weave_sort_3p"):
    mem = square_memory(plan, n)
    return few_pass_sort(df, keys, tie, mem, plan, n).df


@query("documents_by_length", "select doc_id, octet_length(encode(text)) as n_bytes, row_number() over (order by octet_length(encode(text)), doc_id) - 1 as pos from documents")
def _(spark, d):
    df = read_table(spark, d, "documents").select("doc_id", F.octet_length("text").cast("long").alias("n_bytes"), F.col("doc_id").alias("pos"))
    return _sorted(df, df.count(), "n_bytes", ["doc_id"])


@query("documents_by_text", "select doc_id, row_number() over (order by encode(text), doc_id) - 1 as pos from documents")
def _(spark, d):
    df = read_table(spark, d, "documents").select("doc_id", "text", F.col("doc_id").alias("pos"))
    return _sorted(df, df.count(), "text", ["doc_id"]).select("doc_id", "pos")


@query("pages_by_url", "select page_id, url, row_number() over (order by encode(url), page_id) - 1 as pos from pages")
def _(spark, d):
    df = read_table(spark, d, "pages").select("page_id", "url", F.col("page_id").alias("pos"))
    return _sorted(df, df.count(), "url", ["page_id"])


@query("parts_by_name", "select p_partkey, p_name, row_number() over (order by encode(p_name), p_partkey) - 1 as pos from part")
def _(spark, d):
    df = read_table(spark, d, "part").select("p_partkey", "p_name", F.col("p_partkey").alias("pos"))
    return _sorted(df, df.count(), "p_name", ["p_partkey"])


@query("conversations_by_turn", "select conv_id, turn, row_number() over (order by conv_id, turn) - 1 as pos from conversations")
def _(spark, d):
    df = read_table(spark, d, "conversations").select("conv_id", "turn")
    from fewpass.plans.layout import with_place

    placed = with_place(df, "random", F.concat_ws("|", "conv_id", "turn"))
    return _sorted(placed, df.count(), ["conv_id", "turn"], [])


_NORM = "list_reduce(list_prepend(0::double, list_transform(embedding, lambda x: cast(x as double) * cast(x as double))), lambda s, x: s + x)"


@query("embeddings_by_norm", f"select vec_id, label, row_number() over (order by label, round({_NORM}, 6), vec_id) - 1 as pos from embeddings")
def _(spark, d):
    from fewpass.functions.keys import squared_norm

    df = read_table(spark, d, "embeddings").select("vec_id", "label", F.round(squared_norm(F.col("embedding")), 6).alias("norm"), F.col("vec_id").alias("pos"))
    return _sorted(df, df.count(), ["label", "norm"], ["vec_id"]).select("vec_id", "label", "pos")


@query("nulls_descending", "with e as (select event_id, nullif(cast(floor(value / 50) as bigint), 0) as key from events) select event_id, key, row_number() over (order by key desc nulls last, event_id) - 1 as pos from e")
def _(spark, d):
    df, n = events(spark, d, "nullif(cast(floor(value / 50) as bigint), 0L)")
    return _sorted(df, n, [Key("key", descending=True, nulls_first=False)], ["event_id"])


@query("nulls_first", "with e as (select event_id, nullif(cast(floor(value / 50) as bigint), 0) as key from events) select event_id, key, row_number() over (order by key nulls first, event_id) - 1 as pos from e")
def _(spark, d):
    df, n = events(spark, d, "nullif(cast(floor(value / 50) as bigint), 0L)")
    return _sorted(df, n, "key", ["event_id"])


@query("decimal_keys", "select o_orderkey, row_number() over (order by cast(o_totalprice as decimal(12, 2)), o_orderkey) - 1 as pos from orders")
def _(spark, d):
    df, n = orders(spark, d, "cast(o_totalprice as decimal(12, 2))")
    return _sorted(df, n, "key", ["o_orderkey"]).select("o_orderkey", "pos")


@query("double_radix", EVENTS_VALUE)
def _(spark, d):
    """Doubles by their ordered bits (Arrow), then as any other number."""
    df, _n = events(spark, d, "value")
    bits = df.drop("pos").withColumn("bits", ordered_bits(F.col("key"), "double"))
    return integer.msd_radix_sort(bits, "bits", ["event_id"], MemoryModel(400, 20), 63)[0].drop("bits")


@query("auto_plan_orders", ORDERS)
def _(spark, d):
    df, n = orders(spark, d, shuffled=True)
    return few_pass_sort(df, "key", ["o_orderkey"], MemoryModel(1024), "auto", n).df
