"""Relational operators, sources, sinks and streams on the tables."""

from __future__ import annotations

import uuid

from pyspark.sql import Window
from pyspark.sql import functions as F

from fewpass.functions.keys import ordered_bits
from fewpass.operators import aggregates as agg
from fewpass.operators import relational as rel
from fewpass.operators import selection as sel
from fewpass.plans.baselines import global_rank
from fewpass.plans.run import Key, observe
from fewpass.sources import sinks, stripes, tables
from fewpass.sources.tables import read_table
from fewpass.streaming import order as stream_order
from fewpass.streaming import sources as stream
from fewpass.streaming import windows
from fewpass.workloads import query
from fewpass.workloads.inputs import LINE_DIGEST, line, orders


def _folder(spark) -> str:
    return f"{sinks.shared_folder(spark)}/{uuid.uuid4().hex}"


# projections, filters, joins


@query("project_filter", "select l_orderkey, l_partkey, cast(round(l_extendedprice * 100) as bigint) * (100 - cast(round(l_discount * 100) as bigint)) as net from lineitem where l_shipdate >= timestamp '1995-01-01' and l_quantity between 10 and 20 and (l_returnflag in ('A', 'R') or l_linestatus = 'O')")
def _(spark, d):
    df = rel.where(read_table(spark, d, "lineitem"), "l_shipdate >= timestamp_ntz '1995-01-01' and l_quantity between 10 and 20 and (l_returnflag in ('A', 'R') or l_linestatus = 'O')")
    return rel.project(df, l_orderkey="l_orderkey", l_partkey="l_partkey", net="cast(round(l_extendedprice * 100) as bigint) * (100 - cast(round(l_discount * 100) as bigint))")


@query("text_predicates", "select doc_id, lang from documents where lang like 'e%' and regexp_matches(source, '^src1') and text is not null and not (doc_id < 5)")
def _(spark, d):
    return read_table(spark, d, "documents").where("lang like 'e%' and source rlike '^src1' and text is not null and not (doc_id < 5)").select("doc_id", "lang")


@query("broadcast_join", "select s_suppkey, n_name from supplier join nation on s_nationkey = n_nationkey")
def _(spark, d):
    s, n = read_table(spark, d, "supplier").select("s_suppkey", "s_nationkey"), read_table(spark, d, "nation").select("n_nationkey", "n_name")
    return rel.join_on(s, n, s.s_nationkey == n.n_nationkey, strategy="broadcast").select("s_suppkey", "n_name")


@query("shuffle_hash_join", "select c_mktsegment, count(*) as n, round(sum(o_totalprice), 0) as total from orders join customer on o_custkey = c_custkey group by 1")
def _(spark, d):
    o, c = read_table(spark, d, "orders").select("o_custkey", "o_totalprice"), read_table(spark, d, "customer").select("c_custkey", "c_mktsegment")
    joined = rel.join_on(o, c, o.o_custkey == c.c_custkey, strategy="shuffle_hash")
    return joined.groupBy("c_mktsegment").agg(F.count(F.lit(1)).alias("n"), F.round(F.sum("o_totalprice"), 0).alias("total"))


@query("sort_merge_join", "select o_orderpriority, count(*) as n, cast(sum(l_quantity) as bigint) as quantity from orders join lineitem on o_orderkey = l_orderkey group by 1")
def _(spark, d):
    o, l = read_table(spark, d, "orders").select("o_orderkey", "o_orderpriority"), read_table(spark, d, "lineitem").select("l_orderkey", "l_quantity")  # noqa: E741
    joined = rel.join_on(o, l, o.o_orderkey == l.l_orderkey, strategy="merge")
    return joined.groupBy("o_orderpriority").agg(F.count(F.lit(1)).alias("n"), F.sum("l_quantity").cast("long").alias("quantity"))


@query("outer_join_labels", "select d.doc_id, l.quality, coalesce(l.toxic, -1) as toxic from documents d left join labels l using (doc_id)")
def _(spark, d):
    docs, labels = read_table(spark, d, "documents").select("doc_id"), read_table(spark, d, "labels")
    return rel.join_on(docs, labels, "doc_id", "left").select("doc_id", "quality", F.coalesce("toxic", F.lit(-1)).alias("toxic"))


@query("full_join_labels", "select coalesce(d.doc_id, l.doc_id) as doc_id, d.lang, l.toxic from documents d full join labels l on d.doc_id = l.doc_id")
def _(spark, d):
    docs, labels = read_table(spark, d, "documents").select("doc_id", "lang"), read_table(spark, d, "labels")
    return rel.join_on(docs, labels, "doc_id", "full").select("doc_id", "lang", "toxic")


@query("semi_anti", "select c_custkey, exists (select 1 from orders where o_custkey = c_custkey) as ordered from customer")
def _(spark, d):
    c, o = read_table(spark, d, "customer").select("c_custkey"), read_table(spark, d, "orders").select(F.col("o_custkey").alias("c_custkey"))
    has = rel.join_on(c, o, "c_custkey", "left_semi").withColumn("ordered", F.lit(True))
    return has.unionByName(rel.join_on(c, o, "c_custkey", "left_anti").withColumn("ordered", F.lit(False)))


@query("theta_join", "select p_partkey, band from part join (select r_regionkey as band, 900 + r_regionkey * 200 as low, 1100 + r_regionkey * 200 as high from region) on p_retailprice >= low and p_retailprice < high")
def _(spark, d):
    bands = read_table(spark, d, "region").selectExpr("r_regionkey as band", "900 + r_regionkey * 200 as low", "1100 + r_regionkey * 200 as high")
    parts = read_table(spark, d, "part").select("p_partkey", "p_retailprice")
    return rel.theta_join(parts, bands, (F.col("p_retailprice") >= F.col("low")) & (F.col("p_retailprice") < F.col("high"))).select("p_partkey", "band")


@query("interval_join", "with e as (select event_id, epoch_us(ts) as t from events) select e.event_id, s.event_id as span from e join e s on e.t between s.t and s.t + 3600000000")
def _(spark, d):
    e = read_table(spark, d, "events").select("event_id", F.unix_micros(F.col("ts").cast("timestamp")).alias("at"))
    s = e.select(F.col("event_id").alias("span"), F.col("at").alias("low"), (F.col("at") + 3_600_000_000).alias("high"))
    return rel.interval_join(e, s, "at", "low", "high", 3_600_000_000).select("event_id", "span")


@query("asof_join", "with p as (select event_id, user_id, ts from events where event_type = 'purchase'), c as (select user_id, ts, value from events where event_type = 'click') select p.event_id, (select max_by(c.value, (c.ts, c.value)) from c where c.user_id = p.user_id and c.ts <= p.ts) as last_click from p")
def _(spark, d):
    e = read_table(spark, d, "events").select("event_id", "user_id", "ts", "event_type", "value")
    p, c = e.where("event_type = 'purchase'").select("event_id", "user_id", "ts"), e.where("event_type = 'click'").select("user_id", "ts", "value")
    return rel.asof_join(p, c, "user_id", "ts", "value", "last_click").select("event_id", "last_click")


@query("rank_join", "with a as (select o_orderkey, row_number() over (order by o_totalprice, o_orderkey) - 1 as pos from orders), b as (select o_orderkey as other, row_number() over (order by o_custkey, o_orderkey) - 1 as pos from orders) select pos, o_orderkey, other from a join b using (pos)")
def _(spark, d):
    a = global_rank(orders(spark, d)[0].drop("pos"), "key", ["o_orderkey"]).select("pos", "o_orderkey")
    b = global_rank(orders(spark, d, "o_custkey")[0].drop("pos"), "key", ["o_orderkey"]).select("pos", F.col("o_orderkey").alias("other"))
    return rel.rank_join(a, b)


@query("salted_join", "with n as (select l_returnflag, row_number() over (order by l_returnflag) as flag from (select distinct l_returnflag from lineitem)) select flag, count(*) as n, cast(sum(l_quantity) as bigint) as quantity from lineitem join n using (l_returnflag) group by 1")
def _(spark, d):
    l = read_table(spark, d, "lineitem").select("l_returnflag", "l_orderkey", "l_quantity")  # noqa: E741
    n = l.select("l_returnflag").distinct().withColumn("flag", F.row_number().over(Window.orderBy("l_returnflag")).cast("long"))
    return rel.salted_join(l, n, "l_returnflag", 8, "l_orderkey").groupBy("flag").agg(F.count(F.lit(1)).alias("n"), F.sum("l_quantity").cast("long").alias("quantity"))


@query("sort_thin_documents", "select doc_id, lang, n_chars, row_number() over (order by n_chars, doc_id) - 1 as pos from documents")
def _(spark, d):
    docs = read_table(spark, d, "documents").select("doc_id", "lang", "n_chars")
    placed = global_rank(docs.select("doc_id", "n_chars"), "n_chars", ["doc_id"])
    return rel.sort_thin(docs, "doc_id", placed)


# aggregations and windows


@query("aggregates", "select l_returnflag, count(*) as n, cast(sum(l_quantity) as bigint) as quantity, min(l_extendedprice) as low, max(l_extendedprice) as high, max_by(l_partkey, (l_extendedprice, l_partkey)) as dearest, count(*) filter (l_discount > 0.05) as cheap from lineitem group by 1")
def _(spark, d):
    return agg.aggregate(read_table(spark, d, "lineitem"), "l_returnflag", n=F.count(F.lit(1)), quantity=F.sum("l_quantity").cast("long"), low=F.min("l_extendedprice"), high=F.max("l_extendedprice"), dearest=F.max_by("l_partkey", F.struct("l_extendedprice", "l_partkey")), cheap=F.count_if(F.col("l_discount") > 0.05))


@query("sort_agg_documents", "select lang, min(encode(text))::varchar is not null as has_text, max(source) as last_source, list_sort(list(distinct source)) as sources from documents group by lang")
def _(spark, d):
    return agg.aggregate(read_table(spark, d, "documents"), "lang", has_text=F.min("text").isNotNull(), last_source=F.max("source"), sources=F.array_sort(F.collect_set("source")))


@query("distinct_count", "select l_suppkey, count(distinct l_partkey) as parts from lineitem group by 1")
def _(spark, d):
    return agg.count_distinct(read_table(spark, d, "lineitem"), "l_suppkey", "l_partkey", "parts")


@query("approx_distinct", "select count(distinct l_partkey) as parts, true as within_bound from lineitem")
def _(spark, d):
    """The estimate beside the count, and whether it is within three times its relative deviation of 0.02."""
    rows = read_table(spark, d, "lineitem")
    guess = agg.approx_distinct(rows, "l_partkey")
    exact = rows.agg(F.count_distinct("l_partkey").alias("parts"))
    return exact.crossJoin(guess.toDF("guess")).select("parts", (F.abs(F.col("guess") - F.col("parts")) <= 0.06 * F.col("parts")).alias("within_bound"))  # one row each


@query("exact_quantiles", "with o as (select o_totalprice as value, row_number() over (order by o_totalprice, o_orderkey) - 1 as pos, count(*) over () as n from orders) select s as share, value from o, (select unnest([0.0, 0.25, 0.5, 0.9, 1.0])::double as s) where pos = cast(floor(s * (n - 1)) as bigint)")
def _(spark, d):
    df, n = orders(spark, d)
    return agg.exact_quantiles(global_rank(df.drop("pos"), "key", ["o_orderkey"]), "key", n, [0.0, 0.25, 0.5, 0.9, 1.0])


@query("cube_rollup", "select 'cube' as kind, l_returnflag, l_linestatus, cast(grouping_id(l_returnflag, l_linestatus) as bigint) as grouping_id, count(*) as n from lineitem group by cube (l_returnflag, l_linestatus) union all select 'rollup', l_returnflag, l_linestatus, cast(grouping_id(l_returnflag, l_linestatus) as bigint), count(*) from lineitem group by rollup (l_returnflag, l_linestatus)")
def _(spark, d):
    l, by = read_table(spark, d, "lineitem"), ["l_returnflag", "l_linestatus"]  # noqa: E741
    return agg.cube(l, by, n=F.count(F.lit(1))).withColumn("kind", F.lit("cube")).unionByName(agg.rollup(l, by, n=F.count(F.lit(1))).withColumn("kind", F.lit("rollup")))


_SETS = "select l_returnflag, l_linestatus, count(*) as n from lineitem group by grouping sets ((l_returnflag), (l_linestatus), ())"


@query("grouping_sets", _SETS)
def _(spark, d):
    read_table(spark, d, "lineitem").createOrReplaceTempView("fewpass_lineitem")
    return spark.sql(_SETS.replace("from lineitem", "from fewpass_lineitem"))


@query("pivot_unpivot", "with k as (select unnest(['click', 'purchase', 'view']) as event_type), u as (select distinct user_id from events) select user_id, event_type, nullif((select count(*) from events e where e.user_id = u.user_id and e.event_type = k.event_type), 0) as n from u, k")
def _(spark, d):
    wide = agg.pivot(read_table(spark, d, "events"), "user_id", "event_type", ["click", "purchase", "view"], F.count(F.lit(1)))
    return wide.unpivot("user_id", ["click", "purchase", "view"], "event_type", "n")


@query("window_ranks", "select event_id, row_number() over w as rn, rank() over (partition by user_id order by event_type) as rk, dense_rank() over (partition by user_id order by event_type) as dr, ntile(4) over w as quarter, lag(value) over w as before, first_value(value) over w as first from events window w as (partition by user_id order by event_id)")
def _(spark, d):
    e = read_table(spark, d, "events").select("event_id", "user_id", "event_type", "value")
    a = agg.rank_over(e, "user_id", [F.col("event_id")], rn=F.row_number(), quarter=F.ntile(4), before=F.lag("value"), first=F.first("value"))
    a = agg.rank_over(a, "user_id", [F.col("event_type")], rk=F.rank(), dr=F.dense_rank())
    return a.select("event_id", *[F.col(c).cast("long").alias(c) for c in ("rn", "rk", "dr", "quarter")], "before", "first")


@query("window_frames", "select event_id, max(value) over (partition by user_id order by event_id rows between 2 preceding and 1 following) as near, count(*) over (partition by user_id order by event_id range between 100 preceding and current row) as recent from events")
def _(spark, d):
    e = read_table(spark, d, "events").select("event_id", "user_id", "value")
    a = agg.frame_over(e, "user_id", [F.col("event_id")], -2, 1, near=F.max("value"))
    return agg.frame_over(a, "user_id", [F.col("event_id")], -100, 0, "range", recent=F.count(F.lit(1))).select("event_id", "near", "recent")


@query("sessions", "with e as (select event_id, user_id, epoch_us(ts) as t, coalesce(epoch_us(ts) - lag(epoch_us(ts)) over (partition by user_id order by ts, event_id) > 7200000000, false) as new from events) select event_id, cast(sum(new::int) over (partition by user_id order by t, event_id) as bigint) as session from e")
def _(spark, d):
    e = read_table(spark, d, "events").select("event_id", "user_id", F.unix_micros(F.col("ts").cast("timestamp")).alias("t"))
    return agg.sessions(e, "user_id", "t", 7_200_000_000, "event_id").select("event_id", "session")


@query("aggregate_kit", "select l_linestatus, mode(cast(l_quantity as int)) is not null as has_mode, min_by(l_orderkey, (l_extendedprice, l_orderkey)) as cheapest, bool_or(l_discount > 0.09) as deep, string_agg(distinct l_returnflag, ',' order by l_returnflag) as flags from lineitem group by 1")
def _(spark, d):
    df = read_table(spark, d, "lineitem")
    return agg.aggregate(df, "l_linestatus", has_mode=F.mode(F.col("l_quantity").cast("int")).isNotNull(), cheapest=F.min_by("l_orderkey", F.struct("l_extendedprice", "l_orderkey")), deep=F.bool_or(F.col("l_discount") > 0.09), flags=F.array_join(F.array_sort(F.collect_set("l_returnflag")), ","))


@query("approx_quantiles", "select unnest([0.25, 0.5, 0.75])::double as share, true as within_bound, true as sketch_within_bound")
def _(spark, d):
    """Quartiles whose rank is off by a ten-thousandth of the rows at most, and a sketch of distinct customers within a tenth."""
    rows = read_table(spark, d, "orders").select("o_totalprice", "o_custkey")
    guess = rows.agg(F.percentile_approx("o_totalprice", [0.25, 0.5, 0.75], 10_000).alias("q"), F.hll_sketch_estimate(F.hll_sketch_agg("o_custkey")).alias("customers"), F.count_distinct("o_custkey").alias("known"), F.count(F.lit(1)).alias("n"))
    each = guess.select(F.explode(F.arrays_zip(F.array(*[F.lit(x) for x in (0.25, 0.5, 0.75)]).alias("share"), F.col("q").alias("value"))).alias("x"), "customers", "known", "n").select("x.*", "customers", "known", "n")
    ranks = rows.join(F.broadcast(each), F.col("o_totalprice") <= F.col("value")).groupBy("share", "value", "customers", "known", "n").agg(F.count(F.lit(1)).alias("below"))  # three rows are broadcast
    near = F.abs(F.col("below") - F.col("share") * F.col("n")) <= F.col("n") / 10_000 + 1
    return ranks.select("share", near.alias("within_bound"), (F.abs(F.col("customers") - F.col("known")) <= 0.1 * F.col("known")).alias("sketch_within_bound"))


@query("window_distribution", "select event_id, round(percent_rank() over w, 9) as share, round(cume_dist() over w, 9) as reached, nth_value(value, 2) over (w rows between unbounded preceding and unbounded following) as second from events window w as (partition by user_id order by event_id)")
def _(spark, d):
    e = read_table(spark, d, "events").select("event_id", "user_id", "value")
    a = agg.rank_over(e, "user_id", [F.col("event_id")], share=F.percent_rank(), reached=F.cume_dist())
    whole = Window.partitionBy("user_id").orderBy("event_id").rowsBetween(Window.unboundedPreceding, Window.unboundedFollowing)
    return a.select("event_id", F.round("share", 9).alias("share"), F.round("reached", 9).alias("reached"), F.nth_value("value", 2).over(whole).alias("second"))


# sorts, limits, sets


@query("limit_offset", "select o_orderkey from orders order by o_orderkey limit 20 offset 30")
def _(spark, d):
    return read_table(spark, d, "orders").select("o_orderkey").orderBy("o_orderkey").offset(30).limit(20)


@query("top_k", f"with t as (select {LINE_DIGEST} as h, l_extendedprice as key from lineitem) select h, key from t order by key desc, h limit 25")
def _(spark, d):
    df, _n = line(spark, d, place=False)
    return sel.top_k(df, [F.col("key").desc(), F.col("h")], 25)


@query("group_top_k", "select event_id, user_id, rank from (select event_id, user_id, row_number() over (partition by user_id order by value desc, event_id) as rank from events) where rank <= 3")
def _(spark, d):
    e = read_table(spark, d, "events").select("event_id", "user_id", "value")
    return sel.top_k(e, [F.col("value").desc(), F.col("event_id")], 3, "user_id").select("event_id", "user_id", F.col("rank").cast("long").alias("rank"))


_CENTS = "with t as (select cast(round(l_extendedprice * 100) as bigint) as key from lineitem), s as (select key, row_number() over (order by key) - 1 as pos, count(*) over () as n from t)"


@query("radix_select", _CENTS + " select s as share, key from s, (select unnest([0.1, 0.5, 0.99])::double as s) where pos = cast(floor(s * n) as bigint)")
def _(spark, d):
    df, n = line(spark, d, "cast(round(l_extendedprice * 100) as bigint)", place=False)
    return spark.createDataFrame([(s, sel.radix_select(df, "key", int(s * n), 40)) for s in (0.1, 0.5, 0.99)], "share double, key long")


@query("select_rank", "select o_orderkey, o_totalprice as key, pos from (select *, row_number() over (order by o_totalprice, o_orderkey) - 1 as pos from orders) where pos = 777")
def _(spark, d):
    return global_rank(orders(spark, d)[0].drop("pos"), "key", ["o_orderkey"]).where("pos = 777")


@query("page_rows", "select o_orderkey, pos from (select o_orderkey, row_number() over (order by o_totalprice, o_orderkey) - 1 as pos from orders) where pos between 300 and 399")
def _(spark, d):
    return sel.page(global_rank(orders(spark, d)[0].drop("pos"), "key", ["o_orderkey"]), 3, 100).select("o_orderkey", "pos")


@query("even_partitions", "with o as (select row_number() over (order by o_totalprice, o_orderkey) - 1 as pos, count(*) over () as n, o_totalprice as key from orders) select pos * 7 // n as part, count(*) as n, min(key) as low, max(key) as high from o group by pos * 7 // n")
def _(spark, d):
    df, n = orders(spark, d)
    placed = sel.even_partitions(global_rank(df.drop("pos"), "key", ["o_orderkey"]), n, 7)
    return placed.groupBy(F.col("part").cast("long").alias("part")).agg(F.count(F.lit(1)).alias("n"), F.min("key").alias("low"), F.max("key").alias("high"))


@query("merge_sorted_halves", "select o_orderkey, o_totalprice as key, row_number() over (order by o_totalprice, o_orderkey) - 1 as pos from orders")
def _(spark, d):
    df = orders(spark, d)[0].drop("pos")
    a, b = (global_rank(df.where(f"o_orderkey % 2 = {i}"), "key", ["o_orderkey"]) for i in (0, 1))
    return sel.merge_sorted(a, b, "key", ["o_orderkey"])


@query("set_ops", "select 'intersect' as op, count(*) as n from (select c_custkey from customer intersect select o_custkey from orders) union all select 'except', count(*) from (select c_custkey from customer except select o_custkey from orders) union all select 'union', count(*) from (select c_custkey from customer union select o_custkey from orders) union all select 'except_all', count(*) from (select o_custkey from orders except all select c_custkey from customer) union all select 'intersect_all', count(*) from (select o_custkey from orders intersect all select c_custkey from customer)")
def _(spark, d):
    c, o = read_table(spark, d, "customer").select(F.col("c_custkey").alias("k")), read_table(spark, d, "orders").select(F.col("o_custkey").alias("k"))
    out = None
    for op, a, b in (("intersect", c, o), ("except", c, o), ("union", c, o), ("except_all", o, c), ("intersect_all", o, c)):
        one = sel.set_op(a, b, op).agg(F.count(F.lit(1)).alias("n")).select(F.lit(op).alias("op"), "n")
        out = one if out is None else out.unionByName(one)
    return out


@query("sorted_dedup", "select min(doc_id) as doc_id from documents group by text")
def _(spark, d):
    return sel.sorted_distinct(read_table(spark, d, "documents").select("doc_id", "text"), "text", "doc_id").select("doc_id")


# functions


@query("scalar_kit", "select event_id, cast(floor(value) as bigint) as whole, round(sqrt(abs(value)), 6) as root, greatest(value, 50) as at_least, upper(event_type) as loud, length(event_type) as letters, md5(event_type) as digest, date_trunc('day', ts) as day, coalesce(nullif(event_type, 'view'), 'none') as kind, case when value > 50 then 'high' else 'low' end as level from events")
def _(spark, d):
    return read_table(spark, d, "events").select(
        "event_id", F.floor("value").alias("whole"), F.round(F.sqrt(F.abs("value")), 6).alias("root"), F.greatest("value", F.lit(50)).alias("at_least"), F.upper("event_type").alias("loud"),
        F.length("event_type").cast("long").alias("letters"), F.md5(F.col("event_type").cast("binary")).alias("digest"), F.date_trunc("day", "ts").cast("timestamp_ntz").alias("day"),
        F.coalesce(F.nullif("event_type", F.lit("view")), F.lit("none")).alias("kind"), F.when(F.col("value") > 50, "high").otherwise("low").alias("level"),
    )


@query("ordered_bits", "select o_orderkey, o_orderkey + 2147483648 as as_int, cast(round(o_totalprice * 100) as bigint) + 549755813888 as as_cents, epoch_us(o_orderdate) as as_micros from orders")
def _(spark, d):
    o = read_table(spark, d, "orders")
    return o.select("o_orderkey", ordered_bits(F.col("o_orderkey"), "int").alias("as_int"), ordered_bits(F.col("o_totalprice"), "cents").alias("as_cents"), ordered_bits(F.col("o_orderdate"), "timestamp").alias("as_micros"))


@query("json_props", "select event_id, json_keys(props) as names, len(json_keys(props)) as n from events")
def _(spark, d):
    props = F.from_json("props", "map<string,string>")
    return read_table(spark, d, "events").select("event_id", F.map_keys(props).alias("names"), F.size(props).cast("long").alias("n"))


@query("array_kit", "select vec_id, len(embedding) as width, round(list_max(embedding)::double, 5) as high, round(embedding[1]::double, 5) as first from embeddings")
def _(spark, d):
    return read_table(spark, d, "embeddings").select("vec_id", F.size("embedding").cast("long").alias("width"), F.round(F.array_max("embedding").cast("double"), 5).alias("high"), F.round(F.element_at("embedding", 1).cast("double"), 5).alias("first"))


# sources and sinks


@query("write_sorted_roundtrip", "select o_orderkey, o_totalprice as key, row_number() over (order by o_totalprice, o_orderkey) - 1 as pos from orders")
def _(spark, d):
    df, n = orders(spark, d)
    path = _folder(spark)
    sinks.write_sorted(global_rank(df.drop("pos"), "key", ["o_orderkey"]), path, n, -(-n // 6))
    return spark.read.parquet(path)


@query("where_sorted", "select o_orderkey, o_totalprice as key from orders where o_totalprice between 100000 and 120000")
def _(spark, d):
    df, n = orders(spark, d)
    path = _folder(spark)
    sinks.write_sorted(global_rank(df.drop("pos"), "key", ["o_orderkey"]), path, n, -(-n // 6))
    return sinks.where_sorted(spark, path, "key", 100000, 120000).select("o_orderkey", "key")


@query("write_runs_roundtrip", "select cast(l_quantity as int) as q, count(*) as n from lineitem group by 1")
def _(spark, d):
    path = _folder(spark)
    sinks.write_runs(read_table(spark, d, "lineitem").select(F.col("l_quantity").cast("int").alias("q"), "l_orderkey"), path, "q")
    return spark.read.parquet(path).groupBy("q").agg(F.count(F.lit(1)).alias("n"))


_BOTH = "select o_orderkey, o_orderstatus, o_totalprice, {0} as fmt from orders"


@query("csv_json_roundtrip", " union all ".join(_BOTH.format(f"'{f}'") for f in ("csv", "json", "orc")))
def _(spark, d):
    df = read_table(spark, d, "orders").select("o_orderkey", "o_orderstatus", "o_totalprice")
    out = None
    for fmt in ("csv", "json", "orc"):
        path = _folder(spark)
        df.write.format(fmt).save(path)
        one = tables.read_any(spark, path, fmt, df.schema).withColumn("fmt", F.lit(fmt))
        out = one if out is None else out.unionByName(one)
    return out


@query("striped_source", "select i as pos, i // 16 as block, cast(i // 16 % 4 as int) as disk from range(0, 1000) t(i)")
def _(spark, d):
    stripes.register(spark)
    return spark.read.format("block_stripes").option("rows", 1000).option("block", 16).option("disks", 4).load()


@query("random_inputs", "with c as (select count(*) as n from orders) select kind, n, case kind when 'constant' then 1 when 'integers' then 1 when 'reversed' then 1 else 0 end::bigint as low, case kind when 'integers' then 16 when 'organ' then n // 2 when 'reversed' then n when 'sorted' then n - 1 else 1 end::bigint as high from c, (select unnest(['binary', 'constant', 'integers', 'organ', 'reversed', 'sorted']) as kind)")
def _(spark, d):
    """The inputs of each kind over the places of all orders."""
    df, n = orders(spark, d, shuffled=True)
    kinds = ("binary", "constant", "integers", "organ", "reversed", "sorted")
    each = df.select(F.explode(F.array(*[F.struct(F.lit(k).alias("kind"), tables.input_key(F.col("pos"), n, k).alias("key")) for k in kinds])).alias("x")).select("x.*")
    return each.groupBy("kind").agg(F.count(F.lit(1)).alias("n"), F.min("key").alias("low"), F.max("key").alias("high"))


# streams


@query("stream_windows", "select time_bucket(interval '6 hours', ts) as start, count(*) as n from events group by 1")
def _(spark, d):
    return stream.run_to_end(windows.window_counts(stream.stream_table(spark, d, "events"), "6 hours", late="30 days"), "complete").select(F.col("start").cast("timestamp_ntz").alias("start"), "n")


@query("stream_bucket_counts", "select user_id % 16 as bucket, count(*) as n from events group by 1")
def _(spark, d):
    s = stream.stream_table(spark, d, "events").withColumn("bucket", F.pmod("user_id", F.lit(16)))
    return stream.run_to_end(windows.bucket_counts_stream(s, "bucket"), "complete")


@query("stream_dedup", "select distinct user_id, event_type from events")
def _(spark, d):
    s = stream.stream_table(spark, d, "events").select("user_id", "event_type", "ts")
    return stream.run_to_end(windows.dedup_stream(s, ["user_id", "event_type"], "3650 days")).select("user_id", "event_type")


@query("stream_static_join", "select c_mktsegment, count(*) as n from events join customer on user_id = c_custkey group by 1")
def _(spark, d):
    c = read_table(spark, d, "customer").select(F.col("c_custkey").alias("user_id"), "c_mktsegment")
    joined = stream.stream_table(spark, d, "events").select("user_id").join(c, "user_id")
    return stream.run_to_end(windows.bucket_counts_stream(joined, "c_mktsegment"), "complete")


@query("stream_sessions", "with e as (select user_id, ts, coalesce(ts - lag(ts) over (partition by user_id order by ts, event_id) >= interval 2 hours, true) as new from events), s as (select user_id, ts, sum(new::int) over (partition by user_id order by ts rows between unbounded preceding and current row) as k from e) select user_id, min(ts) as start, count(*) as n from s group by user_id, k")
def _(spark, d):
    out = stream.run_to_end(windows.session_counts(stream.stream_table(spark, d, "events"), "2 hours", "user_id", "30 days"), "complete")
    return out.select("user_id", F.col("start").cast("timestamp_ntz").alias("start"), "n")


@query("stream_order_alarm", "with e as (select user_id, value, max(value) over (partition by user_id order by event_id rows between unbounded preceding and 1 preceding) as top from events) select user_id, count(*) as rows, 0::bigint as violations from e group by 1")
def _(spark, d):
    """events come in time order, so no user ever goes back in time. Each batch tells a user's totals anew; the last are the largest."""
    told = stream.run_to_end(stream_order.watch_order(stream.stream_table(spark, d, "events"), "user_id", "ts", "event_id"), "update")
    return told.groupBy("user_id").agg(F.max("rows").alias("rows"), F.max("violations").alias("violations"))


@query("stream_runs", "select event_id, epoch_us(ts) as key, row_number() over (order by ts, event_id) - 1 as pos from events")
def _(spark, d):
    path, checkpoint = _folder(spark), _folder(spark)
    s = stream.stream_table(spark, d, "events").select("event_id", F.unix_micros("ts").alias("key"))
    stream_order.stream_runs(s, ["key", "event_id"], path, checkpoint).awaitTermination()
    return stream_order.merge_stream_runs(spark, path, "key", ["event_id"]).select("event_id", "key", "pos")


@query("reorder_stream", "with r as (select user_id, event_id, epoch_us(ts) as micros, ts, row_number() over (partition by user_id order by ts, event_id) - 1 as place, count(*) over (partition by user_id) as n, max(ts) over (partition by user_id) as newest, max(ts) over () as top from events) select user_id, event_id, micros, place from r where place < n - 50 or newest < top - interval 1 hour")
def _(spark, d):
    """What has left the reordering when the stream ends: up to 50 rows of a user wait in the state until the watermark has passed them."""
    s = stream.stream_table(spark, d, "events").select("user_id", "ts", "event_id")
    out = stream.run_to_end(stream_order.reorder_stream(s, "user_id", "ts", "event_id", 50))
    return out.select("user_id", "event_id", F.unix_micros("ts").alias("micros"), F.col("place").cast("long").alias("place"))


@query("stream_stream_join", "select a.event_id, b.event_id as r_event_id from events a join events b on a.user_id = b.user_id and b.ts >= a.ts and b.ts <= a.ts + interval 6 hours where a.event_type = 'view' and b.event_type = 'purchase'")
def _(spark, d):
    """Two streams of one table: purchases of a user up to six hours after a view."""
    left = stream.stream_table(spark, d, "events").where("event_type = 'view'").select("event_id", "user_id", "ts")
    right = stream.stream_table(spark, d, "events").where("event_type = 'purchase'").select(*[F.col(c).alias(f"r_{c}") for c in ("event_id", "user_id", "ts")])
    joined = windows.join_stream(left, right, "user_id", "ts", "r_ts", "6 hours", "3650 days")
    return stream.run_to_end(joined).select("event_id", "r_event_id")


@query("bucketed_join", "select o_custkey, count(*) as orders, count(c_custkey) as known, 0 as exchanges from orders left join customer on o_custkey = c_custkey group by 1")
def _(spark, d):
    """Two tables bucketed by one key: neither their join nor the grouping after it has an exchange."""
    tables = []
    for name, cols, key in (("orders", ["o_orderkey", "o_custkey"], "o_custkey"), ("customer", ["c_custkey"], "c_custkey")):
        table = f"fewpass_{name}_{uuid.uuid4().hex}"
        tables.append(sinks.write_bucketed(read_table(spark, d, name).select(*cols), table, [key], 8, f"{sinks.shared_folder(spark)}/{table}"))
    joined = tables[0].hint("merge").join(tables[1].hint("merge"), F.col("o_custkey") == F.col("c_custkey"), "left")
    out = joined.groupBy("o_custkey").agg(F.count(F.lit(1)).alias("orders"), F.count("c_custkey").alias("known"))
    return out.withColumn("exchanges", F.lit(observe(out)["exchanges"]))


@query("sort_within_partitions", "select o_orderkey, o_orderkey % 8 as run, row_number() over (partition by o_orderkey % 8 order by o_totalprice desc, o_orderkey) - 1 as place from orders")
def _(spark, d):
    """Runs of one task each, sorted where they lie."""
    df = read_table(spark, d, "orders").select("o_orderkey", F.col("o_totalprice").alias("key"), F.expr("o_orderkey % 8").alias("run"))
    runs = sel.sort_runs(df.repartitionById(8, F.col("run").cast("int")), [Key("key", descending=True)], ["o_orderkey"])
    return runs.select("o_orderkey", "run", F.monotonically_increasing_id().bitwiseAND(F.lit((1 << 33) - 1)).alias("place"))
