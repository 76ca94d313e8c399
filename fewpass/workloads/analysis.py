"""Analysis tools, measures and cost tables: formulas against SQL arithmetic, measurements against independent SQL."""

from __future__ import annotations

import math
import time
import uuid

import pandas as pd
from pyspark.sql import functions as F

from fewpass.functions import sql as sql_functions
from fewpass.functions import udtf
from fewpass.functions.keys import row_digest
from fewpass.functions.udf import inversion_blocks
from fewpass.plans import columnsort, integer, oblivious, principle, trials
from fewpass.plans.baselines import global_rank
from fewpass.plans.layout import with_place
from fewpass.plans.model import (
    CAPACITY, MemoryModel, block_need, bucket_chance, capacity, expected_passes, multiway_passes, optimal_cost, pass_lower_bound,
    radix_passes, radix_size_bound, rank_interval, rank_pmf, rank_tail, shuffle_bound, string_sort_cost,
)
from fewpass.plans.planner import plan_sort
from fewpass.plans.run import PassLedger, apply_step, check_sorted, exchanges_of, execute, observe, order_of, peak_rows, with_fallback
from fewpass.sources.tables import read_table
from fewpass.workloads import query
from fewpass.workloads.inputs import LINE_DIGEST, events, orders, square_memory

ALPHAS = (1.0, 2.0)


def _six(x: float) -> float:
    """Six significant digits."""
    return float(f"{x:.5e}")


def memories(spark, d):
    """(m): what the orders of each day cost, in whole units, taken as the keys that a memory holds."""
    by_day = read_table(spark, d, "orders").groupBy(F.col("o_orderdate").cast("date")).agg(F.greatest(F.sum(F.round("o_totalprice").cast("long")), F.lit(256)).alias("m"))
    return by_day.select("m").distinct()


def squares(spark, d):
    """(m): the largest square memories inside those of `memories`."""
    side = F.floor(F.sqrt("m")).cast("long")
    return memories(spark, d).select((side * side).alias("m")).distinct()


def told_of(settings, rows, schema: str):
    """What a pure function gives for each memory, computed where the memories are."""
    names = [c.split()[0] for c in schema.split(", ")]

    def run(frames):
        for f in frames:
            yield pd.DataFrame([r for m in f["m"].tolist() for r in rows(m)], columns=names)

    return settings.mapInPandas(run, schema)


_DAYS = "(select distinct greatest(sum(cast(round(o_totalprice) as bigint)), 256)::double as m from orders group by cast(o_orderdate as date))"
_SQUARES = f"(select distinct pow(floor(sqrt(m)), 2) as m from {_DAYS})"
_SIX = "cast(format('{{:.5e}}', {}) as double)"
_A = "(select unnest([1.0, 2.0])::double as a)"
_CAPS = {
    "mesh_sort": "pow(m, 1.5)", "mesh_sort_lean": "m * sqrt(m / (4 * a * ln(m)))", "weave_sort_3p": "pow(m, 1.5)", "lean_sort_2p": "m * sqrt(m / t)",
    "lean_sort_3p": "pow(m, 1.75) / pow(t, 0.75)", "weave_sort_7p": "m * m", "lean_sort_6p": "m * m / sqrt(t)", "mesh_square": "m * m / 4",
    "column_sort_first": "pow(m, 1.5)", "column_sort_3p": "m * sqrt(m / 2)", "column_sort_lean": "m * sqrt(m / (4 * (a + 2) * ln(m) + 2))",
    "subblock_column_sort": "pow(m, 5.0 / 3) / pow(4, 2.0 / 3)",
}


@query("capacity_table", " union all ".join(f"select '{k}' as plan, cast(m as bigint) as m, a as alpha, {_SIX.format(v)} as keys from (select m, a, (a + 2) * ln(m) + 2 as t from {_DAYS}, {_A})" for k, v in _CAPS.items()))
def _(spark, d):
    return told_of(memories(spark, d), lambda m: [(p, m, a, _six(capacity(p, m, a))) for p in CAPACITY for a in ALPHAS], "plan string, m long, alpha double, keys double")


@query("capacity_sql_function", " union all ".join(f"select '{k}' as plan, cast(m as bigint) as m, a as alpha, {_SIX.format(v)} as keys from (select m, a, (a + 2) * ln(m) + 2 as t from {_DAYS}, {_A})" for k, v in _CAPS.items() if k not in ("mesh_sort_lean", "column_sort_first", "mesh_square")))
def _(spark, d):
    sql_functions.register(spark)
    six = F.pandas_udf(lambda x: x.map(_six), "double")  # ties to even, as the SQL; format_string rounds them up
    plans = spark.createDataFrame([(p, a) for p in CAPACITY if p not in ("mesh_sort_lean", "column_sort_first", "mesh_square") for a in ALPHAS], "plan string, alpha double")
    return memories(spark, d).crossJoin(plans).select("plan", "m", "alpha", F.expr("fewpass_capacity(plan, cast(m as double), alpha)").alias("keys")).withColumn("keys", six("keys"))


_EXPECTED = {
    "mesh_sort": "3", "mesh_sort_lean": "2 + 3 * p", "weave_sort_3p": "3", "lean_sort_2p": "2 + 3 * p", "lean_sort_3p": "3 + case when mode = 'paper' then 4 else 7 end * p",
    "weave_sort_7p": "7", "lean_sort_6p": "6 + 7 * p", "column_sort_3p": "3", "column_sort_lean": "2 + 3 * p", "subblock_column_sort": "4",
}


@query("expected_passes", " union all ".join(f"select '{k}' as plan, cast(m as bigint) as m, a as alpha, mode, round(cast({v} as double), 9) as passes from (select m, a, mode, pow(m, -a) as p from {_DAYS}, {_A}, (select unnest(['paper', 'strict']) as mode))" for k, v in _EXPECTED.items()))
def _(spark, d):
    return told_of(memories(spark, d), lambda m: [(p, m, a, mode, round(expected_passes(p, m, a, mode), 9)) for p in _EXPECTED for a in ALPHAS for mode in ("paper", "strict")], "plan string, m long, alpha double, mode string, passes double")


_BOUND_CASES = [("M^1.5", 1.5, "sqrt", 0.5), ("M^2", 2.0, "sqrt", 0.5), ("M^1.5", 1.5, "cube root", 1 / 3)]
_BOUND_SQL = " union all ".join(
    f"select '{n}' as keys, '{b}' as block, cast(m as bigint) as m, {_SIX.format(f'({x} * ln(m) - {y} * ln(m)) / (ln(m) - {y} * ln(m))')} as limit_passes, {_SIX.format(f'({x} * log2(m) - 1 / ln(2) - {y} * log2(m)) / (log2(pow(m, 1 - {y}) - 1) + 3)')} as finite_passes from {_DAYS}"
    for n, x, b, y in [(a, p, c, "0.5" if q == 0.5 else "(1.0::double / 3)") for a, p, c, q in _BOUND_CASES]
)


@query("pass_lower_bound", _BOUND_SQL)
def _(spark, d):
    rows = lambda m: [(n, b, m, _six(pass_lower_bound(m**x, m, m**y)), _six(pass_lower_bound(m**x, m, m**y, "finite"))) for n, x, b, y in _BOUND_CASES]
    return told_of(memories(spark, d), rows, "keys string, block string, m long, limit_passes double, finite_passes double")


@query("optimality_gap", f"""with c as (select cast(m as bigint) as m, m as x, 2 * ln(m) * 1.5 as unused, (3 * ln(m)) + 2 as t from {_DAYS})
select 'weave_sort_3p' as plan, m, round(3 / ((1.5 * ln(x) - 0.5 * ln(x)) / (0.5 * ln(x))), 6) as gap from c union all
select 'lean_sort_2p', m, round((2 + 3 / x) / ((ln(x * sqrt(x / t)) - 0.5 * ln(x)) / (0.5 * ln(x))), 6) from c union all
select 'weave_sort_7p', m, round(7 / ((2 * ln(x) - 0.5 * ln(x)) / (0.5 * ln(x))), 6) from c""")
def _(spark, d):
    from fewpass.plans.model import optimality_gap

    return told_of(memories(spark, d), lambda m: [(p, m, round(optimality_gap(p, m, 1.0), 6)) for p in ("weave_sort_3p", "lean_sort_2p", "weave_sort_7p")], "plan string, m long, gap double")


@query("optimal_cost", f"select cast(m as bigint) as m, {_SIX.format('m * m / sqrt(m) * ln(m * m / sqrt(m)) / ln(m / sqrt(m))')} as batches from {_SQUARES}")
def _(spark, d):
    return told_of(squares(spark, d), lambda m: [(m, _six(optimal_cost(float(m) ** 2, MemoryModel(m))))], "m long, batches double")


@query("string_cost_bounds", f"""with s as (select count(*)::double as k, sum(octet_length(encode(text)))::double as n from documents), p as (select k, n, 1048576.0::double as m, 1024.0::double as b, 256.0::double as sigma, 2.0::double as f from s)
select cast(k as bigint) as strings, cast(n as bigint) as characters, {_SIX.format('n / b * ln(greatest(n / b, 1)) / ln(m / b)')} as by_characters, {_SIX.format('n / (f * b) * ln(greatest(n / f, 1)) / ln(m / b) + n / b')} as packed, {_SIX.format('k / b * ln(greatest(k / b, 1)) / ln(m / b) + n / b * ln(sigma) / ln(m / b)')} as by_strings from p""")
def _(spark, d):
    row = read_table(spark, d, "documents").agg(F.count(F.lit(1)).alias("k"), F.sum(F.octet_length("text")).alias("n")).first()
    c = string_sort_cost(row["k"], row["n"], 256, 2, MemoryModel(1 << 20, 1024))
    return spark.createDataFrame([(row["k"], row["n"], _six(c["characters"]), _six(c["packed"]), _six(c["strings"]))], "strings long, characters long, by_characters double, packed double, by_strings double")


@query("plan_choice", f"with b as (select cast(m as bigint) as m, cast(floor(sqrt(m)) as bigint) as s from {_DAYS}), c as (select m::double as m, unnest([m // 2, m * greatest(2, s // 16), m * greatest(2, s // 2), m * s * 2, m * s * greatest(4, s // 4), m * m]) as n from b) select cast(m as bigint) as m, n, case when n <= m then 'one_load' when n <= m * sqrt(m / (3 * ln(m) + 2)) then 'lean_sort_2p' when n <= pow(m, 1.5) then 'weave_sort_3p' when n <= pow(m, 1.75) / pow(3 * ln(m) + 2, 0.75) then 'lean_sort_3p' when n <= m * m / sqrt(3 * ln(m) + 2) then 'lean_sort_6p' else 'weave_sort_7p' end as plan from c")
def _(spark, d):
    def rows(m):
        s = math.isqrt(m)
        return [(m, n, plan_sort(n, MemoryModel(m)).plan) for n in (m // 2, m * max(2, s // 16), m * max(2, s // 2), m * s * 2, m * s * max(4, s // 4), m * m)]

    return told_of(memories(spark, d), rows, "m long, n long, plan string")


@query("multiway_passes", f"select cast(m as bigint) as m, cast(1 + ceil(ln(m * m / m) / ln(m / sqrt(m)) - 1e-9) as bigint) as passes from {_SQUARES}")
def _(spark, d):
    return told_of(squares(spark, d), lambda m: [(m, multiway_passes(float(m) ** 2, MemoryModel(m)))], "m long, passes long")


@query("scale_example", "select 100000000::bigint as m, 2.0::double as alpha, 10000000000000000::bigint as largest, round(8.0 * 1e16 / 1e12) as terabytes_at_8_bytes, 1e-14::double as percent_failing")
def _(spark, d):
    """The numeric example: M = 10^8, failing inputs M^-alpha in percent, M^2 keys."""
    m = 10**8
    return spark.createDataFrame([(m, 2.0, m * m, float(round(8.0 * m * m / 1e12)), 100 * float(m) ** -2)], "m long, alpha double, largest long, terabytes_at_8_bytes double, percent_failing double")


# the shuffling lemma and the rank law


@query("shuffle_lemma_bound", " union all ".join(f"select {n}::bigint as n, {q}::bigint as q, a as alpha, {_SIX.format(f'{n} / sqrt({q}) * sqrt((a + 2) * ln({n}) + 1) + {n}.0 / {q}')} as tight, {_SIX.format(f'{n} / sqrt({q}) * sqrt((a + 2) * ln({n}) + 2)')} as loose from {_A}" for n in (15000, 60000, 10**9) for q in (625, 5000, 10**6)))
def _(spark, d):
    rows = [(n, q, a, _six(shuffle_bound(n, q, a)), _six(shuffle_bound(n, q, a, "loose"))) for n in (15000, 60000, 10**9) for q in (625, 5000, 10**6) for a in ALPHAS]
    return spark.createDataFrame(rows, "n long, q long, alpha double, tight double, loose double")


@query("rank_pmf", """with f as (select i, sum(ln(greatest(i, 1))) over (order by i) as lf from range(0, 121) t(i)), g as (select r, k from (select unnest([1, 30, 60, 119]) as r), range(1, 31) t(k) where k <= r and 30 - k <= 120 - r)
select r, k, round(exp((a.lf - b.lf - c.lf) + (e.lf - f1.lf - g1.lf) - (h.lf - i1.lf - j.lf)), 9) as p from g join f a on a.i = r - 1 join f b on b.i = k - 1 join f c on c.i = r - k
join f e on e.i = 120 - r join f f1 on f1.i = 30 - k join f g1 on g1.i = 120 - r - (30 - k) join f h on h.i = 119 join f i1 on i1.i = 29 join f j on j.i = 90""")
def _(spark, d):
    rows = [(r, k, round(p, 9)) for r in (1, 30, 60, 119) for k, p in enumerate(rank_pmf(120, 30, r), 1) if k <= r and 30 - k <= 120 - r]
    return spark.createDataFrame(rows, "r int, k long, p double")


_LAW = """f as (select i, sum(ln(greatest(i, 1))) over (order by i) as lf from range(0, 121) t(i)), g as (select r, k from (select unnest([1, 30, 60, 119]) as r), range(1, 31) t(k) where k <= r and 30 - k <= 120 - r),
law as (select r, k, exp((a.lf - b.lf - c.lf) + (e.lf - f1.lf - g1.lf) - (h.lf - i1.lf - j.lf)) as p from g join f a on a.i = r - 1 join f b on b.i = k - 1 join f c on c.i = r - k
join f e on e.i = 120 - r join f f1 on f1.i = 30 - k join f g1 on g1.i = 120 - r - (30 - k) join f h on h.i = 119 join f i1 on i1.i = 29 join f j on j.i = 90)"""


@query("rank_tail_gap", f"with {_LAW} select r, k, round(p / (pow(r * 30 / 120.0 / k, k) * exp(-(30 - k) * (r / 120.0 - k / 30.0))), 6) as ratio, p <= pow(r * 30 / 120.0 / k, k) * exp(-(30 - k) * (r / 120.0 - k / 30.0)) as bounded from law where k > r * 30 / 120.0 and p > 1e-12")
def _(spark, d):
    """The law of a rank over the closed bound as it is stated: the terms that its derivation drops make it a little too small near the mean."""
    rows = []
    for r in (1, 30, 60, 119):
        for k, p in enumerate(rank_pmf(120, 30, r), 1):
            if k <= r and 30 - k <= 120 - r and k > r * 30 / 120 and p > 1e-12:
                bound = rank_tail(120, 30, r, k)
                rows.append((r, k, round(p / bound, 6), p <= bound))
    return spark.createDataFrame(rows, "r int, k long, ratio double, bounded boolean")


@query("rank_tail_holds", f"with {_LAW}, half as (select sqrt(3 * 30 * ln(120) + 1) as h) select r, abs(sum(p) - 1) < 1e-9 as sums_to_one, coalesce(sum(p) filter (abs(k - r * 30 / 120.0) <= h), 0) >= 1 - pow(120, -2) as interval_covers from law, half group by r")
def _(spark, d):
    """The law sums to one, and the interval covers it."""
    rows = []
    for r in (1, 30, 60, 119):
        law = rank_pmf(120, 30, r)
        low, high = rank_interval(120, 30, r, 1.0)
        inside = sum(p for k, p in enumerate(law, 1) if low <= k <= high)
        rows.append((r, abs(sum(law) - 1) < 1e-9, inside >= 1 - 120**-2.0))
    return spark.createDataFrame(rows, "r int, sums_to_one boolean, interval_covers boolean")


_SEEDS = [1, 2, 3, 4, 5]
_SEED_SQL = "with f as (select o_orderkey, row_number() over (order by o_totalprice, o_orderkey) - 1 as rank from orders), s as (select unnest([1, 2, 3, 4, 5]) as seed), p as (select seed, rank, row_number() over (partition by seed order by md5(concat(seed, '|', o_orderkey))) - 1 as pos from f, s), n as (select count(*) as n from orders)"


def _seeded(spark, d):
    df, n = orders(spark, d)
    ranked = global_rank(df.drop("pos"), "key", ["o_orderkey"], out="rank").select("o_orderkey", "rank")
    return trials.seeded_places(ranked, "o_orderkey", _SEEDS), n


@query("shuffle_trials", _SEED_SQL + ", r as (select seed, rank, pos // (n // 24) as run, n, (row_number() over (partition by seed, pos // (n // 24) order by rank) - 1) * 24 + pos // (n // 24) as z from p, n where n % 24 = 0 or pos < n // 24 * 24) select seed, max(abs(z - rank)) as largest, max(abs(z - rank)) <= any_value(n / sqrt(n // 24) * sqrt(3 * ln(n) + 1) + n / (n // 24)) as within from r group by seed")
def _(spark, d):
    placed, n = _seeded(spark, d)
    q = n // 24
    out = trials.shuffle_trial(placed.where(F.col("pos") < q * 24), q, q * 24)
    return out.select("seed", "largest", (F.col("largest") <= shuffle_bound(n, q, 1.0)).alias("within"))


@query("rank_interval", _SEED_SQL + ", r as (select seed, abs(row_number() over (partition by seed, pos // 625 order by rank) - (rank + 1) * 625 / n::double) as off, sqrt(3 * 625 * ln(n) + 1) as half from p, n) select seed, count(*) filter (off > half) as outside, round(max(off), 6) as widest from r group by seed")
def _(spark, d):
    placed, n = _seeded(spark, d)
    return trials.rank_spread(placed, 625, n, 1.0).withColumn("widest", F.round("widest", 6))


def _settled(first: str, m: str) -> str:
    """SQL of two window sorts after a first placement, by seed."""
    return f", z as ({first}), a as (select seed, rank, row_number() over (partition by seed, pos // (2 * {m}) order by rank) - 1 + pos // (2 * {m}) * 2 * {m} as pos from z), b as (select seed, rank, row_number() over (partition by seed, (pos + {m}) // (2 * {m}) order by rank) - 1 + greatest(0, (pos + {m}) // (2 * {m}) * 2 * {m} - {m}) as pos from a) select seed, count(*) filter (pos <> rank) as broken from b group by seed"


@query("lean_2p_orders_trials", _SEED_SQL + ", g as (select seed, rank, pos, n, (n + 1023) // 1024 as runs from p, n), e as (select seed, rank, runs, case when pos < n % runs * (n // runs + 1) then pos // (n // runs + 1) else n % runs + (pos - n % runs * (n // runs + 1)) // (n // runs) end as run from g)" + _settled("select seed, rank, (row_number() over (partition by seed, run order by rank) - 1) * runs + run as pos from e", "1024"))
def _(spark, d):
    placed, n = _seeded(spark, d)
    return trials.lean_trial(placed, 1024, n)


@query("column_lean_orders_trials", _SEED_SQL + _settled("select seed, rank, (row_number() over (partition by seed, pos // 1000 order by rank) - 1) * (n // 1000) + pos // 1000 as pos from p, n", "500"))
def _(spark, d):
    """The same memory for the columnsort without its first steps: its clean-up bears half a column only."""
    placed, n = _seeded(spark, d)
    return trials.half_column_trial(placed, 1000, n)


# the zero-one principles


@query("zero_one_classic", "select * from (values ('transposition', 6, true), ('transposition_cut', 6, false), ('merge', 8, true), ('merge_cut', 8, false)) t(circuit, n, sorts_all)")
def _(spark, d):
    cases = [("transposition", 6, 0), ("transposition_cut", 6, 1), ("merge", 8, 0), ("merge_cut", 8, 1)]
    return spark.createDataFrame([(name, n, principle.zero_one_holds(spark, principle.circuit(name.split("_")[0], n, drop), n)) for name, n, drop in cases], "circuit string, n int, sorts_all boolean")


_ZERO_ONE = "with recursive b as (select i, cast(i & 1 as int) as x0, cast((i >> 1) & 1 as int) as x1, cast((i >> 2) & 1 as int) as x2, cast((i >> 3) & 1 as int) as x3, cast((i >> 4) & 1 as int) as x4, cast((i >> 5) & 1 as int) as x5, 0 as r from range(0, 64) t(i) union all select i, case when r % 2 = 0 then least(x0, x1) else x0 end, case when r % 2 = 0 then greatest(x0, x1) else least(x1, x2) end, case when r % 2 = 0 then least(x2, x3) else greatest(x1, x2) end, case when r % 2 = 0 then greatest(x2, x3) else least(x3, x4) end, case when r % 2 = 0 then least(x4, x5) else greatest(x3, x4) end, case when r % 2 = 0 then greatest(x4, x5) else x5 end, r + 1 from b where r < 5)"


@query("zero_one_shares", _ZERO_ONE + " select cast(6 - (x0 + x1 + x2 + x3 + x4 + x5) as int) as zeros, count(*) as inputs, count(*) filter (x0 <= x1 and x1 <= x2 and x2 <= x3 and x3 <= x4 and x4 <= x5) as sorted from b where r = 5 group by 1")
def _(spark, d):
    """Five of six rounds of odd-even transposition on all binary inputs of six lines."""
    return principle.sorted_share(spark, principle.circuit("transposition", 6, layers=5), 6).withColumn("zeros", F.col("zeros").cast("int"))


_ROUNDS = _ZERO_ONE.partition(" from range(0, 64) t(i) ")[2]
_PERMUTED = "with recursive d as (select unnest(range(0, 6)) as v), b as (select row_number() over () as i, a.v as x0, b.v as x1, c.v as x2, e.v as x3, f.v as x4, g.v as x5, 0 as r from d a, d b, d c, d e, d f, d g where len(list_distinct([a.v, b.v, c.v, e.v, f.v, g.v])) = 6 "


@query("zero_one_fraction", f"with shares as (select min(sorted / inputs) as alpha from (select count(*) filter (x0 <= x1 and x1 <= x2 and x2 <= x3 and x3 <= x4 and x4 <= x5) as sorted, count(*) as inputs from ({_ZERO_ONE} select * from b where r = 5) group by x0 + x1 + x2 + x3 + x4 + x5)), truth as (select count(*) filter (x0 <= x1 and x1 <= x2 and x2 <= x3 and x3 <= x4 and x4 <= x5) / count(*) as true_share from ({_PERMUTED + _ROUNDS} select * from b where r = 5)) select 6 as n, 5 as rounds, cast(round(alpha, 6) as decimal(7, 6)) as alpha, cast(round(1 - 7 * (1 - alpha), 6) as decimal(7, 6)) as bound, cast(round(true_share, 6) as decimal(7, 6)) as true_share, 1 - 7 * (1 - alpha) <= true_share as holds from shares, truth")
def _(spark, d):
    out = principle.zero_one_fraction(spark, principle.circuit("transposition", 6, layers=5), 6)
    return out.select(F.lit(6).alias("n"), F.lit(5).alias("rounds"), *[F.round(c, 6).cast("decimal(7,6)").alias(c) for c in ("alpha", "bound", "true_share")], (F.col("bound") <= F.col("true_share")).alias("holds"))


# dirty rows, displacement, order


@query("mesh_dirty_rows", "select unnest(range(0, 20)) as step, true as within_bound")
def _(spark, d):
    """After the column step, no threshold leaves more mixed rows than half the tiles."""
    df, n = orders(spark, d)
    mem = square_memory("mesh_sort", n)
    plan = oblivious.mesh_sort(n, mem)
    from fewpass.plans.layout import pad_to

    out, order = pad_to(df, n, plan.size), order_of("key", ["o_orderkey"], True)
    for step in plan.steps[:2]:
        out = apply_step(out, step, order)
    ranks = global_rank(df.drop("pos"), "key", ["o_orderkey"], out="rank").select(F.col("o_orderkey").alias("id"), "rank")
    dirty = principle.dirty_profile(out.where("is_pad = 0").withColumnRenamed("o_orderkey", "id"), f"pos div {mem.side}", ranks, [i * n // 20 for i in range(20)])
    tiles = plan.size // mem.M
    return dirty.select(F.round(F.col("threshold") * 20 / n).cast("long").alias("step"), (F.col("dirty") <= -(-tiles // 2)).alias("within_bound"))


@query("displacement", "with r as (select event_id, row_number() over (order by value, event_id) - 1 as rank from events) select max(abs(event_id - rank)) as largest, round(avg(abs(event_id - rank)), 6) as mean, quantile_cont(abs(event_id - rank), 0.99) as p99 from r")
def _(spark, d):
    df, _n = events(spark, d, "value")
    ranks = global_rank(df.drop("pos"), "key", ["event_id"], out="rank").select(F.col("event_id").alias("id"), "rank")
    return principle.displacement(df.withColumnRenamed("event_id", "id"), ranks).withColumn("mean", F.round("mean", 6))


@query("weave_displacement", "select true as within_bound")
def _(spark, d):
    """Before the clean-up of the three-pass weave, nobody is further from home than runs times parts."""
    df, n = orders(spark, d)
    mem = square_memory("weave_sort_3p", n)
    plan = oblivious.weave_sort_3p(n, mem)
    from fewpass.plans.layout import pad_to

    out, order = pad_to(df, n, plan.size), order_of("key", ["o_orderkey"], True)
    for step in plan.steps[:2]:
        out = apply_step(out, step, order)
    ranks = global_rank(df.drop("pos"), "key", ["o_orderkey"], out="rank").select(F.col("o_orderkey").alias("id"), "rank")
    most = principle.displacement(out.where("is_pad = 0").withColumnRenamed("o_orderkey", "id"), ranks)
    return most.select((F.col("largest") <= plan.size // mem.M * mem.side).alias("within_bound"))


@query("order_check", "with e as (select event_id as pos, value as key, event_id from events), x as (select pos, key, event_id, (pos + 1) // 500 as pair from e where pos % 500 in (0, 499)), y as (select pair, count(*) as n, count(*) filter (pos % 500 = 499) as a from x group by pair), z as (select l.pair from x l join x r on l.pair = r.pair and l.pos < r.pos where (l.key, l.event_id) > (r.key, r.event_id)) select pair as block, 2::bigint as violations from z")
def _(spark, d):
    """Borders of blocks of 500 places at which `events` by value is out of order."""
    df, _n = events(spark, d, "value")
    return check_sorted(df, "key", ["event_id"], 500)


@query("inversions", "with e as (select event_id, event_id // 500 as block, value from events) select a.block, count(*) as inversions from e a join e b on a.block = b.block and a.event_id < b.event_id and a.value > b.value group by a.block")
def _(spark, d):
    df, _n = events(spark, d, "value")
    return inversion_blocks(df, "key", 500)


@query("sortedness", "with e as (select value, lag(value) over (order by event_id) as prev from events) select count(*) as rows, count(*) filter (value < prev) as descents, count(*) filter (value < prev) + 1 as runs from e")
def _(spark, d):
    from fewpass.operators.selection import sortedness

    df, _n = events(spark, d, "value")
    return sortedness(df, "key", 500)


@query("peak_rows_per_task", "with o as (select row_number() over (order by o_orderkey) - 1 as pos, (count(*) over () + 23) // 24 as size from orders) select count(*) as tasks, max(n) as largest, cast(sum(n) as bigint) as rows from (select pos // size as task, count(*) as n from o group by 1)")
def _(spark, d):
    """All orders under one equal key, in runs of a 24th over 24 tasks: exact routing keeps every task at the memory's size."""
    df, n = orders(spark, d, "1", shuffled=True)
    return peak_rows(df.repartitionById(24, F.expr(f"cast(pos div {max(1, -(-n // 24))}L as int)")))


@query("early_detection", "select true as fell_back, true as sampled_suffices")
def _(spark, d):
    """A presorted input: one border in sixteen already shows the failure."""
    df, n = events(spark, d)
    mem = MemoryModel((math.isqrt(n) // 8) ** 2)
    plan = oblivious.lean_sort_2p(n, mem)
    out = with_fallback(df, plan, oblivious.weave_sort_7p(n, mem), "key", ["event_id"], mem, detect="sample")
    return spark.createDataFrame([(out.report["fell_back"], out.report["broken_blocks"] > 0)], "fell_back boolean, sampled_suffices boolean")


@query("exchanges_per_method", "select * from (values ('mesh_sort', 4, true), ('weave_sort_3p', 4, true), ('lean_sort_2p', 3, true)) t(plan, exchanges, as_planned)")
def _(spark, d):
    """Exchanges in the physical plan equal the plan's own count: the window over a routed group adds none."""
    df, n = orders(spark, d)
    base = spark.range(n).select(F.col("id").alias("pos"), F.col("id").alias("o_orderkey"), F.xxhash64("id").alias("key"))
    rows = []
    for plan in (oblivious.mesh_sort(n, square_memory("mesh_sort", n)), oblivious.weave_sort_3p(n, square_memory("weave_sort_3p", n)), oblivious.lean_sort_2p(n, square_memory("lean_sort_2p", n))):
        rows.append((plan.name, plan.exchanges, exchanges_of(execute(base, plan, "key", ["o_orderkey"])) == plan.exchanges))
    return spark.createDataFrame(rows, "plan string, exchanges int, as_planned boolean")


_SIDE = "cast(ceil(pow(n, 1.0 / 3) - 1e-9) as bigint)"


@query("observed_passes", f"with c as (select count(*) as n from events), p as (select n, {_SIDE} as s from c), z as (select n, s, (n + s * s - 1) // (s * s) * s * s as size from p) select 'mesh_sort' as plan, 4 as exchanges, 4 * size as rows_moved from z union all select 'weave_sort_3p', 4, 4 * size from z union all select 'lean_sort_2p', 3, 3 * n from z")
def _(spark, d):
    """Exchanges and the rows written to them, read from the metrics of the run; a settle is one pass of two exchanges."""
    df, n = events(spark, d, "value")
    df = df.withColumn("run", F.lit(uuid.uuid4().hex))  # so that no kept result of the session stands in for the run
    out = []
    for name in ("mesh_sort", "weave_sort_3p", "lean_sort_2p"):
        mem = square_memory(name, n)
        seen = observe(execute(df, getattr(oblivious, name)(n, mem), "key", ["event_id"]))
        out.append((name, seen["exchanges"], seen["rows_moved"]))
    return spark.createDataFrame(out, "plan string, exchanges int, rows_moved long")


@query("method_costs")
def _(spark, d):
    """What each method takes beside Spark's own sort, as measured: seconds, exchanges, rows moved for each row, bytes moved, bytes spilled."""
    df, n = orders(spark, d)
    df = df.withColumn("run", F.lit(uuid.uuid4().hex))
    plans = [(p, lambda p=p, mem=square_memory(p, n): execute(df, getattr(oblivious, p)(n, mem), "key", ["o_orderkey"])) for p in ("mesh_sort", "mesh_sort_lean", "weave_sort_3p", "lean_sort_2p", "lean_sort_3p", "weave_sort_7p", "lean_sort_6p")]
    plans += [("native_sort", lambda: df.drop("pos").orderBy("key", "o_orderkey"))]
    out = []
    for name, make in plans:
        began = time.time()
        seen = observe(make())
        out.append((name, round(time.time() - began, 3), seen["exchanges"], seen["rows_moved"] / n, seen["bytes_moved"], seen["spilled"]))
    return spark.createDataFrame(out, "plan string, seconds double, exchanges int, moves_per_row double, bytes_moved long, bytes_spilled long")


# bins, buckets, radix costs


@query("bin_spread", f"with t as (select {LINE_DIGEST} as h, cast(floor(pow(count(*) over (), 2 / 3.0) + 1e-9) as bigint) as bins from lineitem), b as (select cast(concat('0x', substr(h, 1, 7)) as bigint) % bins as bin, count(*) as n, any_value(bins) as bins from t group by 1) select cast(sum(n) as bigint) as balls, count(*) as used, case when count(*) < any_value(bins) then 0 else min(n) end as low, max(n) as high, max(n) - case when count(*) < any_value(bins) then 0 else min(n) end as spread from b")
def _(spark, d):
    """All rows thrown by digest into so many bins that their number is the bins' to the power 1.5."""
    h = read_table(spark, d, "lineitem").select(row_digest("lineitem").alias("h"))
    bins = math.floor(h.count() ** (2 / 3) + 1e-9)
    return trials.bin_spread(h.withColumn("bin", F.pmod(F.conv(F.substring("h", 1, 7), 16, 10).cast("long"), F.lit(bins))), "bin", bins)


@query("bucket_spread", f"with t as (select {LINE_DIGEST} as h, cast(l_quantity as bigint) as b from lineitem), p as (select b, (row_number() over (order by h) - 1) // 5000 as load from t), c as (select load, b, count(*) as n from p group by all) select count(*) as buckets, count(*) filter (n > 150 or n < 50) as outside, max(n) as largest from c")
def _(spark, d):
    """Quantities in loads of 5000: buckets within half of their mean of 100."""
    df = read_table(spark, d, "lineitem").select(row_digest("lineitem").alias("h"), F.col("l_quantity").cast("long").alias("b"))
    placed = with_place(df, "order", F.col("h")).withColumn("load", F.expr("pos div 5000"))
    return trials.bucket_spread(placed, "load", "b", 100.0, 0.5)


@query("bucket_chances", f"select cast(m as bigint) as m, {_SIX.format('3 * 2 * ln(m * m) / (4 * 0.0625)')} as block_need, {_SIX.format('1 - 2 * exp(-0.0625 * 4 * sqrt(m) / 3)')} as chance, {_SIX.format('m * m * pow(1.25, 2) * pow(sqrt(m) / m, 2)')} as after_two_rounds, {_SIX.format('1.25 * ln(m) / ln(sqrt(m)) + 1')} as passes from {_DAYS}")
def _(spark, d):
    rows = lambda m: [(m, _six(block_need(float(m) ** 2, 4, 0.25, 1)), _six(bucket_chance(0.25, 4 * math.sqrt(m))), _six(radix_size_bound(float(m) ** 2, m, math.sqrt(m), 0.25, 2)), _six(radix_passes(float(m) ** 2, m, math.sqrt(m), 4)))]
    return told_of(memories(spark, d), rows, "m long, block_need double, chance double, after_two_rounds double, passes double")


_HASH32 = f"with t as (select {LINE_DIGEST} as h from lineitem), k as (select cast(concat('0x', substr(h, 1, 8)) as bigint) as key, row_number() over (order by h[9:16], h) - 1 as pos from t), n as (select count(*) as n from k)"


@query("radix_overheads", _HASH32 + """, a as (select key >> 28 as p, pos, key from k), r1 as (select pos // 256 as load, p, count(*) as c from a group by all), b1 as (select sum((c + 15) // 16) as blocks from r1),
a2 as (select p, key, (row_number() over (partition by p order by pos) - 1) // 256 as load from a), r2 as (select p, load, (key >> 24) & 15 as q, count(*) as c from a2 group by all), b2 as (select sum((c + 15) // 16) as blocks from r2), i as (select (n + 15) // 16 as ideal from n)
select 1 as round, round(1.0::double, 6) as read_passes, round(b1.blocks / i.ideal::double, 6) as write_passes, round((1 + b1.blocks / i.ideal::double) / 2, 6) as passes from b1, i union all
select 2, round(b1.blocks / i.ideal::double, 6), round(b2.blocks / i.ideal::double, 6), round((b1.blocks + b2.blocks) / i.ideal::double / 2, 6) from b1, b2, i union all
select 3, round(b2.blocks / i.ideal::double, 6), 1.0::double, round((b2.blocks / i.ideal::double + 1) / 2, 6) from b2, i""")
def _(spark, d):
    """Random 32-bit keys, M=256, B=16: block passes of two moving rounds and the last pass, about 3.6 when N is near M^2."""
    df = read_table(spark, d, "lineitem").select(row_digest("lineitem").alias("h"))
    df = with_place(df.withColumn("o", F.concat(F.substring("h", 9, 8), F.col("h"))), "order", F.col("o")).withColumn("key", F.conv(F.substring("h", 1, 8), 16, 10).cast("long"))
    out = integer.radix_ledger(df, "key", MemoryModel(256, 16), 32, 2)
    return out.select("round", *[F.round(c, 6).alias(c) for c in ("read_passes", "write_passes", "passes")])


# plans as data


_TILE = "cast(ceil(n / m::double) * m as bigint)"


@query("pass_ledger", f"""with c as (select count(o_totalprice) as n from orders), d as (select n, {_SIDE} as s from c), k as (select n, s, s * s as m from d), z as (select 'mesh_sort' as plan, 3.0::double as passes, 4 as exchanges, {_TILE} as size, s from k union all
select 'weave_sort_3p', 3.0, 4, {_TILE}, s from k union all select 'lean_sort_2p', 2.0, 3, n, s from k union all select 'lean_sort_3p', 3.0, 5, n, s from k union all select 'weave_sort_7p', 7.0, 9, cast(ceil(n / pow(s, 3)) * s * m as bigint), s from k union all
select 'lean_sort_6p', 6.0, 8, cast(l * ceil(ceil(n / l) / s) * s as bigint), s from (select n, s, ceil(n / (m * sqrt(m / (3 * ln(m) + 2)))) as l from k) union all
select 'column_sort', 3.0, 4, (n + 127) // 128 * 128, s from k union all select 'subblock_column_sort', 4.0, 5, greatest(256, (n + 255) // 256 * 16) * 16, s from k)
select plan, passes, exchanges, cast(2 * passes * ((size + s - 1) // s) as bigint) as io_ops from z""")
def _(spark, d):
    """Model passes and Spark exchanges of each plan for as many keys as there are prices in orders, from the steps themselves."""
    n = read_table(spark, d, "orders").agg(F.count("o_totalprice")).first()[0]
    side = math.ceil(n ** (1 / 3) - 1e-9)
    mem = MemoryModel(side * side)
    plans = [getattr(oblivious, p)(n, mem) for p in ("mesh_sort", "weave_sort_3p", "lean_sort_2p", "lean_sort_3p", "weave_sort_7p", "lean_sort_6p")]
    plans += [columnsort.column_sort(n, -(-n // 128) * 16, 8), columnsort.subblock_column_sort(n, max(256, -(-n // 256) * 16), 16)]
    rows = []
    for p in plans:
        ledger = PassLedger(mem)
        ledger.add(p)
        rows.append((p.name, ledger.passes(), ledger.exchanges(), ledger.io_ops()))
    return spark.createDataFrame(rows, "plan string, passes double, exchanges int, io_ops long")


@query("udtf_plan_steps", "select * from (values (0, 'form_runs', 'pos div 625L', 1.0::double, 1), (1, 'merge_parts', 'part', 1.0, 1), (2, 'settle_1', '((pos + 0L) div 1200L)', 0.0, 1), (3, 'settle_2', '((pos + 600L) div 1200L)', 1.0, 1)) t(step, name, rank_by, passes, exchanges)")
def _(spark, d):
    udtf.register(spark)
    return spark.sql("select step, name, rank_by, passes, exchanges from plan_steps('weave_sort_3p', 625, 15000)")


@query("udtf_comparators", "select cast(row_number() over () - 1 as int) as step, lo, hi from (select unnest([0, 2, 1, 0, 2, 1]) as lo, unnest([1, 3, 2, 1, 3, 2]) as hi)")
def _(spark, d):
    udtf.register(spark)
    return spark.sql("select step, lo, hi from comparators('transposition', 4)")


@query("udtf_rolling_settle", "select event_id // 2500 as g, event_id % 2500 as pos, cast(epoch_us(ts) as double) as key, event_id as id from events")
def _(spark, d):
    udtf.register(spark)
    df, n = events(spark, d)
    shaken = df.withColumn("pos", F.expr(f"(pos div 50) * 50 + (least(50L, {n}L - (pos div 50) * 50) - 1 - pos % 50)"))
    shaken.select(F.expr("event_id div 2500").alias("g"), F.expr("pos - (event_id div 2500) * 2500").alias("pos"), F.col("key").cast("double").alias("key"), F.col("event_id").alias("id")).createOrReplaceTempView("fewpass_shaken")
    return spark.sql("select g, pos, key, id from rolling_settle(table(fewpass_shaken) partition by g order by (pos), 50)")


@query("subblock_skip_negative", "select * from (values ('full', true), ('skipped', false), ('skipped_with_block_step', false)) t(form, sorts_all)")
def _(spark, d):
    """Twelve permutations of 4096 keys on 256 x 16: the full form sorts all, the forms without the first steps do not."""
    out = []
    for form, options in (("full", {}), ("skipped", {"skip_first": True, "block_step": False}), ("skipped_with_block_step", {"skip_first": True})):
        plan = columnsort.subblock_column_sort(4096, 256, 16, **options)
        good = 0
        for seed in range(4):
            df = spark.range(4096).select(F.col("id").alias("pos"), F.xxhash64("id", F.lit(seed)).alias("key"), "id")
            ranked = execute(df, plan, "key", ["id"])
            good += check_sorted(ranked, "key", ["id"], 2).isEmpty()
        out.append((form, good == 4))
    return spark.createDataFrame(out, "form string, sorts_all boolean")
