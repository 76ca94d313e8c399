"""Thin sort inputs from the tables: unique columns, a key, and a dense place, plus the same in SQL."""

from __future__ import annotations

import math

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from fewpass.functions.keys import row_digest
from fewpass.plans.layout import with_place
from fewpass.plans.model import MemoryModel, capacity
from fewpass.sources.tables import read_table

#: A lineitem row's digest in DuckDB, the twin of keys.row_digest.
LINE_DIGEST = "md5(concat_ws('|', l_orderkey, l_partkey, l_suppkey, l_linenumber, cast(round(l_quantity) as bigint), cast(round(l_extendedprice * 100) as bigint), cast(round(l_discount * 100) as bigint), cast(round(l_tax * 100) as bigint), l_returnflag, l_linestatus, epoch_us(l_shipdate)))"


def line(spark: SparkSession, folder: str, key: str = "l_extendedprice", place: bool = True) -> tuple[DataFrame, int]:
    """lineitem in the order of its digests: a random permutation."""
    raw = read_table(spark, folder, "lineitem")
    df = raw.select(row_digest("lineitem").alias("h"), F.expr(key).alias("key"))
    n = raw.count()
    return (with_place(df, "order", F.col("h"), n=n) if place else df), n


def orders(spark: SparkSession, folder: str, key: str = "o_totalprice", shuffled: bool = False) -> tuple[DataFrame, int]:
    raw = read_table(spark, folder, "orders")
    df = raw.select("o_orderkey", F.expr(key).alias("key"))
    n = raw.count()
    return with_place(df, "random" if shuffled else "id", "o_orderkey", n=n), n


def events(spark: SparkSession, folder: str, key: str = "unix_micros(cast(ts as timestamp))", place: str = "event_id", shuffled: bool = False) -> tuple[DataFrame, int]:
    raw = read_table(spark, folder, "events")
    n = raw.count()
    df = raw.select("event_id", F.expr(key).alias("key"))
    if place == "reversed":
        return df.withColumn("pos", n - 1 - F.col("event_id")), n
    return with_place(df, "random" if shuffled else "id", "event_id", n=n), n


def square_memory(plan: str, n: int, alpha: float = 1.0, least: int = 4) -> MemoryModel:
    """The smallest square memory whose capacity under a plan covers n keys."""
    s = least
    while capacity(plan, s * s, alpha) < n:
        s += 1
    return MemoryModel(s * s)


def told(result) -> DataFrame:
    """A result with what became of its plan, so that a backup's rows cannot pass for the method's own."""
    return result.df.withColumn("fell_back", F.lit(result.report["fell_back"])).withColumn("passes", F.lit(float(result.ledger.passes())))


def told_sql(sql: str, passes: float, fell_back: bool = False) -> str:
    return f"select * from ({sql}) cross join (select {str(fell_back).lower()} as fell_back, {float(passes)}::double as passes)"


def sorted_sql(table: str, unique: str, key: str, where: str = "") -> str:
    name = "h" if table == "lineitem" else unique
    return f"select {unique} as {name}, {key} as key, row_number() over (order by {key} nulls first, {unique}) - 1 as pos from {table} {where}"


def line_sql(key: str = "l_extendedprice") -> str:
    return f"with t as (select {LINE_DIGEST} as h, {key} as key from lineitem) select h, key, row_number() over (order by key, h) - 1 as pos from t"


def isqrt_up(n: int) -> int:
    return math.isqrt(n - 1) + 1 if n else 0
