"""Aggregations and windows."""

from __future__ import annotations

from pyspark.sql import Column, DataFrame, Window
from pyspark.sql import functions as F


def aggregate(df: DataFrame, by, **aggs: Column) -> DataFrame:
    return df.groupBy(*([by] if isinstance(by, str) else by)).agg(*[c.alias(n) for n, c in aggs.items()])


def count_distinct(df: DataFrame, by: str, col: str, out: str) -> DataFrame:
    return df.groupBy(by).agg(F.countDistinct(col).alias(out))


def approx_distinct(df: DataFrame, col: str, rsd: float = 0.02) -> DataFrame:
    return df.agg(F.approx_count_distinct(col, rsd).alias("distinct"))


def cube(df: DataFrame, by: list[str], **aggs: Column) -> DataFrame:
    return df.cube(*by).agg(F.grouping_id().alias("grouping_id"), *[c.alias(n) for n, c in aggs.items()])


def rollup(df: DataFrame, by: list[str], **aggs: Column) -> DataFrame:
    return df.rollup(*by).agg(F.grouping_id().alias("grouping_id"), *[c.alias(n) for n, c in aggs.items()])


def pivot(df: DataFrame, by: str, col: str, values: list, agg: Column) -> DataFrame:
    return df.groupBy(by).pivot(col, values).agg(agg)


def exact_quantiles(placed: DataFrame, key: str, n: int, shares: list[float]) -> DataFrame:
    """(share, value): the keys at places floor(share * (n - 1)) of a sort."""
    at = placed.sparkSession.createDataFrame([(s, int(s * (n - 1))) for s in shares], "share double, pos long")
    return placed.join(F.broadcast(at), "pos").select("share", F.col(key).alias("value"))


def rank_over(df: DataFrame, by: str, order: list[Column], **functions: Column) -> DataFrame:
    w = Window.partitionBy(by).orderBy(*order)
    return df.select("*", *[f.over(w).alias(n) for n, f in functions.items()])


def frame_over(df: DataFrame, by: str, order: list[Column], low: int, high: int, kind: str = "rows", **functions: Column) -> DataFrame:
    w = Window.partitionBy(by).orderBy(*order)
    w = w.rowsBetween(low, high) if kind == "rows" else w.rangeBetween(low, high)
    return df.select("*", *[f.over(w).alias(n) for n, f in functions.items()])


def sessions(df: DataFrame, by: str, micros: str, gap: int, tie: str) -> DataFrame:
    """Number each row's session: a new one starts after a gap of more than `gap` microseconds."""
    w = Window.partitionBy(by).orderBy(micros, tie)
    start = F.coalesce((F.col(micros) - F.lag(micros).over(w) > gap).cast("int"), F.lit(0))
    return df.withColumn("__s", start).withColumn("session", F.sum("__s").over(w.rowsBetween(Window.unboundedPreceding, 0))).drop("__s")
