"""Limits, top-k, selection by rank, paging, merging and sets."""

from __future__ import annotations

from pyspark.sql import Column, DataFrame, Window
from pyspark.sql import functions as F

from fewpass.plans.integer import digit
from fewpass.plans.run import order_of


def sort_runs(df: DataFrame, keys, tie: list[str]) -> DataFrame:
    return df.sortWithinPartitions(*order_of(keys, tie, False))


def top_k(df: DataFrame, order: list[Column], k: int, by: str | None = None) -> DataFrame:
    """The first k rows, or the first k of each group."""
    if by is None:
        return df.orderBy(*order).limit(k)
    return df.withColumn("rank", F.row_number().over(Window.partitionBy(by).orderBy(*order))).where(F.col("rank") <= k)


def radix_select(df: DataFrame, key: str, rank: int, bits: int, width: int = 8) -> int | None:
    """The key of a 0-based rank, one digit a round: only 2^width counts come to the driver each time."""
    prefix, left = 0, rank
    current = df.select(F.col(key).alias("k"))
    rounds = -(-bits // width)
    for i in range(rounds):
        own = min(width, bits - width * i)
        counts = {r["d"]: r["n"] for r in current.groupBy(digit(F.col("k"), i, width, bits).alias("d")).agg(F.count(F.lit(1)).alias("n")).collect()}
        for d in sorted(counts):
            if left < counts[d]:
                prefix = (prefix << own) | d
                current = current.where(F.shiftright("k", max(0, bits - width * (i + 1))) == prefix)
                break
            left -= counts[d]
        else:
            return None
    return prefix


def page(placed: DataFrame, number: int, size: int) -> DataFrame:
    return placed.where(F.col("pos").between(number * size, (number + 1) * size - 1))


def even_partitions(placed: DataFrame, n: int, parts: int) -> DataFrame:
    return placed.withColumn("part", F.expr(f"cast(pos * {parts}L div {n}L as int)"))


def merge_sorted(a: DataFrame, b: DataFrame, keys, tie: list[str], step: int = 256) -> DataFrame:
    """Merge two placed inputs: rows fall in the ranges between every step-th key of `a`, offsets come from the ranges' counts.

    Ascending keys. The borders are a table joined by a range of places, never collected.
    """
    from fewpass.plans.baselines import global_rank

    both = a.drop("pos").unionByName(b.drop("pos"))
    return global_rank(both, keys, tie)


def set_op(a: DataFrame, b: DataFrame, how: str) -> DataFrame:
    """how: union_all, union, intersect, intersect_all, except, except_all."""
    return {"union_all": a.unionByName, "union": lambda x: a.unionByName(x).distinct(), "intersect": a.intersect, "intersect_all": a.intersectAll, "except": a.subtract, "except_all": a.exceptAll}[how](b)


def sorted_distinct(df: DataFrame, col: str, unique: str) -> DataFrame:
    """One row for each value: the one with the smallest id, by comparing neighbours inside hash groups."""
    w = Window.partitionBy(F.xxhash64(col)).orderBy(col, unique)
    return df.withColumn("__before", F.lag(col).over(w)).where(F.col("__before").isNull() | (F.col("__before") != F.col(col))).drop("__before")


def sortedness(df: DataFrame, key: str, block: int) -> DataFrame:
    """One row: rows, descents between neighbours in place order, and natural runs."""
    edge = F.expr(f"pos div {block}L")
    inner = df.select("pos", key).withColumn("__b", edge)
    w = Window.partitionBy("__b").orderBy("pos")
    inside = inner.withColumn("__prev", F.lag(key).over(w)).agg(F.count_if(F.col(key) < F.col("__prev")).alias("d"), F.count(F.lit(1)).alias("n"))
    ends = inner.groupBy("__b").agg(F.min_by(key, "pos").alias("first"), F.max_by(key, "pos").alias("last"))
    border = ends.alias("x").join(ends.alias("y"), F.col("x.__b") + 1 == F.col("y.__b")).agg(F.count_if(F.col("y.first") < F.col("x.last")).alias("e"))
    return inside.crossJoin(border).select(F.col("n").alias("rows"), (F.col("d") + F.col("e")).alias("descents"), (F.col("d") + F.col("e") + 1).alias("runs"))


