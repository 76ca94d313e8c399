"""Windows, sessions, joins, dedup and running counts."""

from __future__ import annotations

from pyspark.sql import DataFrame
from pyspark.sql import functions as F


def window_counts(df: DataFrame, size: str, slide: str | None = None, late: str = "1 hour", ts: str = "ts") -> DataFrame:
    """(start, n) of tumbling or sliding windows; rows later than the watermark are dropped."""
    w = F.window(ts, size, slide) if slide else F.window(ts, size)
    return df.withWatermark(ts, late).groupBy(w).agg(F.count(F.lit(1)).alias("n")).select(F.col("window.start").alias("start"), "n")


def session_counts(df: DataFrame, gap: str, by: str, late: str = "1 hour", ts: str = "ts") -> DataFrame:
    out = df.withWatermark(ts, late).groupBy(F.session_window(ts, gap), by).agg(F.count(F.lit(1)).alias("n"))
    return out.select(by, F.col("session_window.start").alias("start"), "n")


def join_stream(left: DataFrame, right: DataFrame, by: str, left_ts: str, right_ts: str, within: str, late: str = "1 hour") -> DataFrame:
    """Inner join of two streams: the right row comes after the left one and within the interval. Both have distinct time columns."""
    a, b = left.withWatermark(left_ts, late), right.withWatermark(right_ts, late)
    return a.join(b, F.expr(f"{by} = r_{by} and {right_ts} >= {left_ts} and {right_ts} <= {left_ts} + interval {within}"))


def dedup_stream(df: DataFrame, keys: list[str], late: str, ts: str = "ts") -> DataFrame:
    return df.withWatermark(ts, late).dropDuplicatesWithinWatermark(keys)


def bucket_counts_stream(df: DataFrame, bucket: str) -> DataFrame:
    """Running counts of a radix plan's buckets."""
    return df.groupBy(bucket).agg(F.count(F.lit(1)).alias("n"))

