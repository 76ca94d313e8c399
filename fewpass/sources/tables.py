"""Scans."""

from __future__ import annotations

from pyspark.sql import Column, DataFrame, SparkSession
from pyspark.sql import functions as F


def read_table(spark: SparkSession, folder: str, name: str) -> DataFrame:
    return spark.read.parquet(f"{folder}/{name}.parquet")


def read_any(spark: SparkSession, path: str, fmt: str, schema=None, **options) -> DataFrame:
    """CSV, JSON, ORC, text or Parquet with a declared schema, so no pass is spent on inference."""
    reader = spark.read.format(fmt).options(**options)
    return (reader.schema(schema) if schema is not None else reader).load(path)


def input_key(at: Column, n: int, kind: str, seed: int = 0, distinct: int = 16) -> Column:
    """The key at each of n places in inputs that the theorems speak of: permutation, binary, integers, sorted, reversed, organ, constant."""
    noise = F.xxhash64(at, F.lit(seed))
    key = {
        "permutation": noise,
        "binary": F.pmod(noise, F.lit(2)),
        "integers": F.pmod(noise, F.lit(distinct)) + 1,
        "sorted": at,
        "reversed": F.lit(n) - at,
        "organ": F.least(at, F.lit(n) - at),
        "constant": F.lit(1),
    }[kind]
    return key.cast("long")


def random_keys(spark: SparkSession, n: int, kind: str = "permutation", seed: int = 0, distinct: int = 16) -> DataFrame:
    """(pos, id, key): generated rows with the keys of `input_key`."""
    return spark.range(n).select(F.col("id").alias("pos"), "id").withColumn("key", input_key(F.col("id"), n, kind, seed, distinct))
