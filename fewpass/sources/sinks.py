"""Sinks."""

from __future__ import annotations

import tempfile
import uuid

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F


def shared_folder(spark: SparkSession) -> str:
    """The folder in spark.checkpoint.dir; only a local session without one gets a temporary folder."""
    named = spark.conf.get("spark.checkpoint.dir", None)
    if named:
        return named.rstrip("/")
    if not spark.sparkContext.master.startswith("local"):
        raise ValueError("set spark.checkpoint.dir to a folder that the driver and all executors share")
    kept = getattr(shared_folder, "own", None)
    if kept is None:
        kept = shared_folder.own = "file://" + tempfile.mkdtemp(prefix="fewpass-")
    return kept


def staged(df: DataFrame, name: str = "level") -> DataFrame:
    path = f"{shared_folder(df.sparkSession)}/{name}-{uuid.uuid4().hex}"
    df.write.parquet(path)
    return df.sparkSession.read.schema(df.schema).parquet(path)


def write_sorted(df: DataFrame, path: str, n: int, rows_per_file: int) -> None:
    """Placed rows to files of equal length in order; places are dense, so borders need no sample."""
    files = -(-n // rows_per_file)
    part = F.expr(f"cast(pos div {rows_per_file}L as int)")
    df.withColumn("__f", part).repartitionById(files, F.col("__f")).sortWithinPartitions("pos").drop("__f").write.mode("overwrite").parquet(path)


def write_runs(df: DataFrame, path: str, by: str) -> None:
    """One folder for each bucket."""
    df.repartition(by).write.mode("overwrite").partitionBy(by).parquet(path)


def write_bucketed(df: DataFrame, table: str, cols: list[str], buckets: int, path: str | None = None) -> DataFrame:
    """A bucketed and sorted table: later joins on the columns need no exchange. `path` keeps its files outside the warehouse."""
    writer = df.write.mode("overwrite").bucketBy(buckets, *cols).sortBy(*cols)
    (writer.option("path", path) if path else writer).saveAsTable(table)
    return df.sparkSession.table(table)


def where_sorted(spark: SparkSession, path: str, column: str, low, high) -> DataFrame:
    """A range of a sorted table; footers skip what lies outside."""
    return spark.read.parquet(path).where(F.col(column).between(low, high))
