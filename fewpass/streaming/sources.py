"""File streams and how to run one to its end."""

from __future__ import annotations

import uuid

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from fewpass.sources.sinks import shared_folder


def stream_table(spark: SparkSession, folder: str, name: str, per_trigger: int | None = None) -> DataFrame:
    """A table's Parquet file or folder as a stream; zone-less times are cast so that watermarks take them."""
    schema = spark.read.parquet(f"{folder}/{name}.parquet").schema
    reader = spark.readStream.schema(schema).option("pathGlobFilter", f"{name}.parquet")
    if per_trigger:
        reader = reader.option("maxFilesPerTrigger", per_trigger)
    out = reader.parquet(folder)
    for f in schema:
        if f.dataType.typeName() == "timestamp_ntz":
            out = out.withColumn(f.name, F.col(f.name).cast("timestamp"))
    return out


def start(df: DataFrame, sink: str = "memory", mode: str = "append", checkpoint: str | None = None, name: str | None = None, path: str | None = None):
    """Start a query that reads what is there and ends; a checkpoint folder lets it go on after a failure."""
    writer = df.writeStream.format(sink).outputMode(mode).trigger(availableNow=True)
    writer = writer.option("checkpointLocation", checkpoint or f"{shared_folder(df.sparkSession)}/stream-{uuid.uuid4().hex}")
    if name:
        writer = writer.queryName(name)
    if path:
        writer = writer.option("path", path)
    return writer.start()


def run_to_end(df: DataFrame, mode: str = "append") -> DataFrame:
    """Run a stream over all that is there and return its rows: in complete mode those of the last batch, in update mode those of all batches.

    Rows go to files in every mode and stay after the stream, so that a result of any size needs no driver memory.
    """
    name = f"s{uuid.uuid4().hex}"
    spark, path = df.sparkSession, f"{shared_folder(df.sparkSession)}/{name}"
    if mode == "append":
        start(df, "parquet", mode, path=path).awaitTermination()
        return spark.read.schema(df.schema).parquet(path)
    written = []

    def write(batch: DataFrame, number: int) -> None:
        batch.write.mode("overwrite").parquet(f"{path}/{number}")
        written.append(f"{path}/{number}")

    writer = df.writeStream.outputMode(mode).trigger(availableNow=True).option("checkpointLocation", f"{path}-checkpoint")
    writer.foreachBatch(write).start().awaitTermination()
    if not written:
        return spark.createDataFrame([], df.schema)
    return spark.read.schema(df.schema).parquet(*(written[-1:] if mode == "complete" else written))
