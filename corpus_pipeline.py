"""The corpus pipeline: five stages over documents, each written as Parquet and read again by the next.
What a stage has written on its way, and the output of the one before it, goes when its own output is there.

quality classifier (rejected documents go), line dedup (boilerplate lines go), n-gram Jaccard join (one document of
each group stays), benchmark decontamination (contaminated documents go), mixing to target weights (copies of
documents in training order). All but the last return the columns of documents.
"""

from __future__ import annotations

import uuid

from pyspark.sql import DataFrame, SparkSession

from fewpass.llm import decontaminate, jaccard, kneser, mixing, templates
from fewpass.llm.common import remove, shared_folder, stage, swept, table


def quality(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    return kneser.keep_good(docs, table(spark, sf_dir, "labels"))


def lines(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    return templates.drop_templates(docs)


def near_copies(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    return jaccard.keep_one(docs)


def benchmark(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    return decontaminate.drop_contaminated(docs, table(spark, sf_dir, "benchmark"))


def mix(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    return mixing.curriculum(docs, stage=lambda df: stage(df, "sizes"))


STAGES = [
    ("quality_classifier", quality),
    ("line_dedup", lines),
    ("jaccard_join", near_copies),
    ("benchmark_decontamination", benchmark),
    ("mixing", mix),
]
#: No SQL form: perplexity, template mining and component search are tested against brute force.
ORACLE_SQL = None


def run(spark: SparkSession, sf_dir: str) -> DataFrame:
    docs = table(spark, sf_dir, "documents")
    folder, before = f"{shared_folder(spark)}/pipeline-{uuid.uuid4().hex}", None
    for name, step in STAGES:
        path = f"{folder}/{name}"
        with swept(spark):
            step(spark, docs, sf_dir).write.parquet(path)
        docs = spark.read.parquet(path)
        if before:
            remove(spark, [before])  # what the stage after it has read
        before = path
    return docs
