"""The queries of the training-data operators: thin, whole tables, production parameters."""

from __future__ import annotations

from pyspark.sql import DataFrame, SparkSession

from fewpass.llm import decontaminate, forest, jaccard, kneser, mixing, oracles, secrets, suffixes, templates, tokens, toxicity
from fewpass.llm.common import stage, table


def op10_decontamination(spark: SparkSession, sf_dir: str) -> DataFrame:
    found = decontaminate.contamination(table(spark, sf_dir, "documents"), table(spark, sf_dir, "benchmark"))
    return decontaminate.digest_columns(found)


def op1_token_counts(spark: SparkSession, sf_dir: str) -> DataFrame:
    from fewpass import _tokenizer_assets

    return tokens.token_counts(table(spark, sf_dir, "documents"), _tokenizer_assets.path("piece_bpe_32k.model"))


def op6_secrets(spark: SparkSession, sf_dir: str) -> DataFrame:
    from fewpass import _tokenizer_assets

    return secrets.scan(table(spark, sf_dir, "documents"), _tokenizer_assets.path("byte_bpe_50k.tiktoken"))


def op8_mixing(spark: SparkSession, sf_dir: str) -> DataFrame:
    return mixing.per_document(mixing.plan(table(spark, sf_dir, "documents"), stage=lambda df: stage(df, "sizes")))


def op9_toxicity(spark: SparkSession, sf_dir: str) -> DataFrame:
    docs = table(spark, sf_dir, "documents")
    return toxicity.score(docs, toxicity.train(docs, table(spark, sf_dir, "labels")))


def op3_suffix_dedup(spark: SparkSession, sf_dir: str) -> DataFrame:
    return suffixes.remove_repeats(table(spark, sf_dir, "documents")).drop("spans")


def op7_jaccard_join(spark: SparkSession, sf_dir: str) -> DataFrame:
    return jaccard.similar(table(spark, sf_dir, "documents")).select("doc_id", "n_shingles", "component_id")


def op4_hash_forest(spark: SparkSession, sf_dir: str) -> DataFrame:
    return forest.nearest(table(spark, sf_dir, "embeddings"))


def op5_quality(spark: SparkSession, sf_dir: str) -> DataFrame:
    return kneser.judge(table(spark, sf_dir, "documents"), table(spark, sf_dir, "labels"))


def op2_line_dedup(spark: SparkSession, sf_dir: str) -> DataFrame:
    return templates.report(table(spark, sf_dir, "documents"))


QUERIES = {
    "op2_line_dedup": op2_line_dedup,
    "op5_quality": op5_quality,
    "op4_hash_forest": op4_hash_forest,
    "op7_jaccard_join": op7_jaccard_join,
    "op3_suffix_dedup": op3_suffix_dedup,
    "op9_toxicity": op9_toxicity,
    "op8_mixing": op8_mixing,
    "op6_secrets": op6_secrets,
    "op1_token_counts": op1_token_counts,
    "op10_decontamination": op10_decontamination,
}
ORACLES: dict[str, str] = {
    "op3_suffix_dedup": oracles.SUFFIXES,
    "op7_jaccard_join": oracles.JACCARD,
    "op10_decontamination": oracles.DECONTAMINATION,
    "op8_mixing": mixing.ORACLE.format(docs="documents") + mixing.ORACLE_PER_DOCUMENT,
}
