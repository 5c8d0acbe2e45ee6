"""The registered queries of the corpus operators: thin calls over whole tables, and their SQL where SQL can say them."""

from __future__ import annotations

from pyspark.sql import DataFrame, SparkSession, functions as F

from closedstream.llm import decontaminate, language, licenses, mixing, near_dedup, neighbours, orc_tokens, quality, suffix_dedup, toxicity
from closedstream.llm.common import importable


def table(spark: SparkSession, sf_dir: str, name: str) -> DataFrame:
    importable(spark)
    return spark.read.parquet(f"{sf_dir}/{name}.parquet")


def vocabulary(name: str) -> str:
    from closedstream import _tokenizer_assets

    return _tokenizer_assets.path(name)


def op1_suffix_dedup(spark: SparkSession, sf_dir: str) -> DataFrame:
    return suffix_dedup.repeated_spans(table(spark, sf_dir, "documents")).drop("spans")


def op2_quality(spark: SparkSession, sf_dir: str) -> DataFrame:
    return quality.scores(table(spark, sf_dir, "documents"), table(spark, sf_dir, "labels"))


def op4_orc_tokens(spark: SparkSession, sf_dir: str) -> DataFrame:
    return orc_tokens.encoded(table(spark, sf_dir, "documents"), vocabulary("word_bpe_49k.json"))


def op6_mixing(spark: SparkSession, sf_dir: str) -> DataFrame:
    return mixing.mixed(table(spark, sf_dir, "documents")).select("doc_id", "size", "source_size", F.round("target", 4).alias("target"), "taken", F.array_join("shards", ",").alias("shards"))


def op7_language(spark: SparkSession, sf_dir: str) -> DataFrame:
    return language.predictions(table(spark, sf_dir, "documents"), vocabulary("piece_bpe_32k.model"))


def op8_toxicity(spark: SparkSession, sf_dir: str) -> DataFrame:
    return toxicity.scores(table(spark, sf_dir, "documents"), table(spark, sf_dir, "labels"))


def op3_licenses(spark: SparkSession, sf_dir: str) -> DataFrame:
    return licenses.scan(table(spark, sf_dir, "documents")).drop("spans")


def op5_decontaminate(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Contaminated documents only: one row for each of them and each item found in it."""
    return decontaminate.matches(table(spark, sf_dir, "documents"), table(spark, sf_dir, "benchmark")).drop("tiles")


def op9_neighbours(spark: SparkSession, sf_dir: str) -> DataFrame:
    return neighbours.nearest(table(spark, sf_dir, "embeddings"))


def op10_near_dedup(spark: SparkSession, sf_dir: str) -> DataFrame:
    return near_dedup.deduplicated(table(spark, sf_dir, "documents")).drop("class_id")


QUERIES = {f.__name__: f for f in (op1_suffix_dedup, op2_quality, op3_licenses, op4_orc_tokens, op5_decontaminate, op6_mixing, op7_language, op8_toxicity, op9_neighbours, op10_near_dedup)}
ORACLES = {"op6_mixing": f"SELECT doc_id, size, source_size, round(target, 4) AS target, taken, shards FROM ({mixing.ORACLE})"}
