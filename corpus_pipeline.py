"""The corpus pipeline: quality classifier, near-dedup, benchmark decontamination, mixing, token output.

Each stage takes (spark, docs, sf_dir), works on all its predecessor kept and returns a DataFrame; all but the last
return the columns of documents. ``run`` writes each stage's rows to the shared folder and reads them again.

Rows without an id count as documents: quality and decontamination judge each row by its text, near-dedup gives such rows
an id made of their text, above all ids of a table. Rows that share an id and a text are one document.
"""

from __future__ import annotations

from pyspark.sql import DataFrame, SparkSession, functions as F

from closedstream.llm import decontaminate, mixing, near_dedup, orc_tokens, quality
from closedstream.llm.common import importable, settle, staged
from closedstream.llm.queries import table, vocabulary

COLUMNS = ["doc_id", "text", "lang", "source", "n_chars"]


def quality_stage(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """Rows whose text the classifier rejects go. The model is fitted on the labelled training rows of the input."""
    importable(spark)
    model = quality.fitted(docs, table(spark, sf_dir, "labels"))
    shared = spark.sparkContext.broadcast(model)

    def run(batches):
        import numpy as np
        import pyarrow as pa

        from closedstream.llm.common import slices

        for rows, data, offsets in slices(batches):
            keep = np.array([shared.value.score(f) >= quality.THRESHOLD for f in quality.features(data, offsets)])
            yield rows.filter(pa.array(keep))

    d = docs.select(*COLUMNS)
    return d.mapInArrow(run, d.schema)


def near_dedup_stage(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """One document of each group of near-duplicates stays: the one of the least id; rows with an id go before rows
    without one. Of rows that share id and text one stays."""
    importable(spark)
    own = F.lit(1 << 62) + F.expr("xxhash64(coalesce(text, '')) & 4611686018427387903")
    d = docs.select(*COLUMNS, F.coalesce(F.col("doc_id").cast("long"), own).alias("_id"))
    gone = near_dedup.deduplicated(d.select(F.col("_id").alias("doc_id"), "text")).filter("not kept").select(F.col("doc_id").alias("_id")).distinct()
    many = staged(d.groupBy("_id").agg(F.count(F.lit(1)).alias("n")).filter("n > 1").select("_id"), "pipeline-repeated")
    if many.isEmpty():
        return d.join(gone, "_id", "left_anti").select(*COLUMNS)
    kept = staged(d.join(gone, "_id", "left_anti"), "pipeline-kept")
    one = kept.join(many, "_id", "left_semi").groupBy("_id", F.sha2("text", 256)).agg(F.min(F.struct(*COLUMNS)).alias("r")).select("r.*")
    return kept.join(many, "_id", "left_anti").select(*COLUMNS).unionByName(one)


def decontamination_stage(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """Rows that hold a test passage go; each is judged by its text, so no join is needed."""
    importable(spark)
    return decontaminate.clean(docs.select(*COLUMNS), table(spark, sf_dir, "benchmark"))


def mixing_stage(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """Each document once for each shard that drew it; files hold whole runs of a shard, shuffled within."""
    importable(spark)
    m = mixing.mixed(docs, keep=tuple(COLUMNS)).withColumn("shard", F.explode("shards"))
    return m.repartition("shard", F.substring("place", 1, 2)).sortWithinPartitions("shard", "place").select(*COLUMNS)


def token_stage(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """Token ids in ORC, read back: doc_id, start, n_tokens, ids_crc32."""
    importable(spark)
    return orc_tokens.encoded(docs, vocabulary("word_bpe_49k.json"))


STAGES = [("quality", quality_stage), ("near_dedup", near_dedup_stage), ("decontaminate", decontamination_stage), ("mix", mixing_stage), ("tokens", token_stage)]
#: Learning, similarity joins and tokenizers have no SQL; tests hold the rows against a brute-force version.
ORACLE_SQL = None


def run(spark: SparkSession, sf_dir: str) -> DataFrame:
    docs = table(spark, sf_dir, "documents")
    for name, stage in STAGES[:-1]:
        docs = staged(stage(spark, docs, sf_dir), f"pipeline-{name}")
        settle(spark)
    return STAGES[-1][1](spark, docs, sf_dir)
