"""Trees from event streams: watermark, time windows, depth codes without window functions."""

from __future__ import annotations

from pyspark.sql import DataFrame, SparkSession, functions as F

EVENTS = "event_id long, ts timestamp_ntz, user_id long, event_type string, value double, props string"


def events(spark: SparkSession, folder: str, per_trigger: int = 1) -> DataFrame:
    return spark.readStream.schema(EVENTS).option("maxFilesPerTrigger", per_trigger).parquet(folder)


def walk(rows):
    step = lambda e: F.when(e["event_type"].isin("view", "click"), 1).when(e["event_type"] == "purchase", 0).otherwise(-1)
    return F.aggregate(F.array_sort(rows), F.array(F.lit(0)), lambda acc, e: F.array_append(acc, F.greatest(F.lit(1), F.element_at(acc, -1) + step(e))))


def windowed(e: DataFrame, window, late: str | None = "1 hour") -> DataFrame:
    """user_id, start, code of each user's events in each window; works on tables and on streams."""
    e = e.withColumn("ts", F.col("ts").cast("timestamp"))
    if late:
        e = e.withWatermark("ts", late)
    return e.groupBy("user_id", window.alias("w")).agg(walk(F.collect_list(F.struct("ts", "event_id", "event_type"))).alias("code")).select("user_id", F.col("w.start").alias("start"), "code")


def tumbling(e: DataFrame, late: str | None = "1 hour") -> DataFrame:
    return windowed(e, F.window("ts", "1 day"), late)


def sliding(e: DataFrame, late: str | None = "1 hour") -> DataFrame:
    return windowed(e, F.window("ts", "2 days", "1 day"), late)


def sessions(e: DataFrame, gap: str = "4 hours", late: str | None = "1 hour") -> DataFrame:
    return windowed(e, F.session_window("ts", gap), late)
