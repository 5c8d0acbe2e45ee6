"""Versioned Parquet state: one folder an epoch, so that a replayed epoch overwrites only itself."""

from __future__ import annotations

from pyspark.sql import DataFrame, SparkSession

SCHEMA = "code array<int>, size int, support long"


class EpochTable:
    def __init__(self, spark: SparkSession, path: str, schema: str = SCHEMA):
        self.spark, self.path, self.schema = spark, path.rstrip("/"), schema

    def epochs(self) -> list[int]:
        p = self.spark._jvm.org.apache.hadoop.fs.Path(self.path)
        fs = p.getFileSystem(self.spark._jsc.hadoopConfiguration())
        if not fs.exists(p):
            return []
        names = [s.getPath() for s in fs.listStatus(p)]
        done = [n.getName() for n in names if fs.exists(self.spark._jvm.org.apache.hadoop.fs.Path(n, "_SUCCESS"))]
        return sorted(int(n.removeprefix("epoch=")) for n in done if n.startswith("epoch="))

    def at(self, epoch: int) -> DataFrame:
        return self.spark.read.schema(self.schema).parquet(f"{self.path}/epoch={epoch}")

    def before(self, epoch: int) -> DataFrame:
        old = [e for e in self.epochs() if e < epoch]
        return self.at(old[-1]) if old else self.spark.createDataFrame([], self.schema)

    def last(self) -> DataFrame:
        e = self.epochs()
        return self.at(e[-1]) if e else self.spark.createDataFrame([], self.schema)

    def commit(self, epoch: int, df: DataFrame) -> DataFrame:
        df.write.mode("overwrite").parquet(f"{self.path}/epoch={epoch}")
        return self.at(epoch)
