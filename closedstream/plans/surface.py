"""The SQL surface: functions and a table function under the names of the Python ones."""

from __future__ import annotations

import pandas as pd
from pyspark.sql import DataFrame, SparkSession, functions as F

from closedstream.functions import patterns as P, trees
from closedstream.functions.storage import importable


@F.udtf(returnType="code array<int>")
class Subpatterns:
    """All subtrees of a code of at most ``max_size`` nodes, one a row."""

    def eval(self, code: list[int], max_size: int):
        for t in sorted(P.subpatterns("ordered", tuple(code), max_size)):
            yield (list(t),)


@F.udtf(returnType="code array<int>")
class Grow:
    """Codes of one node more: ``right_spine``, ``anywhere`` or ``root``."""

    def eval(self, code: list[int], place: str):
        for t in sorted(P.grow(tuple(code), place)):
            yield (list(t),)


def _contains(kind: str):
    @F.pandas_udf("boolean")
    def contains(big: pd.Series, small: pd.Series) -> pd.Series:
        return pd.Series([P.contains(kind, tuple(map(int, b)), tuple(map(int, s))) for b, s in zip(big, small)])

    return contains


def _text(kind: str):
    @F.pandas_udf("string")
    def text(col: pd.Series) -> pd.Series:
        return col.map(lambda c: ",".join(str(int(x)) for x in c))

    return text


def register(spark: SparkSession, **views: DataFrame) -> None:
    """Functions tree_text, tree_canonical, tree_contains and tree_contains_unordered, table functions subpatterns and
    grow, and a temporary view for each keyword."""
    importable(spark)
    spark.udf.register("tree_text", _text("ordered"))
    spark.udf.register("tree_canonical", trees.canonical())
    spark.udf.register("tree_contains", _contains("ordered"))
    spark.udf.register("tree_contains_unordered", _contains("unordered"))
    spark.udtf.register("subpatterns", Subpatterns)
    spark.udtf.register("grow", Grow)
    for name, df in views.items():
        df.createOrReplaceTempView(name)
