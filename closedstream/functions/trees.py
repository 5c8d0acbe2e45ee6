"""Depth codes as DataFrame columns: native expressions wherever the built-in functions can say it."""

from __future__ import annotations

import pandas as pd
from pyspark.sql import Column, DataFrame, functions as F

from closedstream.functions import patterns as P


def text(code: Column | str) -> Column:
    return F.array_join(F.transform(code, lambda x: x.cast("string")), ",")


def encode(df: DataFrame, keys: list[str], order: list[str], step: Column) -> DataFrame:
    """Depth code of each group of rows: the root, then a walk whose depth moves by ``step`` and never leaves depth 1 upwards.

    One shuffle by key; the fold works on streams too, where window functions don't.
    """
    rows = F.array_sort(F.collect_list(F.struct(*order, step.cast("int").alias("step"))))
    walk = F.aggregate(rows, F.array(F.lit(0)), lambda acc, e: F.array_append(acc, F.greatest(F.lit(1), F.element_at(acc, -1) + e["step"])))
    return df.groupBy(*keys).agg(walk.alias("code"))


def from_parents(df: DataFrame, tree: str, node: str, parent: str, order: str) -> DataFrame:
    """Depth codes from (node, parent) rows, by levels; the loop ends with the deepest tree."""
    level = df.filter(F.col(parent).isNull()).select(tree, node, F.array(F.struct(F.col(order).alias("o"), F.col(node).alias("n"))).alias("path"))
    every, rest = level, df.filter(F.col(parent).isNotNull())
    while True:
        level = level.withColumnRenamed(node, "_up").join(rest, [tree], "inner").filter(F.col(parent) == F.col("_up")).select(tree, node, F.array_append("path", F.struct(F.col(order).alias("o"), F.col(node).alias("n"))).alias("path"))
        if level.isEmpty():
            break
        every = every.unionByName(level)
    return every.groupBy(tree).agg(F.transform(F.array_sort(F.collect_list("path")), lambda p: F.size(p) - 1).alias("code"))


def nodes(df: DataFrame, *keys: str) -> DataFrame:
    """keys, pos, depth, parent_pos, n_children of each node (positions from 0; the root's parent is null)."""
    exploded = df.select(*keys, "code", F.posexplode("code").alias("pos", "depth"))
    before = F.slice("code", F.lit(1), F.col("pos"))
    parent = F.array_position(F.reverse(before), F.col("depth") - 1)
    after = F.slice("code", F.col("pos") + 2, F.greatest(F.lit(0), F.size("code") - F.col("pos") - 1))
    # children: entries one deeper before the first that is not below this node
    end = F.aggregate(after, F.struct(F.lit(True).alias("on"), F.lit(0).alias("n")), lambda s, x: F.struct((s["on"] & (x > F.col("depth"))).alias("on"), (s["n"] + (s["on"] & (x == F.col("depth") + 1)).cast("int")).alias("n")))["n"]
    return exploded.select(*keys, "pos", "depth", F.when(F.col("depth") > 0, F.col("pos") - parent).cast("int").alias("parent_pos"), end.alias("n_children"))


def is_valid(code: str) -> Column:
    pairs = F.zip_with(F.slice(code, F.lit(2), F.size(code)), F.slice(code, F.lit(1), F.greatest(F.size(code) - 1, F.lit(0))), lambda d, p: (d >= 1) & (d <= p + 1))
    return (F.size(code) > 0) & (F.element_at(code, 1) == 0) & F.forall(pairs, lambda x: x)


def stats(df: DataFrame, *keys: str) -> DataFrame:
    leaves = F.size(F.filter(F.sequence(F.lit(1), F.size("code")), lambda i: (i == F.size("code")) | (F.get("code", i) <= F.get("code", i - 1))))
    return df.select(*keys, F.size("code").alias("n_nodes"), F.array_max("code").alias("height"), leaves.alias("leaves"), F.size(F.filter("code", lambda d: d == 1)).alias("root_children"))


def bottom_up(code: str, pos: Column) -> Column:
    """The whole subtree at position ``pos`` (from 0), rebased."""
    top = F.get(code, pos)
    tail = F.slice(code, pos + 1, F.size(code) - pos)
    length = F.aggregate(F.slice(tail, F.lit(2), F.size(tail)), F.struct(F.lit(True).alias("on"), F.lit(1).alias("n")), lambda s, d: F.struct((s["on"] & (d > top)).alias("on"), (s["n"] + (s["on"] & (d > top)).cast("int")).alias("n")))["n"]
    return F.transform(F.slice(tail, F.lit(1), length), lambda d: d - top)


def components(code: str) -> Column:
    at = F.filter(F.sequence(F.lit(0), F.size(code) - 1), lambda i: F.get(code, i) == 1)
    return F.transform(at, lambda i: bottom_up(code, i))


def reductions(code: str) -> Column:
    """One node less, ordered trees: any leaf, or a root with one child."""
    leaf = F.filter(F.sequence(F.lit(1), F.size(code)), lambda i: (i > 1) & ((i == F.size(code)) | (F.get(code, i) <= F.get(code, i - 1))))
    cut = F.transform(leaf, lambda i: F.concat(F.slice(code, F.lit(1), i - 1), F.slice(code, i + 1, F.size(code) - i)))
    root = F.when(F.size(F.filter(code, lambda d: d == 1)) == 1, F.array(F.transform(F.slice(code, F.lit(2), F.size(code)), lambda d: d - 1))).otherwise(F.array().cast("array<array<int>>"))
    return F.array_distinct(F.concat(cut, root))


# --- Arrow UDFs for what higher-order functions can't say; one call for each distinct code -----------------------
def _codes(f, kind: str):

    @F.pandas_udf("array<array<int>>")
    def udf(col: pd.Series) -> pd.Series:
        return col.map(lambda c: [list(x) for x in sorted(f(kind, tuple(int(v) for v in c)))])

    return udf


def reductions_of(kind: str):
    return reductions if kind == "ordered" else _codes(P.reductions, kind)


def subpatterns_of(kind: str, max_size: int | None = None):
    return _codes(lambda k, c: P.subpatterns(k, c, max_size), kind)


def grown(where: str):
    return _codes(lambda k, c: P.grow(c, where, k), "ordered")


def canonical():

    @F.pandas_udf("array<int>")
    def canonical_code(col: pd.Series) -> pd.Series:
        return col.map(lambda c: list(P.canonical(tuple(int(v) for v in c))))

    return canonical_code


def contains_in(kind: str):

    @F.pandas_udf("boolean")
    def contains(big: pd.Series, small: pd.Series) -> pd.Series:
        return pd.Series([P.contains(kind, tuple(map(int, b)), tuple(map(int, s))) for b, s in zip(big, small)])

    return contains
