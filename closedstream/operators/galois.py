"""The Galois pair between transactions and patterns."""

from __future__ import annotations

import pandas as pd
from pyspark.sql import DataFrame, functions as F

from closedstream.functions import patterns as P
from closedstream.functions.storage import importable


def tau(txns: DataFrame, kind: str, patterns: list[P.Code]) -> DataFrame:
    """Transactions that contain all given patterns. A few patterns, tested once for each distinct shape."""
    importable(txns.sparkSession)
    patterns = [tuple(p) for p in patterns]

    @F.pandas_udf("boolean")
    def all_in(col: pd.Series) -> pd.Series:
        return col.map(lambda c: all(P.contains(kind, tuple(int(x) for x in c), p) for p in patterns))

    shapes = txns.select("code").distinct().filter(F.size("code") >= max((len(p) for p in patterns), default=0)).filter(all_in("code"))
    return txns.join(shapes, "code", "left_semi")


def sigma_local(kind: str, codes: list[P.Code]) -> frozenset[P.Code]:
    """Maximal common subpatterns of some transactions, by folding."""
    found: frozenset[P.Code] | None = None
    for code in codes:
        below = P.subpatterns(kind, P.normal(kind, code))
        found = below if found is None else found & below
    return P.maximal(kind, found or frozenset())


def sigma(txns: DataFrame, kind: str) -> DataFrame:
    """Maximal common subpatterns: those below every distinct shape, counted rather than folded, so partial sums do the work."""
    from closedstream.functions import trees

    importable(txns.sparkSession)
    shapes = txns.select("code").distinct()
    n = shapes.count()
    every = shapes.select(F.explode(trees.subpatterns_of(kind)("code")).alias("code")).groupBy("code").agg(F.count(F.lit(1)).alias("n")).filter(F.col("n") == n).select("code")
    below = every.select(F.explode(trees.reductions_of(kind)("code")).alias("code")).distinct()
    return every.join(below, "code", "left_anti")


def sigma_itemset(txns: DataFrame, *keys: str) -> DataFrame:
    """For each group of transactions the items common to all: one set, by counts of items against counts of transactions."""
    n = txns.groupBy(*keys).agg(F.count(F.lit(1)).alias("_n"))
    items = txns.select(*keys, F.explode(F.array_distinct("code")).alias("_i")).groupBy(*keys, "_i").agg(F.count(F.lit(1)).alias("_c"))
    return items.join(n, list(keys)).filter("_c = _n").groupBy(*keys).agg(F.array_sort(F.collect_list("_i")).alias("code"))


def closure(txns: DataFrame, kind: str, pattern: P.Code) -> DataFrame:
    """Maximal common subpatterns of the transactions that contain the pattern."""
    return sigma(tau(txns, kind, [pattern]), kind)


def is_closed(txns: DataFrame, kind: str, pattern: P.Code) -> bool:
    """No member of the closure is a proper superpattern, and the pattern occurs."""
    got = [tuple(r.code) for r in closure(txns, kind, pattern).collect()]
    return bool(got) and not any(c != pattern and P.contains(kind, c, pattern) for c in got)


def closure_union(kind: str, a: list[P.Code] | None, b: list[P.Code] | None) -> frozenset[P.Code]:
    """Closure over a union of datasets from the closures over each; None: no transaction on that side contains the pattern."""
    if a is None or b is None:
        return frozenset(b if a is None else a)
    below = frozenset(t for x in a for y in b for c in P.common(kind, x, y) for t in P.subpatterns(kind, c))
    return P.maximal(kind, below)
