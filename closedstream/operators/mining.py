"""Batch mining: compact equal transactions, find frequent patterns, keep the closed ones.

Frequent patterns come in three equivalent ways. ``enumerate``: each distinct shape lists its subpatterns once, and one
aggregation sums weights; right for small shapes. ``occurrence``: occurrences grow level by level by joins with the
nodes of their shape, infrequent patterns stop growing. ``candidates``: each level's candidates, grown from the frequent
ones, are tested against shapes; right where a shape has very many occurrences of few patterns. ``auto`` estimates the
number of occurrences on a sample of shapes and takes one of the three. Listing more than a bounded number of subpatterns
of one shape is an error that says so. Closed itemsets of exact support are found without listing (:mod:`itemsets`).
"""

from __future__ import annotations

import math
from collections.abc import Iterator
from dataclasses import dataclass

from pyspark.sql import DataFrame, functions as F

from closedstream.functions import patterns as P, trees
from closedstream.functions.storage import importable, saved
from closedstream.operators import itemsets
from closedstream.operators.relaxed import Exact

BROADCAST_PATTERNS = 200_000


def compact(txns: DataFrame, kind: str = "ordered") -> DataFrame:
    """code, weight: exact, as support counts transactions. Unordered trees are made canonical once for each distinct code."""
    shapes = txns.groupBy("code").agg(F.count(F.lit(1)).alias("weight"))
    if kind == "unordered":
        shapes = shapes.select(trees.canonical()("code").alias("code"), "weight").groupBy("code").agg(F.sum("weight").alias("weight"))
    return shapes


def threshold(min_sup: int | float, total: int) -> int:
    return min_sup if isinstance(min_sup, int) else math.ceil(min_sup * total)


def sized(df: DataFrame, kind: str) -> DataFrame:
    n = F.size(F.filter("code", lambda x: x != P.BREAK)) if kind == "sequence" else F.size("code")
    return df.withColumn("size", n.cast("int"))


def estimate(shapes: DataFrame, max_size: int | None = None, sample: int = 20_000) -> tuple[float, float]:
    """(largest, sum) of the occurrences of the shapes' subtrees, from at most about ``sample`` shapes, scaled up."""
    importable(shapes.sparkSession)
    n = shapes.count()
    part = shapes.select("code") if n <= sample else shapes.select("code").sample(sample / n, seed=1)

    def run(batches: Iterator) -> Iterator:
        import pandas as pd

        for b in batches:
            yield pd.DataFrame({"n": [P.occurrences(tuple(int(x) for x in c), max_size) for c in b["code"]]})

    r = part.mapInPandas(run, "n double").agg(F.max("n").alias("top"), F.sum("n").alias("total")).first()
    return r.top or 0.0, (r.total or 0.0) * max(1.0, n / sample)


def choose(shapes: DataFrame, kind: str = "ordered", min_sup: int = 1, max_size: int | None = None, most: float = 50_000, rows: float = 5e7) -> str:
    """The strategy for some shapes. Few occurrences a shape: list them. Many, but few in all: grow them level by level and
    prune, if there is something to prune by. Else test candidates."""
    if kind not in ("ordered", "unordered"):
        top = shapes.agg(F.max(F.size("code"))).first()[0] or 0
        return "enumerate" if top <= 15 or max_size is not None and top**max_size <= most else "candidates"
    top, total = estimate(shapes, max_size)
    return "enumerate" if top <= most else "occurrence" if total <= rows and min_sup > 1 else "candidates"


def frequent(shapes: DataFrame, kind: str = "ordered", min_sup: int = 1, max_size: int | None = None, strategy: str = "enumerate", prune: bool = True) -> DataFrame:
    """code, size, support of every pattern with at least ``min_sup`` transactions (and at most ``max_size`` nodes)."""
    importable(shapes.sparkSession)
    if strategy == "auto":
        strategy = choose(shapes, kind, min_sup, max_size)
    if strategy == "enumerate" or kind in ("itemset", "sequence") and strategy == "occurrence":
        each = shapes.select(F.explode(trees.subpatterns_of(kind, max_size)("code")).alias("code"), "weight")
        found = each.groupBy("code").agg(F.sum("weight").alias("support")).filter(F.col("support") >= min_sup)
    elif strategy == "occurrence":
        found = _by_occurrence(shapes, kind, min_sup, max_size, prune)
    else:
        found = _by_candidates(shapes, kind, min_sup, max_size)
    return sized(found, kind).select("code", "size", "support")


def _by_occurrence(shapes: DataFrame, kind: str, min_sup: int, max_size: int | None, prune: bool) -> DataFrame:
    shapes = saved(shapes.select(F.monotonically_increasing_id().alias("shape"), "code", "weight"))
    node = saved(trees.nodes(shapes.select("shape", "code"), "shape").select("shape", "pos", "depth", "parent_pos").repartition("shape"))
    occ = node.select("shape", F.array("pos").alias("members"), F.array(F.lit(0)).alias("code"))
    found, level = None, 1
    while True:
        if kind == "unordered":
            names = occ.select("code").distinct().withColumn("key", trees.canonical()("code"))
            occ = occ.join(names, "code")
        else:
            occ = occ.withColumn("key", F.col("code"))
        support = saved(occ.select("shape", "key").distinct().join(shapes.select("shape", "weight"), "shape").groupBy("key").agg(F.sum("weight").alias("support")).filter(F.col("support") >= min_sup))
        if support.isEmpty():
            break
        found = support if found is None else found.unionByName(support)
        if max_size is not None and level >= max_size:
            break
        if prune:
            occ = occ.join(support.select("key"), "key", "left_semi")
        new = F.array_append("code", F.element_at("code", F.array_position("members", F.col("parent_pos")).cast("int")) + 1)
        n = node.withColumnRenamed("shape", "_s")
        occ = occ.join(n, (F.col("shape") == F.col("_s")) & (F.col("pos") > F.element_at("members", -1)) & F.array_contains("members", F.col("parent_pos")))
        occ = saved(occ.select("shape", F.array_append("members", F.col("pos")).alias("members"), new.alias("code")))
        level += 1
    if found is None:
        return shapes.select("code", F.col("weight").alias("support")).limit(0)
    return found.select(F.col("key").alias("code"), "support")


def _tested(shapes: DataFrame, kind: str, codes: list[P.Code]) -> DataFrame:
    """Support of given patterns by scanning shapes; the patterns' number is checked before they are sent out."""
    if len(codes) > BROADCAST_PATTERNS:
        raise ValueError(f"{len(codes)} candidates at one level; use strategy='enumerate' or a higher min_sup")
    held = shapes.sparkSession.sparkContext.broadcast(codes)

    def run(batches: Iterator) -> Iterator:
        import pandas as pd

        total = [0] * len(held.value)
        for b in batches:
            for code, w in zip(b["code"], b["weight"]):
                big = tuple(int(x) for x in code)
                for i, small in enumerate(held.value):
                    if P.contains(kind, big, small):
                        total[i] += w
        rows = [(list(c), t) for c, t in zip(held.value, total) if t]
        if rows:
            yield pd.DataFrame(rows, columns=["code", "support"])

    return shapes.mapInPandas(run, "code array<int>, support long").groupBy("code").agg(F.sum("support").alias("support"))


def _by_candidates(shapes: DataFrame, kind: str, min_sup: int, max_size: int | None) -> DataFrame:
    """Levels of candidates: right-spine growth (trees), or one more item; canonical ones only, known subpatterns only."""
    shapes = saved(shapes)
    schema = "code array<int>, support long"
    if kind in ("ordered", "unordered"):
        level = [(0,)]
    else:
        items = shapes.select(F.explode("code").alias("i")).filter(F.col("i") != P.BREAK).distinct().collect()
        level = sorted((r.i,) for r in items)
    out: list[tuple[list[int], int]] = []
    while level:
        rows = [(tuple(r.code), r.support) for r in _tested(shapes, kind, level).filter(F.col("support") >= min_sup).collect()]
        out += [(list(c), s) for c, s in rows]
        known = {c for c, _ in rows}
        if not known or max_size is not None and P.size(kind, next(iter(known))) >= max_size:
            break
        if kind in ("ordered", "unordered"):
            new = {c for k in known for c in P.grow(k, kind=kind)}
        elif kind == "itemset":
            single = {x for k in known for x in k}
            new = {tuple(sorted({*k, x})) for k in known for x in single if x not in k}
        else:
            single = {x for k in known for x in k if x != P.BREAK}
            new = {c for k in known for x in single for c in (P.sequence([*P.elements(k), {x}]), P.sequence([*P.elements(k)[:-1], P.elements(k)[-1] | {x}])) if P.size(kind, c) == P.size(kind, k) + 1}
        level = sorted(c for c in new if P.reductions(kind, c) <= known)
    return shapes.sparkSession.createDataFrame(out, schema)


def closed(found: DataFrame, kind: str = "ordered", relax=None, total: int | None = None) -> DataFrame:
    """Patterns with no proper superpattern of equal support, or of support in the same interval with ``relax``.

    One-step neighbours suffice: support only falls upwards, so if any superpattern ties, a neighbour does.
    """
    relax = relax or Exact()
    key = relax.of(F.col("support"), total or 0)
    up = found.select(F.explode(trees.reductions_of(kind)("code")).alias("code"), "support").groupBy("code").agg(F.max("support").alias("above"))
    out = found.join(up, "code", "left").filter(F.col("above").isNull() | (relax.of(F.col("above"), total or 0) != key))
    out = out.drop("above")
    return out if isinstance(relax, Exact) else out.withColumn("interval_id", key)


@dataclass
class BatchClosedMiner:
    """The non-incremental miner: transactions in, closed patterns out."""

    kind: str = "ordered"
    min_sup: int | float = 1
    max_size: int | None = None
    relax: object = None
    strategy: str = "enumerate"
    horizon: str = "universe"  # 'lookahead': closed also against patterns of one node more than max_size
    border: str = "frequent"  # 'exact': interval ties are looked for below min_sup, down to its interval's end

    def mine(self, txns: DataFrame) -> DataFrame:
        importable(txns.sparkSession)
        return self.mine_shapes(compact(txns, self.kind))

    def mine_shapes(self, shapes: DataFrame) -> DataFrame:
        total = None
        if self.relax is not None or not isinstance(self.min_sup, int):
            total = shapes.agg(F.sum("weight")).first()[0] or 0
        low = least = threshold(self.min_sup, total or 0)
        if self.relax is not None and self.border == "exact":
            while low > 1 and self.relax.at(low - 1, total) == self.relax.at(least, total):
                low -= 1
        ahead = self.max_size is not None and self.horizon == "lookahead"
        if self.kind == "itemset" and self.relax is None and not ahead and self.strategy in ("enumerate", "auto"):
            return itemsets.mine(shapes, least, self.max_size)
        found = frequent(shapes, self.kind, low, self.max_size + 1 if ahead else self.max_size, self.strategy)
        out = closed(found, self.kind, self.relax, total).filter(F.col("support") >= least)
        return out.filter(F.col("size") <= self.max_size) if ahead else out
