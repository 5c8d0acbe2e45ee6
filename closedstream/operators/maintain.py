"""Maintenance of a closed set as DataFrame operations: merge, remove, cover, supports. Columns code, size, support."""

from __future__ import annotations

from pyspark.sql import DataFrame, functions as F

from closedstream.functions import patterns as P, trees
from closedstream.functions.storage import importable
from closedstream.operators import itemsets, mining

PAIR_BLOCK = 20_000
#: Patterns of one batch that are sent out; more go by joins instead. Larger patterns are tested, not listed.
BELOW, LISTED_SIZE = 200_000, 12
#: Pairs of closed patterns that are intersected one by one; more are an error that names the other way.
PAIRS = 20_000_000
Found = list[tuple[P.Code, int]]


def below(shapes: DataFrame, kind: str = "ordered", max_size: int | None = None) -> Found | None:
    """All patterns of a batch with their supports, and the empty one with the number of transactions; None if there are too many to hold."""
    found = mining.frequent(shapes, kind, 1, max_size).select("code", "support")
    every = found.unionByName(shapes.agg(F.sum("weight").alias("support")).select(F.array().cast("array<int>").alias("code"), F.coalesce("support", F.lit(0)).alias("support")))
    rows = every.limit(BELOW + 1).collect()
    return None if len(rows) > BELOW else [(tuple(r.code), r.support) for r in rows]


def above(closed: DataFrame, codes: list[P.Code], kind: str = "ordered", max_size: int | None = None, proper: bool = False) -> DataFrame:
    """code, support: the largest support of the closed patterns that contain each code (properly, if asked). One narrow
    pass over the closed patterns; each task sends one row a code at most."""
    importable(closed.sparkSession)
    held = closed.sparkSession.sparkContext.broadcast(frozenset(codes))

    def run(batches):
        import pandas as pd

        best: dict[P.Code, int] = {}
        for b in batches:
            for c, s in zip(b["code"], b["support"]):
                code = tuple(int(x) for x in c)
                if len(code) > LISTED_SIZE and (max_size is None or max_size > LISTED_SIZE // 2):
                    inside = (t for t in held.value if len(t) <= len(code) and t and P.contains(kind, code, t))
                else:
                    inside = (P.subpatterns(kind, code, max_size) & held.value) if code else ((),)
                for t in inside:
                    if s > best.get(t, 0) and not (proper and t == code):
                        best[t] = int(s)
        if best:
            yield pd.DataFrame({"code": [list(t) for t in best], "support": list(best.values())})

    return closed.select("code", "support").mapInPandas(run, "code array<int>, support long").groupBy("code").agg(F.max("support").alias("support"))


def add(a: DataFrame, batch: Found, kind: str = "ordered", max_size: int | None = None) -> DataFrame:
    """Closed set after a batch is added, from the closed set and all patterns of the batch. Only patterns below the batch
    change: the others keep their supports, and so do those above them. A pattern of the batch can only tie with another
    one of the batch, as it gained transactions that no pattern outside has, so closedness needs one-step neighbours there alone."""
    new = a.sparkSession.createDataFrame([(list(c), s) for c, s in batch], "code array<int>, more long")
    known = above(a, [c for c, _ in batch], kind, max_size)
    total = mining.sized(new.join(known, "code", "left").select("code", (F.col("more") + F.coalesce("support", F.lit(0))).alias("support")), kind).select("code", "size", "support")
    changed = mining.closed(total.filter("size > 0"), kind).unionByName(total.filter("size = 0"))
    return a.join(F.broadcast(new.select("code")), "code", "left_anti").select("code", "size", "support").unionByName(changed)


def drop(a: DataFrame, batch: Found, kind: str = "ordered", max_size: int | None = None, min_sup: int = 1) -> DataFrame:
    """Closed set after a batch is removed. Only patterns below the batch lose support; one of them goes if it falls below
    ``min_sup`` or ties with a closed pattern above it. Nothing becomes closed."""
    gone = a.sparkSession.createDataFrame([(list(c), s) for c, s in batch], "code array<int>, less long")
    left = a.join(F.broadcast(gone), "code", "left").withColumn("hit", F.col("less").isNotNull()).withColumn("support", F.col("support") - F.coalesce("less", F.lit(0)))
    left = left.filter((F.col("support") >= min_sup) | (F.col("size") == 0)).select("code", "size", "support", "hit")
    over = above(left, [c for c, _ in batch if c], kind, max_size, proper=True).withColumnRenamed("support", "over")
    kept = left.filter("hit").join(over, "code", "left").filter("over IS NULL OR over < support OR size = 0")
    return left.filter("not hit").select("code", "size", "support").unionByName(kept.select("code", "size", "support"))


def expand(closed: DataFrame, kind: str = "ordered", max_size: int | None = None) -> DataFrame:
    """code, support of everything below the closed patterns: lossless."""
    importable(closed.sparkSession)
    return closed.select(F.explode(trees.subpatterns_of(kind, max_size)("code")).alias("code"), "support").groupBy("code").agg(F.max("support").alias("support"))


def support_of(closed: DataFrame, patterns: DataFrame, kind: str = "ordered") -> DataFrame:
    return patterns.select("code").distinct().join(expand(closed, kind), "code", "left").select("code", F.coalesce("support", F.lit(0)).alias("support"))


def _common(a: DataFrame, b: DataFrame, kind: str, max_size: int | None) -> DataFrame:
    """Maximal common subpatterns of pairs. The batch's codes are sent out in blocks of a checked size."""
    n = b.count()
    if n * (m := a.count()) > PAIRS:
        raise ValueError(f"{m} by {n} closed patterns: too many pairs to intersect; use method='expand', or add()")
    blocks, out = max(1, -(-n // PAIR_BLOCK)), None
    for k in range(blocks):
        held = a.sparkSession.sparkContext.broadcast([tuple(r.code) for r in b.filter(F.pmod(F.xxhash64("code"), F.lit(blocks)) == k).select("code").collect()])

        def run(batches, held=held):
            import pandas as pd

            for part in batches:
                found = {t for code in part["code"] for other in held.value for t in P.common(kind, tuple(int(x) for x in code), other, max_size)}
                if found:
                    yield pd.DataFrame({"code": [list(t) for t in found]})

        one = a.select("code").mapInPandas(run, "code array<int>")
        out = one if out is None else out.unionByName(one)
    return out


def close_within(found: DataFrame, kind: str, max_size: int | None = None) -> DataFrame:
    """Keeps what no proper superpattern of the same table ties with. Equal support is part of the join key."""
    below = found.select(F.col("code").alias("top"), "support", F.explode(trees.subpatterns_of(kind, max_size)("code")).alias("code")).filter("top <> code").select("code", "support").distinct()
    return found.join(below, ["code", "support"], "left_anti")


def merge(a: DataFrame, b: DataFrame, kind: str = "ordered", method: str = "intersect", max_size: int | None = None) -> DataFrame:
    """Closed set of both from the closed sets of each.

    ``intersect``: candidates are the two sets and the maximal common subpatterns of pairs. ``expand``: all patterns below
    either side with summed supports, no pairs at all; better where the two sets are large and their patterns small. For
    itemsets it visits closed sets only, and lists nothing.
    """
    importable(a.sparkSession)
    if kind == "itemset" and method == "expand" and max_size is None:
        return itemsets.merge(a, b)
    ea, eb = expand(a, kind, max_size), expand(b, kind, max_size)
    both = ea.unionByName(eb).groupBy("code").agg(F.sum("support").alias("support"))
    if method == "expand":
        return mining.closed(mining.sized(both, kind).select("code", "size", "support"), kind)
    codes = a.select("code").unionByName(b.select("code")).unionByName(_common(a, b, kind, max_size)).distinct()
    return mining.sized(close_within(codes.join(both, "code"), kind, max_size), kind).select("code", "size", "support")


def remove(c: DataFrame, gone: DataFrame, kind: str = "ordered", min_sup: int = 1, check: str = "support", max_size: int | None = None, txns: DataFrame | None = None) -> DataFrame:
    """Closed set after removal of transactions whose closed set is ``gone``. Only supports of their subpatterns change.

    ``check='intersection'`` decides closedness from the remaining transactions (``txns``, with code) instead.
    """
    if kind == "itemset" and check == "support" and max_size is None:
        return itemsets.remove(c, gone, min_sup)
    less = expand(gone, kind, max_size).withColumnRenamed("support", "less")
    left = c.join(less, "code", "left").select("code", "size", (F.col("support") - F.coalesce("less", F.lit(0))).alias("support")).filter(F.col("support") >= min_sup)
    if check == "intersection":
        full = mining.frequent(mining.compact(txns, kind), kind, min_sup, max_size)
        return left.join(mining.closed(full, kind).select("code"), "code", "left_semi")
    return close_within(left, kind, max_size).select("code", "size", "support")


def cover(closed: DataFrame, kind: str = "ordered", complete: bool = False) -> DataFrame:
    """sub_code, super_code: neighbours in the lattice. ``complete`` says that itemsets come with all their intersections,
    as the closed sets of at least some support do; then neighbours are found without the other pairs."""
    importable(closed.sparkSession)
    if kind == "itemset":
        below = itemsets.pairs(closed.select("code", F.lit(0).cast("long").alias("support")), complete).select("sub_code", "super_code")
        if complete:
            return below
    else:
        codes = closed.select("code")
        below = closed.select(F.col("code").alias("super_code"), F.explode(trees.subpatterns_of(kind)("code")).alias("code")).filter("super_code <> code").join(codes, "code", "left_semi").select(F.col("code").alias("sub_code"), "super_code")
    far = below.join(below.select(F.col("sub_code").alias("super_code"), F.lit(1).alias("x"), F.col("super_code").alias("over")), "super_code").select("sub_code", F.col("over").alias("super_code")).distinct()
    return below.join(far, ["sub_code", "super_code"], "left_anti")
