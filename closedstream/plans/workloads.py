"""The experiment workloads on the given tables."""

from __future__ import annotations

from pyspark.sql import DataFrame, SparkSession, functions as F

from closedstream.functions import patterns as P
from closedstream.operators import lattice, measures, mining
from closedstream.operators.baselines import LabelledBatchBaseline
from closedstream.operators.relaxed import Linear, Logarithmic
from closedstream.sources import trees as src
from closedstream.streaming.miners import AdaptiveClosedMiner

Groups = list[list[tuple[P.Code, int]]]


def grouped(txns: DataFrame, size: int) -> Groups:
    """Transactions with a dense tid as groups of ``size``, compacted; streamed to the driver group by group."""
    out: dict[int, list] = {}
    for r in txns.groupBy(F.floor(F.col("tid") / size).alias("g"), "code").agg(F.count(F.lit(1)).alias("w")).orderBy("g", "code").toLocalIterator():
        out.setdefault(r.g, []).append((tuple(r.code), r.w))
    return [out[g] for g in sorted(out)]


def scaling(spark: SparkSession, sf_dir: str, kind: str = "ordered", parts: int = 4, copies: int = 1, max_size: int = 4) -> list[dict]:
    """E1 and E2: seconds and state of each prefix, incremental miner against re-mining and the labelled baseline."""
    trees_ = src.order_trees(spark, sf_dir)
    if copies > 1:
        trees_ = trees_.join(spark.range(copies).select((F.col("id") * 10**9).alias("copy"))).select((F.col("tid") + F.col("copy")).alias("tid"), "code")
    t = src.dense_tid(trees_, "tid_").select("tid", "code") if "tid_" in trees_.columns else src.dense_tid(trees_.withColumnRenamed("tid", "k"), "k").select("tid", "code")
    t = t.cache()
    n = t.count()
    state, spent, out = lattice.Lattice(kind, max_size), 0.0, []
    for i in range(1, parts + 1):
        lo, hi = n * (i - 1) // parts, n * i // parts
        batch = t.filter((F.col("tid") >= lo) & (F.col("tid") < hi))
        _, s = measures.timed(lambda b=batch: state.add([(tuple(r.code), r.weight) for r in mining.compact(b, kind).collect()]))
        spent += s
        prefix = t.filter(F.col("tid") < hi)
        again, batch_s = measures.timed(lambda p=prefix: mining.BatchClosedMiner(kind, 1, max_size).mine(p).count())
        base, base_s = measures.timed(lambda p=prefix: LabelledBatchBaseline(max_size, kind=kind).mine(p).count())
        out.append({"trees": hi, "incremental_s": spent, "remine_s": batch_s, "labelled_s": base_s, "closed": len(state), "remined": again, "labelled": base, **measures.footprint()})
    t.unpersist()
    return out


def drift_groups(spark: SparkSession, sf_dir: str, quarter: int, batch: int) -> Groups:
    """E3: order trees, quarters 2 and 4 replaced by four small trees."""
    small = [(0, 1), (0, 1, 1), (0, 1, 2), (0, 1, 2, 2)]
    t = src.dense_tid(src.order_trees(spark, sf_dir).withColumnRenamed("tid", "k"), "k").filter(F.col("tid") < 4 * quarter)
    pool = F.array(*[F.array(*map(F.lit, c)) for c in small])
    odd = (F.floor(F.col("tid") / quarter) % 2) == 1
    return grouped(t.select("tid", F.when(odd, F.element_at(pool, (F.col("tid") % 4 + 1).cast("int"))).otherwise(F.col("code")).alias("code")), batch)


def drift_curves(groups: Groups, windows: tuple[int, ...], kind: str = "ordered", max_size: int | None = 5, delta: float = 0.002) -> dict[str, list[tuple[int, int]]]:
    """(transactions, closed patterns) of the incremental, sliding and adaptive miners."""
    out: dict[str, list[tuple[int, int]]] = {}
    grow = lattice.Lattice(kind, max_size)
    adaptive = AdaptiveClosedMiner("window", kind, max_size=max_size, delta=delta)
    slides = {w: (lattice.Lattice(kind, max_size), []) for w in windows}
    n = 0
    for g in groups:
        n += sum(w for _, w in g)
        grow.add(g)
        out.setdefault("incremental", []).append((n, len(grow)))
        for w, (state, held) in slides.items():
            state.add(g)
            held.append(g)
            while sum(x for h in held for _, x in h) > w:
                state.drop(held.pop(0))
            out.setdefault(f"sliding_{w}", []).append((n, len(state)))
        adaptive.observe(g)
        out.setdefault("adaptive", []).append((n, len(adaptive)))
    return out


def strategies(groups: Groups, kind: str = "ordered", max_size: int | None = None, delta: float = 0.002) -> dict[str, AdaptiveClosedMiner]:
    """E4: both adaptive strategies on the scripted stream."""
    out = {s: AdaptiveClosedMiner(s, kind, max_size=max_size, delta=delta) for s in ("window", "per_pattern")}
    for g in groups:
        for m in out.values():
            m.observe(g)
    return out


def intervals(spark: SparkSession, sf_dir: str, source: str = "sessions", min_sup: int = 1, max_size: int | None = None, counts: tuple[int, ...] = (10, 100, 1000, 10000)) -> list[tuple[str, int | None, int]]:
    """E5: number of closed patterns by number of intervals; the exact count has no interval number."""
    t = {"sessions": src.session_trees, "orders": src.order_trees, "visits": src.visit_trees}[source](spark, sf_dir)
    shapes = mining.compact(t).cache()
    total = shapes.agg(F.sum("weight")).first()[0]
    found = mining.frequent(shapes, "ordered", min_sup, max_size).cache()
    out = [("exact", None, mining.closed(found).count())] + measures.interval_curve(found, "ordered", total, [c(n) for c in (Linear, Logarithmic) for n in counts])
    found.unpersist()
    shapes.unpersist()
    return out
