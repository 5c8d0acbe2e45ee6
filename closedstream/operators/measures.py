"""What the experiments measure."""

from __future__ import annotations

import resource
import time
from collections.abc import Callable, Iterable

from pyspark.sql import DataFrame, functions as F


def timed(f: Callable[[], object]) -> tuple[object, float]:
    t = time.perf_counter()
    return f(), time.perf_counter() - t


def footprint(state: DataFrame | None = None) -> dict[str, float]:
    """Peak resident MB of this process and its children, and rows and code entries of the state."""
    mb = sum(resource.getrusage(w).ru_maxrss for w in (resource.RUSAGE_SELF, resource.RUSAGE_CHILDREN)) / 1024
    if state is None:
        return {"peak_mb": mb}
    r = state.agg(F.count(F.lit(1)).alias("n"), F.sum(F.size("code")).alias("x")).first()
    return {"peak_mb": mb, "rows": r.n, "entries": r.x or 0}


def interval_curve(found: DataFrame, kind: str, total: int, scales: Iterable) -> list[tuple[str, int, int]]:
    """(scale, intervals, closed patterns)."""
    from closedstream.operators import mining

    return [(type(s).__name__.lower(), s.n, mining.closed(found, kind, s, total).count()) for s in scales]


def detection_delay(curve: list[tuple[int, int, int, bool]], change: int) -> int | None:
    """Transactions from a change to the first cut after it."""
    return next((seen - change for seen, _, _, cut in curve if cut and seen > change), None)


def linearity(points: list[tuple[float, float]]) -> tuple[float, float]:
    """Slope and R squared of a straight line through (n, seconds)."""
    n = len(points)
    mx, my = sum(x for x, _ in points) / n, sum(y for _, y in points) / n
    sxx, sxy = sum((x - mx) ** 2 for x, _ in points), sum((x - mx) * (y - my) for x, y in points)
    syy = sum((y - my) ** 2 for _, y in points)
    return sxy / sxx, 1.0 if syy == 0 else sxy * sxy / (sxx * syy)


def agreement(got: dict, truth: dict) -> dict[str, float]:
    """Precision, recall, Jaccard and largest error of support of an approximate closed set."""
    both = got.keys() & truth.keys()
    return {"precision": len(both) / max(1, len(got)), "recall": len(both) / max(1, len(truth)), "jaccard": len(both) / max(1, len(got.keys() | truth.keys())), "support_error": max((abs(got[k] - truth[k]) for k in both), default=0)}


def compression(frequent: int, closed: int, shapes: int, transactions: int) -> dict[str, float]:
    return {"frequent_by_closed": frequent / max(1, closed), "shapes_by_transactions": shapes / max(1, transactions)}
