"""Relaxed support: intervals of support, linear or logarithmic, as expressions on a support column."""

from __future__ import annotations

import math
from dataclasses import dataclass

from pyspark.sql import Column, DataFrame, SparkSession, functions as F


@dataclass(frozen=True)
class Exact:
    def of(self, support: Column, total: int) -> Column:
        return support

    def at(self, support: int, total: int) -> int:
        return support


@dataclass(frozen=True)
class Linear:
    """``n`` intervals of equal width on relative support, the top end in the last; with ``eps`` the width is eps and the last one is clamped."""

    n: int | None = None
    eps: float | None = None

    def count(self) -> int:
        return self.n if self.n is not None else math.ceil(round(1 / self.eps, 9))

    def of(self, support: Column, total: int) -> Column:
        n = self.count()
        if self.eps is None or abs(1 / self.eps - n) < 1e-9:
            return F.least(F.lit(n - 1), F.floor(support * n / F.lit(total))).cast("long")
        return F.least(F.lit(n - 1), F.floor(support / F.lit(total * self.eps))).cast("long")

    def at(self, support: int, total: int) -> int:
        n = self.count()
        return min(n - 1, support * n // total if self.eps is None or abs(1 / self.eps - n) < 1e-9 else int(support / (total * self.eps)))

    def bounds(self, total: int) -> list[tuple[int, int]]:
        """Least and greatest support of each interval."""
        ids = [self.at(s, total) for s in (0, total)]
        lo = [next((s for s in range(max(0, i * total // self.count() - 2), total + 1) if self.at(s, total) >= i), total + 1) for i in range(ids[1] + 1)]
        return [(a, b - 1) for a, b in zip(lo, [*lo[1:], total + 1])]


@dataclass(frozen=True)
class Logarithmic:
    """Interval i holds supports from ceil(c**i) to ceil(c**(i+1)) - 1 with c = N ** (1/n); no ``n``: every support its own."""

    n: int | None = None

    def lows(self, total: int) -> list[int]:
        c = max(total, 2) ** (1 / self.n)
        return [math.ceil(round(c**i, 9)) for i in range(self.n)]

    def of(self, support: Column, total: int) -> Column:
        if self.n is None:
            return support
        lows = F.array(*[F.lit(x).cast("long") for x in self.lows(total)]) if self.n <= 200 else None
        if lows is None:  # many bounds: one constant array
            lows = F.from_json(F.lit(str(self.lows(total))), "array<bigint>")
        return (F.size(F.filter(lows, lambda x: x <= support)) - 1).cast("long")

    def at(self, support: int, total: int) -> int:
        import bisect

        return support if self.n is None else bisect.bisect_right(self.lows(total), support) - 1

    def bounds(self, total: int) -> list[tuple[int, int]]:
        lo = self.lows(total)
        return [(a, b - 1) for a, b in zip(lo, [*lo[1:], total + 1])]


def bounds(spark: SparkSession, total: int, *scales: Linear | Logarithmic) -> DataFrame:
    """scale, i, lo, hi."""
    rows = [(type(s).__name__.lower(), i, lo, hi) for s in scales for i, (lo, hi) in enumerate(s.bounds(total))]
    return spark.createDataFrame(rows, "scale string, i long, lo long, hi long")
