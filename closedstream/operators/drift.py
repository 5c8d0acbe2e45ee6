"""A window over a stream of numbers that shortens itself when old and new parts differ: an exponential histogram of
counts, sums and squared deviations, so memory and time are logarithmic in the window's length."""

from __future__ import annotations

import math
from dataclasses import dataclass, field


@dataclass
class Bucket:
    n: float
    total: float
    m2: float

    def with_(self, o: "Bucket") -> "Bucket":
        n = self.n + o.n
        d = o.total / o.n - self.total / self.n
        return Bucket(n, self.total + o.total, self.m2 + o.m2 + d * d * self.n * o.n / n)


def cut_bound(n_old: float, n_new: float, variance: float, delta: float) -> float:
    """Largest difference of means that chance explains at this confidence."""
    inverse = 1 / n_old + 1 / n_new
    e = math.log(2 * math.log(max(n_old + n_new, 3)) / delta)
    return math.sqrt(2 * inverse * variance * e) + 2 / 3 * inverse * e


@dataclass
class AdaptiveWindow:
    """``cut='fragment'`` drops all older than the most telling boundary; ``'bucket'`` drops oldest buckets while any boundary tells.

    ``straddle``: with a fragment also drop the bucket in which the change may lie.
    """

    delta: float = 0.002
    max_buckets: int = 5
    cut: str = "fragment"
    straddle: bool = True
    levels: list[list[Bucket]] = field(default_factory=list)  # by level, oldest first

    def add(self, x: float, weight: float = 1, bits: bool = False) -> bool:
        """One observation, or the mean of ``weight`` of them; ``bits``: they were zeros and ones, so their spread is known."""
        if not self.levels:
            self.levels.append([])
        self.levels[0].append(Bucket(weight, x * weight, weight * x * (1 - x) if bits else 0.0))
        i = 0
        while len(self.levels[i]) > self.max_buckets:
            a, b = self.levels[i][:2]
            del self.levels[i][:2]
            if i + 1 == len(self.levels):
                self.levels.append([])
            i += 1
            self.levels[i].append(a.with_(b))
        return self.detect()

    def buckets(self) -> list[Bucket]:
        """Oldest first."""
        return [b for level in reversed(self.levels) for b in level]

    def _telling(self) -> int | None:
        every = self.buckets()
        if len(every) < 2:
            return None
        n, total = self.width, sum(b.total for b in every)
        variance, old_n, old_t, best, at = self.variance, 0.0, 0.0, 0.0, None
        for i, b in enumerate(every[:-1]):
            old_n, old_t = old_n + b.n, old_t + b.total
            gap = abs(old_t / old_n - (total - old_t) / (n - old_n)) / cut_bound(old_n, n - old_n, variance, self.delta)
            if gap > 1 and gap >= best:
                best, at = gap, i
        return at

    def _drop(self, k: int) -> None:
        for level in reversed(self.levels):
            while k and level:
                level.pop(0)
                k -= 1

    def detect(self) -> bool:
        found = False
        while (at := self._telling()) is not None:
            found = True
            if self.cut == "bucket":
                self._drop(1)
                continue
            every = self.buckets()
            extra = self.straddle and at + 2 < len(every) and every[at + 1].n > every[-1].n
            self._drop(at + 1 + extra)
        return found

    @property
    def width(self) -> float:
        return sum(b.n for level in self.levels for b in level)

    @property
    def mean(self) -> float:
        return sum(b.total for level in self.levels for b in level) / (self.width or 1)

    @property
    def variance(self) -> float:
        every = self.buckets()
        if not every:
            return 0.0
        out = every[0]
        for b in every[1:]:
            out = out.with_(b)
        return out.m2 / out.n

    @property
    def n_buckets(self) -> int:
        return sum(map(len, self.levels))

    def dump(self) -> list[list[tuple[float, float, float]]]:
        return [[(b.n, b.total, b.m2) for b in level] for level in self.levels]

    @classmethod
    def load(cls, levels, **options) -> "AdaptiveWindow":
        return cls(levels=[[Bucket(*b) for b in level] for level in levels], **options)


@dataclass
class NaiveAdaptiveWindow:
    """The same rule on an explicit window: every boundary, linear memory."""

    delta: float = 0.002
    items: list[float] = field(default_factory=list)

    def add(self, x: float) -> bool:
        self.items.append(x)
        found = False
        while self._tells():
            found = True
            self.items.pop(0)
        return found

    def _tells(self) -> bool:
        n, total = len(self.items), sum(self.items)
        if n < 2:
            return False
        mean = total / n
        variance, old = sum((x - mean) ** 2 for x in self.items) / n, 0.0
        for i, x in enumerate(self.items[:-1], 1):
            old += x
            if abs(old / i - (total - old) / (n - i)) > cut_bound(i, n - i, variance, self.delta):
                return True
        return False

    @property
    def width(self) -> int:
        return len(self.items)


@dataclass
class Scaled:
    """An unbounded signal brought to [0, 1] by the largest value since the last change."""

    window: AdaptiveWindow
    cap: float = 1.0

    def add(self, x: float) -> bool:
        if x > self.cap:
            ratio = self.cap / x
            for level in self.window.levels:
                for b in level:
                    b.total *= ratio
                    b.m2 *= ratio * ratio
            self.cap = x
        changed = self.window.add(x / self.cap)
        return changed
