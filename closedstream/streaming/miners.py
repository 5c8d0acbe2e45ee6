"""The stream miners. State lives in epoch tables; ``update`` takes one batch of transactions (column code) and ``start``
feeds it the micro-batches of a stream. An empty batch leaves the closed set as it is."""

from __future__ import annotations

from dataclasses import dataclass, field

from pyspark.sql import DataFrame, SparkSession, functions as F

from closedstream.functions import patterns as P
from closedstream.functions.storage import importable
from closedstream.operators import lattice, maintain, mining
from closedstream.operators.drift import AdaptiveWindow, Scaled
from closedstream.operators.maintain import Found
from closedstream.streaming.state import EpochTable


@dataclass
class IncrementalClosedMiner:
    """Adds batches, forgets nothing. An update looks only at patterns below its batch; all else is carried on.

    The state holds the closed patterns and the empty pattern, whose support is the number of transactions. A batch of at
    most ``small`` shapes meets a state of at most ``small`` patterns on the driver; larger ones meet as DataFrames.
    """

    spark: SparkSession
    path: str
    kind: str = "ordered"
    min_sup: int | float = 1
    max_size: int | None = None
    relax: object = None
    relax_at: str = "read"  # 'batch': relaxed closed sets are merged, with supports that may be too low
    batch_min_sup: int = 1  # above 1: lossy; a pattern may lose up to batch_min_sup - 1 a batch
    method: str = "below"  # 'expand' and 'intersect': the merges of :mod:`maintain` on two closed sets
    small: int = 5_000

    def __post_init__(self) -> None:
        importable(self.spark)
        if self.method == "below" and (self.relax_at == "batch" or self.batch_min_sup > 1):
            self.method = "expand"  # such batches are not exact sets of patterns
        self.state = EpochTable(self.spark, f"{self.path}/closed")
        self.held: dict[int, Found] = {}  # the last state and the panes in use, if small

    def _rows(self, table: EpochTable, epoch: int) -> Found | None:
        """A small table of an epoch; None if it is not small."""
        if (key := (table.path, epoch)) not in self.held:
            first, value = table.at(epoch).columns[0], table.at(epoch).columns[-1]
            rows = table.at(epoch).limit(self.small + 1).collect()
            self.held[key] = None if len(rows) > self.small else [(tuple(r[first]), r[value]) for r in rows]
        return self.held[key]

    def _commit(self, table: EpochTable, epoch: int, rows: Found) -> DataFrame:
        """Small tables are written from the driver, and not read again by it."""
        kept = [(list(c), P.size(self.kind, c), s) if "size" in table.schema else (list(c), s) for c, s in rows]
        self.held = {k: v for k, v in self.held.items() if k[0] != table.path or k[1] > epoch - 100}
        self.held[table.path, epoch] = rows
        return table.commit(epoch, self.spark.createDataFrame(kept, table.schema).coalesce(1))

    def _small(self, shapes: DataFrame) -> Found | None:
        rows = shapes.limit(self.small + 1).collect() if self.method == "below" else []
        return [(tuple(r.code), r.weight) for r in rows] if 0 < len(rows) <= self.small or not rows and self.method == "below" else None

    def _state(self, epoch: int) -> Found | None:
        old = [e for e in self.state.epochs() if e < epoch]
        return self._rows(self.state, old[-1]) if old else []

    def _shift(self, state: Found, shapes: Found, sign: int) -> Found:
        """A small state after some shapes come or go."""
        closed, batch = dict(state), lattice.mine(self.kind, shapes, self.max_size)
        total = closed.pop((), 0) + sign * sum(w for _, w in shapes)
        new = lattice.walk(self.kind, closed, batch, max_size=self.max_size) if sign > 0 else lattice.remove(self.kind, closed, batch, self.max_size)
        return [((), total), *new.items()]

    def batch_closed(self, shapes: DataFrame) -> DataFrame:
        """Closed patterns of a batch and the empty one."""
        found = mining.frequent(shapes, self.kind, self.batch_min_sup, self.max_size)
        relax = self.relax if self.relax_at == "batch" else None
        total = shapes.agg(F.coalesce(F.sum("weight"), F.lit(0))).first()[0]
        return mining.closed(found, self.kind, relax, total or 1).select("code", "size", "support").unionByName(self._empty(total))

    def _empty(self, total: int) -> DataFrame:
        return self.spark.createDataFrame([([], 0, total)], "code array<int>, size int, support long")

    def update(self, batch: DataFrame, epoch: int) -> DataFrame:
        shapes = mining.compact(batch, self.kind)
        rows, state = self._small(shapes), self._state(epoch) if self.method == "below" else None
        if rows is not None and state is not None:
            new = self._commit(self.state, epoch, self._shift(state, rows, 1))
        else:
            new = self.state.commit(epoch, self._next(shapes, epoch))
        return new.filter("size > 0")

    def _next(self, shapes: DataFrame, epoch: int) -> DataFrame:
        state = self.state.before(epoch)
        if self.method == "below" and (found := maintain.below(shapes, self.kind, self.max_size)) is not None:
            return maintain.add(state, found, self.kind, self.max_size)
        return self._merged(state, self.batch_closed(shapes), maintain.merge)

    def _merged(self, a: DataFrame, b: DataFrame, step) -> DataFrame:
        """A merge or removal of two closed sets that have an empty pattern."""
        sign = 1 if step is maintain.merge else -1
        total = sum(k * (x.filter("size = 0").agg(F.sum("support")).first()[0] or 0) for k, x in ((1, a), (sign, b)))
        method = {"method": "intersect" if self.method == "intersect" else "expand"} if sign > 0 else {}
        return step(a.filter("size > 0"), b.filter("size > 0"), self.kind, max_size=self.max_size, **method).unionByName(self._empty(total))

    def total(self) -> int:
        return self.state.last().filter("size = 0").agg(F.sum("support")).first()[0] or 0

    def closed(self) -> DataFrame:
        """The closed set now, above min_sup, relaxed on reading if asked for."""
        c = self.state.last().filter("size > 0")
        if self.relax is None and isinstance(self.min_sup, int):
            return c.filter(F.col("support") >= self.min_sup)
        n = self.total()
        if self.relax is not None and self.relax_at == "read":
            full = mining.sized(maintain.expand(c, self.kind, self.max_size), self.kind).select("code", "size", "support")
            c = mining.closed(full, self.kind, self.relax, max(1, n))
        return c.filter(F.col("support") >= mining.threshold(self.min_sup, n))

    def top(self, k: int) -> DataFrame:
        return self.closed().orderBy(F.desc("support"), "size", "code").limit(k)

    def start(self, stream: DataFrame, checkpoint: str):
        return stream.writeStream.foreachBatch(lambda df, epoch: self.update(df, epoch) and None).option("checkpointLocation", checkpoint)


@dataclass
class SlidingClosedMiner(IncrementalClosedMiner):
    """Keeps the newest ``window`` batches (panes): each update adds one and removes the expired one."""

    window: int = 10

    def __post_init__(self) -> None:
        super().__post_init__()
        self.panes = EpochTable(self.spark, f"{self.path}/panes", "code array<int>, weight long")

    def update(self, batch: DataFrame, epoch: int) -> DataFrame:
        shapes = mining.compact(batch, self.kind).select("code", "weight")
        rows, held = self._small(shapes), self._state(epoch) if self.method == "below" else None
        shapes = self.panes.commit(epoch, shapes) if rows is None else self._commit(self.panes, epoch, rows)
        expired = epoch - self.window in self.panes.epochs()
        if rows is not None and held is not None and (not expired or self._rows(self.panes, epoch - self.window) is not None):
            held = self._shift(held, rows, 1)
            return self._commit(self.state, epoch, self._shift(held, self._rows(self.panes, epoch - self.window), -1) if expired else held).filter("size > 0")
        state = self._next(shapes, epoch)
        if epoch - self.window in self.panes.epochs():
            gone = self.panes.at(epoch - self.window)
            if self.method == "below" and (found := maintain.below(gone, self.kind, self.max_size)) is not None:
                state = maintain.drop(state, found, self.kind, self.max_size)
            else:
                state = self._merged(state, self.batch_closed(gone), maintain.remove)
        return self.state.commit(epoch, state).filter("size > 0")


Shapes = list[tuple[P.Code, int]]


class PatternWindows:
    """A closed set in which each pattern has a window of its own over its presence in groups of transactions.

    No transaction is kept. A pattern that becomes closed starts with the window of the pattern that stood for it, or, if
    nothing did, with the absence it had. Patterns compare over the part of the stream that both windows cover: one is
    closed unless a pattern above it was present in just as many transactions of every group there. So for each pair of
    a pattern and one above it the last group is kept in which they differed. When a window changes, the pattern goes if
    its support fell below ``min_sup``; and it and all patterns below it are looked at again.
    """

    def __init__(self, kind: str, max_size: int | None, delta: float, min_sup: int = 1, limit: int = 5_000):
        self.kind, self.max_size, self.delta, self.min_sup, self.limit = kind, max_size, delta, min_sup, limit
        self.own: dict[P.Code, AdaptiveWindow] = {}
        self.differed: dict[tuple[P.Code, P.Code], int] = {}  # (pattern, one above it): last group
        self.absent = AdaptiveWindow(delta)
        self.groups = self.size = 0

    def observe(self, hits: lattice.Closed, n: int) -> bool:
        """``hits``: transactions of the group that contain each pattern below it."""
        batch, now = lattice.close(self.kind, hits), self.groups + 1
        fresh = ({*batch} | {t for x in batch for y in self.own for t in P.common(self.kind, x, y, self.max_size)}) - self.own.keys()
        if len(fresh) + len(self.own) > self.limit:
            raise ValueError(f"{len(fresh) + len(self.own)} patterns with windows: past the limit of a driver-held state")
        old = list(self.own)
        stood = {t: max((s for s in old if P.contains(self.kind, s, t)), key=lambda s: (self.own[s].mean, self.own[s].width, s), default=None) for t in fresh}
        for t in sorted(fresh, key=lambda t: (P.size(self.kind, t), t)):
            for s in [*old, *fresh]:
                if s != t and P.contains(self.kind, s, t):
                    self.differed[t, s] = self._before(t, s, stood)
            for u in old:
                if P.contains(self.kind, t, u):
                    self.differed[u, t] = self._before(u, t, stood)
        for t in fresh:
            self.own[t] = AdaptiveWindow.load((self.own[stood[t]] if stood[t] else self.absent).dump(), delta=self.delta)
        self.groups, self.size = now, (self.size * self.groups + n) / now  # mean transactions of a group
        self.absent.add(0.0)
        changed = [t for t, w in self.own.items() if w.add(hits.get(t, 0) / max(1, n))]
        for pair in self.differed:
            if hits.get(pair[0], 0) != hits.get(pair[1], 0):
                self.differed[pair] = now
        for t in changed:
            if self.support(t) < max(self.min_sup, 0.5):
                self._delete(t)
        look = fresh | {u for t in changed for u in self.own if u == t or P.contains(self.kind, t, u)}
        for t in sorted(look & self.own.keys(), key=lambda t: (P.size(self.kind, t), t)):
            if any(a == t and d <= max(self.begins(t), self.begins(s)) for (a, s), d in self.differed.items()):
                self._delete(t)
        return bool(changed)

    def _before(self, t: P.Code, s: P.Code, stood: dict[P.Code, P.Code | None]) -> int:
        """Last group in which a pattern and one above it differed, from what stood for the new ones of them."""
        a, b = stood.get(t, t), stood.get(s, s)
        if a == b:
            return -1
        return self.groups if a is None or b is None else self.differed.get((a, b), self.groups)

    def _delete(self, t: P.Code) -> None:
        del self.own[t]
        self.differed = {p: d for p, d in self.differed.items() if t not in p}

    def begins(self, t: P.Code) -> int:
        """The last group before a pattern's window."""
        return self.groups - int(self.own[t].width)

    def support(self, t: P.Code) -> float:
        """Transactions of the pattern's window that contain it."""
        w = self.own[t]
        return w.mean * w.width * self.size

    def closed(self) -> lattice.Closed:
        return {t: n for t in self.own if (n := round(self.support(t))) >= self.min_sup}

    def dump(self) -> dict:
        return {"own": [(list(t), w.dump()) for t, w in self.own.items()], "differed": [(list(t), list(s), d) for (t, s), d in self.differed.items()], "absent": self.absent.dump(), "groups": self.groups, "size": self.size}

    def load(self, d: dict) -> None:
        self.own = {tuple(t): AdaptiveWindow.load(w, delta=self.delta) for t, w in d["own"]}
        self.differed = {(tuple(t), tuple(s)): g for t, s, g in d["differed"]}
        self.absent, self.groups, self.size = AdaptiveWindow.load(d["absent"], delta=self.delta), d["groups"], d["size"]


@dataclass
class AdaptiveClosedMiner:
    """Follows drift. Observations are small groups of transactions, handled by a driver-held state of checked size.

    ``window``: one detector on the number of closed patterns sets how many groups are kept. ``per_pattern``: each closed
    pattern has a detector on its own presence, one observation a group; no transaction is kept, patterns fade when their
    window says so. With ``spark`` and ``path`` the state is written for each epoch, and ``start`` follows a stream.
    ``relax``: an interval scale by which the closed set is read; the detector follows what is read.
    """

    strategy: str = "window"
    kind: str = "ordered"
    min_sup: int = 1
    max_size: int | None = None
    delta: float = 0.002
    cut: str = "fragment"
    lattice: lattice.Lattice = None
    relax: object = None
    spark: SparkSession | None = None
    path: str | None = None
    group: int = 250
    curve: list[tuple[int, int, int, bool]] = field(default_factory=list)  # transactions, closed, window, changed

    def __post_init__(self) -> None:
        self.lattice = self.lattice or lattice.Lattice(self.kind, self.max_size)
        self.detector = Scaled(AdaptiveWindow(self.delta, cut=self.cut))
        self.groups: list[tuple[Shapes, int]] = []
        self.seen = 0
        self.windows = PatternWindows(self.kind, self.max_size, self.delta, self.min_sup)
        self.states = EpochTable(self.spark, f"{self.path}/adaptive", "state string") if self.path else None

    def observe(self, shapes: Shapes) -> bool:
        shapes = [(P.normal(self.kind, tuple(c)), w) for c, w in shapes]
        n = sum(w for _, w in shapes)
        self.seen += n
        changed = self._window(shapes, n) if self.strategy == "window" else self._per_pattern(shapes, n)
        self.curve.append((self.seen, len(self), int(self.width()), changed))
        return changed

    def _window(self, shapes: Shapes, n: int) -> bool:
        self.lattice.add(shapes)
        self.groups.append((shapes, n))
        changed = self.detector.add(len(self))
        if changed:
            keep = int(self.detector.window.width)
            gone, self.groups = self.groups[: len(self.groups) - keep], self.groups[len(self.groups) - keep :]
            total: dict[P.Code, int] = {}
            for part, _ in gone:
                for c, w in part:
                    total[c] = total.get(c, 0) + w
            self.lattice.drop(list(total.items()))
            self.detector.cap = max(1.0, float(len(self)))
        return changed

    def _per_pattern(self, shapes: Shapes, n: int) -> bool:
        hits: dict[P.Code, int] = {}
        for c, w in shapes:
            for t in P.subpatterns(self.kind, c, self.max_size):
                hits[t] = hits.get(t, 0) + w
        return self.windows.observe(hits, n)

    def width(self) -> float:
        if self.strategy == "window":
            return sum(n for _, n in self.groups)
        return min((w.width for w in self.windows.own.values()), default=0) * self.windows.size

    def closed(self) -> lattice.Closed:
        now = self.lattice.closed if self.strategy == "window" else self.windows.closed()
        if self.relax is not None:
            total = max(1, self.lattice.total if self.strategy == "window" else self.seen)
            now = lattice.close(self.kind, lattice.expand(self.kind, now, self.max_size), lambda s: self.relax.at(s, total))
        return {t: s for t, s in now.items() if s >= self.min_sup}

    def __len__(self) -> int:
        return len(self.closed())

    def update(self, batch: DataFrame, group: int | None = None, order: str = "tid") -> list[tuple[int, int, int, bool]]:
        """Compacts a batch by groups of ``group`` transactions in order of ``order`` and observes each group; one group's shapes are held at a time."""
        key = F.floor(F.col(order) / (group or self.group))
        rows = batch.groupBy(key.alias("g"), "code").agg(F.count(F.lit(1)).alias("w")).orderBy("g", "code")
        start, at, held = len(self.curve), None, []
        for r in rows.toLocalIterator():
            if held and r.g != at:
                self.observe(held)
                held = []
            at = r.g
            held.append((tuple(r.code), r.w))
        if held:
            self.observe(held)
        return self.curve[start:]

    # --- state by epoch -------------------------------------------------------------------------------------------
    def dump(self) -> str:
        import json

        shapes = lambda part: [(list(c), w) for c, w in part]
        return json.dumps({"seen": self.seen, "closed": shapes(self.lattice.closed.items()), "total": self.lattice.total, "groups": [(shapes(g), n) for g, n in self.groups], "levels": self.detector.window.dump(), "cap": self.detector.cap, "windows": self.windows.dump()})

    def restore(self, text: str) -> None:
        import json

        d = json.loads(text)
        codes = lambda part: [(tuple(c), w) for c, w in part]
        self.seen, self.groups = d["seen"], [(codes(g), n) for g, n in d["groups"]]
        self.lattice.closed, self.lattice.total = dict(codes(d["closed"])), d["total"]
        self.detector = Scaled(AdaptiveWindow.load(d["levels"], delta=self.delta, cut=self.cut), d["cap"])
        self.windows.load(d["windows"])

    def step(self, batch: DataFrame, epoch: int) -> list[tuple[int, int, int, bool]]:
        """One epoch on the written state: a replayed epoch starts from the state before it, so it changes nothing."""
        before = self.states.before(epoch).first()
        if before is None:
            self.__init__(**{f: getattr(self, f) for f in ("strategy", "kind", "min_sup", "max_size", "delta", "cut", "relax", "spark", "path", "group")})
        else:
            self.restore(before.state)
        batch = batch if "tid" in batch.columns else batch.select("code", F.monotonically_increasing_id().alias("tid"))
        new = self.update(batch)
        self.states.commit(epoch, self.spark.createDataFrame([(self.dump(),)], "state string"))
        return new

    def start(self, stream: DataFrame, checkpoint: str):
        return stream.writeStream.foreachBatch(lambda df, epoch: self.step(df, epoch) and None).option("checkpointLocation", checkpoint)


def advise(stationary: bool, known_window: int | None = None) -> str:
    """Which miner to take."""
    return "IncrementalClosedMiner" if stationary else "SlidingClosedMiner" if known_window else "AdaptiveClosedMiner"
