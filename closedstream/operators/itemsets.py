"""Closed itemsets without listing subsets: only closed sets are visited, each once.

A table of sets is dealt out by item: the task of item i holds every set with i and finds the closed sets whose smallest
item is i. The closure of a set is the intersection of the rows that hold it. From a closed set, each later item outside
it gives a new one; if that one's closure gains an item before the added one, the set belongs elsewhere and is left, with
all that would follow from it. So the work grows with the closed sets and the rows above them, not with 2 ** n. The sets of
a level are handled together in numpy, in blocks of at most ``BLOCK`` entries, depth first.

The rows need not be transactions: the closed sets of a database, with their supports, give the same closures. Then the
support of a set on one side is the largest of the rows above it, which is what merging, removing and the lattice need.
"""

from __future__ import annotations

from collections.abc import Callable, Iterator
from dataclasses import dataclass

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame, functions as F

from closedstream.functions.storage import importable

#: Entries (items of the rows of the sets) handled at once, and counters held for that.
BLOCK, DENSE = 500_000, 8_000_000


def _numbered(key: np.ndarray, most: int) -> tuple[np.ndarray, np.ndarray]:
    """The distinct keys below ``most`` in order, and each key's number among them."""
    if most > DENSE:
        return np.unique(key, return_inverse=True)
    there = np.zeros(most, bool)
    there[key] = True
    return np.flatnonzero(there), (np.cumsum(there, dtype=np.int32) - 1)[key]


def _spread(starts: np.ndarray, lengths: np.ndarray) -> np.ndarray:
    """Positions start, start + 1, ... of each run, one run after the other."""
    ends = np.cumsum(lengths)
    return np.arange(ends[-1] if len(ends) else 0) + np.repeat(starts - (ends - lengths), lengths)


def _lists(flat: np.ndarray, lengths: np.ndarray) -> pa.ListArray:
    return pa.ListArray.from_arrays(pa.array(np.concatenate([[0], np.cumsum(lengths)]).astype(np.int32)), pa.array(flat.astype(np.int32)))


@dataclass
class Rows:
    """Sets of one task as flat sorted items, with columns of values."""

    flat: np.ndarray
    starts: np.ndarray
    lengths: np.ndarray
    values: list[np.ndarray]

    @classmethod
    def of(cls, table: pa.Table, values: list[str]) -> Rows:
        code = table.column("code").combine_chunks()
        code = code if isinstance(code, pa.ListArray) else code.chunk(0) if code.num_chunks else pa.array([], pa.list_(pa.int32()))
        offsets = code.offsets.to_numpy().astype(np.int64)
        return cls(code.values.to_numpy(zero_copy_only=False).astype(np.int64), offsets[:-1], np.diff(offsets), [table.column(v).to_numpy() for v in values])


@dataclass
class Nodes:
    """A block of visited sets. ``node`` and ``row``: which rows hold which set, by set. ``code`` and ``size``: the sets
    reported, one after the other; ``keep`` marks them among the visited. ``cell`` numbers the pairs of a set and an item
    of its rows, ``entry`` gives the cell of each item of each (node, row), ``inside`` marks the cells within a closure."""

    node: np.ndarray
    row: np.ndarray
    keep: np.ndarray
    code: np.ndarray
    size: np.ndarray
    entry: np.ndarray
    lengths: np.ndarray
    inside: np.ndarray

    def lists(self, chosen: np.ndarray | None = None) -> pa.ListArray:
        """The reported sets; or those numbered ``chosen`` among them, repeated as given."""
        code, size = self.code, self.size
        if chosen is not None:
            starts = np.cumsum(size) - size
            code, size = code[_spread(starts[chosen], size[chosen])], size[chosen]
        return _lists(code, size)

    def largest(self, values: np.ndarray) -> np.ndarray:
        """Of each reported set, the largest value of its rows."""
        return np.maximum.reduceat(values, np.flatnonzero(np.diff(self.node, prepend=-1)))[self.keep]


def visit(rows: Rows, root: int, weights: np.ndarray | None = None, least: int = 1, largest: int | None = None) -> Iterator[Nodes]:
    """The closed sets whose smallest item is ``root``, which all rows hold; with ``weights``, those of at least ``least``
    in sum. With ``largest``: all sets of that size, and the smaller closed ones."""
    if not len(rows.starts) or weights is not None and weights.sum() < least:
        return
    todo = [(np.zeros(len(rows.starts), np.int64), np.arange(len(rows.starts)), np.array([root]), np.array([0]), np.array([[root]]))]
    while todo:
        node, row, core, before, given = todo.pop()
        n = len(core)
        per = np.bincount(node, rows.lengths[row], n).cumsum()
        if n > 1 and per[-1] > BLOCK:  # whole sets only: half of the entries each
            cut = min(max(1, int(np.searchsorted(per, per[-1] / 2))), n - 1)
            at = np.searchsorted(node, cut)
            todo += [(node[at:] - cut, row[at:], core[cut:], before[cut:], given[cut:]), (node[:at], row[:at], core[:cut], before[:cut], given[:cut])]
            continue
        lengths = rows.lengths[row]
        item = rows.flat[_spread(rows.starts[row], lengths)]
        low = item.min()
        span = int(item.max() - low) + 1
        key, entry = _numbered(np.repeat(node, lengths) * span + (item - low), n * span)
        of, item = key // span, key % span + low  # of the cells from here on
        inside = np.bincount(entry, minlength=len(key)) == np.bincount(node, minlength=n)[of]
        closure = np.bincount(of, inside, n).astype(np.int64)
        if largest is None:
            keep = np.bincount(of, inside & (item < core[of]), n).astype(np.int64) == before
            code, size = item[inside & keep[of]], closure[keep]
        else:
            keep = np.full(n, given.shape[1] == largest) | (closure == given.shape[1])
            code, size = given[keep].ravel(), np.full(keep.sum(), given.shape[1])
        yield Nodes(node, row, keep, code, size, entry, lengths, inside)
        if largest is not None and given.shape[1] >= largest:
            continue
        grows = (item > core[of]) & (~inside & keep[of] if largest is None else True)
        if weights is not None:
            grows &= np.bincount(entry, np.repeat(weights[row], lengths), len(key)) >= least
        cells = np.flatnonzero(grows)
        if not len(cells):
            continue
        known = np.concatenate([[0], np.cumsum(inside)])
        number = np.full(len(key), -1)
        number[cells] = np.arange(len(cells))
        at = np.flatnonzero(grows[entry])
        order = np.argsort(number[entry[at]], kind="stable")
        more = given[:0] if largest is None else np.column_stack([given[of[cells]], item[cells]])
        first = np.searchsorted(of, of[cells])
        todo.append((number[entry[at]][order], np.repeat(row, lengths)[at][order], item[cells], known[cells] - known[first], more if largest is not None else np.zeros((len(cells), 1))))


def each(sets: DataFrame, values: list[str], report: Callable[[Rows, Nodes], dict], schema: str, weight: str | None = None, least: int = 1, largest: int | None = None) -> DataFrame:
    """What ``report`` makes of every block of closed sets. ``sets`` has code (sorted, without repetitions) and ``values``."""
    importable(sets.sparkSession)
    names = [x.split()[0] for x in schema.split(", ")]

    def run(key: tuple[pa.Scalar, ...], batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        rows = Rows.of(pa.Table.from_batches(batches), values)
        weights = None if weight is None else rows.values[values.index(weight)]
        for block in visit(rows, key[0].as_py(), weights, least, largest):
            if (out := pa.RecordBatch.from_pydict(report(rows, block)).select(names)).num_rows:
                yield out

    return sets.select(F.explode("code").alias("_item"), "code", *values).groupBy("_item").applyInArrow(run, schema)


def mine(shapes: DataFrame, min_sup: int = 1, max_size: int | None = None) -> DataFrame:
    """code, size, support of the closed sets of weighted transactions (code, weight)."""

    def report(rows: Rows, b: Nodes) -> dict:
        support = np.bincount(b.node, rows.values[0][b.row], len(b.keep))[b.keep]
        return {"code": b.lists(), "size": pa.array(b.size.astype(np.int32)), "support": pa.array(support.astype(np.int64))}

    return each(shapes, ["weight"], report, "code array<int>, size int, support long", "weight", min_sup, max_size)


def _both(a: DataFrame, b: DataFrame) -> DataFrame:
    """code, one, two: the largest support on either side of every closed set of both databases."""
    zero = F.lit(0).cast("long")
    sets = a.select("code", F.col("support").alias("one"), zero.alias("two")).unionByName(b.select("code", zero.alias("one"), F.col("support").alias("two")))
    sets = sets.filter(F.size("code") > 0).groupBy("code").agg(F.max("one").alias("one"), F.max("two").alias("two"))

    def report(rows: Rows, b: Nodes) -> dict:
        one, two = (b.largest(v[b.row]) for v in rows.values)
        return {"code": b.lists(), "one": pa.array(one), "two": pa.array(two)}

    return each(sets, ["one", "two"], report, "code array<int>, one long, two long")


def merge(a: DataFrame, b: DataFrame) -> DataFrame:
    """Closed sets of two databases together, from the closed sets of each: the closure in both is the intersection of the
    closures on either side, and supports add up."""
    empty = a.filter(F.size("code") == 0).unionByName(b.filter(F.size("code") == 0)).groupBy("code").agg(F.sum("support").alias("support"))
    return _both(a, b).select("code", (F.col("one") + F.col("two")).alias("support")).unionByName(empty).select("code", F.size("code").alias("size"), "support")


def remove(c: DataFrame, gone: DataFrame, min_sup: int = 1) -> DataFrame:
    """Closed sets after removal of transactions whose closed sets are ``gone``: supports fall, and what then ties with a
    larger set goes. The removed sets are closed before too, so no others come up."""
    left = _both(c, gone).select("code", (F.col("one") - F.col("two")).alias("support")).filter(F.col("support") >= min_sup)

    def report(rows: Rows, b: Nodes) -> dict:
        support = rows.values[0][b.row]
        size = np.zeros(len(b.keep), np.int64)
        size[b.keep] = b.size
        over = b.largest(np.where(rows.lengths[b.row] > size[b.node], support, 0))
        top = b.largest(support)
        found = np.flatnonzero(over < top)
        return {"code": b.lists(found), "size": pa.array(b.size[found].astype(np.int32)), "support": pa.array(top[found])}

    less = gone.filter(F.size("code") == 0).select("code", F.col("support").alias("less"))
    empty = c.filter(F.size("code") == 0).join(less, "code", "left").select("code", "size", (F.col("support") - F.coalesce("less", F.lit(0))).alias("support"))
    return each(left, ["support"], report, "code array<int>, size int, support long").unionByName(empty.filter(F.col("support") >= min_sup))


def pairs(sets: DataFrame, neighbours: bool = False) -> DataFrame:
    """sub_code, super_code, support (of the larger one): each set of a table within another one.

    ``neighbours``: only those with nothing between. It needs a table that holds the intersections of its sets, as all
    closed sets of at least some support do: then the smallest row above a set and one more item is their closure, and
    nothing lies between a set and a row which is that closure for each of its further items.
    """

    def report(rows: Rows, b: Nodes) -> dict:
        size = np.zeros(len(b.keep), np.int64)
        size[b.keep] = b.size
        shortest = -np.maximum.reduceat(-b.lengths, np.flatnonzero(np.diff(b.node, prepend=-1)))
        above = (b.keep & (shortest == size))[b.node] & (b.lengths > size[b.node])  # below it, sets that are rows
        if neighbours:
            end = np.iinfo(np.int64).max
            least = np.full(len(b.inside), end)
            np.minimum.at(least, b.entry, np.repeat(b.lengths, b.lengths))
            least[b.inside] = end
            above &= np.minimum.reduceat(least[b.entry], np.cumsum(b.lengths) - b.lengths) == b.lengths
        at = np.flatnonzero(above)
        row, lengths = b.row[at], b.lengths[at]
        big = _lists(rows.flat[_spread(rows.starts[row], lengths)], lengths)
        return {"sub_code": b.lists((np.cumsum(b.keep) - 1)[b.node[at]]), "super_code": big, "support": pa.array(rows.values[0][row])}

    return each(sets.filter(F.size("code") > 0), ["support"], report, "sub_code array<int>, super_code array<int>, support long")
