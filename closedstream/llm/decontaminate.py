"""Benchmark decontamination by greedy string tiling.

Texts and test items become lower-case words. For a text and an item that share a run of ``SEED`` words, the longest
common runs of unmarked words are marked as tiles, again and again, until none of ``SEED`` words is left. Runs are found
with rolling hashes of ``SEED`` words: seeds in a row on one diagonal are one run. A pair is reported if tiles cover
``COVER`` of the item's words, in whatever order they stand in the text. Items of fewer than ``SEED`` words are matched whole.

Pairs come from a join on rare seeds. Tiles that cover enough of an item hold at least one seed for each ``SEED`` words
covered, so an item needs to be found only by all of its seeds but so many less one: its most frequent seeds (stock
phrases of many items) are left out of the join, without losing a pair. Items with the same words are one item until the
end. Pairs found are then tiled with all seeds.

The item side is cut into blocks of about ``BLOCK`` words, each a bounded broadcast (one longer item is a block), and texts
pass once for each block; no pair is left out. Defined cases: null or empty texts and items, or without words, match
nothing; repeated rows are reported each; other columns are not read.
"""

from __future__ import annotations

from collections.abc import Iterator

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame, functions as F

from closedstream.llm.common import WORD_BYTES, grams, need, slices, word_hashes

SEED, COVER, BLOCK = 5, 0.5, 4_000_000


def tiles(at: np.ndarray, to: np.ndarray, item_words: int, seed: int = SEED) -> list[tuple[int, int, int]]:
    """(text start, item start, words) of the tiles of one pair, given all places where a seed of the item stands in the text."""
    found: list[tuple[int, int, int]] = []
    low = int(at.min())
    text, item = np.zeros(int(at.max()) - low + seed + 1, np.int64), np.zeros(item_words + 1, np.int64)
    at = at - low
    order = np.lexsort((at, at - to))
    at, to = at[order], to[order]
    while True:
        a, b = np.concatenate([[0], np.cumsum(text)]), np.concatenate([[0], np.cumsum(item)])
        free = (a[at + seed] == a[at]) & (b[to + seed] == b[to])
        at, to = at[free], to[free]
        if not len(at):
            return [(x + low, y, n) for x, y, n in found]
        new = np.concatenate([[True], (np.diff(at) != 1) | (np.diff(at - to) != 0)])
        start = np.flatnonzero(new)
        length = np.diff(np.concatenate([start, [len(at)]])) + seed - 1
        n = int(length.max())
        for s in start[length == n]:
            x, y = int(at[s]), int(to[s])
            if not text[x : x + n].any() and not item[y : y + n].any():
                text[x : x + n] = item[y : y + n] = 1
                found.append((x, y, n))


def seeds_of(words: np.ndarray, n: int, seed: int) -> np.ndarray:
    """Hashes of each ``seed`` words of an item of ``n`` words, or of all of a shorter one."""
    return grams(words, seed) if n >= seed else grams(words, n) + np.uint64(n)


class Items:
    """A block of items: their words' seeds, and an index of those that items must be found by."""

    def __init__(self, ids: list[int], texts: list[str], seed: int, cover: float):
        raw = [(t or "").encode() for t in texts]
        data = np.frombuffer(b"".join(raw), np.uint8)
        words, _, _, first = word_hashes(data, np.concatenate([[0], np.cumsum([len(x) for x in raw])]).astype(np.int64), WORD_BYTES)
        classes: dict[bytes, int] = {}
        self.ids: list[list[int]] = []
        self.seeds, self.words = [], []
        for i, x in enumerate(ids):
            w = words[first[i] : first[i + 1]]
            if not len(w):
                continue
            k = classes.setdefault(w.tobytes(), len(self.ids))
            if k == len(self.ids):
                self.ids.append([])
                self.seeds.append(seeds_of(w, len(w), seed))
                self.words.append(len(w))
            self.ids[k].append(x)
        self.short = sorted({n for n in self.words if n < seed})
        flat = np.concatenate(self.seeds) if self.seeds else np.zeros(0, np.uint64)
        _, number, count = np.unique(flat, return_inverse=True, return_counts=True)
        often, at, keys, item = count[number] if len(flat) else flat, 0, [], []
        for k, s in enumerate(self.seeds):
            n = len(s)
            hits = max(1, int(np.ceil(cover * self.words[k] / seed)))  # seeds that any tiling of this cover holds, at least
            keep = np.argsort(often[at : at + n], kind="stable")[: max(1, n - hits + 1)]
            keys.append(s[keep])
            item.append(np.full(len(keep), k))
            at += n
        keys, item = (np.concatenate(x) if x else np.zeros(0, np.int64) for x in (keys, item))
        order = np.lexsort((item, keys))
        keys, item = keys[order], item[order]
        new = np.concatenate([[True], (keys[1:] != keys[:-1]) | (item[1:] != item[:-1])]) if len(keys) else np.zeros(0, bool)
        self.keys, self.item = keys[new], item[new]

    def found(self, g: np.ndarray) -> tuple[np.ndarray, np.ndarray]:
        """(place in g, item) for each seed of ``g`` that the index holds."""
        if not len(self.keys) or not len(g):
            return np.zeros(0, np.int64), np.zeros(0, np.int64)
        lo = np.searchsorted(self.keys, g)
        hit = np.flatnonzero(self.keys[np.minimum(lo, len(self.keys) - 1)] == g)
        left = lo[hit]
        n = np.searchsorted(self.keys, g[hit], "right") - left
        entry = np.repeat(left - (np.cumsum(n) - n), n) + np.arange(n.sum())
        return np.repeat(hit, n), self.item[entry]


def tiled(x: Items, words: np.ndarray, seed: int, cover: float) -> list[tuple[int, float, list[tuple[int, int, int]]]]:
    """(item, covered share, tiles) for one text's words."""
    out = []
    for n in [*x.short, seed]:
        if len(words) < n:
            continue
        g = grams(words, n) + np.uint64(n if n < seed else 0)
        items = np.unique(x.found(g)[1])
        items = [k for k in items.tolist() if (x.words[k] == n if n < seed else x.words[k] >= seed)]
        if not items:
            continue
        order = np.argsort(g, kind="stable")
        s = g[order]
        for k in items:
            want = x.seeds[k]
            lo, hi = np.searchsorted(s, want), np.searchsorted(s, want, "right")
            many = hi - lo
            at = order[np.repeat(lo - (np.cumsum(many) - many), many) + np.arange(many.sum())]
            got = [(int(at[0]), 0, n)] if n < seed else tiles(at, np.repeat(np.arange(len(want)), many), x.words[k], seed)
            share = sum(t[2] for t in got) / x.words[k]
            if share >= cover:
                out.append((k, share, got))
    return sorted(out)


def _blocks(docs: DataFrame, items: DataFrame, seed: int, cover: float, block: int):
    """A broadcast of each block of items."""
    b = need(items, "item_id", "text").filter("item_id is not null and text is not null").select(F.col("item_id").cast("long").alias("item_id"), F.col("text").cast("string").alias("text"))
    n_blocks = max(1, -(-(b.agg(F.sum(F.length("text"))).first()[0] or 0) // (2 * block)))  # a word and its gap are two characters at least
    for k in range(n_blocks):
        part = b.filter(F.pmod(F.xxhash64("text"), F.lit(n_blocks)) == k).toArrow()
        rows = sorted(zip(part["item_id"].to_pylist(), part["text"].to_pylist(), strict=True))
        yield docs.sparkSession.sparkContext.broadcast(Items([r[0] for r in rows], [r[1] for r in rows], seed, cover))


def _texts(docs: DataFrame) -> DataFrame:
    return need(docs, "doc_id", "text").select(F.col("doc_id").cast("long").alias("doc_id"), F.col("text").cast("string").alias("text"))


def suspects(x: Items, words: np.ndarray, first: np.ndarray, seed: int) -> np.ndarray:
    """Which texts of a slice share any indexed seed: a first look at all of them at once."""
    some = np.zeros(len(first) - 1, bool)
    for n in [*x.short, seed]:
        hit, _ = x.found(grams(words, n) + np.uint64(n if n < seed else 0))
        doc = np.searchsorted(first, hit, "right") - 1
        some[doc[hit + n <= first[doc + 1]]] = True
    return np.flatnonzero(some)


def matches(docs: DataFrame, items: DataFrame, seed: int = SEED, cover: float = COVER, block: int = BLOCK) -> DataFrame:
    """doc_id, item_id, coverage, n_tiles, longest, tiles: one row for each text and item whose tiles cover ``cover`` of the item."""
    schema = pa.schema([("doc_id", pa.int64()), ("item_id", pa.int64()), ("coverage", pa.float64()), ("n_tiles", pa.int32()), ("longest", pa.int32()), ("tiles", pa.list_(pa.struct([("text_word", pa.int64()), ("item_word", pa.int64()), ("n", pa.int64())])))])
    ddl = "doc_id long, item_id long, coverage double, n_tiles int, longest int, tiles array<struct<text_word:long,item_word:long,n:long>>"

    def against(held):
        def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
            x: Items = held.value
            for rows, data, offsets in slices(batches):
                words, _, _, first = word_hashes(data, offsets, WORD_BYTES)
                ids, out = rows.column(0), []
                for i in suspects(x, words, first, seed).tolist():
                    for k, share, got in tiled(x, words[first[i] : first[i + 1]], seed, cover):
                        shown = [{"text_word": t, "item_word": j, "n": n} for t, j, n in got]
                        out += [(ids[i].as_py(), item, share, len(got), max(t[2] for t in got), shown) for item in x.ids[k]]
                if out:
                    yield pa.RecordBatch.from_arrays([pa.array(list(c), f.type) for c, f in zip(zip(*out), schema, strict=True)], schema=schema)

        return run

    out = None
    for held in _blocks(docs, items, seed, cover, block):
        one = _texts(docs).mapInArrow(against(held), ddl)
        out = one if out is None else out.unionByName(one)
    return out


def clean(docs: DataFrame, items: DataFrame, seed: int = SEED, cover: float = COVER, block: int = BLOCK) -> DataFrame:
    """The rows of ``docs``, all columns, whose text holds no item; one narrow pass, whatever their ids."""

    def against(held):
        def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
            x: Items = held.value
            for rows, data, offsets in slices(batches):
                words, _, _, first = word_hashes(data, offsets, WORD_BYTES)
                keep = np.ones(rows.num_rows, bool)
                for i in suspects(x, words, first, seed).tolist():
                    keep[i] = not tiled(x, words[first[i] : first[i + 1]], seed, cover)
                yield rows.filter(pa.array(keep))

        return run

    for held in _blocks(docs, items, seed, cover, block):
        docs = docs.mapInArrow(against(held), docs.schema)
    return docs
