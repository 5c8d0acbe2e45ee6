"""A linear hinge-loss model over n-gram indicators scaled by naive Bayes log-count ratios, fitted by dual coordinate descent.

:func:`fit_all` learns from every labelled row, in blocks on the executors. Elsewhere fitting takes a bounded sample of labelled rows to the driver (``SAMPLE`` rows of each class, the first by a hash of
their id; a documented bound) and only as packed lists of hashed features, never as texts. Scoring is one narrow pass over whole texts.
"""

from __future__ import annotations

from collections.abc import Callable, Iterator
from dataclasses import dataclass

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame, functions as F

from closedstream.functions.storage import saved
from closedstream.llm.common import need, sifted, slices, staged, unstage

SAMPLE, BITS = 3000, 18
Featurise = Callable[[np.ndarray, np.ndarray], list[np.ndarray]]


@dataclass
class Model:
    weights: np.ndarray
    bias: float
    slope: float
    offset: float
    normal: bool

    def margin(self, features: np.ndarray) -> float:
        total = float(self.weights[features].sum())
        return (total / max(1.0, len(features)) ** 0.5 if self.normal else total) + self.bias

    def score(self, features: np.ndarray) -> float:
        z = self.slope * self.margin(features) + self.offset
        return float(1 / (1 + np.exp(-np.clip(z, -500, 500))))


def sample(docs: DataFrame, labels: DataFrame, label: str, fold: F.Column, featurise: Featurise, most: int = SAMPLE) -> tuple[list[np.ndarray], np.ndarray]:
    """Features and labels of at most ``most`` labelled training rows of each class. Labels that are null or not 0 or 1 don't count;
    conflicting ones count as 1."""
    ids = need(labels, "doc_id", label).filter(F.col(label).isin(0, 1) & F.col("doc_id").isNotNull() & fold).groupBy("doc_id").agg(F.max(label).cast("int").alias("y"))
    picked = None
    for y in (0, 1):
        part = ids.filter(F.col("y") == y).orderBy(F.xxhash64("doc_id"), "doc_id").limit(most)
        picked = part if picked is None else picked.unionByName(part)
    # At most 2 * most ids: a proven bound for the broadcast. A repeated id gives one row, whichever features come first.
    rows = need(docs, "doc_id", "text").join(F.broadcast(picked), "doc_id")

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch, data, offsets in slices(batches):
            f = pa.array([x.astype("<i4").tobytes() for x in featurise(data, offsets)], pa.binary())
            yield pa.RecordBatch.from_arrays([batch.column(0), batch.column(2), f], ["doc_id", "y", "f"])

    got = rows.mapInArrow(run, "doc_id long, y int, f binary").toArrow()
    ids, y, packed = got["doc_id"].to_numpy(), got["y"].to_numpy(), got["f"].to_pylist()
    order = sorted(range(len(ids)), key=lambda i: (ids[i], packed[i]))
    first = [i for k, i in enumerate(order) if k == 0 or ids[order[k - 1]] != ids[i]]
    return [np.frombuffer(packed[i], "<i4") for i in first], y[first].astype(np.int64)


def ratios(rows: list[np.ndarray], y: np.ndarray, bits: int, alpha: float = 1.0) -> np.ndarray:
    """Log-count ratio of each feature: how much more often it stands in texts of class 1 than of class 0."""
    size = 1 << bits
    count = [np.full(size, alpha), np.full(size, alpha)]
    for f, label in zip(rows, y, strict=True):
        count[label][f] += 1
    return np.log(count[1] / ((y == 1).sum() + 2 * alpha)) - np.log(count[0] / ((y == 0).sum() + 2 * alpha))


def fit(rows: list[np.ndarray], y: np.ndarray, bits: int = BITS, c: float = 0.1, rounds: int = 15, normal: bool = True, least: int = 3, seed: int = 7, ratio: np.ndarray | None = None) -> Model:
    """Dual coordinate descent for the hinge loss on ratio-scaled indicators; a logistic fit on margins of a fifth kept aside turns them into scores.

    With no rows, or rows of one class only, the model is constant: 0.5, or that class. ``ratio``: known ratios, 0 where a feature is too rare.
    """
    if len(rows) == 0 or y.min() == y.max():
        return Model(np.zeros(1 << bits), 0.0, 0.0, 0.0 if len(rows) == 0 else (4.0 if y[0] else -4.0), normal)
    rng = np.random.default_rng(seed)
    if ratio is None:
        seen = np.zeros(1 << bits, np.int32)
        for f in rows:
            seen[f] += 1  # indicators: a feature stands once in a row
        ratio = ratios(rows, y, bits) * (seen >= least)

    def descend(index: np.ndarray) -> tuple[np.ndarray, float]:
        w, b, dual = np.zeros(1 << bits), 0.0, np.zeros(len(rows))
        x = {i: (ratio[rows[i]] / (max(1.0, len(rows[i])) ** 0.5 if normal else 1.0)).astype(np.float32) for i in index}
        norm = {i: float(x[i] @ x[i]) + 1.0 for i in index}
        share = (y[index] == 1).mean()
        cost = {0: c / (2 * (1 - share)), 1: c / (2 * share)}  # classes weigh the same
        for _ in range(rounds):
            biggest = 0.0
            for i in rng.permutation(index):
                s = 1.0 if y[i] else -1.0
                gradient = s * (float(w[rows[i]] @ x[i]) + b) - 1
                new = min(max(dual[i] - gradient / norm[i], 0.0), cost[int(y[i])])
                if step := new - dual[i]:
                    w[rows[i]] += step * s * x[i]
                    b += step * s
                    dual[i] = new
                    biggest = max(biggest, abs(step))
            if biggest < 1e-4 * c:
                break
        return w * ratio, b

    order = rng.permutation(len(rows))
    aside, rest = order[: len(rows) // 5], order[len(rows) // 5 :]
    slope, offset = 1.0, 0.0
    if len(set(y[rest])) == 2 and len(set(y[aside])) == 2:
        w, b = descend(rest)
        part = Model(w, b, 1.0, 0.0, normal)
        z = np.array([part.margin(rows[i]) for i in aside])
        scale = z.std() or 1.0
        slope, offset = logistic(z / scale, y[aside])
        slope /= scale
    w, b = descend(order)
    return Model(w.astype(np.float32), b, slope, offset, normal)


def labelled(docs: DataFrame, labels: DataFrame, label: str, fold: F.Column) -> DataFrame:
    """doc_id, y and text of all labelled training rows, staged. Texts move once, and of other rows only the few that
    :func:`sifted` lets through. Labels count as in :func:`sample`."""
    known = need(labels, "doc_id", label).filter(F.col(label).isin(0, 1) & F.col("doc_id").isNotNull() & fold)
    ids = known.groupBy("doc_id").agg(F.max(label).cast("int").alias("y"))
    d = need(docs, "doc_id", "text").select(F.col("doc_id").cast("long").alias("doc_id"), F.col("text").cast("string").alias("text"))
    # The same join at every size: labels grow with the documents, so a small table's broadcast says nothing of a large one.
    return staged(sifted(d, known.select("doc_id")).join(ids.hint("merge"), "doc_id").select("doc_id", "y", "text"), "labelled")


def fit_all(docs: DataFrame, labels: DataFrame, label: str, fold: F.Column, featurise: Featurise, bits: int = BITS, c: float = 0.1, normal: bool = True, least: int = 3, block: int = 2 * SAMPLE, part: int = 500) -> Model:
    """The model of all labelled training rows: :func:`learned` on what :func:`labelled` gives."""
    rows = labelled(docs, labels, label, fold)
    model = learned(rows, featurise, bits, c, normal, least, block, part)
    unstage(rows)
    return model


def learned(texts: DataFrame, featurise: Featurise, bits: int = BITS, c: float = 0.1, normal: bool = True, least: int = 3, block: int = 2 * SAMPLE, part: int = 500) -> Model:
    """The model of all rows of ``texts`` (doc_id, y, text). Ratios count every row. Rows are dealt by a hash of their id into blocks of
    about ``block`` rows, :func:`fit` takes each block with these ratios, and the blocks' models are averaged; one block
    gives what :func:`fit` gives. A class with under ``part`` rows a block is dealt into fewer parts, which stand in several blocks."""

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch, data, offsets in slices(batches):
            f = pa.array([x.astype("<i4").tobytes() for x in featurise(data, offsets)], pa.binary())
            yield pa.RecordBatch.from_arrays([batch.column(0), batch.column(1), f], ["doc_id", "y", "f"])

    rows = texts.select("doc_id", "y", "text").mapInArrow(run, "doc_id long, y int, f binary")
    rows = saved(rows.groupBy("doc_id").agg(F.max("y").alias("y"), F.min("f").alias("f")))  # a repeated id counts once

    def counts(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        n = np.zeros((2, (1 << bits) + 1), np.int64)  # the last cell counts rows
        for batch in batches:
            for y, f in zip(batch.column(0).to_pylist(), batch.column(1).to_pylist(), strict=True):
                n[y][np.frombuffer(f, "<i4")] += 1
                n[y][-1] += 1
        at = np.flatnonzero(n.sum(axis=0))
        yield pa.RecordBatch.from_arrays([pa.array(at.astype(np.int32)), pa.array(n[0][at]), pa.array(n[1][at])], ["i", "zero", "one"])

    got = rows.select("y", "f").mapInArrow(counts, "i int, zero long, one long").groupBy("i").agg(F.sum("zero").alias("zero"), F.sum("one").alias("one")).toArrow()  # a row a cell
    n = np.zeros((2, (1 << bits) + 1), np.int64)
    n[0][got["i"].to_numpy()], n[1][got["i"].to_numpy()] = got["zero"].to_numpy(), got["one"].to_numpy()
    n0, n1 = int(n[0][-1]), int(n[1][-1])
    if not n0 or not n1:
        return fit([np.empty(0, np.int64)] * min(1, n0 + n1), np.array([int(n1 > 0)] * min(1, n0 + n1)), bits, normal=normal)
    ratio = np.log((n[1][:-1] + 1.0) / (n1 + 2.0)) - np.log((n[0][:-1] + 1.0) / (n0 + 2.0))
    ratio *= n.sum(axis=0)[:-1] >= least
    shared, blocks = texts.sparkSession.sparkContext.broadcast(ratio), -(-(n0 + n1) // block)
    parts = F.when(F.col("y") == 1, min(blocks, max(1, n1 // part))).otherwise(min(blocks, max(1, n0 // part))).cast("long")
    dealt = rows.select(F.explode(F.sequence(F.pmod(F.xxhash64("doc_id"), parts), F.lit(blocks - 1).cast("long"), parts)).alias("_block"), "doc_id", "y", "f")

    def learn(key: tuple[pa.Scalar, ...], batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        t = pa.Table.from_batches(batches).sort_by("doc_id")
        m = fit([np.frombuffer(f, "<i4") for f in t["f"].to_pylist()], t["y"].to_numpy().astype(np.int64), bits, c, normal=normal, least=least, ratio=shared.value)
        at = np.flatnonzero(m.weights)
        i = np.concatenate([[-3, -2, -1], at]).astype(np.int32)
        yield pa.RecordBatch.from_arrays([pa.array(i), pa.array(np.concatenate([[m.offset, m.slope, m.bias], m.weights[at]]).astype(np.float64))], ["i", "v"])

    got = dealt.groupBy("_block").applyInArrow(learn, "i int, v double").groupBy("i").agg(F.array_sort(F.collect_list("v")).alias("v")).select("i", F.aggregate("v", F.lit(0.0), lambda a, x: a + x).alias("v")).toArrow()  # summed in one order
    i, v = got["i"].to_numpy(), got["v"].to_numpy() / blocks
    weights = np.zeros(1 << bits, np.float32)
    weights[i[i >= 0]] = v[i >= 0]
    offset, slope, bias = (float(v[i == k][0]) for k in (-3, -2, -1))
    return Model(weights, bias, slope, offset, normal)


def logistic(z: np.ndarray, y: np.ndarray, ridge: float = 0.02) -> tuple[float, float]:
    """Slope and offset of a class-balanced logistic fit with softened targets, by Newton steps."""
    n1, n0 = (y == 1).sum(), (y == 0).sum()
    target = np.where(y == 1, (n1 + 1) / (n1 + 2), 1 / (n0 + 2))
    weight = np.where(y == 1, 0.5 / n1, 0.5 / n0)
    p = np.array([1.0, 0.0])
    x = np.stack([z, np.ones_like(z)])
    for _ in range(50):
        q = 1 / (1 + np.exp(-np.clip(p @ x, -30, 30)))
        g = x @ (weight * (q - target)) + ridge * np.array([p[0] - 1, 0]) * 0.1
        h = (x * (weight * q * (1 - q))) @ x.T + 1e-3 * np.eye(2)
        p = p - np.clip(np.linalg.solve(h, g), -2, 2)
    return max(float(p[0]), 1e-3), float(p[1])


def scored(docs: DataFrame, model: Model, featurise: Featurise, held_out: F.Column, threshold: float) -> DataFrame:
    """Each whole text's score; one narrow pass."""
    shared = docs.sparkSession.sparkContext.broadcast(model)  # 2**bits floats: a fixed size
    schema = pa.schema([("doc_id", pa.int64()), ("held_out", pa.bool_()), ("score", pa.float64()), ("predicted", pa.int32())])

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        m = shared.value
        for rows, data, offsets in slices(batches):
            score = np.array([m.score(f) for f in featurise(data, offsets)])
            yield pa.RecordBatch.from_arrays([rows.column(0), rows.column(2), pa.array(score), pa.array((score >= threshold).astype(np.int32))], schema=schema)

    d = need(docs, "doc_id", "text")
    return d.select(F.col("doc_id").cast("long").alias("doc_id"), F.col("text").cast("string").alias("text"), held_out.alias("held_out")).mapInArrow(run, "doc_id long, held_out boolean, score double, predicted int")
