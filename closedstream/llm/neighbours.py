"""Approximate nearest neighbours: a neighbour graph by NN-descent, queries by greedy graph search.

Equal vectors are one node. The first graph is rough: nodes are put in order of the signs of random projections, cut into
runs of at most ``BLOCK`` nodes (and of a hundredth of all), and each run's nearest pairs are edges; ``TURNS`` such orders.
The order is a range shuffle, so runs have bounded size whatever the data.

NN-descent makes the graph. Each round every node is a meeting place for its neighbours and some nodes that have it as
neighbour; pairs of which one is new there and that beat the worse of a member's list are offered to it. Meetings
without a new member are not held. Rounds go on until fewer than ``CHANGED`` of the edges are new. Every row is indexed;
only candidates (reverse lists, offers of a meeting) are sampled, as the method has it.

Queries start at their own node and expand the ``BEAM`` nearest nodes found until none of them is unexpanded. Distances of
answers are Euclidean, in double precision, from the original vectors, and each node answers with its rows in ascending id.

Defined cases: vectors that are null, of no length, zero, or hold null or non-finite numbers take no part; so do those
of another length than the commonest (the shorter on ties); null ids take no part; repeated vectors tie and answer in
order of id; fewer candidates than asked for: all; an empty table gives no rows; other columns are not read.
"""

from __future__ import annotations

from collections.abc import Iterator

import numpy as np
import pyarrow as pa
from pyspark.sql import Column, DataFrame, Window, functions as F

from closedstream.llm.common import need, staged, unstage

DEGREE, REVERSE, OFFERS, TURNS, BLOCK, CHANGED, BEAM, BITS = 30, 16, 8, 3, 128, 0.02, 250, 16


def valid(df: DataFrame) -> DataFrame:
    """id, v for the rows that take part."""
    d = need(df, "vec_id", "embedding").select(F.col("vec_id").cast("long").alias("id"), F.col("embedding").cast("array<double>").alias("d"))
    fine = F.forall("d", lambda x: x.isNotNull() & ~F.isnan(x) & (F.abs(x) < F.lit(float("inf")))) & F.exists("d", lambda x: x != 0)
    d = d.filter(F.col("id").isNotNull() & (F.size("d") > 0) & F.coalesce(fine, F.lit(False))).select("id", "d")
    length = d.groupBy(F.size("d").alias("n")).agg(F.count(F.lit(1)).alias("rows")).agg(F.max(F.struct("rows", (-F.col("n")).alias("m"))).alias("x")).select((-F.col("x.m")).alias("n"))
    return d.join(F.broadcast(length), F.size("d") == F.col("n")).select("id", "d")


def distance(a: str, b: str) -> Column:
    return F.sqrt(F.aggregate(F.zip_with(a, b, lambda x, y: (x - y) * (x - y)), F.lit(0.0), lambda s, x: s + x))


def _matrix(col: pa.Array) -> np.ndarray:
    """Packed vectors of one length as rows."""
    col = col.cast(pa.large_binary())
    at = np.frombuffer(col.buffers()[1], np.int64)[col.offset : col.offset + len(col) + 1]
    return np.frombuffer(col.buffers()[2], np.uint8)[at[0] : at[-1]].view(np.float32).reshape(len(col), -1)


def _pack(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
    for b in batches:
        x = [np.asarray(v, np.float32).tobytes() for v in b.column(1).to_numpy(zero_copy_only=False)]
        yield pa.RecordBatch.from_arrays([b.column(0), pa.array(x, pa.binary())], ["id", "p"])


def _edges(u: np.ndarray, v: np.ndarray, w: np.ndarray) -> pa.RecordBatch:
    return pa.RecordBatch.from_arrays([pa.array(u, pa.int64()), pa.array(v, pa.int64()), pa.array(w.astype(np.float32))], ["u", "v", "w"])


def _squares(x: np.ndarray) -> np.ndarray:
    """Squared distances within each group of vectors; a vector is infinitely far from itself."""
    norm = (x * x).sum(axis=-1)
    d = np.maximum(norm[..., :, None] + norm[..., None, :] - 2 * (x @ np.swapaxes(x, -1, -2)), 0)
    i = np.arange(x.shape[-2])
    d[..., i, i] = np.inf
    return d


def centre(nodes: DataFrame) -> np.ndarray | None:
    """The mean vector; each task sends one sum."""

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        total, n = None, 0
        for b in batches:
            if b.num_rows:
                x = _matrix(b.column(0)).astype(np.float64)
                total, n = x.sum(axis=0) + (0 if total is None else total), n + len(x)
        if n:
            yield pa.RecordBatch.from_arrays([pa.array([total.tobytes()], pa.binary()), pa.array([n], pa.int64())], ["s", "n"])

    got = nodes.select("p").mapInArrow(run, "s binary, n long").toArrow()
    return sum(np.frombuffer(s) for s in got["s"].to_pylist()) / sum(got["n"].to_pylist()) if got.num_rows else None


def start(nodes: DataFrame, degree: int = DEGREE, block: int | None = None, turns: int = TURNS) -> DataFrame:
    """The rough first graph (u, v, w)."""
    total = nodes.count()
    block, middle = block or max(degree + 1, min(BLOCK, total // 100)), centre(nodes)
    out = None
    for turn in range(turns):

        def placed(batches: Iterator[pa.RecordBatch], turn=turn) -> Iterator[pa.RecordBatch]:
            for b in batches:
                if b.num_rows:
                    x = _matrix(b.column(1)) - middle
                    at = x @ np.random.default_rng(turn).normal(size=(x.shape[1], BITS + 1))
                    code = (at[:, :BITS] > 0) @ (1 << np.arange(BITS)[::-1])
                    yield pa.RecordBatch.from_arrays([b.column(0), b.column(1), pa.array(code.astype(np.int32)), pa.array(at[:, BITS])], ["id", "p", "code", "at"])

        def solved(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
            ids, x = np.zeros(0, np.int64), None
            for b in [*batches, None]:
                if b is not None and b.num_rows:
                    ids, x = np.concatenate([ids, b.column(0).to_numpy()]), _matrix(b.column(1)) if x is None else np.concatenate([x, _matrix(b.column(1))])
                while len(ids) >= block or b is None and len(ids) > 1:
                    d = _squares(x[:block])
                    k = min(degree // 2, len(d) - 1)
                    near = np.argpartition(d, k - 1, axis=1)[:, :k]
                    yield _edges(np.repeat(ids[:block], k), ids[:block][near.ravel()], np.take_along_axis(d, near, axis=1).ravel())
                    ids, x = ids[block:], x[block:]

        order = ["code", "at", "id"]
        ordered = nodes.mapInArrow(placed, "id long, p binary, code int, at double").repartitionByRange(*order).sortWithinPartitions(*order)
        edges = ordered.select("id", "p").mapInArrow(solved, "u long, v long, w float")
        out = edges if out is None else out.unionByName(edges)
    return staged(best(out.withColumn("new", F.lit(True)), degree), "knn-start")


def best(edges: DataFrame, degree: int) -> DataFrame:
    """The ``degree`` nearest distinct neighbours of each node; ``new``: not known before."""
    e = edges.groupBy("u", "v").agg(F.min("w").alias("w"), F.min("new").alias("new"))
    return e.withColumn("r", F.row_number().over(Window.partitionBy("u").orderBy("w", "v"))).filter(F.col("r") <= degree).drop("r")


def around(graph: DataFrame, reverse: int) -> DataFrame:
    """(u, v, new): neighbours and at most ``reverse`` of the nodes that have u as theirs, chosen by hash."""
    back = graph.select(F.col("v").alias("u"), F.col("u").alias("v"), "new")
    back = back.withColumn("r", F.row_number().over(Window.partitionBy("u").orderBy(F.xxhash64("u", "v")))).filter(F.col("r") <= reverse).drop("r")
    return graph.select("u", "v", "new").unionByName(back).groupBy("u", "v").agg(F.max("new").alias("new"))


def _meet(offers: int):
    """Meetings, one list of members each: each member's ``offers`` nearest of those that beat the worst of its list."""

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for b in batches:
            if not b.num_rows:
                continue
            lists = b.column(0)
            at = lists.offsets.to_numpy()
            m = lists.values
            ids, x, worst, new = m.field("id").to_numpy(), _matrix(m.field("p")), m.field("worst").to_numpy(), m.field("new").to_numpy(zero_copy_only=False)
            size = np.diff(at)
            out = []
            for n in np.unique(size[size > 1]):
                every = at[:-1][size == n]
                for lo in range(0, len(every), 512):
                    take = every[lo : lo + 512, None] + np.arange(n)
                    d = _squares(x[take])
                    fresh = new[take]
                    d[~(fresh[:, :, None] | fresh[:, None, :])] = np.inf
                    k = min(offers, n - 1)
                    near = np.argpartition(d, k - 1, axis=2)[:, :, :k]
                    w = np.take_along_axis(d, near, axis=2)
                    good = w < worst[take][:, :, None]
                    g, i, _ = np.nonzero(good)
                    out.append((ids[take[g, i]], ids[take[g, near[good]]], w[good]))
            if out:
                yield _edges(*(np.concatenate(c) for c in zip(*out, strict=True)))

    return run


def descend(nodes: DataFrame, graph: DataFrame, degree: int = DEGREE, reverse: int = REVERSE, changed: float = CHANGED, rounds: int | None = None) -> DataFrame:
    """NN-descent until fewer than ``changed`` of the edges are new in a round (or for ``rounds`` rounds)."""
    done = 0
    while rounds is None or done < rounds:
        worst = graph.groupBy("u").agg(F.max("w").alias("worst"), F.count(F.lit(1)).alias("n"))
        member = nodes.join(worst, nodes["id"] == worst["u"], "left").select("id", "p", F.when(F.col("n") >= degree, F.col("worst")).otherwise(float("inf")).cast("float").alias("worst"))
        near = around(graph, reverse)
        held = near.join(near.filter("new").select("u").distinct(), "u", "left_semi")
        meet = held.join(member, F.col("v") == F.col("id")).groupBy("u").agg(F.collect_list(F.struct("id", "p", "worst", "new")).alias("members"))  # at most degree + reverse each
        offers = meet.select("members").mapInArrow(_meet(OFFERS), "u long, v long, w float")
        was = graph
        graph = staged(best(graph.withColumn("new", F.lit(False)).unionByName(offers.withColumn("new", F.lit(True))), degree), "knn-graph")
        unstage(was)
        done += 1
        n = graph.agg(F.count(F.lit(1)).alias("n"), F.sum(F.col("new").cast("long")).alias("new")).first()
        if (n["new"] or 0) <= changed * n["n"]:
            break
    return graph


def _far(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
    for b in batches:
        if b.num_rows:
            w = ((_matrix(b.column(2)).astype(np.float64) - _matrix(b.column(3))) ** 2).sum(axis=1)
            yield pa.RecordBatch.from_arrays([b.column(0), b.column(1), pa.array(w)], ["q", "id", "w"])


def search(nodes: DataFrame, graph: DataFrame, queries: DataFrame, beam: int = BEAM) -> DataFrame:
    """(q, id): the ``beam`` nearest nodes found for each query (q, p, at: the node it starts from)."""
    links = staged(around(graph, REVERSE).select("u", "v"), "knn-links")
    qs = queries.select("q", F.col("p").alias("qp"))
    held = staged(queries.select("q", F.col("at").alias("id"), F.lit(0.0).alias("w"), F.lit(False).alias("done")), "knn-beam")
    while not (front := held.filter("not done").select("q", "id")).isEmpty():
        fresh = front.join(links, F.col("id") == F.col("u")).select("q", F.col("v").alias("id")).distinct().join(held.select("q", "id"), ["q", "id"], "left_anti")
        fresh = fresh.join(nodes.select("id", "p"), "id").join(qs, "q").select("q", "id", "qp", "p").mapInArrow(_far, "q long, id long, w double")
        both = held.select("q", "id", "w", F.lit(True).alias("done")).unionByName(fresh.withColumn("done", F.lit(False)))
        was = held
        held = staged(both.withColumn("r", F.row_number().over(Window.partitionBy("q").orderBy("w", "id"))).filter(F.col("r") <= beam).drop("r"), "knn-beam")
        unstage(was)
    unstage(links)
    return held.select("q", "id")


def nearest(df: DataFrame, k: int = 10, every: int = 100, degree: int = DEGREE, block: int | None = None, rounds: int | None = None) -> DataFrame:
    """query_id, rank, vec_id, score for each row of ``df`` whose id is divisible by ``every``; never the query's own id."""
    rows = staged(valid(df), "knn-rows")
    whole = staged(rows.groupBy("d").agg(F.min("id").alias("id")).select("id", "d"), "knn-whole")
    nodes = staged(whole.mapInArrow(_pack, "id long, p binary"), "knn-nodes")
    graph = descend(nodes, start(nodes, degree, block), degree, rounds=rounds)
    owner = rows.join(whole.select(F.col("id").alias("node"), "d"), "d").select("id", "node", "d")
    queries = staged(owner.filter(F.col("id") % every == 0).select(F.col("id").alias("q"), F.col("d").alias("qd"), F.col("node").alias("at")).dropDuplicates(["q"]), "knn-queries")
    found = search(nodes, graph, queries.join(nodes, F.col("at") == F.col("id")).select("q", "p", "at"))
    exact = found.join(whole, "id").join(queries.select("q", "qd"), "q").select("q", F.col("id").alias("node"), distance("qd", "d").alias("w"))
    # A node answers with its first k + 1 rows: more can't be among the k nearest, as ties go to smaller ids.
    first = owner.select("node", "id").distinct().withColumn("r", F.row_number().over(Window.partitionBy("node").orderBy("id"))).filter(F.col("r") <= k + 1)
    answers = exact.join(first, "node").filter("id <> q")
    ranked = answers.withColumn("rank", F.row_number().over(Window.partitionBy("q").orderBy("w", "id"))).filter(F.col("rank") <= k)
    return ranked.select(F.col("q").alias("query_id"), F.col("rank").cast("int").alias("rank"), F.col("id").alias("vec_id"), F.col("w").alias("score"))
