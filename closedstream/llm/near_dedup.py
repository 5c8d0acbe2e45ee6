"""MinHash near-dedup by a chosen-path set similarity join.

A document's set is its distinct five-word shingles. Equal sets become one class first, whatever their number, so a
group of copies is one row from there on. Classes then walk down independent trees: at each level of a tree two of
their minimum hashes are chosen, and a class goes to the child of each value. Two classes of similarity s share a
child with probability s for each choice, so pairs at 0.75 go on in 1.5 common children on average and are not lost
with depth. A node of at most ``SMALL`` classes is compared exhaustively. A larger one branches again, and those
on the way of a tree's first choices compare all their members with one pivot; since only connected components are asked for, members linked with the pivot need no
links among themselves. Texts that only share a passage part ways within a few levels; what is still large at the last
one is mostly near-copies, whose links need not go through a pivot. So once the first components are known, all large
leaves that hold several of them, whatever choices led there, are compared exhaustively on full sets, in pairs of
blocks of at most ``BLOCK`` classes; leaves of the same members are one, and only links that join components are written.

Candidates are confirmed on full shingle sets, and components follow from repeated minimum labels with pointer jumps.
A pair at 0.75 is missed by one root level with probability 0.25 ** 2, so by ``TREES`` trees with 0.25 ** (2 * TREES);
if all its nodes are large down to depth 3, by one tree with q = 0.1 (q becomes (0.25 + 0.75 q) ** 2 at each level) and
by six with 1e-6.

Defined cases: null, empty or blank texts have no shingles and are alone; fewer than five words: the whole sequence is
the one shingle; repeated rows are in one class; null ids take no part in links and get a null component; an empty
table gives no rows; other columns are not read.
"""

from __future__ import annotations

from collections.abc import Iterator

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame, functions as F

from closedstream.llm.common import U, mix, need, shingle_set, slices, staged, unstage, word_hashes

SHINGLE, PERCENT, COORDS, TREES, DEPTH, SMALL, BLOCK = 5, 75, 32, 6, 3, 16, 800
_MULTIPLIERS = mix(np.arange(1, COORDS + 1, dtype=U) * U(0x2545F4914F6CDD1D)) | U(1)
FILTER_IDS = 8_000_000
#: Signatures of a pair at 0.75 agree in fewer of 32 places with probability below 1e-5.
AGREE = 13


def signatures(docs: DataFrame) -> DataFrame:
    """doc_id, n_shingles, two sums that identify the set, and its minimum hashes."""
    schema = pa.schema([("doc_id", pa.int64()), ("n_shingles", pa.int64()), ("k1", pa.int64()), ("k2", pa.int64()), ("sig", pa.list_(pa.int32()))])

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for rows, data, offsets in slices(batches):
            words, _, _, first = word_hashes(data, offsets)
            n = rows.num_rows
            size, k = np.zeros(n, np.int64), np.zeros((2, n), U)
            sig = np.zeros((n, COORDS), np.uint32)
            for i in range(n):
                s = shingle_set(words[first[i] : first[i + 1]], SHINGLE)
                size[i] = len(s)
                if len(s):
                    k[0, i], k[1, i] = mix(s + U(1)).sum(), mix(s ^ U(0xA5A5A5A5A5A5A5A5)).sum()
                    sig[i] = np.min([((s[j : j + 4096, None] * _MULTIPLIERS) >> U(32)).min(axis=0) for j in range(0, len(s), 4096)], axis=0)
            lists = pa.ListArray.from_arrays(pa.array(np.arange(n + 1, dtype=np.int32) * COORDS), pa.array(sig.ravel().view(np.int32)))
            yield pa.RecordBatch.from_arrays([rows.column(0), pa.array(size), pa.array(k[0].view(np.int64)), pa.array(k[1].view(np.int64)), lists], schema=schema)

    d = need(docs, "doc_id", "text").select(F.col("doc_id").cast("long").alias("doc_id"), F.col("text").cast("string").alias("text"))
    return d.mapInArrow(run, "doc_id long, n_shingles long, k1 long, k2 long, sig array<int>")


def _children(rows: DataFrame, level: int) -> DataFrame:
    """Rows (id, tree, path, spine) with sig: each goes to the children of two coordinates, which differ by tree and level."""
    choice = lambda k: F.pmod(F.col("tree") * 5 + level * 2 + k, F.lit(COORDS)).cast("int")
    pick = F.explode(F.array(*[F.struct(choice(k).alias("c"), F.element_at("sig", choice(k) + 1).alias("v"), F.lit(k).alias("k")) for k in range(2)]))
    return rows.withColumn("x", pick).select("id", "tree", F.xxhash64("path", "x.c", "x.v").alias("path"), (F.col("spine") & (F.col("x.k") == 0)).alias("spine"))


def nodes(classes: DataFrame, trees: int = TREES, depth: int = DEPTH, small: int = SMALL) -> tuple[DataFrame, DataFrame, DataFrame]:
    """Over all trees and levels: members (id, path) of small nodes, members (id, path, pivot) of the large ones on
    the way of first choices, and members (id, path) of all large leaves."""
    rows = classes.select("id", "sig", F.explode(F.sequence(F.lit(0), F.lit(trees - 1))).alias("tree")).withColumn("path", F.col("tree").cast("long")).withColumn("spine", F.lit(True))
    few = many = leaves = None
    for level in range(depth):
        here = _children(rows, level)
        size = here.groupBy("path").agg(F.count(F.lit(1)).alias("size"), F.min(F.struct(F.xxhash64("id", "path").alias("h"), "id")).alias("p")).filter("size > 1")
        here = staged(here.join(size, "path").select("id", "tree", "path", "spine", "size", F.col("p.id").alias("pivot")), "path-nodes")
        a, b = here.filter(F.col("size") <= small).select("id", "path"), here.filter(F.col("size") > small)
        few = a if few is None else few.unionByName(a)
        c = b.filter("spine").select("id", "path", "pivot")
        many, leaves = c if many is None else many.unionByName(c), b.select("id", "path")
        if b.isEmpty():
            break
        rows = b.select("id", "tree", "path", "spine").join(classes.select("id", "sig"), "id")
    return few, many, leaves


def plausible(pairs: DataFrame, classes: DataFrame) -> DataFrame:
    """Distinct pairs whose sizes and signatures allow the similarity."""
    s = classes.select("id", "n_shingles", "sig")
    left, right = (s.select(*[F.col(c).alias(f"{c}_{k}") for c in s.columns]) for k in "ab")
    p = pairs.filter("a <> b").select(F.least("a", "b").alias("a"), F.greatest("a", "b").alias("b")).distinct()
    p = p.join(left, F.col("a") == F.col("id_a")).join(right, F.col("b") == F.col("id_b"))
    p = p.filter(F.least("n_shingles_a", "n_shingles_b") * 100 >= F.greatest("n_shingles_a", "n_shingles_b") * PERCENT)
    agree = F.size(F.filter(F.arrays_zip("sig_a", "sig_b"), lambda x: x["sig_a"] == x["sig_b"]))
    return p.filter(agree >= AGREE).select("a", "b")


def texts_of(docs: DataFrame, ids: DataFrame) -> DataFrame:
    """doc_id, text of the documents that ``ids`` (doc_id) names. Spark's own runtime filter, a Bloom filter of eight
    bits an id, keeps most other texts out of the shuffle; ``named`` is the predicate that it looks for on the ids' side.
    Beyond ``FILTER_IDS`` ids the filter would outgrow Spark's bound of 8 MB, and all texts are shuffled instead."""
    spark = docs.sparkSession
    ids = staged(ids.distinct().withColumn("named", F.lit(1)), "near-ids")
    few = need(docs, "doc_id", "text").join(ids.filter("named = 1").select("doc_id"), "doc_id")
    n, name = max(1_000_000, ids.count()), "spark.sql.optimizer.runtime.bloomFilter."
    values = {"enabled": str(n <= FILTER_IDS).lower(), "applicationSideScanSizeThreshold": "0", "creationSideThreshold": "64g", "expectedNumItems": str(n), "maxNumItems": str(FILTER_IDS), "numBits": str(8 * n)}
    keys = {name + k: v for k, v in values.items()}
    was = {k: spark.conf.get(k, None) for k in keys}
    try:
        for k, v in keys.items():
            spark.conf.set(k, v)
        out = staged(few.groupBy("doc_id").agg(F.min("text").alias("text")), "near-texts")
    finally:
        for k, v in was.items():
            spark.conf.unset(k) if v is None else spark.conf.set(k, v)
    unstage(ids)
    return out


def confirmed(pairs: DataFrame, docs: DataFrame) -> DataFrame:
    """Pairs whose full sets reach the similarity; ids of classes are ids of documents."""
    schema = pa.schema([("a", pa.int64()), ("b", pa.int64())])
    texts = texts_of(docs, pairs.select(F.explode(F.array("a", "b")).alias("doc_id")))

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        before: tuple[int, np.ndarray] | None = None
        for batch in batches:
            keep = []
            for one, data, offsets in slices([batch], "text_b"):
                words, _, _, first = word_hashes(data, offsets)
                ids, lefts = one.column(0).to_pylist(), one.column(2)
                for i, a in enumerate(ids):
                    if before is None or before[0] != a:
                        raw = (lefts[i].as_py() or "").encode()
                        w = word_hashes(np.frombuffer(raw, np.uint8), np.array([0, len(raw)]))[0]
                        before = (a, shingle_set(w, SHINGLE))
                    x, y = before[1], shingle_set(words[first[i] : first[i + 1]], SHINGLE)
                    both = len(np.intersect1d(x, y, assume_unique=True))
                    keep.append(100 * both >= PERCENT * (len(x) + len(y) - both) and both > 0)
            yield pa.RecordBatch.from_arrays([batch.column(0), batch.column(1)], schema=schema).filter(pa.array(keep, pa.bool_()))

    both = pairs.join(texts.select(F.col("doc_id").alias("b"), F.col("text").alias("text_b")), "b").join(texts.select(F.col("doc_id").alias("a"), F.col("text").alias("text_a")), "a")
    out = staged(both.select("a", "b", "text_a", "text_b").mapInArrow(run, "a long, b long"), "near-links")
    unstage(texts)
    return out


def _sets(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
    for rows, data, offsets in slices(batches):
        words, _, _, first = word_hashes(data, offsets)
        sets = [shingle_set(words[first[i] : first[i + 1]], SHINGLE).tobytes() for i in range(rows.num_rows)]
        yield pa.RecordBatch.from_arrays([rows.column(0), pa.array(sets, pa.binary())], ["id", "shingles"])


def joining(ids: np.ndarray, label: np.ndarray, sets: list[np.ndarray], columns: int = 2048) -> list[tuple[int, int]]:
    """Links among some sets that join different labels: a spanning forest of them. Intersections come from products of
    indicator matrices over the shingles that at least two sets have, some columns at a time."""
    n, size = len(ids), np.array([len(x) for x in sets])
    flat, owner = np.concatenate(sets), np.repeat(np.arange(n), size)
    _, column, count = np.unique(flat, return_inverse=True, return_counts=True)
    keep = count[column] > 1
    number = np.cumsum(count > 1) - 1
    column, owner = number[column[keep]], owner[keep]
    order = np.argsort(column, kind="stable")
    column, owner = column[order], owner[order]
    both = np.zeros((n, n), np.float32)
    for lo in range(0, int(column[-1]) + 1 if len(column) else 0, columns):
        a, b = np.searchsorted(column, (lo, lo + columns))
        x = np.zeros((n, columns), np.float32)
        x[owner[a:b], column[a:b] - lo] = 1
        both += x @ x.T
    near = 100 * both >= PERCENT * (size[:, None] + size[None] - both)
    out, label = [], label.copy()
    for i in range(n):
        js = np.flatnonzero(near[i] & (label != label[i]))
        for j in js:
            if label[j] != label[i]:
                out.append((int(ids[i]), int(ids[j])))
                label[label == label[j]] = label[i]
    return out


def exhaustive(members: DataFrame, docs: DataFrame) -> DataFrame:
    """Links that join components within large leaves (path, id, component, blocks)."""
    texts = texts_of(docs, members.select(F.col("id").alias("doc_id")))
    sets = staged(texts.mapInArrow(_sets, "id long, shingles binary"), "near-sets")
    unstage(texts)
    m = members.withColumn("b", F.pmod(F.xxhash64("id"), F.col("blocks")).cast("int")).withColumn("o", F.explode(F.sequence(F.lit(0), F.col("blocks") - 1)))
    m = m.select("path", F.least("b", "o").alias("i"), F.greatest("b", "o").alias("j"), "id", "component").join(sets, "id")

    def run(rows: pa.Table) -> pa.Table:
        label = rows["component"].to_numpy()
        found = joining(rows["id"].to_numpy(), label, [np.frombuffer(x.as_py(), U) for x in rows["shingles"]]) if len(np.unique(label)) > 1 else []
        return pa.table({"a": pa.array([a for a, _ in found], pa.int64()), "b": pa.array([b for _, b in found], pa.int64())})

    out = staged(m.groupBy("path", "i", "j").applyInArrow(run, "a long, b long"), "near-links")
    unstage(sets)
    return out


def components(links: DataFrame) -> DataFrame:
    """id, component (least id reachable) for every id that a link names."""
    both = staged(links.select("a", "b").unionByName(links.select(F.col("b").alias("a"), F.col("a").alias("b"))).distinct(), "near-both")
    label = staged(both.groupBy("a").agg(F.min("b").alias("m")).select(F.col("a").alias("id"), F.least("a", "m").alias("component")), "near-label")
    while True:
        least = both.join(label.select(F.col("id").alias("b"), "component"), "b").groupBy("a").agg(F.min("component").alias("m"))
        step = label.join(least, label["id"] == least["a"]).select("id", F.col("component").alias("was"), F.least("component", "m").alias("component"))
        jump = label.select(F.col("id").alias("component"), F.col("component").alias("further"))
        new = staged(step.join(jump, "component", "left").select("id", "was", F.least("component", "further").alias("component")), "near-label")
        unstage(label)
        label = new.select("id", "component")
        label._staged_path = new._staged_path
        if new.filter("was <> component").isEmpty():
            return label


def links_and_classes(docs: DataFrame, trees: int = TREES, depth: int = DEPTH, small: int = SMALL) -> tuple[DataFrame, DataFrame]:
    """Every document's class (its least doc_id), and confirmed links between classes that connect all similar ones."""
    sigs = staged(signatures(docs), "near-sigs")
    key = ["n_shingles", "k1", "k2"]
    groups = sigs.filter("n_shingles > 0 and doc_id is not null").groupBy(*key).agg(F.min(F.struct("doc_id", "sig")).alias("r"))
    classes = staged(groups.select(*key, F.col("r.doc_id").alias("id"), F.col("r.sig").alias("sig")), "near-classes")
    few, many, leaves = nodes(classes, trees, depth, small)
    members = few.groupBy("path").agg(F.sort_array(F.collect_list("id")).alias("ids"))  # at most ``small`` each
    pairs = members.select(F.explode("ids").alias("a"), "ids").select("a", F.explode("ids").alias("b")).filter("a < b")
    links = confirmed(staged(plausible(pairs.unionByName(many.select(F.col("id").alias("a"), F.col("pivot").alias("b"))), classes), "near-pairs"), docs)
    label = components(links)
    m = leaves.join(label, "id", "left").select("path", "id", F.coalesce("component", "id").alias("component"))
    same = [F.bit_xor(F.xxhash64("id", F.lit(k))).alias(f"x{k}") for k in range(2)]  # identify the set of members
    open_ = m.groupBy("path").agg(F.count(F.lit(1)).alias("n"), F.min("component").alias("lo"), F.max("component").alias("hi"), *same).filter("lo <> hi")
    open_ = open_.groupBy("n", "x0", "x1").agg(F.min("path").alias("path")).select("path", F.ceil(F.col("n") / BLOCK).cast("int").alias("blocks"))
    m = staged(m.join(open_, "path"), "near-leaves")
    if not m.isEmpty():
        links = links.unionByName(exhaustive(m, docs))
    # Sets without shingles are in no class; a key of their own keeps them from meeting in one task.
    spread = sigs.drop("sig").withColumn("k1", F.when(F.col("n_shingles") > 0, F.col("k1")).otherwise(F.xxhash64("doc_id")))
    return spread.join(classes.drop("sig"), key, "left").select("doc_id", "n_shingles", F.coalesce("id", "doc_id").alias("class_id")), links


def deduplicated(docs: DataFrame, trees: int = TREES, depth: int = DEPTH, small: int = SMALL) -> DataFrame:
    """doc_id, n_shingles, class_id, component_id, kept."""
    members, links = links_and_classes(docs, trees, depth, small)
    label = components(links)
    out = members.join(label, members["class_id"] == label["id"], "left").withColumn("component_id", F.coalesce("component", "class_id"))
    return out.select("doc_id", "n_shingles", "class_id", F.when(F.col("doc_id").isNotNull(), F.col("component_id")).alias("component_id"), (F.col("doc_id") == F.col("component_id")).alias("kept"))
