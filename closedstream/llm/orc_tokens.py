"""Token ids in ORC files.

Texts are dealt by ranges of doc_id, sorted, encoded and written in that order; ORC keeps the ids in run-length
encoded integer streams by stripe, with row indexes and Bloom filters on doc_id, so readers work on stripes in
parallel and skip what can't hold an id. Encoding goes through the public tokenizer; a bounded cache of whole
white-space-free chunks saves encoding a word twice. A chunk is known by two independent 64-bit hashes: one finds it, the
other confirms it, and a text with a chunk that the second denies is encoded by itself.

Defined cases: null or empty texts are the end id alone; null doc_ids come first; rows of one id are ordered by
text; an empty table gives no rows; a long text is one row of one stripe; other columns are not read.
"""

from __future__ import annotations

import zlib
from collections.abc import Iterator

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame, SparkSession, Window, functions as F

from closedstream.llm.common import NOT_SPACE, need, new_path, runs, shuffles_go, slices, span_hashes

END, CACHE, SECOND = 1, 1_500_000, 0x6A09E667F3BCC909
OPTIONS = {"orc.bloom.filter.columns": "doc_id", "orc.bloom.filter.fpp": "0.01", "orc.stripe.size": str(64 << 20), "orc.row.index.stride": "10000", "orc.create.index": "true", "compression": "zstd"}
SCHEMA = "doc_id long, block int, seq long, ids array<int>"
#: A sign that this vocabulary writes as one id; texts with it, and texts that may hold special tokens, are encoded alone.
MARK, SPECIAL, JOINED = "\u25c6", "<|", 20_000


class Encoder:
    """Ids of whole texts, equal to encoding each text at once: this tokenizer drops white space and nothing in it reaches across."""

    def __init__(self, path: str):
        import os

        os.environ["TOKENIZERS_PARALLELISM"] = "false"
        from tokenizers import Tokenizer

        self.tokenizer = Tokenizer.from_file(path)
        mark = self.tokenizer.encode(MARK, add_special_tokens=False).ids
        self.mark = mark[0] if len(mark) == 1 else None
        self.clear()

    def clear(self) -> None:
        self.keys, self.flat = np.zeros(0, np.uint64), np.zeros(0, np.int32)  # hashes of known chunks in order; ids
        self.at, self.length = np.zeros(0, np.int32), np.zeros(0, np.int32)  # where each chunk's ids begin, and their number
        self.second = np.zeros(0, np.uint64)

    def apart(self, chunks: list[str]) -> list[np.ndarray]:
        return [np.array(e.ids, np.int32) for e in self.tokenizer.encode_batch_fast(chunks, add_special_tokens=False)]

    def together(self, chunks: list[str]) -> tuple[np.ndarray, np.ndarray]:
        """Ids of chunks one after the other and the number of each: one call for all, with a mark between them."""
        alone = [i for i, c in enumerate(chunks) if MARK in c or SPECIAL in c] if self.mark is not None else range(len(chunks))
        own = dict(zip(alone, self.apart([chunks[i] for i in alone]), strict=True))
        text = f" {MARK} ".join(["" if i in own else c for i, c in enumerate(chunks)] if own else chunks) + f" {MARK}"
        ids = np.array(self.tokenizer.encode_batch_fast([text], add_special_tokens=False)[0].ids, np.int32)
        cut = np.flatnonzero(ids == self.mark)
        if len(cut) != len(chunks):  # another spelling of the mark
            parts = self.apart(chunks)
            return np.concatenate(parts), np.array([len(p) for p in parts], np.int64)
        length = np.diff(np.concatenate([[-1], cut])) - 1
        ids = np.delete(ids, cut)
        if own:
            parts = np.split(ids, np.cumsum(length)[:-1])
            parts = [own.get(i, p) for i, p in enumerate(parts)]
            ids, length = np.concatenate(parts), np.array([len(p) for p in parts], np.int64)
        return ids, length

    def learn(self, keys: np.ndarray, second: np.ndarray, chunks: list[str]) -> None:
        """``keys`` ascend and are new."""
        got = [self.together(chunks[i : i + JOINED]) for i in range(0, len(chunks), JOINED)]
        length = np.concatenate([x for _, x in got])
        to = np.searchsorted(self.keys, keys)
        self.keys, self.second, self.length = np.insert(self.keys, to, keys), np.insert(self.second, to, second), np.insert(self.length, to, length)
        self.at = np.insert(self.at, to, len(self.flat) + np.cumsum(length) - length)
        self.flat = np.concatenate([self.flat, *(x for x, _ in got)])

    def encode(self, data: np.ndarray, offsets: np.ndarray) -> tuple[np.ndarray, np.ndarray]:
        """Ids of the texts one after the other, each with the end id, and where each begins."""
        if len(self.keys) > CACHE or len(self.flat) > 8 * CACHE:
            self.clear()
        starts, ends, first = runs(NOT_SPACE[data], offsets)
        unique, index, inverse = np.unique(self.hash(data, starts, ends), return_index=True, return_inverse=True)
        second = span_hashes(data, starts, ends, SECOND)
        at = np.searchsorted(self.keys, unique)
        new = np.flatnonzero((at == len(self.keys)) | (self.keys[np.minimum(at, len(self.keys) - 1)] != unique)) if len(self.keys) else np.arange(len(unique))
        if len(new):
            raw = data.tobytes()
            self.learn(unique[new], second[index[new]], [raw[a:b].decode() for a, b in zip(starts[index[new]].tolist(), ends[index[new]].tolist(), strict=True)])
        slot = np.searchsorted(self.keys, unique)[inverse]
        length = self.length[slot].astype(np.int64)
        before = np.concatenate([[0], np.cumsum(length)])
        doc = np.repeat(np.arange(len(first) - 1), np.diff(first))
        if len(wrong := np.unique(doc[self.second[slot] != second])):
            return self._by_text(data, offsets, set(wrong.tolist()))
        ids = np.full(before[-1] + len(first) - 1, END, np.int32)
        to = np.repeat(doc, length) + np.arange(before[-1])
        ids[to] = self.flat[np.repeat(self.at[slot] - before[:-1], length) + np.arange(before[-1])]
        return ids, before[first] + np.arange(len(first))


    def _by_text(self, data: np.ndarray, offsets: np.ndarray, wrong: set[int]) -> tuple[np.ndarray, np.ndarray]:
        """Two chunks share a hash: the texts that hold the second one go to the tokenizer whole."""
        parts = []
        for i, (a, b) in enumerate(zip(offsets[:-1], offsets[1:], strict=True)):
            if i in wrong:
                parts.append(np.append(self.apart([data[a:b].tobytes().decode()])[0], np.int32(END)))
            else:
                parts.append(self.encode(data[a:b], np.array([0, b - a]))[0])
        return np.concatenate(parts), np.cumsum([0, *map(len, parts)])

    hash = staticmethod(span_hashes)


_encoders: dict[str, Encoder] = {}


def encoder(path: str) -> Encoder:
    if path not in _encoders:
        _encoders[path] = Encoder(path)
    return _encoders[path]


def write(docs: DataFrame, vocabulary: str, path: str) -> None:
    """Writes ids of all whole texts to ORC files under ``path``, in ascending doc_id order over files and within each."""

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        e, seq = encoder(vocabulary), 0
        for rows, data, offsets in slices(batches):
            ids, at = e.encode(data, offsets)
            n = rows.num_rows
            yield pa.RecordBatch.from_arrays([rows.column(0), rows.column(2), pa.array(np.arange(seq, seq + n)), pa.ListArray.from_arrays(pa.array(at, pa.int32()), pa.array(ids))], ["doc_id", "block", "seq", "ids"])
            seq += n

    ordered = need(docs, "doc_id", "text").select(F.col("doc_id").cast("long").alias("doc_id"), F.col("text").cast("string").alias("text")).repartitionByRange(F.asc_nulls_first("doc_id")).sortWithinPartitions(F.asc_nulls_first("doc_id"), F.xxhash64("text"), "text")
    with shuffles_go(docs.sparkSession):
        ordered.withColumn("block", F.spark_partition_id()).mapInArrow(run, SCHEMA).write.options(**OPTIONS).orc(path)


def read(spark: SparkSession, path: str) -> DataFrame:
    return spark.read.schema(SCHEMA).orc(path)


def index(spark: SparkSession, path: str) -> DataFrame:
    """From the files: doc_id, start (ids of all documents before it), n_tokens, ids_crc32."""

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for b in batches:
            lists = b.column(3)
            at, flat = lists.offsets.to_numpy(), lists.values.to_numpy(zero_copy_only=False).astype("<u4", copy=False)
            crc = [zlib.crc32(flat[at[i] : at[i + 1]]) for i in range(len(lists))]
            yield pa.RecordBatch.from_arrays([b.column(0), b.column(1), b.column(2), pa.array(np.diff(at).astype(np.int64)), pa.array(crc, pa.int64())], ["doc_id", "block", "seq", "n_tokens", "ids_crc32"])

    rows = read(spark, path).mapInArrow(run, "doc_id long, block int, seq long, n_tokens long, ids_crc32 long")
    inside = F.coalesce(F.sum("n_tokens").over(Window.partitionBy("block").orderBy("seq").rowsBetween(Window.unboundedPreceding, -1)), F.lit(0))
    blocks = read(spark, path).groupBy("block").agg(F.sum(F.size("ids")).alias("n"))  # one row for each file
    before = F.coalesce(F.sum("n").over(Window.orderBy("block").rowsBetween(Window.unboundedPreceding, -1)), F.lit(0))
    offsets = blocks.select("block", before.alias("offset"))
    return rows.withColumn("inside", inside).join(offsets, "block").select("doc_id", (F.col("inside") + F.col("offset")).alias("start"), "n_tokens", "ids_crc32")


def lookup(spark: SparkSession, path: str, ids: list[int]) -> DataFrame:
    """Rows of some ids; stripes are skipped by their statistics and Bloom filters."""
    return read(spark, path).filter(F.col("doc_id").isin(ids)).select("doc_id", "ids")


def encoded(docs: DataFrame, vocabulary: str) -> DataFrame:
    path = new_path(docs.sparkSession, "orc-ids")
    write(docs, vocabulary, path)
    return index(docs.sparkSession, path)
