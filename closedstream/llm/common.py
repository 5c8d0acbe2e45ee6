"""Shared pieces of the corpus operators: staged tables, byte views of Arrow text, word and n-gram hashes.

A word's hash sums mixed numbers, one for each eight of its bytes and their place, so no arrangement of bytes makes
structured collisions as it does for polynomials modulo 2**64. Nothing here keeps more than one slice of a batch
(``SLICE_BYTES``, or one longer text) in memory.
"""

from __future__ import annotations

import atexit
import contextlib
import uuid
from collections.abc import Callable, Iterable, Iterator

import numpy as np
import pyarrow as pa
import pyarrow.compute as pc
from pyspark.sql import DataFrame, SparkSession, functions as F

U = np.uint64
SLICE_BYTES, BATCH_BYTES = 2 << 20, 8 << 20
_BASE = 0x9E3779B97F4A7C15


def shared_dir(spark: SparkSession) -> str:
    """The folder that driver and executors share: the session's setting, else the context's, else (one machine only) one of our own."""
    own = spark.conf.get("spark.checkpoint.dir", None)
    if own:
        return own
    set_ = spark.sparkContext._jsc.sc().getCheckpointDir()
    if set_.isDefined():
        return set_.get()
    if not spark.sparkContext.master.startswith("local["):
        raise ValueError("set spark.checkpoint.dir to a folder that the driver and all executors share")
    where = spark.conf.get("spark.sql.warehouse.dir").rstrip("/") + "/_shared"
    spark.sparkContext.setCheckpointDir(where)
    return spark.sparkContext._jsc.sc().getCheckpointDir().get()


def remove(spark: SparkSession, path: str) -> None:
    p = spark._jvm.org.apache.hadoop.fs.Path(path)
    p.getFileSystem(spark._jsc.hadoopConfiguration()).delete(p, True)


def new_path(spark: SparkSession, name: str) -> str:
    path = f"{shared_dir(spark)}/tables/{name}-{uuid.uuid4().hex}"

    def drop() -> None:
        try:
            remove(spark, path)
        except Exception:  # the session has ended
            pass

    atexit.register(drop)
    return path


@contextlib.contextmanager
def shuffles_go(spark: SparkSession) -> Iterator[None]:
    """Shuffle files of a finished write are of no more use: Spark may drop them at once rather than at some later garbage collection."""
    key = "spark.sql.classic.shuffleDependency.fileCleanup.enabled"
    was = spark.conf.get(key, None)
    spark.conf.set(key, "true")
    try:
        yield
    finally:
        spark.conf.unset(key) if was is None else spark.conf.set(key, was)


def staged(df: DataFrame, name: str) -> DataFrame:
    """``df`` written to the shared folder and read again: cuts the lineage, survives a lost executor."""
    spark = df.sparkSession
    path = new_path(spark, name)
    with shuffles_go(spark):
        df.write.option("compression", "zstd").parquet(path)
    out = spark.read.schema(df.schema).parquet(path)
    out._staged_path = path
    return out


def unstage(df: DataFrame) -> None:
    if path := getattr(df, "_staged_path", None):
        remove(df.sparkSession, path)


def settle(spark: SparkSession) -> None:
    """Between stages: Python and the driver's JVM let go of plans, broadcasts and shuffles that nothing names any more."""
    import gc

    gc.collect()
    spark._jvm.System.gc()


def importable(spark: SparkSession) -> None:
    """Workers must be able to import this library wherever the driver found it, and get batches of bounded size."""
    import os

    import closedstream

    root = os.path.dirname(os.path.dirname(os.path.abspath(closedstream.__file__)))
    env = spark.sparkContext.environment
    if root not in env.get("PYTHONPATH", "").split(os.pathsep):
        env["PYTHONPATH"] = os.pathsep.join(x for x in (root, env.get("PYTHONPATH", "")) if x)
    # Rows go to Python in batches of bounded bytes, not of 10,000 rows whatever their length. Results don't depend on it.
    key = "spark.sql.execution.arrow.maxBytesPerBatch"
    if spark._jvm.org.apache.spark.network.util.JavaUtils.byteStringAsBytes(spark.conf.get(key)) > BATCH_BYTES:
        spark.conf.set(key, str(BATCH_BYTES))


def need(df: DataFrame, *cols: str) -> DataFrame:
    """Only the columns an operator reads, so that extra columns with clashing names can do no harm."""
    return df.select(*[F.col(f"`{c}`").alias(c) for c in cols])


def sifted(rows: DataFrame, ids: DataFrame, bits: int = 26) -> DataFrame:
    """Rows whose long ``doc_id`` stands in ``ids``, and a few others: those whose hash is also that of an id. A table of
    2**bits bits, a fixed size, goes to each task, so no row is moved; a join must confirm what is left."""
    spark, place = rows.sparkSession, lambda: F.pmod(F.xxhash64(F.col("doc_id").cast("long")), F.lit(1 << bits))
    at = ids.filter(F.col("doc_id").isNotNull()).select(place().alias("_h"))
    got = at.groupBy(F.expr("shiftright(_h, 6)").alias("i")).agg(F.expr("bit_or(shiftleft(1L, cast(_h & 63 as int)))").alias("v")).toArrow()  # a row a word of the table
    words = np.zeros(max(1, (1 << bits) >> 6), np.int64)
    words[got["i"].to_numpy()] = got["v"].to_numpy()
    shared, names = spark.sparkContext.broadcast(words), rows.columns

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        table = shared.value
        for batch in batches:
            h = batch.column(len(names)).to_numpy()
            yield batch.select(names).filter(pa.array(table[h >> 6] >> (h & 63) & 1 == 1))

    return rows.filter(F.col("doc_id").isNotNull()).withColumn("_h", place()).mapInArrow(run, rows.schema)


# --- powers of the base and of its inverse ---------------------------------------------------------------------
_powers = [np.ones(1, U), np.ones(1, U)]


def powers(n: int) -> tuple[np.ndarray, np.ndarray]:
    if len(_powers[0]) <= n:
        inverse = 1
        for _ in range(7):
            inverse = inverse * (2 - _BASE * inverse) % (1 << 64)
        size = max(n + 1, SLICE_BYTES + 1)
        for i, base in enumerate((_BASE, inverse)):
            x = np.full(size, base, U)
            x[0] = 1
            _powers[i] = np.multiply.accumulate(x)
    return _powers[0], _powers[1]


def mix(x: np.ndarray) -> np.ndarray:
    x = x ^ (x >> U(31))
    x = x * U(0xBF58476D1CE4E5B9)
    x ^= x >> U(29)
    x *= U(0x94D049BB133111EB)
    return x ^ (x >> U(32))


def eights(b: np.ndarray) -> np.ndarray:
    """The eight bytes from each place on as one number; zeros follow the end."""
    return np.ndarray((len(b) + 1,), "<u8", np.concatenate([b, np.zeros(8, np.uint8)]), strides=(1,))


_MASK = np.array([(1 << 8 * k) - 1 for k in range(9)], U)


def span_hashes(b: np.ndarray, starts: np.ndarray, ends: np.ndarray, salt: int = 0) -> np.ndarray:
    """A 64-bit hash of each span of bytes, none of them empty; another ``salt`` gives an independent one."""
    if not len(starts):
        return np.zeros(0, U)
    n, view, salted = ends - starts, eights(b), U(salt)
    out = mix(mix((view[starts] & _MASK[np.minimum(n, 8)]) ^ salted))
    if len(long := np.flatnonzero(n > 8)):
        s, e = starts[long], ends[long]
        blocks = (e - s + 7) >> 3
        first = np.cumsum(blocks) - blocks
        k = np.arange(first[-1] + blocks[-1]) - np.repeat(first, blocks)
        at = np.repeat(s, blocks) + 8 * k
        v = view[at] & _MASK[np.minimum(np.repeat(e, blocks) - at, 8)]
        out[long] = np.add.reduceat(mix(mix(v ^ salted) + k.astype(U) * U(_BASE)), first)
    return mix(out + n.astype(U) * U(0xD6E8FEB86659FD93))


# --- Arrow text as bytes -----------------------------------------------------------------------------------------
def slices(batches: Iterable[pa.RecordBatch], text: str = "text", most: int = SLICE_BYTES) -> Iterator[tuple[pa.RecordBatch, np.ndarray, np.ndarray]]:
    """(rows, bytes, offsets) of at most ``most`` bytes of text, or of one longer text. Null texts are empty."""
    for batch in batches:
        col = batch.column(batch.schema.get_field_index(text))
        if pa.types.is_null(col.type):
            col = col.cast(pa.string())
        col = pc.fill_null(col, "").cast(pa.large_string())
        n = len(col)
        offsets = np.frombuffer(col.buffers()[1], np.int64)[col.offset : col.offset + n + 1] if n else np.zeros(1, np.int64)
        data = np.frombuffer(col.buffers()[2], np.uint8) if n and col.buffers()[2] is not None else np.zeros(0, np.uint8)
        i = 0
        while i < n:
            j = max(i + 1, int(np.searchsorted(offsets, offsets[i] + most, "right")) - 1)
            yield batch.slice(i, j - i), data[offsets[i] : offsets[j]], offsets[i : j + 1] - offsets[i]
            i = j


def byte_class(pattern: Callable[[int], bool]) -> np.ndarray:
    return np.array([pattern(i) for i in range(256)])


#: `[^\x20\x09-\x0D]+`
NOT_SPACE = byte_class(lambda i: i != 0x20 and not 0x09 <= i <= 0x0D)
#: `[^\x00-\x2F\x3A-\x60\x7B-\x7F]+` after A-Z became a-z
WORD_BYTES = byte_class(lambda i: i >= 0x80 or 0x30 <= i <= 0x39 or 0x61 <= i <= 0x7A)
LOWER = np.array([i + 32 if 0x41 <= i <= 0x5A else i for i in range(256)], np.uint8)


def runs(is_in: np.ndarray, offsets: np.ndarray) -> tuple[np.ndarray, np.ndarray, np.ndarray]:
    """Starts and ends of the maximal runs of ``is_in`` that don't cross a text, and each text's first run."""
    n = len(is_in)
    begins = np.zeros(n + 1, bool)
    begins[offsets] = True
    starts = np.flatnonzero(is_in & (begins[:n] | ~np.concatenate([[False], is_in[:-1]]))) if n else np.zeros(0, np.int64)
    ends = np.flatnonzero(is_in & (begins[1:] | ~np.concatenate([is_in[1:], [False]]))) + 1 if n else np.zeros(0, np.int64)
    return starts, ends, np.searchsorted(starts, offsets)


def word_hashes(data: np.ndarray, offsets: np.ndarray, kind: np.ndarray = NOT_SPACE) -> tuple[np.ndarray, np.ndarray, np.ndarray, np.ndarray]:
    """A 64-bit hash of each word of the lower-cased texts, the words' starts and ends, and each text's first word."""
    low = LOWER[data]
    starts, ends, first = runs(kind[low], offsets)
    return span_hashes(low, starts, ends), starts, ends, first


def hash_words(words: list[str]) -> np.ndarray:
    """As word_hashes() for single words, already lower-case."""
    raw = [w.encode() for w in words]
    ends = np.cumsum([len(x) for x in raw], dtype=np.int64)
    return span_hashes(np.frombuffer(b"".join(raw), np.uint8), np.concatenate([[0], ends[:-1]]).astype(np.int64), ends) if raw else np.zeros(0, U)


_WEIGHTS = mix(np.arange(1, 65, dtype=U) * U(_BASE))


def grams(words: np.ndarray, n: int) -> np.ndarray:
    """A hash of each n words in a row (texts are not told apart here)."""
    m = len(words) - n + 1
    if m <= 0:
        return np.zeros(0, U)
    total = np.zeros(m, U)
    for i in range(n):
        total += words[i : i + m] * (_WEIGHTS[i] | U(1))
    return mix(total)


def shingle_set(words: np.ndarray, n: int = 5) -> np.ndarray:
    """Distinct hashed shingles of one text's words; fewer words than n: the whole sequence as one."""
    if len(words) == 0:
        return np.zeros(0, U)
    return np.unique(grams(words, n)) if len(words) >= n else grams(words, len(words)) + U(len(words))


def crc_text(col) -> F.Column:
    """crc32 of an id as text, the fold key of the contracts."""
    return F.crc32(F.col(col).cast("string").cast("binary"))
