"""Suffix-array dedup by prefix-free parsing.

Removes every byte covered by a string of ``length`` bytes that also starts anywhere else in the corpus.

* *Triggers.* A rolling hash runs over the ``gram``-byte strings of each text. A position is a trigger of a
  ``length``-byte window if its hash is the least there (leftmost on ties). Every window has one, equal windows
  have theirs at the same place, and triggers look at the text alone, so parsing is one narrow pass. A long text is
  parsed in pieces of ``PIECE`` windows, with the same phrases.
* *Phrases.* The windows of one trigger are a run; with their bytes they are a phrase, which overlaps the next
  one by ``length - 1`` bytes. The parse of a text is its list of phrases; the dictionary is the distinct phrases,
  keyed by (trigger hash, phrase hash) and counted with partial aggregation, so that a hot passage is one row
  for each task.
* *Corpus order.* A corpus suffix begins with a suffix of a dictionary phrase, and stands as often as the parse holds
  that phrase. So the suffix array of the dictionary, with the parse's counts, gives the classes of equal
  ``length``-byte strings. The dictionary is sharded by trigger string, as windows can only be equal if theirs are. A
  trigger string seen once repeats nowhere; a phrase that the parse holds twice repeats as a whole. What is left goes
  into suffix arrays: bytes of eight become ranks, ranks of three neighbouring places become ranks of longer strings, up
  to ``length`` bytes, so ranks compare the bytes themselves. Windows of equal rank are neighbours in the array. As
  every window lies within one phrase, the order of the parse beyond a phrase can't part or join two of them, and is
  not computed.
* *Hot trigger strings.* Shards of more than ``group_limit`` phrases (texts that share 32 bytes and little else) are not
  brought together: their windows are counted over all tasks by two independent 64-bit hashes, with the same result.

Defined cases: null or empty texts have no bytes and keep none; texts shorter than ``length`` are kept; repeated
rows, equal or null ids included, are repeats of each other and each has its row; an empty table gives an empty
result; other columns are not read.
"""

from __future__ import annotations

import hashlib
from collections.abc import Iterator

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame, functions as F

from closedstream.llm.common import U, eights, mix, need, powers, slices, span_hashes, staged, unstage

LENGTH, GRAM, GROUP_LIMIT, PIECE, SECOND = 200, 32, 4096, 1 << 20, 0x3C6EF372FE94F82B
_POS = U((1 << 28) - 1)


def _least(b: np.ndarray, length: int, gram: int) -> tuple[np.ndarray, np.ndarray]:
    """For each window its trigger's place, and the rolling hash of each place. The hash is a polynomial over mixed
    numbers of eight bytes each, which breaks the patterns that polynomials modulo 2**64 can't tell apart."""
    pw, inverse = powers(len(b))
    sums = np.zeros(len(b) - 6, U)
    np.cumsum(mix(eights(b)[: len(b) - 7].astype(U)) * pw[: len(b) - 7], out=sums[1:])
    h = (sums[gram - 7 :] - sums[: 7 - gram]) * inverse[: len(b) - gram + 1]
    m, w = len(h), length - gram + 1
    rank = ((h >> U(28)) << U(28)) | np.arange(m, dtype=U)
    padded = np.concatenate([rank, np.full(-m % w, ~U(0))]).reshape(-1, w)
    before = np.minimum.accumulate(padded, axis=1).ravel()
    after = np.minimum.accumulate(padded[:, ::-1], axis=1)[:, ::-1].ravel()
    return (np.minimum(after[: m - w + 1], before[w - 1 : m]) & _POS).astype(np.int64), h


def parse(b: np.ndarray, length: int = LENGTH, gram: int = GRAM, piece: int = PIECE, named: bool = True):
    """Phrases of one text: first and last window, trigger place, trigger hash, and phrase hash if ``named``."""
    n = len(b) - length + 1
    if n < 1:
        none = np.zeros(0, np.int64)
        return none, none, none, none.astype(U), none.astype(U)
    firsts, places, triggers, open_ = [], [], [], -1
    for lo in range(0, n, piece):
        place, h = _least(b[lo : min(n, lo + piece) + length - 1], length, gram)
        new = np.flatnonzero(np.concatenate([[place[0] + lo != open_], place[1:] != place[:-1]]))
        firsts.append(new + lo)
        places.append(place[new] + lo)
        triggers.append(h[place[new]])
        open_ = place[-1] + lo
    first, p = np.concatenate(firsts), np.concatenate(places)
    last = np.append(first[1:], n) - 1
    if not named:
        return first, last, p, np.concatenate(triggers), None
    phrase = np.empty(len(first), U)
    for i in range(0, len(first), 8192):
        f, e = first[i : i + 8192], last[i : i + 8192] + length
        phrase[i : i + 8192] = span_hashes(b[f[0] : e[-1]], f - f[0], e - f[0])
    phrase = mix(phrase + ((p - first).astype(U) << U(32)) + (last - first).astype(U))
    return first, last, p, np.concatenate(triggers), phrase


def _parses(length: int, gram: int):
    schema = pa.schema([("row_key", pa.int64()), ("idx", pa.int32()), ("trig", pa.int64()), ("phrase", pa.int64())])

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for rows, data, offsets in slices(batches):
            keys = rows.column(0).to_numpy(zero_copy_only=False)
            out = [[], [], [], []]
            for i in range(len(keys)):
                _, _, _, trig, phrase = parse(data[offsets[i] : offsets[i + 1]], length, gram)
                for to, x in zip(out, (np.full(len(trig), keys[i]), np.arange(len(trig), dtype=np.int32), trig.view(np.int64), phrase.view(np.int64)), strict=True):
                    to.append(x)
            yield pa.RecordBatch.from_arrays([pa.array(np.concatenate(x)) for x in out], schema=schema)

    return run


def _texts(length: int, gram: int):
    """Bytes of the phrases listed in ``rest``: what the ordering inside a trigger group needs."""
    schema = pa.schema([("row_key", pa.int64()), ("idx", pa.int32()), ("trig", pa.int64()), ("copies", pa.int64()), ("large", pa.bool_()), ("at", pa.int32()), ("bytes", pa.binary())])

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for rows, data, offsets in slices(batches):
            keys, rest = rows.column(0).to_pylist(), rows.column(2).to_pylist()
            out: list[tuple] = []
            for i, wanted in enumerate(rest):
                b = data[offsets[i] : offsets[i + 1]]
                first, last, p, trig, _ = parse(b, length, gram, named=False)
                raw = b.tobytes()
                for x in wanted or ():
                    k = x["idx"]
                    out.append((keys[i], k, trig[k].astype(np.int64), x["copies"], x["large"], p[k] - first[k], raw[first[k] : last[k] + length]))
            yield pa.RecordBatch.from_arrays([pa.array(list(c), f.type) for c, f in zip(zip(*out) if out else [[]] * 7, schema, strict=True)], schema=schema)

    return run


def _ranked(parts: list[np.ndarray]) -> np.ndarray:
    """Dense ranks of tuples of ranks, in their order."""
    code = parts[0].astype(U)
    for p in parts[1:]:
        most = int(p.max()) + 1
        if (int(code.max()) + 1) * most >= 1 << 64:
            code = np.unique(code, return_inverse=True)[1].astype(U)
        code = code * U(most) + p.astype(U)
    return np.unique(code, return_inverse=True)[1]


def suffix_ranks(b: np.ndarray, length: int) -> np.ndarray:
    """Rank of the ``length`` bytes from each place on among all such strings, in the order of their bytes."""
    rank, have = np.unique(eights(b)[: len(b) - 7].astype(U).byteswap(), return_inverse=True)[1], 8
    while have < length:
        step = min(have, (length - have + 1) // 2)  # three strings of ``have`` bytes cover the next length
        to = min(length, 3 * have)
        n = len(rank) - (to - have)
        places = [0, step, to - have] if to < 3 * have else [0, have, 2 * have]
        rank, have = _ranked([rank[x : x + n] for x in places]), to
    return rank


def _pack(flags: np.ndarray) -> bytes:
    return np.packbits(flags).tobytes()


def _order(length: int, most: int = 1 << 20):
    """Rows come sorted by trigger string; whole groups are taken together, a few MB at a time."""
    schema = pa.schema([("row_key", pa.int64()), ("idx", pa.int32()), ("hit", pa.binary())])

    def solve(held: list[tuple]) -> pa.RecordBatch:
        size = np.array([len(x[4]) for x in held])
        end = np.cumsum(size)
        rank = suffix_ranks(np.frombuffer(b"".join(x[4] for x in held), np.uint8), length)
        windows = size - length + 1
        ends = np.cumsum(windows)
        at = np.arange(ends[-1]) + np.repeat(end - size - (ends - windows), windows)  # windows within a phrase
        rank = rank[at]
        flags = (np.bincount(rank)[rank] > 1) | np.repeat(np.array([x[2] for x in held]) > 1, windows)
        return pa.RecordBatch.from_arrays([pa.array([x[0][0] for x in held], pa.int64()), pa.array([x[0][1] for x in held], pa.int32()), pa.array([_pack(f) for f in np.split(flags, ends[:-1])], pa.binary())], schema=schema)

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        held: list[tuple] = []
        size, trig = 0, None
        for batch in batches:
            for r in zip(*(c.to_pylist() for c in batch.columns), strict=True):
                if size > most and r[2] != trig:
                    yield solve(held)
                    held, size = [], 0
                trig = r[2]
                held.append(((r[0], r[1]), r[2], r[3], r[5], r[6]))
                size += len(r[6])
        if held:
            yield solve(held)

    return run


def _exploded(length: int):
    kind = pa.list_(pa.int64())
    schema = pa.schema([("row_key", pa.int64()), ("idx", pa.int32()), ("copies", pa.int64()), ("keys", kind), ("seconds", kind)])

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in batches:
            rows = list(zip(*(c.to_pylist() for c in batch.columns), strict=True))
            keys = [[], []]
            for r in rows:
                b, i = np.frombuffer(r[6], np.uint8), np.arange(len(r[6]) - length + 1)
                for to, salt in zip(keys, (0, SECOND), strict=True):
                    to.append(span_hashes(b, i, i + length, salt).view(np.int64))
            yield pa.RecordBatch.from_arrays([pa.array([r[0] for r in rows], pa.int64()), pa.array([r[1] for r in rows], pa.int32()), pa.array([r[3] for r in rows], pa.int64()), *(pa.array(k, kind) for k in keys)], schema=schema)

    return run


def _cut(length: int, gram: int):
    schema = pa.schema([("doc_id", pa.int64()), ("n_bytes", pa.int64()), ("n_removed", pa.int64()), ("n_spans", pa.int64()), ("kept_sha256", pa.string()), ("spans", pa.list_(pa.struct([("start", pa.int64()), ("end", pa.int64())])))])

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for rows, data, offsets in slices(batches):
            ids, found = rows.column(1).to_pylist(), rows.column(2).to_pylist()
            out = []
            for i, marks in enumerate(found):
                b = data[offsets[i] : offsets[i + 1]]
                edge = np.zeros(len(b) + 1, np.int32)
                if marks:
                    first, last, *_ = parse(b, length, gram, named=False)
                    for x in marks:
                        f, e = first[x["idx"]], last[x["idx"]]
                        if x["hit"] is None and x["at"] is None:
                            edge[f] += 1
                            edge[e + length] -= 1
                        else:
                            at = (np.array(x["at"], np.int64) if x["hit"] is None else np.flatnonzero(np.unpackbits(np.frombuffer(x["hit"], np.uint8), count=e - f + 1))) + f
                            np.add.at(edge, at, 1)
                            np.add.at(edge, at + length, -1)
                gone = np.cumsum(edge[:-1]) > 0
                step = np.diff(np.concatenate([[0], gone.view(np.int8), [0]]))
                starts, ends = np.flatnonzero(step == 1), np.flatnonzero(step == -1)
                out.append((ids[i], len(b), int(gone.sum()), len(starts), hashlib.sha256(b[~gone].tobytes()).hexdigest(), [{"start": int(s), "end": int(e)} for s, e in zip(starts, ends, strict=True)]))
            yield pa.RecordBatch.from_arrays([pa.array(list(c), f.type) for c, f in zip(zip(*out), schema, strict=True)], schema=schema)

    return run


def repeated_spans(docs: DataFrame, length: int = LENGTH, gram: int = GRAM, group_limit: int = GROUP_LIMIT) -> DataFrame:
    """One row per row of ``docs`` (doc_id, text): sizes, removed spans and the digest of what is kept."""
    src = _keyed(docs)
    parses = staged(src.select("row_key", "text").mapInArrow(_parses(length, gram), "row_key long, idx int, trig long, phrase long"), "pfp-parse")
    dictionary = parses.groupBy("trig", "phrase").agg(F.count(F.lit(1)).alias("copies"))
    triggers = dictionary.groupBy("trig").agg(F.sum("copies").alias("seen"), F.count(F.lit(1)).alias("phrases")).filter("seen > 1").drop("seen")
    shared = staged(dictionary.join(triggers, "trig"), "pfp-shared")
    known = staged(parses.join(shared, ["trig", "phrase"]), "pfp-known")
    unstage(parses)
    unstage(shared)
    # One text for each dictionary entry of a mixed group; entries of several copies only vouch for the others.
    entries = known.filter("phrases > 1").groupBy("trig", "phrase").agg(F.min(F.struct("row_key", "idx")).alias("r"), F.first("copies").alias("copies"), F.first("phrases").alias("phrases"))
    wanted = entries.groupBy("r.row_key").agg(F.collect_list(F.struct(F.col("r.idx").alias("idx"), "copies", (F.col("phrases") > group_limit).alias("large"))).alias("rest"))
    texts = staged(src.join(wanted, "row_key").select("row_key", "text", "rest").mapInArrow(_texts(length, gram), "row_key long, idx int, trig long, copies long, large boolean, at int, bytes binary"), "pfp-rest")
    small = texts.filter("not large").repartition("trig").sortWithinPartitions("trig").mapInArrow(_order(length), "row_key long, idx int, hit binary")
    each = texts.filter("large").mapInArrow(_exploded(length), "row_key long, idx int, copies long, keys array<long>, seconds array<long>")
    each = each.select("row_key", "idx", "copies", F.posexplode(F.arrays_zip("keys", "seconds")).alias("i", "key"))
    twice = each.groupBy("key").agg(F.count(F.lit(1)).alias("c")).filter("c > 1").select("key")
    large = each.filter("copies = 1").join(twice, "key", "left_semi").groupBy("row_key", "idx").agg(F.collect_list("i").alias("at"))
    none = lambda kind: F.lit(None).cast(kind)
    marks = (
        known.filter("copies > 1").select("row_key", "idx", none("binary").alias("hit"), none("array<int>").alias("at"))
        .unionByName(small.withColumn("at", none("array<int>")))
        .unionByName(large.withColumn("hit", none("binary")))
        .groupBy("row_key").agg(F.collect_list(F.struct("idx", "hit", "at")).alias("marks"))
    )
    return src.join(marks, "row_key", "left").select("row_key", "doc_id", "marks", "text").mapInArrow(_cut(length, gram), "doc_id long, n_bytes long, n_removed long, n_spans long, kept_sha256 string, spans array<struct<start:long,end:long>>")


def _keyed(docs: DataFrame) -> DataFrame:
    """A row's key comes from its content, so it is the same however often the input is read; rows equal in id and text share it and their fate."""
    d = need(docs, "doc_id", "text").select(F.col("doc_id").cast("long").alias("doc_id"), F.col("text").cast("string").alias("text"))
    return d.select(F.xxhash64("doc_id", "text").alias("row_key"), "doc_id", "text")
