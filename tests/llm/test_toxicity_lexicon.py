"""The lexicon counts all labelled training texts; the trie of its words."""

import math
import pickle
import zlib

import numpy as np
from pyspark.sql import functions as F

from closedstream.llm import linear, toxicity
from closedstream.llm.common import sifted


def test_lexicon_counts_every_training_text(spark):
    trained = [i for i in range(5000) if zlib.crc32(str(i).encode()) % 3 != 1]
    docs = spark.createDataFrame([(i, f"Plain words {'rare' if i in trained[-3:] else ''}") for i in range(5000)], "doc_id long, text string")
    labels = spark.createDataFrame([(i, i % 2) for i in range(5000)] + [(trained[0], 1)], "doc_id long, toxic int")
    got = toxicity.lexicon(docs, labels)
    assert got == {"plain": len(trained), "words": len(trained), "rare": 3}


def test_trie_holds_the_words_and_no_others():
    words = {w: math.log((i + 1) / 20) for i, w in enumerate(["a", "an", "ant", "bee", "been", "z" * 300, "antler", "b", "zz", "beef"])}
    r = pickle.loads(pickle.dumps(toxicity.Restorer(np.zeros((27, 27, 27)), words)))
    prefixes = {w[:k] for w in words for k in range(len(w) + 1)}
    at, todo = {"": 0}, [""]
    while todo:
        p = todo.pop()
        for c in "abcdefghijklmnopqrstuvwxyz":
            if (node := r._child(at[p], c)) > 0:
                at[p + c] = node
                todo.append(p + c)
    assert set(at) == prefixes and len(set(at.values())) == len(at)
    assert {p: r.ends[n] for p, n in at.items() if r.ends[n] <= 0} == words
    assert toxicity.Restorer(np.zeros((27, 27, 27)))._child(0, "a") == -1


#: Texts of digits: each is a feature.
digits = lambda data, offsets: [np.unique(data[a:b].astype(np.int64) - 48) for a, b in zip(offsets[:-1], offsets[1:])]


def test_the_model_learns_from_every_labelled_row(spark):
    rows = spark.range(8000).select("id", F.when(F.col("id") % 16 == 0, 0).otherwise(1).alias("toxic"))
    late = {r.id for r in rows.filter("toxic = 1").orderBy(F.xxhash64("id"), "id").collect()[3000:]}
    docs = spark.createDataFrame([(i, ("12" if i % 3 else "1") if i % 16 == 0 else "137" if i in late else "13") for i in range(8000)], "doc_id long, text string")
    labels = rows.withColumnRenamed("id", "doc_id")
    m = linear.fit_all(docs, labels, "toxic", F.lit(True), digits, normal=False)
    assert m.weights[7] > 0 and m.weights[3] > 0 and m.weights[2] < 0
    assert m.score(np.array([1, 3, 7])) > 0.9 and m.score(np.array([1, 2])) < 0.1


def test_one_block_is_the_plain_fit(spark):
    docs = spark.createDataFrame([(i, f"{i % 2}{2 + i * 7 % 5}{8 + i % 3 % 2}") for i in range(200)] + [(3, "1")], "doc_id long, text string")
    labels = spark.createDataFrame([(i, int(i % 2 and i % 7 > 0)) for i in range(200)], "doc_id long, toxic int")
    m = linear.fit_all(docs, labels, "toxic", F.lit(True), digits)
    x = linear.fit(*linear.sample(docs, labels, "toxic", F.lit(True), digits))
    assert np.allclose(m.weights, x.weights) and np.allclose([m.bias, m.slope, m.offset], [x.bias, x.slope, x.offset])
    for y, score in ((None, 0.5), (0, 1 / (1 + math.exp(4))), (1, 1 / (1 + math.exp(-4)))):
        m = linear.fit_all(docs, labels.filter(F.col("toxic") == (y if y is not None else 2)), "toxic", F.lit(True), digits)
        assert abs(m.score(np.array([1])) - score) < 1e-9


def shuffled(spark) -> int:
    """Bytes of shuffle written so far."""
    sc = spark.sparkContext._jsc.sc()
    sc.listenerBus().waitUntilEmpty()
    executors = sc.statusStore().executorList(False)
    return sum(executors.apply(i).totalShuffleWrite() for i in range(executors.size()))


def test_learning_moves_labelled_texts_only_and_once(spark):
    rng = np.random.default_rng(3)
    text = lambda i: f"{'idiot' if i % 2 else 'flower'} {rng.bytes(2000).hex()}"
    rows = [(i, text(i)) for i in range(1500)] + [(None, text(1)), (3, text(3))]
    docs = spark.createDataFrame(rows, "doc_id long, text string").repartition(4).localCheckpoint()
    labels = spark.createDataFrame([(i, i % 2) for i in range(150)] + [(None, 1), (9999, 0)], "doc_id long, toxic int")
    moved = sum(4000 for i, _ in rows if i is not None and i < 150 and zlib.crc32(str(i).encode()) % 3 != 1)
    key = "spark.sql.autoBroadcastJoinThreshold"
    was = spark.conf.get(key)
    spark.conf.set(key, "-1")  # labels too many to be sent out, as in a large table
    try:
        before = shuffled(spark)
        linear.unstage(linear.labelled(docs, labels, "toxic", ~toxicity.held_out()))
        once = shuffled(spark) - before
        toxicity.fitted(docs, labels)
        assert once < 1.2 * moved and shuffled(spark) - before < 6 * moved  # all training texts are ten times as many
    finally:
        spark.conf.set(key, was)


def test_labelled_rows_are_those_of_a_plain_join(spark):
    ids = [-(2**63), -5, 0, 1, 2, 3, 3, 2**62 + 1]
    docs = spark.createDataFrame([(i, f"text {k}") for k, i in enumerate(ids)] + [(None, "none"), (8, None), (77, "free")], "doc_id long, text string")
    labels = spark.createDataFrame([(i, 0) for i in ids] + [(2, 1), (8, 1), (0, None), (1, 2), (None, 1), (500, 1)], "doc_id long, toxic int")
    expected = [(i, int(i == 2), f"text {k}") for k, i in enumerate(ids)] + [(8, 1, None)]
    assert sorted(map(repr, map(tuple, linear.labelled(docs, labels, "toxic", F.lit(True)).collect()))) == sorted(map(repr, expected))
    for bits in (3, 8, 26):  # a crowded table only lets more rows through
        left = [r.doc_id for r in sifted(docs, labels.filter("doc_id <> 77"), bits).collect()]
        assert set(left) >= {*ids, 8} and len(left) >= len(ids) + 1 and None not in left
    assert 77 not in left
    assert sifted(docs, labels.limit(0), 8).count() == 0
