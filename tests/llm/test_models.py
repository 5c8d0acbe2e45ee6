"""The learned operators and the encoder against plain versions of themselves; nothing depends on neighbours."""

import itertools
import math
import random
import re

import numpy as np
import pytest
from pyspark.sql import functions as F

from closedstream.llm import language, linear, orc_tokens, quality, toxicity
from closedstream.llm.common import LOWER, grams, hash_words, mix, span_hashes
from closedstream.llm.queries import vocabulary

U = np.uint64
TEXTS = [None, "", " \n", "you c l o w n", "hello there", "a c h k e i t c h go home", "what a c l o w n", "i l o s e r", "cl0wn! (word) 2024 x86", "niiiice ###", "größe ½ x² éé", "one two three one", "| a | b |\n| c | d |", "a$$ 5h!7", "x" * 4000 + "1" + "y" * 4000, "f i n e" + " a" * 500]
TEXTS += [" ".join(random.Random(i).choice(["idiot", "lovely", "clown", "day", "1d10t", "c l o w n", "sun"]) for _ in range(12)) for i in range(40)]


def joined(texts):
    raw = [(t or "").encode() for t in texts]
    return np.frombuffer(b"".join(raw), np.uint8), np.concatenate([[0], np.cumsum([len(x) for x in raw])]).astype(np.int64)


def model():
    rng = np.random.default_rng(1)
    return toxicity.restorer(rng.integers(1, 50, (27, 27, 27)).astype(float), {"clown": 5, "idiot": 4, "loser": 3, "a": 30, "i": 30, "what": 9, "home": 2})


def test_toxicity_features_do_not_depend_on_neighbours():
    r, order = model(), list(range(len(TEXTS)))
    alone = [toxicity.features(*joined([t]), r)[0].tolist() for t in TEXTS]
    for seed in range(3):
        random.Random(seed).shuffle(order)
        assert [f.tolist() for f in toxicity.features(*joined([TEXTS[i] for i in order]), r)] == [alone[i] for i in order]


def best_by_listing(r, steps):
    best = -math.inf
    for path in itertools.product(*steps):
        text, cost = "".join(x for x, _ in path), sum(c for _, c in path)
        if text[:1] == " " or text[-1:] == " " or "  " in text:
            continue
        for word in text.split():
            codes = [0, 0, *(ord(c) - 96 for c in word), 0]
            plain = toxicity.UNKNOWN + sum(r.logp[a, b, c] for a, b, c in zip(codes, codes[1:], codes[2:]))
            cost += max(plain, toxicity.KNOWN + r.lexicon[word]) if word in r.lexicon else plain
        best = max(best, cost)
        yield cost, text
    assert best > -math.inf


def test_viterbi_finds_the_best_path():
    r = model()
    for token in ("1d10t", "cl0wn", "loooser", "a$$", "*1|!", "5h!7", "id(i0t"):
        ways = list(best_by_listing(r, [r._options(token, i) for i in range(len(token))]))
        top = max(c for c, _ in ways)
        assert r.decode(token) in {t for c, t in ways if c > top - 1e-9}
    for run in ("i l o s e r", "w h a t a", "c.l.0.w.n"):
        letters = toxicity._GAP.sub("", run)
        steps = [r._options(letters, 0)]
        for i in range(1, len(letters)):
            steps += [[("", 0.0), (" ", toxicity.BOUNDARY)], r._options(letters, i)]
        ways = list(best_by_listing(r, steps))
        top = max(c for c, _ in ways)
        assert r.decode_spaced(run) in {t for c, t in ways if c > top - 1e-9}


def sigmoid(m, f):
    total = float(sum(m.weights[i] for i in sorted(f)))
    z = m.slope * ((total / max(1, len(f)) ** 0.5 if m.normal else total) + m.bias) + m.offset
    return 1 / (1 + math.exp(-min(500, max(-500, z))))


def plain_toxic(text, r):
    low = bytes(LOWER[np.frombuffer((text or "").encode(), np.uint8)])
    words = {w.decode() for w in re.findall(rb"[a-z\x80-\xff]+", low)}
    for t in re.findall(rb"[^\x20\x09-\x0D]+", low):
        t = t.decode().lstrip(toxicity.OPENING).rstrip(toxicity.CLOSING)
        if len(t) > 2 and t.isascii() and re.search("[a-z]", t) and (any(c in toxicity.LEET for c in t) or re.search(r"([a-z])\1\1", t)):
            words.add(r.decode(t))
    for m in toxicity._SPACED.finditer(low):
        words |= set(r.decode_spaced(m.group().decode()).split())
    return {int(h >> U(64 - toxicity.BITS)) for h in hash_words(sorted(words - {""}))}


def plain_quality(text):
    low = bytes(LOWER[np.frombuffer((text or "").encode(), np.uint8)])
    tokens = re.findall(rb"[a-z0-9\x80-\xff]+|[!-/:-@\[-`{-~]+", low)
    if not tokens:
        return set()
    h = [span_hashes(np.frombuffer(t, np.uint8), np.array([0]), np.array([len(t)]))[0] for t in tokens]
    out = {int(x >> U(64 - linear.BITS)) for x in h} | {int(grams(np.array(p, U), 2)[0] >> U(64 - linear.BITS)) for p in zip(h, h[1:])}
    n, m = len(low), len(tokens)
    symbols, digits = len(re.findall(rb"[!-/:-@\[-`{-~]", low)), len(re.findall(rb"[0-9]", low))
    blanks = n - len(re.findall(rb"[!-~\x80-\xff]", low))
    distinct = len({int(x >> U(64 - linear.BITS)) for x in h})
    levels = [20 * blanks // n, 20 * symbols // n, 20 * digits // n, 40 * low.count(b"\n") // m, 20 * distinct // m, int(math.log2(m) * 2)]
    return out | {int(mix(np.array([(k + 1 << 40) + v], U))[0] >> U(64 - linear.BITS)) for k, v in enumerate(levels)}


@pytest.fixture(scope="module")
def tables(spark):
    rows = [(i, t, "en") for i, t in enumerate(TEXTS)] + [(None, "you idiot", "en"), (5, TEXTS[5], "en")]
    labels = [(i, i % 2, int(any(w in (t or "") for w in ("idiot", "clown", "1d10t", "c l o w n"))), "x") for i, t in enumerate(TEXTS)]
    return spark.createDataFrame(rows, "doc_id long, text string, score string").repartition(3), spark.createDataFrame(labels, "doc_id long, quality int, toxic int, text string")


@pytest.mark.parametrize("op", (quality, toxicity))
def test_scores_equal_a_plain_version(tables, op):
    docs, labels = tables
    if op is quality:
        m, plain = quality.fitted(docs, labels), plain_quality
        rows = quality.scores(docs, labels, model=m).collect()
    else:
        m, r = toxicity.fitted(docs, labels)
        plain = lambda t: plain_toxic(t, r)
        rows = toxicity.scores(docs, labels).collect()
    texts = {**dict(enumerate(TEXTS)), None: "you idiot"}
    assert len(rows) == len(TEXTS) + 2
    for x in rows:
        assert abs(x.score - sigmoid(m, plain(texts[x.doc_id]))) < 1e-6 and x.predicted == int(x.score >= op.THRESHOLD)


def test_linear_model_separates_what_it_learned(tables):
    docs, labels = tables
    toxic = {r.doc_id: r.toxic for r in labels.collect()}
    rows = [r for r in toxicity.scores(docs, labels).collect() if r.doc_id is not None and r.doc_id >= 16]
    low, high = ([r.score for r in rows if toxic[r.doc_id] == y] for y in (0, 1))
    assert not low or not high or np.mean(high) > np.mean(low)


def test_language_equals_a_plain_version(spark):
    rng = random.Random(4)
    text = lambda x: " ".join("".join(rng.choice(x) for _ in range(rng.randint(1, 7))) for _ in range(15))
    rows = [(i, text("aeiobdß") if i % 2 else text("uprkst"), "xx" if i % 2 else "yy") for i in range(40)]
    rows += [(100, "½ ² 12 _", "xx"), (101, "½", None), (102, None, "xx"), (103, "a½b² pru", "yy"), (104, "u" * 3000 + "Q" * 5, None), (None, "prust", "yy"), (104, "漢字 a", "zz")]
    docs = spark.createDataFrame(rows, "doc_id long, text string, lang string")
    path = vocabulary("piece_bpe_32k.model")
    m = language.learn(language.word_counts(docs), language.vocabulary(path))
    got = language.predictions(docs, path, model=m).collect()
    truth = {}
    for d, t, _ in rows:
        words = re.findall(r"[^\W\d_]+", t or "")
        words = [x for w in words for x in "".join(c if c.isalpha() else " " for c in w).split()]
        z = sum((m.forward("▁" + w.lower()) for w in words), np.zeros(len(m.languages)))
        p = np.exp(z - z.max())
        truth.setdefault((d, t), (m.languages[int(z.argmax())], float(p.max() / p.sum())) if words else ("und", 0.0))
    assert sorted((str(r.doc_id), r.lang_pred, round(r.score, 6)) for r in got) == sorted((str(d), truth[d, t][0], round(truth[d, t][1], 6)) for d, t, _ in rows)


def test_learning_counts_all_segmentations():
    """One round of expectation maximisation against sums over listed segmentations."""
    from collections import Counter

    m = language.learn({"xx": Counter({"ab": 3, "b": 1})}, ["ab", "▁a"], rounds=1)
    every = ["ab", "▁a", "a", "b", "▁"]
    p = {"ab": 3, "▁a": 3, "a": 3, "b": 4, "▁": 4}
    total = sum(p.values())
    got = dict.fromkeys(every, 0.0)
    for n, ways in ((3, [["▁", "a", "b"], ["▁a", "b"], ["▁", "ab"]]), (1, [["▁", "b"]])):
        w = [math.prod(p[x] / total for x in way) for way in ways]
        for way, x in zip(ways, w):
            for piece in way:
                got[piece] += n * x / sum(w)
    s = sum(got.values())
    for x in every:
        assert abs(m.logs[x][0] - math.log((got[x] + 0.02) / (s + 0.02 * len(every)))) < 1e-9


def thue_morse(n):
    return "".join("ab"[bin(i).count("1") % 2] for i in range(n))


def test_words_that_polynomial_hashes_confuse():
    from tokenizers import Tokenizer

    path = vocabulary("word_bpe_49k.json")
    t, w = Tokenizer.from_file(path), thue_morse(1024)
    texts = [w, w.translate(str.maketrans("ab", "ba")), "x " + w, ""]
    truth = [[*t.encode(x, add_special_tokens=False).ids, 1] for x in texts]
    assert len(set(hash_words(texts[:2]).tolist())) == 2
    e = orc_tokens.Encoder(path)
    ids, at = e.encode(*joined(texts))
    assert [ids[a:b].tolist() for a, b in zip(at[:-1], at[1:])] == truth


def test_encoder_survives_equal_hashes():
    from tokenizers import Tokenizer

    path = vocabulary("word_bpe_49k.json")
    t, e = Tokenizer.from_file(path), orc_tokens.Encoder(path)
    e.hash = lambda b, s, n: np.zeros(len(s), U)
    texts = ["one", "one two", "", "two", "three one"]
    for _ in range(2):
        ids, at = e.encode(*joined(texts))
        assert [ids[a:b].tolist() for a, b in zip(at[:-1], at[1:])] == [[*t.encode(x, add_special_tokens=False).ids, 1] for x in texts]


def test_held_out_folds(spark):
    ids = spark.range(200).select(F.col("id").alias("doc_id"))
    import zlib

    for op, mod, left in ((quality, 5, 0), (language, 4, 2), (toxicity, 3, 1)):
        assert all(r.h == (zlib.crc32(str(r.doc_id).encode()) % mod == left) for r in ids.select("doc_id", op.held_out().alias("h")).collect())


def test_language_words_are_the_same_by_broadcast_and_by_shuffle(spark, monkeypatch):
    rows = [(i, f"wort{i % 7} haus" if i % 3 else None, ("de", "en", None)[i % 3 - 1]) for i in range(60)]
    docs = spark.createDataFrame(rows, "doc_id long, text string, lang string")
    near = language.word_counts(docs)
    monkeypatch.setattr(language, "SHARED", 1)
    assert near and near == language.word_counts(docs)
    assert language.word_counts(docs.limit(0)) == {}
