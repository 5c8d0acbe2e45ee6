"""Corpus operators on a small table full of edge cases, against brute force."""

import hashlib
import random
import re
import zlib
from collections import Counter

import numpy as np
import pytest
from pyspark.sql import functions as F

from closedstream.llm import decontaminate, language, licenses, mixing, near_dedup, neighbours, orc_tokens, quality, suffix_dedup, toxicity
from closedstream.llm.queries import ORACLES, QUERIES, vocabulary

DOCS = "doc_id long, text string, lang string, source string, n_chars long, row_key long, id string, block string"
WORD, LETTERS = re.compile(rb"[^\x20\x09-\x0D]+"), re.compile(rb"[^\x00-\x2F\x3A-\x60\x7B-\x7F]+")


def low(t):
    return bytes(b + 32 if 65 <= b <= 90 else b for b in (t or "").encode())


def prose(rng, n):
    return " ".join("".join(rng.choice("abcdefghij") for _ in range(rng.randint(2, 7))) for _ in range(n))


def make():
    rng = random.Random(11)
    base, passage = prose(rng, 150), prose(rng, 60)
    words = base.split()
    near = [" ".join(["x%d" % k if i == 7 * k else w for i, w in enumerate(words)]) for k in range(1, 8)]
    texts = [None, "", "  \n", "one", "one two three", base, base, base.upper(), *near, passage + " " + prose(rng, 90), prose(rng, 80) + " " + passage, "a" * 1500, "Straße <|endoftext|> it's 42 é́  x"]
    texts += ["Released under the MIT License.", "Licensed under the Apache License, Version 2.0. " + prose(rng, 30), "use cc by nc or CC-BY-NC now", "This work is licensed under the GNU General Public License, version 3."]
    texts += [prose(rng, 5000)] + [prose(rng, rng.randint(20, 60)) for _ in range(20)]
    rows = [(i * 3, t, ["en", "de", None][i % 3], ["b", "a", None, "é"][i % 4], 0, 1, "x", "y") for i, t in enumerate(texts)]
    return rows + [rows[5]], passage  # a repeated row


ROWS, PASSAGE = make()


@pytest.fixture(scope="module")
def docs(spark):
    return spark.createDataFrame(ROWS, DOCS).repartition(3)


@pytest.fixture(scope="module")
def labels(spark):
    return spark.createDataFrame([(r[0], i % 2, int(i % 5 == 0), "clash") for i, r in enumerate(ROWS)] + [(None, 1, 1, ""), (9, None, None, ""), (999, 1, 0, "")], "doc_id long, quality int, toxic int, text string")


def test_suffix_dedup(spark, docs):
    raw = [(r[0], (r[1] or "").encode()) for r in ROWS]
    count = Counter(b[i : i + 200] for _, b in raw for i in range(len(b) - 199))
    truth = Counter()
    for d, b in raw:
        gone = bytearray(len(b))
        for i in range(len(b) - 199):
            if count[b[i : i + 200]] > 1:
                gone[i : i + 200] = b"\1" * 200
        kept = bytes(x for x, g in zip(b, gone) if not g)
        truth[(d, len(b), sum(gone), len(re.findall(b"\1+", bytes(gone))), hashlib.sha256(kept).hexdigest())] += 1
    for limit in (4096, 1):  # both ways of ordering a trigger's phrases
        assert Counter(tuple(r)[:5] for r in suffix_dedup.repeated_spans(docs, group_limit=limit).collect()) == truth
    assert suffix_dedup.repeated_spans(docs.limit(0)).count() == 0


def test_linear_scores(docs, labels):
    for op in (quality, toxicity):
        rows = op.scores(docs, labels).collect()
        assert len(rows) == len(ROWS) and all(0 <= r.score <= 1 for r in rows)
        assert op.scores(docs.limit(0), labels.limit(0)).count() == 0
        assert {r.score for r in op.scores(docs, labels.limit(0)).collect()} == {0.5}


def test_deobfuscation():
    counts = np.ones((27, 27, 27))
    r = toxicity.restorer(counts, {"idiot": 1, "clown": 1})
    assert r.decode("1d10t") == "idiot" and r.decode("cl0wn") == "clown" and r.decode("idiooot") == "idiot"
    text = b"you c l o w n"
    f = toxicity.features(np.frombuffer(text, np.uint8), np.array([0, len(text)]), r)[0]
    plain = toxicity.features(np.frombuffer(b"clown", np.uint8), np.array([0, 5]), r)[0]
    assert set(plain) <= set(f)


def test_licenses(docs):
    rows = {r.doc_id: r for r in licenses.scan(docs).collect()}
    phrases = [([w.encode() for w in p.split()], label) for p, label in licenses.PHRASES.items()]
    for d, t, *_ in ROWS:
        w = LETTERS.findall(low(t))
        at = [(i, x) for p, x in phrases for i in range(len(w)) if w[i : i + len(p)] == p]
        r = rows[d]
        assert (r.n_words, r.n_base, r.base_labels) == (len(w), len(at), ",".join(sorted({x for _, x in at})))
        assert (r.first_word, r.last_word) == ((min(i for i, _ in at), max(i for i, _ in at)) if at else (None, None))
        assert set(r.base_labels.split(",")) - {""} <= set(r.labels.split(",")) and 0 <= r.score <= 1
    gpl = next(r for d, t, *_ in ROWS if t and "GNU" in t for r in [rows[d]])
    assert gpl.labels == "gpl-3" and gpl.base_labels == ""


def test_matching_statistics():
    rng = random.Random(2)
    seqs = [[rng.randint(0, 3) for _ in range(12)] for _ in range(3)]
    a = licenses.Automaton(seqs)
    text = [rng.randint(0, 4) for _ in range(200)]
    inside = {tuple(s[i:j]) for s in seqs for i in range(12) for j in range(i + 1, 13)}
    for i, (state, n) in enumerate(a.statistics(text)):
        assert n == max((k for k in range(min(i + 1, 12) + 1) if k == 0 or tuple(text[i + 1 - k : i + 1]) in inside))
        for k, ends in a.ends[state].items() if n else ():
            assert ends == {e for e in range(n, 13) if seqs[k][e - n : e] == text[i + 1 - n : i + 1]}
    truth = {}
    for k, s in enumerate(seqs):
        for i in range(200):
            for j in range(12):
                n = 0
                while i + n < 200 and j + n < 12 and text[i + n] == s[j + n]:
                    n += 1
                if n >= 3 and not (i and j and text[i - 1] == s[j - 1]):
                    truth.setdefault(k, set()).add((i + n, j + n, n))
    assert {k: set(m) for k, m in a.matches(text, 3).items()} == truth


def test_best_chain():
    import itertools

    rng = random.Random(6)
    for _ in range(200):
        ms = sorted({(rng.randint(4, 30), rng.randint(4, 12), rng.randint(2, 4)) for _ in range(rng.randint(1, 6))})
        best = 0
        for r in range(1, len(ms) + 1):
            for way in itertools.combinations(ms, r):
                total = way[0][2]
                for (pi, pe, pn), (i, e, n) in zip(way, way[1:]):
                    if not (pi < i and pe < e and pi - pn < i - n and pe - pn < e - n and pi >= i - n - 5):
                        break
                    total += n - max(0, pi - (i - n), pe - (e - n))
                else:
                    best = max(best, total)
        n, start, end = licenses.chain(ms, 5)
        assert n == best and start < end


def test_license_in_two_templates_and_repeats(spark):
    """A notice that ends inside a longer template still covers the short one; far-apart pieces are no chain."""
    words = licenses.TEMPLATES["bsd:grant"].split()
    texts = ["licensed under the apache license version 2 0 the license", " ".join(words[:9]) + " x" * 200 + " " + " ".join(words[9:]), " ".join(words[:9]) + " x" * 10 + " " + " ".join(words[9:])]
    rows = {r.doc_id: r for r in licenses.scan(spark.createDataFrame(list(enumerate(texts)), "doc_id long, text string")).collect()}
    assert "apache-2:notice" in {s.template for s in rows[0].spans}
    assert rows[1].labels == "" and rows[2].labels == "bsd" and [(s.start, s.end) for s in rows[2].spans if s.template == "bsd:grant"] == [(0, len(words) + 10)]


def test_orc_round_trip(spark, docs, tmp_path):
    from tokenizers import Tokenizer

    path = vocabulary("word_bpe_49k.json")
    t = Tokenizer.from_file(path)
    start, truth = 0, Counter()
    for d, text in sorted(((r[0], r[1] or "") for r in ROWS), key=lambda x: x[0]):
        ids = [*t.encode(text, add_special_tokens=False).ids, 1]
        truth[(d, start, len(ids), zlib.crc32(np.array(ids, "<u4").tobytes()))] += 1
        start += len(ids)
    orc_tokens.write(docs, path, str(tmp_path / "o"))
    assert Counter(map(tuple, orc_tokens.index(spark, str(tmp_path / "o")).collect())) == truth
    assert orc_tokens.lookup(spark, str(tmp_path / "o"), [9]).count() == 1
    assert orc_tokens.encoded(docs.limit(0), path).count() == 0


def test_encoder_equals_tokenizer():
    """Texts made of what could reach across chunks: specials, the mark, combining signs, unusual spaces; with a cache that overflows."""
    from tokenizers import Tokenizer

    path, rng = vocabulary("word_bpe_49k.json"), random.Random(3)
    t, e = Tokenizer.from_file(path), orc_tokens.Encoder(path)
    signs = "ab'sDLL\u25c6<|>\u0301e\u00e9 \t\n\x1c\x85\u00a0\u2003\u3000\u6f22\u00df1\u0662\ufdfd\u0130\u200d\ufeff\U0001f600"
    whole = ["<|startoftext|>", "<|endoftext|>", "\u25c6", "<|endoftext|"]
    for turn in range(60):
        texts = ["".join(rng.choice(signs) if rng.random() < 0.97 else rng.choice(whole) for _ in range(rng.randint(0, 60))) for _ in range(40)]
        raw = [x.encode() for x in texts]
        ids, at = e.encode(np.frombuffer(b"".join(raw), np.uint8), np.concatenate([[0], np.cumsum([len(x) for x in raw])]))
        assert [ids[a:b].tolist() for a, b in zip(at[:-1], at[1:])] == [[*t.encode(x, add_special_tokens=False).ids, 1] for x in texts]
        if turn == 30:
            e.clear()
    e.mark = None  # another vocabulary, without a mark
    e.clear()
    assert e.encode(np.frombuffer(b"some words", np.uint8), np.array([0, 10]))[0].tolist() == [*t.encode("some words").ids, 1]


def test_decontamination(spark, docs):
    w = PASSAGE.split()
    shuffled = " ".join(w[30:] + w[:30])
    items = spark.createDataFrame([(1, PASSAGE.upper(), 5), (2, shuffled, 5), (3, "four words are few", 5), (6, "One two, THREE", 5), (7, PASSAGE, 5), (8, "", 5), (4, None, 5), (5, prose(random.Random(99), 40), 5)], "item_id long, text string, doc_id long")
    truth = {r[0] for r in ROWS if r[1] and PASSAGE in r[1]}
    got = decontaminate.matches(docs, items).collect()
    short = {(r[0], 6) for r in ROWS if r[1] == "one two three"}
    assert {(r.doc_id, r.item_id) for r in got} == {(d, i) for d in truth for i in (1, 2, 7)} | short and all(r.coverage == 1 for r in got)
    assert {(r.doc_id, r.item_id) for r in decontaminate.matches(docs, items, block=50).collect()} == {(d, i) for d in truth for i in (1, 2, 7)} | short
    kept = decontaminate.clean(docs, items)
    bad = truth | {d for d, _ in short}
    assert kept.columns == docs.columns and sorted(r.doc_id for r in kept.collect()) == sorted(r[0] for r in ROWS if r[0] not in bad)
    assert decontaminate.matches(docs.limit(0), items).count() == 0 and decontaminate.matches(docs, items.limit(0)).count() == 0


def test_greedy_tiles():
    t = [1, 2, 3, 4, 5, 6, 7, 0, 5, 6, 7, 8, 9]
    item = [1, 2, 3, 4, 5, 6, 7, 8, 9]
    at, to = zip(*[(i, j) for i in range(len(t) - 1) for j in range(len(item) - 1) if t[i : i + 2] == item[j : j + 2]])
    got = decontaminate.tiles(np.array(at), np.array(to), len(item), 2)
    assert got == [(0, 0, 7), (11, 7, 2)]


def plain_tiles(text, item, seed):
    """Greedy tiling by the definition: the longest common runs of unmarked words, leftmost diagonals first."""
    a, b, out = [False] * len(text), [False] * len(item), 0
    while True:
        best, found = seed - 1, []
        for i in range(len(text)):
            for j in range(len(item)):
                n = 0
                while i + n < len(text) and j + n < len(item) and text[i + n] == item[j + n] and not a[i + n] and not b[j + n]:
                    n += 1
                if n > best:
                    best, found = n, []
                if n == best and n >= seed:
                    found.append((i - j, i, j))
        if not found:
            return out
        for _, i, j in sorted(found):
            if not any(a[i : i + best]) and not any(b[j : j + best]):
                a[i : i + best] = b[j : j + best] = [True] * best
                out += best


def test_decontamination_equals_plain_tiling(spark):
    rng = random.Random(8)
    stock = prose(rng, 9).split()  # a stock phrase of every item
    items = [stock + prose(rng, rng.randint(0, 25)).split() for _ in range(25)] + [["it"], ["of", "the"]]
    texts = []
    for _ in range(60):
        w = prose(rng, 20).split()
        for _ in range(rng.randint(0, 4)):
            x = rng.choice(items)
            i = rng.randint(0, len(x))
            w[rng.randint(0, 20) : 0] = x[i : i + rng.randint(1, 20)]
        texts.append(w)
    d = spark.createDataFrame([(i, " ".join(w)) for i, w in enumerate(texts)] + [(None, " ".join(items[3]))], "doc_id long, text string")
    b = spark.createDataFrame([(i, " ".join(w)) for i, w in enumerate(items)], "item_id long, text string")
    truth = {}
    for i, w in [*enumerate(texts), (None, items[3])]:
        for j, x in enumerate(items):
            share = plain_tiles(w, x, min(5, len(x))) / len(x)
            if share >= 0.5:
                truth[i, j] = share
    got = {(r.doc_id, r.item_id): r.coverage for r in decontaminate.matches(d, b).collect()}
    assert got.keys() == truth.keys() and all(abs(got[k] - truth[k]) < 1e-9 for k in got) and len(got) > 20
    assert {r.doc_id for r in decontaminate.clean(d, b).collect()} == set(range(60)) - {i for i, _ in truth}


def test_mixing(docs):
    rows = mixing.mixed(docs).collect()
    size = Counter()
    for d, t, lang, source, *_ in ROWS:
        size[source] += len(WORD.findall((t or "").encode()))
    assert len(rows) == len(ROWS)
    assert all(r.taken == len(r.shards) * r.size <= 3 * r.size and all(0 <= x < 8 for x in r.shards) for r in rows)
    order = sorted(size, key=lambda s: (s is None, (s or "").encode()))
    weight = {s: (5, 2, 1)[i % 3] for i, s in enumerate(order)}
    target, open_ = {}, set(order)
    while True:
        left = sum(size.values()) - sum(target.values())
        share = {s: left * weight[s] / sum(weight[x] for x in open_) for s in open_}
        over = {s for s in open_ if share[s] > 3 * size[s]}
        if not over:
            target |= share
            break
        target |= {s: 3.0 * size[s] for s in over}
        open_ -= over
    by = {r[0]: r[3] for r in ROWS}
    for r in rows:
        assert r.source_size == size[by[r.doc_id]] and abs(r.target - target[by[r.doc_id]]) < 1e-6
    assert sorted(map(tuple, rows)) == sorted(map(tuple, mixing.mixed(docs).collect()))
    assert mixing.mixed(docs.limit(0)).count() == 0


def test_splitting_tree_follows_the_multivariate_hypergeometric_law(spark):
    """Left counts of the root over many seeds: mean and variance of the law, whole quotas, halves of each node."""
    quotas = {"a": 40, "b": 25, None: 7}
    rows = [(s, "%03x" % i, 1, False) for s, n in quotas.items() for i in range(n)]
    copies = spark.createDataFrame(rows, "source string, block string, copy int, partial boolean").cache()
    seen = []
    deep = Counter(r.shard for r in mixing.dealt(copies, 2, 1, "deep").collect())
    assert sorted(deep.values()) == [18, 18, 18, 18]
    for seed in range(24):
        got = mixing.dealt(copies, 1, 1, f"s{seed}").collect()
        count = Counter((r.source, r.shard) for r in got)
        assert len(got) == len(rows) and {s: sum(n for (x, _), n in count.items() if x == s) for s in quotas} == quotas
        assert Counter(r.shard for r in got) == {0: 36, 1: 36}
        seen.append(count["a", 0])
    n, k, total = 36, 40, 72
    mean, var = n * k / total, n * k / total * (1 - k / total) * (total - n) / (total - 1)
    assert abs(np.mean(seen) - mean) < 4 * (var / 24) ** 0.5 and 0.3 * var < np.var(seen) < 2.2 * var  # fixed shares have no variance


def test_language(spark, docs):
    path = vocabulary("piece_bpe_32k.model")
    rng = random.Random(3)
    text = lambda x: " ".join("".join(rng.choice(x) for _ in range(5)) for _ in range(20))
    rows = [(i, text("aeiobd") if i % 2 else text("uprkst"), "xx" if i % 2 else "yy") for i in range(80)] + [(100, None, "xx"), (101, "12 ...", "yy"), (102, "", None)]
    got = {r.doc_id: r for r in language.predictions(spark.createDataFrame(rows, "doc_id long, text string, lang string"), path).collect()}
    assert all(got[i].lang_pred == ("xx" if i % 2 else "yy") for i in range(80)) and {got[i].lang_pred for i in (100, 101, 102)} == {"und"}
    assert language.predictions(docs.limit(0), path).count() == 0


def test_forward_sums_all_segmentations():
    m = language.Pieces(["x"], {"a": np.log([0.5]), "b": np.log([0.2]), "ab": np.log([0.3])}, np.array([-14.0]), 2)
    assert abs(np.exp(m.forward("ab")[0]) - 0.4) < 1e-12 and abs(np.exp(m.forward("aab")[0]) - 0.2) < 1e-12
    words = ["a", "ab", "aab", "ba", "azb", "abab"]
    assert np.allclose(m.forward_all(words)[:, 0], [m.forward(w)[0] for w in words])


def test_neighbours(spark):
    rng = np.random.default_rng(1)
    v = rng.normal(size=(400, 8)).astype(np.float32)
    v[50:90] = v[0]
    rows = [(i, x.tolist(), "a") for i, x in enumerate(v)] + [(1000, None, ""), (1100, [0.0] * 8, ""), (1200, [float("nan")] * 8, ""), (1300, [1.0, None] * 4, ""), (1400, [1.0], ""), (None, [1.0] * 8, "")]
    df = spark.createDataFrame(rows, "vec_id long, embedding array<float>, q string")
    got = {(r.query_id, r.rank): (r.vec_id, r.score) for r in neighbours.nearest(df).collect()}
    x = v.astype(float)
    assert {q for q, _ in got} == {0, 100, 200, 300}
    for q in (0, 100, 200, 300):
        d = np.sqrt(((x - x[q]) ** 2).sum(axis=1))
        best = [i for i in np.lexsort((np.arange(400), d)) if i != q][:10]
        assert [got[(q, k + 1)][0] for k in range(10)] == best and all(abs(got[(q, k + 1)][1] - d[i]) < 1e-12 for k, i in enumerate(best))
    few = {(r.query_id, r.vec_id) for r in neighbours.nearest(df.filter("vec_id in (0, 1, 2)")).collect()}
    assert few == {(0, 1), (0, 2)}
    assert neighbours.nearest(df.limit(0)).count() == 0


def test_descent_makes_the_graph(spark):
    """From blocks of a hundredth of the nodes: recall needs the rounds of descent, and they end by themselves."""
    rng = np.random.default_rng(2)
    v = rng.normal(size=(3000, 12)).astype(np.float32)
    df = spark.createDataFrame([(i, x.tolist()) for i, x in enumerate(v)], "vec_id long, embedding array<float>")
    x = v.astype(float)
    truth = {q: set([i for i in np.argsort(((x - x[q]) ** 2).sum(axis=1)) if i != q][:10]) for q in range(0, 3000, 100)}
    nodes = df.selectExpr("vec_id AS id", "cast(embedding AS array<double>) AS d").mapInArrow(neighbours._pack, "id long, p binary").cache()

    def recall(graph):
        near = {}
        for r in graph.filter("u % 100 = 0").collect():
            near.setdefault(r.u, []).append((r.w, r.v))
        return np.mean([len({i for _, i in sorted(near.get(q, []))[:10]} & t) / 10 for q, t in truth.items()])

    first = neighbours.start(nodes, 12, block=30)
    rough, done = recall(first), recall(neighbours.descend(nodes, first, 12))
    assert rough < 0.6 and done > 0.93 and done > rough + 0.3
    got = {}
    for r in neighbours.nearest(df).collect():
        got.setdefault(r.query_id, set()).add(r.vec_id)
    assert np.mean([len(got[q] & t) / 10 for q, t in truth.items()]) > 0.95


def truth_components(rows):
    sets = {}
    for d, t, *_ in rows:
        w = WORD.findall(low(t))
        sets[d] = {tuple(w[i : i + 5]) for i in range(len(w) - 4)} if len(w) >= 5 else ({tuple(w)} if w else set())
    up = {d: d for d in sets}

    def find(x):
        while up[x] != x:
            x = up[x]
        return x

    for a in sets:
        for b in sets:
            if a < b and sets[a] and 100 * len(sets[a] & sets[b]) >= 75 * len(sets[a] | sets[b]):
                x, y = sorted((find(a), find(b)))
                up[y] = x
    return sets, {d: find(d) for d in sets}


@pytest.mark.parametrize("small", (16, 2))
def test_near_dedup(docs, small):
    sets, truth = truth_components(ROWS)
    rows = near_dedup.deduplicated(docs, small=small).collect()
    assert len(rows) == len(ROWS)
    for r in rows:
        assert (r.n_shingles, r.component_id, r.kept) == (len(sets[r.doc_id]), truth[r.doc_id], truth[r.doc_id] == r.doc_id)


def test_near_dedup_links_in_large_nodes(spark):
    """Pairs at 0.75 all of whose common minima are shared by many texts that are similar to none."""
    rng, rows = random.Random(5), []
    for _ in range(30):
        shared = prose(rng, 64)
        rows += [(len(rows) + i, shared + " " + prose(rng, 10 if i < 2 else 30)) for i in range(16)]
    truth = truth_components(rows)[1]
    assert sum(d != c for d, c in truth.items()) == 30
    got = near_dedup.deduplicated(spark.createDataFrame(rows, "doc_id long, text string"), small=2).collect()
    assert {r.doc_id: r.component_id for r in got} == truth


def test_near_dedup_with_a_null_id_among_copies(spark):
    sets, truth = truth_components(ROWS)
    got = near_dedup.deduplicated(spark.createDataFrame([*ROWS, (None, ROWS[5][1], None, None, 0, 1, "x", "y")], DOCS)).collect()
    assert {r.doc_id: r.component_id for r in got} == {**truth, None: None} and len(got) == len(ROWS) + 1
    assert [(r.n_shingles, r.kept) for r in got if r.doc_id is None] == [(len(sets[15]), None)]


def test_near_dedup_of_nothing(docs):
    assert near_dedup.deduplicated(docs.limit(0)).count() == 0


def test_exhaustive_joining():
    rng = np.random.default_rng(0)
    base = np.unique(rng.integers(0, 1 << 60, 100).astype(np.uint64))
    sets = [base, np.sort(np.concatenate([base[5:], rng.integers(0, 1 << 60, 5).astype(np.uint64)])), np.unique(rng.integers(0, 1 << 60, 50).astype(np.uint64))]
    assert near_dedup.joining(np.array([1, 2, 3]), np.array([1, 2, 3]), sets) == [(1, 2)]


def test_pipeline_equals_a_plain_version(spark, data):
    """Each stage on all its predecessor kept, against brute force; with null ids, repeated rows and rows that share an id."""
    import corpus_pipeline
    from tokenizers import Tokenizer

    table = spark.read.parquet(f"{data}/documents.parquet")
    names = table.columns
    base = [tuple(r) for r in table.collect()]
    bench = [r.text for r in spark.read.parquet(f"{data}/benchmark.parquet").collect()]
    extra = [(None, base[3][1], "en", "s", 1), (None, "no id " + base[7][1], "en", "s", 1), (None, "no id " + base[7][1], "en", "s", 1), (None, base[9][1] + " " + bench[0], "en", "s", 1), (None, None, None, None, None), base[5], base[5], (base[6][0], base[40][1] + " other", "en", "s", 2)]
    docs = spark.createDataFrame(base + extra, table.schema).withColumn("text_b", F.lit(1))
    kept = {}
    for name, stage in corpus_pipeline.STAGES[:-1]:
        docs = stage(spark, docs, data).cache()
        assert docs.columns == names
        kept[name] = [tuple(r) for r in docs.collect()]
    model = quality.fitted(spark.createDataFrame(base + extra, table.schema), spark.read.parquet(f"{data}/labels.parquet"))
    plain = lambda t: np.frombuffer((t or "").encode(), np.uint8)
    good = [r for r in base + extra if model.score(quality.features(plain(r[1]), np.array([0, len(plain(r[1]))]))[0]) >= quality.THRESHOLD]
    assert Counter(kept["quality"]) == Counter(good)

    one = sorted(set(good), key=lambda r: (r[0] is None, r[0] or 0))  # rows of one id and text are one document
    keys = [(i, r) for i, r in enumerate(one)]
    sets, part = truth_components([(i, r[1]) for i, r in keys])
    by_id = {}
    for i, r in keys:  # rows that share an id are one document too
        by_id.setdefault(r[0] if r[0] is not None else ("none", r[1]), []).append(i)
    up = dict(part)
    for same in by_id.values():
        for i in same[1:]:
            a, b = sorted((up[same[0]], up[i]))
            up = {k: a if v == b else v for k, v in up.items()}
    first = {}
    for i, r in keys:
        first.setdefault(up[i], r[0] if r[0] is not None else ("none", r[1]))
    unique = [r for i, r in keys if (r[0] if r[0] is not None else ("none", r[1])) == first[up[i]]]
    assert Counter(kept["near_dedup"]) == Counter(unique)

    words = lambda t: LETTERS.findall(low(t))
    clean = []
    for r in unique:
        w, hit = words(r[1]), False
        five = {tuple(w[i : i + 5]) for i in range(len(w) - 4)}
        for t in bench:
            x = words(t)
            if any(tuple(x[i : i + 5]) in five for i in range(len(x) - 4)) and plain_tiles(w, x, 5) >= 0.5 * len(x):
                hit = True
        if not hit:
            clean.append(r)
    assert Counter(kept["decontaminate"]) == Counter(clean)

    taken = Counter({(r.doc_id, r.size): len(r.shards) for r in mixing.mixed(spark.createDataFrame(clean, table.schema)).collect()})
    got = Counter((r[0], len(WORD.findall((r[1] or "").encode()))) for r in kept["mix"])
    assert got == Counter({k: n for k, n in taken.items() if n}) and set(kept["mix"]) <= set(clean)

    t = Tokenizer.from_file(vocabulary("word_bpe_49k.json"))
    rows = corpus_pipeline.STAGES[-1][1](spark, docs, data).collect()
    truth = Counter((r[0], n, c) for r in kept["mix"] for ids in [[*t.encode(r[1] or "", add_special_tokens=False).ids, 1]] for n, c in [(len(ids), zlib.crc32(np.array(ids, "<u4").tobytes()))])
    assert Counter((r.doc_id, r.n_tokens, r.ids_crc32) for r in rows) == truth
    rows.sort(key=lambda r: r.start)
    assert [r.start for r in rows] == [0, *np.cumsum([r.n_tokens for r in rows])[:-1].tolist()]


def test_mixing_query_equals_sql(spark, data):
    import duckdb

    con = duckdb.connect()
    con.sql(f"CREATE VIEW documents AS SELECT * FROM '{data}/documents.parquet'")
    assert sorted(map(tuple, QUERIES["op6_mixing"](spark, data).collect())) == sorted(con.sql(ORACLES["op6_mixing"]).fetchall())
