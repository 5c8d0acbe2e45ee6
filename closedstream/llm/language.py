"""Language identification by segmentation-marginalised unigrams.

Each language has probabilities of the pieces of a fixed public vocabulary (single characters beside them, so that
every word has a segmentation). A word's probability is the sum over all its segmentations, by the forward algorithm;
a text's is the product over its words. Piece probabilities come from expectation maximisation over word counts of a
bounded sample (``SAMPLE`` texts a language by a hash of their id, from rows of the training folds), all of whose words count.

Letters are Unicode's (category L). Distinct words are scored once; a bounded cache keeps them for the life of a worker.
The forward sums are rescaled on the way, so a word may have any length. Defined cases: null texts and texts without a letter are
``und`` with score 0; null languages are not learned; no training rows: all
``und``; ties go to the language first by code point; other columns are not read.
"""

from __future__ import annotations

import re
from collections import Counter, defaultdict
from collections.abc import Iterator
from dataclasses import dataclass, field

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame, functions as F

from closedstream.llm.common import U, crc_text, mix, need, powers, runs, slices, span_hashes

SAMPLE, ROUNDS, CACHE, UND = 1500, 4, 400_000, "und"
SHARED = 10_000  # languages whose shares of the sample are broadcast
LEARNED, STEP, AT_ONCE = 40, 256, 100_000  # letters: of a word when learning (longer ones in pieces), of a block, of a batch
_NEARLY = re.compile(r"[^\W\d_]+")  # letters, and numbers that aren't digits
_IN_WORD = np.array([0x61 <= i <= 0x7A or 0x41 <= i <= 0x5A or i >= 0x80 for i in range(256)])


def letters(text: str) -> list[str]:
    """The maximal runs of letters."""
    return [x for w in _NEARLY.findall(text) for x in ([w] if w.isalpha() else "".join(c if c.isalpha() else " " for c in w).split())]


def _codes(words: list[str]) -> np.ndarray:
    """Code points of words of one length."""
    return np.frombuffer("".join(words).encode("utf-32-le", "surrogatepass"), np.uint32).reshape(len(words), -1).astype(U)


def _substrings(codes: np.ndarray, k: int) -> np.ndarray:
    """A hash of each k code points in a row."""
    n = codes.shape[1]
    pw, inverse = powers(n + 1)
    sums = np.zeros((len(codes), n + 1), U)
    np.cumsum(mix(codes + U(1)) * pw[:n], axis=1, out=sums[:, 1:])
    return mix((sums[:, k:] - sums[:, :-k]) * inverse[: n - k + 1] + U(k))


@dataclass
class Pieces:
    languages: list[str]
    logs: dict[str, np.ndarray]  # piece → log probability by language
    unseen: np.ndarray
    longest: int
    cache: dict[int, np.ndarray] = field(default_factory=dict)

    def __post_init__(self) -> None:
        """Pieces as a sorted table of hashes, for looking up many substrings at once."""
        names = list(self.logs)
        h = np.concatenate([_substrings(_codes([n for n in names if len(n) == k]), k)[:, 0] for k in sorted({len(n) for n in names})]) if names else np.zeros(0, U)
        by = [n for k in sorted({len(n) for n in names}) for n in names if len(n) == k]
        order = np.argsort(h)
        self.hashes, self.names = h[order], [by[i] for i in order]
        self.table = np.exp(np.array([self.logs[by[i]] for i in order])).reshape(len(names), len(self.languages))

    def at(self, codes: np.ndarray, k: int) -> tuple[np.ndarray, np.ndarray]:
        """Places in the table of each k code points in a row, and whether there is such a piece."""
        h = _substrings(codes, k)
        i = np.minimum(np.searchsorted(self.hashes, h), max(0, len(self.hashes) - 1))
        return i, self.hashes[i] == h if len(self.hashes) else np.zeros(h.shape, bool)

    def forward_all(self, words: list[str]) -> np.ndarray:
        """forward() of many words, those of one length together."""
        out = np.zeros((len(words), len(self.languages)))
        sizes = np.array([len(w) for w in words])
        for n in np.unique(sizes):
            every = np.flatnonzero(sizes == n)
            most = max(1, AT_ONCE // int(min(n, STEP)))
            for lo in range(0, len(every), most):
                part = every[lo : lo + most]
                out[part] = self._forward(_codes([words[i] for i in part]))
        return out

    def _forward(self, codes: np.ndarray) -> np.ndarray:
        """Sums of products over blocks of places, rescaled every eight places; only as many sums as a piece is long are held."""
        n, unseen = codes.shape[1], np.exp(self.unseen)
        held = [np.ones((len(codes), len(self.languages)))]  # alpha of the last places, newest last
        scale = np.zeros_like(held[0])
        for lo in range(0, n, STEP):
            hi = min(n, lo + STEP)
            piece = []
            for k in range(1, min(hi, self.longest) + 1):
                s = max(0, lo + 1 - k)
                i, known = self.at(codes[:, s:hi], k)
                piece.append((s, np.where(known[:, :, None], self.table[i], unseen if k == 1 else 0.0), known.any(axis=0)))
            for j in range(lo + 1, hi + 1):
                new = np.zeros_like(scale)
                for k, (s, p, some) in enumerate(piece[:j], 1):
                    if k == 1 or some[j - k - s]:
                        new += held[-k] * p[:, j - k - s]
                held.append(new)
                del held[: -self.longest]
                if j % 8 == 0:
                    top = np.max(held, axis=0)
                    held = [x / top for x in held]
                    scale += np.log(top)
        return np.log(held[-1]) + scale

    def forward(self, word: str) -> np.ndarray:
        """Log probability of a word by language, all segmentations summed. The word begins with the vocabulary's mark."""
        n = len(word)
        alpha = np.full((n + 1, len(self.languages)), -np.inf)
        alpha[0] = 0
        for j in range(1, n + 1):
            terms = [alpha[i] + p for i in range(max(0, j - self.longest), j) if (p := self.logs.get(word[i:j])) is not None]
            if word[j - 1] not in self.logs:
                terms.append(alpha[j - 1] + self.unseen)
            t = np.stack(terms)
            top = t.max(axis=0)
            alpha[j] = top + np.log(np.exp(t - top).sum(axis=0))
        return alpha[n]


def vocabulary(path: str) -> list[str]:
    import sentencepiece

    m = sentencepiece.SentencePieceProcessor(model_file=path)
    return sorted({p.lower() for i in range(m.vocab_size()) if not (m.is_control(i) or m.is_unknown(i) or m.is_byte(i)) and (p := m.id_to_piece(i)).strip("▁").isalpha()})


def marked(word: str) -> str:
    return "▁" + word.lower()


def held_out() -> F.Column:
    return F.coalesce(crc_text("doc_id") % 4 == 2, F.lit(False))


def word_counts(docs: DataFrame, sample: int = SAMPLE) -> dict[str, Counter]:
    """Counts of all words of the sampled training texts, by language."""
    rows = need(docs, "doc_id", "text", "lang").filter(F.col("lang").isNotNull() & F.col("text").isNotNull() & F.coalesce(~held_out(), F.lit(False)))
    per = rows.select("lang", "doc_id").groupBy("lang").agg(F.count(F.lit(1)).alias("n"))
    # A cut on the hash keeps about ``sample`` texts a language without ordering any of them.
    cut = per.select("lang", F.least(F.lit(1.0), F.lit(sample) / F.col("n")).alias("share"))
    few = cut.limit(SHARED + 1).toArrow()
    if few.num_rows <= SHARED:  # the shares go to the texts; with more languages the texts meet them by a shuffle
        cut = F.broadcast(docs.sparkSession.createDataFrame(few))
    part = rows.join(cut, "lang").filter(F.pmod(F.xxhash64("doc_id"), F.lit(1 << 30)) < F.col("share") * (1 << 30))
    words = part.select("lang", F.explode(F.expr(r"regexp_extract_all(lower(text), '\\p{L}+', 0)")).alias("w")).groupBy("lang", "w").agg(F.count(F.lit(1)).alias("n")).toArrow()
    out: dict[str, Counter] = {}
    for lang, w, n in sorted(zip(*(words[c].to_pylist() for c in ("lang", "w", "n")), strict=True)):
        out.setdefault(lang, Counter())[w] = n
    return out


def _expected(groups: list, p: np.ndarray) -> np.ndarray:
    """Expected count of each piece over all segmentations of the words: sums from both ends for words of one length at a time."""
    out = np.zeros_like(p)
    for n, count, pieces in groups:  # pieces[k - 1]: place of each k letters in a row, the last one for none
        q = [p[i] for i in pieces]
        a, b = np.zeros((2, n + 1, len(count)))
        a[0] = b[n] = 1
        for j in range(1, n + 1):
            for k in range(1, min(j, len(q)) + 1):
                a[j] += a[j - k] * q[k - 1][:, j - k]
        for j in range(n - 1, -1, -1):
            for k in range(1, min(n - j, len(q)) + 1):
                b[j] += q[k - 1][:, j] * b[j + k]
        share = np.divide(count, a[n], out=np.zeros(len(count)), where=a[n] > 0)
        for k, (i, x) in enumerate(zip(pieces, q, strict=True), 1):
            out += np.bincount(i.ravel(), (x * a[: n - k + 1].T * b[k:].T * share[:, None]).ravel(), len(p))
    out[-1] = 0
    return out


def learn(counts: dict[str, Counter], pieces: list[str], rounds: int = ROUNDS) -> Pieces:
    """Expectation maximisation for each language; the first round takes every piece that stands in a word as often as it does."""
    languages = sorted(counts)
    every = sorted(set(pieces) | {c for x in counts.values() for w in x for c in w} | {"▁"})
    longest = max(map(len, every))
    total = np.zeros((len(every), len(languages)))
    blank = Pieces(languages, dict.fromkeys(every, np.zeros(len(languages))), np.full(len(languages), -14.0), longest)
    for k, lang in enumerate(languages):
        by: dict[int, list] = {}
        for w, n in sorted(counts[lang].items()):
            m = marked(w)
            for x in (m[i : i + LEARNED] for i in range(0, len(m), LEARNED)):
                by.setdefault(len(x), []).append((x, n))
        groups = []
        for n, words in sorted(by.items()):
            codes = _codes([w for w, _ in words])
            found = [blank.at(codes, j) for j in range(1, min(n, longest) + 1)]
            groups.append((n, np.array([c for _, c in words], float), [np.where(known, i, len(every)) for i, known in found]))
        p = np.zeros(len(every) + 1)
        for _, count, found in groups:
            for i in found:
                p += np.bincount(i.ravel(), np.repeat(count, i.shape[1]), len(p))
        p[-1] = 0
        for _ in range(rounds):
            p = _expected(groups, p / max(p.sum(), 1e-300))
        total[:, k] = p[:-1]
    sums = total.sum(axis=0)
    logs = np.log((total + 0.02) / (np.where(sums > 0, sums, 1.0) + 0.02 * len(every)))
    return Pieces(languages, {blank.names[i]: logs[i] for i in range(len(every))}, np.full(len(languages), -14.0), longest)


def predictions(docs: DataFrame, vocabulary_path: str, sample: int = SAMPLE, model: Pieces | None = None) -> DataFrame:
    """doc_id, held_out, lang_pred, score (the posterior of the predicted language under equal priors)."""
    m = model or learn(word_counts(docs, sample), vocabulary(vocabulary_path))
    shared = docs.sparkSession.sparkContext.broadcast(m)  # vocabulary times languages: a fixed size
    schema = pa.schema([("doc_id", pa.int64()), ("held_out", pa.bool_()), ("lang_pred", pa.string()), ("score", pa.float64())])

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        m = shared.value
        for rows, data, offsets in slices(batches):
            starts, ends, first = runs(_IN_WORD[data], offsets)
            h = span_hashes(data, starts, ends)
            unique, index, inverse = np.unique(h, return_index=True, return_inverse=True)
            if len(m.cache) > CACHE:
                m.cache.clear()
            raw = data.tobytes()
            table = np.zeros((len(unique), len(m.languages) + 1))
            words, owner = [], []
            new = []
            for u, (key, i) in enumerate(zip(unique.tolist(), index.tolist(), strict=True)):
                if (got := m.cache.get(key)) is not None:
                    table[u] = got
                    continue
                new.append((u, key))
                for w in letters(raw[starts[i] : ends[i]].decode("utf-8", "ignore")):
                    table[u, -1] += 1
                    words.append(marked(w))
                    owner.append(u)
            if words:
                np.add.at(table[:, :-1], owner, m.forward_all(words))
            for u, key in new:
                m.cache[key] = table[u].copy()
            doc = np.repeat(np.arange(rows.num_rows), np.diff(first))
            by = np.stack([np.bincount(doc, x, rows.num_rows) for x in table[inverse].T], axis=1)  # each text's own words in order
            lang, score = [], []
            for x in by:
                if x[-1] < 0.5 or not m.languages:
                    lang.append(UND)
                    score.append(0.0)
                else:
                    p = np.exp(x[:-1] - x[:-1].max())
                    lang.append(m.languages[int(p.argmax())])
                    score.append(float(p.max() / p.sum()))
            yield pa.RecordBatch.from_arrays([rows.column(0), rows.column(2), pa.array(lang, pa.string()), pa.array(score, pa.float64())], schema=schema)

    d = need(docs, "doc_id", "text")
    return d.select(F.col("doc_id").cast("long").alias("doc_id"), F.col("text").cast("string").alias("text"), held_out().alias("held_out")).mapInArrow(run, "doc_id long, held_out boolean, lang_pred string, score double")
