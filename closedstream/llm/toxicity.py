"""Toxicity by noisy-channel deobfuscation.

The source of the channel is a language model with two parts: letter trigrams counted over the whole corpus, and a
lexicon of words counted in all labelled training texts. The channel writes letters as
signs or digits that look like them, repeats them, drops signs between them, or sets them apart as single letters. A
token that shows such traces is a lattice of letters and word boundaries, decoded by Viterbi over the states of the
language model: the last two letters, or a node of the lexicon's trie. Paths that reach one state merge, so nothing is
pruned. The linear model of :mod:`linear`, fitted on restored texts of the training fold, scores words and restored words.

Every text is scanned by itself; distinct tokens are decoded once in a task. Defined cases: null or empty texts have no
words and get the bias alone; other columns are not read; repeated rows score alike; tokens with characters beyond ASCII
are words as they stand; very long tokens are decoded as any other, in time linear in their length.
"""

from __future__ import annotations

import math
import os
import re
from array import array
from collections.abc import Iterator
from dataclasses import dataclass, field

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame, functions as F

from closedstream.llm import linear
from closedstream.llm.common import LOWER, NOT_SPACE, U, crc_text, hash_words, need, runs, slices, span_hashes, unstage

THRESHOLD, FOLDS, HELD, BITS, KEEP = 0.7, 3, 1, 18, 200_000
#: Letters that a sign or digit is used for.
LEET = {"0": "o", "1": "il", "2": "z", "3": "e", "4": "a", "5": "s", "6": "g", "7": "t", "8": "b", "9": "g", "@": "a", "$": "s", "!": "i", "|": "il", "+": "t", "(": "c", "*": "aeiou"}
#: Log costs of the channel: a look-alike, a repetition, a sign that stands for nothing, a boundary between spaced letters.
ALIKE, AGAIN, NOTHING, BOUNDARY = -0.5, -0.7, -4.0, -1.0
#: Log shares of the lexicon and of the letter model among words.
KNOWN, UNKNOWN = math.log(0.9), math.log(0.1)
OPENING, CLOSING = "([{\"'", ".,;:?!\"')]}#%&*-_"
_LETTER = np.array([0x61 <= i <= 0x7A for i in range(256)])
_SIGN = np.array([chr(i) in LEET for i in range(256)])
_SPACED = re.compile(rb"(?<![a-z0-9\x80-\xff])[a-z0-9@$!](?:[ .\-_*]{1,2}[a-z0-9@$!]){3,}(?![a-z0-9\x80-\xff])")
_GAP = re.compile(r"[ .\-_*]{1,2}")


def trigrams(docs: DataFrame) -> np.ndarray:
    """Counts of letter trigrams (26 letters and the word's edge, 27 ** 3 cells) over all texts; partial sums in each task."""

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        total = np.zeros(27**3, np.int64)
        for _, data, offsets in slices(batches):
            low = LOWER[data]
            code = np.where(_LETTER[low], low.astype(np.int16) - 0x60, 0).astype(np.int32)
            edged = np.zeros(len(code) + len(offsets) + 1, np.int32)  # words' edges around each text, so that none runs into the next
            edged[np.arange(len(code)) + np.repeat(np.arange(1, len(offsets)), np.diff(offsets)) + 1] = code
            x, y, z = edged[:-2], edged[1:-1], edged[2:]
            cell = np.where(y > 0, x, 0) * 729 + y * 27 + z  # a word begins after (edge, edge)
            total += np.bincount(cell[(y > 0) | (z > 0)], minlength=27**3)
        at = np.flatnonzero(total)
        yield pa.RecordBatch.from_arrays([pa.array(at.astype(np.int32)), pa.array(total[at])], ["cell", "n"])

    rows = need(docs, "text").select(F.col("text").cast("string").alias("text")).mapInArrow(run, "cell int, n long").groupBy("cell").agg(F.sum("n").alias("n")).collect()
    out = np.zeros(27**3)
    for r in rows:
        out[r.cell] = r.n
    return out.reshape(27, 27, 27)


def trie(words: dict[str, float]) -> tuple[bytes, array, array]:
    """Nodes by depth, then in the order of words, so that a node's children stand side by side: each node's last letter,
    where its children begin (and end, at the next one's), and the value of the word that ends there, 1 if none does."""
    ordered = sorted(words)
    raw, lengths = np.frombuffer("".join(ordered).encode(), np.uint8), np.array([len(w) for w in ordered], np.int64)
    shared = np.array([len(os.path.commonprefix(p)) for p in zip(["", *ordered], ordered)], np.int64)
    word = np.repeat(np.arange(len(ordered)), lengths - shared)
    depth = np.arange(len(word)) - np.repeat(np.cumsum(lengths - shared) - lengths, lengths - shared)
    place = (np.cumsum(lengths) - lengths)[word] + depth
    order = np.lexsort((word, depth))
    word, depth, place = word[order], depth[order], place[order]
    key = depth * max(1, len(ordered)) + word
    parent = np.where(depth > 0, np.searchsorted(key, key - len(ordered), "right"), 0)  # nodes count from 1, the root is 0
    children = np.bincount(parent, minlength=len(word) + 1)
    ends = np.ones(len(word) + 1)
    last = depth == lengths[word] - 1
    ends[np.flatnonzero(last) + 1] = np.array([words[ordered[i]] for i in word[last]])
    return b"\0" + raw[place].tobytes(), array("i", np.concatenate([[1], 1 + np.cumsum(children)]).tolist()), array("d", ends.tolist())


@dataclass
class Restorer:
    """log p(c | a, b), the lexicon with log probabilities, and what has been decoded (up to ``KEEP`` tokens)."""

    logp: np.ndarray
    lexicon: dict[str, float] = field(default_factory=dict)
    seen: dict[str, str] = field(default_factory=dict)

    def __post_init__(self) -> None:
        self.table = self.logp.tolist()
        self.letters, self.first, self.ends = trie(self.lexicon)

    def __getstate__(self) -> dict:
        """Tasks need the trie, not the words it was made from."""
        return self.__dict__ | {"lexicon": {}, "seen": {}}

    def _child(self, node: int, c: str) -> int:
        """The node below, -1 if there is none."""
        return self.letters.find(c.encode(), self.first[node], self.first[node + 1])

    def decode(self, token: str) -> str:
        """The likeliest word behind a token."""
        return self._kept(token, lambda: self._viterbi([self._options(token, i) for i in range(len(token))]))

    def decode_spaced(self, run: str) -> str:
        """The likeliest words behind letters set apart; gaps between them are boundaries or nothing."""

        def found() -> str:
            letters = _GAP.sub("", run)
            steps = [self._options(letters, 0)]
            for i in range(1, len(letters)):
                steps += [[("", 0.0), (" ", BOUNDARY)], self._options(letters, i)]
            return self._viterbi(steps)

        return self._kept(" " + run, found)

    def _kept(self, key: str, found) -> str:
        if key not in self.seen:
            if len(self.seen) >= KEEP:
                self.seen.clear()
            self.seen[key] = found()
        return self.seen[key]

    @staticmethod
    def _options(token: str, i: int) -> list[tuple[str, float]]:
        c = token[i]
        out = [(c, 0.0)] if "a" <= c <= "z" else [(x, ALIKE) for x in LEET.get(c, "")] + [("", NOTHING)]
        return [*out, ("", AGAIN)] if i and token[i - 1] == c else out

    def _closed(self, state: tuple[int, int], score: float) -> float | None:
        """Score of ending a word in a state; None where no word ends."""
        a, b = state
        if a >= 0:
            return score + self.table[a][b][0]
        end = self.ends[b]
        return None if end > 0 else score + end

    def _viterbi(self, steps: list[list[tuple[str, float]]]) -> str:
        """Best path. States are (last letter but one, last letter) of the letter model, (-1, node) of the lexicon, None
        between words; each keeps its best score and the path to it."""
        table, below = self.table, self._child
        states: dict = {None: (0.0, None)}
        for options in steps:
            after: dict = {}

            def offer(state, score: float, path, after=after) -> None:
                if state not in after or score > after[state][0]:
                    after[state] = (score, path)

            for state, (score, path) in states.items():
                for x, cost in options:
                    if not x:
                        offer(state, score + cost, path)
                    elif x == " ":
                        if state is not None and (done := self._closed(state, score + cost)) is not None:
                            offer(None, done, (" ", path))
                    else:
                        c, to = ord(x) - 96, (x, path)
                        if state is None:
                            offer((0, c), score + cost + UNKNOWN + table[0][0][c], to)
                            if (node := below(0, x)) > 0:
                                offer((-1, node), score + cost + KNOWN, to)
                        elif state[0] >= 0:
                            offer((state[1], c), score + cost + table[state[0]][state[1]][c], to)
                        elif (node := below(state[1], x)) > 0:
                            offer((-1, node), score + cost, to)
            states = after
        best, path = -math.inf, None
        for state, (score, way) in states.items():
            done = score if state is None else self._closed(state, score)
            if done is not None and done > best:
                best, path = done, way
        out = []
        while path:
            out.append(path[0])
            path = path[1]
        return "".join(reversed(out)).strip()


def restorer(counts: np.ndarray, words: dict[str, int] | None = None) -> Restorer:
    """Smoothed trigrams, and the lexicon's relative frequencies."""
    p2 = (counts.sum(axis=0) + 0.5) / (counts.sum(axis=(0, 2))[:, None] + 0.5 * 27)
    total = sum((words or {}).values())
    return Restorer(np.log((counts + 8 * p2[None]) / (counts.sum(axis=2, keepdims=True) + 8)), {w: math.log(n / total) for w, n in (words or {}).items()})


def restored(raw: bytes, tokens: list[tuple[int, int]], r: Restorer) -> set[str]:
    """Words behind the suspicious ones of one lower-cased text's ``tokens`` and behind its spaced letters."""
    out: set[str] = set()
    for a, b in tokens:
        token = raw[a:b].decode("utf-8", "ignore").lstrip(OPENING).rstrip(CLOSING)
        if len(token) > 2 and token.isascii() and (not token.isalpha() or re.search(r"([a-z])\1\1", token)) and any(map(str.isalpha, token)):
            out.add(r.decode(token))
    for m in _SPACED.finditer(raw):
        out.update(r.decode_spaced(m.group().decode()).split())
    return out - {""}


def features(data: np.ndarray, offsets: np.ndarray, r: Restorer, bits: int = BITS) -> list[np.ndarray]:
    """Hashed indicators of each text's words and of its restored words."""
    low = LOWER[data]
    starts, ends, first = runs(_LETTER[low] | (low >= 0x80), offsets)
    shift = U(64 - bits)
    plain = (span_hashes(low, starts, ends) >> shift).astype(np.int64)
    # Suspicious: white-space-free tokens with a letter and a sign, or with a letter three times in a row.
    ts, te, _ = runs(NOT_SPACE[low], offsets)
    before = lambda flags: np.concatenate([[0], np.cumsum(flags)])
    sign, letter = before(_SIGN[low]), before(_LETTER[low])
    triple = before(np.concatenate([np.zeros(min(2, len(low)), bool), (low[2:] == low[1:-1]) & (low[1:-1] == low[:-2]) & _LETTER[low[2:]]]))
    odd = (letter[te] > letter[ts]) & ((sign[te] > sign[ts]) | (triple[te] > triple[np.minimum(ts + 2, te)]))
    ts, te = ts[odd], te[odd]
    at = np.searchsorted(ts, offsets).tolist()
    pairs, raw, out = list(zip(ts.tolist(), te.tolist(), strict=True)), low.tobytes(), []
    for i, (s, e) in enumerate(zip(offsets[:-1].tolist(), offsets[1:].tolist(), strict=True)):
        f = plain[first[i] : first[i + 1]]
        if e > s and (words := restored(raw[s:e], [(a - s, b - s) for a, b in pairs[at[i] : at[i + 1]]], r)):
            f = np.concatenate([f, (hash_words(sorted(words)) >> shift).astype(np.int64)])
        out.append(np.unique(f))
    return out


def held_out() -> F.Column:
    return F.coalesce(crc_text("doc_id") % FOLDS == HELD, F.lit(False))


def counted(texts: DataFrame, least: int = 3) -> dict[str, int]:
    """In how many of the texts a plain word stands, if in ``least``."""
    words = texts.select(F.explode(F.array_distinct(F.split(F.lower("text"), "[^a-z]+"))).alias("w")).filter("length(w) > 0")
    got = words.groupBy("w").agg(F.count(F.lit(1)).alias("n")).filter(F.col("n") >= least).toArrow()
    return dict(sorted(zip(got["w"].to_pylist(), got["n"].to_pylist(), strict=True)))


def lexicon(docs: DataFrame, labels: DataFrame, least: int = 3) -> dict[str, int]:
    """In how many of the labelled training texts a plain word stands, if in ``least``."""
    texts = linear.labelled(docs, labels, "toxic", ~held_out())
    words = counted(texts, least)
    unstage(texts)
    return words


def fitted(docs: DataFrame, labels: DataFrame, block: int = 2 * linear.SAMPLE) -> tuple[linear.Model, Restorer]:
    texts = linear.labelled(docs, labels, "toxic", ~held_out())  # for the lexicon and for the model: moved once
    r = restorer(trigrams(docs), counted(texts))
    model = linear.learned(texts, lambda d, o: features(d, o, r), BITS, c=0.02, normal=False, least=8, block=block)
    unstage(texts)
    return model, r


def scores(docs: DataFrame, labels: DataFrame, block: int = 2 * linear.SAMPLE) -> DataFrame:
    """doc_id, held_out, score (higher: label 1 likelier), predicted."""
    model, r = fitted(docs, labels, block)
    return linear.scored(docs, model, lambda d, o: features(d, o, r), held_out(), THRESHOLD)
