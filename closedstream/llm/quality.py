"""Quality classifier: naive Bayes support vectors over token n-grams.

Tokens are runs of letters or digits and runs of other visible characters, lower-cased, so that tables and symbol noise
leave n-grams as words do. Features are hashed indicators of one and two tokens, and of the levels of six measures of the
text: shares of blanks, symbols and digits, line breaks and distinct tokens by tokens, and the logarithm of the number of
tokens. Defined cases: null or empty texts have no features and get the bias alone;
labels that are null or conflict: see :func:`linear.sample`; repeated rows score alike; other columns are not read.
"""

from __future__ import annotations

import numpy as np
from pyspark.sql import DataFrame, functions as F

from closedstream.llm import linear
from closedstream.llm.common import LOWER, U, crc_text, grams, mix, runs, span_hashes

THRESHOLD, FOLDS, HELD = 0.3, 5, 0
_KIND = np.zeros(256, np.int8)
_KIND[[i for i in range(256) if 0x61 <= i <= 0x7A or 0x30 <= i <= 0x39 or i >= 0x80]] = 1
_KIND[[i for i in range(0x21, 0x7F) if not (0x61 <= i <= 0x7A or 0x30 <= i <= 0x39)]] = 2


def features(data: np.ndarray, offsets: np.ndarray, bits: int = linear.BITS) -> list[np.ndarray]:
    low = LOWER[data]
    kind = _KIND[low]
    parts = [runs(kind == k, offsets) for k in (1, 2)]
    starts = np.concatenate([p[0] for p in parts])
    order = np.argsort(starts, kind="stable")
    starts, ends = starts[order], np.concatenate([p[1] for p in parts])[order]
    word = span_hashes(low, starts, ends)
    first = np.searchsorted(starts, offsets)
    shift = U(64 - bits)
    one, two = (word >> shift).astype(np.int64), (grams(word, 2) >> shift).astype(np.int64)
    space = np.concatenate([[0], np.cumsum(kind == 0)])
    symbol = np.concatenate([[0], np.cumsum(kind == 2)])
    breaks = np.concatenate([[0], np.cumsum(low == 10)])
    digits = np.concatenate([[0], np.cumsum((low >= 0x30) & (low <= 0x39))])
    out = []
    for i in range(len(offsets) - 1):
        a, b, s, e = first[i], first[i + 1], offsets[i], offsets[i + 1]
        n, m = max(1, e - s), max(1, b - a)
        distinct = len(np.unique(one[a:b]))
        levels = [int(20 * (x[e] - x[s]) / n) for x in (space, symbol, digits)] + [int(40 * (breaks[e] - breaks[s]) / m), int(20 * distinct / m), int(np.log2(m) * 2)]
        extra = (mix(np.array([(k + 1 << 40) + v for k, v in enumerate(levels)], U)) >> shift).astype(np.int64) if b > a else one[:0]
        out.append(np.unique(np.concatenate([one[a:b], two[a : b - 1] if b > a else two[:0], extra])))
    return out


def held_out() -> F.Column:
    return F.coalesce(crc_text("doc_id") % FOLDS == HELD, F.lit(False))


def fitted(docs: DataFrame, labels: DataFrame, sample: int = linear.SAMPLE) -> linear.Model:
    rows, y = linear.sample(docs, labels, "quality", ~held_out(), features, sample)
    return linear.fit(rows, y)


def scores(docs: DataFrame, labels: DataFrame, sample: int = linear.SAMPLE, model: linear.Model | None = None) -> DataFrame:
    """doc_id, held_out, score (higher: label 1 likelier), predicted."""
    return linear.scored(docs, model or fitted(docs, labels, sample), features, held_out(), THRESHOLD)
