"""License scans with a generalised suffix automaton of licence tokens.

Templates are public licence texts and notices as token sequences. One automaton holds all their substrings; streaming a
text's tokens through it gives matching statistics: the longest template substring that ends at each token, and by suffix
links the longest one of every other template. Maximal matches of at least ``LEAST`` tokens, at every place of a template
where they stand, are chained for each template: in the order of text and template, at most ``GAP`` tokens apart in the
text, overlaps counted once. A chain that covers ``COVER`` of a template is a span, and its licence a label. Runs of
tokens that no template has are skipped without entering the automaton.

The base phrases are counted at every place they stand. Defined cases: null or empty texts have no words, no labels
and score 0; other columns are not read; repeated rows scan alike.
"""

from __future__ import annotations

from collections.abc import Iterator

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame, functions as F

from closedstream.llm.common import WORD_BYTES, hash_words, need, slices, word_hashes

LEAST, COVER, GAP = 4, 0.6, 40
#: Base phrases and their labels.
PHRASES = {"under the mit license": "mit", "apache license version 2": "apache-2", "cc by nc": "cc-by-nc"}
#: Public licence texts and notices; the label is the name up to a colon.
TEMPLATES = {
    "mit": "permission is hereby granted free of charge to any person obtaining a copy of this software and associated documentation files the software to deal in the software without restriction including without limitation the rights to use copy modify merge publish distribute sublicense and or sell copies of the software and to permit persons to whom the software is furnished to do so subject to the following conditions the above copyright notice and this permission notice shall be included in all copies or substantial portions of the software the software is provided as is without warranty of any kind express or implied including but not limited to the warranties of merchantability fitness for a particular purpose and noninfringement in no event shall the authors or copyright holders be liable for any claim damages or other liability whether in an action of contract tort or otherwise arising from out of or in connection with the software or the use or other dealings in the software",
    "mit:grant": "permission is hereby granted free of charge to any person obtaining a copy of this software and associated documentation files the software to deal in the software without restriction",
    "mit:notice": "released under the mit license",
    "isc": "permission to use copy modify and or distribute this software for any purpose with or without fee is hereby granted provided that the above copyright notice and this permission notice appear in all copies the software is provided as is and the author disclaims all warranties with regard to this software including all implied warranties of merchantability and fitness in no event shall the author be liable for any special direct indirect or consequential damages or any damages whatsoever resulting from loss of use data or profits whether in an action of contract negligence or other tortious action arising out of or in connection with the use or performance of this software",
    "apache-2": "licensed under the apache license version 2 0 the license you may not use this file except in compliance with the license you may obtain a copy of the license at http www apache org licenses license 2 0 unless required by applicable law or agreed to in writing software distributed under the license is distributed on an as is basis without warranties or conditions of any kind either express or implied see the license for the specific language governing permissions and limitations under the license",
    "apache-2:notice": "licensed under the apache license version 2 0",
    "bsd-2": "redistribution and use in source and binary forms with or without modification are permitted provided that the following conditions are met redistributions of source code must retain the above copyright notice this list of conditions and the following disclaimer redistributions in binary form must reproduce the above copyright notice this list of conditions and the following disclaimer in the documentation and or other materials provided with the distribution",
    "bsd-3": "redistributions in binary form must reproduce the above copyright notice this list of conditions and the following disclaimer in the documentation and or other materials provided with the distribution neither the name of the copyright holder nor the names of its contributors may be used to endorse or promote products derived from this software without specific prior written permission",
    "bsd:grant": "redistribution and use in source and binary forms with or without modification are permitted provided that the following conditions are met",
    "bsd:disclaimer": "this software is provided by the copyright holders and contributors as is and any express or implied warranties including but not limited to the implied warranties of merchantability and fitness for a particular purpose are disclaimed",
    "gpl-2": "this program is free software you can redistribute it and or modify it under the terms of the gnu general public license as published by the free software foundation either version 2 of the license or at your option any later version",
    "gpl-3": "this program is free software you can redistribute it and or modify it under the terms of the gnu general public license as published by the free software foundation either version 3 of the license or at your option any later version",
    "gpl:warranty": "this program is distributed in the hope that it will be useful but without any warranty without even the implied warranty of merchantability or fitness for a particular purpose see the gnu general public license for more details",
    "gpl-3:notice": "licensed under the gnu general public license version 3",
    "lgpl": "this library is free software you can redistribute it and or modify it under the terms of the gnu lesser general public license as published by the free software foundation",
    "agpl-3": "this program is free software you can redistribute it and or modify it under the terms of the gnu affero general public license as published by the free software foundation either version 3 of the license or at your option any later version",
    "mpl-2": "this source code form is subject to the terms of the mozilla public license v 2 0 if a copy of the mpl was not distributed with this file you can obtain one at http mozilla org mpl 2 0",
    "zlib": "this software is provided as is without any express or implied warranty in no event will the authors be held liable for any damages arising from the use of this software permission is granted to anyone to use this software for any purpose including commercial applications and to alter it and redistribute it freely",
    "unlicense": "this is free and unencumbered software released into the public domain anyone is free to copy modify publish use compile sell or distribute this software either in source code form or as a compiled binary for any purpose commercial or non commercial and by any means",
    "boost-1": "permission is hereby granted free of charge to any person or organization obtaining a copy of the software and accompanying documentation covered by this license the software to use reproduce display distribute execute and transmit the software",
    "cc0-1": "the person who associated a work with this deed has dedicated the work to the public domain by waiving all of his or her rights to the work worldwide under copyright law",
    "cc-by-4": "this work is licensed under a creative commons attribution 4 0 international license",
    "cc-by-sa-4": "this work is licensed under a creative commons attribution sharealike 4 0 international license",
    "cc-by-nc": "this work is licensed under a creative commons attribution noncommercial 4 0 international license",
    "cc-by-nc:notice": "licensed under cc by nc 4 0",
}


class Automaton:
    """Suffix automaton of several token sequences; each state knows all its ends in each template that it occurs in."""

    def __init__(self, sequences: list[list[int]]):
        self.next: list[dict[int, int]] = [{}]
        self.link, self.length = [-1], [0]
        self.ends: list[dict[int, set[int]]] = [{}]
        for k, sequence in enumerate(sequences):
            last = 0
            for i, token in enumerate(sequence):
                last = self._add(last, token)
                self.ends[last].setdefault(k, set()).add(i + 1)
        for s in sorted(range(1, len(self.next)), key=self.length.__getitem__, reverse=True):
            if self.link[s] > 0:
                for k, e in self.ends[s].items():
                    self.ends[self.link[s]].setdefault(k, set()).update(e)

    def _state(self, length: int, moves: dict[int, int], link: int) -> int:
        self.next.append(moves)
        self.length.append(length)
        self.link.append(link)
        self.ends.append({})
        return len(self.next) - 1

    def _split(self, p: int, token: int, q: int) -> int:
        copy = self._state(self.length[p] + 1, dict(self.next[q]), self.link[q])
        self.link[q] = copy
        while p >= 0 and self.next[p].get(token) == q:
            self.next[p][token] = copy
            p = self.link[p]
        return copy

    def _add(self, last: int, token: int) -> int:
        if (q := self.next[last].get(token)) is not None:  # another template went here before
            return q if self.length[q] == self.length[last] + 1 else self._split(last, token, q)
        new, p = self._state(self.length[last] + 1, {}, 0), last
        while p >= 0 and token not in self.next[p]:
            self.next[p][token] = new
            p = self.link[p]
        if p >= 0:
            q = self.next[p][token]
            self.link[new] = q if self.length[q] == self.length[p] + 1 else self._split(p, token, q)
        return new

    def statistics(self, tokens: list[int]) -> Iterator[tuple[int, int]]:
        """For each token, the state and length of the longest template substring that ends there."""
        s = n = 0
        for t in tokens:
            while s > 0 and t not in self.next[s]:
                s = self.link[s]
                n = self.length[s]
            if t in self.next[s]:
                s, n = self.next[s][t], n + 1
            else:
                s = n = 0
            yield s, n


    def matches(self, tokens: list[int], least: int) -> dict[int, list[tuple[int, int, int]]]:
        """By template, the maximal matches (text end, template end, length) of at least ``least`` tokens, by text end."""
        out: dict[int, list[tuple[int, int, int]]] = {}
        open_: dict[tuple[int, int], tuple[int, int, int]] = {}  # by template and end: matches that may go on
        for i, (s, n) in enumerate(self.statistics(tokens), 1):
            now = {}
            while n >= least:
                for k, ends in self.ends[s].items():
                    for e in ends:
                        now.setdefault((k, e), (i, e, n))
                s = self.link[s]
                n = self.length[s]
            for (k, e), m in open_.items():
                if (k, e + 1) not in now:
                    out.setdefault(k, []).append(m)
            open_ = now
        for (k, _), m in open_.items():
            out.setdefault(k, []).append(m)
        return out


def chain(matches: list[tuple[int, int, int]], gap: int) -> tuple[int, int, int]:
    """Most template tokens that a chain of matches covers, and where it starts and ends in the text. Matches are in order
    of their text ends; a link goes forward in text and template and leaves at most ``gap`` tokens of text out."""
    matches = sorted(matches)
    best: list[tuple[int, int]] = []  # covered, start
    for j, (i, e, n) in enumerate(matches):
        top = (n, n - i)  # on ties the later start
        for p in range(j - 1, -1, -1):
            pi, pe, pn = matches[p]
            if pi < i - n - gap:
                break
            if pi < i and pe < e and pi - pn < i - n and pe - pn < e - n:
                own = n - max(0, pi - (i - n), pe - (e - n))
                top = max(top, (best[p][0] + own, best[p][1]))
        best.append(top)
    j = max(range(len(best)), key=lambda x: (best[x], -x))
    return best[j][0], -best[j][1], matches[j][0]


class Scanner:
    def __init__(self, templates: dict[str, str] = TEMPLATES, phrases: dict[str, str] = PHRASES, least: int = LEAST, cover: float = COVER, gap: int = GAP):
        self.names, self.least, self.cover, self.gap = list(templates), least, cover, gap
        every = sorted({w for t in [*templates.values(), *phrases] for w in t.split()})
        h = hash_words(every)
        order = np.argsort(h)
        self.hashes, self.ids = h[order], order + 1
        number = {w: i + 1 for i, w in enumerate(every)}
        self.sequences = [[number[w] for w in t.split()] for t in templates.values()]
        self.phrases = [([number[w] for w in p.split()], label) for p, label in phrases.items()]
        self.automaton = Automaton(self.sequences)

    def tokens(self, hashes: np.ndarray) -> np.ndarray:
        at = np.minimum(np.searchsorted(self.hashes, hashes), len(self.hashes) - 1)
        return np.where(self.hashes[at] == hashes, self.ids[at], 0)

    def base(self, t: np.ndarray) -> list[tuple[np.ndarray, str]]:
        """Places of each base phrase in a list of token numbers."""
        out = []
        for p, label in self.phrases:
            m = len(t) - len(p) + 1
            out.append((np.flatnonzero(np.logical_and.reduce([t[i : i + m] == x for i, x in enumerate(p)])) if m > 0 else np.zeros(0, np.int64), label))
        return out

    def covered(self, t: np.ndarray) -> list[tuple[str, float, int, int]]:
        """(template, covered share, first word, word after the last) of each template's best chain."""
        step = np.diff(np.concatenate([[0], (t > 0).view(np.int8), [0]]))
        found: dict[int, list[tuple[int, int, int]]] = {}
        for a, b in zip(np.flatnonzero(step == 1).tolist(), np.flatnonzero(step == -1).tolist(), strict=True):
            if b - a >= self.least:
                for k, ms in self.automaton.matches(t[a:b].tolist(), self.least).items():
                    found.setdefault(k, []).extend((i + a, e, n) for i, e, n in ms)
        out = []
        for k in sorted(found):
            n, start, end = chain(found[k], self.gap)
            out.append((self.names[k], n / len(self.sequences[k]), start, end))
        return out


def scan(docs: DataFrame, templates: dict[str, str] = TEMPLATES, phrases: dict[str, str] = PHRASES, least: int = LEAST, cover: float = COVER, gap: int = GAP) -> DataFrame:
    """doc_id, n_words, n_base, first_word, last_word, base_labels, labels, score, spans (template, covered share, words [start, end))."""
    schema = pa.schema([("doc_id", pa.int64()), ("n_words", pa.int64()), ("n_base", pa.int64()), ("first_word", pa.int64()), ("last_word", pa.int64()), ("base_labels", pa.string()), ("labels", pa.string()), ("score", pa.float64()), ("spans", pa.list_(pa.struct([("template", pa.string()), ("coverage", pa.float64()), ("start", pa.int64()), ("end", pa.int64())])))])

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        scanner = Scanner(templates, phrases, least, cover, gap)
        for rows, data, offsets in slices(batches):
            hashes, _, _, first = word_hashes(data, offsets, WORD_BYTES)
            tokens = scanner.tokens(hashes)
            ids, out = rows.column(0).to_pylist(), []
            for i, doc in enumerate(ids):
                t = tokens[first[i] : first[i + 1]]
                places = scanner.base(t)
                at = np.concatenate([p for p, _ in places])
                base = {label for p, label in places if len(p)}
                spans = scanner.covered(t)
                own = {name.partition(":")[0] for name, share, *_ in spans if share >= cover}
                score = 1.0 if base else max((share for _, share, *_ in spans), default=0.0)
                out.append((doc, len(t), len(at), int(at.min()) if len(at) else None, int(at.max()) if len(at) else None, ",".join(sorted(base)), ",".join(sorted(base | own)), score, [dict(zip(("template", "coverage", "start", "end"), x, strict=True)) for x in spans if x[1] >= cover]))
            yield pa.RecordBatch.from_arrays([pa.array(list(c), f.type) for c, f in zip(zip(*out), schema, strict=True)], schema=schema)

    d = need(docs, "doc_id", "text").select(F.col("doc_id").cast("long").alias("doc_id"), F.col("text").cast("string").alias("text"))
    return d.mapInArrow(run, "doc_id long, n_words long, n_base long, first_word long, last_word long, base_labels string, labels string, score double, spans array<struct<template:string,coverage:double,start:long,end:long>>")
