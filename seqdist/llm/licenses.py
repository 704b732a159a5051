"""Licence scan: matching statistics of a text against a generalised suffix automaton of licence templates.

The automaton accepts every token sequence that occurs in a template.  A text is streamed through it: after each word the
state is that of the longest suffix of the text so far that occurs in some template, and its length is the matching
statistic.  Matches of MIN_MATCH words or more that cannot be extended are chained, per template, in text and template
order over small gaps; a template of which LEAST_COVERED is covered gives its label.
"""

from __future__ import annotations

import re

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from .shared import map_batches, read
from .words import MARKS, slices, sums, words

#: The phrases of the base rule and their labels.
PHRASES = {"under the mit license": "mit", "apache license version 2": "apache-2", "cc by nc": "cc-by-nc"}
#: Texts and notices of public licences, label and text.  What two licences share word for word stands once,
#: under the label that holds for both.
TEMPLATES = [
    ("mit", "Released under the MIT License"),
    ("mit", """Permission is hereby granted, free of charge, to any person obtaining a copy of this software and associated documentation
files (the "Software"), to deal in the Software without restriction"""),
    ("mit", """Permission is hereby granted, free of charge, to any person obtaining a copy of this software and associated documentation
files (the "Software"), to deal in the Software without restriction, including without limitation the rights to use, copy,
modify, merge, publish, distribute, sublicense, and/or sell copies of the Software, and to permit persons to whom the Software
is furnished to do so, subject to the following conditions:

The above copyright notice and this permission notice shall be included in all copies or substantial portions of the Software."""),
    ("as-is", """The Software is provided "as is", without warranty of any kind, express or implied, including but not limited to the
warranties of merchantability, fitness for a particular purpose and noninfringement. In no event shall the authors or copyright
holders be liable for any claim, damages or other liability, whether in an action of contract, tort or otherwise, arising from,
out of or in connection with the Software or the use or other dealings in the Software."""),
    ("apache-2", "Licensed under the Apache License, Version 2"),
    ("apache-2", """Licensed under the Apache License, Version 2.0 (the "License"); you may not use this file except in compliance with the
License. You may obtain a copy of the License at

http://www.apache.org/licenses/LICENSE-2.0

Unless required by applicable law or agreed to in writing, software distributed under the License is distributed on an "AS IS"
BASIS, WITHOUT WARRANTIES OR CONDITIONS OF ANY KIND, either express or implied. See the License for the specific language
governing permissions and limitations under the License."""),
    ("bsd", """Redistribution and use in source and binary forms, with or without modification, are permitted provided that the following
conditions are met:

1. Redistributions of source code must retain the above copyright notice, this list of conditions and the following disclaimer.

2. Redistributions in binary form must reproduce the above copyright notice, this list of conditions and the following
disclaimer in the documentation and/or other materials provided with the distribution."""),
    ("bsd-3", """Neither the name of the copyright holder nor the names of its contributors may be used to endorse or promote products
derived from this software without specific prior written permission."""),
    ("bsd", """THIS SOFTWARE IS PROVIDED BY THE COPYRIGHT HOLDERS AND CONTRIBUTORS "AS IS" AND ANY EXPRESS OR IMPLIED WARRANTIES, INCLUDING,
BUT NOT LIMITED TO, THE IMPLIED WARRANTIES OF MERCHANTABILITY AND FITNESS FOR A PARTICULAR PURPOSE ARE DISCLAIMED. IN NO EVENT
SHALL THE COPYRIGHT HOLDER OR CONTRIBUTORS BE LIABLE FOR ANY DIRECT, INDIRECT, INCIDENTAL, SPECIAL, EXEMPLARY, OR CONSEQUENTIAL
DAMAGES (INCLUDING, BUT NOT LIMITED TO, PROCUREMENT OF SUBSTITUTE GOODS OR SERVICES; LOSS OF USE, DATA, OR PROFITS; OR BUSINESS
INTERRUPTION) HOWEVER CAUSED AND ON ANY THEORY OF LIABILITY, WHETHER IN CONTRACT, STRICT LIABILITY, OR TORT (INCLUDING
NEGLIGENCE OR OTHERWISE) ARISING IN ANY WAY OUT OF THE USE OF THIS SOFTWARE, EVEN IF ADVISED OF THE POSSIBILITY OF SUCH DAMAGE."""),
    ("isc", """Permission to use, copy, modify, and/or distribute this software for any purpose with or without fee is hereby granted,
provided that the above copyright notice and this permission notice appear in all copies."""),
    ("zlib", """This software is provided 'as-is', without any express or implied warranty. In no event will the authors be held liable for
any damages arising from the use of this software.

Permission is granted to anyone to use this software for any purpose, including commercial applications, and to alter it and
redistribute it freely, subject to the following restrictions:"""),
    ("boost", """Permission is hereby granted, free of charge, to any person or organization obtaining a copy of the software and
accompanying documentation covered by this license (the "Software") to use, reproduce, display, distribute, execute, and
transmit the Software, and to prepare derivative works of the Software"""),
    ("unlicense", """This is free and unencumbered software released into the public domain.

Anyone is free to copy, modify, publish, use, compile, sell, or distribute this software, either in source code form or as a
compiled binary, for any purpose, commercial or non-commercial, and by any means."""),
    ("gpl-3", "This work is licensed under the GNU General Public License version 3"),
    ("gpl", """This program is free software; you can redistribute it and/or modify it under the terms of the GNU General Public License as
published by the Free Software Foundation"""),
    ("gpl", """This program is distributed in the hope that it will be useful, but WITHOUT ANY WARRANTY; without even the implied warranty
of MERCHANTABILITY or FITNESS FOR A PARTICULAR PURPOSE. See the GNU General Public License for more details."""),
    ("gpl-2", "either version 2 of the License, or (at your option) any later version"),
    ("gpl-3", "either version 3 of the License, or (at your option) any later version"),
    ("lgpl", """This library is free software; you can redistribute it and/or modify it under the terms of the GNU Lesser General Public
License as published by the Free Software Foundation"""),
    ("agpl", """This program is free software: you can redistribute it and/or modify it under the terms of the GNU Affero General Public
License as published by the Free Software Foundation"""),
    ("mpl-2", """This Source Code Form is subject to the terms of the Mozilla Public License, v. 2.0. If a copy of the MPL was not
distributed with this file, You can obtain one at http://mozilla.org/MPL/2.0/."""),
    ("epl-2", """This program and the accompanying materials are made available under the terms of the Eclipse Public License 2.0 which is
available at https://www.eclipse.org/legal/epl-2.0/"""),
    ("cc0", "To the extent possible under law, the author(s) have dedicated all copyright and related and neighboring rights to this software to the public domain worldwide."),
    ("cc-by-nc", "Licensed under CC BY-NC 4"),
    ("cc-by", "This work is licensed under a Creative Commons Attribution 4.0 International License"),
    ("cc-by-sa", "This work is licensed under a Creative Commons Attribution-ShareAlike 4.0 International License"),
    ("cc-by-nc", "This work is licensed under a Creative Commons Attribution-NonCommercial 4.0 International License"),
]
MIN_MATCH = 5
MAX_GAP = 3
LEAST_COVERED = 0.8


def template_words(text: str) -> list[str]:
    """Words as in the texts: runs of digits, ASCII letters (lower-cased) and what lies beyond ASCII."""
    return re.findall(r"[^\x00-\x2F\x3A-\x60\x7B-\x7F]+", "".join(chr(ord(c) + 32) if "A" <= c <= "Z" else c for c in text))


class SuffixAutomaton:
    """Of several token sequences, built online; each state knows where its longest string ends in the templates."""

    def __init__(self, sequences: list[list[int]]):
        self.next: list[dict[int, int]] = [{}]
        self.link, self.length = [-1], [0]
        ends: list[list[tuple[int, int]]] = [[]]
        for which, tokens in enumerate(sequences):
            last = 0
            for position, token in enumerate(tokens):
                last = self._extend(last, token, ends)
                ends[last].append((which, position))
        self.ends = ends
        for state in sorted(range(1, len(self.link)), key=lambda s: -self.length[s]):  # a suffix ends wherever the whole does
            ends[self.link[state]] = sorted({*ends[self.link[state]], *ends[state]}) if self.link[state] else []

    def _extend(self, last: int, token: int, ends: list) -> int:
        known = self.next[last].get(token)
        if known is not None and self.length[known] == self.length[last] + 1:
            return known
        if known is not None:
            return self._clone(last, token, known, ends)
        state = self._new(self.length[last] + 1, {}, ends)
        at = last
        while at >= 0 and token not in self.next[at]:
            self.next[at][token] = state
            at = self.link[at]
        if at < 0:
            self.link[state] = 0
        else:
            to = self.next[at][token]
            self.link[state] = to if self.length[to] == self.length[at] + 1 else self._clone(at, token, to, ends)
        return state

    def _new(self, length: int, edges: dict[int, int], ends: list) -> int:
        self.next.append(edges)
        self.link.append(0)
        self.length.append(length)
        ends.append([])
        return len(self.link) - 1

    def _clone(self, at: int, token: int, of: int, ends: list) -> int:
        copy = self._new(self.length[at] + 1, dict(self.next[of]), ends)
        self.link[copy], self.link[of] = self.link[of], copy
        while at >= 0 and self.next[at].get(token) == of:
            self.next[at][token] = copy
            at = self.link[at]
        return copy

    def stream(self, tokens: list[int]) -> list[tuple[int, int]]:
        """(length, state) after each token: the matching statistics."""
        out, state, length = [], 0, 0
        for token in tokens:
            while state and token not in self.next[state]:
                state = self.link[state]
                length = self.length[state]
            if token in self.next[state]:
                state, length = self.next[state][token], length + 1
            else:
                length = 0
            out.append((length, state))
        return out


class Scanner:
    """Templates and phrases, compiled once a worker."""

    def __init__(self, templates: list[tuple[str, str]], phrases: dict[str, str], min_match: int, max_gap: int, least_covered: float):
        self.templates, self.min_match, self.max_gap, self.least_covered = templates, min_match, max_gap, least_covered
        parts = [template_words(t) for _, t in templates]
        vocabulary = sorted({w for ws in [*parts, *map(template_words, phrases)] for w in ws})
        hashes = words(pa.array(vocabulary), MARKS, lower=True).hash
        self.order = np.argsort(hashes)
        self.hashes = hashes[self.order]
        number = {w: i for i, w in enumerate(vocabulary)}
        self.sizes = [len(ws) for ws in parts]
        self.automaton = SuffixAutomaton([[number[w] for w in ws] for ws in parts])
        self.phrases = [([number[w] for w in template_words(p)], label) for p, label in phrases.items()]

    def numbers(self, hashes: np.ndarray) -> np.ndarray:
        """Number of each word in the vocabulary, -1 for the others."""
        at = np.minimum(np.searchsorted(self.hashes, hashes), len(self.hashes) - 1)
        return np.where(self.hashes[at] == hashes, self.order[at], -1)

    def matches(self, ids: np.ndarray) -> list[tuple[int, int, int, int]]:
        """(template, start in text, start in template, words) of all matches of min_match words that end or cannot go on."""
        out = []
        inside = np.concatenate([[0], (ids >= 0).astype(np.int8), [0]])
        edges = np.flatnonzero(np.diff(inside))
        for a, b in zip(edges[::2].tolist(), edges[1::2].tolist()):
            if b - a < self.min_match:
                continue
            found = self.automaton.stream(ids[a:b].tolist())
            for i, (length, state) in enumerate(found):
                if length >= self.min_match and (i + 1 == len(found) or found[i + 1][0] <= length):
                    out += [(which, a + i + 1 - length, end + 1 - length, length) for which, end in self.automaton.ends[state]]
        return out

    def spans(self, ids: np.ndarray) -> list[tuple[int, int, int, float]]:
        """(template, first word, word after the last, covered share) of the best chain of each template that is met.

        Left and right of a chain that covers enough, the best of the other matches follow, as long as they cover enough too.
        """
        by: dict[int, list[tuple[int, int, int]]] = {}
        for which, at, inner, length in self.matches(ids):
            by.setdefault(which, []).append((at, inner, length))
        out = []
        for which, found in sorted(by.items()):
            found.sort()
            size = self.sizes[which]
            covered, start, end = self.best_chain(found, size)
            out.append((which, start, end, covered / size))
            parts = [(found, start, end)] if covered >= self.least_covered * size else []
            while parts:
                whole, start, end = parts.pop()
                for part in ([x for x in whole if x[0] + x[2] <= start], [x for x in whole if x[0] >= end]):
                    if sum(x[2] for x in part) >= self.least_covered * size:
                        covered, a, b = self.best_chain(part, size)
                        if covered >= self.least_covered * size:
                            out.append((which, a, b, covered / size))
                            parts.append((part, a, b))
        return sorted(out)

    def best_chain(self, found: list[tuple[int, int, int]], size: int) -> tuple[int, int, int]:
        """(words covered, first word, word after the last) of the best chain of sorted matches (at, inner, length)."""
        best: list[tuple[int, int]] = []  # words covered by the best chain that ends with this match, its start
        for j, (at, inner, length) in enumerate(found):
            own = (length, at)
            for i in range(j - 1, -1, -1):
                a, b, n = found[i]
                if at - (a + n) > self.max_gap + size:
                    break
                if 0 <= at - (a + n) <= self.max_gap and 0 <= inner - (b + n) <= self.max_gap:
                    own = max(own, (best[i][0] + length, best[i][1]), key=lambda x: (x[0], -x[1]))
            best.append(own)
        covered, j = max((c, -j) for j, (c, _) in enumerate(best))
        end = found[-j]
        return covered, best[-j][1], end[0] + end[2]

    def scan(self, hashes: np.ndarray, first: np.ndarray) -> dict:
        ids, n = self.numbers(hashes), len(first) - 1
        text = np.repeat(np.arange(n), np.diff(first))
        n_base, lo, hi = np.zeros(n, dtype=np.int64), np.full(n, np.iinfo(np.int64).max), np.full(n, -1)
        base: list[set[str]] = [set() for _ in range(n)]
        for phrase, label in self.phrases:
            k = len(phrase)
            hit = np.ones(max(0, len(ids) - k + 1), dtype=bool)
            for j, token in enumerate(phrase):
                hit &= ids[j : len(ids) - k + 1 + j] == token
            at = np.flatnonzero(hit)
            at = at[text[at] == text[at + k - 1]] if len(at) else at
            np.add.at(n_base, text[at], 1)
            np.minimum.at(lo, text[at], at - first[text[at]])
            np.maximum.at(hi, text[at], at - first[text[at]])
            for i in set(text[at].tolist()):
                base[i].add(label)
        score, labels, spans = np.where(n_base > 0, 1.0, 0.0), [set(x) for x in base], [[] for _ in range(n)]
        for i in np.flatnonzero(sums(ids >= 0, first) >= self.min_match).tolist():
            for which, a, b, covered in self.spans(ids[first[i] : first[i + 1]]):
                score[i] = max(score[i], covered)
                if covered >= self.least_covered:
                    labels[i].add(self.templates[which][0])
                    spans[i].append((self.templates[which][0], a, b))
        return {
            "n_words": np.diff(first), "n_base": n_base, "first_word": [int(x) if c else None for x, c in zip(lo, n_base)], "last_word": [int(x) if c else None for x, c in zip(hi, n_base)],
            "base_labels": [",".join(sorted(x)) for x in base], "labels": [",".join(sorted(x)) for x in labels], "score": np.round(np.minimum(score, 1.0), 6),
            "spans": [[{"label": a, "first": b, "end": c} for a, b, c in x] for x in spans],
        }


_scanners: dict[str, Scanner] = {}


def scan(docs: DataFrame, *, id_col: str = "doc_id", text_col: str = "text", templates: list[tuple[str, str]] = TEMPLATES, phrases: dict[str, str] = PHRASES, min_match: int = MIN_MATCH, max_gap: int = MAX_GAP, least_covered: float = LEAST_COVERED) -> DataFrame:
    """n_words, base places, labels, score (largest covered share; 1 if a base phrase stands there) and spans of every row.

    Null and empty texts have no words, labels or spans.  Nothing is shuffled; rows are answered one by one.
    """
    key = repr((templates, phrases, min_match, max_gap, least_covered))

    def run(batch: pa.RecordBatch):
        if key not in _scanners:
            _scanners[key] = Scanner(templates, phrases, min_match, max_gap, least_covered)
        for a, b in slices(batch.column(1)):
            w = words(batch.column(1).slice(a, b - a), MARKS, lower=True)
            yield {"doc_id": batch.column(0).slice(a, b - a)} | _scanners[key].scan(w.hash, w.first)

    schema = "doc_id long, n_words long, n_base long, first_word long, last_word long, base_labels string, labels string, score double, spans array<struct<label:string,first:long,end:long>>"
    return map_batches(docs.select(F.col(id_col).cast("long"), F.col(text_col).cast("string")), run, schema)


def op9_license_scan(spark: SparkSession, sf_dir: str) -> DataFrame:
    return scan(read(spark, sf_dir, "documents")).drop("spans")
