"""Licence scans with a generalised suffix automaton of licence tokens.

The automaton holds every token substring of all templates. Each file is
streamed through it, which gives the matching statistics: at every word the
length of the longest match that ends there. Matches that cannot be extended
are kept from `min_match` words on, at each of their places in a template, and
chained for each template: the next match begins and ends later in both file and
template, after at most `max_gap` other words in either, and words that two
matches share count once. A chain that covers enough of its template is a
finding with a span of the file; of findings that overlap the one that covers
more stays.

Only places where three consecutive words are a trigram of some template can
lie in a match of three words, so the automaton runs over the stretches around
such places; all others have matching statistics below three.

A file with a base phrase scores 1, else the largest cover of its findings.

Cases: a null text counts as empty (no words, labels '' and score 0); ties
between chains go to the earlier start; repeated rows are scanned each on its
own; an empty table gives no rows; other columns are ignored.
"""

from __future__ import annotations

import bisect
from collections.abc import Iterator

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame, SparkSession

from nnfactor.llm.durable import load
from nnfactor.llm.text_arrays import LOWER, NOT_ALNUM, hash_of, slices, spread, text_buffer, word_hashes, word_spans

#: Phrases that always count, with their labels.
BASE = {"cc by": "cc-by", "general public license": "gpl", "all rights reserved": "reserved"}

#: Well-known notices and texts of public licences, by label.
TEMPLATES = {
    "cc-by": ["licensed under cc by 4.0", "this work is licensed under a creative commons attribution 4.0 international license"],
    "cc-by-sa": ["licensed under cc by-sa 4.0", "this work is licensed under a creative commons attribution-sharealike 4.0 international license"],
    "cc-by-nc": ["licensed under cc by-nc 4.0", "this work is licensed under a creative commons attribution-noncommercial 4.0 international license"],
    "cc0": ["to the extent possible under law the author has waived all copyright and related or neighboring rights to this work"],
    "mit": [
        "released under the mit license",
        """permission is hereby granted, free of charge, to any person obtaining a copy of this software and associated documentation files (the "software"),
        to deal in the software without restriction, including without limitation the rights to use, copy, modify, merge, publish, distribute, sublicense, and/or sell
        copies of the software, and to permit persons to whom the software is furnished to do so, subject to the following conditions""",
        """the above copyright notice and this permission notice shall be included in all copies or substantial portions of the software.
        the software is provided "as is", without warranty of any kind, express or implied, including but not limited to the warranties of merchantability,
        fitness for a particular purpose and noninfringement. in no event shall the authors or copyright holders be liable for any claim, damages or other liability,
        whether in an action of contract, tort or otherwise, arising from, out of or in connection with the software or the use or other dealings in the software""",
    ],
    "apache-2.0": [
        "licensed under the apache license, version 2.0",
        """licensed under the apache license, version 2.0 (the "license"); you may not use this file except in compliance with the license.
        you may obtain a copy of the license at http://www.apache.org/licenses/license-2.0 unless required by applicable law or agreed to in writing,
        software distributed under the license is distributed on an "as is" basis, without warranties or conditions of any kind, either express or implied.
        see the license for the specific language governing permissions and limitations under the license""",
    ],
    "gpl-3": ["this work is licensed under the gnu general public license, version 3"],
    "gpl": [
        """this program is free software: you can redistribute it and/or modify it under the terms of the gnu general public license as published by
        the free software foundation, either version 3 of the license, or (at your option) any later version""",
        """this program is distributed in the hope that it will be useful, but without any warranty; without even the implied warranty of
        merchantability or fitness for a particular purpose. see the gnu general public license for more details""",
    ],
    "bsd": [
        """redistribution and use in source and binary forms, with or without modification, are permitted provided that the following conditions are met:
        redistributions of source code must retain the above copyright notice, this list of conditions and the following disclaimer.
        redistributions in binary form must reproduce the above copyright notice, this list of conditions and the following disclaimer in the documentation
        and/or other materials provided with the distribution""",
        """this software is provided by the copyright holders and contributors "as is" and any express or implied warranties, including, but not limited to,
        the implied warranties of merchantability and fitness for a particular purpose are disclaimed""",
    ],
    "isc": [
        """permission to use, copy, modify, and/or distribute this software for any purpose with or without fee is hereby granted,
        provided that the above copyright notice and this permission notice appear in all copies""",
    ],
    "zlib": [
        """this software is provided 'as-is', without any express or implied warranty. in no event will the authors be held liable for any damages
        arising from the use of this software. permission is granted to anyone to use this software for any purpose, including commercial applications,
        and to alter it and redistribute it freely, subject to the following restrictions""",
    ],
    "unlicense": [
        """this is free and unencumbered software released into the public domain. anyone is free to copy, modify, publish, use, compile, sell, or distribute
        this software, either in source code form or as a compiled binary, for any purpose, commercial or non-commercial, and by any means""",
    ],
    "mpl-2.0": [
        """this source code form is subject to the terms of the mozilla public license, v. 2.0. if a copy of the mpl was not distributed with this file,
        you can obtain one at http://mozilla.org/mpl/2.0/""",
    ],
    "reserved": ["all rights reserved"],
}

MIN_MATCH, MIN_COVER, MAX_GAP = 3, 0.8, 8

SPANS = "array<struct<label:string,first:long,last:long,cover:double>>"
SCHEMA = f"doc_id long, n_words long, n_base long, first_word long, last_word long, base_labels string, labels string, score double, spans {SPANS}"
_SPAN_TYPE = pa.list_(pa.struct([("label", pa.string()), ("first", pa.int64()), ("last", pa.int64()), ("cover", pa.float64())]))


def tokens(text: str) -> list[bytes]:
    buf = LOWER[np.frombuffer(text.encode(), np.uint8)] if text else np.zeros(0, np.uint8)
    starts, ends, _ = word_spans(buf, np.array([0, len(buf)]), NOT_ALNUM)
    return [buf[a:b].tobytes() for a, b in zip(starts, ends, strict=True)]


class SuffixAutomaton:
    """Generalised suffix automaton over several sequences of token numbers.

    where[state] maps a sequence to the ends of all the state's occurrences in it.
    """

    def __init__(self, sequences: list[list[int]]):
        self.next, self.link, self.length, self.where = [{}], [-1], [0], [{}]
        for k, sequence in enumerate(sequences):
            last = 0
            for at, token in enumerate(sequence):
                last = self._extend(last, token)
                self.where[last].setdefault(k, set()).add(at)
        for state in sorted(range(1, len(self.next)), key=lambda s: -self.length[s]):
            for k, ends in self.where[state].items():
                self.where[self.link[state]].setdefault(k, set()).update(ends)

    def _new(self, length: int, edges: dict[int, int]) -> int:
        self.next.append(edges)
        self.link.append(0)
        self.length.append(length)
        self.where.append({})
        return len(self.next) - 1

    def _split(self, parent: int, token: int, child: int) -> int:
        clone = self._new(self.length[parent] + 1, dict(self.next[child]))
        self.link[clone], self.link[child] = self.link[child], clone
        while parent >= 0 and self.next[parent].get(token) == child:
            self.next[parent][token] = clone
            parent = self.link[parent]
        return clone

    def _extend(self, last: int, token: int) -> int:
        if (known := self.next[last].get(token)) is not None:
            return known if self.length[known] == self.length[last] + 1 else self._split(last, token, known)
        state, p = self._new(self.length[last] + 1, {}), last
        while p >= 0 and token not in self.next[p]:
            self.next[p][token] = state
            p = self.link[p]
        if p >= 0:
            child = self.next[p][token]
            self.link[state] = child if self.length[child] == self.length[p] + 1 else self._split(p, token, child)
        return state

    def statistics(self, stream) -> Iterator[tuple[int, int]]:
        """(state, length of the longest match that ends here) for each token."""
        state = length = 0
        for token in stream:
            while state and token not in self.next[state]:
                state = self.link[state]
                length = self.length[state]
            if token in self.next[state]:
                state, length = self.next[state][token], length + 1
            yield state, length


class Scanner:
    def __init__(self, templates: dict[str, list[str]], min_match: int, min_cover: float, max_gap: int):
        self.min_match, self.min_cover, self.max_gap = max(3, min_match), min_cover, max_gap
        self.label, sequences, words = [], [], {}
        for label, texts in templates.items():
            for text in texts:
                self.label.append(label)
                sequences.append([words.setdefault(t, len(words)) for t in tokens(text)])
        self.size = [len(s) for s in sequences]
        self.automaton = SuffixAutomaton(sequences)
        hashes = np.array([hash_of(w) for w in words], np.uint64)
        self.order = np.argsort(hashes)
        self.known = hashes[self.order]
        self.trigrams = np.unique(np.array([self._code(*s[i : i + 3]) for s in sequences for i in range(len(s) - 2)], np.int64))
        self.phrases = [([hash_of(t) for t in tokens(p)], label) for p, label in BASE.items()]

    @staticmethod
    def _code(a, b, c):
        return (a << 40) | (b << 20) | c

    def numbers(self, hashes: np.ndarray) -> np.ndarray:
        """Token numbers of words, -1 for words of no template."""
        at = np.minimum(np.searchsorted(self.known, hashes), len(self.known) - 1)
        return np.where(self.known[at] == hashes, self.order[at], -1)

    def matches(self, ids: np.ndarray) -> dict[int, list[tuple[int, int, int]]]:
        """For each template the matches (start, place in the template, length) that cannot be extended, by their ends."""
        seen = list(self.automaton.statistics(ids.tolist()))
        out: dict[int, list[tuple[int, int, int]]] = {}
        for i, (state, n) in enumerate(seen):
            if n >= self.min_match and (i + 1 == len(seen) or seen[i + 1][1] != n + 1):
                for k, ends in self.automaton.where[state].items():
                    out.setdefault(k, []).extend((i - n + 1, end - n + 1, n) for end in sorted(ends))
        return out

    def chains(self, found: list[tuple[int, int, int]]) -> list[tuple[int, int, int]]:
        """For each match the best chain that ends with it: words covered, start and end in the file."""
        best: list[tuple[int, int]] = []  # words covered, minus the start
        out, first = [], 0
        for i, (start, at, n) in enumerate(found):
            while found[first][0] + found[first][2] < start - self.max_gap:
                first += 1  # matches come by their ends, so all before end too far away
            top = (n, -start)
            for j in range(first, i):
                s, a, m = found[j]
                if s < start and a < at and s + m < start + n and a + m < at + n and at - a - m <= self.max_gap and start - s - m <= self.max_gap:
                    both = max(0, s + m - start, a + m - at)
                    if both < n:
                        top = max(top, (best[j][0] + n - both, best[j][1]))
            best.append(top)
            out.append((top[0], -top[1], start + n))
        return out

    def findings(self, ids: np.ndarray, first: int) -> list[dict]:
        """Covered template spans in one stretch of known words that begins at word `first`."""
        out = []
        for k, found in self.matches(ids).items():
            good = [c for c in self.chains(found) if c[0] >= self.min_cover * self.size[k]]
            taken: list[tuple[int, int]] = []
            for covered, begun, end in sorted(good, key=lambda c: (-c[0], c[1], c[2])):
                at = bisect.bisect(taken, (begun, end))
                if (at and taken[at - 1][1] > begun) or (at < len(taken) and taken[at][0] < end):
                    continue
                taken.insert(at, (begun, end))
                out.append({"label": self.label[k], "first": first + begun, "last": first + end - 1, "cover": min(1.0, covered / self.size[k])})
        return sorted(out, key=lambda s: (s["first"], s["label"]))

    def scan(self, text: pa.Array) -> list:
        buf, offsets = text_buffer(text)
        buf = LOWER[buf]
        starts, ends, before = word_spans(buf, offsets, NOT_ALNUM)
        h, rows, n_rows = word_hashes(buf, starts, ends), spread(np.diff(before)), len(offsets) - 1
        n = len(h)
        n_base, firsts, lasts = np.zeros(n_rows, np.int64), np.full(n_rows, np.iinfo(np.int64).max), np.full(n_rows, -1, np.int64)
        base_labels: list[set[str]] = [set() for _ in range(n_rows)]
        for phrase, label in self.phrases:
            here = np.flatnonzero(h[: max(0, n - len(phrase) + 1)] == phrase[0])
            for j, word in enumerate(phrase):
                here = here[h[here + j] == word]
            here = here[rows[here] == rows[here + len(phrase) - 1]] if len(here) else here
            row, place = rows[here], here - before[rows[here]]
            np.add.at(n_base, row, 1)
            np.minimum.at(firsts, row, place)
            np.maximum.at(lasts, row, place)
            for r in np.unique(row):
                base_labels[r].add(label)
        ids = self.numbers(h)
        known = ids >= 0
        spans: list[list[dict]] = [[] for _ in range(n_rows)]
        if n >= 3:
            here = np.flatnonzero(known[:-2] & known[1:-1] & known[2:] & (rows[:-2] == rows[2:]))
            here = here[np.isin(self._code(ids[here], ids[here + 1], ids[here + 2]), self.trigrams)]
            if len(here):
                cut = np.flatnonzero(~known)
                low = np.maximum(np.concatenate([[-1], cut])[np.searchsorted(cut, here)] + 1, before[rows[here]])
                high = np.minimum(np.concatenate([cut, [n]])[np.searchsorted(cut, here)], before[rows[here] + 1])
                for r in np.unique(rows[here]):
                    mine = rows[here] == r
                    stretches = sorted(set(zip(low[mine].tolist(), high[mine].tolist(), strict=True)))
                    joined: list[list[int]] = []
                    for a, b in stretches:
                        if joined and a - joined[-1][1] <= self.max_gap:
                            joined[-1][1] = b
                        else:
                            joined.append([a, b])
                    for a, b in joined:
                        spans[r] += self.findings(ids[a:b], a - int(before[r]))
        labels = [sorted(base | {s["label"] for s in found}) for base, found in zip(base_labels, spans, strict=True)]
        score = [max([1.0 if base else 0.0, *(s["cover"] for s in found)]) for base, found in zip(base_labels, spans, strict=True)]
        found = n_base > 0
        return [
            pa.array(np.diff(before), pa.int64()),
            pa.array(n_base, pa.int64()),
            pa.array(np.where(found, firsts, 0), pa.int64(), mask=~found),
            pa.array(np.where(found, lasts, 0), pa.int64(), mask=~found),
            pa.array([",".join(sorted(x)) for x in base_labels], pa.string()),
            pa.array([",".join(x) for x in labels], pa.string()),
            pa.array(score, pa.float64()),
            pa.array(spans, _SPAN_TYPE),
        ]


def scan_licenses(docs: DataFrame, templates: dict[str, list[str]] | None = None, min_match: int = MIN_MATCH, min_cover: float = MIN_COVER, max_gap: int = MAX_GAP) -> DataFrame:
    """Per row: word count, places and labels of the base phrases, labels with the automaton's, score and covered spans."""
    templates = templates or TEMPLATES
    names = ["doc_id", "n_words", "n_base", "first_word", "last_word", "base_labels", "labels", "score", "spans"]

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        scanner = Scanner(templates, min_match, min_cover, max_gap)
        for whole in batches:
            for batch in slices(whole):
                yield pa.RecordBatch.from_arrays([batch.column(0), *scanner.scan(batch.column(1))], names=names)

    return docs.selectExpr("cast(doc_id as long) doc_id", "text").mapInArrow(run, SCHEMA)


def op2_license_scan(spark: SparkSession, sf_dir: str) -> DataFrame:
    return scan_licenses(load(spark, sf_dir, "documents")).drop("spans")
