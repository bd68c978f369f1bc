"""Licence notices in texts, by patience alignment with templates.

A text is cut into regions around the words that a template uses, and a region
into windows where a notice may stand; a window is aligned with the template by
anchoring on words that occur once in either, keeping the longest increasing run
of anchors, and aligning the gaps between them in the same way.  Coverage is the
share of the template's words that are aligned.  Regions and windows whose words
could not reach the wanted coverage in any order are left out before alignment,
which cannot lose a match.
"""

from __future__ import annotations

from bisect import bisect_left
from collections import Counter
from collections.abc import Iterator

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from .bytetext import LOWER, PLAIN_WORD, HashIndex, raw, slices, split
from .shared import small_batches

#: Least share of a template's words for a match.
COVERAGE = 0.8
#: Words without a word of the template after which a region ends.
GAP = 12

# Licence names and the words of their notices.
TEMPLATES: dict[str, str] = {
    "Apache-2.0 notice": "Licensed under the Apache License, Version 2.0.",
    "Apache-2.0 header": (
        'Licensed under the Apache License, Version 2.0 (the "License"); you may not use this file except in compliance with the License. '
        "You may obtain a copy of the License at http://www.apache.org/licenses/LICENSE-2.0. Unless required by applicable law or agreed to in writing, "
        'software distributed under the License is distributed on an "AS IS" BASIS, WITHOUT WARRANTIES OR CONDITIONS OF ANY KIND, either express or implied. '
        "See the License for the specific language governing permissions and limitations under the License."
    ),
    "CC-BY-NC-4.0 notice": "Licensed under CC BY-NC 4.0.",
    "GPL-3.0 notice": "This work is licensed under the GNU General Public License, version 3.",
    "GPL-3.0 header": (
        "This program is free software: you can redistribute it and/or modify it under the terms of the GNU General Public License as published by "
        "the Free Software Foundation, either version 3 of the License, or (at your option) any later version. This program is distributed in the hope "
        "that it will be useful, but WITHOUT ANY WARRANTY; without even the implied warranty of MERCHANTABILITY or FITNESS FOR A PARTICULAR PURPOSE. "
        "See the GNU General Public License for more details."
    ),
    "ISC": (
        "Permission to use, copy, modify, and/or distribute this software for any purpose with or without fee is hereby granted, provided that the above "
        "copyright notice and this permission notice appear in all copies."
    ),
    "MIT notice": "Released under the MIT License.",
    "MIT": (
        'Permission is hereby granted, free of charge, to any person obtaining a copy of this software and associated documentation files (the "Software"), '
        "to deal in the Software without restriction, including without limitation the rights to use, copy, modify, merge, publish, distribute, sublicense, "
        "and/or sell copies of the Software, and to permit persons to whom the Software is furnished to do so, subject to the following conditions: The above "
        "copyright notice and this permission notice shall be included in all copies or substantial portions of the Software."
    ),
    "MPL-2.0 notice": (
        "This Source Code Form is subject to the terms of the Mozilla Public License, v. 2.0. If a copy of the MPL was not distributed with this file, "
        "You can obtain one at http://mozilla.org/MPL/2.0/."
    ),
}


def increasing_run(values: list[int]) -> list[int]:
    """Places of a longest strictly increasing subsequence."""
    tails: list[int] = []
    places: list[int] = []
    back = [-1] * len(values)
    for i, v in enumerate(values):
        k = bisect_left(tails, v)
        if k == len(tails):
            tails.append(v)
            places.append(i)
        else:
            tails[k], places[k] = v, i
        back[i] = places[k - 1] if k else -1
    out, i = [], places[-1] if places else -1
    while i >= 0:
        out.append(i)
        i = back[i]
    return out[::-1]


def patience(text: list[int], template: list[int]) -> list[tuple[int, int]]:
    """Aligned places (text, template), in order; the work list stands for the recursion."""
    out: list[tuple[int, int]] = []
    todo = [(0, len(text), 0, len(template))]
    while todo:
        a, b, c, d = todo.pop()
        # equal words at both ends need no anchor
        while a < b and c < d and text[a] == template[c]:
            out.append((a, c))
            a, c = a + 1, c + 1
        while a < b and c < d and text[b - 1] == template[d - 1]:
            b, d = b - 1, d - 1
            out.append((b, d))
        if a == b or c == d:
            continue
        here, there = Counter(text[a:b]), Counter(template[c:d])
        where = {w: j for j, w in enumerate(template[c:d], c) if there[w] == 1 and here.get(w) == 1}
        anchors = [(i, where[w]) for i, w in enumerate(text[a:b], a) if w in where]
        run = [anchors[k] for k in increasing_run([j for _, j in anchors])]
        if not run:
            continue
        out += run
        edges = [(a - 1, c - 1), *run, (b, d)]
        todo += [(i + 1, k, j + 1, m) for (i, j), (k, m) in zip(edges, edges[1:], strict=False)]
    return sorted(out)


class Templates:
    """Templates as word codes, with the words that lead to each."""

    def __init__(self, templates: dict[str, str]):
        self.names = sorted(templates)
        body, offsets = raw(pa.array([templates[n] for n in self.names], pa.large_string()))
        low = LOWER[body]
        w = split(low, offsets, PLAIN_WORD)
        vocabulary = np.unique(w.hash)
        self.index = HashIndex(vocabulary)
        codes = np.searchsorted(vocabulary, w.hash)
        self.words = [codes[w.first[i] : w.first[i + 1]].tolist() for i in range(len(self.names))]
        self.counts = [Counter(x) for x in self.words]
        # short function words occur in all prose: they do not open a region
        telling = np.zeros(len(vocabulary) + 1, dtype=bool)
        telling[codes[(w.stop - w.start) >= 3]] = True
        self.uses = np.zeros((len(self.names), len(vocabulary) + 1), dtype=bool)
        for k, x in enumerate(self.words):
            self.uses[k, x] = True
        self.leads = self.uses & telling


def _regions(hits: np.ndarray, text: np.ndarray, gap: int) -> list[tuple[int, int]]:
    if not len(hits):
        return []
    cut = np.flatnonzero((np.diff(hits) > gap) | (text[hits[1:]] != text[hits[:-1]])) + 1
    return [(int(p[0]), int(p[-1]) + 1) for p in np.split(hits, cut)]


def _scan(templates: dict[str, str], coverage: float, gap: int):
    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        t = Templates(templates)
        for big in batches:
            for b in slices(big, "text"):
                w = split(*_lowered(b.column("text")), PLAIN_WORD)
                code = t.index.find(w.hash)
                found: list[list[dict]] = [[] for _ in range(b.num_rows)]
                code_or_none = np.where(code >= 0, code, t.uses.shape[1] - 1)
                for k, name in enumerate(t.names):
                    words, counts = t.words[k], t.counts[k]
                    need = max(1, int(np.ceil(coverage * len(words))))
                    for first, stop in _regions(np.flatnonzero(t.leads[k][code_or_none]), w.text, gap):
                        i = int(w.text[first])
                        first, stop = max(int(w.first[i]), first - gap), min(int(w.first[i + 1]), stop + gap)
                        inside = code[first:stop].tolist()
                        if _reach(inside, counts) < need:
                            continue
                        at = first - int(w.first[i])
                        for lo, hi, aligned in notices(inside, words, need):
                            found[i].append({"license": name, "coverage": aligned / len(words), "first": at + lo, "stop": at + hi})
                cols = [b.column(n) for n in b.schema.names if n != "matches"]
                names = [n for n in b.schema.names if n != "matches"]
                kind = pa.list_(pa.struct([("license", pa.string()), ("coverage", pa.float64()), ("first", pa.int64()), ("stop", pa.int64())]))
                rows = [sorted(x, key=lambda m: (m["first"], m["stop"], m["license"])) for x in found]
                yield pa.RecordBatch.from_arrays([*cols, pa.array(np.diff(w.first), pa.int64()), pa.array(rows, kind)], [*names, "n_words", "matches"])

    return run


def _lowered(arr: pa.Array) -> tuple[np.ndarray, np.ndarray]:
    body, offsets = raw(arr)
    return LOWER[body], offsets


def _reach(inside: list[int], counts: Counter) -> int:
    """How many words of the template could be aligned if order did not matter."""
    return sum(min(n, counts[c]) for c, n in Counter(inside).items() if c in counts)


def notices(inside: list[int], words: list[int], need: int) -> list[tuple[int, int, int]]:
    """Word ranges of a region that align with at least ``need`` words of a template, and how many: none overlaps another.

    Of any ``len(words) - need + 1`` words of the template a match holds one in its place; the ones that are rarest in
    the region say where windows may begin. A window is as long as the template, and as long again on both sides where
    words were put in or left out; narrow windows come first, so that a notice that repeats is found each time.
    """
    m, n = len(words), len(inside)
    counts = Counter(words)
    places: dict[int, list[int]] = {}
    for i, c in enumerate(inside):
        if c in counts:
            places.setdefault(c, []).append(i)
    rare = sorted(range(m), key=lambda j: (len(places.get(words[j], ())), j))[: m - need + 1]
    starts = sorted({i - j for j in rare for i in places.get(words[j], ())})
    found: dict[tuple[int, int], int] = {}
    for slack in sorted({0, 1 + m // 8, m}):
        seen = set()
        for s in starts:
            lo, hi = max(0, s - slack), min(n, s + m + slack)
            if (lo, hi) in seen or any(a <= s + m // 2 < z for a, z in found) or _reach(inside[lo:hi], counts) < need:
                continue
            seen.add((lo, hi))
            pairs = patience(inside[lo:hi], words)
            if len(pairs) >= need:
                at = (lo + pairs[0][0], lo + pairs[-1][0] + 1)
                found[at] = max(found.get(at, 0), len(pairs))
    out: list[tuple[int, int, int]] = []
    for (a, z), k in sorted(found.items(), key=lambda x: (-x[1], x[0][1] - x[0][0], x[0])):
        if all(z <= x or y <= a for x, y, _ in out):
            out.append((a, z, k))
    return sorted(out)


def license_matches(docs: DataFrame, templates: dict[str, str] | None = None, coverage: float = COVERAGE, gap: int = GAP) -> DataFrame:
    """``docs`` with ``n_words`` and ``matches`` (license, coverage, word range [first, stop) of each match, in order).

    Words are runs of ASCII letters and digits and non-ASCII characters, A-Z
    lower-cased. A null text has no words and no matches; an empty table gives
    an empty result; a notice that repeats is reported each time, rows that
    repeat are scanned alike. Texts of any length are scanned whole, some
    megabytes at a time. Of overlapping matches of one template that with more
    aligned words is reported, then the shorter, then the first. A region ends
    after ``gap`` words without a telling word of the template. Columns of
    ``docs`` named n_words or matches are replaced; its other columns stay.
    """
    small_batches(docs.sparkSession)
    docs = docs.drop("n_words", "matches").withColumn("text", F.col("text").cast("string"))
    kind = "array<struct<license: string, coverage: double, first: bigint, stop: bigint>>"
    schema = docs.withColumns({"n_words": F.lit(0).cast("long"), "matches": F.lit(None).cast(kind)}).schema
    return docs.mapInArrow(_scan(templates or TEMPLATES, coverage, gap), schema)


def license_report(docs: DataFrame) -> DataFrame:
    """``doc_id, n_words, n_matches, licenses, best_coverage`` per row of ``docs``; licenses are distinct names, comma-joined."""
    found = license_matches(docs.select("doc_id", "text"))
    names = F.array_join(F.array_sort(F.array_distinct(F.transform("matches", lambda m: m["license"]))), ",")
    best = F.array_max(F.transform("matches", lambda m: m["coverage"]))
    return found.select("doc_id", "n_words", F.size("matches").cast("long").alias("n_matches"), names.alias("licenses"), F.round(F.coalesce(best, F.lit(0.0)), 6).alias("best_coverage"))
