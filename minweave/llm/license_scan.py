"""License scans by patience alignment.

A template and a text are aligned on words unique to both: the longest increasing subsequence of such anchors splits both into
gaps, and each gap is aligned in the same way.  Equal words at the ends of a gap match as well.  The matches within the densest
stretch of the text give the coverage of the template.

Words of a template that stands twice in a text are not unique there.  So unless the whole text gives full coverage, stretches about a
template's length wide are aligned as well, around each place of the words that the text has least often; there are so many of
these words that a copy of enough coverage must hold one.  The best of all alignments counts.

Only words of the template can match, so the other words of a text are set aside first: gaps end at the template's words on either side,
whatever stood between them, and coverage can be higher than with the other words in place.  A template of which a text lacks so many words
that it cannot reach the threshold is skipped, which changes no result.

Defined results: null and empty texts match nothing; of several templates the one with most coverage is named, then the longer one,
then the earlier one; a template that occurs more than once is reported once.
"""

from __future__ import annotations

import re
from bisect import bisect_left
from collections import Counter
from collections.abc import Iterator
from itertools import chain
from math import ceil

import pyarrow as pa
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from minweave.llm.common import table, text_of

COVERAGE = 0.8

# License notices and the openings of license texts.
TEMPLATES = {
    "apache-2.0-reference": "Licensed under the Apache License, Version 2.0.",
    "mit-reference": "Released under the MIT License.",
    "gpl-3.0-reference": "This work is licensed under the GNU General Public License, version 3.",
    "cc-by-nc-4.0-reference": "Licensed under CC BY-NC 4.0.",
    "cc-by-4.0-reference": "Licensed under CC BY 4.0.",
    "cc-by-sa-4.0": "This work is licensed under a Creative Commons Attribution-ShareAlike 4.0 International License.",
    "all-rights-reserved": "Copyright. All rights reserved. No part of this publication may be reproduced without written permission.",
    "apache-2.0": "Licensed under the Apache License, Version 2.0 (the \"License\"); you may not use this file except in compliance with the License. You may obtain a copy of the License at http://www.apache.org/licenses/LICENSE-2.0 Unless required by applicable law or agreed to in writing, software distributed under the License is distributed on an \"AS IS\" BASIS, WITHOUT WARRANTIES OR CONDITIONS OF ANY KIND, either express or implied. See the License for the specific language governing permissions and limitations under the License.",
    "mit": "Permission is hereby granted, free of charge, to any person obtaining a copy of this software and associated documentation files (the \"Software\"), to deal in the Software without restriction, including without limitation the rights to use, copy, modify, merge, publish, distribute, sublicense, and/or sell copies of the Software, and to permit persons to whom the Software is furnished to do so, subject to the following conditions: The above copyright notice and this permission notice shall be included in all copies or substantial portions of the Software.",
    "gpl-3.0": "This program is free software: you can redistribute it and/or modify it under the terms of the GNU General Public License as published by the Free Software Foundation, either version 3 of the License, or (at your option) any later version. This program is distributed in the hope that it will be useful, but WITHOUT ANY WARRANTY; without even the implied warranty of MERCHANTABILITY or FITNESS FOR A PARTICULAR PURPOSE. See the GNU General Public License for more details.",
    "bsd-2-clause": "Redistribution and use in source and binary forms, with or without modification, are permitted provided that the following conditions are met: Redistributions of source code must retain the above copyright notice, this list of conditions and the following disclaimer. Redistributions in binary form must reproduce the above copyright notice, this list of conditions and the following disclaimer in the documentation and/or other materials provided with the distribution.",
    "isc": "Permission to use, copy, modify, and/or distribute this software for any purpose with or without fee is hereby granted, provided that the above copyright notice and this permission notice appear in all copies.",
    "mpl-2.0": "This Source Code Form is subject to the terms of the Mozilla Public License, v. 2.0. If a copy of the MPL was not distributed with this file, You can obtain one at http://mozilla.org/MPL/2.0/.",
}

_WORDS = re.compile(rb"[a-z0-9]+(?:\.[0-9]+)*").findall


def words(text: str) -> list[bytes]:
    return _WORDS(text.encode("utf-8", "surrogatepass").lower())


def align(a: list, b: list) -> list[tuple[int, int]]:
    """Increasing index pairs of equal items, by patience alignment."""
    out: list[tuple[int, int]] = []
    todo = [(0, len(a), 0, len(b))]
    while todo:
        i, j, k, m = todo.pop()
        while i < j and k < m and a[i] == b[k]:
            out.append((i, k))
            i, k = i + 1, k + 1
        while i < j and k < m and a[j - 1] == b[m - 1]:
            j, m = j - 1, m - 1
            out.append((j, m))
        if i >= j or k >= m:
            continue
        here, there = Counter(a[i:j]), Counter(b[k:m])
        at = {b[y]: y for y in range(k, m) if there[b[y]] == 1}
        unique = [(x, at[a[x]]) for x in range(i, j) if here[a[x]] == 1 and a[x] in at]
        anchors = increasing(unique)
        if not anchors:
            continue
        out += anchors
        last = (i, k)
        for x, y in [*anchors, (j, m)]:
            todo.append((last[0], x, last[1], y))
            last = (x + 1, y + 1)
    return sorted(out)


def increasing(pairs: list[tuple[int, int]]) -> list[tuple[int, int]]:
    """The longest subsequence that rises in the second member, by piles."""
    tops: list[int] = []
    held: list[int] = []
    back = [-1] * len(pairs)
    for n, (_, y) in enumerate(pairs):
        pile = bisect_left(tops, y)
        back[n] = held[pile - 1] if pile else -1
        if pile == len(tops):
            tops.append(y)
            held.append(n)
        else:
            tops[pile], held[pile] = y, n
    out, n = [], held[-1] if held else -1
    while n >= 0:
        out.append(pairs[n])
        n = back[n]
    return out[::-1]


def densest(pairs: list[tuple[int, int]]) -> tuple[int, int]:
    """The stretch [first, last) of matches with the most matches less the words of the text between them beyond the template's."""
    best, first, start, total = (0.0, 0, 0), 0, 0, 0.0
    for n, (x, y) in enumerate(pairs):
        extra = max(0, x - pairs[n - 1][0] - (y - pairs[n - 1][1])) if n else 0
        if total - extra <= 0:
            total, start = 0.0, n
        else:
            total -= extra
        total += 1
        if total > best[0]:
            best = (total, start, n + 1)
    _, first, last = best
    return first, last


def stretches(text: list[bytes], template: list[bytes], coverage: float) -> list[tuple[int, int]]:
    """Stretches [first, last) of the text around each place of the template's rarest words, in order: of the template's length, and wider."""
    size = len(template)
    have = Counter(text)
    spare = size - ceil(coverage * size - 1e-9)  # words that a covered copy may lack
    pivots = sorted(range(size), key=lambda y: (have[template[y]], y))[: spare + 1]
    at: dict[bytes, list[int]] = {}
    for x, w in enumerate(text):
        at.setdefault(w, []).append(x)
    return sorted({(max(0, x - y - slack), min(len(text), x - y + size + slack)) for y in pivots for x in at.get(template[y], []) for slack in (0, spare + 1)})


class Scanner:
    def __init__(self, templates: dict[str, str] | None = None, coverage: float = COVERAGE):
        self.coverage = coverage
        self.templates = [(name, words(text)) for name, text in (templates or TEMPLATES).items()]
        self.counts = [Counter(t) for _, t in self.templates]
        self.vocabulary = {w for _, t in self.templates for w in t}

    def scan(self, text: str) -> tuple[str | None, float, int, int, int]:
        """Template, coverage, matched words, first word and word after the last in the text."""
        known = self.vocabulary
        found = [(i, w) for i, w in enumerate(words(text)) if w in known]
        have = Counter(w for _, w in found)
        best: tuple = (None, 0.0, 0, 0, 0)
        for (name, template), counts in zip(self.templates, self.counts, strict=True):
            if sum(min(n, have[w]) for w, n in counts.items()) < self.coverage * len(template):
                continue
            mine = [(i, w) for i, w in found if w in counts]
            own = [w for _, w in mine]
            most, seen = 0, set()
            for start, end in chain([(0, len(own))], stretches(own, template, self.coverage)):
                if most == len(template):
                    break
                stretch = tuple(own[start:end])
                if end - start <= most or stretch in seen:
                    continue
                seen.add(stretch)
                pairs = [(mine[start + x][0], y) for x, y in align(stretch, template)]
                first, last = densest(pairs)
                most = max(most, last - first)
                share = (last - first) / len(template)
                if share >= self.coverage and (share, last - first) > (best[1], best[2]):
                    best = (name, share, last - first, pairs[first][0], pairs[last - 1][0] + 1)
        return best


OUT = "doc_id long, license string, coverage double, matched_words long, first_word long, end_word long"


def scan(df: DataFrame, templates: dict[str, str] | None = None, coverage: float = COVERAGE, id_col: str = "doc_id", text_col: str = "text") -> DataFrame:
    """One row per row of df; license is null where no template is covered."""

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        scanner = Scanner(templates, coverage)
        for batch in batches:
            got = list(zip(*[scanner.scan(t) for t in batch.column(1).to_pylist()], strict=True)) or [[]] * 5
            kinds = [pa.string(), pa.float64(), pa.int64(), pa.int64(), pa.int64()]
            yield pa.record_batch([batch.column(0), *(pa.array(list(c), k) for c, k in zip(got, kinds, strict=True))], names=[x.split()[0] for x in OUT.split(", ")])

    return df.select(F.col(id_col).cast("long").alias("doc_id"), text_of(text_col).alias("text")).mapInArrow(run, OUT)


def op5_license_scan(spark: SparkSession, sf_dir: str) -> DataFrame:
    """License found in every document."""
    return scan(table(spark, sf_dir, "documents"))
