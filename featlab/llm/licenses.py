"""License scans by patience alignment of texts with notice templates.

Words unique to both sides of a region anchor it; the longest increasing subsequence of anchors is kept and the gaps
between them are aligned in the same way.  Coverage is the share of the template's words that are aligned.  Regions of a
text are taken around the occurrences of the template's rarest words in that text, so a notice is found wherever it
stands and as often as it stands there.

Defined results: null and empty texts hold no notice; a template found twice in a text gives two rows; overlapping
finds of one template keep the better covered (ties: the shorter, then the earlier); repeated rows are scanned alike; other
columns are ignored; empty input gives empty output.  Notices that share most of their words may be found side by side.
"""

from __future__ import annotations

import re
from bisect import bisect_left
from collections import Counter
from collections.abc import Iterator

import pyarrow as pa
from pyspark.sql import DataFrame

WORD = re.compile(r"[^\W_]+")

# Public notice texts.
TEMPLATES = {
    "apache-2.0-line": "Licensed under the Apache License, Version 2.0",
    "mit-line": "Released under the MIT License",
    "gpl-3.0-line": "This work is licensed under the GNU General Public License, version 3",
    "cc-by-nc-4.0-line": "Licensed under CC BY-NC 4.0",
    "apache-2.0-header": "Licensed under the Apache License, Version 2.0 (the \"License\"); you may not use this file except in compliance with the License. "
    "You may obtain a copy of the License at http://www.apache.org/licenses/LICENSE-2.0 Unless required by applicable law or agreed to in writing, software "
    "distributed under the License is distributed on an \"AS IS\" BASIS, WITHOUT WARRANTIES OR CONDITIONS OF ANY KIND, either express or implied. "
    "See the License for the specific language governing permissions and limitations under the License.",
    "mit": "Permission is hereby granted, free of charge, to any person obtaining a copy of this software and associated documentation files (the \"Software\"), "
    "to deal in the Software without restriction, including without limitation the rights to use, copy, modify, merge, publish, distribute, sublicense, and/or sell "
    "copies of the Software, and to permit persons to whom the Software is furnished to do so, subject to the following conditions: The above copyright notice and this "
    "permission notice shall be included in all copies or substantial portions of the Software.",
    "gpl-3.0-header": "This program is free software: you can redistribute it and/or modify it under the terms of the GNU General Public License as published by the "
    "Free Software Foundation, either version 3 of the License, or (at your option) any later version.",
    "isc": "Permission to use, copy, modify, and/or distribute this software for any purpose with or without fee is hereby granted, provided that the above copyright "
    "notice and this permission notice appear in all copies.",
    "bsd-conditions": "Redistribution and use in source and binary forms, with or without modification, are permitted provided that the following conditions are met: "
    "Redistributions of source code must retain the above copyright notice, this list of conditions and the following disclaimer. "
    "Redistributions in binary form must reproduce the above copyright notice, this list of conditions and the following disclaimer in the documentation and/or other "
    "materials provided with the distribution.",
    "mpl-2.0-header": "This Source Code Form is subject to the terms of the Mozilla Public License, v. 2.0. If a copy of the MPL was not distributed with this file, "
    "You can obtain one at https://mozilla.org/MPL/2.0/.",
    "lgpl-2.1-header": "This library is free software; you can redistribute it and/or modify it under the terms of the GNU Lesser General Public License as published by the "
    "Free Software Foundation; either version 2.1 of the License, or (at your option) any later version.",
    "agpl-3.0-header": "This program is free software: you can redistribute it and/or modify it under the terms of the GNU Affero General Public License as published by the "
    "Free Software Foundation, either version 3 of the License, or (at your option) any later version.",
    "unlicense": "This is free and unencumbered software released into the public domain. Anyone is free to copy, modify, publish, use, compile, sell, or distribute this software, "
    "either in source code form or as a compiled binary, for any purpose, commercial or non-commercial, and by any means.",
    "cc-by-4.0-line": "This work is licensed under a Creative Commons Attribution 4.0 International License",
    "cc-by-sa-4.0-line": "This work is licensed under a Creative Commons Attribution-ShareAlike 4.0 International License",
    "boost-1.0-line": "Distributed under the Boost Software License, Version 1.0",
    "bsd-style-line": "Use of this source code is governed by a BSD-style license that can be found in the LICENSE file",
}


def normal(text: str) -> list[str]:
    return WORD.findall(text.lower())


def rising(pairs: list[tuple[int, int]]) -> list[tuple[int, int]]:
    """Longest subsequence rising in both places (pairs come sorted by the first), by patience sorting with back links."""
    tops: list[int] = []
    at: list[int] = []
    back = [-1] * len(pairs)
    for i, (_, b) in enumerate(pairs):
        k = bisect_left(tops, b)
        back[i] = at[k - 1] if k else -1
        if k == len(tops):
            tops.append(b)
            at.append(i)
        else:
            tops[k], at[k] = b, i
    out, i = [], at[-1] if at else -1
    while i >= 0:
        out.append(pairs[i])
        i = back[i]
    return out[::-1]


def align(a: list[str], b: list[str]) -> list[tuple[int, int]]:
    """Aligned positions of two word lists, by patience with an explicit stack of gaps."""
    out: list[tuple[int, int]] = []
    gaps = [(0, len(a), 0, len(b))]
    while gaps:
        a0, a1, b0, b1 = gaps.pop()
        while a0 < a1 and b0 < b1 and a[a0] == b[b0]:
            out.append((a0, b0))
            a0, b0 = a0 + 1, b0 + 1
        while a0 < a1 and b0 < b1 and a[a1 - 1] == b[b1 - 1]:
            a1, b1 = a1 - 1, b1 - 1
            out.append((a1, b1))
        if a0 >= a1 or b0 >= b1:
            continue
        in_a, in_b = Counter(a[a0:a1]), Counter(b[b0:b1])
        place = {w: i for i, w in enumerate(b[b0:b1], b0) if in_b[w] == 1}
        anchors = rising([(i, place[w]) for i, w in enumerate(a[a0:a1], a0) if in_a[w] == 1 and w in place])
        if not anchors:
            continue
        out += anchors
        for (p, q), (r, s) in zip([(a0 - 1, b0 - 1), *anchors], [*anchors, (a1, b1)], strict=True):
            gaps.append((p + 1, r, q + 1, s))
    return sorted(out)


class Template:
    def __init__(self, name: str, text: str):
        self.name, self.words = name, normal(text)
        self.counts = Counter(self.words)
        self.place = {w: i for i, w in enumerate(self.words) if self.counts[w] == 1}


def finds(words: list[str], template: Template, least: float = 0.8, slack: float = 0.25) -> list[tuple[float, int, int]]:
    """Coverage and first and last word (end exclusive) of each find."""
    here = Counter(w for w in words if w in template.counts)
    n = len(template.words)
    if sum(c for w, c in template.counts.items() if w not in here) > (1 - least) * n:
        return []  # too many of its words are nowhere in the text
    # A covered template holds one of its k + 1 rarest unique words if at most k of them can be missing.
    spare = int((1 - least) * n)
    rare = sorted((here[w], template.place[w], w) for w in template.place if here[w])[: spare + 1]
    wanted = {w for _, _, w in rare}
    more = max(2, int(slack * n))
    regions = sorted({(max(0, i - template.place[w] - more), min(len(words), i - template.place[w] + n + more)) for i, w in enumerate(words) if w in wanted})
    found = []
    last = None
    for lo, hi in regions:
        if last and lo - last[0] < max(1, more // 2) and hi <= last[1] + more // 2 and found and found[-1][1] >= lo and found[-1][2] <= hi:
            continue  # the same place again
        last = (lo, hi)
        pairs = align(words[lo:hi], template.words)
        if len(pairs) >= least * n:
            found.append((len(pairs) / n, lo + pairs[0][0], lo + pairs[-1][0] + 1))
    found.sort(key=lambda f: (-f[0], f[2] - f[1], f[1]))
    kept: list[tuple[float, int, int]] = []
    for f in found:
        if all(f[2] <= k[1] or f[1] >= k[2] for k in kept):
            kept.append(f)
    return sorted(kept, key=lambda f: f[1])


def scan(docs: DataFrame, id_col: str = "doc_id", text: str = "text", templates: dict[str, str] = TEMPLATES, least: float = 0.8) -> DataFrame:
    """One row per notice found: ``id, license, coverage, first_word, last_word`` (word places, end exclusive); one Arrow pass."""
    kind = dict(docs.dtypes)[id_col]

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        known = [Template(k, v) for k, v in templates.items()]
        some = {w for t in known for w in t.counts}
        for batch in batches:
            out: list[list] = [[], [], [], [], []]
            for key, body in zip(batch.column(0).to_pylist(), batch.column(1).to_pylist(), strict=True):
                words = normal(body) if body else []
                present = some.intersection(words)
                for t in known:
                    if sum(c for w, c in t.counts.items() if w not in present) <= (1 - least) * len(t.words):
                        for cover, first, last in finds(words, t, least):
                            for column, value in zip(out, (key, t.name, cover, first, last), strict=True):
                                column.append(value)
            types = [batch.column(0).type, pa.string(), pa.float64(), pa.int64(), pa.int64()]
            yield pa.RecordBatch.from_arrays([pa.array(c, t) for c, t in zip(out, types, strict=True)], [id_col, "license", "coverage", "first_word", "last_word"])

    return docs.select(id_col, text).mapInArrow(run, f"`{id_col}` {kind}, license string, coverage double, first_word bigint, last_word bigint")
