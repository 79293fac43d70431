"""License texts found by patience alignment with templates.

Words that stand once in the template and once in the text window are anchors; their longest
increasing subsequence is kept, and the gaps between kept anchors are aligned in the same way, with
common ends matched first and small gaps without anchors by longest common subsequence. The matched
share of the template's words is its coverage.

A template is only aligned where it can reach the limit: the words that text and template have in
common, counted with repeats, bound the matches from above. A window of about twice the template's
length slides over the whole text word by word; the same bound is kept up to date for the window, and
each window that can beat the limit and the best so far is aligned. No window that could is skipped.

Edge cases: null or empty texts have no license; ties of coverage are won by the longer template,
then by name; repeated rows give repeated results; other columns are not read.
"""

from __future__ import annotations

import math
from bisect import bisect_left
from collections import Counter
from dataclasses import dataclass, field

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame

from . import textkit as tk

# Notices and opening texts of public licenses.
TEMPLATES = {
    "Apache-2.0": "Licensed under the Apache License, Version 2.0.",
    "Apache-2.0-notice": "Licensed under the Apache License, Version 2.0 (the \"License\"); you may not use this file except in compliance with the License. You may obtain a copy of the License at http://www.apache.org/licenses/LICENSE-2.0. Unless required by applicable law or agreed to in writing, software distributed under the License is distributed on an \"AS IS\" BASIS, WITHOUT WARRANTIES OR CONDITIONS OF ANY KIND, either express or implied.",
    "BSD": "Redistribution and use in source and binary forms, with or without modification, are permitted provided that the following conditions are met: Redistributions of source code must retain the above copyright notice, this list of conditions and the following disclaimer. Redistributions in binary form must reproduce the above copyright notice, this list of conditions and the following disclaimer in the documentation and/or other materials provided with the distribution.",
    "CC-BY-4.0": "This work is licensed under a Creative Commons Attribution 4.0 International License.",
    "CC-BY-NC-4.0": "Licensed under CC BY-NC 4.0.",
    "GPL-3.0": "This work is licensed under the GNU General Public License, version 3.",
    "GPL-3.0-notice": "This program is free software: you can redistribute it and/or modify it under the terms of the GNU General Public License as published by the Free Software Foundation, either version 3 of the License, or (at your option) any later version. This program is distributed in the hope that it will be useful, but WITHOUT ANY WARRANTY; without even the implied warranty of MERCHANTABILITY or FITNESS FOR A PARTICULAR PURPOSE.",
    "MIT": "Released under the MIT License.",
    "MIT-text": "Permission is hereby granted, free of charge, to any person obtaining a copy of this software and associated documentation files (the \"Software\"), to deal in the Software without restriction, including without limitation the rights to use, copy, modify, merge, publish, distribute, sublicense, and/or sell copies of the Software, and to permit persons to whom the Software is furnished to do so, subject to the following conditions:",
    "MPL-2.0-notice": "This Source Code Form is subject to the terms of the Mozilla Public License, v. 2.0. If a copy of the MPL was not distributed with this file, You can obtain one at https://mozilla.org/MPL/2.0/.",
}

_WORD = np.zeros(256, dtype=bool)
_WORD[128:] = True
for _a, _b in ((48, 58), (65, 91), (97, 123)):
    _WORD[_a:_b] = True


@dataclass(frozen=True)
class Scan:
    """coverage: share of a template's words that must be matched; templates: name -> text."""

    coverage: float = 0.8
    templates: dict[str, str] = field(default_factory=lambda: dict(TEMPLATES))


def _common_length(a: list, b: list) -> int:
    row = [0] * (len(b) + 1)
    for x in a:
        before = 0
        for j, y in enumerate(b, 1):
            before, row[j] = row[j], before + 1 if x == y else max(row[j], row[j - 1])
    return row[-1]


def _rising(pairs: list[tuple[int, int]]) -> list[tuple[int, int]]:
    """The longest subsequence of pairs (ascending in the first) that rises in the second."""
    tops: list[int] = []
    piles: list[int] = []
    back = [-1] * len(pairs)
    for i, (_, y) in enumerate(pairs):
        k = bisect_left(tops, y)
        if k == len(tops):
            tops.append(y)
            piles.append(i)
        else:
            tops[k], piles[k] = y, i
        back[i] = piles[k - 1] if k else -1
    out, i = [], piles[-1] if piles else -1
    while i >= 0:
        out.append(pairs[i])
        i = back[i]
    return out[::-1]


def aligned(a: list, b: list) -> int:
    """How many items of ``a`` are matched with items of ``b``, in order; a gap without anchors by its
    longest common subsequence."""
    todo, matched = [(0, len(a), 0, len(b))], 0
    while todo:
        i, j, k, m = todo.pop()
        while i < j and k < m and a[i] == b[k]:
            i, k, matched = i + 1, k + 1, matched + 1
        while i < j and k < m and a[j - 1] == b[m - 1]:
            j, m, matched = j - 1, m - 1, matched + 1
        if i == j or k == m:
            continue
        once_a, once_b = Counter(a[i:j]), Counter(b[k:m])
        where = {x: n for n, x in enumerate(b[k:m], k) if once_b[x] == 1}
        anchors = _rising([(n, where[x]) for n, x in enumerate(a[i:j], i) if once_a[x] == 1 and x in where])
        if anchors:
            matched += len(anchors)
            edges = [(i - 1, k - 1), *anchors, (j, m)]
            todo += [(p + 1, r, q + 1, s) for (p, q), (r, s) in zip(edges, edges[1:])]
        else:
            matched += _common_length(a[i:j], b[k:m])
    return matched


def coverage(template: list, text: list, least: float = 0.0) -> float:
    """The best coverage of the template over all windows of the text, 0 if it is below ``least``."""
    size = len(template)
    width = size + 2 * (size // 2 + 8)
    times, held = Counter(template), Counter()
    best, bound, found = max(0, math.ceil(least * size - 1e-9) - 1), 0, False
    for end in range(1, len(text) + width):
        changed = False
        if end <= len(text) and (x := text[end - 1]) in times:
            held[x] += 1
            bound += held[x] <= times[x]
            changed = True
        if end > width and (x := text[end - 1 - width]) in times:
            bound -= held[x] <= times[x]
            held[x] -= 1
            changed = True
        if changed and bound > best and (got := aligned(template, text[max(0, end - width) : end])) > best:
            best, found = got, True
            if best == size:
                break
    return best / size if found else 0.0


def _words(data: np.ndarray, offs: np.ndarray) -> tuple[np.ndarray, np.ndarray]:
    starts, ends, rows = tk.spans_of(_WORD[data], offs)
    return rows, tk.span_hashes(data, starts, ends, lower=True)


def find(docs: DataFrame, scan: Scan = Scan()) -> DataFrame:
    """doc_id, license (best, null if none), coverage of it, licenses (all at the limit, by name)."""
    names = sorted(scan.templates)
    column = pa.array([scan.templates[n] for n in names])
    rows, hashes = _words(*tk.text_bytes(column))
    templates = [hashes[rows == i] for i in range(len(names))]
    vocabulary = np.unique(hashes)
    needs = [np.unique(np.searchsorted(vocabulary, t), return_counts=True) for t in templates]

    def run(batches):
        lists = [t.tolist() for t in templates]
        for batch in batches:
            data, offs = tk.text_bytes(batch.column(1))
            for i, j in tk.steps(offs):
                rows, h = _words(data[offs[i] : offs[j]], offs[i : j + 1] - offs[i])
                at = np.minimum(np.searchsorted(vocabulary, h), len(vocabulary) - 1)
                known = vocabulary[at] == h
                have = np.bincount(rows[known] * len(vocabulary) + at[known], minlength=(j - i) * len(vocabulary)).reshape(j - i, -1)
                found: list[list[tuple[float, int, str]]] = [[] for _ in range(j - i)]
                first = np.searchsorted(rows, np.arange(j - i + 1))
                for k, (ids, times) in enumerate(needs):
                    size = len(templates[k])
                    for r in np.flatnonzero(np.minimum(have[:, ids], times).sum(axis=1) >= scan.coverage * size):
                        got = coverage(lists[k], h[first[r] : first[r + 1]].tolist(), scan.coverage)
                        if got >= scan.coverage:
                            found[r].append((got, size, names[k]))
                best = [max(f, key=lambda x: (x[0], x[1], x[2])) if f else (None, 0, None) for f in found]
                yield pa.RecordBatch.from_arrays(
                    [batch.column(0).slice(i, j - i).cast(pa.int64()), pa.array([b[2] for b in best], pa.string()), pa.array([b[0] for b in best], pa.float64()), pa.array([sorted(x[2] for x in f) for f in found], pa.list_(pa.string()))],
                    ["doc_id", "license", "coverage", "licenses"],
                )
        tk.release()

    return docs.select("doc_id", "text").mapInArrow(run, "doc_id long, license string, coverage double, licenses array<string>")
