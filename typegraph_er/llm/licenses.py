"""License notices in texts, found by patience alignment with templates.

A template is a sequence of words. Words that stand once in the template and once in a
window of the text are anchors; the longest chain of anchors in the order of both is kept,
and the gaps between them are aligned in the same way. A notice is found where enough of the
template's words are matched, among them all words that tell it from its relatives.
"""

from __future__ import annotations

import re
from bisect import bisect_left
from collections import Counter
from collections.abc import Iterator
from dataclasses import dataclass, field

import pyarrow as pa
from pyspark.sql import DataFrame, SparkSession

from .common import batch, table

WORD = re.compile(r"[^\W_]+")
#: Percent of a template's words that a notice holds.
COVER = 80

_GRANT = "Redistribution and use in source and binary forms, with or without modification, are permitted provided that the following conditions are met: Redistributions of source code must retain the above copyright notice, this list of conditions and the following disclaimer. Redistributions in binary form must reproduce the above copyright notice, this list of conditions and the following disclaimer in the documentation and/or other materials provided with the distribution."
_GPL = "This program is free software: you can redistribute it and/or modify it under the terms of the GNU General Public License as published by the Free Software Foundation, either version {} of the License, or (at your option) any later version."

#: (license, text, words that have to be matched)
TEMPLATES = (
    ("Apache-2.0", "Licensed under the Apache License, Version 2.0", "apache 2"),
    ("Apache-2.0", 'Licensed under the Apache License, Version 2.0 (the "License"); you may not use this file except in compliance with the License. You may obtain a copy of the License at http://www.apache.org/licenses/LICENSE-2.0 Unless required by applicable law or agreed to in writing, software distributed under the License is distributed on an "AS IS" BASIS, WITHOUT WARRANTIES OR CONDITIONS OF ANY KIND, either express or implied. See the License for the specific language governing permissions and limitations under the License.', "apache"),
    ("MIT", "Released under the MIT License", "mit license"),
    ("MIT", "Licensed under the MIT License", "mit license"),
    ("MIT", 'Permission is hereby granted, free of charge, to any person obtaining a copy of this software and associated documentation files (the "Software"), to deal in the Software without restriction, including without limitation the rights to use, copy, modify, merge, publish, distribute, sublicense, and/or sell copies of the Software, and to permit persons to whom the Software is furnished to do so, subject to the following conditions: The above copyright notice and this permission notice shall be included in all copies or substantial portions of the Software.', ""),
    ("ISC", "Permission to use, copy, modify, and/or distribute this software for any purpose with or without fee is hereby granted, provided that the above copyright notice and this permission notice appear in all copies.", ""),
    ("BSD-2-Clause", _GRANT, ""),
    ("BSD-3-Clause", _GRANT + " Neither the name of the copyright holder nor the names of its contributors may be used to endorse or promote products derived from this software without specific prior written permission.", "neither endorse"),
    ("GPL-3.0", "This work is licensed under the GNU General Public License, version 3", "gnu general 3"),
    ("GPL-2.0", "This work is licensed under the GNU General Public License, version 2", "gnu general 2"),
    ("GPL-3.0", _GPL.format(3), "gnu general 3"),
    ("GPL-2.0", _GPL.format(2), "gnu general 2"),
    ("MPL-2.0", "This Source Code Form is subject to the terms of the Mozilla Public License, v. 2.0. If a copy of the MPL was not distributed with this file, You can obtain one at http://mozilla.org/MPL/2.0/.", "mozilla"),
    ("CC-BY-4.0", "Licensed under CC BY 4.0", "cc by 4"),
    ("CC-BY-SA-4.0", "Licensed under CC BY-SA 4.0", "cc by sa 4"),
    ("CC-BY-NC-4.0", "Licensed under CC BY-NC 4.0", "cc by nc 4"),
    ("CC0-1.0", "Licensed under CC0 1.0", "cc0"),
)


@dataclass
class Template:
    name: str
    words: list[str]
    must: frozenset[str]
    need: int
    slack: int
    counts: Counter
    seeds: dict[str, list[int]] = field(default_factory=dict)


def template(name: str, text: str, must: str = "", cover: int = COVER) -> Template:
    """A template and its seeds: words of which every notice found holds one, with their positions.

    One word that has to be matched suffices; without such words, more positions than a notice
    may miss, long words first.
    """
    ws = WORD.findall(text.lower())
    t = Template(name, ws, frozenset(must.split()), -(-len(ws) * cover // 100), len(ws) // 4 + 2, Counter(ws))
    if t.must:
        chosen = {min(t.must, key=lambda w: (-len(w), w))}
    else:
        chosen, held = set(), 0
        for w in sorted(t.counts, key=lambda w: (-len(w), w)):
            if held > len(ws) - t.need:
                break
            chosen.add(w)
            held += t.counts[w]
    for i, w in enumerate(ws):
        if w in chosen:
            t.seeds.setdefault(w, []).append(i)
    return t


def increasing(pairs: list[tuple[int, int]]) -> list[tuple[int, int]]:
    """The longest chain of pairs (in order of their first parts) with rising second parts."""
    tops: list[int] = []
    last: list[int] = []
    before: list[int] = []
    for n, (_, j) in enumerate(pairs):
        at = bisect_left(tops, j)
        before.append(last[at - 1] if at else -1)
        tops[at : at + 1] = [j]
        last[at : at + 1] = [n]
    out, n = [], last[-1] if last else -1
    while n >= 0:
        out.append(pairs[n])
        n = before[n]
    return out[::-1]


def _common(t: list[str], x: list[str], i0: int, i1: int, j0: int, j1: int) -> list[tuple[int, int]]:
    """A longest common subsequence of a gap without anchors."""
    best = [[0] * (j1 - j0 + 1) for _ in range(i1 - i0 + 1)]
    for i in range(i1 - i0 - 1, -1, -1):
        for j in range(j1 - j0 - 1, -1, -1):
            best[i][j] = best[i + 1][j + 1] + 1 if t[i0 + i] == x[j0 + j] else max(best[i + 1][j], best[i][j + 1])
    i = j = 0
    out = []
    while best[i][j]:
        if t[i0 + i] == x[j0 + j]:
            out.append((i0 + i, j0 + j))
            i, j = i + 1, j + 1
        elif best[i + 1][j] >= best[i][j + 1]:
            i += 1
        else:
            j += 1
    return out


def align(t: list[str], x: list[str]) -> list[tuple[int, int]]:
    """Matched positions of template t and text x, rising in both."""
    pairs: list[tuple[int, int]] = []
    todo = [(0, len(t), 0, len(x))]
    while todo:
        i0, i1, j0, j1 = todo.pop()
        # equal words beside an anchor; the ends of the window are none
        while i0 and i0 < i1 and j0 < j1 and t[i0] == x[j0]:
            pairs.append((i0, j0))
            i0, j0 = i0 + 1, j0 + 1
        while i1 < len(t) and i0 < i1 and j0 < j1 and t[i1 - 1] == x[j1 - 1]:
            i1, j1 = i1 - 1, j1 - 1
            pairs.append((i1, j1))
        if i0 == i1 or j0 == j1:
            continue
        here, there = Counter(t[i0:i1]), Counter(x[j0:j1])
        at = {x[j]: j for j in range(j0, j1)}
        chain = increasing([(i, at[t[i]]) for i in range(i0, i1) if here[t[i]] == 1 and there[t[i]] == 1])
        if not chain:
            pairs += _common(t, x, i0, i1, j0, j1) if here.keys() & there.keys() else []
            continue
        pairs += chain
        for (a, b), (c, d) in zip([(i0 - 1, j0 - 1), *chain], [*chain, (i1, j1)]):
            todo.append((a + 1, c, b + 1, d))
    return sorted(pairs)


def _notice(t: Template, x: list[str]) -> list[tuple[int, int]] | None:
    """The matched positions in a window, or None where too few or not the needed ones match."""
    if sum((t.counts & Counter(x)).values()) < t.need:  # no alignment can have more
        return None
    pairs = align(t.words, x)
    while len(pairs) > t.need and pairs[1][1] - pairs[0][1] > pairs[1][0] - pairs[0][0] + 2:  # a chance word far off
        pairs = pairs[1:]
    while len(pairs) > t.need and pairs[-1][1] - pairs[-2][1] > pairs[-1][0] - pairs[-2][0] + 2:
        pairs = pairs[:-1]
    if len(pairs) < t.need or not t.must <= {t.words[i] for i, _ in pairs}:
        return None
    return pairs


class Scanner:
    def __init__(self, templates=TEMPLATES):
        self.templates = [template(*x) for x in templates]
        self.seeds = frozenset(w for t in self.templates for w in t.seeds)

    def spans(self, text: str) -> list[tuple[int, int, str, int]]:
        """(start, end, license, percent matched) of every notice; where notices overlap, that with more words."""
        if self.seeds.isdisjoint(WORD.findall(text.lower())):
            return []
        places = [(m.start(), m.end()) for m in WORD.finditer(text)]
        x = [text[a:b].lower() for a, b in places]
        at: dict[str, list[int]] = {}
        for p, w in enumerate(x):
            if w in self.seeds:
                at.setdefault(w, []).append(p)
        found = set()
        for t in self.templates:
            starts = sorted({p - q for w, qs in t.seeds.items() for p in at.get(w, ()) for q in qs})
            n = 0
            while n < len(starts):
                first = last = starts[n]
                while n < len(starts) and starts[n] <= first + t.slack:
                    last = starts[n]
                    n += 1
                low = max(first - t.slack, 0)
                pairs = _notice(t, x[low : last + len(t.words) + t.slack])
                if pairs:
                    found.add((-len(pairs), -(100 * len(pairs) // len(t.words)), low + pairs[0][1], low + pairs[-1][1], t.name))
        out: list[tuple[int, int, str, int]] = []
        taken: list[tuple[int, int]] = []
        for _, percent, a, b, name in sorted(found):
            n = bisect_left(taken, (a, b))
            if (n and taken[n - 1][1] >= a) or (n < len(taken) and taken[n][0] <= b):
                continue
            taken.insert(n, (a, b))
            out.append((places[a][0], places[b][1], name, -percent))
        return sorted(out)


FOUND = pa.schema([("doc_id", pa.int64()), ("n_notices", pa.int64()), ("licenses", pa.string()), ("spans", pa.string())])


def scan(docs: DataFrame, templates=TEMPLATES, text: str = "text", key: str = "doc_id") -> DataFrame:
    """(doc_id, n_notices, licenses, spans), one row a row of docs; null text counts as empty. Whole texts are read."""

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        scanner = Scanner(templates)
        for b in batches:
            rows = []
            for k, t in zip(b.column(0).to_pylist(), b.column(1).to_pylist()):
                found = scanner.spans(t or "")
                rows.append((k, len(found), ",".join(sorted({s[2] for s in found})), ";".join(f"{s}:{e}:{n}:{c}" for s, e, n, c in found)))
            yield batch(FOUND, *(zip(*rows) if rows else [[]] * 4))

    return docs.select(key, text).mapInArrow(run, "doc_id long, n_notices long, licenses string, spans string")


def op6_license_patience(spark: SparkSession, sf_dir: str) -> DataFrame:
    return scan(table(spark, sf_dir, "documents"))
