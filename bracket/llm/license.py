"""License scans: how much of a licence template a text holds, by patience alignment.

Text and template are sequences of lower-case words. Words that occur once on both sides are anchors; the longest
increasing subsequence of anchor positions is kept, and the gaps between kept anchors, where other words become unique, are
aligned in the same way; equal words at a gap's ends are matched first. Coverage is the share of the template's words
that are matched.

A long text holds a template in one place: the alignment runs on windows around occurrences of the template's
rarest words, which a copy with the wanted coverage can't all miss, so that common words elsewhere don't hide anchors. Where that
does not match all of it, windows of one template length around the same words follow, so that repeated notices don't either.

Of several templates that a text holds, the one with the most matched words is its licence, so that a licence wins over a shorter one that
is part of it, and relatives are told apart by the words in which they differ; ties go to the higher coverage, then the earlier template.

Edge cases: a null or empty text has no licence; repeated rows stay; an empty
table gives no rows; other columns are not read.
"""

from __future__ import annotations

import re
from bisect import bisect_left
from collections import Counter, defaultdict
from collections.abc import Iterator, Sequence
from dataclasses import dataclass

import pyarrow as pa
from pyspark.sql import DataFrame

from bracket.session import ship

MIN_COVERAGE = 0.8
MIN_DENSITY = 0.5  # matched words over the stretch they span
WORD = re.compile(r"[^\W_]+(?:[.\-+'][^\W_]+)*")

#: Public licence notices.
TEMPLATES = {
    "MIT": """Permission is hereby granted, free of charge, to any person obtaining a copy of this software and associated documentation files (the "Software"), to deal in the Software without restriction, including without limitation the rights to use, copy, modify, merge, publish, distribute, sublicense, and/or sell copies of the Software, and to permit persons to whom the Software is furnished to do so, subject to the following conditions: The above copyright notice and this permission notice shall be included in all copies or substantial portions of the Software. THE SOFTWARE IS PROVIDED "AS IS", WITHOUT WARRANTY OF ANY KIND, EXPRESS OR IMPLIED, INCLUDING BUT NOT LIMITED TO THE WARRANTIES OF MERCHANTABILITY, FITNESS FOR A PARTICULAR PURPOSE AND NONINFRINGEMENT. IN NO EVENT SHALL THE AUTHORS OR COPYRIGHT HOLDERS BE LIABLE FOR ANY CLAIM, DAMAGES OR OTHER LIABILITY, WHETHER IN AN ACTION OF CONTRACT, TORT OR OTHERWISE, ARISING FROM, OUT OF OR IN CONNECTION WITH THE SOFTWARE OR THE USE OR OTHER DEALINGS IN THE SOFTWARE.""",
    "ISC": """Permission to use, copy, modify, and/or distribute this software for any purpose with or without fee is hereby granted, provided that the above copyright notice and this permission notice appear in all copies. THE SOFTWARE IS PROVIDED "AS IS" AND THE AUTHOR DISCLAIMS ALL WARRANTIES WITH REGARD TO THIS SOFTWARE INCLUDING ALL IMPLIED WARRANTIES OF MERCHANTABILITY AND FITNESS. IN NO EVENT SHALL THE AUTHOR BE LIABLE FOR ANY SPECIAL, DIRECT, INDIRECT, OR CONSEQUENTIAL DAMAGES OR ANY DAMAGES WHATSOEVER RESULTING FROM LOSS OF USE, DATA OR PROFITS, WHETHER IN AN ACTION OF CONTRACT, NEGLIGENCE OR OTHER TORTIOUS ACTION, ARISING OUT OF OR IN CONNECTION WITH THE USE OR PERFORMANCE OF THIS SOFTWARE.""",
    "BSD-2-Clause": """Redistribution and use in source and binary forms, with or without modification, are permitted provided that the following conditions are met: 1. Redistributions of source code must retain the above copyright notice, this list of conditions and the following disclaimer. 2. Redistributions in binary form must reproduce the above copyright notice, this list of conditions and the following disclaimer in the documentation and/or other materials provided with the distribution.""",
    "BSD-3-Clause": """Redistribution and use in source and binary forms, with or without modification, are permitted provided that the following conditions are met: 1. Redistributions of source code must retain the above copyright notice, this list of conditions and the following disclaimer. 2. Redistributions in binary form must reproduce the above copyright notice, this list of conditions and the following disclaimer in the documentation and/or other materials provided with the distribution. 3. Neither the name of the copyright holder nor the names of its contributors may be used to endorse or promote products derived from this software without specific prior written permission.""",
    "Apache-2.0-header": """Licensed under the Apache License, Version 2.0 (the "License"); you may not use this file except in compliance with the License. You may obtain a copy of the License at http://www.apache.org/licenses/LICENSE-2.0 Unless required by applicable law or agreed to in writing, software distributed under the License is distributed on an "AS IS" BASIS, WITHOUT WARRANTIES OR CONDITIONS OF ANY KIND, either express or implied. See the License for the specific language governing permissions and limitations under the License.""",
    "GPL-3.0-or-later-header": """This program is free software: you can redistribute it and/or modify it under the terms of the GNU General Public License as published by the Free Software Foundation, either version 3 of the License, or (at your option) any later version. This program is distributed in the hope that it will be useful, but WITHOUT ANY WARRANTY; without even the implied warranty of MERCHANTABILITY or FITNESS FOR A PARTICULAR PURPOSE. See the GNU General Public License for more details.""",
    "GPL-2.0-or-later-header": """This program is free software; you can redistribute it and/or modify it under the terms of the GNU General Public License as published by the Free Software Foundation; either version 2 of the License, or (at your option) any later version. This program is distributed in the hope that it will be useful, but WITHOUT ANY WARRANTY; without even the implied warranty of MERCHANTABILITY or FITNESS FOR A PARTICULAR PURPOSE. See the GNU General Public License for more details.""",
    "LGPL-2.1-or-later-header": """This library is free software; you can redistribute it and/or modify it under the terms of the GNU Lesser General Public License as published by the Free Software Foundation; either version 2.1 of the License, or (at your option) any later version. This library is distributed in the hope that it will be useful, but WITHOUT ANY WARRANTY; without even the implied warranty of MERCHANTABILITY or FITNESS FOR A PARTICULAR PURPOSE. See the GNU Lesser General Public License for more details.""",
    "MPL-2.0-header": """This Source Code Form is subject to the terms of the Mozilla Public License, v. 2.0. If a copy of the MPL was not distributed with this file, You can obtain one at http://mozilla.org/MPL/2.0/.""",
    "Unlicense": """This is free and unencumbered software released into the public domain. Anyone is free to copy, modify, publish, use, compile, sell, or distribute this software, either in source code form or as a compiled binary, for any purpose, commercial or non-commercial, and by any means.""",
    "Apache-2.0-notice": "Licensed under the Apache License, Version 2.0.",
    "MIT-notice": "Released under the MIT License.",
    "GPL-3.0-notice": "This work is licensed under the GNU General Public License, version 3.",
    "CC-BY-NC-4.0-notice": "Licensed under CC BY-NC 4.0.",
    "CC-BY-4.0-notice": "This work is licensed under a Creative Commons Attribution 4.0 International License.",
    "all-rights-reserved": "All rights reserved.",
}


def words_of(text: str | None) -> list[str]:
    return WORD.findall((text or "").lower())


def rising(values: Sequence[int]) -> list[int]:
    """Positions of a longest strictly increasing subsequence."""
    tails: list[int] = []
    last: list[int] = []
    before = [-1] * len(values)
    for i, v in enumerate(values):
        k = bisect_left(tails, v)
        before[i] = last[k - 1] if k else -1
        if k == len(tails):
            tails.append(v)
            last.append(i)
        else:
            tails[k], last[k] = v, i
    out, i = [], last[-1] if last else -1
    while i >= 0:
        out.append(i)
        i = before[i]
    return out[::-1]


def align(text: Sequence[str], template: Sequence[str]) -> list[tuple[int, int]]:
    """Matched positions (text, template), in order."""
    matched: list[tuple[int, int]] = []
    todo = [(0, len(text), 0, len(template))]
    while todo:
        a, b, c, d = todo.pop()
        while a < b and c < d and text[a] == template[c]:
            matched.append((a, c))
            a, c = a + 1, c + 1
        while a < b and c < d and text[b - 1] == template[d - 1]:
            b, d = b - 1, d - 1
            matched.append((b, d))
        if a == b or c == d:
            continue
        here, there = Counter(text[a:b]), Counter(template[c:d])
        place = {w: j for j, w in enumerate(template[c:d], c) if there[w] == 1}
        anchors = [(i, place[w]) for i, w in enumerate(text[a:b], a) if w in place and here[w] == 1]
        kept = [anchors[k] for k in rising([j for _, j in anchors])]
        if not kept:
            continue
        matched += kept
        for (i, j), (i2, j2) in zip([(a - 1, c - 1), *kept], [*kept, (b, d)], strict=True):
            todo.append((i + 1, i2, j + 1, j2))
    return sorted(matched)


@dataclass(frozen=True)
class Found:
    template: str
    coverage: float
    start: int
    end: int  # word positions in the text, end exclusive


class Scanner:
    """Templates and the words to look for."""

    def __init__(self, templates: dict[str, str], min_coverage: float = MIN_COVERAGE):
        self.min_coverage = min_coverage
        self.templates = {k: words_of(t) for k, t in templates.items()}
        self.vocabulary = frozenset(w for t in self.templates.values() for w in t)

    def scan(self, text: str | None) -> list[Found]:
        """For each template that the text holds: its best place."""
        words = words_of(text)
        places: dict[str, list[int]] = defaultdict(list)
        for i, w in enumerate(words):
            if w in self.vocabulary:
                places[w].append(i)
        out = []
        for name, template in self.templates.items():
            need = Counter(template)
            have = sum(min(n, len(places[w])) for w, n in need.items() if w in places)
            missing = int(len(template) * (1 - self.min_coverage) + 1e-9)
            if have < len(template) - missing:
                continue
            # The rarest words, one more than a copy may miss: any copy has one of them.
            seeds, left = [], missing + 1
            for w in sorted(need, key=lambda w: (len(places.get(w, ())), w)):
                if left <= 0:
                    break
                seeds += places.get(w, ())
                left -= need[w]
            best = self._best(name, template, words, sorted(seeds))
            if best:
                out.append(best)
        return out

    def _best(self, name: str, template: list[str], words: list[str], seeds: list[int]) -> Found | None:
        reach = int(len(template) / MIN_DENSITY)
        windows: list[list[int]] = []
        for s in seeds:
            a, b = max(0, s - reach), min(len(words), s + reach + 1)
            if windows and a <= windows[-1][1] and b - windows[-1][0] <= 3 * reach:
                windows[-1][1] = b
            else:
                windows.append([a, b])
        best: Found | None = None
        for a, b in [*windows, *self._single(template, words, seeds)]:
            if best and best.coverage == 1:
                break
            pairs = align(words[a:b], template)
            if not pairs:
                continue
            start, end = self._densest([i for i, _ in pairs], reach)
            inside = [i for i, _ in pairs if start <= i < end]
            coverage = len(inside) / len(template)
            if coverage >= self.min_coverage and (best is None or coverage > best.coverage):
                best = Found(name, coverage, a + start, a + end)
        return best

    def _single(self, template: list[str], words: list[str], seeds: list[int]) -> Iterator[tuple[int, int]]:
        """Windows of about one template length, by each seed's places in the template: a second copy close by, whose words would hide the anchors, is outside.

        Windows that lack too many of the template's words for the wanted coverage are left out.
        """
        size, need = len(template), Counter(template)
        least = size - int(size * (1 - self.min_coverage) + 1e-9)
        at = defaultdict(list)
        for j, w in enumerate(template):
            at[w].append(j)
        starts = sorted({s - j for s in seeds for j in at[words[s]]})
        for slack in sorted({0, size // 8, size // 4}):
            have: Counter = Counter()
            held = a = b = 0
            for start in starts:
                low, high = max(0, start - slack), min(len(words), start + size + slack)
                while b < high:
                    have[words[b]] += 1
                    held += have[words[b]] <= need[words[b]]
                    b += 1
                while a < low:
                    held -= have[words[a]] <= need[words[a]]
                    have[words[a]] -= 1
                    a += 1
                if held >= least:
                    yield low, high

    @staticmethod
    def _densest(at: list[int], reach: int) -> tuple[int, int]:
        """The stretch of at most reach words with the most matches."""
        best, i = (0, 0, 0), 0
        for j, end in enumerate(at):
            while end - at[i] >= reach:
                i += 1
            best = max(best, (j - i + 1, -at[i], -end))
        return -best[1], -best[2] + 1


def scan_documents(df: DataFrame, templates: dict[str, str] | None = None, min_coverage: float = MIN_COVERAGE) -> DataFrame:
    """Per row: doc_id, n_words, n_licenses, license (best template or null), coverage, start and end word, and the names of all found. Row-local."""
    ship(df.sparkSession)
    scanner = Scanner(templates or TEMPLATES, min_coverage)
    fields = [("doc_id", pa.int64()), ("n_words", pa.int64()), ("n_licenses", pa.int32()), ("license", pa.string()), ("coverage", pa.float64()), ("start_word", pa.int64()), ("end_word", pa.int64()), ("all_licenses", pa.string())]
    schema = pa.schema(fields)

    def rows(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in batches:
            out = []
            for key, text in zip(batch.column(0).to_pylist(), batch.column(1).to_pylist(), strict=True):
                found = scanner.scan(text)
                best = max(found, key=lambda f: (round(f.coverage * len(scanner.templates[f.template])), f.coverage), default=None)
                more = (best.template, best.coverage, best.start, best.end) if best else (None, 0.0, None, None)
                out.append((key, len(words_of(text)), len(found), *more, ",".join(sorted(f.template for f in found))))
            cols = zip(*out, strict=True) if out else [[] for _ in fields]
            yield pa.RecordBatch.from_arrays([pa.array(c, f.type) for c, f in zip(cols, schema, strict=True)], schema=schema)

    return df.select("doc_id", "text").mapInArrow(rows, "doc_id long, n_words long, n_licenses int, license string, coverage double, start_word long, end_word long, all_licenses string")
