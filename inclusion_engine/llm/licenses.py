"""License scan by patience alignment.

Words that occur once in a stretch of text and once in a template are anchors
where they stand in the same order: the longest increasing subsequence of their
positions.  The gaps between anchors are aligned in the same way, down to gaps
without anchors, whose equal ends are matched.  A template's coverage is the share
of its words that are matched.

A text is read on for a template only if it has so many of the template's words
that the coverage can reach the threshold.  A license is looked for in stretches of up
to STRETCH times its length before and after each of its own words (words chosen so
that no stretch without any of them can reach the threshold); what is strewn further
than that is another text.  Close stretches come first, as words of another copy nearby
are no anchors.  So several licenses, or one license several times, are found in one text.

Rows: null or empty text has no finding.  A null doc_id is kept.  Repeated rows
are scanned each.  Extra columns are ignored.  An empty table gives an empty
result.  Of findings that overlap, the one with more matched words stays; ties go
to the larger coverage, then to the earlier one, then to the name that sorts first.
"""

from __future__ import annotations

import re
from bisect import bisect_left
from collections import Counter
from collections.abc import Iterator

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from . import textblocks as tb

COVERAGE = 0.8
STRETCH = 3
WORD = re.compile(r"[^\W_]+")

# fixed values: public license texts and customary notices
TEMPLATES = {
    "MIT": 'Permission is hereby granted, free of charge, to any person obtaining a copy of this software and associated documentation files (the "Software"), to deal in the Software without restriction, including without limitation the rights to use, copy, modify, merge, publish, distribute, sublicense, and/or sell copies of the Software, and to permit persons to whom the Software is furnished to do so, subject to the following conditions: The above copyright notice and this permission notice shall be included in all copies or substantial portions of the Software. THE SOFTWARE IS PROVIDED "AS IS", WITHOUT WARRANTY OF ANY KIND, EXPRESS OR IMPLIED, INCLUDING BUT NOT LIMITED TO THE WARRANTIES OF MERCHANTABILITY, FITNESS FOR A PARTICULAR PURPOSE AND NONINFRINGEMENT. IN NO EVENT SHALL THE AUTHORS OR COPYRIGHT HOLDERS BE LIABLE FOR ANY CLAIM, DAMAGES OR OTHER LIABILITY, WHETHER IN AN ACTION OF CONTRACT, TORT OR OTHERWISE, ARISING FROM, OUT OF OR IN CONNECTION WITH THE SOFTWARE OR THE USE OR OTHER DEALINGS IN THE SOFTWARE.',
    "ISC": 'Permission to use, copy, modify, and/or distribute this software for any purpose with or without fee is hereby granted, provided that the above copyright notice and this permission notice appear in all copies. THE SOFTWARE IS PROVIDED "AS IS" AND THE AUTHOR DISCLAIMS ALL WARRANTIES WITH REGARD TO THIS SOFTWARE INCLUDING ALL IMPLIED WARRANTIES OF MERCHANTABILITY AND FITNESS. IN NO EVENT SHALL THE AUTHOR BE LIABLE FOR ANY SPECIAL, DIRECT, INDIRECT, OR CONSEQUENTIAL DAMAGES OR ANY DAMAGES WHATSOEVER RESULTING FROM LOSS OF USE, DATA OR PROFITS, WHETHER IN AN ACTION OF CONTRACT, NEGLIGENCE OR OTHER TORTIOUS ACTION, ARISING OUT OF OR IN CONNECTION WITH THE USE OR PERFORMANCE OF THIS SOFTWARE.',
    "BSD-2-Clause": 'Redistribution and use in source and binary forms, with or without modification, are permitted provided that the following conditions are met: Redistributions of source code must retain the above copyright notice, this list of conditions and the following disclaimer. Redistributions in binary form must reproduce the above copyright notice, this list of conditions and the following disclaimer in the documentation and/or other materials provided with the distribution. THIS SOFTWARE IS PROVIDED BY THE COPYRIGHT HOLDERS AND CONTRIBUTORS "AS IS" AND ANY EXPRESS OR IMPLIED WARRANTIES, INCLUDING, BUT NOT LIMITED TO, THE IMPLIED WARRANTIES OF MERCHANTABILITY AND FITNESS FOR A PARTICULAR PURPOSE ARE DISCLAIMED.',
    "Apache-2.0": 'Licensed under the Apache License, Version 2.0 (the "License"); you may not use this file except in compliance with the License. You may obtain a copy of the License at http://www.apache.org/licenses/LICENSE-2.0 Unless required by applicable law or agreed to in writing, software distributed under the License is distributed on an "AS IS" BASIS, WITHOUT WARRANTIES OR CONDITIONS OF ANY KIND, either express or implied. See the License for the specific language governing permissions and limitations under the License.',
    "GPL-3.0-or-later": "This program is free software: you can redistribute it and/or modify it under the terms of the GNU General Public License as published by the Free Software Foundation, either version 3 of the License, or (at your option) any later version. This program is distributed in the hope that it will be useful, but WITHOUT ANY WARRANTY; without even the implied warranty of MERCHANTABILITY or FITNESS FOR A PARTICULAR PURPOSE. See the GNU General Public License for more details. You should have received a copy of the GNU General Public License along with this program.",
    "BSD-3-Clause": 'Redistribution and use in source and binary forms, with or without modification, are permitted provided that the following conditions are met: 1. Redistributions of source code must retain the above copyright notice, this list of conditions and the following disclaimer. 2. Redistributions in binary form must reproduce the above copyright notice, this list of conditions and the following disclaimer in the documentation and/or other materials provided with the distribution. 3. Neither the name of the copyright holder nor the names of its contributors may be used to endorse or promote products derived from this software without specific prior written permission. THIS SOFTWARE IS PROVIDED BY THE COPYRIGHT HOLDERS AND CONTRIBUTORS "AS IS" AND ANY EXPRESS OR IMPLIED WARRANTIES, INCLUDING, BUT NOT LIMITED TO, THE IMPLIED WARRANTIES OF MERCHANTABILITY AND FITNESS FOR A PARTICULAR PURPOSE ARE DISCLAIMED. IN NO EVENT SHALL THE COPYRIGHT HOLDER OR CONTRIBUTORS BE LIABLE FOR ANY DIRECT, INDIRECT, INCIDENTAL, SPECIAL, EXEMPLARY, OR CONSEQUENTIAL DAMAGES (INCLUDING, BUT NOT LIMITED TO, PROCUREMENT OF SUBSTITUTE GOODS OR SERVICES; LOSS OF USE, DATA, OR PROFITS; OR BUSINESS INTERRUPTION) HOWEVER CAUSED AND ON ANY THEORY OF LIABILITY, WHETHER IN CONTRACT, STRICT LIABILITY, OR TORT (INCLUDING NEGLIGENCE OR OTHERWISE) ARISING IN ANY WAY OUT OF THE USE OF THIS SOFTWARE, EVEN IF ADVISED OF THE POSSIBILITY OF SUCH DAMAGE.',
    "Unlicense": 'This is free and unencumbered software released into the public domain. Anyone is free to copy, modify, publish, use, compile, sell, or distribute this software, either in source code form or as a compiled binary, for any purpose, commercial or non-commercial, and by any means. In jurisdictions that recognize copyright laws, the author or authors of this software dedicate any and all copyright interest in the software to the public domain. We make this dedication for the benefit of the public at large and to the detriment of our heirs and successors. We intend this dedication to be an overt act of relinquishment in perpetuity of all present and future rights to this software under copyright law. THE SOFTWARE IS PROVIDED "AS IS", WITHOUT WARRANTY OF ANY KIND, EXPRESS OR IMPLIED, INCLUDING BUT NOT LIMITED TO THE WARRANTIES OF MERCHANTABILITY, FITNESS FOR A PARTICULAR PURPOSE AND NONINFRINGEMENT. IN NO EVENT SHALL THE AUTHORS BE LIABLE FOR ANY CLAIM, DAMAGES OR OTHER LIABILITY, WHETHER IN AN ACTION OF CONTRACT, TORT OR OTHERWISE, ARISING FROM, OUT OF OR IN CONNECTION WITH THE SOFTWARE OR THE USE OR OTHER DEALINGS IN THE SOFTWARE.',
    "Zlib": "This software is provided 'as-is', without any express or implied warranty. In no event will the authors be held liable for any damages arising from the use of this software. Permission is granted to anyone to use this software for any purpose, including commercial applications, and to alter it and redistribute it freely, subject to the following restrictions: 1. The origin of this software must not be misrepresented; you must not claim that you wrote the original software. If you use this software in a product, an acknowledgment in the product documentation would be appreciated but is not required. 2. Altered source versions must be plainly marked as such, and must not be misrepresented as being the original software. 3. This notice may not be removed or altered from any source distribution.",
    "BSL-1.0": 'Permission is hereby granted, free of charge, to any person or organization obtaining a copy of the software and accompanying documentation covered by this license (the "Software") to use, reproduce, display, distribute, execute, and transmit the Software, and to prepare derivative works of the Software, and to permit third-parties to whom the Software is furnished to do so, all subject to the following: The copyright notices in the Software and this entire statement, including the above license grant, this restriction and the following disclaimer, must be included in all copies of the Software, in whole or in part, and all derivative works of the Software, unless such copies or derivative works are solely in the form of machine-executable object code generated by a source language processor.',
    "AGPL-3.0-or-later": "This program is free software: you can redistribute it and/or modify it under the terms of the GNU Affero General Public License as published by the Free Software Foundation, either version 3 of the License, or (at your option) any later version. This program is distributed in the hope that it will be useful, but WITHOUT ANY WARRANTY; without even the implied warranty of MERCHANTABILITY or FITNESS FOR A PARTICULAR PURPOSE. See the GNU Affero General Public License for more details. You should have received a copy of the GNU Affero General Public License along with this program.",
    "LGPL-2.1-or-later": "This library is free software; you can redistribute it and/or modify it under the terms of the GNU Lesser General Public License as published by the Free Software Foundation; either version 2.1 of the License, or (at your option) any later version. This library is distributed in the hope that it will be useful, but WITHOUT ANY WARRANTY; without even the implied warranty of MERCHANTABILITY or FITNESS FOR A PARTICULAR PURPOSE. See the GNU Lesser General Public License for more details. You should have received a copy of the GNU Lesser General Public License along with this library; if not, write to the Free Software Foundation, Inc., 51 Franklin Street, Fifth Floor, Boston, MA 02110-1301 USA",
    "CC0-1.0 (notice)": "To the extent possible under law, the author has waived all copyright and related or neighboring rights to this work. This work is published from the public domain under CC0",
    "MPL-2.0": "This Source Code Form is subject to the terms of the Mozilla Public License, v. 2.0. If a copy of the MPL was not distributed with this file, You can obtain one at http://mozilla.org/MPL/2.0/.",
    "MIT (notice)": "Released under the MIT License",
    "Apache-2.0 (notice)": "Licensed under the Apache License, Version 2.0",
    "GPL-3.0 (notice)": "This work is licensed under the GNU General Public License, version 3",
    "BSD (notice)": "Use of this source code is governed by a BSD-style license",
    "CC-BY-4.0 (notice)": "This work is licensed under a Creative Commons Attribution 4.0 International License",
    "CC-BY-NC-4.0 (notice)": "Licensed under CC BY-NC 4.0",
    "CC-BY-SA-4.0 (notice)": "Licensed under CC BY-SA 4.0",
}
COMMON = set("the of and to in is a or for it that with as on by this be are at from an not you may any no if was".split())


def normal(text: str) -> tuple[list[str], list[int], list[int]]:
    """Lower-case words of letters and digits, their starts and ends."""
    found = list(WORD.finditer(text))
    return [m.group().lower() for m in found], [m.start() for m in found], [m.end() for m in found]


def increasing(values: list[int]) -> list[int]:
    """Indices of a longest strictly increasing subsequence, by piles."""
    tops, at, back = [], [], []
    for i, v in enumerate(values):
        k = bisect_left(tops, v)
        back.append(at[k - 1] if k else -1)
        if k == len(tops):
            tops.append(v)
            at.append(i)
        else:
            tops[k], at[k] = v, i
    out, i = [], at[-1] if at else -1
    while i >= 0:
        out.append(i)
        i = back[i]
    return out[::-1]


def align(text: list[str], template: list[str]) -> list[tuple[int, int]]:
    """Matched positions (in the text, in the template), increasing in both."""
    out, work = [], [(0, len(text), 0, len(template))]
    while work:
        a, b, c, d = work.pop()
        while a < b and c < d and text[a] == template[c]:
            out.append((a, c))
            a, c = a + 1, c + 1
        while a < b and c < d and text[b - 1] == template[d - 1]:
            b, d = b - 1, d - 1
            out.append((b, d))
        if a >= b or c >= d:
            continue
        once = Counter(text[a:b])
        where = {w: i for i, w in enumerate(text[a:b], a) if once[w] == 1}
        twice = Counter(template[c:d])
        shared = [(where[w], j) for j, w in enumerate(template[c:d], c) if twice[w] == 1 and w in where]
        anchors = [shared[k] for k in increasing([i for i, _ in shared])]
        if not anchors:
            continue
        out += anchors
        for (i, j), (k, m) in zip([(a - 1, c - 1), *anchors], [*anchors, (b, d)], strict=True):
            work.append((i + 1, k, j + 1, m))
    return sorted(out)


class Template:
    def __init__(self, name: str, text: str, coverage: float) -> None:
        self.name, self.words, self.coverage = name, normal(text)[0], coverage
        count = Counter(self.words)
        # its own words: a share of all its words that is larger than what may be missing
        self.own, mass = set(), 0
        for w in sorted(count, key=lambda w: (w in COMMON, -len(w), w)):
            self.own.add(w)
            mass += count[w]
            if mass > (1 - coverage) * len(self.words):
                break
        self.count = count
        self.spots = {w: [k for k, x in enumerate(self.words) if x == w] for w in self.own}
        self.least = len(self.words) - len(self.words) * (1 - coverage)
        self.distinct = set(self.words)

    def possible(self, present: set[str]) -> bool:
        """Whether a text of these words can cover enough: only words that it has can be matched."""
        return bool(present & self.own) and sum(self.count[w] for w in self.distinct & present) >= self.least

    def find(self, words: list[str]) -> list[tuple[int, int, int]]:
        """(first word, last word, matched words) of each stretch that covers enough of the template."""
        out, work = [], [(0, len(words))]
        hits = [i for i, w in enumerate(words) if w in self.own]
        while work:
            a, b = work.pop()
            for k in range(bisect_left(hits, a), bisect_left(hits, b)):
                if found := self._around(words, hits[k], a, b):
                    first, last, _ = found
                    out.append(found)
                    # what lies near before a finding is read again without it
                    work += [(last + 1, b), (max(a, first - 2 * (STRETCH + 1) * len(self.words)), first)]
                    break
        return sorted(out)

    def _around(self, words: list[str], i: int, a: int, b: int) -> tuple[int, int, int] | None:
        """The stretch around an own word, between a and b: from close windows, where no other copy disturbs, to the widest."""
        n, best = len(self.words), None
        low, high = max(a, i - STRETCH * n), min(b, i + STRETCH * n + 2)
        if not self.possible(set(words[low:high])):
            return None
        spots = self.spots[words[i]]
        beside = [(i + d, d) for d in (-1, 1) if a <= i + d < b]
        close = [(i - p, i - p + n) for p in spots if any(0 <= p + d < n and words[k] == self.words[p + d] for k, d in beside)] + [(i - spots[-1] - m, i - spots[0] + n + m) for m in (n // 4, n)]
        for x, y in [*close, (low, high)]:
            x, y = max(low, x), min(high, y)
            count = Counter(words[x:y])
            # no alignment matches a word more often than both have it
            if sum(min(k, count[w]) for w, k in self.count.items()) < self.least or len(pairs := align(words[x:y], self.words)) < self.least:
                continue
            first, last, matched = x + pairs[0][0], x + pairs[-1][0], len(pairs)
            # a wider stretch has to match more, and what it adds must not be strewn: that is another text
            if not best or matched > best[2] and (last - first) - (best[1] - best[0]) <= 2 * STRETCH * (matched - best[2]):
                best = first, last, matched
            if best[2] == n:
                break
        return best


class Scanner:
    def __init__(self, templates: dict[str, str] | None = None, coverage: float = COVERAGE) -> None:
        self.templates = [Template(k, v, coverage) for k, v in sorted((templates or TEMPLATES).items())]
        self.own = set().union(*(t.own for t in self.templates))
        self.hashes = np.unique(tb.hash_words(sorted(self.own - {w for w in self.own if not w.isalpha()})))
        self.digits = any(not any(w.isalpha() for w in t.own) for t in self.templates)

    def scan(self, text: str) -> list[tuple[str, int, int, float, int]]:
        """(license, start, end, coverage, matched words) of each finding; positions count characters."""
        words, start, end = normal(text)
        present = set(words)
        found = []
        for t in self.templates:
            if t.possible(present):
                found += [(-m, -m / len(t.words), a, b, t.name) for a, b, m in t.find(words)]
        out: list[tuple] = []  # in order, none overlaps another
        for m, share, a, b, name in sorted(found):
            k = bisect_left(out, (a,))
            if (k == 0 or out[k - 1][1] < a) and (k == len(out) or b < out[k][0]):
                out.insert(k, (a, b, name, -share, -m))
        return [(name, start[a], end[b], share, m) for a, b, name, share, m in out]


FOUND = "doc_id long, license string, start long, end long, coverage double, matched long"


def _scan(templates: dict[str, str] | None, coverage: float):
    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        scanner = Scanner(templates, coverage)
        kinds = [pa.int64(), pa.string(), pa.int64(), pa.int64(), pa.float64(), pa.int64()]
        for batch in batches:
            for part in tb.slices(batch):
                w = tb.words(part.column(1), lower=True, letters=True)
                place = np.minimum(np.searchsorted(scanner.hashes, w.hash), len(scanner.hashes) - 1)
                hits = np.concatenate([[0], np.cumsum(scanner.hashes[place] == w.hash)])
                some = hits[w.first[1:]] > hits[w.first[:-1]]
                out = []
                for k in np.flatnonzero(some | scanner.digits).tolist():
                    text = part.column(1)[k].as_py()
                    if text:
                        out += [(part.column(0)[k].as_py(), *x) for x in scanner.scan(text)]
                cols = list(zip(*out, strict=True)) if out else [[]] * 6
                yield pa.record_batch([pa.array(c, t) for c, t in zip(cols, kinds, strict=True)], names=[x.split()[0] for x in FOUND.split(", ")])

    return run


def findings(docs: DataFrame, templates: dict[str, str] | None = None, coverage: float = COVERAGE) -> DataFrame:
    """(doc_id, license, start, end, coverage, matched) of every license found in ``docs`` (doc_id, text)."""
    return docs.select(F.col("doc_id").cast("long").alias("doc_id"), "text").mapInArrow(tb.tidy(_scan(templates, coverage)), FOUND)
