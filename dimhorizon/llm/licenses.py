"""License scans by patience alignment.

Words of a stretch of text and of a template are aligned on anchors: words that occur once in either. The longest increasing run of anchors holds,
and the gaps between them are aligned in the same way after equal words at their ends are matched. Of an alignment only a run dense enough counts: the template's words must make up
`dense` of the stretch of text that they span, so that words scattered over a long text are no license. Coverage is the share of the template's words in the longest such run.

A text is searched in windows that overlap by half, each long enough to hold any dense stretch of the template whole; windows that lack too many of its words are passed over, as are templates of whose words the
text lacks more than half (their coverage reads 0). Words are letters, digits and inner dots, lower-cased.

Nulls: a null text is the empty text: no license, coverage 0. Ties between templates go to the longer one, then by name. A null doc_id is carried. Repeated rows are scanned each; other columns are ignored.
"""

from __future__ import annotations

import re
from bisect import bisect_left
from collections import Counter, defaultdict

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from .common import table, texts

# Public licenses and their notices.
_AS_IS = 'THE SOFTWARE IS PROVIDED "AS IS", WITHOUT WARRANTY OF ANY KIND, EXPRESS OR IMPLIED, INCLUDING BUT NOT LIMITED TO THE WARRANTIES OF MERCHANTABILITY, FITNESS FOR A PARTICULAR PURPOSE AND NONINFRINGEMENT.'
_BSD_HEAD = "Redistribution and use in source and binary forms, with or without modification, are permitted provided that the following conditions are met: 1. Redistributions of source code must retain the above copyright notice, this list of conditions and the following disclaimer. 2. Redistributions in binary form must reproduce the above copyright notice, this list of conditions and the following disclaimer in the documentation and/or other materials provided with the distribution."
_BSD_NAME = "3. Neither the name of the copyright holder nor the names of its contributors may be used to endorse or promote products derived from this software without specific prior written permission."
_BSD_TAIL = 'THIS SOFTWARE IS PROVIDED BY THE COPYRIGHT HOLDERS AND CONTRIBUTORS "AS IS" AND ANY EXPRESS OR IMPLIED WARRANTIES, INCLUDING, BUT NOT LIMITED TO, THE IMPLIED WARRANTIES OF MERCHANTABILITY AND FITNESS FOR A PARTICULAR PURPOSE ARE DISCLAIMED. IN NO EVENT SHALL THE COPYRIGHT HOLDER OR CONTRIBUTORS BE LIABLE FOR ANY DIRECT, INDIRECT, INCIDENTAL, SPECIAL, EXEMPLARY, OR CONSEQUENTIAL DAMAGES (INCLUDING, BUT NOT LIMITED TO, PROCUREMENT OF SUBSTITUTE GOODS OR SERVICES; LOSS OF USE, DATA, OR PROFITS; OR BUSINESS INTERRUPTION) HOWEVER CAUSED AND ON ANY THEORY OF LIABILITY, WHETHER IN CONTRACT, STRICT LIABILITY, OR TORT (INCLUDING NEGLIGENCE OR OTHERWISE) ARISING IN ANY WAY OUT OF THE USE OF THIS SOFTWARE, EVEN IF ADVISED OF THE POSSIBILITY OF SUCH DAMAGE.'
TEMPLATES = {
    "all-rights-reserved": "All rights reserved.",
    "apache-2.0-notice": "Licensed under the Apache License, Version 2.0.",
    "apache-2.0": 'Licensed under the Apache License, Version 2.0 (the "License"); you may not use this file except in compliance with the License. You may obtain a copy of the License at http://www.apache.org/licenses/LICENSE-2.0 Unless required by applicable law or agreed to in writing, software distributed under the License is distributed on an "AS IS" BASIS, WITHOUT WARRANTIES OR CONDITIONS OF ANY KIND, either express or implied. See the License for the specific language governing permissions and limitations under the License.',
    "bsd-2-clause": f"{_BSD_HEAD} {_BSD_TAIL}",
    "bsd-3-clause": f"{_BSD_HEAD} {_BSD_NAME} {_BSD_TAIL}",
    "cc-by-nc-4.0": "Licensed under CC BY-NC 4.0.",
    "gpl-3.0-notice": "This work is licensed under the GNU General Public License, version 3.",
    "gpl-3.0": "This program is free software: you can redistribute it and/or modify it under the terms of the GNU General Public License as published by the Free Software Foundation, either version 3 of the License, or (at your option) any later version. This program is distributed in the hope that it will be useful, but WITHOUT ANY WARRANTY; without even the implied warranty of MERCHANTABILITY or FITNESS FOR A PARTICULAR PURPOSE. See the GNU General Public License for more details. You should have received a copy of the GNU General Public License along with this program. If not, see <https://www.gnu.org/licenses/>.",
    "isc": 'Permission to use, copy, modify, and/or distribute this software for any purpose with or without fee is hereby granted, provided that the above copyright notice and this permission notice appear in all copies. THE SOFTWARE IS PROVIDED "AS IS" AND THE AUTHOR DISCLAIMS ALL WARRANTIES WITH REGARD TO THIS SOFTWARE INCLUDING ALL IMPLIED WARRANTIES OF MERCHANTABILITY AND FITNESS. IN NO EVENT SHALL THE AUTHOR BE LIABLE FOR ANY SPECIAL, DIRECT, INDIRECT, OR CONSEQUENTIAL DAMAGES OR ANY DAMAGES WHATSOEVER RESULTING FROM LOSS OF USE, DATA OR PROFITS, WHETHER IN AN ACTION OF CONTRACT, NEGLIGENCE OR OTHER TORTIOUS ACTION, ARISING OUT OF OR IN CONNECTION WITH THE USE OR PERFORMANCE OF THIS SOFTWARE.',
    "mit-notice": "Released under the MIT License.",
    "mit": f'Permission is hereby granted, free of charge, to any person obtaining a copy of this software and associated documentation files (the "Software"), to deal in the Software without restriction, including without limitation the rights to use, copy, modify, merge, publish, distribute, sublicense, and/or sell copies of the Software, and to permit persons to whom the Software is furnished to do so, subject to the following conditions: The above copyright notice and this permission notice shall be included in all copies or substantial portions of the Software. {_AS_IS} IN NO EVENT SHALL THE AUTHORS OR COPYRIGHT HOLDERS BE LIABLE FOR ANY CLAIM, DAMAGES OR OTHER LIABILITY, WHETHER IN AN ACTION OF CONTRACT, TORT OR OTHERWISE, ARISING FROM, OUT OF OR IN CONNECTION WITH THE SOFTWARE OR THE USE OR OTHER DEALINGS IN THE SOFTWARE.',
    "unlicense": "This is free and unencumbered software released into the public domain. Anyone is free to copy, modify, publish, use, compile, sell, or distribute this software, either in source code form or as a compiled binary, for any purpose, commercial or non-commercial, and by any means.",
    "zlib": "This software is provided 'as-is', without any express or implied warranty. In no event will the authors be held liable for any damages arising from the use of this software. Permission is granted to anyone to use this software for any purpose, including commercial applications, and to alter it and redistribute it freely, subject to the following restrictions: 1. The origin of this software must not be misrepresented; you must not claim that you wrote the original software. If you use this software in a product, an acknowledgment in the product documentation would be appreciated but is not required. 2. Altered source versions must be plainly marked as such, and must not be misrepresented as being the original software. 3. This notice may not be removed or altered from any source distribution.",
}
_WORD = re.compile(r"[^\W_]+(?:\.[^\W_]+)*")


def words(text: str) -> list[str]:
    return _WORD.findall(text.lower())


def _rising(seconds: list[int]) -> list[int]:
    """Indices of a longest increasing subsequence."""
    tails, at, back = [], [], []
    for i, v in enumerate(seconds):
        k = bisect_left(tails, v)
        if k == len(tails):
            tails.append(v)
            at.append(i)
        else:
            tails[k], at[k] = v, i
        back.append(at[k - 1] if k else -1)
    out, i = [], at[-1] if at else -1
    while i >= 0:
        out.append(i)
        i = back[i]
    return out[::-1]


def places_of(text: list[str], vocabulary) -> dict[str, list[int]]:
    """Where the words of the vocabulary stand in the text."""
    out: dict[str, list[int]] = {}
    for p, w in enumerate(text):
        if w in vocabulary:
            out.setdefault(w, []).append(p)
    return out


def align(a: list[str], b: list[str], places: dict[str, list[int]], first: int = 0, end: int | None = None) -> list[tuple[int, int]]:
    """Matched positions of a in b[first:end], rising in both; places has those of a's words in b."""
    out, todo = [], [(0, len(a), first, len(b) if end is None else end, False)]
    while todo:
        i, j, k, m, inner = todo.pop()
        if inner:  # a gap: equal words at its ends match
            while i < j and k < m and a[i] == b[k]:
                out.append((i, k))
                i, k = i + 1, k + 1
            while i < j and k < m and a[j - 1] == b[m - 1]:
                j, m = j - 1, m - 1
                out.append((j, m))
        if i >= j or k >= m:
            continue
        anchors = []
        own = Counter(a[i:j])
        for p in range(i, j):
            if own[a[p]] == 1 and (at := places.get(a[p])):
                x = bisect_left(at, k)
                if x < len(at) and at[x] < m and (x + 1 == len(at) or at[x + 1] >= m):
                    anchors.append((p, at[x]))
        if not anchors:
            continue
        held = [anchors[x] for x in _rising([q for _, q in anchors])]
        out += held
        edges = [(i - 1, k - 1), *held, (j, m)]
        todo += [(p + 1, r, q + 1, s, True) for (p, q), (r, s) in zip(edges, edges[1:])]
    return sorted(out)


def densest(at: list[int], dense: float) -> tuple[int, int]:
    """[i, j) of the longest run of rising positions that makes up `dense` of the stretch that it spans; the first of equals."""
    x = np.asarray(at)
    n = np.arange(len(x))
    opens, closes = n - dense * x, n + 1 - dense * (x + 1)  # a run i..j is dense if closes[j] >= opens[i]
    low = np.minimum.accumulate(opens)
    # the first i whose opening is low enough: the running minimum falls, so it can be searched
    first = np.searchsorted(-low, -(closes + 1e-9), "left")
    size = np.where(first <= n, n + 1 - first, 0)
    j = int(np.argmax(size))
    return int(first[j]), j + 1


def most_coverage(places: dict[str, list[int]], own: Counter) -> float:
    """No alignment covers more than the words that both have."""
    return sum(min(n, len(places[w])) for w, n in own.items() if w in places) / max(1, sum(own.values()))


def _windows(n: int, places: dict[str, list[int]], own: Counter, size: int) -> list[tuple[float, int, int]]:
    """(most coverage, first, end) of the windows of 2 * size words, every size words, best first."""
    cells: dict[int, Counter] = defaultdict(Counter)
    for w in own:
        for p in places.get(w, ()):
            cells[p // size][w] += 1
    total, out = sum(own.values()), []
    for c in {k for c in cells for k in (c - 1, c)}:
        left, right = cells.get(c, ()), cells.get(c + 1, ())
        bound = sum(min(m, (left[w] if left else 0) + (right[w] if right else 0)) for w, m in own.items()) / total
        out.append((bound, max(0, c * size), min(n, (c + 2) * size)))
    return sorted(out, key=lambda t: (-t[0], t[1]))


def scan(text: list[str], template: list[str], places: dict[str, list[int]], own: Counter, dense: float = 0.6) -> tuple[float, int, int]:
    """(coverage, first word, end word) of the template in the text."""
    best = (0.0, 0, 0)
    if not template:
        return best
    todo = _windows(len(text), places, own, int(len(template) / dense) + 1)
    for bound, i, j in todo:
        if bound <= best[0]:
            break
        spans = [(i, j)]
        inside = {w: at[bisect_left(at, i) : bisect_left(at, j)] for w in own if (at := places.get(w))}
        shared = {w: at for w, at in inside.items() if at}
        if not any(len(at) == 1 and own[w] == 1 for w, at in shared.items()):
            # every shared word repeats: the window is cut midway between the places of its rarest one
            at = shared[min(shared, key=lambda w: (len(shared[w]), own[w], w))]
            cuts = [i, *((p + q + 1) // 2 for p, q in zip(at, at[1:])), j]
            spans = list(zip(cuts, cuts[1:]))
        for s, e in spans:
            got = align(template, text, places, s, e)
            if got:
                a, b = densest([q for _, q in got], dense)
                if (b - a) / len(template) > best[0]:
                    best = ((b - a) / len(template), got[a][1], got[b - 1][1] + 1)
    return best


def scan_licenses(docs: DataFrame, templates: dict[str, str] | None = None, least: float = 0.8, dense: float = 0.6) -> DataFrame:
    """(doc_id, license, coverage, first_word, end_word, licenses): the best template of each whole text, and all covered to `least`.

    license is null where the best coverage is under `least`.
    """
    own = {k: words(v) for k, v in (templates or TEMPLATES).items()}
    order = sorted(own, key=lambda k: (-len(own[k]), k))
    counts = {k: Counter(v) for k, v in own.items()}
    vocabulary = set().union(*map(set, own.values()))
    names = ["doc_id", "license", "coverage", "first_word", "end_word", "licenses"]

    def run(batches):
        for b in batches:
            rows = []
            for doc, text in zip(b.column("doc_id").to_pylist(), texts(b.column("text"))):
                w = words(text)
                at = places_of(w, vocabulary)
                best, name, every = (0.0, 0, 0), None, []
                # templates that could cover most first; one that can't reach the best so far nor `least` changes nothing
                for bound, i, k in sorted((-most_coverage(at, counts[k]), i, k) for i, k in enumerate(order)) if at else ():
                    if -bound < max(0.5, min(best[0], least)):
                        break
                    got = scan(w, own[k], at, counts[k], dense)
                    if got[0] > best[0] or got[0] == best[0] and name and i < order.index(name):
                        best, name = got, k
                    if got[0] >= least:
                        every.append(k)
                rows.append((doc, name if best[0] >= least else None, *best, ",".join(sorted(every))))
            kinds = [pa.int64(), pa.string(), pa.float64(), pa.int64(), pa.int64(), pa.string()]
            cols = list(zip(*rows)) or [()] * len(names)
            yield pa.RecordBatch.from_arrays([pa.array(c, t) for c, t in zip(cols, kinds)], names=names)

    return docs.select(F.col("doc_id").cast("long").alias("doc_id"), F.col("text").cast("string").alias("text")).mapInArrow(run, "doc_id long, license string, coverage double, first_word long, end_word long, licenses string")


def op6_patience_licenses(spark: SparkSession, sf_dir: str) -> DataFrame:
    return scan_licenses(table(spark, sf_dir, "documents"))
