"""Licence scan by Dice coefficient over word bigrams (operator 8).

Texts and templates are normalised (case, punctuation, runs of space); candidates are runs
of whole lines of a document.  With a threshold t, a run of a bigrams and a template of b
bigrams can only reach t if  b t / (2 - t) <= a <= b (2 - t) / t,  and then at least the
lower bound of its bigrams are the template's.  So a run may start at any line, templates go
where too few of their bigrams are in the text, starts where too few are within the longest
run from there; both follow from the Dice bound, nothing else prunes.

Defined cases: null and empty texts have no hits; a run of one word has no bigram and never
matches; repeated rows give equal rows; of a template's equal runs from one line the shortest
counts, of equal templates the one with the longest run (a whole licence goes before its
part), then the first line, then the first name; extra columns are dropped on entry.
"""

from __future__ import annotations

import re
from bisect import bisect_left
from collections import Counter
from collections.abc import Iterator
from itertools import accumulate

import pyarrow as pa
from pyspark.sql import DataFrame, SparkSession

from finegrain.llm.common import table

THRESHOLD = 0.8

#: Public licence notices, the texts to compare with.
TEMPLATES = {
    "Apache-2.0-notice": "Licensed under the Apache License, Version 2.0.",
    "MIT-notice": "Released under the MIT License.",
    "GPL-3.0-notice": "This work is licensed under the GNU General Public License, version 3.",
    "CC-BY-NC-4.0-notice": "Licensed under CC BY-NC 4.0.",
    "CC-BY-4.0-notice": "This work is licensed under a Creative Commons Attribution 4.0 International License.",
    "CC-BY-SA-4.0-notice": "This work is licensed under a Creative Commons Attribution-ShareAlike 4.0 International License.",
    "MPL-2.0-notice": "This Source Code Form is subject to the terms of the Mozilla Public License, v. 2.0. If a copy of the MPL was not distributed with this file, You can obtain one at https://mozilla.org/MPL/2.0/.",
    "BSD-notice": "Use of this source code is governed by a BSD-style license that can be found in the LICENSE file.",
    "Apache-2.0-header": "Licensed under the Apache License, Version 2.0 (the \"License\"); you may not use this file except in compliance with the License. You may obtain a copy of the License at http://www.apache.org/licenses/LICENSE-2.0 Unless required by applicable law or agreed to in writing, software distributed under the License is distributed on an \"AS IS\" BASIS, WITHOUT WARRANTIES OR CONDITIONS OF ANY KIND, either express or implied. See the License for the specific language governing permissions and limitations under the License.",
    "MIT-permission": "Permission is hereby granted, free of charge, to any person obtaining a copy of this software and associated documentation files (the \"Software\"), to deal in the Software without restriction, including without limitation the rights to use, copy, modify, merge, publish, distribute, sublicense, and/or sell copies of the Software, and to permit persons to whom the Software is furnished to do so, subject to the following conditions: The above copyright notice and this permission notice shall be included in all copies or substantial portions of the Software.",
    "GPL-3.0-header": "This program is free software: you can redistribute it and/or modify it under the terms of the GNU General Public License as published by the Free Software Foundation, either version 3 of the License, or (at your option) any later version.",
    "Unlicense-head": "This is free and unencumbered software released into the public domain. Anyone is free to copy, modify, publish, use, compile, sell, or distribute this software, either in source code form or as a compiled binary, for any purpose, commercial or non-commercial, and by any means.",
    "MIT": "Permission is hereby granted, free of charge, to any person obtaining a copy of this software and associated documentation files (the \"Software\"), to deal in the Software without restriction, including without limitation the rights to use, copy, modify, merge, publish, distribute, sublicense, and/or sell copies of the Software, and to permit persons to whom the Software is furnished to do so, subject to the following conditions: The above copyright notice and this permission notice shall be included in all copies or substantial portions of the Software. THE SOFTWARE IS PROVIDED \"AS IS\", WITHOUT WARRANTY OF ANY KIND, EXPRESS OR IMPLIED, INCLUDING BUT NOT LIMITED TO THE WARRANTIES OF MERCHANTABILITY, FITNESS FOR A PARTICULAR PURPOSE AND NONINFRINGEMENT. IN NO EVENT SHALL THE AUTHORS OR COPYRIGHT HOLDERS BE LIABLE FOR ANY CLAIM, DAMAGES OR OTHER LIABILITY, WHETHER IN AN ACTION OF CONTRACT, TORT OR OTHERWISE, ARISING FROM, OUT OF OR IN CONNECTION WITH THE SOFTWARE OR THE USE OR OTHER DEALINGS IN THE SOFTWARE.",
    "ISC": "Permission to use, copy, modify, and/or distribute this software for any purpose with or without fee is hereby granted, provided that the above copyright notice and this permission notice appear in all copies. THE SOFTWARE IS PROVIDED \"AS IS\" AND THE AUTHOR DISCLAIMS ALL WARRANTIES WITH REGARD TO THIS SOFTWARE INCLUDING ALL IMPLIED WARRANTIES OF MERCHANTABILITY AND FITNESS. IN NO EVENT SHALL THE AUTHOR BE LIABLE FOR ANY SPECIAL, DIRECT, INDIRECT, OR CONSEQUENTIAL DAMAGES OR ANY DAMAGES WHATSOEVER RESULTING FROM LOSS OF USE, DATA OR PROFITS, WHETHER IN AN ACTION OF CONTRACT, NEGLIGENCE OR OTHER TORTIOUS ACTION, ARISING OUT OF OR IN CONNECTION WITH THE USE OR PERFORMANCE OF THIS SOFTWARE.",
    "BSD-2-Clause": "Redistribution and use in source and binary forms, with or without modification, are permitted provided that the following conditions are met: 1. Redistributions of source code must retain the above copyright notice, this list of conditions and the following disclaimer. 2. Redistributions in binary form must reproduce the above copyright notice, this list of conditions and the following disclaimer in the documentation and/or other materials provided with the distribution. THIS SOFTWARE IS PROVIDED BY THE COPYRIGHT HOLDERS AND CONTRIBUTORS \"AS IS\" AND ANY EXPRESS OR IMPLIED WARRANTIES, INCLUDING, BUT NOT LIMITED TO, THE IMPLIED WARRANTIES OF MERCHANTABILITY AND FITNESS FOR A PARTICULAR PURPOSE ARE DISCLAIMED. IN NO EVENT SHALL THE COPYRIGHT HOLDER OR CONTRIBUTORS BE LIABLE FOR ANY DIRECT, INDIRECT, INCIDENTAL, SPECIAL, EXEMPLARY, OR CONSEQUENTIAL DAMAGES (INCLUDING, BUT NOT LIMITED TO, PROCUREMENT OF SUBSTITUTE GOODS OR SERVICES; LOSS OF USE, DATA, OR PROFITS; OR BUSINESS INTERRUPTION) HOWEVER CAUSED AND ON ANY THEORY OF LIABILITY, WHETHER IN CONTRACT, STRICT LIABILITY, OR TORT (INCLUDING NEGLIGENCE OR OTHERWISE) ARISING IN ANY WAY OUT OF THE USE OF THIS SOFTWARE, EVEN IF ADVISED OF THE POSSIBILITY OF SUCH DAMAGE.",
    "Zlib": "This software is provided 'as-is', without any express or implied warranty. In no event will the authors be held liable for any damages arising from the use of this software. Permission is granted to anyone to use this software for any purpose, including commercial applications, and to alter it and redistribute it freely, subject to the following restrictions: 1. The origin of this software must not be misrepresented; you must not claim that you wrote the original software. If you use this software in a product, an acknowledgment in the product documentation would be appreciated but is not required. 2. Altered source versions must be plainly marked as such, and must not be misrepresented as being the original software. 3. This notice may not be removed or altered from any source distribution.",
    "Unlicense": "This is free and unencumbered software released into the public domain. Anyone is free to copy, modify, publish, use, compile, sell, or distribute this software, either in source code form or as a compiled binary, for any purpose, commercial or non-commercial, and by any means. In jurisdictions that recognize copyright laws, the author or authors of this software dedicate any and all copyright interest in the software to the public domain. We make this dedication for the benefit of the public at large and to the detriment of our heirs and successors. We intend this dedication to be an overt act of relinquishment in perpetuity of all present and future rights to this software under copyright law. THE SOFTWARE IS PROVIDED \"AS IS\", WITHOUT WARRANTY OF ANY KIND, EXPRESS OR IMPLIED, INCLUDING BUT NOT LIMITED TO THE WARRANTIES OF MERCHANTABILITY, FITNESS FOR A PARTICULAR PURPOSE AND NONINFRINGEMENT. IN NO EVENT SHALL THE AUTHORS BE LIABLE FOR ANY CLAIM, DAMAGES OR OTHER LIABILITY, WHETHER IN AN ACTION OF CONTRACT, TORT OR OTHERWISE, ARISING FROM, OUT OF OR IN CONNECTION WITH THE SOFTWARE OR THE USE OR OTHER DEALINGS IN THE SOFTWARE.",
}

_WORD = re.compile(r"[^\W_]+(?:\.[^\W_]+)*")


def normal_words(text: str) -> list[str]:
    return _WORD.findall(text.lower())


def bigrams(ws: list[str]) -> Counter:
    return Counter(zip(ws, ws[1:], strict=False))


def dice(a: Counter, b: Counter) -> float:
    total = a.total() + b.total()
    return 2 * (a & b).total() / total if total else 0.0


class Scanner:
    """Templates with their sizes and an index from bigram to the templates that have it."""

    def __init__(self, templates: dict[str, str], threshold: float = THRESHOLD):
        self.threshold = threshold
        self.templates = {k: bigrams(normal_words(v)) for k, v in sorted(templates.items())}
        self.bounds = {k: (v.total() * threshold / (2 - threshold), v.total() * (2 - threshold) / threshold) for k, v in self.templates.items()}
        self.holders: dict[tuple[str, str], list[str]] = {}
        for k, v in self.templates.items():
            for g in v:
                self.holders.setdefault(g, []).append(k)

    def hits(self, text: str | None) -> list[tuple[int, int, str, float]]:
        """(first line, last line, template, dice): for each template the best run at each start, overlaps removed."""
        lines = [normal_words(x) for x in (text or "").split("\n")]
        ws = [w for x in lines for w in x]
        grams = list(zip(ws, ws[1:], strict=False))
        spots: dict[str, list[int]] = {}
        for at, g in enumerate(grams):
            for name in self.holders.get(g, ()):
                spots.setdefault(name, []).append(at)
        found, stop = [], list(accumulate(map(len, lines)))
        for name, at in sorted(spots.items()):
            low, high = self.bounds[name]
            if len(at) < low - 1e-9:
                continue
            for i, first in enumerate(lines):
                a = stop[i] - len(first)
                if first and bisect_left(at, a + high + 1e-9) - bisect_left(at, a) >= low - 1e-9:
                    best = self._best(name, grams, a, i, lines, stop)
                    found += [best] if best else []
        kept: list[tuple[int, int, str, float]] = []
        for h in sorted(found, key=lambda h: (-h[3], h[0] - h[1], h[0], h[2])):
            if all(h[1] < k[0] or h[0] > k[1] for k in kept):
                kept.append(h)
        return sorted(kept)

    def _best(self, name: str, grams: list, a: int, i: int, lines: list, stop: list[int]) -> tuple[int, int, str, float] | None:
        """The run of whole lines from line i on with the highest value, the shortest of equals; shared bigrams are counted as the run grows."""
        (low, high), template, have, shared, at, best = self.bounds[name], self.templates[name], Counter(), 0, a, None
        for j in range(i, len(lines)):
            end = stop[j] - 1
            if end - a > high + 1e-9:
                break
            for g in grams[at:end]:
                if have[g] < template.get(g, 0):
                    shared += 1
                have[g] += 1
            at = max(at, end)
            if end - a >= low - 1e-9 and lines[j]:
                d = 2 * shared / (end - a + template.total())
                if d >= self.threshold and (best is None or d > best[3]):
                    best = (i, j, name, d)
        return best


def scan(docs: DataFrame, templates: dict[str, str] | None = None, threshold: float = THRESHOLD) -> DataFrame:
    """doc_id, n_hits, licences (names, sorted, comma-joined), best_dice, spans (first-last:name, lines from 0)."""
    scanner = Scanner(templates or TEMPLATES, threshold)

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for b in batches:
            hits = [scanner.hits(t.as_py()) for t in b.column("text")]
            yield pa.RecordBatch.from_arrays([
                b.column("doc_id"), pa.array([len(h) for h in hits], pa.int64()), pa.array([",".join(sorted({x[2] for x in h})) for h in hits], pa.string()),
                pa.array([round(max((x[3] for x in h), default=0.0), 6) for h in hits], pa.float64()), pa.array([",".join(f"{x[0]}-{x[1]}:{x[2]}" for x in h) for h in hits], pa.string()),
            ], names=["doc_id", "n_hits", "licences", "best_dice", "spans"])

    return docs.selectExpr("CAST(doc_id AS LONG) AS doc_id", "text").mapInArrow(run, "doc_id long, n_hits long, licences string, best_dice double, spans string")


def op8_license_dice(spark: SparkSession, sf_dir: str) -> DataFrame:
    return scan(table(spark, sf_dir, "documents", "doc_id", "text"))
