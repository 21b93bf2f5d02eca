"""License scan: text segments against licence templates by the Dice coefficient of word bigrams.

A segment is a line, a run of lines between blank ones (a paragraph), a run of paragraphs, the whole
text, or, in a text longer than a template's bounds below, any window of words; each is normalised to
lower-case words of letters and digits. A text within a template's bounds is compared with it as it
stands: no words are cut off it that tell it from the template. A segment's bigram multiset is compared
with a template's: the Dice coefficient is twice the common bigrams over all bigrams of both. A segment with a bigrams can
reach a threshold t with a template of m bigrams only if a * t / (2 - t) <= m <= a * (2 - t) / t:
only templates within these bounds are compared. Reaching it also takes t / (2 - t) of the
template's bigrams. Of each template a few words are chosen that more of its bigrams hold than may be lacking:
a text without any chosen word is passed by (a search for them runs over whole texts first), then a text
without enough of any template's bigrams close enough together. What is left is cut into segments, and a
segment is compared with the templates that it holds enough bigrams of; the best window begins and ends on
one of them. None of these steps drops a match.

Of each (document, template) the best segment is returned, the first of equals. Null and empty
texts match nothing. Rows are scanned one by one: equal rows give equal results. An empty table
gives an empty result; extra columns are ignored.
"""

from __future__ import annotations

import math
import re
from bisect import bisect_left
from collections import Counter, defaultdict

from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from revidx.llm.common import ship, text_blocks

ship(__name__)

#: Wordings of public licences and of the notices that refer to them.
TEMPLATES = {
    "apache-2.0-notice": "Licensed under the Apache License, Version 2.0.",
    "apache-2.0-header": 'Licensed under the Apache License, Version 2.0 (the "License"); you may not use this file except in compliance with the License. You may obtain a copy of the License at http://www.apache.org/licenses/LICENSE-2.0 Unless required by applicable law or agreed to in writing, software distributed under the License is distributed on an "AS IS" BASIS, WITHOUT WARRANTIES OR CONDITIONS OF ANY KIND, either express or implied. See the License for the specific language governing permissions and limitations under the License.',
    "mit-notice": "Released under the MIT License.",
    "mit": 'Permission is hereby granted, free of charge, to any person obtaining a copy of this software and associated documentation files (the "Software"), to deal in the Software without restriction, including without limitation the rights to use, copy, modify, merge, publish, distribute, sublicense, and/or sell copies of the Software, and to permit persons to whom the Software is furnished to do so, subject to the following conditions: The above copyright notice and this permission notice shall be included in all copies or substantial portions of the Software. THE SOFTWARE IS PROVIDED "AS IS", WITHOUT WARRANTY OF ANY KIND, EXPRESS OR IMPLIED, INCLUDING BUT NOT LIMITED TO THE WARRANTIES OF MERCHANTABILITY, FITNESS FOR A PARTICULAR PURPOSE AND NONINFRINGEMENT. IN NO EVENT SHALL THE AUTHORS OR COPYRIGHT HOLDERS BE LIABLE FOR ANY CLAIM, DAMAGES OR OTHER LIABILITY, WHETHER IN AN ACTION OF CONTRACT, TORT OR OTHERWISE, ARISING FROM, OUT OF OR IN CONNECTION WITH THE SOFTWARE OR THE USE OR OTHER DEALINGS IN THE SOFTWARE.',
    "gpl-3.0-notice": "This work is licensed under the GNU General Public License, version 3.",
    "gpl-header": "This program is free software: you can redistribute it and/or modify it under the terms of the GNU General Public License as published by the Free Software Foundation, either version 3 of the License, or (at your option) any later version. This program is distributed in the hope that it will be useful, but WITHOUT ANY WARRANTY; without even the implied warranty of MERCHANTABILITY or FITNESS FOR A PARTICULAR PURPOSE. See the GNU General Public License for more details.",
    "cc-by-nc-4.0-notice": "Licensed under CC BY-NC 4.0.",
    "cc-by-4.0-notice": "This work is licensed under a Creative Commons Attribution 4.0 International License.",
    "cc0-notice": "To the extent possible under law, the author has waived all copyright and related or neighboring rights to this work.",
    "isc": "Permission to use, copy, modify, and/or distribute this software for any purpose with or without fee is hereby granted, provided that the above copyright notice and this permission notice appear in all copies.",
    "bsd-2-conditions": "Redistribution and use in source and binary forms, with or without modification, are permitted provided that the following conditions are met: 1. Redistributions of source code must retain the above copyright notice, this list of conditions and the following disclaimer. 2. Redistributions in binary form must reproduce the above copyright notice, this list of conditions and the following disclaimer in the documentation and/or other materials provided with the distribution.",
    "bsd-2": 'Redistribution and use in source and binary forms, with or without modification, are permitted provided that the following conditions are met: 1. Redistributions of source code must retain the above copyright notice, this list of conditions and the following disclaimer. 2. Redistributions in binary form must reproduce the above copyright notice, this list of conditions and the following disclaimer in the documentation and/or other materials provided with the distribution. THIS SOFTWARE IS PROVIDED BY THE COPYRIGHT HOLDERS AND CONTRIBUTORS "AS IS" AND ANY EXPRESS OR IMPLIED WARRANTIES, INCLUDING, BUT NOT LIMITED TO, THE IMPLIED WARRANTIES OF MERCHANTABILITY AND FITNESS FOR A PARTICULAR PURPOSE ARE DISCLAIMED. IN NO EVENT SHALL THE COPYRIGHT HOLDER OR CONTRIBUTORS BE LIABLE FOR ANY DIRECT, INDIRECT, INCIDENTAL, SPECIAL, EXEMPLARY, OR CONSEQUENTIAL DAMAGES (INCLUDING, BUT NOT LIMITED TO, PROCUREMENT OF SUBSTITUTE GOODS OR SERVICES; LOSS OF USE, DATA, OR PROFITS; OR BUSINESS INTERRUPTION) HOWEVER CAUSED AND ON ANY THEORY OF LIABILITY, WHETHER IN CONTRACT, STRICT LIABILITY, OR TORT (INCLUDING NEGLIGENCE OR OTHERWISE) ARISING IN ANY WAY OUT OF THE USE OF THIS SOFTWARE, EVEN IF ADVISED OF THE POSSIBILITY OF SUCH DAMAGE.',
    "bsd-3": 'Redistribution and use in source and binary forms, with or without modification, are permitted provided that the following conditions are met: 1. Redistributions of source code must retain the above copyright notice, this list of conditions and the following disclaimer. 2. Redistributions in binary form must reproduce the above copyright notice, this list of conditions and the following disclaimer in the documentation and/or other materials provided with the distribution. 3. Neither the name of the copyright holder nor the names of its contributors may be used to endorse or promote products derived from this software without specific prior written permission. THIS SOFTWARE IS PROVIDED BY THE COPYRIGHT HOLDERS AND CONTRIBUTORS "AS IS" AND ANY EXPRESS OR IMPLIED WARRANTIES, INCLUDING, BUT NOT LIMITED TO, THE IMPLIED WARRANTIES OF MERCHANTABILITY AND FITNESS FOR A PARTICULAR PURPOSE ARE DISCLAIMED. IN NO EVENT SHALL THE COPYRIGHT HOLDER OR CONTRIBUTORS BE LIABLE FOR ANY DIRECT, INDIRECT, INCIDENTAL, SPECIAL, EXEMPLARY, OR CONSEQUENTIAL DAMAGES (INCLUDING, BUT NOT LIMITED TO, PROCUREMENT OF SUBSTITUTE GOODS OR SERVICES; LOSS OF USE, DATA, OR PROFITS; OR BUSINESS INTERRUPTION) HOWEVER CAUSED AND ON ANY THEORY OF LIABILITY, WHETHER IN CONTRACT, STRICT LIABILITY, OR TORT (INCLUDING NEGLIGENCE OR OTHERWISE) ARISING IN ANY WAY OUT OF THE USE OF THIS SOFTWARE, EVEN IF ADVISED OF THE POSSIBILITY OF SUCH DAMAGE.',
    "isc-full": 'Permission to use, copy, modify, and/or distribute this software for any purpose with or without fee is hereby granted, provided that the above copyright notice and this permission notice appear in all copies. THE SOFTWARE IS PROVIDED "AS IS" AND THE AUTHOR DISCLAIMS ALL WARRANTIES WITH REGARD TO THIS SOFTWARE INCLUDING ALL IMPLIED WARRANTIES OF MERCHANTABILITY AND FITNESS. IN NO EVENT SHALL THE AUTHOR BE LIABLE FOR ANY SPECIAL, DIRECT, INDIRECT, OR CONSEQUENTIAL DAMAGES OR ANY DAMAGES WHATSOEVER RESULTING FROM LOSS OF USE, DATA OR PROFITS, WHETHER IN AN ACTION OF CONTRACT, NEGLIGENCE OR OTHER TORTIOUS ACTION, ARISING OUT OF OR IN CONNECTION WITH THE USE OR PERFORMANCE OF THIS SOFTWARE.',
    "zlib": "This software is provided 'as-is', without any express or implied warranty. In no event will the authors be held liable for any damages arising from the use of this software. Permission is granted to anyone to use this software for any purpose, including commercial applications, and to alter it and redistribute it freely, subject to the following restrictions: 1. The origin of this software must not be misrepresented; you must not claim that you wrote the original software. If you use this software in a product, an acknowledgment in the product documentation would be appreciated but is not required. 2. Altered source versions must be plainly marked as such, and must not be misrepresented as being the original software. 3. This notice may not be removed or altered from any source distribution.",
    "boost-1.0": 'Permission is hereby granted, free of charge, to any person or organization obtaining a copy of the software and accompanying documentation covered by this license (the "Software") to use, reproduce, display, distribute, execute, and transmit the Software, and to prepare derivative works of the Software, and to permit third-parties to whom the Software is furnished to do so, all subject to the following: The copyright notices in the Software and this entire statement, including the above license grant, this restriction and the following disclaimer, must be included in all copies of the Software, in whole or in part, and all derivative works of the Software, unless such copies or derivative works are solely in the form of machine-executable object code generated by a source language processor.',
    "lgpl-header": "This library is free software; you can redistribute it and/or modify it under the terms of the GNU Lesser General Public License as published by the Free Software Foundation; either version 2.1 of the License, or (at your option) any later version. This library is distributed in the hope that it will be useful, but WITHOUT ANY WARRANTY; without even the implied warranty of MERCHANTABILITY or FITNESS FOR A PARTICULAR PURPOSE. See the GNU Lesser General Public License for more details.",
    "mpl-2.0-notice": "This Source Code Form is subject to the terms of the Mozilla Public License, v. 2.0. If a copy of the MPL was not distributed with this file, You can obtain one at http://mozilla.org/MPL/2.0/.",
    "unlicense": "This is free and unencumbered software released into the public domain. Anyone is free to copy, modify, publish, use, compile, sell, or distribute this software, either in source code form or as a compiled binary, for any purpose, commercial or non-commercial, and by any means.",
    "zlib-conditions": "Permission is granted to anyone to use this software for any purpose, including commercial applications, and to alter it and redistribute it freely, subject to the following restrictions: The origin of this software must not be misrepresented; you must not claim that you wrote the original software. Altered source versions must be plainly marked as such, and must not be misrepresented as being the original software. This notice may not be removed or altered from any source distribution.",
}



def read_templates(spark, path: str) -> dict[str, str]:
    """Templates from a folder of licence texts, named after their files: for licences that are not listed above."""
    files = spark.read.format("binaryFile").option("pathGlobFilter", "*.txt").load(path).select("path", "content").collect()  # a row per licence
    return {f.path.rpartition("/")[2].removesuffix(".txt"): bytes(f.content).decode("utf-8", "replace") for f in files}


_WORD = re.compile(r"[^\W_]+")


def word_list(text: str) -> list[str]:
    return _WORD.findall(text.lower())


def bigrams(text: str) -> Counter:
    w = word_list(text)
    return Counter(zip(w, w[1:], strict=False))


def dice(a: Counter, b: Counter) -> float:
    total = a.total() + b.total()
    return 2 * (a & b).total() / total if total else 0.0


def word_spans(text: str) -> list[tuple[str, int, int]]:
    """(word, start, end) of each word of word_list(text), by positions in text."""
    lower = text.lower()
    if len(lower) == len(text):
        return [(m[0], m.start(), m.end()) for m in _WORD.finditer(lower)]
    source = [i for i, c in enumerate(text) for _ in c.lower()]  # some characters have two in lower case
    return [(m[0], source[m.start()], source[m.end() - 1] + 1) for m in _WORD.finditer(lower)]


def segments(text: str):
    """(kind, start, length) of all segments that TEMPLATES are compared with at 0.8."""
    return Scanner(TEMPLATES, 0.8).segments(text)


class Scanner:
    """Templates ready for comparison at a threshold."""

    def __init__(self, templates: dict[str, str], threshold: float):
        self.threshold = threshold
        self.forms = {name: bigrams(text) for name, text in templates.items()}
        self.sizes = {name: form.total() for name, form in self.forms.items()}
        self.users = defaultdict(list)
        for name, form in self.forms.items():
            for b in form:
                self.users[b].append(name)
        self.pattern = self._pattern()

    def _pattern(self) -> str:
        """Found in every text with a segment that reaches the threshold: for each template some of its words, long ones
        first, without all of which too few of its bigrams are left. Finds any text if a template has too few ASCII words."""
        uses = Counter(w for form in self.forms.values() for w in {w for b in form for w in b})
        picked = set()
        for name, form in self.forms.items():
            # a segment that reaches the threshold lacks at most `spare` of the template's bigrams
            spare, left = self.sizes[name] - self.bounds(name)[0], dict(form)
            holders = defaultdict(list)
            for b in form:
                for w in {w for w in b if w.isascii()}:
                    holders[w].append(b)
            for w in sorted(holders, key=lambda w: (-len(w), uses[w], w)):
                if spare < 0:
                    break
                own = [b for b in holders[w] if b in left]
                if own:
                    picked.add(w)
                    spare -= sum(left.pop(b) for b in own)
            if form and spare >= 0:
                picked.add("")
        # a capital I with a dot is an i in lower case, and a mark that ends the word
        return "(?i)(?:" + "|".join(w[:-1] + "(?:i|\u0130)" if w.endswith("i") else w for w in sorted(picked)) + ")"

    def bounds(self, name: str) -> tuple[int, int]:
        """The least and the most bigrams of a segment that can reach the threshold; the least are needed in common, too."""
        m, t = self.sizes[name], self.threshold
        return math.ceil(m * t / (2 - t) - 1e-9), math.floor(m * (2 - t) / t + 1e-9)

    def segments(self, text: str):
        """(kind, start, length) of lines, paragraphs of several lines, runs of paragraphs, the whole text if it has
        several paragraphs, and the best window of each template that the text is too long for. Runs have enough bigrams
        of some template and its size, windows reach the threshold."""
        words = word_spans(text)
        yield from self._segments(text, words, self._found([w[0] for w in words]))

    def _found(self, words: list[str]) -> dict[str, list[int]]:
        """Where each template's bigrams stand."""
        found, users = defaultdict(list), self.users
        for at, b in [x for x in enumerate(zip(words, words[1:], strict=False)) if x[1] in users]:
            for name in users[b]:
                found[name].append(at)
        return found

    def _reachable(self, words: list[str]) -> dict[str, list[int]]:
        """_found of the templates that have enough of their bigrams, close enough together, for a segment that reaches the threshold."""
        out = {}
        for name, at in self._found(words).items():
            low, high = self.bounds(name)
            if any(b - a < high for a, b in zip(at, at[low - 1 :], strict=False)) and (Counter((words[i], words[i + 1]) for i in at) & self.forms[name]).total() >= low:
                out[name] = at
        return out

    def _segments(self, text: str, words: list, found: dict):
        paragraphs = [(m.start(), m.end()) for m in re.finditer(r"\S[^\n]*(?:\n[^\n]*\S[^\n]*)*", text)]
        lines = [(m.start(), m.end()) for m in re.finditer(r"[^\n]*\S[^\n]*", text)]
        yield from (("line", a, b - a) for a, b in lines)
        yield from (("paragraph", a, b - a) for a, b in paragraphs if "\n" in text[a:b])
        yield from (("paragraphs", a, b - a) for a, b in self._runs(paragraphs, words, found))
        if len(paragraphs) > 1:
            yield "text", 0, len(text)
        for name, at in found.items():
            if len(words) - 1 > self.bounds(name)[1]:
                window = self._window(name, at, words)
                if window:
                    a, b = words[window[0]][1], words[window[1] + 1][2]
                    yield "window", a, b - a

    def _runs(self, paragraphs: list, words: list, found: dict):
        """Runs of two and more paragraphs, but not of all, within the bounds of a template with enough of its bigrams."""
        starts = [w[1] for w in words]
        first = [bisect_left(starts, a) for a, _ in paragraphs] + [len(words)]
        runs = set()
        for name, at in found.items():
            low, high = self.bounds(name)
            if len(at) < low:
                continue
            for i in range(len(paragraphs)):
                if bisect_left(at, first[i] + high) - bisect_left(at, first[i]) < low:
                    continue
                for j in range(max(i + 2, bisect_left(first, first[i] + 1 + low)), len(paragraphs) + 1):
                    if first[j] - first[i] - 1 > high:
                        break
                    if j - i < len(paragraphs) and bisect_left(at, first[j] - 1) - bisect_left(at, first[i]) >= low:
                        runs.add((paragraphs[i][0], paragraphs[j - 1][1]))
        return sorted(runs)

    def _window(self, name: str, at: list[int], words: list):
        """The first and the last bigram of the window of the largest Dice coefficient; of equals, the first that begins."""
        form, m = self.forms[name], self.sizes[name]
        low, high = self.bounds(name)
        best, window = self.threshold, None
        for i in range(len(at) - low + 1):
            if at[i + low - 1] - at[i] >= high:
                continue
            got, common = Counter(), 0
            for j in range(i, len(at)):
                size = at[j] - at[i] + 1
                if size > high:
                    break
                b = words[at[j]][0], words[at[j] + 1][0]
                got[b] += 1
                if got[b] <= form[b]:
                    common += 1
                    d = 2 * common / (m + size)
                    if d > best or d == best and window is None:
                        best, window = d, (at[i], at[j])
            if best == 1:
                break
        return window

    def scan(self, text: str):
        """Best (license, dice, kind, start, length) of each template that some segment of the text reaches."""
        best: dict[str, tuple] = {}
        found = self._reachable(word_list(text))
        if not found:
            return []
        words, bounds = word_spans(text), {name: self.bounds(name) for name in found}
        starts, seen = [w[1] for w in words], set()
        for kind, start, length in self._segments(text, words, found):
            i, j = bisect_left(starts, start), bisect_left(starts, start + length) - 1  # its bigrams
            if (i, j) in seen and kind != "window":  # of equals, the first
                continue
            seen.add((i, j))
            names = [x for x, (low, high) in bounds.items() if low <= j - i <= high and bisect_left(found[x], j) - bisect_left(found[x], i) >= low]
            own = bigrams(text[start : start + length]) if names else None
            for name in names:
                d = dice(own, self.forms[name])
                if d >= self.threshold and (name not in best or d > best[name][0]):
                    best[name] = (d, kind, start, length)
        return sorted((name, *x) for name, x in best.items())


def _scan(templates: dict[str, str], threshold: float):
    def run(batches):
        import pyarrow as pa
        import pyarrow.compute as pc

        scanner = Scanner(templates, threshold)
        for batch in batches:
            for block in text_blocks(batch, "text"):
                texts = pc.fill_null(block.column("text").combine_chunks(), "")
                rows = pc.indices_nonzero(pc.match_substring_regex(texts, scanner.pattern))
                ids = block.column("doc_id").combine_chunks().take(rows).to_pylist()
                out = [(i, *x) for i, text in zip(ids, texts.take(rows).to_pylist(), strict=True) for x in scanner.scan(text)]
                if out:
                    kinds = (pa.int64(), pa.string(), pa.float64(), pa.string(), pa.int64(), pa.int64())
                    yield pa.RecordBatch.from_arrays([pa.array(c, k) for c, k in zip(zip(*out, strict=True), kinds, strict=True)], ["doc_id", "license", "dice", "segment", "start", "length"])

    return run


def scan_licenses(docs: DataFrame, templates: dict[str, str] | None = None, threshold: float = 0.8, doc_id: str = "doc_id", text: str = "text") -> DataFrame:
    """(doc_id, license, dice, segment, start, length): a row per document and matching template."""
    rows = docs.select(F.col(doc_id).cast("bigint").alias("doc_id"), F.col(text).alias("text"))
    return rows.mapInArrow(_scan(templates or TEMPLATES, threshold), "doc_id bigint, license string, dice double, segment string, start bigint, length bigint")
