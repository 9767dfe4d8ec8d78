"""Licence notices in texts, by Dice coefficient over word bigrams.

Each line, each paragraph (lines between empty ones) and the whole text is a passage; a notice
inside a longer line or paragraph is a window of words.
A passage is lower-cased and cut into words; its set of word bigrams is compared with
those of the templates. Two sets of sizes a and b can reach a coefficient d only if
min(a, b) >= d * (a + b) / 2, so a passage meets only the templates whose size lies
between d / (2 - d) and (2 - d) / d times its own, and only those with a bigram in common.

Cases: a null text counts as empty; passages of one word have no bigram and match
nothing; ties go to the first template by name; equal passages are reported at each
place; texts are read whole; an empty table gives no rows; other columns pass through, but one named like the result.
"""

from __future__ import annotations

import re
from collections.abc import Iterator

import pyarrow as pa
from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F
from pyspark.sql import types as T

from ..shipping import ship
from .common import texts_of, tidy

LEAST_DICE = 0.8
WORD = re.compile(r"[^\W_]+")

_MIT = """Permission is hereby granted, free of charge, to any person obtaining a copy of this software and associated documentation files (the "Software"),
    to deal in the Software without restriction, including without limitation the rights to use, copy, modify, merge, publish, distribute, sublicense, and/or
    sell copies of the Software, and to permit persons to whom the Software is furnished to do so, subject to the following conditions:
    The above copyright notice and this permission notice shall be included in all copies or substantial portions of the Software.
    THE SOFTWARE IS PROVIDED "AS IS", WITHOUT WARRANTY OF ANY KIND, EXPRESS OR IMPLIED, INCLUDING BUT NOT LIMITED TO THE WARRANTIES OF MERCHANTABILITY, FITNESS FOR A
    PARTICULAR PURPOSE AND NONINFRINGEMENT. IN NO EVENT SHALL THE AUTHORS OR COPYRIGHT HOLDERS BE LIABLE FOR ANY CLAIM, DAMAGES OR OTHER LIABILITY, WHETHER IN AN ACTION
    OF CONTRACT, TORT OR OTHERWISE, ARISING FROM, OUT OF OR IN CONNECTION WITH THE SOFTWARE OR THE USE OR OTHER DEALINGS IN THE SOFTWARE."""
_BSD_2 = """Redistribution and use in source and binary forms, with or without modification, are permitted provided that the following conditions are met:
    1. Redistributions of source code must retain the above copyright notice, this list of conditions and the following disclaimer.
    2. Redistributions in binary form must reproduce the above copyright notice, this list of conditions and the following disclaimer in the documentation
    and/or other materials provided with the distribution. """
_BSD_3 = """3. Neither the name of the copyright holder nor the names of its contributors may be used to endorse or promote products derived from this software
    without specific prior written permission. """
_BSD_END = """THIS SOFTWARE IS PROVIDED BY THE COPYRIGHT HOLDERS AND CONTRIBUTORS "AS IS" AND ANY EXPRESS OR IMPLIED WARRANTIES, INCLUDING, BUT NOT LIMITED TO, THE IMPLIED
    WARRANTIES OF MERCHANTABILITY AND FITNESS FOR A PARTICULAR PURPOSE ARE DISCLAIMED. IN NO EVENT SHALL THE COPYRIGHT HOLDER OR CONTRIBUTORS BE LIABLE FOR ANY DIRECT,
    INDIRECT, INCIDENTAL, SPECIAL, EXEMPLARY, OR CONSEQUENTIAL DAMAGES (INCLUDING, BUT NOT LIMITED TO, PROCUREMENT OF SUBSTITUTE GOODS OR SERVICES; LOSS OF USE, DATA, OR
    PROFITS; OR BUSINESS INTERRUPTION) HOWEVER CAUSED AND ON ANY THEORY OF LIABILITY, WHETHER IN CONTRACT, STRICT LIABILITY, OR TORT (INCLUDING NEGLIGENCE OR OTHERWISE)
    ARISING IN ANY WAY OUT OF THE USE OF THIS SOFTWARE, EVEN IF ADVISED OF THE POSSIBILITY OF SUCH DAMAGE."""
_ISC_GRANT = "Permission to use, copy, modify, and/or distribute this software for any purpose with or without fee is hereby granted"
_ISC_END = """THE SOFTWARE IS PROVIDED "AS IS" AND THE AUTHOR DISCLAIMS ALL WARRANTIES WITH REGARD TO THIS SOFTWARE INCLUDING ALL IMPLIED WARRANTIES OF MERCHANTABILITY AND
    FITNESS. IN NO EVENT SHALL THE AUTHOR BE LIABLE FOR ANY SPECIAL, DIRECT, INDIRECT, OR CONSEQUENTIAL DAMAGES OR ANY DAMAGES WHATSOEVER RESULTING FROM LOSS OF USE, DATA
    OR PROFITS, WHETHER IN AN ACTION OF CONTRACT, NEGLIGENCE OR OTHER TORTIOUS ACTION, ARISING OUT OF OR IN CONNECTION WITH THE USE OR PERFORMANCE OF THIS SOFTWARE."""


def _gnu(name: str, version: int) -> str:
    """The notice that goes on top of a file under a licence of the GNU family."""
    return f"""This program is free software: you can redistribute it and/or modify it under the terms of the {name} as published by the Free Software Foundation,
        either version {version} of the License, or (at your option) any later version. This program is distributed in the hope that it will be useful, but WITHOUT ANY WARRANTY;
        without even the implied warranty of MERCHANTABILITY or FITNESS FOR A PARTICULAR PURPOSE. See the {name} for more details. You should have received a copy of
        the {name} along with this program. If not, see <https://www.gnu.org/licenses/>."""


# Licence texts and file headers as published, without their copyright lines.
PUBLISHED = {
    "0BSD": f"{_ISC_GRANT}. {_ISC_END}",
    "AGPL-3.0": _gnu("GNU Affero General Public License", 3),
    "Apache-2.0": """Licensed under the Apache License, Version 2.0 (the "License"); you may not use this file except in compliance with the License.
        You may obtain a copy of the License at http://www.apache.org/licenses/LICENSE-2.0 Unless required by applicable law or agreed to in writing, software
        distributed under the License is distributed on an "AS IS" BASIS, WITHOUT WARRANTIES OR CONDITIONS OF ANY KIND, either express or implied.
        See the License for the specific language governing permissions and limitations under the License.""",
    "BSD-2-Clause": _BSD_2 + _BSD_END,
    "BSD-3-Clause": _BSD_2 + _BSD_3 + _BSD_END,
    "BSL-1.0": """Permission is hereby granted, free of charge, to any person or organization obtaining a copy of the software and accompanying documentation covered by
        this license (the "Software") to use, reproduce, display, distribute, execute, and transmit the Software, and to prepare derivative works of the Software, and to
        permit third-parties to whom the Software is furnished to do so, all subject to the following: The copyright notices in the Software and this entire statement,
        including the above license grant, this restriction and the following disclaimer, must be included in all copies of the Software, in whole or in part, and all
        derivative works of the Software, unless such copies or derivative works are solely in the form of machine-executable object code generated by a source language
        processor. THE SOFTWARE IS PROVIDED "AS IS", WITHOUT WARRANTY OF ANY KIND, EXPRESS OR IMPLIED, INCLUDING BUT NOT LIMITED TO THE WARRANTIES OF MERCHANTABILITY,
        FITNESS FOR A PARTICULAR PURPOSE, TITLE AND NON-INFRINGEMENT. IN NO EVENT SHALL THE COPYRIGHT HOLDERS OR ANYONE DISTRIBUTING THE SOFTWARE BE LIABLE FOR ANY DAMAGES
        OR OTHER LIABILITY, WHETHER IN CONTRACT, TORT OR OTHERWISE, ARISING FROM, OUT OF OR IN CONNECTION WITH THE SOFTWARE OR THE USE OR OTHER DEALINGS IN THE SOFTWARE.""",
    "CC0-1.0": "To the extent possible under law, the author has waived all copyright and related or neighboring rights to this work.",
    "GPL-2.0": _gnu("GNU General Public License", 2),
    "GPL-3.0": _gnu("GNU General Public License", 3),
    "ISC": f"{_ISC_GRANT}, provided that the above copyright notice and this permission notice appear in all copies. {_ISC_END}",
    "LGPL-3.0": _gnu("GNU Lesser General Public License", 3),
    "MIT": _MIT,
    "MPL-2.0": """This Source Code Form is subject to the terms of the Mozilla Public License, v. 2.0. If a copy of the MPL was not distributed with this file,
        You can obtain one at https://mozilla.org/MPL/2.0/.""",
    "Unlicense": """This is free and unencumbered software released into the public domain. Anyone is free to copy, modify, publish, use, compile, sell, or distribute this
        software, either in source code form or as a compiled binary, for any purpose, commercial or non-commercial, and by any means. In jurisdictions that recognize
        copyright laws, the author or authors of this software dedicate any and all copyright interest in the software to the public domain. We make this dedication for the
        benefit of the public at large and to the detriment of our heirs and successors. We intend this dedication to be an overt act of relinquishment in perpetuity of all
        present and future rights to this software under copyright law. THE SOFTWARE IS PROVIDED "AS IS", WITHOUT WARRANTY OF ANY KIND, EXPRESS OR IMPLIED, INCLUDING BUT NOT
        LIMITED TO THE WARRANTIES OF MERCHANTABILITY, FITNESS FOR A PARTICULAR PURPOSE AND NONINFRINGEMENT. IN NO EVENT SHALL THE AUTHORS BE LIABLE FOR ANY CLAIM, DAMAGES OR
        OTHER LIABILITY, WHETHER IN AN ACTION OF CONTRACT, TORT OR OTHERWISE, ARISING FROM, OUT OF OR IN CONNECTION WITH THE SOFTWARE OR THE USE OR OTHER DEALINGS IN THE
        SOFTWARE.""",
    "Zlib": """This software is provided 'as-is', without any express or implied warranty. In no event will the authors be held liable for any damages arising from the use
        of this software. Permission is granted to anyone to use this software for any purpose, including commercial applications, and to alter it and redistribute it
        freely, subject to the following restrictions: 1. The origin of this software must not be misrepresented; you must not claim that you wrote the original software. If
        you use this software in a product, an acknowledgment in the product documentation would be appreciated but is not required. 2. Altered source versions must be
        plainly marked as such, and must not be misrepresented as being the original software. 3. This notice may not be removed or altered from any source distribution.""",
}
# One-line references to a licence, in common wording.
REFERENCES = {
    "AGPL-3.0": "This work is licensed under the GNU Affero General Public License, version 3.",
    "Apache-2.0": "Licensed under the Apache License, Version 2.0.",
    "BSD-2-Clause": "Released under the BSD 2-Clause License.",
    "BSD-3-Clause": "Released under the BSD 3-Clause License.",
    "CC-BY-4.0": "Licensed under CC BY 4.0.",
    "CC-BY-NC-4.0": "Licensed under CC BY-NC 4.0.",
    "CC-BY-ND-4.0": "Licensed under CC BY-ND 4.0.",
    "CC-BY-SA-4.0": "Licensed under CC BY-SA 4.0.",
    "GPL-2.0": "This work is licensed under the GNU General Public License, version 2.",
    "GPL-3.0": "This work is licensed under the GNU General Public License, version 3.",
    "LGPL-3.0": "This work is licensed under the GNU Lesser General Public License, version 3.",
    "MIT": "Released under the MIT License.",
    "Unlicense": "This is free and unencumbered software released into the public domain.",
}
TEMPLATES = PUBLISHED | {f"{name} reference": text for name, text in REFERENCES.items()}


def bigrams(text: str) -> frozenset[tuple[str, str]]:
    words = WORD.findall(text.lower())
    return frozenset(zip(words, words[1:]))


def dice(a: frozenset, b: frozenset) -> float:
    return 2 * len(a & b) / (len(a) + len(b)) if a and b else 0.0


def passages(text: str) -> Iterator[tuple[str, int, int]]:
    """(kind, start, end) of the whole text, its paragraphs and its lines, each place once."""
    yield "text", 0, len(text)
    at, begin, lines = 0, 0, 0
    for line in [*text.split("\n"), ""]:
        if line.strip():
            if at or len(line) < len(text):
                yield "line", at, at + len(line)
            lines += 1
        else:
            if lines > 1 and (begin or at - 1 < len(text)):
                yield "paragraph", begin, at - 1
            begin, lines = at + len(line) + 1, 0
        at += len(line) + 1


class Matcher:
    def __init__(self, templates: dict[str, str], least: float):
        self.least = least
        self.templates = [(name, bigrams(text)) for name, text in sorted(templates.items())]
        self.holders: dict[tuple[str, str], list[int]] = {}
        for i, (_, own) in enumerate(self.templates):
            for pair in own:
                self.holders.setdefault(pair, []).append(i)
        sizes = [len(own) for _, own in self.templates]
        # No passage outside these bounds reaches the coefficient with any template.
        self.fewest, self.most = min(sizes) * least / (2 - least), max(sizes) * (2 - least) / least

    def best(self, text: str) -> tuple[str, float] | None:
        words = WORD.findall(text.lower())
        if len(words) - 1 < self.fewest:
            return None
        own = set(zip(words, words[1:]))
        if not self.fewest <= len(own) <= self.most:
            return None
        common: dict[int, int] = {}
        for pair in own & self.holders.keys():
            for i in self.holders[pair]:
                common[i] = common.get(i, 0) + 1
        best = None
        for i, n in sorted(common.items()):
            size = len(self.templates[i][1])
            if min(size, len(own)) * 2 < self.least * (size + len(own)):
                continue
            found = 2 * n / (size + len(own))
            if found >= self.least and (best is None or found > best[1]):
                best = self.templates[i][0], found
        return best

    def scan(self, text: str) -> list[tuple[str, float, str, int, int]]:
        """Passages that match a template, and windows inside passages that do where no matching passage is."""
        found = [(*best, kind, a, b) for kind, a, b in passages(text) if (best := self.best(text[a:b]))]
        return found + [w for w in self.windows(text) if not any(a < w[4] and w[3] < b for _, _, _, a, b in found)]

    def windows(self, text: str) -> list[tuple[str, float, str, int, int]]:
        """The best runs of words, apart from each other, that reach the coefficient with a template.

        A run of w bigrams can reach it with a template of m only if w lies within the size bounds of m
        and at least d * (m + w) / 2 of its bigrams are the template's; the first and the last one are.
        """
        words = WORD.findall(text.lower())
        pairs = list(zip(words, words[1:]))
        at = [i for i, pair in enumerate(pairs) if pair in self.holders]
        if len(at) < self.fewest:
            return []
        held: dict[int, list[int]] = {}
        for i in at:
            for t in self.holders[pairs[i]]:
                held.setdefault(t, []).append(i)
        low, found = self.least / (2 - self.least), []
        for t, places in held.items():
            m = len(self.templates[t][1])
            fewest, most = m * low, m / low
            end = 0
            for start, first in enumerate(places):
                end = max(end, start)
                while end < len(places) and places[end] - first < most:
                    end += 1
                if end - start >= fewest:
                    found += self._run(pairs, places[start:end], t, m)
        chosen: list[tuple[float, int, int, int]] = []
        for score, first, last, t in sorted(found, key=lambda x: (-x[0], x[1], x[2], x[3])):
            if all(last < a or b < first for _, a, b, _ in chosen):
                chosen.append((score, first, last, t))
        if not chosen:
            return []
        spans = [m.span() for m in WORD.finditer(text.lower())] if len(text.lower()) == len(text) else [m.span() for m in WORD.finditer(text)]
        return [(self.templates[t][0], score, "window", spans[a][0], spans[b + 1][1]) for score, a, b, t in sorted(chosen, key=lambda x: x[1])]

    def _run(self, pairs: list[tuple[str, str]], places: list[int], t: int, m: int) -> list[tuple[float, int, int, int]]:
        """The best run that starts at the first place."""
        best, seen, common, size, at = (0.0, 0), set(), 0, 0, places[0]
        for place in places:
            while at <= place:
                if pairs[at] not in seen:
                    seen.add(pairs[at])
                    size += 1
                    common += pairs[at] in self.templates[t][1]
                at += 1
            best = max(best, (2 * common / (m + size), place))
        return [(best[0], places[0], best[1], t)] if best[0] >= self.least else []


NOTICE = T.ArrayType(T.StructType().add("license", T.StringType()).add("dice", T.DoubleType()).add("kind", T.StringType()).add("start", T.LongType()).add("end", T.LongType()))


def scan(documents: DataFrame, templates: dict[str, str] | None = None, least: float = LEAST_DICE) -> DataFrame:
    """Every column of ``documents`` and ``notices``, one entry for each passage that matches a template."""
    documents = documents.drop("notices")
    ship(documents.sparkSession)
    packed = documents.withColumn("text", F.col("text").cast("string")).select(F.struct("*").alias("row"))  # the text goes over once
    schema = T.StructType([packed.schema["row"], T.StructField("notices", NOTICE)])

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        matcher = Matcher(templates or TEMPLATES, least)
        kind = pa.list_(pa.struct([("license", pa.string()), ("dice", pa.float64()), ("kind", pa.string()), ("start", pa.int64()), ("end", pa.int64())]))
        for batch in batches:
            found = [[dict(zip(("license", "dice", "kind", "start", "end"), x, strict=True)) for x in matcher.scan(text)] for text in texts_of(batch.column(0).field("text"))]
            yield pa.RecordBatch.from_arrays([batch.column(0), pa.array(found, kind)], ["row", "notices"])

    return packed.mapInArrow(tidy(run), schema).select(F.col("notices").alias("found_notices"), "row").select("row.*", F.col("found_notices").alias("notices"))


def best_notice() -> Column:
    """The notice of highest coefficient, the earliest and then the shortest of those; a reference counts as its licence."""
    return F.get(F.array_sort(F.transform("notices", lambda n: F.struct((-n["dice"]).alias("less"), n["start"].alias("start"), n["end"].alias("end"), F.regexp_replace(n["license"], " reference$", "").alias("license")))), F.lit(0))


def digests(scanned: DataFrame) -> DataFrame:
    """One row for each document, with its best licence, null where none is found."""
    named = scanned.select("doc_id", F.size("notices").cast("long").alias("n_notices"), best_notice().alias("b"))
    return named.select("doc_id", "n_notices", "b.license", (-F.col("b.less")).alias("dice"), "b.start", "b.end")
