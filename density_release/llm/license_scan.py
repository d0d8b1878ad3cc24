"""Licence scans: Dice coefficient of word bigrams against licence templates.

Text is normalised to lower-case words without punctuation. A template of m bigrams can only reach a Dice coefficient d in
a passage of d/(2-d)*m to (2-d)/d*m bigrams, of which at least d*(length+m)/2 are its own; passages outside these bounds
are never scored. Passages begin and end at one of the template's bigrams, so they are found from its positions alone.
"""

from __future__ import annotations

import math
import re
from bisect import bisect_left
from collections import Counter

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from density_release.llm.common import columns_of, map_batches, table

THRESHOLD = 0.8
_WORD = re.compile(r"[^\W_]+")
#: Names and wording of common licence notices.
TEMPLATES = {
    "apache-2.0": "Licensed under the Apache License, Version 2.0.",
    "apache-2.0-header": "Licensed under the Apache License, Version 2.0 (the License); you may not use this file except in compliance with the License. You may obtain a copy of the License at http://www.apache.org/licenses/LICENSE-2.0",
    "bsd-redistribution": "Redistribution and use in source and binary forms, with or without modification, are permitted provided that the following conditions are met",
    "cc-by-4.0": "Licensed under CC BY 4.0.",
    "cc-by-nc-4.0": "Licensed under CC BY-NC 4.0.",
    "cc-by-sa-4.0": "This work is licensed under a Creative Commons Attribution-ShareAlike 4.0 International License.",
    "gpl-3.0": "This work is licensed under the GNU General Public License, version 3.",
    "gpl-3.0-header": "This program is free software: you can redistribute it and/or modify it under the terms of the GNU General Public License as published by the Free Software Foundation, either version 3 of the License, or (at your option) any later version.",
    "mit": "Released under the MIT License.",
    "mit-permission": "Permission is hereby granted, free of charge, to any person obtaining a copy of this software and associated documentation files (the Software), to deal in the Software without restriction",
    "mit-full": "Permission is hereby granted, free of charge, to any person obtaining a copy of this software and associated documentation files (the Software), to deal in the Software without restriction, including without limitation the rights to use, copy, modify, merge, publish, distribute, sublicense, and/or sell copies of the Software, and to permit persons to whom the Software is furnished to do so, subject to the following conditions: The above copyright notice and this permission notice shall be included in all copies or substantial portions of the Software. THE SOFTWARE IS PROVIDED AS IS, WITHOUT WARRANTY OF ANY KIND, EXPRESS OR IMPLIED, INCLUDING BUT NOT LIMITED TO THE WARRANTIES OF MERCHANTABILITY, FITNESS FOR A PARTICULAR PURPOSE AND NONINFRINGEMENT. IN NO EVENT SHALL THE AUTHORS OR COPYRIGHT HOLDERS BE LIABLE FOR ANY CLAIM, DAMAGES OR OTHER LIABILITY, WHETHER IN AN ACTION OF CONTRACT, TORT OR OTHERWISE, ARISING FROM, OUT OF OR IN CONNECTION WITH THE SOFTWARE OR THE USE OR OTHER DEALINGS IN THE SOFTWARE.",
    "isc-full": "Permission to use, copy, modify, and/or distribute this software for any purpose with or without fee is hereby granted, provided that the above copyright notice and this permission notice appear in all copies. THE SOFTWARE IS PROVIDED AS IS AND THE AUTHOR DISCLAIMS ALL WARRANTIES WITH REGARD TO THIS SOFTWARE INCLUDING ALL IMPLIED WARRANTIES OF MERCHANTABILITY AND FITNESS. IN NO EVENT SHALL THE AUTHOR BE LIABLE FOR ANY SPECIAL, DIRECT, INDIRECT, OR CONSEQUENTIAL DAMAGES OR ANY DAMAGES WHATSOEVER RESULTING FROM LOSS OF USE, DATA OR PROFITS, WHETHER IN AN ACTION OF CONTRACT, NEGLIGENCE OR OTHER TORTIOUS ACTION, ARISING OUT OF OR IN CONNECTION WITH THE USE OR PERFORMANCE OF THIS SOFTWARE.",
    "bsd-2-full": "Redistribution and use in source and binary forms, with or without modification, are permitted provided that the following conditions are met: 1. Redistributions of source code must retain the above copyright notice, this list of conditions and the following disclaimer. 2. Redistributions in binary form must reproduce the above copyright notice, this list of conditions and the following disclaimer in the documentation and/or other materials provided with the distribution. THIS SOFTWARE IS PROVIDED BY THE COPYRIGHT HOLDERS AND CONTRIBUTORS AS IS AND ANY EXPRESS OR IMPLIED WARRANTIES, INCLUDING, BUT NOT LIMITED TO, THE IMPLIED WARRANTIES OF MERCHANTABILITY AND FITNESS FOR A PARTICULAR PURPOSE ARE DISCLAIMED. IN NO EVENT SHALL THE COPYRIGHT HOLDER OR CONTRIBUTORS BE LIABLE FOR ANY DIRECT, INDIRECT, INCIDENTAL, SPECIAL, EXEMPLARY, OR CONSEQUENTIAL DAMAGES (INCLUDING, BUT NOT LIMITED TO, PROCUREMENT OF SUBSTITUTE GOODS OR SERVICES; LOSS OF USE, DATA, OR PROFITS; OR BUSINESS INTERRUPTION) HOWEVER CAUSED AND ON ANY THEORY OF LIABILITY, WHETHER IN CONTRACT, STRICT LIABILITY, OR TORT (INCLUDING NEGLIGENCE OR OTHERWISE) ARISING IN ANY WAY OUT OF THE USE OF THIS SOFTWARE, EVEN IF ADVISED OF THE POSSIBILITY OF SUCH DAMAGE.",
    "zlib-full": "This software is provided as-is, without any express or implied warranty. In no event will the authors be held liable for any damages arising from the use of this software. Permission is granted to anyone to use this software for any purpose, including commercial applications, and to alter it and redistribute it freely, subject to the following restrictions: 1. The origin of this software must not be misrepresented; you must not claim that you wrote the original software. If you use this software in a product, an acknowledgment in the product documentation would be appreciated but is not required. 2. Altered source versions must be plainly marked as such, and must not be misrepresented as being the original software. 3. This notice may not be removed or altered from any source distribution.",
    "mpl-2.0": "This Source Code Form is subject to the terms of the Mozilla Public License, v. 2.0.",
}


def words_of(text: str | None) -> list[str]:
    return _WORD.findall((text or "").lower())


class Template:
    def __init__(self, name: str, text: str, threshold: float):
        words = words_of(text)
        self.name, self.bigrams = name, Counter(zip(words, words[1:]))
        self.size = sum(self.bigrams.values())
        self.least = max(1, math.ceil(threshold / (2 - threshold) * self.size - 1e-9))
        self.most = math.floor((2 - threshold) / threshold * self.size + 1e-9)
        self.need = max(1, math.ceil(threshold * (self.least + self.size) / 2 - 1e-9))


class Scanner:
    """Finds the passages of a text that reach the threshold for each template."""

    def __init__(self, templates: dict[str, str], threshold: float = THRESHOLD):
        self.threshold = threshold
        self.templates = [t for t in (Template(n, x, threshold) for n, x in sorted(templates.items())) if t.size]
        self.index: dict[tuple[str, str], list[int]] = {}
        for k, t in enumerate(self.templates):
            for b in t.bigrams:
                self.index.setdefault(b, []).append(k)

    def scan(self, text: str | None) -> list[tuple[str, int, int, float]]:
        """``(template, first word, words, dice)``; passages of one template do not overlap, the best come first, then the earliest."""
        words = words_of(text)
        pairs, places = list(zip(words, words[1:])), {}
        for i, b in enumerate(pairs):
            if (own := self.index.get(b)) is not None:
                for k in own:
                    places.setdefault(k, []).append(i)
        out = []
        for k, at in sorted(places.items()):
            t = self.templates[k]
            if len(pairs) < t.least or len(at) < t.need:
                continue
            found = []
            for i in range(len(at) - t.need + 1):
                if at[i + t.need - 1] - at[i] >= t.most:
                    continue
                left, shared = dict(t.bigrams), 0
                for j in range(i, len(at)):
                    length = at[j] - at[i] + 1
                    if length > t.most:
                        break
                    if left[pairs[at[j]]] > 0:
                        left[pairs[at[j]]] -= 1
                        shared += 1
                    if length >= t.least and 2 * shared >= self.threshold * (length + t.size) - 1e-9:
                        found.append((-2 * shared / (length + t.size), at[i], length))
            taken: list[tuple[int, int]] = []  # apart and in order: only the neighbours of a place can overlap it
            for dice, first, length in sorted(found):
                at_ = bisect_left(taken, (first, 0))
                if (at_ == 0 or taken[at_ - 1][1] <= first) and (at_ == len(taken) or first + length + 1 <= taken[at_][0]):
                    taken.insert(at_, (first, first + length + 1))
                    out.append((t.name, first, length + 1, -dice))
        return out


MAX_TEMPLATE_BYTES = 64 << 20


def template_table(templates: DataFrame) -> dict[str, str]:
    """Templates from a table ``license, text``; their size is checked, since every task holds them. Rows with a null are left out."""
    rows = templates.where("license IS NOT NULL AND text IS NOT NULL").select("license", "text")
    if (rows.agg(F.sum(F.octet_length("text"))).first()[0] or 0) > MAX_TEMPLATE_BYTES:
        raise ValueError(f"templates of over {MAX_TEMPLATE_BYTES} bytes")
    return {r["license"]: r["text"] for r in rows.orderBy("license", "text").collect()}


def scan_licenses(docs: DataFrame, templates: dict[str, str] | None = None, threshold: float = THRESHOLD) -> DataFrame:
    """``doc_id, license, first_word, n_words, dice``: a row for each passage of ``docs(doc_id, text)`` that matches a template.

    Null and empty texts match nothing. Repeated rows are scanned one by one. Whole texts of any length are read.
    """
    chosen = dict(TEMPLATES if templates is None else templates)

    def make():
        scanner = Scanner(chosen, threshold)

        def step(batch):
            known: dict = {}
            rows = []
            for doc_id, text in zip(batch["doc_id"], batch["text"]):
                if text not in known:
                    known[text] = scanner.scan(text)
                rows += [(doc_id, *hit[:3], round(hit[3], 6)) for hit in known[text]]
            return columns_of(rows, ("doc_id", "license", "first_word", "n_words", "dice"))

        return step

    return map_batches(docs.select("doc_id", "text"), make, f"doc_id {dict(docs.dtypes)['doc_id']}, license string, first_word long, n_words long, dice double")


def op6_license_scan(spark: SparkSession, sf_dir: str) -> DataFrame:
    return scan_licenses(table(spark, sf_dir, "documents"))


QUERIES = {"op6_license_scan": op6_license_scan}
