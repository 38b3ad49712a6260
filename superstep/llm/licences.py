"""Licence scans: whole files, headers and notices inside texts against templates by TF-IDF cosine, then inheritance from the nearest directory above.

A text is compared whole, and by windows that are as long as each template: one at its beginning (a header), one from each line with a cue word on. A
term weighs by how few documents of the corpus hold it.
"""

from __future__ import annotations

import math
import re
from collections import Counter
from collections.abc import Iterator

import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from superstep.llm.common import map_batches

#: A text counts as under a licence from this cosine on; of templates within so much of the best the longest counts, since a licence may hold another's words and more.
COSINE, CLOSE = 0.6, 0.05
_CUE = re.compile(r"licen[sc]e|copyright|permission|warrant|redistribut|public domain|creative commons|\bcc\b|spdx|rights reserved", re.I)
_TERM = re.compile(r"[a-z0-9]+(?:[.-][a-z0-9]+)*")
#: A version is one term, however it is written.
_VERSION = re.compile(r"\bv(?:ersion|\.)?[\s,]*([0-9])(?:\.0\b)?")
_WORD = re.compile(r"[a-z0-9.-]+")

_WARRANTY = (
    "THIS SOFTWARE IS PROVIDED BY THE COPYRIGHT HOLDERS AND CONTRIBUTORS AS IS AND ANY EXPRESS OR IMPLIED WARRANTIES, INCLUDING, BUT NOT LIMITED TO, THE IMPLIED WARRANTIES OF MERCHANTABILITY AND FITNESS FOR A PARTICULAR PURPOSE "
    "ARE DISCLAIMED. IN NO EVENT SHALL THE COPYRIGHT HOLDER OR CONTRIBUTORS BE LIABLE FOR ANY DIRECT, INDIRECT, INCIDENTAL, SPECIAL, EXEMPLARY, OR CONSEQUENTIAL DAMAGES (INCLUDING, BUT NOT LIMITED TO, PROCUREMENT OF SUBSTITUTE "
    "GOODS OR SERVICES; LOSS OF USE, DATA, OR PROFITS; OR BUSINESS INTERRUPTION) HOWEVER CAUSED AND ON ANY THEORY OF LIABILITY, WHETHER IN CONTRACT, STRICT LIABILITY, OR TORT (INCLUDING NEGLIGENCE OR OTHERWISE) ARISING IN ANY WAY OUT "
    "OF THE USE OF THIS SOFTWARE, EVEN IF ADVISED OF THE POSSIBILITY OF SUCH DAMAGE."
)
_BSD = (
    "Redistribution and use in source and binary forms, with or without modification, are permitted provided that the following conditions are met: Redistributions of source code must retain the above copyright notice, this list of "
    "conditions and the following disclaimer. Redistributions in binary form must reproduce the above copyright notice, this list of conditions and the following disclaimer in the documentation and/or other materials provided with the distribution."
)
_ENDORSE = "Neither the name of the copyright holder nor the names of its contributors may be used to endorse or promote products derived from this software without specific prior written permission."


def _free_software(name: str, version: str, kind: str = "program", paragraphs: int = 3) -> str:
    """The notice that the makers of the family ask for, or its first paragraphs."""
    return " ".join(_free_software_parts(name, version, kind)[:paragraphs])


def _free_software_parts(name: str, version: str, kind: str) -> list[str]:
    return [
        f"This {kind} is free software: you can redistribute it and/or modify it under the terms of the {name} as published by the Free Software Foundation, either version {version} of the License, or (at your option) any later version.",
        f"This {kind} is distributed in the hope that it will be useful, but WITHOUT ANY WARRANTY; without even the implied warranty of MERCHANTABILITY or FITNESS FOR A PARTICULAR PURPOSE. See the {name} for more details.",
        f"You should have received a copy of the {name} along with this {kind}.",
    ]


_GPL, _LGPL, _AGPL = "GNU General Public License", "GNU Lesser General Public License", "GNU Affero General Public License"
_GRANT = (
    "Permission is hereby granted, free of charge, to any person obtaining a copy of this software and associated documentation files (the Software), to deal in the Software without restriction, including without limitation the rights to "
    "use, copy, modify, merge, publish, distribute, sublicense, and/or sell copies of the Software, and to permit persons to whom the Software is furnished to do so, subject to the following conditions: The above copyright notice and this "
    "permission notice shall be included in all copies or substantial portions of the Software."
)
_AS_IS = (
    "THE SOFTWARE IS PROVIDED AS IS, WITHOUT WARRANTY OF ANY KIND, EXPRESS OR IMPLIED, INCLUDING BUT NOT LIMITED TO THE WARRANTIES OF MERCHANTABILITY, FITNESS FOR A PARTICULAR PURPOSE AND NONINFRINGEMENT. IN NO EVENT SHALL THE AUTHORS OR "
    "COPYRIGHT HOLDERS BE LIABLE FOR ANY CLAIM, DAMAGES OR OTHER LIABILITY, WHETHER IN AN ACTION OF CONTRACT, TORT OR OTHERWISE, ARISING FROM, OUT OF OR IN CONNECTION WITH THE SOFTWARE OR THE USE OR OTHER DEALINGS IN THE SOFTWARE."
)
_ISC = (
    "Permission to use, copy, modify, and/or distribute this software for any purpose with or without fee is hereby granted, provided that the above copyright notice and this permission notice appear in all copies. THE SOFTWARE IS PROVIDED "
    "AS IS AND THE AUTHOR DISCLAIMS ALL WARRANTIES WITH REGARD TO THIS SOFTWARE INCLUDING ALL IMPLIED WARRANTIES OF MERCHANTABILITY AND FITNESS."
)
_APACHE = (
    "Licensed under the Apache License, Version 2.0 (the License); you may not use this file except in compliance with the License. You may obtain a copy of the License at http://www.apache.org/licenses/LICENSE-2.0 Unless required by "
    "applicable law or agreed to in writing, software distributed under the License is distributed on an AS IS BASIS, WITHOUT WARRANTIES OR CONDITIONS OF ANY KIND, either express or implied. See the License for the specific language "
    "governing permissions and limitations under the License."
)

#: Notices and texts of well-known licences, several each.
TEMPLATES = [
    ("Apache-2.0", "Licensed under the Apache License, Version 2.0"), ("Apache-2.0", _APACHE), ("Apache-2.0", "SPDX-License-Identifier: Apache-2.0"),
    ("MIT", "Released under the MIT License"), ("MIT", "Licensed under the MIT License"), ("MIT", _GRANT + " " + _AS_IS), ("MIT", "MIT License Copyright (c) " + _GRANT), ("MIT", "SPDX-License-Identifier: MIT"),
    ("GPL-3.0", "This work is licensed under the GNU General Public License, version 3"), ("GPL-3.0", _free_software(_GPL, "3")), ("GPL-3.0", "GNU GENERAL PUBLIC LICENSE Version 3, 29 June 2007"), ("GPL-3.0", "SPDX-License-Identifier: GPL-3.0-only"),
    ("GPL-2.0", "This program is licensed under the GNU General Public License, version 2"), ("GPL-2.0", _free_software(_GPL, "2")), ("GPL-2.0", "GNU GENERAL PUBLIC LICENSE Version 2, June 1991"), ("GPL-2.0", "SPDX-License-Identifier: GPL-2.0-only"),
    *((name, _free_software(full, version, kind, n)) for n in (1, 2) for name, full, version, kind in (("GPL-3.0", _GPL, "3", "program"), ("GPL-2.0", _GPL, "2", "program"), ("LGPL-3.0", _LGPL, "3", "library"), ("LGPL-2.1", _LGPL, "2.1", "library"), ("AGPL-3.0", _AGPL, "3", "program"))),
    ("GPL-2.0", _free_software(_GPL, "2") + " if not, write to the Free Software Foundation, Inc., 51 Franklin Street, Fifth Floor, Boston, MA 02110-1301 USA."),
    ("LGPL-3.0", "Licensed under the GNU Lesser General Public License, version 3"), ("LGPL-3.0", _free_software(_LGPL, "3", "library")), ("LGPL-3.0", "GNU LESSER GENERAL PUBLIC LICENSE Version 3, 29 June 2007"),
    ("LGPL-2.1", _free_software(_LGPL, "2.1", "library")), ("LGPL-2.1", "GNU LESSER GENERAL PUBLIC LICENSE Version 2.1, February 1999"),
    ("AGPL-3.0", "Licensed under the GNU Affero General Public License, version 3"), ("AGPL-3.0", _free_software(_AGPL, "3")), ("AGPL-3.0", "GNU AFFERO GENERAL PUBLIC LICENSE Version 3, 19 November 2007"),
    ("MPL-2.0", "This Source Code Form is subject to the terms of the Mozilla Public License, v. 2.0. If a copy of the MPL was not distributed with this file, You can obtain one at http://mozilla.org/MPL/2.0/."), ("MPL-2.0", "Mozilla Public License Version 2.0"),
    ("BSD-2-Clause", _BSD + " " + _WARRANTY), ("BSD-2-Clause", _BSD), ("BSD-2-Clause", "Released under the BSD 2-Clause License"),
    ("BSD-3-Clause", _BSD + " " + _ENDORSE + " " + _WARRANTY), ("BSD-3-Clause", _BSD + " " + _ENDORSE), ("BSD-3-Clause", "Released under the BSD 3-Clause License"),
    ("ISC", _ISC), ("ISC", "Released under the ISC License"),
    ("Unlicense", "This is free and unencumbered software released into the public domain. Anyone is free to copy, modify, publish, use, compile, sell, or distribute this software, for any purpose, commercial or non-commercial, and by any means."),
    ("CC-BY-4.0", "Licensed under CC BY 4.0"), ("CC-BY-4.0", "This work is licensed under a Creative Commons Attribution 4.0 International License"),
    ("CC-BY-SA-4.0", "Licensed under CC BY-SA 4.0"), ("CC-BY-SA-4.0", "This work is licensed under a Creative Commons Attribution-ShareAlike 4.0 International License"),
    ("CC-BY-NC-4.0", "Licensed under CC BY-NC 4.0"), ("CC-BY-NC-4.0", "This work is licensed under a Creative Commons Attribution-NonCommercial 4.0 International License"),
    ("CC0-1.0", "Dedicated to the public domain under CC0 1.0"), ("CC0-1.0", "CC0 1.0 Universal Public Domain Dedication"),
    ("Proprietary", "Copyright. All rights reserved. No part may be reproduced without permission"), ("Proprietary", "All rights reserved"),
]


def terms(text: str) -> list[str]:
    """Lower-cased words and numbers in order; a version is one term, single signs (numbers of clauses) are none."""
    return [w for w in _TERM.findall(_VERSION.sub(r" version-\1 ", text.lower())) if len(w) > 1]


def document_counts(files: DataFrame, templates: list[tuple[str, str]], text: str = "text") -> tuple[int, dict[str, int]]:
    """How many documents there are, and how many hold each term of a template: over all of them, one narrow pass. What reaches the driver is one number a template term."""
    wanted = frozenset(w for _, t in templates for w in terms(t))

    def count(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        n: Counter = Counter()
        for batch in batches:
            for at in range(0, batch.num_rows, 64):
                for t in batch.column(0).slice(at, 64).to_pylist():
                    n[""] += 1
                    if t:
                        low = t.lower()
                        held = wanted.intersection(w.strip(".-") for w in _WORD.findall(low)) if _CUE.search(low) is None else wanted.intersection(terms(low))
                        n.update(held)
        yield pa.RecordBatch.from_arrays([pa.array(list(n), pa.string()), pa.array(list(n.values()), pa.int64())], ["term", "n"])

    found = {r["term"]: r["n"] for r in files.select(files[text].alias("text")).mapInArrow(count, "term string, n bigint").groupBy("term").agg(F.sum("n").alias("n")).collect()}
    return found.pop("", 0), found


class Templates:
    """Sparse TF-IDF vectors of unit length; a term weighs log((1 + documents) / (1 + documents with it)) + 1."""

    def __init__(self, templates: list[tuple[str, str]], documents: int, counts: dict[str, int]):
        self.weight = {w: math.log((1 + documents) / (1 + counts.get(w, 0))) + 1 for _, t in templates for w in terms(t)}
        self.other = math.log(1 + documents) + 1
        self.names, bags = [n for n, _ in templates], [Counter(terms(t)) for _, t in templates]
        self.sizes, self.vectors = [sum(b.values()) for b in bags], [self.vector(b) for b in bags]
        self.by_size = {n: [k for k, m in enumerate(self.sizes) if m == n] for n in sorted(set(self.sizes))}

    def vector(self, bag: Counter) -> dict[str, float]:
        x = {w: n * self.weight.get(w, self.other) for w, n in bag.items()}
        size = math.sqrt(sum(v * v for v in x.values())) or 1.0
        return {w: v / size for w, v in x.items()}

    def cosines(self, bag: Counter, templates: list[int]) -> list[tuple[float, int]]:
        """The cosine with each of these templates, and its place."""
        x = self.vector(bag)
        return [(sum(v * x[w] for w, v in self.vectors[k].items() if w in x), k) for k in templates]

    def best(self, text: str | None) -> tuple[str | None, float]:
        """The closest template over a whole text, its header and its notices, and its cosine; of several within ``CLOSE`` of the closest the longest (ties: the closest, then the first listed)."""
        if not text or not _CUE.search(text):
            return None, 0.0
        words, starts = [], set()
        for k, line in enumerate(text.split("\n")):
            if k == 0 or _CUE.search(line):
                starts.add(len(words))
            words += terms(line)
        found = [0.0] * len(self.names)
        for c, k in self.cosines(Counter(words), list(range(len(self.names)))):
            found[k] = c
        for size, own in self.by_size.items():
            for window in {tuple(words[a : a + size]) for a in starts}:  # copies of a notice are compared once
                for c, k in self.cosines(Counter(window), own):
                    found[k] = max(found[k], c)
        top = max(found)
        if top < COSINE:
            return None, top
        c, k = max(((c, k) for k, c in enumerate(found) if c >= max(COSINE, top - CLOSE)), key=lambda x: (self.sizes[x[1]], x[0], -x[1]))
        return self.names[k], round(c, 9)  # so that equal ones are equal


def scan(files: DataFrame, path: str = "path", text: str = "text", templates: list[tuple[str, str]] | None = None, carry: tuple[str, ...] = ()) -> DataFrame:
    """``path, licence, cosine`` (and ``carry``) for every row: what the text itself says, null below ``COSINE``. No shuffle; a null text says nothing, nor does one without a cue word."""
    chosen = templates or TEMPLATES
    documents, counts = document_counts(files, chosen, text)

    def make():
        known = Templates(chosen, documents, counts)

        def each(batch: pa.RecordBatch) -> pa.RecordBatch:
            found = [known.best(t) for t in batch.column(1).to_pylist()]
            return pa.RecordBatch.from_arrays([batch.column(0), pa.array([a for a, _ in found], pa.string()), pa.array([b for _, b in found], pa.float64()), *batch.columns[2:]], ["path", "licence", "cosine", *batch.schema.names[2:]])

        return each

    rows = files.select(files[path].cast("string").alias("path"), files[text].alias("text"), *(files[c] for c in carry))
    more = "".join(f", `{c}` {files.schema[c].dataType.simpleString()}" for c in carry)
    return map_batches(rows, make, f"path string, licence string, cosine double{more}")


def inherit(scanned: DataFrame, is_licence_file) -> DataFrame:
    """Adds ``origin`` (own, inherited or null), ``from_dir``, and fills ``licence`` from the nearest directory above with a licence file.

    Directories, not files, are joined with their ancestors: a directory of a million files is one row. Of several licence files in one directory the highest
    cosine counts (ties: the first licence by name). A null path inherits nothing.
    """
    folder = F.regexp_replace("path", "/?[^/]*$", "")
    rows = scanned.withColumn("__dir", folder)
    given = rows.filter(is_licence_file & F.col("licence").isNotNull() & F.col("path").isNotNull()).groupBy("__dir").agg(F.min_by("licence", F.struct(-F.col("cosine"), "licence")).alias("__given")).withColumnRenamed("__dir", "__from")
    dirs = rows.select("__dir").filter("__dir IS NOT NULL").distinct()
    parts = F.split("__dir", "/")
    above = dirs.withColumn("__from", F.explode(F.concat(F.array(F.lit("")), F.transform(F.sequence(F.lit(1), F.size(parts)), lambda k: F.concat_ws("/", F.slice(parts, F.lit(1), k)))))).distinct()
    nearest = above.join(given, "__from").groupBy("__dir").agg(F.max_by(F.struct("__from", "__given"), F.length("__from")).alias("__near"))
    out = rows.join(nearest, "__dir", "left")
    own = F.col("licence").isNotNull()
    return out.select(
        "path", F.coalesce("licence", "__near.__given").alias("licence"), "cosine", F.when(own, "own").when(F.col("__near").isNotNull(), "inherited").alias("origin"),
        F.when(~own, F.col("__near.__from")).alias("from_dir"), *(c for c in scanned.columns if c not in ("path", "licence", "cosine")),
    )
