"""License scans: MinHash bands over overlapping windows, then exact shingle containment."""

from __future__ import annotations

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame, SparkSession, functions as F

from lcroute.llm import bytetext
from lcroute.session import ship_package

WORDS = 5
CONTAINED = 0.75
#: Bands of one row each. A window holds at most four times the shingles of the template it
#: looks for, so a window with CONTAINED of the template has a similarity of at least 0.17
#: and misses every band with a chance below 1e-4, a whole template below 2e-6.
BANDS = 48

#: Notices by which works name their license, and the bodies of short licenses.
TEMPLATES = {
    "apache-2.0": "Licensed under the Apache License, Version 2.0.",
    "apache-2.0-header": "Licensed under the Apache License, Version 2.0 (the \"License\"); you may not use this file except in compliance with the License. You may obtain a copy of the License at http://www.apache.org/licenses/LICENSE-2.0 Unless required by applicable law or agreed to in writing, software distributed under the License is distributed on an \"AS IS\" BASIS, WITHOUT WARRANTIES OR CONDITIONS OF ANY KIND, either express or implied. See the License for the specific language governing permissions and limitations under the License.",
    "mit": "Released under the MIT License.",
    "mit-permission": "Permission is hereby granted, free of charge, to any person obtaining a copy of this software and associated documentation files (the \"Software\"), to deal in the Software without restriction, including without limitation the rights to use, copy, modify, merge, publish, distribute, sublicense, and/or sell copies of the Software, and to permit persons to whom the Software is furnished to do so, subject to the following conditions:",
    "bsd-conditions": "Redistribution and use in source and binary forms, with or without modification, are permitted provided that the following conditions are met:",
    "gpl-3.0": "This work is licensed under the GNU General Public License, version 3.",
    "gpl-2.0-or-later": "This program is free software; you can redistribute it and/or modify it under the terms of the GNU General Public License as published by the Free Software Foundation; either version 2 of the License, or (at your option) any later version.",
    "gpl-3.0-or-later": "This program is free software: you can redistribute it and/or modify it under the terms of the GNU General Public License as published by the Free Software Foundation, either version 3 of the License, or (at your option) any later version.",
    "lgpl-2.1": "This library is free software; you can redistribute it and/or modify it under the terms of the GNU Lesser General Public License",
    "mpl-2.0": "This Source Code Form is subject to the terms of the Mozilla Public License, v. 2.0.",
    "cc-by-4.0": "This work is licensed under a Creative Commons Attribution 4.0 International License.",
    "cc-by-sa-4.0": "This work is licensed under a Creative Commons Attribution-ShareAlike 4.0 International License.",
    "cc-by-nc-4.0": "Licensed under CC BY-NC 4.0.",
    "unlicense": "This is free and unencumbered software released into the public domain.",
    "mit-text": "Permission is hereby granted, free of charge, to any person obtaining a copy of this software and associated documentation files (the \"Software\"), to deal in the Software without restriction, including without limitation the rights to use, copy, modify, merge, publish, distribute, sublicense, and/or sell copies of the Software, and to permit persons to whom the Software is furnished to do so, subject to the following conditions: The above copyright notice and this permission notice shall be included in all copies or substantial portions of the Software. THE SOFTWARE IS PROVIDED \"AS IS\", WITHOUT WARRANTY OF ANY KIND, EXPRESS OR IMPLIED, INCLUDING BUT NOT LIMITED TO THE WARRANTIES OF MERCHANTABILITY, FITNESS FOR A PARTICULAR PURPOSE AND NONINFRINGEMENT. IN NO EVENT SHALL THE AUTHORS OR COPYRIGHT HOLDERS BE LIABLE FOR ANY CLAIM, DAMAGES OR OTHER LIABILITY, WHETHER IN AN ACTION OF CONTRACT, TORT OR OTHERWISE, ARISING FROM, OUT OF OR IN CONNECTION WITH THE SOFTWARE OR THE USE OR OTHER DEALINGS IN THE SOFTWARE.",
    "bsd-2-clause-text": "Redistribution and use in source and binary forms, with or without modification, are permitted provided that the following conditions are met: 1. Redistributions of source code must retain the above copyright notice, this list of conditions and the following disclaimer. 2. Redistributions in binary form must reproduce the above copyright notice, this list of conditions and the following disclaimer in the documentation and/or other materials provided with the distribution. THIS SOFTWARE IS PROVIDED BY THE COPYRIGHT HOLDERS AND CONTRIBUTORS \"AS IS\" AND ANY EXPRESS OR IMPLIED WARRANTIES, INCLUDING, BUT NOT LIMITED TO, THE IMPLIED WARRANTIES OF MERCHANTABILITY AND FITNESS FOR A PARTICULAR PURPOSE ARE DISCLAIMED. IN NO EVENT SHALL THE COPYRIGHT HOLDER OR CONTRIBUTORS BE LIABLE FOR ANY DIRECT, INDIRECT, INCIDENTAL, SPECIAL, EXEMPLARY, OR CONSEQUENTIAL DAMAGES (INCLUDING, BUT NOT LIMITED TO, PROCUREMENT OF SUBSTITUTE GOODS OR SERVICES; LOSS OF USE, DATA, OR PROFITS; OR BUSINESS INTERRUPTION) HOWEVER CAUSED AND ON ANY THEORY OF LIABILITY, WHETHER IN CONTRACT, STRICT LIABILITY, OR TORT (INCLUDING NEGLIGENCE OR OTHERWISE) ARISING IN ANY WAY OUT OF THE USE OF THIS SOFTWARE, EVEN IF ADVISED OF THE POSSIBILITY OF SUCH DAMAGE.",
    "bsd-3-clause-endorsement": "Neither the name of the copyright holder nor the names of its contributors may be used to endorse or promote products derived from this software without specific prior written permission.",
    "isc-text": "Permission to use, copy, modify, and/or distribute this software for any purpose with or without fee is hereby granted, provided that the above copyright notice and this permission notice appear in all copies. THE SOFTWARE IS PROVIDED \"AS IS\" AND THE AUTHOR DISCLAIMS ALL WARRANTIES WITH REGARD TO THIS SOFTWARE INCLUDING ALL IMPLIED WARRANTIES OF MERCHANTABILITY AND FITNESS. IN NO EVENT SHALL THE AUTHOR BE LIABLE FOR ANY SPECIAL, DIRECT, INDIRECT, OR CONSEQUENTIAL DAMAGES OR ANY DAMAGES WHATSOEVER RESULTING FROM LOSS OF USE, DATA OR PROFITS, WHETHER IN AN ACTION OF CONTRACT, NEGLIGENCE OR OTHER TORTIOUS ACTION, ARISING OUT OF OR IN CONNECTION WITH THE USE OR PERFORMANCE OF THIS SOFTWARE.",
    "zlib-text": "This software is provided 'as-is', without any express or implied warranty. In no event will the authors be held liable for any damages arising from the use of this software. Permission is granted to anyone to use this software for any purpose, including commercial applications, and to alter it and redistribute it freely, subject to the following restrictions: 1. The origin of this software must not be misrepresented; you must not claim that you wrote the original software. If you use this software in a product, an acknowledgment in the product documentation would be appreciated but is not required. 2. Altered source versions must be plainly marked as such, and must not be misrepresented as being the original software. 3. This notice may not be removed or altered from any source distribution.",
    "bsl-1.0-text": "Permission is hereby granted, free of charge, to any person or organization obtaining a copy of the software and accompanying documentation covered by this license (the \"Software\") to use, reproduce, display, distribute, execute, and transmit the Software, and to prepare derivative works of the Software, and to permit third-parties to whom the Software is furnished to do so, all subject to the following:",
}


def read_templates(spark: SparkSession, folder: str) -> dict[str, str]:
    """Whole license texts, one file each, by file name: templates of any length."""
    rows = spark.read.text(folder, wholetext=True).select(F.col("_metadata.file_name").alias("name"), "value").collect()
    return {r["name"]: r["value"] for r in rows}


class Scanner:
    """Templates grouped by window length, with the band values that retrieve them."""

    def __init__(self, templates: dict[str, str] | None = None):
        templates = TEMPLATES if templates is None else templates
        self.names = sorted(templates)
        raw, offsets = bytetext.column_bytes(pa.array([templates[n] for n in self.names], pa.string()))
        hashes, at = bytetext.grams(bytetext.words(raw, offsets, "alnum"), WORDS)
        self.shingles = [np.unique(hashes[a:b]) for a, b in zip(at[:-1], at[1:])]
        self.factors = bytetext.mix(np.arange(1, BANDS + 1, dtype=np.uint64)) | np.uint64(1)
        self.levels: dict[int, list[int]] = {}
        for i, s in enumerate(self.shingles):
            if len(s):
                self.levels.setdefault(max(0, int(np.ceil(np.log2(len(s))))), []).append(i)
        self.bands = {}
        for level, members in self.levels.items():
            for j, factor in enumerate(self.factors):
                least = np.array([self.band(self.shingles[i], factor).min() for i in members], dtype=np.uint32)
                near = np.zeros(1 << 16, dtype=bool)
                near[least & 0xFFFF] = True
                self.bands[level, j] = (near, least, np.array(members))

    @staticmethod
    def band(hashes, factor):
        return ((hashes * factor) >> np.uint64(32)).astype(np.uint32)

    def candidates(self, hashes: np.ndarray) -> set[tuple[int, int, int]]:
        """(first shingle, end, template) of windows that share a band with a template.
        At level k a window has 2 * 2**k shingles and windows start every 2**k."""
        out = set()
        for j, factor in enumerate(self.factors):
            least, level = self.band(hashes, factor), 0
            while len(least):
                if level in self.levels:
                    windows = np.minimum(least, np.append(least[1:], least[-1]))
                    near, values, members = self.bands[level, j]
                    for w in np.flatnonzero(near[windows & 0xFFFF]):
                        for m in members[values == windows[w]]:
                            out.add((int(w) << level, (int(w) + 2) << level, int(m)))
                if level >= max(self.levels, default=-1):
                    break
                if len(least) % 2:
                    least = np.append(least, np.uint32(0xFFFFFFFF))
                least = np.minimum(least[::2], least[1::2])
                level += 1
        return out

    def scan(self, raw: np.ndarray, offsets: np.ndarray) -> list[tuple[int, str, float, int]]:
        """(text number, template, containment, first word) of what the texts contain."""
        hashes, at = bytetext.grams(bytetext.words(raw, offsets, "alnum"), WORDS)
        best: dict = {}
        for start, end, m in self.candidates(hashes):
            span = end - start
            low, high = max(0, start - span), min(len(hashes), end + span)
            for t in range(int(np.searchsorted(at, low, "right")) - 1, int(np.searchsorted(at, high, "left"))):
                a, b = max(low, int(at[t])), min(high, int(at[t + 1]))
                inside = np.flatnonzero(np.isin(hashes[a:b], self.shingles[m]))
                if len(inside):
                    part = len(np.unique(hashes[a:b][inside])) / len(self.shingles[m])
                    found = (part, -(a - int(at[t]) + int(inside[0])))
                    if part >= CONTAINED and found > best.get((t, m), (0, 0)):
                        best[t, m] = found
        return [(t, self.names[m], p, -w) for (t, m), (p, w) in sorted(best.items())]


def scan_licenses(docs: DataFrame, templates: dict[str, str] | None = None) -> DataFrame:
    """doc_id, license, containment, first_word: the license templates that documents
    contain, one row each (the best place of each template).

    Words are runs of letters and digits, ASCII letters lower-cased. A window is retrieved
    when one band agrees with a template and counts when at least CONTAINED of the
    template's five-word shingles are in the window and its surroundings. Texts are scanned
    whole, a MB of short ones at a time or one long text (about 60 bytes a word); null or empty texts contain nothing; repeated rows and null
    doc_ids give rows of their own; other columns are ignored.
    """
    ship_package(docs.sparkSession)
    scanner = Scanner(templates)
    schema = "doc_id long, license string, containment double, first_word long"

    def scan(batches):
        for batch in batches:
            for piece in bytetext.slices(batch, "text"):
                found = scanner.scan(*bytetext.column_bytes(piece.column("text")))
                if found:
                    text, name, part, word = zip(*found)
                    yield pa.RecordBatch.from_arrays([piece.column("doc_id").take(pa.array(text)), pa.array(name), pa.array(part), pa.array(word, pa.int64())], names=["doc_id", "license", "containment", "first_word"])

    source = docs.select(F.col("doc_id").cast("long").alias("doc_id"), F.col("text").cast("string").alias("text"))
    return source.mapInArrow(scan, schema)
