"""License scan: MinHash bands over overlapping text windows retrieve templates, exact containment verifies.

Templates are grouped by size class (shingles, rounded up to a power of two). For a class of s shingles a document is read in
windows of 2s shingles with stride s, so that every occurrence of a template lies whole inside some window; its similarity to
that window is then at least 1/4 (1/2 for templates that fill their class). Bands hold one minimum each, so a window collides
with such a template in one of 64 bands with probability at least 1 - 0.75**64 > 1 - 1.1e-8. Retrieved templates are verified
by the exact share of their shingles that the window holds.

Edge cases: null, empty and short texts match nothing; repeated rows and ids are each scanned; templates shorter than a
shingle count as one shingle of all their words; an empty table gives an empty result.
"""

from __future__ import annotations

from collections import defaultdict
from dataclasses import dataclass

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from sampleforge.llm.common import LOWER, shingle_hashes, small, through, word_hashes

# Public license notices, by SPDX name.
TEMPLATES = {
    "Apache-2.0": "Licensed under the Apache License, Version 2.0",
    "Apache-2.0-header": 'you may not use this file except in compliance with the License. You may obtain a copy of the License at http://www.apache.org/licenses/LICENSE-2.0 Unless required by applicable law or agreed to in writing, software distributed under the License is distributed on an "AS IS" BASIS, WITHOUT WARRANTIES OR CONDITIONS OF ANY KIND, either express or implied.',
    "MIT": "Released under the MIT License",
    "MIT-text": 'Permission is hereby granted, free of charge, to any person obtaining a copy of this software and associated documentation files (the "Software"), to deal in the Software without restriction',
    "CC-BY-NC-4.0": "Licensed under CC BY-NC 4.0",
    "CC-BY-4.0": "Licensed under CC BY 4.0",
    "CC-BY-SA-4.0": "Licensed under CC BY-SA 4.0",
    "GPL-3.0": "This work is licensed under the GNU General Public License, version 3",
    "GPL-header": "This program is free software: you can redistribute it and/or modify it under the terms of the GNU General Public License as published by the Free Software Foundation",
    "BSD-text": "Redistribution and use in source and binary forms, with or without modification, are permitted provided that the following conditions are met",
    "MPL-2.0": "This Source Code Form is subject to the terms of the Mozilla Public License, v. 2.0",
    "MIT-full": 'Permission is hereby granted, free of charge, to any person obtaining a copy of this software and associated documentation files (the "Software"), to deal in the Software without restriction, including without limitation the rights to use, copy, modify, merge, publish, distribute, sublicense, and/or sell copies of the Software, and to permit persons to whom the Software is furnished to do so, subject to the following conditions: The above copyright notice and this permission notice shall be included in all copies or substantial portions of the Software. THE SOFTWARE IS PROVIDED "AS IS", WITHOUT WARRANTY OF ANY KIND, EXPRESS OR IMPLIED, INCLUDING BUT NOT LIMITED TO THE WARRANTIES OF MERCHANTABILITY, FITNESS FOR A PARTICULAR PURPOSE AND NONINFRINGEMENT. IN NO EVENT SHALL THE AUTHORS OR COPYRIGHT HOLDERS BE LIABLE FOR ANY CLAIM, DAMAGES OR OTHER LIABILITY, WHETHER IN AN ACTION OF CONTRACT, TORT OR OTHERWISE, ARISING FROM, OUT OF OR IN CONNECTION WITH THE SOFTWARE OR THE USE OR OTHER DEALINGS IN THE SOFTWARE.',
    "ISC-full": 'Permission to use, copy, modify, and/or distribute this software for any purpose with or without fee is hereby granted, provided that the above copyright notice and this permission notice appear in all copies. THE SOFTWARE IS PROVIDED "AS IS" AND THE AUTHOR DISCLAIMS ALL WARRANTIES WITH REGARD TO THIS SOFTWARE INCLUDING ALL IMPLIED WARRANTIES OF MERCHANTABILITY AND FITNESS. IN NO EVENT SHALL THE AUTHOR BE LIABLE FOR ANY SPECIAL, DIRECT, INDIRECT, OR CONSEQUENTIAL DAMAGES OR ANY DAMAGES WHATSOEVER RESULTING FROM LOSS OF USE, DATA OR PROFITS, WHETHER IN AN ACTION OF CONTRACT, NEGLIGENCE OR OTHER TORTIOUS ACTION, ARISING OUT OF OR IN CONNECTION WITH THE USE OR PERFORMANCE OF THIS SOFTWARE.',
    "Zlib-full": "This software is provided 'as-is', without any express or implied warranty. In no event will the authors be held liable for any damages arising from the use of this software. Permission is granted to anyone to use this software for any purpose, including commercial applications, and to alter it and redistribute it freely, subject to the following restrictions: 1. The origin of this software must not be misrepresented; you must not claim that you wrote the original software. If you use this software in a product, an acknowledgment in the product documentation would be appreciated but is not required. 2. Altered source versions must be plainly marked as such, and must not be misrepresented as being the original software. 3. This notice may not be removed or altered from any source distribution.",
    "BSD-3-Clause-full": 'Redistribution and use in source and binary forms, with or without modification, are permitted provided that the following conditions are met: 1. Redistributions of source code must retain the above copyright notice, this list of conditions and the following disclaimer. 2. Redistributions in binary form must reproduce the above copyright notice, this list of conditions and the following disclaimer in the documentation and/or other materials provided with the distribution. 3. Neither the name of the copyright holder nor the names of its contributors may be used to endorse or promote products derived from this software without specific prior written permission. THIS SOFTWARE IS PROVIDED BY THE COPYRIGHT HOLDERS AND CONTRIBUTORS "AS IS" AND ANY EXPRESS OR IMPLIED WARRANTIES, INCLUDING, BUT NOT LIMITED TO, THE IMPLIED WARRANTIES OF MERCHANTABILITY AND FITNESS FOR A PARTICULAR PURPOSE ARE DISCLAIMED. IN NO EVENT SHALL THE COPYRIGHT HOLDER OR CONTRIBUTORS BE LIABLE FOR ANY DIRECT, INDIRECT, INCIDENTAL, SPECIAL, EXEMPLARY, OR CONSEQUENTIAL DAMAGES (INCLUDING, BUT NOT LIMITED TO, PROCUREMENT OF SUBSTITUTE GOODS OR SERVICES; LOSS OF USE, DATA, OR PROFITS; OR BUSINESS INTERRUPTION) HOWEVER CAUSED AND ON ANY THEORY OF LIABILITY, WHETHER IN CONTRACT, STRICT LIABILITY, OR TORT (INCLUDING NEGLIGENCE OR OTHERWISE) ARISING IN ANY WAY OUT OF THE USE OF THIS SOFTWARE, EVEN IF ADVISED OF THE POSSIBILITY OF SUCH DAMAGE.',
    "All-rights-reserved": "All rights reserved. No part of this publication may be reproduced",
}

_SPACED = bytes(LOWER[b] if chr(LOWER[b]).isalnum() or b >= 128 else 32 for b in range(256))


@dataclass(frozen=True)
class Scan:
    width: int = 5
    percent: int = 80  # of a template's shingles that the window must hold
    bands: int = 64
    seed: int = 77


def _shingles(text: str | None, width: int) -> np.ndarray:
    words = (text or "").encode("utf-8", "surrogatepass").translate(_SPACED).split()
    return shingle_hashes(word_hashes(words), width)


class Catalog:
    """Templates by size class, their band keys and shingle sets."""

    def __init__(self, templates: dict[str, str], how: Scan):
        rng = np.random.default_rng(how.seed)
        self.how, self.a = how, rng.integers(1, 2**63, how.bands, dtype=np.uint64) * np.uint64(2) + np.uint64(1)
        self.sets = {k: np.unique(s) for k, t in templates.items() if len(s := _shingles(t, how.width))}
        self.classes: dict[int, dict[tuple[int, int], list[str]]] = defaultdict(lambda: defaultdict(list))
        for name, own in self.sets.items():
            size = 1 << (len(own) - 1).bit_length()
            for band, value in enumerate((own[:, None] * self.a).min(axis=0).tolist()):
                self.classes[size][band, value].append(name)
        self.all = np.unique(np.concatenate([*self.sets.values(), np.empty(0, np.uint64)]))
        self.values = {s: np.unique(np.array([v for _, v in keys], np.uint64)) for s, keys in self.classes.items()}

    def scan(self, text: str | None) -> list[tuple[str, int, int, float]]:
        """(template, first window's first shingle, windows, best containment)."""
        shingles, found = _shingles(text, self.how.width), {}
        if not len(shingles) or not len(self.all):
            return []
        # A band's minimum can equal a template's only where the text has that very shingle, so most texts end here.
        if not (self.all[np.minimum(np.searchsorted(self.all, shingles), len(self.all) - 1)] == shingles).any():
            return []
        for size, keys in self.classes.items():
            starts = np.arange(0, len(shingles), size)
            hits: set[tuple[int, str]] = set()
            for band, a in enumerate(self.a):
                block = np.minimum.reduceat(shingles * a, starts)
                window = np.minimum(block, np.append(block[1:], block[-1]))
                maybe = self.values[size][np.minimum(np.searchsorted(self.values[size], window), len(self.values[size]) - 1)] == window
                for w in np.flatnonzero(maybe).tolist():
                    hits.update((w, name) for name in keys.get((band, int(window[w])), ()))
            for w, name in sorted(hits):
                own = self.sets[name]
                share = float(np.isin(own, shingles[w * size : (w + 2) * size]).mean())
                if 100 * share >= self.how.percent:
                    first, n, best = found.get(name, (w * size, 0, 0.0))
                    found[name] = (first, n + 1, max(best, share))
        return sorted((name, *x) for name, x in found.items())


def license_scan(docs: DataFrame, templates: dict[str, str] = TEMPLATES, how: Scan = Scan()) -> DataFrame:  # noqa: B006, B008
    """(doc_id, template, first_shingle, n_windows, containment): a row for each template that a text of docs holds."""

    def run(batches):
        catalog = Catalog(templates, how)
        for batch in small(batches):
            out: list[list] = [[], [], [], [], []]
            for doc, text in zip(batch.column(0).to_pylist(), batch.column(1).to_pylist(), strict=True):
                for row in catalog.scan(text):
                    for column, x in zip(out, (doc, *row), strict=True):
                        column.append(x)
            yield pa.RecordBatch.from_arrays([pa.array(c, t) for c, t in zip(out, (pa.int64(), pa.string(), pa.int64(), pa.int64(), pa.float64()), strict=True)], ["doc_id", "template", "first_shingle", "n_windows", "containment"])

    rows = docs.select(F.col("doc_id").cast("long"), F.col("text").cast("string"))
    return through(rows, run, "doc_id long, template string, first_shingle long, n_windows long, containment double")
