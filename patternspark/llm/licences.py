"""Licence scans: MinHash bands over overlapping windows retrieve templates, exact shingle containment verifies them.

Words are lower-cased runs of letters and digits; shingles take five words. For a
class of templates of up to s shingles, a text's shingles are cut into blocks of
s / 2 and windows of consecutive blocks overlap so that every run of s shingles
lies whole in some window of at most 1.5 s + 1 blocks' shingles. A template of
which 0.8 is contained in a run then has a Jaccard similarity of at least 0.35 with
that window; with 20 bands of one row a band collides with probability
1 - 0.65 ** 20 > 0.9998, and a whole copy (0.42 at worst) with 0.99998.

A retrieved template is verified on the words themselves: the share of its
distinct shingles that occur in the window and one template length around it.

Defined results: null and empty texts and texts shorter than a shingle match
nothing; repeated rows match alike; templates shorter than a shingle are refused;
an empty table gives an empty result. A row is the best place of one template in
one document, ties to the earlier place.
"""

from __future__ import annotations

import re
from collections.abc import Iterator
from functools import lru_cache

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from patternspark.llm.common import mix64, range_hashes

SHINGLE = 5
CONTAINED = 0.8
BANDS = 20
_NO_WARRANTY_BSD = """THIS SOFTWARE IS PROVIDED BY THE COPYRIGHT HOLDERS AND CONTRIBUTORS "AS IS" AND ANY EXPRESS OR IMPLIED WARRANTIES, INCLUDING, BUT NOT LIMITED TO, THE IMPLIED WARRANTIES OF MERCHANTABILITY AND FITNESS FOR A PARTICULAR PURPOSE ARE DISCLAIMED. IN NO EVENT SHALL THE COPYRIGHT HOLDER OR CONTRIBUTORS BE LIABLE FOR ANY DIRECT, INDIRECT, INCIDENTAL, SPECIAL, EXEMPLARY, OR CONSEQUENTIAL DAMAGES (INCLUDING, BUT NOT LIMITED TO, PROCUREMENT OF SUBSTITUTE GOODS OR SERVICES; LOSS OF USE, DATA, OR PROFITS; OR BUSINESS INTERRUPTION) HOWEVER CAUSED AND ON ANY THEORY OF LIABILITY, WHETHER IN CONTRACT, STRICT LIABILITY, OR TORT (INCLUDING NEGLIGENCE OR OTHERWISE) ARISING IN ANY WAY OUT OF THE USE OF THIS SOFTWARE, EVEN IF ADVISED OF THE POSSIBILITY OF SUCH DAMAGE."""
_BSD_2 = """Redistribution and use in source and binary forms, with or without modification, are permitted provided that the following conditions are met:
1. Redistributions of source code must retain the above copyright notice, this list of conditions and the following disclaimer.
2. Redistributions in binary form must reproduce the above copyright notice, this list of conditions and the following disclaimer in the documentation and/or other materials provided with the distribution."""
# Texts, notices, identifiers and statements of common public licences.
TEMPLATES = {
    "MIT": "Released under the MIT License.",
    "Apache-2.0": "Licensed under the Apache License, Version 2.0.",
    "GPL-3.0": "This work is licensed under the GNU General Public License, version 3.",
    "CC-BY-NC-4.0": "Licensed under CC BY-NC 4.0.",
    "CC-BY-4.0": "This work is licensed under a Creative Commons Attribution 4.0 International License.",
    "CC-BY-SA-4.0": "This work is licensed under a Creative Commons Attribution-ShareAlike 4.0 International License.",
    "BSD-3-Clause": "Use of this source code is governed by a BSD-style license that can be found in the LICENSE file.",
    "MPL-2.0": "This Source Code Form is subject to the terms of the Mozilla Public License, v. 2.0.",
    "MIT-grant": "Permission is hereby granted, free of charge, to any person obtaining a copy of this software and associated documentation files, to deal in the Software without restriction, including without limitation the rights to use, copy, modify, merge, publish, distribute, sublicense, and/or sell copies of the Software",
    "Apache-2.0-notice": "Unless required by applicable law or agreed to in writing, software distributed under the License is distributed on an \"AS IS\" BASIS, WITHOUT WARRANTIES OR CONDITIONS OF ANY KIND, either express or implied.",
    "GPL-notice": "This program is free software: you can redistribute it and/or modify it under the terms of the GNU General Public License as published by the Free Software Foundation",
    "MIT-text": """Permission is hereby granted, free of charge, to any person obtaining a copy of this software and associated documentation files (the "Software"), to deal in the Software without restriction, including without limitation the rights to use, copy, modify, merge, publish, distribute, sublicense, and/or sell copies of the Software, and to permit persons to whom the Software is furnished to do so, subject to the following conditions:
The above copyright notice and this permission notice shall be included in all copies or substantial portions of the Software.
THE SOFTWARE IS PROVIDED "AS IS", WITHOUT WARRANTY OF ANY KIND, EXPRESS OR IMPLIED, INCLUDING BUT NOT LIMITED TO THE WARRANTIES OF MERCHANTABILITY, FITNESS FOR A PARTICULAR PURPOSE AND NONINFRINGEMENT. IN NO EVENT SHALL THE AUTHORS OR COPYRIGHT HOLDERS BE LIABLE FOR ANY CLAIM, DAMAGES OR OTHER LIABILITY, WHETHER IN AN ACTION OF CONTRACT, TORT OR OTHERWISE, ARISING FROM, OUT OF OR IN CONNECTION WITH THE SOFTWARE OR THE USE OR OTHER DEALINGS IN THE SOFTWARE.""",
    "ISC-text": """Permission to use, copy, modify, and/or distribute this software for any purpose with or without fee is hereby granted, provided that the above copyright notice and this permission notice appear in all copies.
THE SOFTWARE IS PROVIDED "AS IS" AND THE AUTHOR DISCLAIMS ALL WARRANTIES WITH REGARD TO THIS SOFTWARE INCLUDING ALL IMPLIED WARRANTIES OF MERCHANTABILITY AND FITNESS. IN NO EVENT SHALL THE AUTHOR BE LIABLE FOR ANY SPECIAL, DIRECT, INDIRECT, OR CONSEQUENTIAL DAMAGES OR ANY DAMAGES WHATSOEVER RESULTING FROM LOSS OF USE, DATA OR PROFITS, WHETHER IN AN ACTION OF CONTRACT, NEGLIGENCE OR OTHER TORTIOUS ACTION, ARISING OUT OF OR IN CONNECTION WITH THE USE OR PERFORMANCE OF THIS SOFTWARE.""",
    "BSD-2-Clause-text": f"{_BSD_2}\n{_NO_WARRANTY_BSD}",
    "BSD-3-Clause-text": f"{_BSD_2}\n3. Neither the name of the copyright holder nor the names of its contributors may be used to endorse or promote products derived from this software without specific prior written permission.\n{_NO_WARRANTY_BSD}",
    "zlib-text": """This software is provided 'as-is', without any express or implied warranty. In no event will the authors be held liable for any damages arising from the use of this software.
Permission is granted to anyone to use this software for any purpose, including commercial applications, and to alter it and redistribute it freely, subject to the following restrictions:
1. The origin of this software must not be misrepresented; you must not claim that you wrote the original software. If you use this software in a product, an acknowledgment in the product documentation would be appreciated but is not required.
2. Altered source versions must be plainly marked as such, and must not be misrepresented as being the original software.
3. This notice may not be removed or altered from any source distribution.""",
    "Unlicense-text": """This is free and unencumbered software released into the public domain.
Anyone is free to copy, modify, publish, use, compile, sell, or distribute this software, either in source code form or as a compiled binary, for any purpose, commercial or non-commercial, and by any means.
In jurisdictions that recognize copyright laws, the author or authors of this software dedicate any and all copyright interest in the software to the public domain. We make this dedication for the benefit of the public at large and to the detriment of our heirs and successors. We intend this dedication to be an overt act of relinquishment in perpetuity of all present and future rights to this software under copyright law.""",
    "Apache-2.0-header": """Licensed under the Apache License, Version 2.0 (the "License"); you may not use this file except in compliance with the License. You may obtain a copy of the License at
http://www.apache.org/licenses/LICENSE-2.0
Unless required by applicable law or agreed to in writing, software distributed under the License is distributed on an "AS IS" BASIS, WITHOUT WARRANTIES OR CONDITIONS OF ANY KIND, either express or implied. See the License for the specific language governing permissions and limitations under the License.""",
    "GPL-3.0-header": """This program is free software: you can redistribute it and/or modify it under the terms of the GNU General Public License as published by the Free Software Foundation, either version 3 of the License, or (at your option) any later version.
This program is distributed in the hope that it will be useful, but WITHOUT ANY WARRANTY; without even the implied warranty of MERCHANTABILITY or FITNESS FOR A PARTICULAR PURPOSE. See the GNU General Public License for more details.
You should have received a copy of the GNU General Public License along with this program. If not, see <https://www.gnu.org/licenses/>.""",
    "LGPL-2.1-header": """This library is free software; you can redistribute it and/or modify it under the terms of the GNU Lesser General Public License as published by the Free Software Foundation; either version 2.1 of the License, or (at your option) any later version.
This library is distributed in the hope that it will be useful, but WITHOUT ANY WARRANTY; without even the implied warranty of MERCHANTABILITY or FITNESS FOR A PARTICULAR PURPOSE. See the GNU Lesser General Public License for more details.""",
    "AGPL-3.0-header": """This program is free software: you can redistribute it and/or modify it under the terms of the GNU Affero General Public License as published by the Free Software Foundation, either version 3 of the License, or (at your option) any later version.
This program is distributed in the hope that it will be useful, but WITHOUT ANY WARRANTY; without even the implied warranty of MERCHANTABILITY or FITNESS FOR A PARTICULAR PURPOSE. See the GNU Affero General Public License for more details.""",
    "MPL-2.0-header": "This Source Code Form is subject to the terms of the Mozilla Public License, v. 2.0. If a copy of the MPL was not distributed with this file, You can obtain one at http://mozilla.org/MPL/2.0/.",
    "Apache-2.0-SPDX": "SPDX-License-Identifier: Apache-2.0",
    "BSD-3-Clause-SPDX": "SPDX-License-Identifier: BSD-3-Clause",
    "GPL-3.0-SPDX": "SPDX-License-Identifier: GPL-3.0-or-later",
    "MPL-2.0-SPDX": "SPDX-License-Identifier: MPL-2.0",
}

_WORD = np.zeros(256, bool)
_WORD[[*range(48, 58), *range(65, 91), *range(97, 123), *range(128, 256)]] = True
_LOWER = np.arange(256, dtype=np.uint8)
_LOWER[65:91] += 32
_SEEDS = mix64(np.arange(1, BANDS + 1, dtype=np.uint64) * np.uint64(0x9E3779B97F4A7C15))
_PIECE = re.compile(rb"[0-9a-z\x80-\xff]+")


def spans(buf: np.ndarray) -> tuple[np.ndarray, np.ndarray]:
    inside = np.zeros(len(buf) + 2, bool)
    inside[1:-1] = _WORD[buf]
    edge = np.flatnonzero(inside[1:] != inside[:-1])
    return edge[0::2], edge[1::2]


def words_of(text: bytes) -> list[bytes]:
    return _PIECE.findall(text.translate(_LOWER.tobytes()))


def shingle_set(words: list[bytes]) -> set[tuple[bytes, ...]]:
    return {tuple(words[k : k + SHINGLE]) for k in range(len(words) - SHINGLE + 1)}


def _shingle_hashes(words: np.ndarray) -> np.ndarray:
    n = len(words) - SHINGLE + 1
    if n <= 0:
        return np.empty(0, np.uint64)
    out = np.zeros(n, np.uint64)
    for k in range(SHINGLE):
        out = out * np.uint64(0x9E3779B97F4A7C15) + words[k : k + n]
    return mix64(out)


def _hashes(text: bytes) -> np.ndarray:
    buf = _LOWER[np.frombuffer(text, np.uint8)]
    start, end = spans(buf)
    return _shingle_hashes(range_hashes(buf, start, end)) if len(start) else np.empty(0, np.uint64)


class Scanner:
    def __init__(self, templates: dict[str, str], contained: float = CONTAINED):
        self.contained = contained
        self.words = {name: words_of(text.encode()) for name, text in templates.items()}
        if short := [n for n, w in self.words.items() if len(w) < SHINGLE]:
            raise ValueError(f"templates of fewer than {SHINGLE} words: {short}")
        self.shingles = {name: shingle_set(w) for name, w in self.words.items()}
        self.classes: dict[int, list[str]] = {}
        sizes = {n: len(w) - SHINGLE + 1 for n, w in self.words.items()}
        while sizes:
            top = max(sizes.values())
            self.classes[top] = [n for n, s in sizes.items() if s * 1.25 >= top]
            sizes = {n: s for n, s in sizes.items() if n not in self.classes[top]}
        #: For each class and band: sorted minima of the templates, and their names.
        self.bands = {}
        for s, names in self.classes.items():
            minima = np.stack([[mix64(h ^ seed).min() for seed in _SEEDS] for h in (_hashes(" ".join(map(bytes.decode, self.words[n])).encode()) for n in names)])
            self.bands[s] = [(np.sort(minima[:, b]), [names[k] for k in np.argsort(minima[:, b], kind="stable")]) for b in range(BANDS)]

    def candidates(self, shingles: np.ndarray, doc: np.ndarray) -> set[tuple[int, int, int, str]]:
        """(first shingle, stop, class, template) of windows that share a band with a template."""
        found = set()
        if not len(shingles):
            return found
        for b, seed in enumerate(_SEEDS):
            mixed = mix64(shingles ^ seed)
            for s, bands in self.bands.items():
                keys, names = bands[b]
                block = max(1, s // 2)
                around = -(-s // block) + (block > 1)
                low = np.minimum.reduceat(mixed, np.arange(0, len(shingles), block)) if block > 1 else mixed
                window = low.copy()
                for k in range(1, min(around, len(low))):
                    np.minimum(window[: len(low) - k], low[k:], out=window[: len(low) - k])
                # A text's band meets a template's in few windows: compare with each template's minimum.
                hit = np.flatnonzero(np.isin(window, keys)) if len(keys) > 2 else np.flatnonzero(np.logical_or.reduce([window == key for key in keys]))
                for w in hit.tolist():
                    for k in np.flatnonzero(keys == window[w]).tolist():
                        found.add((w * block, min(len(shingles), (w + around) * block), s, names[k]))
        return found

    def scan(self, texts: list[bytes]) -> list[tuple[int, str, float, int]]:
        """(index, template, containment, first word) for a list of texts, read as one buffer."""
        buf = _LOWER[np.frombuffer(b"\n".join(texts) + b"\n", np.uint8)]
        start, end = spans(buf)
        if len(start) < SHINGLE:
            return []
        limits = np.cumsum([len(t) + 1 for t in texts])
        doc = np.searchsorted(limits, start, side="right")
        shingles = _shingle_hashes(range_hashes(buf, start, end))
        best: dict[tuple[int, str], tuple[float, int]] = {}
        raw = buf.tobytes()
        for a, b, s, name in sorted(self.candidates(shingles, doc)):
            for d in np.unique(doc[a : min(len(doc), b + SHINGLE)]).tolist():
                first, last = np.searchsorted(doc, d), np.searchsorted(doc, d, side="right")
                lo, hi = max(int(first), a - s), min(int(last), b + SHINGLE - 1 + s)
                own = [raw[x:y] for x, y in zip(start[lo:hi].tolist(), end[lo:hi].tolist(), strict=True)]
                wanted = self.shingles[name]
                where = [k for k in range(len(own) - SHINGLE + 1) if tuple(own[k : k + SHINGLE]) in wanted]
                share = len({tuple(own[k : k + SHINGLE]) for k in where}) / len(wanted)
                if share >= self.contained and share > best.get((d, name), (0.0, 0))[0]:
                    best[d, name] = (share, lo + where[0] - int(first))
        return [(d, name, share, at) for (d, name), (share, at) in sorted(best.items())]


@lru_cache(4)
def _scanner(templates: tuple[tuple[str, str], ...], contained: float) -> Scanner:
    return Scanner(dict(templates), contained)


def scan(docs: DataFrame, templates: dict[str, str] | None = None, contained: float = CONTAINED, id_col: str = "doc_id", text_col: str = "text") -> DataFrame:
    """doc_id, licence, containment, first_word: every template contained in a document."""
    given = tuple((templates or TEMPLATES).items())

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        own = _scanner(given, contained)
        for batch in batches:
            ids, texts = batch.column(0).to_pylist(), [t or b"" for t in batch.column(1).to_pylist()]
            at, size = 0, 0
            for k, t in enumerate(texts):
                size += len(t)
                if size >= 4_000_000 or k + 1 == len(texts):
                    found = own.scan(texts[at : k + 1])
                    cols = [[ids[at + f[0]] for f in found], *([f[c] for f in found] for c in (1, 2, 3))]
                    yield pa.RecordBatch.from_arrays([pa.array(c, t) for c, t in zip(cols, (pa.int64(), pa.string(), pa.float64(), pa.int64()), strict=True)], names=["doc_id", "licence", "containment", "first_word"])
                    at, size = k + 1, 0

    return docs.select(F.col(id_col).cast("long").alias("doc_id"), F.col(text_col).cast("binary").alias("text")).mapInArrow(run, "doc_id long, licence string, containment double, first_word long")
