"""License scans: MinHash bands over overlapping text windows retrieve templates, exact shingle containment verifies them.

Words are runs of letters and digits, case-folded; shingles are word 2-grams. Templates of about the same length share a scale: windows of that scale
are half as long again as its longest template and start every quarter of its shortest, so that some window holds a whole occurrence and
is at least half filled by it. A template and such a window collide in one of BANDS bands of ROWS minima with the probability of
collision(); with Jaccard 0.5 it is above 0.99. A hit is verified by the share of the template's shingles that the window holds.

The template library is part of the code and small, whatever the corpus; it travels with the tasks. The scan is one pass without an exchange.

Defined results: null, empty and short texts hold nothing; a null doc_id comes out null; repeated rows are reported as often as they come; of
overlapping hits of one template the best counts, so that a template is reported once a document with the best containment; where a place fits
several variants of a text, the best, and of equals the longest, is reported; notices of fewer than WHOLE shingles must be there as they are; other
columns are ignored.
"""

from __future__ import annotations

import re

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from . import kernels as K
from .frames import batch_of, lean, pick

SHINGLE, ROWS, BANDS, CONTAINMENT = 2, 2, 16, 0.8
#: Templates of fewer shingles have to be there as they are.
WHOLE = 10
#: From this share of the smaller one's shingles on, two templates are variants of each other.
VARIANT = 0.5
U = np.uint64

#: Notices and clauses of public licenses; a clause that licenses share has the name of all.
TEMPLATES = {
    "MIT-notice": "Released under the MIT License.",
    "MIT-licensed": "Licensed under the MIT License.",
    "Apache-2.0-notice": "Licensed under the Apache License, Version 2.0.",
    "GPL-3.0-notice": "This work is licensed under the GNU General Public License, version 3.",
    "GPL-2.0-notice": "This program is licensed under the GNU General Public License, version 2.",
    "LGPL-notice": "This library is licensed under the GNU Lesser General Public License.",
    "AGPL-3.0-notice": "Licensed under the GNU Affero General Public License, version 3.",
    "BSD-3-Clause-notice": "Use of this source code is governed by a BSD-style license.",
    "MPL-2.0-notice": "This Source Code Form is subject to the terms of the Mozilla Public License, v. 2.0.",
    "MPL-2.0-copy": "If a copy of the MPL was not distributed with this file, You can obtain one at http://mozilla.org/MPL/2.0/.",
    "EPL-2.0-notice": "This program and the accompanying materials are made available under the terms of the Eclipse Public License 2.0.",
    "CC0-notice": "To the extent possible under law, the author has waived all copyright and related rights to this work.",
    "Unlicense-notice": "This is free and unencumbered software released into the public domain.",
    **{
        f"{name}-4.0-{kind}": text.format(short=short, long=long)
        for name, short, long in (
            ("CC-BY", "BY", "Attribution"),
            ("CC-BY-SA", "BY-SA", "Attribution-ShareAlike"),
            ("CC-BY-NC", "BY-NC", "Attribution-NonCommercial"),
            ("CC-BY-ND", "BY-ND", "Attribution-NoDerivatives"),
            ("CC-BY-NC-SA", "BY-NC-SA", "Attribution-NonCommercial-ShareAlike"),
            ("CC-BY-NC-ND", "BY-NC-ND", "Attribution-NonCommercial-NoDerivatives"),
        )
        for kind, text in (("short", "Licensed under CC {short} 4.0."), ("notice", "This work is licensed under a Creative Commons {long} 4.0 International License."))
    },
    "MIT-grant": "Permission is hereby granted, free of charge, to any person obtaining a copy of this software and associated documentation files (the \"Software\"), to deal in the Software without restriction, including without limitation the rights to use, copy, modify, merge, publish, distribute, sublicense, and/or sell copies of the Software, and to permit persons to whom the Software is furnished to do so, subject to the following conditions:",
    "MIT-condition": "The above copyright notice and this permission notice shall be included in all copies or substantial portions of the Software.",
    "MIT-warranty": "THE SOFTWARE IS PROVIDED \"AS IS\", WITHOUT WARRANTY OF ANY KIND, EXPRESS OR IMPLIED, INCLUDING BUT NOT LIMITED TO THE WARRANTIES OF MERCHANTABILITY, FITNESS FOR A PARTICULAR PURPOSE AND NONINFRINGEMENT. IN NO EVENT SHALL THE AUTHORS OR COPYRIGHT HOLDERS BE LIABLE FOR ANY CLAIM, DAMAGES OR OTHER LIABILITY, WHETHER IN AN ACTION OF CONTRACT, TORT OR OTHERWISE, ARISING FROM, OUT OF OR IN CONNECTION WITH THE SOFTWARE OR THE USE OR OTHER DEALINGS IN THE SOFTWARE.",
    "ISC-grant": "Permission to use, copy, modify, and/or distribute this software for any purpose with or without fee is hereby granted, provided that the above copyright notice and this permission notice appear in all copies.",
    "ISC-warranty": "THE SOFTWARE IS PROVIDED \"AS IS\" AND THE AUTHOR DISCLAIMS ALL WARRANTIES WITH REGARD TO THIS SOFTWARE INCLUDING ALL IMPLIED WARRANTIES OF MERCHANTABILITY AND FITNESS. IN NO EVENT SHALL THE AUTHOR BE LIABLE FOR ANY SPECIAL, DIRECT, INDIRECT, OR CONSEQUENTIAL DAMAGES OR ANY DAMAGES WHATSOEVER RESULTING FROM LOSS OF USE, DATA OR PROFITS.",
    "BSD-grant": "Redistribution and use in source and binary forms, with or without modification, are permitted provided that the following conditions are met:",
    "BSD-source": "Redistributions of source code must retain the above copyright notice, this list of conditions and the following disclaimer.",
    "BSD-binary": "Redistributions in binary form must reproduce the above copyright notice, this list of conditions and the following disclaimer in the documentation and/or other materials provided with the distribution.",
    "BSD-3-Clause-endorsement": "Neither the name of the copyright holder nor the names of its contributors may be used to endorse or promote products derived from this software without specific prior written permission.",
    "BSD-warranty": "THIS SOFTWARE IS PROVIDED BY THE COPYRIGHT HOLDERS AND CONTRIBUTORS \"AS IS\" AND ANY EXPRESS OR IMPLIED WARRANTIES, INCLUDING, BUT NOT LIMITED TO, THE IMPLIED WARRANTIES OF MERCHANTABILITY AND FITNESS FOR A PARTICULAR PURPOSE ARE DISCLAIMED.",
    "BSD-liability": "IN NO EVENT SHALL THE COPYRIGHT HOLDER OR CONTRIBUTORS BE LIABLE FOR ANY DIRECT, INDIRECT, INCIDENTAL, SPECIAL, EXEMPLARY, OR CONSEQUENTIAL DAMAGES (INCLUDING, BUT NOT LIMITED TO, PROCUREMENT OF SUBSTITUTE GOODS OR SERVICES; LOSS OF USE, DATA, OR PROFITS; OR BUSINESS INTERRUPTION) HOWEVER CAUSED AND ON ANY THEORY OF LIABILITY.",
    "Apache-2.0-file": "you may not use this file except in compliance with the License. You may obtain a copy of the License at http://www.apache.org/licenses/LICENSE-2.0",
    "Apache-2.0-warranty": "Unless required by applicable law or agreed to in writing, software distributed under the License is distributed on an \"AS IS\" BASIS, WITHOUT WARRANTIES OR CONDITIONS OF ANY KIND, either express or implied. See the License for the specific language governing permissions and limitations under the License.",
    "Apache-2.0-copyright-grant": "Subject to the terms and conditions of this License, each Contributor hereby grants to You a perpetual, worldwide, non-exclusive, no-charge, royalty-free, irrevocable copyright license to reproduce, prepare Derivative Works of, publicly display, publicly perform, sublicense, and distribute the Work and such Derivative Works in Source or Object form.",
    "GPL-3.0-or-later": "This program is free software: you can redistribute it and/or modify it under the terms of the GNU General Public License as published by the Free Software Foundation, either version 3 of the License, or (at your option) any later version.",
    "GPL-2.0-or-later": "This program is free software; you can redistribute it and/or modify it under the terms of the GNU General Public License as published by the Free Software Foundation; either version 2 of the License, or (at your option) any later version.",
    "LGPL-2.1-or-later": "This library is free software; you can redistribute it and/or modify it under the terms of the GNU Lesser General Public License as published by the Free Software Foundation; either version 2.1 of the License, or (at your option) any later version.",
    "AGPL-3.0-or-later": "This program is free software: you can redistribute it and/or modify it under the terms of the GNU Affero General Public License as published by the Free Software Foundation, either version 3 of the License, or (at your option) any later version.",
    "GPL-warranty": "This program is distributed in the hope that it will be useful, but WITHOUT ANY WARRANTY; without even the implied warranty of MERCHANTABILITY or FITNESS FOR A PARTICULAR PURPOSE. See the GNU General Public License for more details.",
    "Zlib-warranty": "This software is provided 'as-is', without any express or implied warranty. In no event will the authors be held liable for any damages arising from the use of this software.",
    "Zlib-grant": "Permission is granted to anyone to use this software for any purpose, including commercial applications, and to alter it and redistribute it freely, subject to the following restrictions:",
    "Zlib-origin": "The origin of this software must not be misrepresented; you must not claim that you wrote the original software.",
    "Unlicense-grant": "Anyone is free to copy, modify, publish, use, compile, sell, or distribute this software, either in source code form or as a compiled binary, for any purpose, commercial or non-commercial, and by any means.",
    "BSL-1.0-grant": "Permission is hereby granted, free of charge, to any person or organization obtaining a copy of the software and accompanying documentation covered by this license (the \"Software\") to use, reproduce, display, distribute, execute, and transmit the Software",
}


def collision(jaccard: float, rows: int = ROWS, bands: int = BANDS) -> float:
    return 1 - (1 - jaccard**rows) ** bands


def shingle_hashes(buf: np.ndarray, offs: np.ndarray) -> tuple[np.ndarray, np.ndarray]:
    folded = K.fold(buf)
    s, e, bounds = K.words(folded, offs, plain=True)
    return K.ngram_hashes(K.span_hashes(folded, s, e), bounds, SHINGLE)


def _permuted(x: np.ndarray, i: int) -> np.ndarray:
    return ((x >> U(32)).astype(np.uint32) ^ np.uint32((i * 0x9E3779B1) & 0xFFFFFFFF)) * np.uint32(2 * i * 40503 + 2654435761 & 0xFFFFFFFF | 1)


def _band(minima: list[np.ndarray], b: int) -> np.ndarray:
    x = np.full(len(minima[0]), b + 1, U)
    for m in minima:
        x = K.mix(x * U(0x9E3779B97F4A7C15) + m.astype(U))
    return x


class Library:
    """Templates by scale, with their band hashes and shingle sets."""

    def __init__(self, templates: dict[str, str]):
        self.names = list(templates)
        self.sets = []
        for text in templates.values():
            buf, offs = K.texts(pa.array([text]))
            self.sets.append(np.unique(shingle_hashes(buf, offs)[0]))
        sizes = np.array([max(len(x), 1) for x in self.sets])
        both = np.array([[len(np.intersect1d(x, y, True)) for y in self.sets] for x in self.sets])
        self.variants = [np.flatnonzero((both[i] >= VARIANT * np.minimum(sizes[i], sizes)) & (np.arange(len(sizes)) != i)).tolist() for i in range(len(sizes))]
        self.scales = []
        group = np.floor(np.log(sizes) / np.log(1.6)).astype(int)
        for g in np.unique(group):
            own = np.flatnonzero((group == g) & [len(x) > 0 for x in self.sets])
            if not len(own):
                continue
            longest, shortest = int(sizes[own].max()), int(sizes[own].min())
            stride = max(1, shortest // 4)
            width = longest + stride
            hashes, which = [], []
            for t in own.tolist():
                minima = [np.array([_permuted(self.sets[t], i).min()]) for i in range(ROWS * BANDS)]
                hashes += [_band(minima[b * ROWS : (b + 1) * ROWS], b)[0] for b in range(BANDS)]
                which += [t] * BANDS
            order = np.argsort(np.array(hashes, U), kind="stable")
            self.scales.append((width, stride, np.array(hashes, U)[order], np.array(which)[order]))


def scan_block(lib: Library, buf: np.ndarray, offs: np.ndarray, least: float) -> list[tuple[int, int, float]]:
    """(row, template, containment) of the verified hits, the best of each row and template.

    Where variants of a template are hit in the same place, those that it fits best stay: a notice of version 2 isn't one of version 3.
    """
    x, row = shingle_hashes(buf, offs)
    if not len(x):
        return []
    found: dict[tuple[int, int], list[tuple[int, int, float]]] = {}
    for width, stride, hashes, which in lib.scales:
        # A text's shingles are padded on the right by its own last ones: windows over a border hold what is there.
        at = np.arange(0, len(x), stride)
        hits = []
        for b in range(BANDS):
            minima = []
            for i in range(b * ROWS, (b + 1) * ROWS):
                p = np.concatenate((_permuted(x, i), np.full(width - 1, 0xFFFFFFFF, np.uint32)))
                minima.append(K.window_min(p, width)[at])
            h = _band(minima, b)
            lo = np.searchsorted(hashes, h)
            same = np.flatnonzero(hashes[np.minimum(lo, len(hashes) - 1)] == h)
            for w in same.tolist():
                k = int(lo[w])
                while k < len(hashes) and hashes[k] == h[w]:
                    hits.append((w, int(which[k])))
                    k += 1
        for w, t in set(hits):
            start = int(at[w])
            inside, rows = x[start : start + width], row[start : start + width]
            for r in np.unique(rows).tolist():
                own = np.flatnonzero(rows == r)
                there = np.isin(inside[own], lib.sets[t])
                share = len(np.intersect1d(inside[own], lib.sets[t])) / len(lib.sets[t])
                if share >= (least if len(lib.sets[t]) >= WHOLE else 1.0):
                    spots = start + own[there]
                    found.setdefault((r, t), []).append((int(spots[0]), int(spots[-1]), share))
    best: dict[tuple[int, int], float] = {}
    for (r, t), places in found.items():
        for first, last, share in places:
            rivals = (p for v in lib.variants[t] for p in found.get((r, v), ()))
            if share > best.get((r, t), 0) and not any(f <= last and first <= l and (o, l - f) > (share, last - first) for f, l, o in rivals):
                best[r, t] = share
    return [(r, t, c) for (r, t), c in sorted(best.items())]


def scan(docs: DataFrame, templates: dict[str, str] | None = None, least: float = CONTAINMENT) -> DataFrame:
    """(doc_id, license, containment) of every template that a document holds."""
    templates = dict(templates or TEMPLATES)

    def run(batches):
        schema = pa.schema([("doc_id", pa.int64()), ("license", pa.string()), ("containment", pa.float64())])
        lib = Library(templates)
        for b in batches:
            ids = b.column(0)
            for r, _, buf, offs in K.blocks(b.column(1)):
                found = scan_block(lib, buf, offs, least)
                if found:
                    row, t, c = zip(*found)
                    yield batch_of(schema, ids.take(pa.array([r + i for i in row])), [lib.names[i] for i in t], list(c))

    return pick(docs, "doc_id", "text").select(F.col("doc_id").cast("bigint"), "text").mapInArrow(lean(run), "doc_id bigint, license string, containment double")


def brute(text: str | None, templates: dict[str, str] | None = None) -> dict[str, float]:
    """For tests: the greatest share of each template's shingles in any stretch of a text as long as it, without MinHash."""
    w = re.findall(r"[a-z0-9\x80-\U0010ffff]+", (text or "").lower())
    grams = list(zip(w, w[1:]))
    out = {}
    for name, t in (templates or TEMPLATES).items():
        tw = re.findall(r"[a-z0-9\x80-\U0010ffff]+", t.lower())
        want = set(zip(tw, tw[1:]))
        if grams and want:
            # Half as long again and a quarter: as long as the scan's widest windows.
            width = 2 * len(tw)
            out[name] = max(len(want & set(grams[i : i + width])) / len(want) for i in range(max(1, len(grams) - width + 1)))
    return out
