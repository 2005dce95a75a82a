"""License scans: MinHash bands over overlapping windows retrieve templates, exact containment decides.

A text's words make five-word shingles. For each size class of templates the shingles are cut into
blocks as long as the class, and every two neighbouring blocks are a window, so any stretch as long
as a template lies whole inside some window. The window's MinHash signature is compared with the
templates' band by band; the number of bands is worked out so that a window that holds the least
accepted part of a template is missed with a probability below ``MISS``. Retrieved pairs are then
judged on the words themselves: the part of the template's distinct shingles that the window holds.

Null, empty and short texts hold no shingle and give no row. Null ids and repeated rows each give
their own rows. Texts are scanned whole and each by itself, whatever their length.
"""

from __future__ import annotations

import math
import zlib
from collections.abc import Iterator

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from .common import sent_in_parts
from .decontaminate import words

SHINGLE = 5
CONTAINED = 0.8
#: Probability that a window with just so much of a template shares no band with it.
MISS = 1e-4

#: Public notices and statements by which texts name their license.
TEMPLATES = {
    "mit-notice": "Permission is hereby granted, free of charge, to any person obtaining a copy of this software and associated documentation files (the \"Software\"), to deal in the Software without restriction, including without limitation the rights to use, copy, modify, merge, publish, distribute, sublicense, and/or sell copies of the Software, and to permit persons to whom the Software is furnished to do so, subject to the following conditions: The above copyright notice and this permission notice shall be included in all copies or substantial portions of the Software.",
    "mit-statement": "Released under the MIT License.",
    "mit-statement-2": "Licensed under the MIT License.",
    "apache-2-notice": "Licensed under the Apache License, Version 2.0 (the \"License\"); you may not use this file except in compliance with the License. You may obtain a copy of the License at http://www.apache.org/licenses/LICENSE-2.0 Unless required by applicable law or agreed to in writing, software distributed under the License is distributed on an \"AS IS\" BASIS, WITHOUT WARRANTIES OR CONDITIONS OF ANY KIND, either express or implied. See the License for the specific language governing permissions and limitations under the License.",
    "apache-2-statement": "Licensed under the Apache License, Version 2.0.",
    "gpl-3-notice": "This program is free software: you can redistribute it and/or modify it under the terms of the GNU General Public License as published by the Free Software Foundation, either version 3 of the License, or (at your option) any later version. This program is distributed in the hope that it will be useful, but WITHOUT ANY WARRANTY; without even the implied warranty of MERCHANTABILITY or FITNESS FOR A PARTICULAR PURPOSE. See the GNU General Public License for more details.",
    "gpl-3-statement": "This work is licensed under the GNU General Public License, version 3.",
    "bsd-notice": "Redistribution and use in source and binary forms, with or without modification, are permitted provided that the following conditions are met: 1. Redistributions of source code must retain the above copyright notice, this list of conditions and the following disclaimer. 2. Redistributions in binary form must reproduce the above copyright notice, this list of conditions and the following disclaimer in the documentation and/or other materials provided with the distribution.",
    "isc-notice": "Permission to use, copy, modify, and/or distribute this software for any purpose with or without fee is hereby granted, provided that the above copyright notice and this permission notice appear in all copies.",
    "mpl-2-notice": "This Source Code Form is subject to the terms of the Mozilla Public License, v. 2.0. If a copy of the MPL was not distributed with this file, You can obtain one at http://mozilla.org/MPL/2.0/.",
    "cc-by-nc-4-statement": "Licensed under CC BY-NC 4.0.",
    "cc-by-4-statement": "This work is licensed under a Creative Commons Attribution 4.0 International License.",
    "cc-by-sa-4-statement": "This work is licensed under a Creative Commons Attribution-ShareAlike 4.0 International License.",
    "unlicense-notice": "This is free and unencumbered software released into the public domain. Anyone is free to copy, modify, publish, use, compile, sell, or distribute this software, either in source code form or as a compiled binary, for any purpose, commercial or non-commercial, and by any means.",
}


def shingles(parts: list[bytes], size: int = SHINGLE) -> set[tuple[bytes, ...]]:
    return {tuple(parts[i : i + size]) for i in range(len(parts) - size + 1)}


def bands(similarity: float, rows: int = 1, miss: float = MISS) -> int:
    """Bands of so many rows that two sets of this similarity all miss with less than ``miss``."""
    return math.ceil(math.log(miss) / math.log1p(-(similarity**rows)))


class Index:
    """The templates by size class, with the signatures of each class."""

    def __init__(self, templates: dict[str, str], contained: float = CONTAINED, miss: float = MISS):
        self.contained = contained
        self.sets = {}
        classes: dict[int, list[str]] = {}
        for name, text in sorted(templates.items()):
            parts = words(text.encode())
            if len(parts) < SHINGLE:
                raise ValueError(f"{name} has fewer than {SHINGLE} words")
            self.sets[name] = shingles(parts)
            stretch = len(parts) - SHINGLE + 1
            size = math.ceil(2 ** (math.ceil(2 * math.log2(stretch)) / 2))
            classes.setdefault(size, []).append(name)
        # The least similar pair that must be found: that part of the smallest template of a class
        # in a window of two blocks, all else different.
        self.classes = []
        for size, names in sorted(classes.items()):
            least = min(len(self.sets[n]) for n in names)
            similarity = contained * least / (2 * size + (1 - contained) * least)
            self.classes.append((size, names, bands(similarity, 1, miss)))
        n = max((k for _, _, k in self.classes), default=0)
        rng = np.random.default_rng(20)
        self.mul = rng.integers(1, 1 << 63, n, np.uint64) * np.uint64(2) + np.uint64(1)
        self.add = rng.integers(0, 1 << 63, n, np.uint64)
        self.lookup = []
        for size, names, k in self.classes:
            hashed = [self.hashes(words(templates[n].encode())) for n in names]
            mins = np.array([[(h * self.mul[i] + self.add[i]).min() for h in hashed] for i in range(k)], np.uint64)
            seen = np.zeros((k, 1 << 16), bool)
            for i in range(k):
                seen[i, (mins[i] >> np.uint64(48)).astype(np.int64)] = True
            self.lookup.append((size, names, k, mins, seen))

    @staticmethod
    def hashes(parts: list[bytes]) -> np.ndarray:
        """64-bit hash of every shingle, in order."""
        h = np.fromiter(map(zlib.crc32, parts), np.uint64, len(parts))
        h = (h + np.uint64(0x9E3779B97F4A7C15)) * np.uint64(0xBF58476D1CE4E5B9)
        h ^= h >> np.uint64(29)
        n = max(0, len(parts) - SHINGLE + 1)
        out = np.zeros(n, np.uint64)
        for k in range(SHINGLE):
            out = out * np.uint64(0x94D049BB133111EB) + h[k : k + n]
        return out ^ (out >> np.uint64(31))

    def candidates(self, parts: list[bytes]) -> Iterator[tuple[str, int, int]]:
        """(template, first shingle, end) of the windows that share a band with a template."""
        base = self.hashes(parts)
        found: list[set[tuple[int, int]]] = [set() for _ in self.lookup]
        if not len(base):
            return
        for i in range(len(self.mul)):
            v = base * self.mul[i] + self.add[i]
            for c, (size, _, k, mins, seen) in enumerate(self.lookup):
                if i >= k:
                    continue
                block = np.minimum.reduceat(v, np.arange(0, len(v), size)) if size > 1 else v
                low = np.minimum(block[:-1], block[1:]) if len(block) > 1 else block
                maybe = np.flatnonzero(seen[i][(low >> np.uint64(48)).astype(np.int64)])
                for w, t in zip(*np.nonzero(low[maybe][:, None] == mins[i][None, :]), strict=True):
                    found[c].add((int(maybe[w]), int(t)))
        for (size, names, *_), got in zip(self.lookup, found, strict=True):
            for w, t in sorted(got):
                yield names[t], w * size, min(len(base), (w + 2) * size)


def _scan(templates: dict[str, str], contained: float):
    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        index = Index(templates, contained)
        for whole in batches:
            for at in range(0, whole.num_rows, 400):
                b = whole.slice(at, 400)
                parts = [words(t.as_py()) for t in b.column(1)]
                end = np.cumsum([len(p) for p in parts])
                joined = [w for p in parts for w in p]
                best: dict[tuple[int, str], tuple[float, int, int]] = {}
                for name, lo, hi in index.candidates(joined):
                    hi += SHINGLE - 1  # from shingles to words
                    for d in range(int(np.searchsorted(end, lo, "right")), int(np.searchsorted(end, hi - 1, "right")) + 1):
                        first = int(end[d]) - len(parts[d])
                        x, y = max(lo, first) - first, min(hi, int(end[d])) - first
                        part = len(index.sets[name] & shingles(parts[d][x:y])) / len(index.sets[name])
                        if part >= contained:
                            best[d, name] = max(best.get((d, name), (0.0, 0, 0)), (part, -x, y))
                rows = sorted((d, name, part, -x, y) for (d, name), (part, x, y) in best.items())
                cols = list(zip(*rows, strict=True)) if rows else [()] * 5
                ids = b.column(0).take(pa.array(cols[0], pa.int64()))
                kinds = (pa.string(), pa.float64(), pa.int64(), pa.int64())
                yield pa.RecordBatch.from_arrays([ids, *[pa.array(c, k) for c, k in zip(cols[1:], kinds, strict=True)]], ["doc_id", "license", "containment", "first_word", "end_word"])

    return run


def scan(docs: DataFrame, templates: dict[str, str] = TEMPLATES, contained: float = CONTAINED) -> DataFrame:
    """(doc_id, license, containment, first_word, end_word): the best window for each template that a
    text holds to at least ``contained``."""
    cols = docs.select(F.col("doc_id").cast("long"), F.col("text").cast("binary"))
    return sent_in_parts(cols).mapInArrow(_scan(templates, contained), "doc_id long, license string, containment double, first_word long, end_word long")
