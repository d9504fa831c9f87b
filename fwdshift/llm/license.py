"""License scans: Dice coefficient over word bigrams against license templates.

Units of a text - each line, each paragraph and the whole text for all templates, and for each template every
window of as many words as it has - are normalised (lower case, runs of ASCII letters and digits) and compared:
2 |A and B| / (|A| + |B|) over sets of word bigrams. A unit of a bigrams can only reach the threshold t with
a template of b bigrams if a t / (2 - t) <= b <= a (2 - t) / t, and only by sharing at least b t / (2 - t) of them. So
templates of which a text doesn't hold that many bigrams are pruned for it by array operations on hashes, before any
set is formed; the rest by the size bounds. The bounds are exact: nothing is lost against comparing all units
with all templates. Of overlapping matches the one of highest Dice is reported.

Templates are a fixed list (a parameter), not data that grows: short notices and headers here, whole license
texts in `templates/`. AGPL, EPL, EUPL, CDDL and the Creative Commons legal codes but CC0 aren't among them.

Defined results: null, empty and one-word units have no bigrams and no match; of equal scores the unit that
begins first, then the shorter one, then the first template by name is reported; repeated rows report once each; an
empty table gives an empty result; texts are read whole; other columns, also of clashing names, are not looked at.
"""

from __future__ import annotations

import math
import re
from collections.abc import Mapping
from pathlib import Path

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame

from .common import pick_docs
from .hashing import flat_bytes, hashed, mix

WORD = re.compile("[0-9A-Za-z]+")
THRESHOLD = 0.7
ASCII = np.array([c + 32 if 65 <= c <= 90 else c if 48 <= c <= 57 or 97 <= c <= 122 else 0 for c in range(256)], np.uint8)
_A = np.uint64(0x9E3779B97F4A7C15)
_BITS = 20

NOTICES: dict[str, str] = {
    "Apache-2.0-notice": "Licensed under the Apache License, Version 2.0.",
    "Apache-2.0-header": 'Licensed under the Apache License, Version 2.0 (the "License"); you may not use this file except in compliance with the License. You may obtain a copy of the License at http://www.apache.org/licenses/LICENSE-2.0 Unless required by applicable law or agreed to in writing, software distributed under the License is distributed on an "AS IS" BASIS, WITHOUT WARRANTIES OR CONDITIONS OF ANY KIND, either express or implied. See the License for the specific language governing permissions and limitations under the License.',
    "BSD-notice": "Use of this source code is governed by a BSD-style license that can be found in the LICENSE file.",
    "CC-BY-4.0": "This work is licensed under a Creative Commons Attribution 4.0 International License.",
    "CC-BY-NC-4.0": "Licensed under CC BY-NC 4.0.",
    "CC-BY-SA-4.0": "This work is licensed under a Creative Commons Attribution-ShareAlike 4.0 International License.",
    "GPL-2.0-header": "This program is free software; you can redistribute it and/or modify it under the terms of the GNU General Public License as published by the Free Software Foundation; either version 2 of the License, or (at your option) any later version.",
    "GPL-3.0-notice": "This work is licensed under the GNU General Public License, version 3.",
    "GPL-3.0-header": "This program is free software: you can redistribute it and/or modify it under the terms of the GNU General Public License as published by the Free Software Foundation, either version 3 of the License, or (at your option) any later version.",
    "MIT-notice": "Released under the MIT License.",
    "MPL-2.0": "This Source Code Form is subject to the terms of the Mozilla Public License, v. 2.0. If a copy of the MPL was not distributed with this file, You can obtain one at http://mozilla.org/MPL/2.0/.",
    "Unlicense": "This is free and unencumbered software released into the public domain. Anyone is free to copy, modify, publish, use, compile, sell, or distribute this software, either in source code form or as a compiled binary, for any purpose, commercial or non-commercial, and by any means.",
}


TEMPLATES = NOTICES | {p.stem: p.read_text(encoding="utf-8") for p in sorted((Path(__file__).parent / "templates").glob("*.txt"))}


def bigrams(words: list[str]) -> set[tuple[str, str]]:
    return set(zip(words, words[1:]))


def hashed_bigrams(data: np.ndarray, offsets: np.ndarray) -> tuple[np.ndarray, np.ndarray]:
    """Hashes of the word bigrams of all texts, and how many texts end before each."""
    h, byte = hashed(data, offsets, ASCII)
    text = np.searchsorted(offsets, byte, side="right") - 1
    pair = np.flatnonzero(text[:-1] == text[1:])
    return mix(h[pair] * _A + h[pair + 1]), text[pair]


class Index:
    """Templates by size, and the hashes of their bigrams."""

    def __init__(self, templates: Mapping[str, str], threshold: float = THRESHOLD):
        self.t = threshold
        self.names = sorted(n for n in templates if bigrams(WORD.findall(templates[n].lower())))
        words = [WORD.findall(templates[n].lower()) for n in self.names]
        self.lengths = [len(w) for w in words]
        self.sets = [bigrams(w) for w in words]
        #: bigrams that a unit must share
        self.need = [math.ceil(len(s) * threshold / (2 - threshold) - 1e-9) for s in self.sets]
        rows = []
        for i, n in enumerate(self.names):
            h, _ = hashed_bigrams(*flat_bytes([templates[n]]))
            rows += [(x, i) for x in np.unique(h).tolist()]
        rows.sort()
        self.hashes, self.owner = np.array([r[0] for r in rows], np.uint64), np.array([r[1] for r in rows], np.int64)
        self.maybe = np.zeros(1 << _BITS, bool)
        self.maybe[self.hashes >> np.uint64(64 - _BITS)] = True

    def in_reach(self, texts) -> list[list[int]]:
        """For each text the templates of which it holds as many bigrams as a unit must share (repeated ones count each time)."""
        h, text = hashed_bigrams(*flat_bytes(texts))
        some = np.flatnonzero(self.maybe[h >> np.uint64(64 - _BITS)])
        h, text = h[some], text[some]
        lo, hi = np.searchsorted(self.hashes, h), np.searchsorted(self.hashes, h, side="right")
        n = hi - lo
        at = np.repeat(lo - np.append(0, np.cumsum(n)[:-1]), n) + np.arange(n.sum())
        count = np.bincount(np.repeat(text, n) * len(self.names) + self.owner[at], minlength=len(texts) * len(self.names)).reshape(len(texts), -1)
        out: list[list[int]] = [[] for _ in range(len(texts))]
        for i, j in zip(*np.nonzero(count >= np.array(self.need, np.int64)[None, :])):
            out[i].append(int(j))
        return out

    def fits(self, a: int, b: int) -> bool:
        return a * self.t <= b * (2 - self.t) + 1e-9 and b * self.t <= a * (2 - self.t) + 1e-9

    def best(self, words: list[str], among: list[int] | None = None) -> tuple[str, float] | None:
        """The template of highest Dice coefficient at or over the threshold."""
        own, best = None, None
        for i in range(len(self.names)) if among is None else among:
            if len(words) - 1 < self.need[i]:
                continue
            own = bigrams(words) if own is None else own
            if self.fits(len(own), len(self.sets[i])):
                dice = 2 * len(own & self.sets[i]) / (len(own) + len(self.sets[i]))
                if dice >= self.t and (best is None or dice > best[1]):
                    best = (self.names[i], dice)
        return best


def windows(words: list[str], index: Index, i: int) -> list[tuple[int, int, float]]:
    """(first word, end, dice) of every window of as many words as template i has that reaches the threshold."""
    size, own = index.lengths[i], index.sets[i]
    pairs = list(zip(words, words[1:]))
    if len(words) < size:
        return []
    held: dict = {}
    shared, out = 0, []
    for k, b in enumerate(pairs):
        held[b] = held.get(b, 0) + 1
        if held[b] == 1 and b in own:
            shared += 1
        if k >= size - 1:
            gone = pairs[k - size + 1]
            held[gone] -= 1
            if not held[gone]:
                del held[gone]
                shared -= gone in own
        if k >= size - 2:
            dice = 2 * shared / (len(held) + len(own))
            if dice >= index.t:
                out.append((k - size + 2, k + 2, dice))
    return out


def scan(text: str | None, index: Index, among: list[int] | None = None) -> list[tuple[int, int, str, float]]:
    """(start, end, license, dice) of the matching units, best first where they overlap, in order of their start."""
    among = list(range(len(index.names))) if among is None else among
    if not text or not among:
        return []
    spans = [(m.start(), m.end()) for m in WORD.finditer(text)]
    words = [text[a:b].lower() for a, b in spans]
    units, begin, paragraph, at = [], 0, 0, 0
    for line in text.split("\n"):
        at += len(line) + 1
        end = begin
        while end < len(spans) and spans[end][0] < at:
            end += 1
        if end > begin:
            units.append((begin, end))
        else:  # a line without a word ends a paragraph
            units.append((paragraph, begin))
            paragraph = end
        begin = end
    units += [(paragraph, begin), (0, len(spans))]
    found = []
    for a, b in sorted(set(units)):
        hit = index.best(words[a:b], among)
        if hit:
            found.append((a, b, *hit))
    for i in among:
        found += [(a, b, index.names[i], dice) for a, b, dice in windows(words, index, i)]
    found.sort(key=lambda f: (-f[3], f[0], f[1] - f[0], f[2]))
    taken, out = np.zeros(len(words), bool), []
    for a, b, name, dice in found:
        if not taken[a:b].any():
            taken[a:b] = True
            out.append((spans[a][0], spans[b - 1][1], name, dice))
    return sorted(out)


FOUND = pa.schema([("doc_id", pa.int64()), ("start_char", pa.int64()), ("end_char", pa.int64()), ("license", pa.string()), ("dice", pa.float64())])


def licenses(docs: DataFrame, templates: Mapping[str, str] = TEMPLATES, threshold: float = THRESHOLD) -> DataFrame:
    """(doc_id, start_char, end_char, license, dice) of each unit that matches a template, from the first to the last word of it."""
    shipped = docs.sparkSession.sparkContext.broadcast(Index(templates, threshold))  # of fixed size

    def run(batches):
        index = shipped.value
        for b in batches:
            among = index.in_reach(b.column(1))
            rows = [(b.column(0)[i].as_py(), *hit) for i, some in enumerate(among) if some for hit in scan(b.column(1)[i].as_py(), index, some)]
            yield pa.RecordBatch.from_arrays([pa.array([r[i] for r in rows], f.type) for i, f in enumerate(FOUND)], schema=FOUND)

    return pick_docs(docs).mapInArrow(run, "doc_id bigint, start_char bigint, end_char bigint, license string, dice double")
