"""Licence scans: Dice coefficient of word bigrams against licence templates.

Text is normalised to lower-case runs of letters and digits.  Every line, every
paragraph (lines between blank ones) and the whole text is a unit.  For a
threshold t, sets of bigrams of sizes a and b can only match if
t / (2 - t) <= a / b <= (2 - t) / t, and a unit can only match anything if at
least t / (2 - t) of its bigrams occur in some template; the second bound is
applied to all units at once, the first picks the templates to compare.
"""

from __future__ import annotations

import re
from collections import Counter
from collections.abc import Iterator

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame

from refweft.llm.words import gram_hashes, slices

# Public licence notices and texts, by SPDX identifier.
TEMPLATES: list[tuple[str, str]] = [
    ("MIT", "Released under the MIT License."),
    ("MIT", "Licensed under the MIT License."),
    ("MIT", "SPDX-License-Identifier: MIT"),
    ("Apache-2.0", "Licensed under the Apache License, Version 2.0."),
    ("Apache-2.0", "SPDX-License-Identifier: Apache-2.0"),
    ("GPL-3.0", "This work is licensed under the GNU General Public License, version 3."),
    ("GPL-2.0", "This work is licensed under the GNU General Public License, version 2."),
    ("LGPL-3.0", "This work is licensed under the GNU Lesser General Public License, version 3."),
    ("AGPL-3.0", "This work is licensed under the GNU Affero General Public License, version 3."),
    ("MPL-2.0", "This Source Code Form is subject to the terms of the Mozilla Public License, v. 2.0."),
    ("CC-BY-4.0", "Licensed under CC BY 4.0."),
    ("CC-BY-SA-4.0", "Licensed under CC BY-SA 4.0."),
    ("CC-BY-NC-4.0", "Licensed under CC BY-NC 4.0."),
    ("CC0-1.0", "Released into the public domain under CC0 1.0."),
    (
        "MIT",
        "Permission is hereby granted, free of charge, to any person obtaining a copy of this software and associated documentation files (the Software), to deal in the Software without restriction, including without limitation the rights to use, copy, modify, merge, publish, distribute, sublicense, and/or sell copies of the Software, and to permit persons to whom the Software is furnished to do so, subject to the following conditions: The above copyright notice and this permission notice shall be included in all copies or substantial portions of the Software.",
    ),
    (
        "ISC",
        "Permission to use, copy, modify, and/or distribute this software for any purpose with or without fee is hereby granted, provided that the above copyright notice and this permission notice appear in all copies.",
    ),
    (
        "BSD-2-Clause",
        "Redistribution and use in source and binary forms, with or without modification, are permitted provided that the following conditions are met: 1. Redistributions of source code must retain the above copyright notice, this list of conditions and the following disclaimer. 2. Redistributions in binary form must reproduce the above copyright notice, this list of conditions and the following disclaimer in the documentation and/or other materials provided with the distribution.",
    ),
    (
        "Zlib",
        "This software is provided as-is, without any express or implied warranty. In no event will the authors be held liable for any damages arising from the use of this software. Permission is granted to anyone to use this software for any purpose, including commercial applications, and to alter it and redistribute it freely, subject to the following restrictions.",
    ),
    (
        "Unlicense",
        "This is free and unencumbered software released into the public domain. Anyone is free to copy, modify, publish, use, compile, sell, or distribute this software, either in source code form or as a compiled binary, for any purpose, commercial or non-commercial, and by any means.",
    ),
    (
        "Apache-2.0",
        "Licensed under the Apache License, Version 2.0 (the License); you may not use this file except in compliance with the License. You may obtain a copy of the License at http://www.apache.org/licenses/LICENSE-2.0. Unless required by applicable law or agreed to in writing, software distributed under the License is distributed on an AS IS BASIS, WITHOUT WARRANTIES OR CONDITIONS OF ANY KIND, either express or implied. See the License for the specific language governing permissions and limitations under the License.",
    ),
    (
        "GPL-3.0",
        "This program is free software: you can redistribute it and/or modify it under the terms of the GNU General Public License as published by the Free Software Foundation, either version 3 of the License, or (at your option) any later version. This program is distributed in the hope that it will be useful, but WITHOUT ANY WARRANTY; without even the implied warranty of MERCHANTABILITY or FITNESS FOR A PARTICULAR PURPOSE. See the GNU General Public License for more details.",
    ),
]

_WORD = re.compile(r"[a-z0-9\u0080-\U0010ffff]+")
_ASCII_LOWER = str.maketrans({chr(c): chr(c + 32) for c in range(65, 91)})


def bigrams(text: str) -> Counter:
    """Multiset of the word pairs of a normalised text."""
    words = _WORD.findall(text.translate(_ASCII_LOWER))
    return Counter(zip(words, words[1:], strict=False))


def dice(a: Counter, b: Counter) -> float:
    """Twice the shared pairs over all pairs; 0 if there are none."""
    n = a.total() + b.total()
    return 2 * sum(min(c, b[x]) for x, c in a.items() if x in b) / n if n else 0.0


def units(text: str) -> Iterator[tuple[str, str]]:
    """(kind, text) of every line, every paragraph of two lines or more, and the whole if it has two paragraphs."""
    lines = text.split("\n")
    paragraph: list[str] = []
    found = 0
    for line in [*lines, ""]:
        if line.strip():
            yield "line", line
            paragraph.append(line)
        elif paragraph:
            found += 1
            if len(paragraph) > 1:
                yield "paragraph", "\n".join(paragraph)
            paragraph = []
    if found > 1:
        yield "text", text


class Matcher:
    """Finds the units of a text whose best template reaches the threshold.

    Units are lines, paragraphs, the whole text, and runs of lines: a notice of
    several paragraphs, or one inside a longer paragraph.
    """

    def __init__(self, templates: list[tuple[str, str]], threshold: float):
        self.threshold, self.share = threshold, threshold / (2 - threshold)
        self.templates = sorted(((b.total(), name, b) for name, text in templates if (b := bigrams(text))), key=lambda x: x[:2])
        self.known = set().union(*(b for _, _, b in self.templates)) if self.templates else set()
        self.separator = np.ones(256, dtype=bool)
        self.separator[[*range(48, 58), *range(65, 91), *range(97, 123), *range(128, 256)]] = False
        column = pa.array([text for _, text in templates])
        self.hashes = np.unique(np.concatenate([self._grams(s)[0] for s in slices(column, separator=self.separator)] or [np.zeros(0, np.uint64)]))

    def _grams(self, s) -> tuple[np.ndarray, np.ndarray]:
        grams, owner = gram_hashes(s.word_hashes(lower=True), 2), s.text_of_word()
        inside = owner[:-1] == owner[1:]
        return grams[inside], np.flatnonzero(inside)

    def candidates(self, s) -> np.ndarray:
        """Texts of a slice that have a unit dense enough in template bigrams."""
        if len(s.starts) < 2:
            return np.zeros(0, dtype=np.int64)
        grams, at = self._grams(s)
        known = np.isin(grams, self.hashes)
        newline = np.cumsum(s.data == 10)
        line = newline[s.starts]
        owner = s.text_of_word()
        filled = np.zeros(len(line), dtype=np.int64)  # paragraph of each word: a gap of two line ends or more opens one
        blank = np.zeros(len(line), dtype=bool)
        blank[1:] = (line[1:] - line[:-1] > 1) | (owner[1:] != owner[:-1])
        filled = np.cumsum(blank)
        found = []
        for key in (line + owner * (newline[-1] + 1), filled, owner):
            own = key[at]
            same = own == key[at + 1]
            n = np.bincount(np.unique(key, return_inverse=True)[1][at][same])
            hits = np.bincount(np.unique(key, return_inverse=True)[1][at][same], weights=known[same], minlength=len(n))
            good = (n > 0) & (hits >= n * min(self.share, self.threshold / 2))
            first = np.unique(key, return_index=True)[1][: len(n)]
            found.append(owner[first[good]])
        return np.unique(np.concatenate(found))

    def best(self, mine: Counter) -> tuple[float, str]:
        """The best (dice, name) of the templates whose size does not rule it out."""
        a, best = mine.total(), (0.0, "")
        for b, name, pairs in self.templates:
            if b < a * self.share:
                continue
            if a < b * self.share:
                break  # templates ascend in size
            best = max(best, (dice(mine, pairs), name))
        return best if a else (0.0, "")

    def runs(self, text: str) -> list[tuple[float, str, str, str]]:
        """Runs of two lines or more that match, each better than its lines; the best first, none overlapping.

        A line of which less than half the threshold is in templates lowers the
        coefficient at either end of a run, so no best run begins or ends with one.
        """
        lines = [x for x in text.split("\n") if x.strip()]
        words = [_WORD.findall(x.translate(_ASCII_LOWER)) for x in lines]
        dense = [len(w) > 1 and sum(p in self.known for p in zip(w, w[1:], strict=False)) >= self.threshold / 2 * (len(w) - 1) for w in words]
        most = self.templates[-1][0] / self.share if self.templates else 0
        found = []
        for i in (i for i, d in enumerate(dense) if d):
            mine, last = Counter(), None
            for j in range(i, len(lines)):
                w = words[j] if last is None else [last, *words[j]]
                mine.update(zip(w, w[1:], strict=False))
                last = w[-1] if w else last
                if mine.total() > most:
                    break
                if j > i and dense[j]:
                    got = self.best(mine)
                    if got[0] >= self.threshold:
                        found.append((-got[0], i, j, got[1]))
        out, taken = [], set()
        for minus, i, j, name in sorted(found):
            if not taken & set(range(i, j + 1)) and -minus > max(self.best(Counter(zip(w, w[1:], strict=False)))[0] for w in words[i : j + 1]):
                taken |= set(range(i, j + 1))
                out.append((-minus, name, "run", "\n".join(lines[i : j + 1])))
        return out

    def matches(self, text: str) -> list[tuple[float, str, str, str]]:
        """(dice, name, kind, unit) of each unit's best template, if it reaches the threshold; runs only where better than that."""
        out = []
        for kind, unit in units(text):
            best = self.best(bigrams(unit))
            if best[0] >= self.threshold:
                out.append((*best, kind, unit))
        whole = {unit for _, _, kind, unit in out if kind != "line"}
        return out + [r for r in self.runs(text) if r[3] not in whole]


SCHEMA = "doc_id long, n_matches long, licences array<string>, best_licence string, best_dice double, best_kind string, best_unit string"


def scan(docs: DataFrame, templates: list[tuple[str, str]] = TEMPLATES, threshold: float = 0.8) -> DataFrame:
    """One row per row of ``docs``: how many units match, which licences, and the best unit.

    Ties of the best go to the later name, then the earlier unit.  Null, empty and one-word
    texts match nothing (0, an empty array and nulls); ids may be null or repeat;
    an empty table gives no rows; other columns are not read.
    """

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        matcher = Matcher(templates, threshold)
        schema = pa.schema([("doc_id", pa.int64()), ("n_matches", pa.int64()), ("licences", pa.list_(pa.string())), ("best_licence", pa.string()), ("best_dice", pa.float64()), ("best_kind", pa.string()), ("best_unit", pa.string())])
        for batch in batches:
            ids, texts = batch.column(0).to_pylist(), batch.column(1)
            for s in slices(texts, separator=matcher.separator):
                rows = [{"doc_id": x, "n_matches": 0, "licences": []} for x in ids[s.first : s.first + s.n]]
                for i in matcher.candidates(s).tolist():
                    if hits := matcher.matches(texts[s.first + i].as_py()):
                        top = max(hits, key=lambda h: h[:2])
                        rows[i] |= {"n_matches": len(hits), "licences": sorted({h[1] for h in hits}), "best_dice": top[0], "best_licence": top[1], "best_kind": top[2], "best_unit": top[3]}
                yield pa.RecordBatch.from_pylist(rows, schema)

    return docs.select("doc_id", "text").mapInArrow(run, SCHEMA)
