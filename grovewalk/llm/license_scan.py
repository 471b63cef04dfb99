"""License scan: winnowed fingerprints find candidates, banded alignment measures them.

Word 4-grams of the templates are hashed and winnowed; an inverted index leads
from a fingerprint to its places. A text's 4-grams are looked up in it; every
stretch of diagonals with enough hits is a candidate, which is aligned word by word
within a band about it.
"""

from __future__ import annotations

from collections import defaultdict

import numpy as np
import pyarrow as pa
import regex
from pyspark.sql import DataFrame

from grovewalk.llm.common import rows_of

GRAM = 4
#: One of each so many neighbouring fingerprints is kept: any run of GRAM + WINDOW - 1 shared words has one.
WINDOW = 2
#: A match covers this share of a template's words at least.
COVERAGE = 0.8
#: Templates of fewer words are found by their single words, as few or no 4-grams survive a change.
SHORT = 20
_word = regex.compile(r"[\p{L}\p{N}]+")

# Notices and texts of public licenses.
TEMPLATES = {
    "MIT notice": "Released under the MIT License.",
    "MIT": "Permission is hereby granted, free of charge, to any person obtaining a copy of this software and associated documentation files (the \"Software\"), to deal in the Software without restriction, including without limitation the rights to use, copy, modify, merge, publish, distribute, sublicense, and/or sell copies of the Software, and to permit persons to whom the Software is furnished to do so, subject to the following conditions: The above copyright notice and this permission notice shall be included in all copies or substantial portions of the Software.",
    "Apache-2.0 notice": "Licensed under the Apache License, Version 2.0.",
    "Apache-2.0": "Licensed under the Apache License, Version 2.0 (the \"License\"); you may not use this file except in compliance with the License. You may obtain a copy of the License at http://www.apache.org/licenses/LICENSE-2.0. Unless required by applicable law or agreed to in writing, software distributed under the License is distributed on an \"AS IS\" BASIS, WITHOUT WARRANTIES OR CONDITIONS OF ANY KIND, either express or implied.",
    "GPL-3.0 notice": "This work is licensed under the GNU General Public License, version 3.",
    "GPL-3.0": "This program is free software: you can redistribute it and/or modify it under the terms of the GNU General Public License as published by the Free Software Foundation, either version 3 of the License, or (at your option) any later version.",
    "GPL-2.0": "This program is free software; you can redistribute it and/or modify it under the terms of the GNU General Public License as published by the Free Software Foundation; either version 2 of the License, or (at your option) any later version.",
    "LGPL-2.1": "This library is free software; you can redistribute it and/or modify it under the terms of the GNU Lesser General Public License as published by the Free Software Foundation; either version 2.1 of the License, or (at your option) any later version.",
    "MPL-2.0": "This Source Code Form is subject to the terms of the Mozilla Public License, v. 2.0. If a copy of the MPL was not distributed with this file, You can obtain one at https://mozilla.org/MPL/2.0/.",
    "BSD-2-Clause": "Redistribution and use in source and binary forms, with or without modification, are permitted provided that the following conditions are met: Redistributions of source code must retain the above copyright notice, this list of conditions and the following disclaimer. Redistributions in binary form must reproduce the above copyright notice, this list of conditions and the following disclaimer in the documentation and/or other materials provided with the distribution.",
    "BSD-3-Clause": "Redistribution and use in source and binary forms, with or without modification, are permitted provided that the following conditions are met: Redistributions of source code must retain the above copyright notice, this list of conditions and the following disclaimer. Redistributions in binary form must reproduce the above copyright notice, this list of conditions and the following disclaimer in the documentation and/or other materials provided with the distribution. Neither the name of the copyright holder nor the names of its contributors may be used to endorse or promote products derived from this software without specific prior written permission.",
    "MIT disclaimer": "The Software is provided \"as is\", without warranty of any kind, express or implied, including but not limited to the warranties of merchantability, fitness for a particular purpose and noninfringement. In no event shall the authors or copyright holders be liable for any claim, damages or other liability, whether in an action of contract, tort or otherwise, arising from, out of or in connection with the Software or the use or other dealings in the Software.",
    "ISC": "Permission to use, copy, modify, and/or distribute this software for any purpose with or without fee is hereby granted, provided that the above copyright notice and this permission notice appear in all copies.",
    "Unlicense": "This is free and unencumbered software released into the public domain.",
    "CC-BY-NC-4.0 notice": "Licensed under CC BY-NC 4.0.",
    "CC-BY-NC-4.0": "This work is licensed under the Creative Commons Attribution-NonCommercial 4.0 International License.",
    "CC-BY-4.0": "This work is licensed under a Creative Commons Attribution 4.0 International License.",
    "CC-BY-SA-4.0": "This work is licensed under a Creative Commons Attribution-ShareAlike 4.0 International License.",
}


def words(text: str) -> list[str]:
    return _word.findall(text.lower())


def _mix(codes: np.ndarray) -> np.ndarray:
    x = codes.astype(np.uint64) * np.uint64(0x9E3779B97F4A7C15)
    return x ^ (x >> np.uint64(29))


def winnow(prints: np.ndarray, window: int = WINDOW) -> list[int]:
    """Positions of the least fingerprint of each window, the last of equal ones."""
    n = len(prints)
    if n == 0:
        return []
    if n <= window:
        return [int(n - 1 - np.argmin(prints[::-1]))]
    rows = np.lib.stride_tricks.sliding_window_view(prints, window)[:, ::-1]
    return sorted(set((np.arange(len(rows)) + window - 1 - rows.argmin(axis=1)).tolist()))


class TemplateIndex:
    """The inverted index over winnowed fingerprints of the templates. Its size is that of the templates."""

    def __init__(self, templates: dict[str, str]):
        self.names = list(templates)
        texts = [words(t) for t in templates.values()]
        self.number = {w: i + 1 for i, w in enumerate(dict.fromkeys(w for t in texts for w in t))}
        self.bits = max(1, len(self.number).bit_length())
        self.ids = [np.array([self.number[w] for w in t], np.int64) for t in texts]
        self.index: dict[int, list[tuple[int, int]]] = defaultdict(list)
        self.prints = []
        for k, ids in enumerate(self.ids):
            prints = self.grams(ids)
            places = winnow(prints)
            self.prints.append(max(1, len(places)))
            for p in places:
                self.index[int(prints[p])].append((k, p))
        self.all = np.array(sorted(self.index), np.uint64)
        self.short = [k for k, ids in enumerate(self.ids) if 0 < len(ids) < SHORT]
        self.among = {k: np.isin(np.arange(len(self.number) + 1), self.ids[k]) for k in self.short}

    def grams(self, ids: np.ndarray) -> np.ndarray:
        """Fingerprints of the word n-grams; short texts have one, of what they have."""
        n = max(0, len(ids) - GRAM + 1)
        if not n:
            return _mix(np.array([0], np.int64)) if len(ids) == 0 else _mix(np.array([hash(tuple(ids.tolist())) & (1 << 62) - 1]))
        code = np.zeros(n, np.uint64)
        for g in range(GRAM):
            code = (code * np.uint64(1000003)) + ids[g : g + n].astype(np.uint64)
        return _mix(code)

    def candidates(self, ids: np.ndarray) -> list[tuple[int, int]]:
        """(template, diagonal) where enough fingerprints of a template meet."""
        if len(ids) < GRAM:
            return []
        bad = np.convolve(ids == 0, np.ones(GRAM, int), "valid") > 0  # a word that no template has
        good = np.flatnonzero(~bad)
        if not len(good):
            return []
        prints = self.grams(ids)[good]
        hit = np.searchsorted(self.all, prints)
        hit[hit == len(self.all)] = 0
        found = np.flatnonzero(self.all[hit] == prints)
        diagonals: dict[int, list[int]] = defaultdict(list)
        for f in found:
            for k, p in self.index[int(prints[f])]:
                diagonals[k].append(int(good[f]) - p)
        out = []
        for k, ds in diagonals.items():
            d, half = np.sort(np.array(ds)), self.band(k) // 2 + 1
            # a match drifts over less than a band: that about one of these centres holds all of it
            centres = (np.unique(d // half) + 1) * half
            near = np.searchsorted(d, centres + self.band(k), "right") - np.searchsorted(d, centres - self.band(k))
            out += [(k, int(c)) for c in centres[near >= max(1, self.prints[k] // 8)]]
        return out

    def short_candidates(self, ids: np.ndarray, least: float) -> list[tuple[int, int]]:
        """(template, diagonal) of short templates, of the first word of every stretch that holds as many of their words as a match has."""
        out = set()
        for k in self.short:
            t = self.ids[k]
            need = max(1, int(np.ceil(least * len(t) - 1e-9)))
            at = np.flatnonzero(self.among[k][ids])
            if len(at) < need:
                continue
            for p in at[: len(at) - need + 1][at[need - 1 :] - at[: len(at) - need + 1] < len(t) + self.band(k)].tolist():
                out.update((k, p - int(a)) for a in np.flatnonzero(t[: len(t) - need + 1] == ids[p]))
        return sorted(out)

    def band(self, k: int) -> int:
        return 3 + len(self.ids[k]) // 5

    def align(self, k: int, ids: np.ndarray, diagonal: int) -> tuple[int, int, int]:
        """Most matched words within the band about the diagonal, and the first and last word of the text that match.

        Row i has the best of the first i words of the template against the text up
        to each place of the band: a table as wide as the band, not as the text.
        """
        t, band = self.ids[k], self.band(k)
        width = 2 * band + 1
        low = diagonal - band  # the text's place of cell 0 of row 0; a row further, it is one further
        held = np.full(len(t) + width, -1, np.int64)  # the words before each cell; outside the text none match
        a, b = max(0, low - 1), min(len(ids), low + len(t) + width - 1)
        if a < b:
            held[a - low + 1 : b - low + 1] = ids[a:b]
        best = np.zeros((len(t) + 1, width), np.int32)
        for i in range(1, len(t) + 1):
            row = best[i - 1] + (held[i : i + width] == t[i - 1])
            np.maximum(row[:-1], best[i - 1, 1:], out=row[:-1])
            np.maximum.accumulate(row, out=best[i])
        i, c, first, last = len(t), width - 1, -1, -1
        while i and best[i, c]:
            if c and best[i, c] == best[i, c - 1]:
                c -= 1
            elif c + 1 < width and best[i, c] == best[i - 1, c + 1]:
                i, c = i - 1, c + 1
            else:
                if best[i, c] > best[i - 1, c]:
                    first = low + i + c - 1
                    last = first if last < 0 else last
                i -= 1
        return int(best[-1, -1]), first, last

    def scan(self, text: str | None, least: float = COVERAGE) -> list[tuple]:
        """(license, coverage, matched words, template words, first character, character after the last), by place."""
        if not text:
            return []
        low = text.lower()
        number = self.number
        ids = np.array([number.get(w, 0) for w in _word.findall(low)], np.int64)
        found, tight = {}, []
        sums: dict[int, np.ndarray] = {}  # by template: words of the text before each place that it has
        for k, d in [c for c in self.candidates(ids) if len(self.ids[c[0]]) >= SHORT] + self.short_candidates(ids, least):
            need, band = least * len(self.ids[k]) - 1e-9, self.band(k)
            if k not in sums:
                sums[k] = np.r_[0, np.cumsum(self.among[k][ids] if k in self.among else np.isin(ids, self.ids[k]))]
            a, b = np.clip([d - band - 1, d + len(self.ids[k]) + band], 0, len(ids))
            if sums[k][b] - sums[k][a] < need:
                continue
            matched, first, last = self.align(k, ids, d)
            if matched >= need:
                tight.append((-matched, last - first, first, k, last))
        taken: dict[int, list[tuple[int, int]]] = defaultdict(list)
        for matched, _, first, k, last in sorted(set(tight)):  # the best of overlapping matches of a template
            if all(last < a or b < first for a, b in taken[k]):
                taken[k].append((first, last))
                found[k, first] = (-matched, last)
        if not found:
            return []
        spans = [m.span() for m in _word.finditer(text)]
        if len(spans) != len(ids):  # lower case made other words: places in the lower-cased text
            spans = [m.span() for m in _word.finditer(low)]
        rows = [(self.names[k], matched / len(self.ids[k]), matched, len(self.ids[k]), spans[first][0], spans[last][1]) for (k, first), (matched, last) in found.items()]
        return sorted(rows, key=lambda r: (r[4], r[0]))


def scan(docs: DataFrame, templates: dict[str, str] | None = None, least: float = COVERAGE) -> DataFrame:
    """One row a match: doc_id, license, coverage, matched_words, template_words, start_char, end_char.

    Templates must fit into memory; they are shipped with the job. Null and empty
    texts match nothing. Matches of one template may lie apart in a text, each a
    row. Equal rows give equal matches; an empty table an empty result; other
    columns are ignored.
    """
    index = TemplateIndex(TEMPLATES if templates is None else templates)
    names = ["doc_id", "license", "coverage", "matched_words", "template_words", "start_char", "end_char"]
    kinds = [pa.int64(), pa.string(), pa.float64(), pa.int32(), pa.int32(), pa.int64(), pa.int64()]

    def run(batches):
        for _, (ids, texts) in rows_of(batches, ("doc_id", "text")):
            rows = [(i, *m) for i, t in zip(ids, texts) for m in index.scan(t, least)]
            yield pa.RecordBatch.from_arrays([pa.array([r[k] for r in rows], kind) for k, kind in enumerate(kinds)], names=names)

    return docs.select("doc_id", "text").mapInArrow(run, "doc_id long, license string, coverage double, matched_words int, template_words int, start_char long, end_char long")
