"""License scans by conditional compression.

Every span of a text that could hold a template's wording is compared with it exactly, however the text is wrapped
or what else its lines hold. Of confirmed wordings that overlap, the one whose template, as zstandard raw dictionary,
saves most bytes over plain compression of the span is the license.
"""

from __future__ import annotations

import bisect
import math
import re
from collections import Counter

import numpy as np
import pyarrow as pa
import zstandard
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from .store import text_batches

def gnu(name: str, version: str, later: bool) -> str:
    """The notice that the licenses of this family ask for."""
    which = f"either version {version} of the License, or (at your option) any later version" if later else f"version {version} of the License"
    return (
        f"This program is free software: you can redistribute it and/or modify it under the terms of the GNU {name} as published by the Free Software Foundation, {which}. "
        "This program is distributed in the hope that it will be useful, but WITHOUT ANY WARRANTY; without even the implied warranty of MERCHANTABILITY or FITNESS FOR A PARTICULAR PURPOSE."
    )


#: Wordings of notices and license texts in public use, by SPDX identifier.
TEMPLATES: dict[str, tuple[str, ...]] = {
    "Apache-2.0": (
        "Licensed under the Apache License, Version 2.0.",
        'Licensed under the Apache License, Version 2.0 (the "License"); you may not use this file except in compliance with the License. You may obtain a copy of the License at http://www.apache.org/licenses/LICENSE-2.0 Unless required by applicable law or agreed to in writing, software distributed under the License is distributed on an "AS IS" BASIS, WITHOUT WARRANTIES OR CONDITIONS OF ANY KIND, either express or implied. See the License for the specific language governing permissions and limitations under the License.',
    ),
    "MIT": (
        "Released under the MIT License.",
        'Permission is hereby granted, free of charge, to any person obtaining a copy of this software and associated documentation files (the "Software"), to deal in the Software without restriction, including without limitation the rights to use, copy, modify, merge, publish, distribute, sublicense, and/or sell copies of the Software, and to permit persons to whom the Software is furnished to do so, subject to the following conditions: The above copyright notice and this permission notice shall be included in all copies or substantial portions of the Software.',
    ),
    "GPL-3.0-only": ("This work is licensed under the GNU General Public License, version 3.", gnu("General Public License", "3", False)),
    "GPL-3.0-or-later": (gnu("General Public License", "3", True),),
    "GPL-2.0-only": ("This work is licensed under the GNU General Public License, version 2.", gnu("General Public License", "2", False)),
    "GPL-2.0-or-later": (gnu("General Public License", "2", True),),
    "LGPL-3.0-only": ("This work is licensed under the GNU Lesser General Public License, version 3.",),
    "LGPL-3.0-or-later": (gnu("Lesser General Public License", "3", True),),
    "LGPL-2.1-or-later": (gnu("Lesser General Public License", "2.1", True),),
    "AGPL-3.0-or-later": (gnu("Affero General Public License", "3", True),),
    "BSD-3-Clause": (
        "Redistribution and use in source and binary forms, with or without modification, are permitted provided that the following conditions are met: Redistributions of source code must retain the above copyright notice, this list of conditions and the following disclaimer. Neither the name of the copyright holder nor the names of its contributors may be used to endorse or promote products derived from this software without specific prior written permission.",
        "Released under the BSD 3-Clause License.",
    ),
    "ISC": ("Permission to use, copy, modify, and/or distribute this software for any purpose with or without fee is hereby granted, provided that the above copyright notice and this permission notice appear in all copies.",),
    "MPL-2.0": ("This Source Code Form is subject to the terms of the Mozilla Public License, v. 2.0. If a copy of the MPL was not distributed with this file, You can obtain one at http://mozilla.org/MPL/2.0/.",),
    "CC-BY-4.0": ("Licensed under CC BY 4.0.", "This work is licensed under a Creative Commons Attribution 4.0 International License."),
    "CC-BY-SA-4.0": ("Licensed under CC BY-SA 4.0.", "This work is licensed under a Creative Commons Attribution-ShareAlike 4.0 International License."),
    "CC-BY-NC-4.0": ("Licensed under CC BY-NC 4.0.", "This work is licensed under a Creative Commons Attribution-NonCommercial 4.0 International License."),
    "CC0-1.0": ("Released under CC0 1.0 Universal.",),
    "Unlicense": ("This is free and unencumbered software released into the public domain.",),
}
#: Least share of a template's words found in order, within a span of at most SPREAD times as many words; words that
#: tell licenses of one family apart must agree exactly.
WORDING, SPREAD = 0.8, 2
TELLING = re.compile(r"[0-9]+(?:\.[0-9]+)*|nc|sa|nd|by|lesser|affero|noncommercial|sharealike|noderivatives|mit|bsd|apache|gnu|mozilla|cc0?|later")
WORD = re.compile(r"[A-Za-z0-9]+(?:\.[0-9]+)*")
#: Spans compared with a template at once.
AT_ONCE = 256


def normal(text: str) -> list[str]:
    return [w.lower() for w in WORD.findall(text)]


class Scanner:
    def __init__(self, templates: dict[str, tuple[str, ...]] | None = None):
        templates = TEMPLATES if templates is None else templates
        self.plain = zstandard.ZstdCompressor(level=9)
        self.each = []
        for name, texts in templates.items():
            for text in texts:
                words = normal(text)
                raw = " ".join(words).encode()
                d = zstandard.ZstdCompressionDict(raw, dict_type=zstandard.DICT_TYPE_RAWCONTENT)
                self.each.append((name, words, zstandard.ZstdCompressor(level=9, dict_data=d)))
        self.counts = [Counter(words) for _, words, _ in self.each]
        self.telling = [{w for w in c if TELLING.fullmatch(w)} for c in self.counts]
        self.ids = {w: i for i, w in enumerate(sorted({w for c in self.counts for w in c}), 1)}
        self.need = [math.ceil(WORDING * len(words) - 1e-9) for _, words, _ in self.each]
        self.weights = [weights(words) for _, words, _ in self.each]
        # by template: what a word of the text, by its number, adds at each of the template's words
        self.gains = []
        for (_, words, _), weight in zip(self.each, self.weights, strict=True):
            gain = np.zeros((len(self.ids) + 1, len(words)), np.int32)
            gain[[self.ids[w] for w in words], np.arange(len(words))] = weight
            self.gains.append(gain)

    def saving(self, words: list[str], k: int) -> tuple[int, float]:
        """Bytes that template k saves over plain compression, and the same as a share of it."""
        raw = " ".join(words).encode()
        base = len(self.plain.compress(raw))
        saved = base - len(self.each[k][2].compress(raw))
        return saved, saved / base

    @staticmethod
    def differences(template: list[str], words: list[str]) -> tuple[float, list[str], int, int]:
        """(share of the template's words found in order, its words that the span has not, first and end word found), with as
        many of the words that tell licenses apart as can be found, then as many others. confirmed() has it for all spans."""
        weight, rows = weights(template), [[0] * (len(template) + 1)]
        for w in words:
            old, row = rows[-1], [0]
            for j, t in enumerate(template):
                row.append(max(old[j + 1], row[j], old[j] + weight[j] if t == w else 0))
            rows.append(row)
        at, j, missing, found = len(words), len(template), [], []
        while j:
            if rows[at][j] == rows[at][j - 1]:
                j -= 1
                missing.append(template[j])
            elif rows[at][j] == rows[at - 1][j]:
                at -= 1
            else:
                at, j = at - 1, j - 1
                found.append(at)
        return len(found) / len(template), missing[::-1], found[-1] if found else 0, found[0] + 1 if found else 0

    def starts(self, ids: np.ndarray, k: int) -> np.ndarray:
        """Words at which a place of template k could begin: one of its first words, with enough of its words from there on."""
        template = self.each[k][1]
        spare = len(template) - self.need[k]
        lead = template[: spare + 1]
        lead = lead[: next((x + 1 for x, w in enumerate(lead) if w in self.telling[k]), len(lead))]
        at = np.nonzero(np.isin(ids, [self.ids[w] for w in lead]))[0]
        end = np.minimum(at + SPREAD * len(template), len(ids))
        there = np.zeros(len(at), np.int64)
        for w, c in self.counts[k].items():
            total = np.concatenate([[0], np.cumsum(ids == self.ids[w])])
            n = np.minimum(total[end] - total[at], c)
            there += n if w not in self.telling[k] else np.where(n == c, n, -len(template))
        return at[there >= self.need[k]]

    def confirmed(self, ids: np.ndarray, k: int) -> list[tuple[int, int, float]]:
        """(first word, end word, wording) of template k's places: for every first word and every wording from there on, the
        shortest span. The best wording comes first, then the shortest."""
        n, weight, gain, got = len(self.each[k][1]), self.weights[k], self.gains[k], []
        # a telling word outweighs all others, so that spans with all of them, which alone count, score more than any without one
        extra = int(sum(w - 1 for w in weight))
        starts, text = self.starts(ids, k), np.concatenate([ids, np.zeros(SPREAD * n, np.int64)])
        for x in range(0, len(starts), AT_ONCE):
            some = starts[x : x + AT_ONCE]
            row = np.zeros((len(some), n + 1), np.int32)
            best = np.full(len(some), extra + self.need[k] - 1, np.int32)
            for step in range(SPREAD * n):
                # the most of template[:j] that is found in order in the words read so far
                new = np.maximum(row[:, 1:], row[:, :-1] + gain[text[some + step]])
                np.maximum.accumulate(new, axis=1, out=row[:, 1:])
                more = np.nonzero(row[:, -1] > best)[0]
                best[more] = row[more, -1]
                got += [(a, a + step + 1, (score - extra) / n) for a, score in zip(some[more].tolist(), best[more].tolist(), strict=True)]
        return sorted(got, key=lambda x: (-x[2], x[1] - x[0], x[0]))

    def scan(self, text: str) -> list[tuple[int, int, str, float, float]]:
        """(start, end, license, saving, wording) of each confirmed span, in code points."""
        words = normal(text)
        present = set(words)
        some = [k for k, c in enumerate(self.counts) if self.telling[k] <= present and len(c.keys() - present) <= len(self.each[k][1]) - self.need[k]]
        if not some:
            return []
        ids = np.array([self.ids.get(w, 0) for w in words], np.int64)
        left, best = {k: self.confirmed(ids, k) for k in some}, []
        while left := {k: spans for k, spans in left.items() if spans}:
            known = [(first, end, share, k, *self.saving(words[first:end], k)) for k, spans in left.items() for first, end, share in disjoint(spans)]
            new = disjoint(sorted(known, key=lambda x: (-x[4], x[3], x[0])))
            best += new
            # a place that gave way to another one that was dropped itself still counts
            taken = np.zeros(len(words) + 1, np.int64)
            for first, end, *_ in new:
                taken[first + 1 : end + 1] = 1
            taken = np.cumsum(taken)
            left = {k: [x for x in spans if taken[x[0]] == taken[x[1]]] for k, spans in left.items()}
        places = [m.span() for m in WORD.finditer(text)] if best else []
        return sorted((places[a][0], places[b - 1][1], self.each[k][0], round(saving, 4), round(share, 4)) for a, b, share, k, _, saving in best)


def weights(template: list[str]) -> list[int]:
    """Of a template's words in comparisons: one that tells licenses apart counts more than all that do not."""
    return [len(template) + 1 if TELLING.fullmatch(w) else 1 for w in template]


def disjoint(spans: list[tuple]) -> list[tuple]:
    """Spans (first, end, ...) that overlap none before them."""
    out: list[tuple] = []
    taken: list[tuple[int, int]] = []
    for x in spans:
        at = bisect.bisect(taken, x[:2])
        if (not at or taken[at - 1][1] <= x[0]) and (at == len(taken) or x[1] <= taken[at][0]):
            taken.insert(at, x[:2])
            out.append(x)
    return out


SPANS = "array<struct<start: int, end: int, license: string, saving: double, wording: double>>"


def license_spans(docs: DataFrame, templates: dict[str, tuple[str, ...]] | None = None) -> DataFrame:
    """(doc_id, licenses) for every row of docs(doc_id, text, ...), in one pass without a shuffle.

    Texts are scanned whole. Null or empty texts have none; repeated rows are scanned each; an empty table gives an
    empty one; other columns are not read. Of templates that save alike the first listed
    wins; a text may hold any number of notices.
    """
    kind = pa.list_(pa.struct([("start", pa.int32()), ("end", pa.int32()), ("license", pa.string()), ("saving", pa.float64()), ("wording", pa.float64())]))

    def run(batches):
        scanner = Scanner(templates)
        for b in batches:
            found = [scanner.scan(t.as_py() or "") for t in b.column(1)]
            rows = [[dict(zip(("start", "end", "license", "saving", "wording"), x, strict=True)) for x in f] for f in found]
            yield pa.RecordBatch.from_arrays([b.column(0), pa.array(rows, kind)], ["doc_id", "licenses"])

    return text_batches(docs).select(F.col("doc_id").cast("long").alias("doc_id"), "text").mapInArrow(run, f"doc_id long, licenses {SPANS}")


def op5_licenses(docs: DataFrame) -> DataFrame:
    """A row per document: number of license notices, distinct identifiers, and each one's place, as strings.

    license_spans says what becomes of nulls, repeated rows and an empty table.
    """
    found = license_spans(docs)
    names = F.array_join(F.array_sort(F.array_distinct(F.transform("licenses", lambda x: x.license))), ",")
    spans = F.array_join(F.transform("licenses", lambda x: F.concat_ws(":", x.license, x.start, x.end)), ",")
    return found.select("doc_id", F.size("licenses").cast("long").alias("n_licenses"), names.alias("licenses"), spans.alias("spans"))
