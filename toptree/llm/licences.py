"""Licence scan: spans of a text against licence templates by Dice over word bigrams.

Text and templates are normalised alike: ASCII letters lower-cased, words are runs of letters,
digits and longer characters. A span (a line, a paragraph, the whole text, or any run of
consecutive lines, and so of paragraphs) is the set of its word bigrams; Dice is twice the shared
bigrams over the sum of both sizes. At a threshold t, a template of m bigrams can only match spans
of t / (2 - t) * m up to (2 - t) / t * m bigrams, so a span is compared with the templates whose
size allows it and no others. A document that shares fewer than t / (2 - t) * m of a template's
bigrams has no span that matches it, and is not compared with it.

A matching run's neighbours (a line more or less) mostly match too. Of matching runs that overlap,
each licence keeps the best, the longest of equal ones. Runs whose first or last line brings
nothing of the template are never the best and are left out at once.

Licences come in variants (versions, clauses) whose texts are nearly alike. Where matches of two
licences cover mostly the same bytes, the one of higher Dice stays; a match inside another
licence's longer match of no lower Dice is a part of that text and is left out.

Per document all matches are listed, one for each span and licence (with the best Dice of the
licence's templates), by place in the text. The best of them is also given by itself (ties: the
longer template, the first by name, then the earliest span, lines before paragraphs before the whole before other
runs). No match gives an empty list and a null licence. Null and empty texts match nothing.
Repeated rows and null ids are judged each for itself; columns other than doc_id and text are not
read. An empty table gives none. Texts of any length are compared whole; words are found in
pieces (see textnp).
"""

from __future__ import annotations

import re
from collections.abc import Iterator
from importlib import resources

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame

from toptree.llm import textnp

#: Notices of public licences and paragraphs that stand alone.
_NOTICES = {
    "apache-2.0": ("Licensed under the Apache License, Version 2.0.",
                   "Licensed under the Apache License, Version 2.0 (the License); you may not use this file except in compliance with the License. You may obtain a copy of the License at http://www.apache.org/licenses/LICENSE-2.0. Unless required by applicable law or agreed to in writing, software distributed under the License is distributed on an AS IS BASIS, WITHOUT WARRANTIES OR CONDITIONS OF ANY KIND, either express or implied. See the License for the specific language governing permissions and limitations under the License."),
    "bsd-2-clause": ("Redistribution and use in source and binary forms, with or without modification, are permitted provided that the following conditions are met: 1. Redistributions of source code must retain the above copyright notice, this list of conditions and the following disclaimer. 2. Redistributions in binary form must reproduce the above copyright notice, this list of conditions and the following disclaimer in the documentation and/or other materials provided with the distribution.",),
    "bsd-3-clause": (),
    "cc-by-4.0": ("This work is licensed under a Creative Commons Attribution 4.0 International License.", "Licensed under CC BY 4.0."),
    "cc-by-nc-4.0": ("Licensed under CC BY-NC 4.0.", "This work is licensed under a Creative Commons Attribution-NonCommercial 4.0 International License."),
    "cc-by-sa-4.0": ("Licensed under CC BY-SA 4.0.", "This work is licensed under a Creative Commons Attribution-ShareAlike 4.0 International License."),
    "cc0-1.0": ("Licensed under CC0 1.0.", "To the extent possible under law, the author has waived all copyright and related or neighboring rights to this work."),
    "gpl-2.0": ("This work is licensed under the GNU General Public License, version 2.",
                "This program is free software; you can redistribute it and/or modify it under the terms of the GNU General Public License as published by the Free Software Foundation; either version 2 of the License, or (at your option) any later version."),
    "gpl-3.0": ("This work is licensed under the GNU General Public License, version 3.",
                "This program is free software: you can redistribute it and/or modify it under the terms of the GNU General Public License as published by the Free Software Foundation, either version 3 of the License, or (at your option) any later version.",
                "This program is free software: you can redistribute it and/or modify it under the terms of the GNU General Public License as published by the Free Software Foundation, either version 3 of the License, or (at your option) any later version. This program is distributed in the hope that it will be useful, but WITHOUT ANY WARRANTY; without even the implied warranty of MERCHANTABILITY or FITNESS FOR A PARTICULAR PURPOSE. See the GNU General Public License for more details. You should have received a copy of the GNU General Public License along with this program. If not, see https://www.gnu.org/licenses/."),
    "isc": ("Permission to use, copy, modify, and/or distribute this software for any purpose with or without fee is hereby granted, provided that the above copyright notice and this permission notice appear in all copies.",),
    "lgpl-2.1": ("This work is licensed under the GNU Lesser General Public License, version 2.1.",),
    "lgpl-3.0": ("This work is licensed under the GNU Lesser General Public License, version 3.",),
    "mit": ("Released under the MIT License.",
            "Permission is hereby granted, free of charge, to any person obtaining a copy of this software and associated documentation files (the Software), to deal in the Software without restriction, including without limitation the rights to use, copy, modify, merge, publish, distribute, sublicense, and/or sell copies of the Software, and to permit persons to whom the Software is furnished to do so, subject to the following conditions: The above copyright notice and this permission notice shall be included in all copies or substantial portions of the Software."),
    "mpl-2.0": ("This Source Code Form is subject to the terms of the Mozilla Public License, v. 2.0. If a copy of the MPL was not distributed with this file, You can obtain one at http://mozilla.org/MPL/2.0/.",),
    "unlicense": (),
}


def _texts() -> dict[str, tuple[str, ...]]:
    """Each licence's whole text (licence_texts), the paragraphs of those of a few paragraphs, and its notices."""
    out = {}
    for name, notices in _NOTICES.items():
        text = resources.files("toptree.llm").joinpath("licence_texts", f"{name}.txt").read_text("utf-8")
        parts = text.strip().split("\n\n")
        out[name] = tuple(dict.fromkeys((text, *(parts if len(parts) <= 8 else ()), *notices)))
    return out


TEMPLATES = _texts()
THRESHOLD = 0.8

_NEWLINE = np.zeros(256, bool)
_NEWLINE[10] = True
KINDS = ("line", "paragraph", "whole", "run")
#: Every match of a document; span_start and span_end are bytes of the text.
MATCHES = "array<struct<licence: string, dice: double, span_kind: string, span_start: bigint, span_end: bigint>>"
_MATCHES = pa.list_(pa.struct([("licence", pa.string()), ("dice", pa.float64()), ("span_kind", pa.string()), ("span_start", pa.int64()), ("span_end", pa.int64())]))


def _bigrams(text: str) -> np.ndarray:
    for _, data, offsets in textnp.blocks(pa.array([text])):
        return np.unique(textnp.windows(textnp.split_words(data, offsets, textnp.NOT_ALNUM, lower=True), 2)[0])
    return np.zeros(0, np.uint64)


def _paragraphs(data: np.ndarray, offsets: np.ndarray) -> tuple[np.ndarray, np.ndarray]:
    """Byte limits of runs of lines with a word; blank lines part them."""
    raw = data.tobytes()
    starts, ends = [], []
    for a, b in zip(offsets[:-1], offsets[1:], strict=True):
        at = int(a)
        for gap in re.finditer(rb"\n[ \t\r\x0b\x0c]*(?:\n[ \t\r\x0b\x0c]*)+", raw[a:b]):
            starts.append(at)
            ends.append(int(a) + gap.start())
            at = int(a) + gap.end()
        starts.append(at)
        ends.append(int(b))
    return np.array(starts, np.int64), np.array(ends, np.int64)


def _earlier(hashes: np.ndarray) -> np.ndarray:
    """Where each bigram occurred last before, or -1."""
    order = np.argsort(hashes, kind="stable")
    same = hashes[order[1:]] == hashes[order[:-1]]
    out = np.full(len(hashes), -1, np.int64)
    out[order[1:][same]] = order[:-1][same]
    return out


def _runs(earlier: np.ndarray, inside: np.ndarray, lo: np.ndarray, hi: np.ndarray, m: int, threshold: float) -> list[tuple[float, int, int]]:
    """(Dice, first, end) of runs of lines that match a template of m bigrams.

    ``inside`` marks the text's bigrams that the template has, ``lo`` and ``hi`` limit the lines'.
    Runs start at a line and end at a line that bring a bigram of the template.
    """
    n = len(inside)
    upto = np.zeros(n + 1, np.int64)
    np.cumsum(inside, out=upto[1:])
    starts = lo[upto[np.append(lo[1:], n)] > upto[lo]]
    ends = hi[upto[hi] > upto[np.append(0, hi[:-1])]]
    last = inside.copy()
    last[earlier[earlier >= 0]] = False
    left = np.append(np.cumsum(last[::-1])[::-1], 0)  # distinct bigrams of the template from here on
    out = []
    for a in starts[left[starts] * (2 - threshold) >= threshold * m - 1e-6]:
        k, step = np.searchsorted(ends, a, "right"), 2 * m + 64
        while k < len(ends):
            e = np.searchsorted(ends, a + step)
            b = ends[min(e, len(ends) - 1)]
            new = earlier[a:b] < a
            size, shared = np.cumsum(new), np.cumsum(new & inside[a:b])
            if e >= len(ends) - 1 or shared[-1] == left[a] or size[-1] * threshold > (2 - threshold) * m + 1e-6:
                at = ends[k : e + 1] - a - 1
                dice = 2 * shared[at] / (size[at] + m)
                out += [(float(dice[j]), int(a), int(a + at[j] + 1)) for j in np.flatnonzero(dice >= threshold)]
                break
            step *= 2
    return out


def _apart(runs: list[tuple[float, int, int]], n: int) -> list[tuple[float, int, int]]:
    """Of overlapping runs the best, the longest of equal ones."""
    taken, out = np.zeros(n, bool), []
    for dice, a, b in sorted(set(runs), key=lambda x: (-x[0], x[1] - x[2], x[1])):
        if not taken[a:b].any():
            taken[a:b] = True
            out.append((dice, a, b))
    return out


def _without_variants(found: list[tuple[float, int, int, int, int]], licence: list[str]) -> list[tuple[float, int, int, int, int]]:
    """Matches (Dice, template, kind, start, end) but those that a match of another licence makes needless."""
    beaten: set[int] = set()
    active: list[int] = []
    order = sorted(range(len(found)), key=lambda i: found[i][3:])
    for i in order:
        dice, t, _, a, b = found[i]
        active = [j for j in active if found[j][4] > a]
        for j in active:
            other, u, _, c, d = found[j]
            if licence[t] == licence[u]:
                continue
            if c <= a and b <= d and d - c > b - a and other >= dice:
                beaten.add(i)
            elif a <= c and d <= b and b - a > d - c and dice >= other:
                beaten.add(j)
            elif 2 * (min(b, d) - max(a, c)) >= max(b, d) - min(a, c) and dice != other:
                beaten.add(i if dice < other else j)
        active.append(i)
    return [x for i, x in enumerate(found) if i not in beaten]


def scan(docs: DataFrame, threshold: float = THRESHOLD, templates: dict[str, tuple[str, ...]] | None = None) -> DataFrame:
    """doc_id, licence, dice, span_kind, span_start (byte of the text), n_spans (matching spans), and all matches (MATCHES)."""
    kind_ = docs.schema["doc_id"].dataType.simpleString()
    known = [(name, text) for name, texts in sorted((templates or TEMPLATES).items()) for text in texts]

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        sets = [_bigrams(text) for _, text in known]
        sizes = np.array([len(s) for s in sets])
        every = np.unique(np.concatenate(sets)) if sets else np.zeros(0, np.uint64)
        # the templates that have a bigram: having[since[c] : since[c + 1]]
        codes = np.searchsorted(every, np.concatenate(sets)) if sets else np.zeros(0, np.int64)
        order = np.argsort(codes, kind="stable")
        having, since = np.repeat(np.arange(len(sets)), sizes)[order], np.searchsorted(codes[order], np.arange(len(every) + 1))

        def possible(owner: np.ndarray, code: np.ndarray, n: int) -> np.ndarray:
            """Per text and template, whether the text shares enough for some span to match."""
            pairs = np.unique(owner * len(every) + code)
            owner, code = pairs // len(every), pairs % len(every)
            times = since[code + 1] - since[code]
            nth = np.arange(times.sum()) - np.repeat(np.cumsum(times) - times, times)
            t = having[np.repeat(since[code], times) + nth]
            shared = np.bincount(np.repeat(owner, times) * len(sets) + t, minlength=n * len(sets)).reshape(n, len(sets))
            return (shared * (2 - threshold) >= threshold * sizes - 1e-6) & (sizes > 0)

        def compare(found: np.ndarray, among: np.ndarray) -> dict[str, tuple[float, int]]:
            """Per licence the (best Dice, template) of a span's bigrams, if any reaches the threshold."""
            own, best = np.unique(found), {}
            n = len(own)
            for t in among[(n * (2 - threshold) >= threshold * sizes[among] - 1e-6) & (n * threshold <= (2 - threshold) * sizes[among] + 1e-6)]:
                shared = len(np.intersect1d(own, sets[t], assume_unique=True))
                dice = 2 * shared / (n + sizes[t])
                if dice >= threshold and dice > best.get(known[t][0], (0.0,))[0]:
                    best[known[t][0]] = (dice, int(t))
            return best

        def matches(data: np.ndarray, hashes: np.ndarray, first: np.ndarray, last: np.ndarray, among: np.ndarray) -> list[tuple[float, int, int, int, int]]:
            """(Dice, template, kind, start, end) of a text's spans, per licence; start and end are bytes."""
            offsets = np.array([0, len(data)])
            lines = textnp.split_words(data, offsets, _NEWLINE)
            known_here = np.zeros(len(hashes) + 1, np.int64)
            np.cumsum(np.isin(hashes, np.concatenate([sets[t] for t in among])), out=known_here[1:])
            fewest = threshold / (2 - threshold) * sizes[among].min() - 1e-6
            seen: set[tuple[int, int]] = set()
            out = []
            for kind, (a, b) in enumerate(((lines.start, lines.end), _paragraphs(data, offsets), (offsets[:-1], offsets[1:]))):
                lo, hi = np.searchsorted(first, a), np.searchsorted(last, b, "right")
                for i in np.flatnonzero(known_here[np.maximum(hi, lo)] - known_here[lo] >= fewest):
                    if (span := (int(lo[i]), int(hi[i]))) not in seen:
                        seen.add(span)
                        out += [(dice, t, kind, int(a[i]), int(b[i])) for dice, t in compare(hashes[span[0] : span[1]], among).values()]
            lo, hi = np.searchsorted(first, lines.start), np.searchsorted(last, lines.end, "right")
            earlier = _earlier(hashes)
            runs: dict[str, dict[tuple[float, int, int], int]] = {}
            for t in among:
                for x in _runs(earlier, np.isin(hashes, sets[t]), lo, hi, int(sizes[t]), threshold):
                    runs.setdefault(known[t][0], {}).setdefault(x, int(t))
            for of in runs.values():
                for x in _apart(list(of), len(hashes)):
                    if x[1:] not in seen:
                        start = lines.start[np.searchsorted(lines.start, first[x[1]], "right") - 1]
                        end = lines.end[np.searchsorted(lines.end, last[x[2] - 1])]
                        out.append((x[0], of[x], 3, int(start), int(end)))
            return out

        for batch in batches:
            for rows, data, offsets in textnp.blocks(batch.column("text")):
                n = rows.stop - rows.start
                words = textnp.split_words(data, offsets, textnp.NOT_ALNUM, lower=True)
                hashes, at = textnp.windows(words, 2)
                best: list[tuple] = [(0.0, -1, -1, -1)] * n
                hits = np.zeros(n, np.int64)
                listed: list[list[dict]] = [[] for _ in range(n)]
                if len(hashes) and len(every):
                    place = np.minimum(np.searchsorted(every, hashes), len(every) - 1)
                    hit = np.flatnonzero(every[place] == hashes)
                    could = possible(np.searchsorted(words.first, at[hit], "right") - 1, place[hit], n)
                    first, last = words.start[at], words.end[at + 1]
                    of = np.searchsorted(at, words.first)
                    for d in np.flatnonzero(could.any(axis=1)):
                        own, o = slice(of[d], of[d + 1]), offsets[d]
                        found = _without_variants(matches(data[o : offsets[d + 1]], hashes[own], first[own] - o, last[own] - o, np.flatnonzero(could[d])), [x[0] for x in known])
                        hits[d] = len({x[2:] for x in found})
                        listed[d] = [
                            {"licence": known[t][0], "dice": float(dice), "span_kind": KINDS[kind], "span_start": start, "span_end": end}
                            for dice, t, kind, start, end in sorted(found, key=lambda x: (x[3], x[4], x[2], x[1]))
                        ]
                        for dice, t, kind, start, _ in found:
                            if dice > best[d][0] or dice == best[d][0] and (-sizes[t], t) < (-sizes[best[d][1]], best[d][1]):
                                best[d] = (dice, t, kind, start)
                ids = batch.column("doc_id").slice(rows.start, n)
                yield pa.RecordBatch.from_arrays([
                    ids, pa.array([known[x[1]][0] if x[1] >= 0 else None for x in best], pa.string()), pa.array([float(x[0]) for x in best]),
                    pa.array([KINDS[x[2]] if x[2] >= 0 else None for x in best], pa.string()), pa.array([x[3] if x[3] >= 0 else None for x in best], pa.int64()), pa.array(hits), pa.array(listed, _MATCHES),
                ], ["doc_id", "licence", "dice", "span_kind", "span_start", "n_spans", "matches"])

    return docs.select("doc_id", "text").mapInArrow(run, f"doc_id {kind_}, licence string, dice double, span_kind string, span_start long, n_spans long, matches {MATCHES}")
