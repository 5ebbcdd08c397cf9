"""License scans by patience alignment of a text with known templates.

Words that are unique in both the text's stretch and the template are anchors; the longest increasing subsequence of
anchors is kept, and the gaps between them are aligned the same way, with plain runs of equal words at gap edges.
Coverage is the part of the template's words that the alignment matches. Stretches are found by anchors: of a notice, so many
words that no alignment covers enough without one of them; of a phrase, the word that names the license. They grow over
inserted words, while two words of the template are at most its length apart, up to LONGEST times its length.
A null or empty text has no license; texts of any length are scanned whole; rows are independent, so repeated rows give
repeated results; ties in coverage go to the longer match, then to the template's name; an empty table gives no rows.
"""

from __future__ import annotations

import re
from bisect import bisect_left
from collections import Counter
from collections.abc import Iterator
from functools import lru_cache
from itertools import accumulate
from math import ceil

import pyarrow as pa
from pyspark.sql import DataFrame

from .common import id_text, small_batches

_NO_WARRANTY = "the software is provided as is without warranty of any kind express or implied including but not limited to the warranties of merchantability fitness for a particular purpose and noninfringement in no event shall the {} be liable for any claim damages or other liability whether in an action of contract tort or otherwise arising from out of or in connection with the software or the use or other dealings in the software"
_BSD_START = "redistribution and use in source and binary forms with or without modification are permitted provided that the following conditions are met redistributions of source code must retain the above copyright notice this list of conditions and the following disclaimer redistributions in binary form must reproduce the above copyright notice this list of conditions and the following disclaimer in the documentation and or other materials provided with the distribution "
_BSD_ADVERTISING = "all advertising materials mentioning features or use of this software must display the following acknowledgement this product includes software developed by the organization "
_BSD_NAMES = "neither the name of the copyright holder nor the names of its contributors may be used to endorse or promote products derived from this software without specific prior written permission "
_BSD_END = "this software is provided by the copyright holders and contributors as is and any express or implied warranties including but not limited to the implied warranties of merchantability and fitness for a particular purpose are disclaimed in no event shall the copyright holder or contributors be liable for any direct indirect incidental special exemplary or consequential damages including but not limited to procurement of substitute goods or services loss of use data or profits or business interruption however caused and on any theory of liability whether in contract strict liability or tort including negligence or otherwise arising in any way out of the use of this software even if advised of the possibility of such damage"
_GNU = "this {1} is free software you can redistribute it and or modify it under the terms of the gnu {0}general public license as published by the free software foundation either version {2} of the license or at your option any later version this {1} is distributed in the hope that it will be useful but without any warranty without even the implied warranty of merchantability or fitness for a particular purpose see the gnu {0}general public license for more details you should have received a copy of the gnu {0}general public license along with this {1} if not "
_SEE, _WRITE = "see https www.gnu.org licenses", "write to the free software foundation inc 51 franklin street fifth floor boston ma 02110 1301 usa"

# Public license notices in full and phrases that name a license, each with the word that a phrase must hold.
TEMPLATES: dict[str, tuple[str, str]] = {
    "apache-2.0": ("apache", "licensed under the apache license version 2.0"),
    "apache-2.0-notice": ("apache", "licensed under the apache license version 2.0 the license you may not use this file except in compliance with the license you may obtain a copy of the license at http www.apache.org licenses license 2.0 unless required by applicable law or agreed to in writing software distributed under the license is distributed on an as is basis without warranties or conditions of any kind either express or implied see the license for the specific language governing permissions and limitations under the license"),
    "mit": ("mit", "released under the mit license"),
    "mit-text": ("hereby", "permission is hereby granted free of charge to any person obtaining a copy of this software and associated documentation files the software to deal in the software without restriction including without limitation the rights to use copy modify merge publish distribute sublicense and or sell copies of the software and to permit persons to whom the software is furnished to do so subject to the following conditions the above copyright notice and this permission notice shall be included in all copies or substantial portions of the software " + _NO_WARRANTY.format("authors or copyright holders")),
    "gpl-3.0": ("gnu", "this work is licensed under the gnu general public license version 3"),
    "gpl-2.0-notice": ("gnu", _GNU.format("", "program", "2") + _WRITE),
    "gpl-3.0-notice": ("gnu", _GNU.format("", "program", "3") + _SEE),
    "lgpl-2.1-notice": ("lesser", _GNU.format("lesser ", "library", "2.1") + _WRITE),
    "lgpl-3.0-notice": ("lesser", _GNU.format("lesser ", "library", "3") + _SEE),
    "agpl-3.0-notice": ("affero", _GNU.format("affero ", "program", "3") + _SEE),
    "bsd-2-clause": ("redistribution", _BSD_START + _BSD_END),
    "bsd-3-clause": ("redistribution", _BSD_START + _BSD_NAMES + _BSD_END),
    "bsd-4-clause": ("redistribution", _BSD_START + _BSD_ADVERTISING + _BSD_NAMES + _BSD_END),
    "isc": ("hereby", "permission to use copy modify and or distribute this software for any purpose with or without fee is hereby granted provided that the above copyright notice and this permission notice appear in all copies the software is provided as is and the author disclaims all warranties with regard to this software including all implied warranties of merchantability and fitness in no event shall the author be liable for any special direct indirect or consequential damages or any damages whatsoever resulting from loss of use data or profits whether in an action of contract negligence or other tortious action arising out of or in connection with the use or performance of this software"),
    "mpl-2.0": ("mozilla", "this source code form is subject to the terms of the mozilla public license v 2.0 if a copy of the mpl was not distributed with this file you can obtain one at http mozilla.org mpl 2.0"),
    "unlicense": ("unencumbered", "this is free and unencumbered software released into the public domain anyone is free to copy modify publish use compile sell or distribute this software either in source code form or as a compiled binary for any purpose commercial or non commercial and by any means in jurisdictions that recognize copyright laws the author or authors of this software dedicate any and all copyright interest in the software to the public domain we make this dedication for the benefit of the public at large and to the detriment of our heirs and successors we intend this dedication to be an overt act of relinquishment in perpetuity of all present and future rights to this software under copyright law " + _NO_WARRANTY.format("authors")),
    "cc-by-nc-4.0": ("cc", "licensed under cc by nc 4.0"),
    "cc-by-sa-4.0": ("cc", "licensed under cc by sa 4.0"),
    "cc-by-4.0": ("cc", "licensed under cc by 4.0"),
    "cc0-1.0": ("cc0", "licensed under cc0 1.0 universal"),
    "proprietary": ("rights", "all rights reserved"),
}
COVERAGE = 0.8
#: Templates of fewer words are phrases: one word names the license, and a phrase without it names another or none.
PHRASE = 20
#: A stretch grows to this many times its template's length.
LONGEST = 8
SCHEMA = "doc_id long, license string, coverage double, n_found long, spans array<struct<license:string,first_word:long,end_word:long,first_char:long,end_char:long,coverage:double>>"
WORD = re.compile(r"\w+(?:\.\w+)*")


def _rising(pairs: list[tuple[int, int]]) -> list[tuple[int, int]]:
    """Longest subsequence rising in both: patience piles over the second place, pairs sorted by the first."""
    tops: list[int] = []
    ends: list[int] = []
    back = [-1] * len(pairs)
    for i, (_, b) in enumerate(pairs):
        p = bisect_left(tops, b)
        back[i] = ends[p - 1] if p else -1
        tops[p : p + 1], ends[p : p + 1] = [b], [i]
    out, i = [], ends[-1] if ends else -1
    while i >= 0:
        out.append(pairs[i])
        i = back[i]
    return out[::-1]


def align(a: list[str], b: list[str]) -> list[tuple[int, int]]:
    """Pairs of places of equal words, rising in both; gaps wait on a stack, so depth is no limit."""
    found: list[tuple[int, int]] = []
    gaps = [(0, len(a), 0, len(b))]
    while gaps:
        i, j, k, m = gaps.pop()
        while i < j and k < m and a[i] == b[k]:
            found.append((i, k))
            i, k = i + 1, k + 1
        while i < j and k < m and a[j - 1] == b[m - 1]:
            j, m = j - 1, m - 1
            found.append((j, m))
        if i == j or k == m:
            continue
        once_a, once_b = Counter(a[i:j]), Counter(b[k:m])
        at = {w: p for p, w in enumerate(b[k:m], k) if once_b[w] == 1}
        anchors = _rising([(p, at[w]) for p, w in enumerate(a[i:j], i) if once_a[w] == 1 and w in at])
        found += anchors
        for (p, q), (r, s) in zip([(i - 1, k - 1), *anchors], [*anchors, (j, m)]) if anchors else ():
            gaps.append((p + 1, r, q + 1, s))
    return sorted(found)


class _Template:
    """A template's words, and those of which every alignment that covers enough of it holds one: for a phrase its naming
    word; for a notice so many of its longest words that the others alone are too few."""

    def __init__(self, name: str, cue: str, text: str, coverage: float):
        self.name, self.words = name, text.split()
        self.need = max(1, ceil(coverage * len(self.words) - 1e-9))
        self.room = max(1, len(self.words) // 5)
        self.set = set(self.words)
        self.cue = cue if len(self.words) < PHRASE else None
        order = sorted(range(len(self.words)), key=lambda q: (-len(self.words[q]), q))
        chosen = {cue} if self.cue else {self.words[q] for q in order[: len(self.words) - self.need + 1]}
        self.places: dict[str, list[int]] = {}
        for q, w in enumerate(self.words):
            if w in chosen:
                self.places.setdefault(w, []).append(q)

    def stretches(self, words: list[str], hits: list[int], upto: list[int]) -> Iterator[tuple[int, int]]:
        """Around the anchors found in a text: first what the template would take around each, then, as words may stand
        between, what lies between the outermost anchors or other words of it that are less than its length apart."""
        n, last = len(self.words), len(words)
        for p in hits:
            for q in self.places[words[p]]:
                yield max(0, p - q - self.room), min(last, p - q + n + self.room)
        end = -1
        for p in hits:
            if p < end:
                continue
            first, end = p, p + 1
            for step in (-1, 1):  # outward from the anchor, over gaps of less than the template's length
                at, gap = p, 0
                while 0 <= at + step < last and gap <= n:
                    at += step
                    gap = 0 if upto[at + 1] > upto[at] else gap + 1
                    if not gap:
                        first, end = min(first, at), max(end, at + 1)
                    if end - first > LONGEST * n:
                        break
            yield first, end


@lru_cache(maxsize=8)
def _prepared(templates: tuple[tuple[str, str, str], ...], coverage: float) -> tuple[re.Pattern, list[_Template]]:
    made = [_Template(*t, coverage) for t in templates]
    anchors = sorted({w for t in made for w in t.places}, key=lambda w: (-len(w), w))
    return re.compile(r"(?i)(?<!\w)(?:" + "|".join(map(re.escape, anchors)) + r")(?!\w)"), made


def scan(text: str | None, templates: dict[str, tuple[str, str]] = TEMPLATES, coverage: float = COVERAGE) -> list[tuple[str, int, int, int, int, float]]:
    """License, first word, end word, first character, end character and coverage of each stretch that matches, in order."""
    find, made = _prepared(tuple((n, c, t) for n, (c, t) in templates.items()), coverage)
    if not text or not find.search(text):
        return []
    spots = list(WORD.finditer(text))
    words = [w[0].lower() for w in spots]
    where: dict[str, list[int]] = {}
    for p, w in enumerate(words):
        where.setdefault(w, []).append(p)
    hits = []
    for t in made:
        anchors = sorted(p for w in t.places for p in where.get(w, ()))
        if not anchors or sum(min(len(where.get(w, ())), k) for w, k in Counter(t.words).items()) < t.need:
            continue
        upto = [0, *accumulate(w in t.set for w in words)]
        seen = set()
        for first, end in t.stretches(words, anchors, upto):
            if (first, end) in seen or upto[end] - upto[first] < t.need:
                continue
            seen.add((first, end))
            got = align(words[first:end], t.words)
            if len(got) >= t.need and (t.cue is None or any(t.words[q] == t.cue for _, q in got)):
                hits.append((len(got) / len(t.words), len(got), t.name, first + got[0][0], first + got[-1][0] + 1))
    hits.sort(key=lambda h: (-h[1], h[4] - h[3], -h[0], h[2], h[3]))
    kept: list[tuple[float, int, str, int, int]] = []
    for h in hits:
        if all(h[4] <= k[3] or h[3] >= k[4] for k in kept):
            kept.append(h)
    return [(h[2], h[3], h[4], spots[h[3]].start(), spots[h[4] - 1].end(), round(h[0], 6)) for h in sorted(kept, key=lambda h: h[3])]


def scan_documents(docs: DataFrame, templates: dict[str, tuple[str, str]] = TEMPLATES, coverage: float = COVERAGE, id_col: str = "doc_id", text_col: str = "text") -> DataFrame:
    """The best license of each document (null: none) and all stretches found."""
    small_batches(docs.sparkSession)
    fields = ["license", "first_word", "end_word", "first_char", "end_char", "coverage"]
    span = pa.list_(pa.struct([(f, pa.string() if f == "license" else pa.float64() if f == "coverage" else pa.int64()) for f in fields]))

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in batches:
            found = [scan(t, templates, coverage) for t in batch.column("text").to_pylist()]
            best = [max(f, key=lambda h: (h[5], h[2] - h[1]), default=None) for f in found]
            yield pa.RecordBatch.from_arrays(
                [
                    batch.column("doc_id"),
                    pa.array([b and b[0] for b in best], pa.string()),
                    pa.array([b[5] if b else 0.0 for b in best], pa.float64()),
                    pa.array([len(f) for f in found], pa.int64()),
                    pa.array([[dict(zip(fields, h)) for h in f] for f in found], span),
                ],
                names=["doc_id", "license", "coverage", "n_found", "spans"],
            )

    return id_text(docs, id_col, text_col).mapInArrow(run, SCHEMA)
