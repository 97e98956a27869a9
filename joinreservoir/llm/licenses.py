"""License scan: winnowed fingerprints of templates find candidates, banded alignment confirms and measures them.

Words are lower-cased and stripped of all but letters, digits and non-ASCII bytes. Every run of `gram` words is
hashed and of each `window` neighbouring hashes the smallest is kept, so a text that shares gram + window - 1
consecutive words with a template shares a kept hash. Both are chosen for each template so that a text that has all
of it but the words that LEAST_COVERAGE allows to be replaced or left out, wherever they are, shares a kept hash.
Words put in between break runs too: with them a match is certain as long as that many consecutive words are left.
The templates' kept hashes form an inverted index (hash to
template and place). Hits whose diagonals are close are one candidate region, and an alignment in a band around
its diagonals gives the matched words, their part of the template (coverage) and the span in the text. A match must
have all words that identify the license, which the templates put in braces, and must not hold another license's
(BARRED), however much of the template it covers. What is left
of the region on either side is aligned again, until too few of the template's words are left. A local alignment
drifts by less than two templates, so a long region is taken in overlapping parts of four.

Null and empty texts match nothing; texts without a match give no row. Rows that repeat are scanned each; other
columns are ignored. Of overlapping matches in a text the one of higher coverage stays, then that
of more words, then the earlier template.
"""

from __future__ import annotations

import re
from bisect import bisect
from functools import lru_cache

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from .common import Words, portions, ship, shingles, slices

#: The longest runs of words that are hashed, and the most neighbours of which one is kept.
GRAM, WINDOW, BAND = 3, 2, 6
LEAST_COVERAGE = 0.8

#: Notices by which works name their licenses, openings of public license texts, and whole short licenses.
#: Words in braces identify the license: a match must have them all.
TEMPLATES = {
    "MIT-notice": "Released under the {MIT} License.",
    "MIT-licensed": "This project is licensed under the {MIT} License.",
    "MIT-grant": "Permission is hereby granted, free of charge, to any person obtaining a copy of this software and associated documentation files (the \"Software\"), to deal in the Software without restriction",
    "BSD-notice": "Released under the {BSD} License.",
    "ISC-licensed": "This project is licensed under the {ISC} License.",
    "Apache-1.1-notice": "Licensed under the {Apache} License, Version {1.1}.",
    "Apache-2.0-notice": "Licensed under the {Apache} License, Version {2.0}.",
    "Apache-2.0-header": "Licensed under the {Apache} License, Version {2.0} (the \"License\"); you may not use this file except in compliance with the License.",
    "GPL-2.0-notice": "This work is licensed under the {GNU} {General} Public License, version {2}.",
    "GPL-3.0-notice": "This work is licensed under the {GNU} {General} Public License, version {3}.",
    "GPL-header": "This program is free software: you can redistribute it and/or modify it under the terms of the {GNU} {General} Public License as published by the Free Software Foundation",
    "LGPL-header": "This library is free software: you can redistribute it and/or modify it under the terms of the {GNU} {Lesser} General Public License as published by the Free Software Foundation",
    "AGPL-header": "This program is free software: you can redistribute it and/or modify it under the terms of the {GNU} {Affero} General Public License as published by the Free Software Foundation",
    "LGPL-notice": "Licensed under the {GNU} {Lesser} General Public License.",
    "AGPL-notice": "Licensed under the {GNU} {Affero} General Public License.",
    "MPL-2.0-header": "This Source Code Form is subject to the terms of the {Mozilla} Public License, v. {2.0}.",
    "BSD-grant": "Redistribution and use in source and binary forms, with or without modification, are permitted provided that the following conditions are met",
    "ISC-grant": "Permission to use, copy, modify, and/or distribute this software for any purpose with or without fee is hereby granted",
    "CC0-1.0-notice": "Licensed under {CC0} 1.0.",
    "CC-BY-4.0-notice": "Licensed under CC {BY} {4.0}.",
    "CC-BY-NC-4.0-notice": "Licensed under CC {BY-NC} {4.0}.",
    "CC-BY-SA-4.0-notice": "Licensed under CC {BY-SA} {4.0}.",
    "CC-BY-ND-4.0-notice": "Licensed under CC {BY-ND} {4.0}.",
    "CC-BY-NC-SA-4.0-notice": "Licensed under CC {BY-NC-SA} {4.0}.",
    "CC-BY-NC-ND-4.0-notice": "Licensed under CC {BY-NC-ND} {4.0}.",
    "CC-BY-3.0-work": "This work is licensed under a Creative Commons {Attribution} {3.0} Unported License.",
    "CC-BY-SA-3.0-work": "This work is licensed under a Creative Commons {Attribution-ShareAlike} {3.0} Unported License.",
    "CC-BY-NC-3.0-work": "This work is licensed under a Creative Commons {Attribution-NonCommercial} {3.0} Unported License.",
    "CC-BY-ND-3.0-work": "This work is licensed under a Creative Commons {Attribution-NoDerivs} {3.0} Unported License.",
    "Unlicense": "This is free and unencumbered software released into the public domain.",
    "MIT-text": "Permission is hereby granted, free of charge, to any person obtaining a copy of this software and associated documentation files (the \"Software\"), to deal in the Software without restriction, including without limitation the rights to use, copy, modify, merge, publish, distribute, sublicense, and/or sell copies of the Software, and to permit persons to whom the Software is furnished to do so, subject to the following conditions: The above copyright notice and this permission notice shall be included in all copies or substantial portions of the Software. THE SOFTWARE IS PROVIDED \"AS IS\", WITHOUT WARRANTY OF ANY KIND, EXPRESS OR IMPLIED, INCLUDING BUT NOT LIMITED TO THE WARRANTIES OF MERCHANTABILITY, FITNESS FOR A PARTICULAR PURPOSE AND NONINFRINGEMENT. IN NO EVENT SHALL THE AUTHORS OR COPYRIGHT HOLDERS BE LIABLE FOR ANY CLAIM, DAMAGES OR OTHER LIABILITY, WHETHER IN AN ACTION OF CONTRACT, TORT OR OTHERWISE, ARISING FROM, OUT OF OR IN CONNECTION WITH THE SOFTWARE OR THE USE OR OTHER DEALINGS IN THE SOFTWARE.",
    "ISC-text": "Permission to use, copy, modify, and/or distribute this software for any purpose with or without fee is hereby granted, provided that the above copyright notice and this permission notice appear in all copies. THE SOFTWARE IS PROVIDED \"AS IS\" AND THE AUTHOR DISCLAIMS ALL WARRANTIES WITH REGARD TO THIS SOFTWARE INCLUDING ALL IMPLIED WARRANTIES OF MERCHANTABILITY AND FITNESS. IN NO EVENT SHALL THE AUTHOR BE LIABLE FOR ANY SPECIAL, DIRECT, INDIRECT, OR CONSEQUENTIAL DAMAGES OR ANY DAMAGES WHATSOEVER RESULTING FROM LOSS OF USE, DATA OR PROFITS, WHETHER IN AN ACTION OF CONTRACT, NEGLIGENCE OR OTHER TORTIOUS ACTION, ARISING OUT OF OR IN CONNECTION WITH THE USE OR PERFORMANCE OF THIS SOFTWARE.",
    "BSD-2-text": "Redistribution and use in source and binary forms, with or without modification, are permitted provided that the following conditions are met: 1. Redistributions of source code must retain the above copyright notice, this list of conditions and the following disclaimer. 2. Redistributions in binary form must reproduce the above copyright notice, this list of conditions and the following disclaimer in the documentation and/or other materials provided with the distribution. THIS SOFTWARE IS PROVIDED BY THE COPYRIGHT HOLDERS AND CONTRIBUTORS \"AS IS\" AND ANY EXPRESS OR IMPLIED WARRANTIES, INCLUDING, BUT NOT LIMITED TO, THE IMPLIED WARRANTIES OF MERCHANTABILITY AND FITNESS FOR A PARTICULAR PURPOSE ARE DISCLAIMED. IN NO EVENT SHALL THE COPYRIGHT HOLDER OR CONTRIBUTORS BE LIABLE FOR ANY DIRECT, INDIRECT, INCIDENTAL, SPECIAL, EXEMPLARY, OR CONSEQUENTIAL DAMAGES (INCLUDING, BUT NOT LIMITED TO, PROCUREMENT OF SUBSTITUTE GOODS OR SERVICES; LOSS OF USE, DATA, OR PROFITS; OR BUSINESS INTERRUPTION) HOWEVER CAUSED AND ON ANY THEORY OF LIABILITY, WHETHER IN CONTRACT, STRICT LIABILITY, OR TORT (INCLUDING NEGLIGENCE OR OTHERWISE) ARISING IN ANY WAY OUT OF THE USE OF THIS SOFTWARE, EVEN IF ADVISED OF THE POSSIBILITY OF SUCH DAMAGE.",
    "BSD-3-clause": "{Neither} the name of the copyright holder nor the names of its contributors may be used to {endorse} or {promote} products derived from this software without specific prior written permission.",
    "Zlib-text": "This software is provided 'as-is', without any express or implied warranty. In no event will the authors be held liable for any damages arising from the use of this software. Permission is granted to anyone to use this software for any purpose, including commercial applications, and to alter it and redistribute it freely, subject to the following restrictions: 1. The origin of this software must not be misrepresented; you must not claim that you wrote the original software. If you use this software in a product, an acknowledgment in the product documentation would be appreciated but is not required. 2. Altered source versions must be plainly marked as such, and must not be misrepresented as being the original software. 3. This notice may not be removed or altered from any source distribution.",
}
#: Words that make another license of it if they stand inside a match without being the template's.
BARRED = frozenset("lesser affero noncommercial sharealike noderivs noderivatives nc sa nd".split())

KEEP = np.zeros(256, bool)
KEEP[ord("a") : ord("z") + 1] = KEEP[ord("0") : ord("9") + 1] = KEEP[128:] = True


def winnow(hashes: np.ndarray, window: int = WINDOW) -> np.ndarray:
    """Places of the smallest of each `window` neighbouring hashes (the last one of equals)."""
    n = len(hashes)
    if n <= window:
        return np.flatnonzero(hashes == hashes.min())[-1:] if n else np.zeros(0, np.int64)
    runs = np.lib.stride_tricks.sliding_window_view(hashes, window)
    return np.unique(np.arange(n - window + 1) + window - 1 - np.argmin(runs[:, ::-1], axis=1))


def scheme(n: int, least: float) -> tuple[int, int]:
    """Gram and window for a template of n words."""
    need = next((m for m in range(1, n + 1) if m >= least * n), n)
    run = -(-need // (n - need + 1))  # consecutive words left at the least, as n - need breaks leave one run more
    gram = max(1, min(GRAM, run))
    return gram, max(1, min(WINDOW, run - gram + 1))


class Index:
    """Templates by their kept hashes, for each gram and window in use."""

    def __init__(self, templates: tuple[tuple[str, str], ...], least: float = LEAST_COVERAGE):
        self.names = [n for n, _ in templates]
        w = Words([re.sub("[{}]", "", t) for _, t in templates], KEEP)
        self.words = [w.hash[w.first[i] : w.first[i + 1]] for i in range(len(templates))]
        #: Whether each word of a template identifies it; words that must not stand inside a match.
        self.marked = [np.array([v.startswith("{") for v in t.split() if Words([v], KEEP).hash.size], bool) for _, t in templates]
        barred = Words([" ".join(sorted(BARRED))], KEEP).hash
        self.barred = [np.setdiff1d(barred, words) for words in self.words]
        kept: dict[tuple[int, int], list[tuple[int, int, int]]] = {}
        for i, words in enumerate(self.words):
            gram, window = scheme(len(words), least)
            h = shingles(words, gram)
            kept.setdefault((gram, window), []).extend((int(h[p]), i, p) for p in winnow(h, window).tolist())
        #: gram and window: hashes in order, with the template and place of each
        self.kept = {}
        for k, rows in kept.items():
            rows.sort()
            self.kept[k] = np.array([r[0] for r in rows], np.uint64), np.array([r[1] for r in rows], np.int64), np.array([r[2] for r in rows], np.int64)


@lru_cache(maxsize=2)
def index_of(templates: tuple[tuple[str, str], ...], least: float = LEAST_COVERAGE) -> Index:
    return Index(templates, least)


def align(template: np.ndarray, words: np.ndarray, lo: int, hi: int, marked: np.ndarray | None = None) -> tuple[int, int, int, int]:
    """Matched words, first and end place in `words`, and matched words that are marked, of the best local alignment
    with lo <= place - template place <= hi.

    A match counts 2 (a marked word 3), a word left out on either side or replaced costs 1.
    """
    width = hi - lo + 1
    score = [0] * (width + 2)
    kept = [(0, 0, 0)] * (width + 2)  # matches, start, marked ones
    best = (0, 0, 0, 0, 0)
    marks = [False] * len(template) if marked is None else marked.tolist()
    for i, (t, mark) in enumerate(zip(template.tolist(), marks, strict=True)):
        new, new_kept = [0] * (width + 2), [(0, 0, 0)] * (width + 2)
        for d in range(width):
            j = i + lo + d
            if not 0 <= j < len(words):
                continue
            same = int(words[j]) == t
            diagonal, up, left = score[d + 1] + (2 + mark if same else -1), score[d + 2] - 1, new[d] - 1
            s = max(0, diagonal, up, left)
            if s == 0:
                continue
            if s == diagonal:
                m, start, k = kept[d + 1] if score[d + 1] > 0 else (0, j, 0)
                path = (m + same, start, k + (same and mark))
            else:
                path = kept[d + 2] if s == up else new_kept[d]
            new[d + 1], new_kept[d + 1] = s, path
            if (s, path[0]) > best[:2]:
                best = (s, path[0], path[1], j + 1, path[2])
        score, kept = new, new_kept
    return best[1:]


def spans_of(template: np.ndarray, words: np.ndarray, lo: int, hi: int, least: float, marked: np.ndarray | None = None, barred: np.ndarray | None = None) -> set[tuple[int, int, int]]:
    """Matched words, first and end place in `words` of the matches of a template with lo <= place - template place <= hi."""
    n, out = len(template), set()
    need = 0 if marked is None else int(marked.sum())
    known = np.isin(words[max(0, lo) : max(0, hi + n)], template)
    base, count = max(0, lo), np.concatenate(([0], np.cumsum(known)))
    for a in range(lo, max(lo + 1, hi - 2 * n - 2 * BAND + 1), 2 * n):
        b = min(hi, a + 4 * n + 2 * BAND)
        rest = [(max(0, a), min(len(words), b + n))]
        while rest:
            f, e = rest.pop()
            if e <= f or count[e - base] - count[f - base] < least * n:
                continue
            m, s, z, k = align(template, words[f:e], a - f, b - f, marked)
            if m:
                if m >= least * n and k == need and (barred is None or not np.isin(words[f + s : f + z], barred).any()):
                    out.add((m, f + s, f + z))
                rest += [(f, f + s), (f + z, e)]
    return out


def scan(texts: list[str | None], index: Index, least: float = LEAST_COVERAGE) -> list[tuple[int, int, float, int, int, int]]:
    """(text, template, coverage, matched words, first and end byte in the text) of each match."""
    out = []
    for lo, hi in slices([t or "" for t in texts]):
        w = Words([t or "" for t in texts[lo:hi]], KEEP)
        n = len(w.hash)
        if n == 0:
            continue
        hits: dict[tuple[int, int], list[int]] = {}
        for (gram, window), (keys, owner, place) in index.kept.items():
            # windows of the joined words: those over the end of a text are no template's, as its words differ, or fail to align
            h = shingles(w.hash, gram) if n >= gram else np.zeros(0, np.uint64)
            if window == 1:
                at = np.arange(len(h))
            else:
                # with a text's own first and last windows, which the joined windows may not keep
                short = [p for x in range(hi - lo) if (c := w.first[x + 1] - w.first[x]) >= gram for p in (w.first[x], w.first[x + 1] - gram, w.first[x + 1] - gram - 1) if w.first[x] <= p]
                at = np.union1d(winnow(h, window), np.array(short, np.int64)).astype(np.int64)
            left, right = np.searchsorted(keys, h[at], "left"), np.searchsorted(keys, h[at], "right")
            for k in np.flatnonzero(right > left).tolist():
                for e in range(left[k], right[k]):
                    hits.setdefault((int(w.doc[at[k]]), int(owner[e])), []).append(int(at[k] - place[e]))
        spans: dict[int, list[tuple[float, int, int, int, int]]] = {}
        for (doc, template), places in sorted(hits.items()):
            words = index.words[template]
            first, end = int(w.first[doc]), int(w.first[doc + 1])
            groups: list[list[int]] = []
            for diagonal in sorted(set(places)):
                if groups and diagonal - groups[-1][1] <= BAND:
                    groups[-1][1] = diagonal
                else:
                    groups.append([diagonal, diagonal])
            for a, b in groups:
                for m, s, e in spans_of(words, w.hash[first:end], a - first - BAND, b - first + BAND, least, index.marked[template], index.barred[template]):
                    spans.setdefault(doc, []).append((-m / len(words), -m, template, s, e))
        for doc, found in spans.items():
            base, first = int(w.base[doc]), int(w.first[doc])
            taken: list[tuple[int, int]] = []
            for c, m, template, s, e in sorted(set(found)):
                at = bisect(taken, (s, e))
                if (at == 0 or taken[at - 1][1] <= s) and (at == len(taken) or taken[at][0] >= e):
                    taken.insert(at, (s, e))
                    out.append((lo + doc, template, -c, -m, int(w.start[first + s]) - base, int(w.end[first + e - 1]) - base))
    return out


def scan_licenses(docs: DataFrame, templates: dict[str, str] | None = None, least: float = LEAST_COVERAGE) -> DataFrame:
    """doc_id, template, coverage, matched_words, start_byte, end_byte: a row for each match in docs (doc_id, text).

    templates: {name: text}; they travel with the code, so keep them to a few MB.
    """
    ship(docs.sparkSession)
    fixed = tuple((TEMPLATES if templates is None else templates).items())

    def find(batches):
        index = index_of(fixed, least)
        for b in portions(batches):
            m = scan(b.column("text").to_pylist(), index, least)
            yield pa.RecordBatch.from_arrays(
                [b.column("doc_id").take(pa.array([x[0] for x in m], pa.int64())), pa.array([index.names[x[1]] for x in m], pa.string()), pa.array([x[2] for x in m], pa.float64()), *(pa.array([x[i] for x in m], pa.int64()) for i in (3, 4, 5))],
                ["doc_id", "template", "coverage", "matched_words", "start_byte", "end_byte"],
            )

    kind = docs.schema["doc_id"].dataType.simpleString()
    return docs.select("doc_id", "text").mapInArrow(find, f"doc_id {kind}, template string, coverage double, matched_words long, start_byte long, end_byte long")
