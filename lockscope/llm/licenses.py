"""License scan: winnowed fingerprints of templates pick candidates, banded alignment measures them.

Templates are word sequences. Hashes of `gram` successive words are winnowed on both sides: of every `window` successive
grams the least is a fingerprint, so any `gram + window - 1` equal words in a row share one. An inverted index from the
fingerprints of templates to their places, small and of checked size, goes to all tasks. A shared fingerprint proposes a
template and a diagonal; a local alignment in a band around it gives matched words and the span in the document.
"""

from __future__ import annotations

import hashlib
from collections.abc import Iterator, Sequence
from typing import NamedTuple

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F
from pyspark.sql.pandas.types import to_arrow_type

from lockscope.llm import exchange as X
from lockscope.llm.textbytes import ALNUM, RangeHash, Words, chunks, leftmost_minimum, mix

GRAM = 3
WINDOW = 3
BAND = 6
COVERAGE = 0.8
#: Words of all templates that may go to every task.
MOST_TEMPLATE_WORDS = 2_000_000

_MIT = """Permission is hereby granted, free of charge, to any person obtaining a copy of this software and associated documentation files (the "Software"), to deal in the Software without restriction, including without limitation the rights to use, copy, modify, merge, publish, distribute, sublicense, and/or sell copies of the Software, and to permit persons to whom the Software is furnished to do so, subject to the following conditions:
The above copyright notice and this permission notice shall be included in all copies or substantial portions of the Software.
THE SOFTWARE IS PROVIDED "AS IS", WITHOUT WARRANTY OF ANY KIND, EXPRESS OR IMPLIED, INCLUDING BUT NOT LIMITED TO THE WARRANTIES OF MERCHANTABILITY, FITNESS FOR A PARTICULAR PURPOSE AND NONINFRINGEMENT. IN NO EVENT SHALL THE AUTHORS OR COPYRIGHT HOLDERS BE LIABLE FOR ANY CLAIM, DAMAGES OR OTHER LIABILITY, WHETHER IN AN ACTION OF CONTRACT, TORT OR OTHERWISE, ARISING FROM, OUT OF OR IN CONNECTION WITH THE SOFTWARE OR THE USE OR OTHER DEALINGS IN THE SOFTWARE."""
_BSD = """Redistribution and use in source and binary forms, with or without modification, are permitted provided that the following conditions are met:
1. Redistributions of source code must retain the above copyright notice, this list of conditions and the following disclaimer.
2. Redistributions in binary form must reproduce the above copyright notice, this list of conditions and the following disclaimer in the documentation and/or other materials provided with the distribution.
{}THIS SOFTWARE IS PROVIDED BY THE COPYRIGHT HOLDERS AND CONTRIBUTORS "AS IS" AND ANY EXPRESS OR IMPLIED WARRANTIES, INCLUDING, BUT NOT LIMITED TO, THE IMPLIED WARRANTIES OF MERCHANTABILITY AND FITNESS FOR A PARTICULAR PURPOSE ARE DISCLAIMED. IN NO EVENT SHALL THE COPYRIGHT HOLDER OR CONTRIBUTORS BE LIABLE FOR ANY DIRECT, INDIRECT, INCIDENTAL, SPECIAL, EXEMPLARY, OR CONSEQUENTIAL DAMAGES (INCLUDING, BUT NOT LIMITED TO, PROCUREMENT OF SUBSTITUTE GOODS OR SERVICES; LOSS OF USE, DATA, OR PROFITS; OR BUSINESS INTERRUPTION) HOWEVER CAUSED AND ON ANY THEORY OF LIABILITY, WHETHER IN CONTRACT, STRICT LIABILITY, OR TORT (INCLUDING NEGLIGENCE OR OTHERWISE) ARISING IN ANY WAY OUT OF THE USE OF THIS SOFTWARE, EVEN IF ADVISED OF THE POSSIBILITY OF SUCH DAMAGE."""
_BSD_3 = "3. Neither the name of the copyright holder nor the names of its contributors may be used to endorse or promote products derived from this software without specific prior written permission.\n"

# Notices as their licenses or common usage give them.
NOTICES = {
    "Apache-2.0": ("Licensed under the Apache License, Version 2.0.", 'Licensed under the Apache License, Version 2.0 (the "License"); you may not use this file except in compliance with the License. You may obtain a copy of the License at'),
    "MIT": ("Released under the MIT License.", "Permission is hereby granted, free of charge, to any person obtaining a copy of this software and associated documentation files (the \"Software\"), to deal in the Software without restriction", _MIT),
    "GPL-3.0": ("This work is licensed under the GNU General Public License, version 3.", "This program is free software: you can redistribute it and/or modify it under the terms of the GNU General Public License as published by the Free Software Foundation, either version 3 of the License"),
    "CC-BY-NC-4.0": ("Licensed under CC BY-NC 4.0.", "This work is licensed under a Creative Commons Attribution-NonCommercial 4.0 International License"),
    "BSD": ("Redistribution and use in source and binary forms, with or without modification, are permitted provided that the following conditions are met", _BSD.format(""), _BSD.format(_BSD_3)),
    "MPL-2.0": ("This Source Code Form is subject to the terms of the Mozilla Public License, v. 2.0.",),
}


class Match(NamedTuple):
    license: str
    start: int  # first word matched in the document
    end: int
    matched: int  # words of the template
    size: int


class Templates:
    """Word hashes of all templates and the inverted index of their fingerprints."""

    def __init__(self, notices: dict[str, Sequence[str]], gram: int = GRAM, window: int = WINDOW):
        self.gram, self.window = gram, window
        self.names, self.words, index = [], [], []
        for name, texts in sorted(notices.items()):
            for text in texts:
                for _, data, offsets in chunks(pa.record_batch([pa.array([text])], names=["text"]), "text"):
                    h = Words(data, offsets, ALNUM, lower=True).hash
                    prints, at = fingerprints(h, np.zeros(len(h), dtype=np.int64), gram, window)
                    index += [(int(p), len(self.names), int(a)) for p, a in zip(prints, at, strict=True)]
                    self.names.append(name)
                    self.words.append(h)
        if sum(map(len, self.words)) > MOST_TEMPLATE_WORDS:
            raise ValueError(f"templates of more than {MOST_TEMPLATE_WORDS} words: scan with a part of them at a time")
        index.sort()
        self.prints = np.array([x[0] for x in index], dtype=np.uint64)
        self.places = [(t, a) for _, t, a in index]


def fingerprints(words: np.ndarray, row: np.ndarray, gram: int, window: int) -> tuple[np.ndarray, np.ndarray]:
    """Winnowed gram hashes and their places. A row with fewer than window grams gives the least of those it has."""
    n = len(words) - gram + 1
    if n <= 0:
        return np.zeros(0, dtype=np.uint64), np.zeros(0, dtype=np.int64)
    h = mix(RangeHash(words).fixed(gram))
    inside = row[:n] == row[gram - 1 :]
    far = np.iinfo(np.uint64).max
    value = np.where(inside, h, far)
    padded = np.concatenate([np.full(window - 1, far, dtype=np.uint64), value, np.full(window - 1, far, dtype=np.uint64)])
    at = np.unique(leftmost_minimum(padded, window)) - (window - 1)
    at = at[(at >= 0) & (at < n)]
    at = at[inside[at]]
    return h[at], at


def align(doc: Sequence[int | None], template: Sequence[int], diagonal: int, band: int) -> tuple[int, int, int, int]:
    """Best local alignment with places in the document near template place + diagonal: (score, start, end, matched words).

    Two for a match, minus one for a mismatch or gap. Of equal scores, the first by template place, then document place.
    """
    best = (0, 0, 0, 0)
    nothing = (0, 0, 0)
    before: dict[int, tuple[int, int, int]] = {}
    for i, word in enumerate(template):
        now: dict[int, tuple[int, int, int]] = {}
        for j in range(max(0, i + diagonal - band), min(len(doc), i + diagonal + band + 1)):
            same = doc[j] == word
            score, start, matched = before.get(j - 1, nothing)
            if not score:
                start, matched = j, 0
            cell = (score + 2, start, matched + 1) if same else (score - 1, start, matched)
            for score, start, matched in (before.get(j, nothing), now.get(j - 1, nothing)):
                if score - 1 > cell[0]:
                    cell = (score - 1, start, matched)
            if cell[0] > 0:
                now[j] = cell
                if cell[0] > best[0]:
                    best = (cell[0], cell[1], j + 1, cell[2])
        before = now
    return best


def scan_words(words: np.ndarray, hits: list[tuple[int, int]], templates: Templates, coverage: float, band: int) -> list[Match]:
    """Matches of one document from its (template, diagonal) hits: best covered first, none overlapping."""
    found, tried = [], set()
    for t, diagonal in sorted(set(hits)):
        if any((t, d) in tried for d in range(diagonal - band // 2, diagonal + band // 2 + 1)):
            continue
        tried.add((t, diagonal))
        template = templates.words[t]
        lo, hi = max(0, diagonal - band), min(len(words), diagonal + len(template) + band)
        near, free = words[lo:hi], np.ones(hi - lo, dtype=bool)
        while True:
            # what was found is masked, so that further notices within the band come to light
            score, start, end, matched = align([w if f else None for w, f in zip(near.tolist(), free.tolist(), strict=True)], template.tolist(), diagonal - lo, band)
            if not score or matched < coverage * len(template):
                break
            found.append((-matched, -matched / len(template), start + lo, end + lo, templates.names[t], matched, len(template)))
            free[start:end] = False
    out: list[Match] = []
    for _, _, start, end, name, matched, size in sorted(found):
        if not any(start < m.end and m.start < end for m in out):
            out.append(Match(name, start, end, matched, size))
    return sorted(out, key=lambda m: (m.start, m.license))


def scan(docs: DataFrame, notices: dict[str, Sequence[str]] | None = None, coverage: float = COVERAGE, band: int = BAND, id_col: str = "doc_id", text_col: str = "text") -> DataFrame:
    """A row for each input row: the id, n_words, n_matches, licenses (names, sorted, comma-joined), spans, spans_sha256.

    spans: name:first word:end word:matched/template words, by place, comma-joined. Words are runs of letters, digits
    and non-ASCII characters after lower-casing A-Z. Null and wordless texts have none. Templates of fewer than GRAM
    words can't be found. Nothing is shuffled; repeated rows and ids are rows like any other. Other columns are left out.
    """
    kind = docs.schema[id_col].dataType
    shared = docs.sparkSession.sparkContext.broadcast(Templates(notices if notices is not None else NOTICES))

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        templates = shared.value
        for b in batches:
            for part, data, offsets in chunks(b, "text"):
                words = Words(data, offsets, ALNUM, lower=True)
                prints, at = fingerprints(words.hash, words.row, templates.gram, templates.window)
                hits: dict[int, list[tuple[int, int]]] = {}
                lo, hi = np.searchsorted(templates.prints, prints), np.searchsorted(templates.prints, prints, side="right")
                for k in np.flatnonzero(hi > lo).tolist():
                    r = int(words.row[at[k]])
                    for t, a in templates.places[lo[k] : hi[k]]:
                        hits.setdefault(r, []).append((t, int(at[k]) - int(words.row_first[r]) - a))
                found = [scan_words(words.hash[words.row_first[r] : words.row_first[r + 1]], hits[r], templates, coverage, band) if r in hits else [] for r in range(len(offsets) - 1)]
                spans = [",".join(f"{m.license}:{m.start}:{m.end}:{m.matched}/{m.size}" for m in x) for x in found]
                yield pa.record_batch(
                    [
                        b.column("id")[part].cast(to_arrow_type(kind)), pa.array(words.counts, type=pa.int64()), pa.array([len(x) for x in found], type=pa.int64()),
                        pa.array([",".join(sorted({m.license for m in x})) for x in found], type=pa.string()), pa.array(spans, type=pa.string()),
                        pa.array([hashlib.sha256(s.encode()).hexdigest() for s in spans], type=pa.string()),
                    ],
                    names=[id_col, "n_words", "n_matches", "licenses", "spans", "spans_sha256"],
                )

    rows = docs.select(F.col(id_col).alias("id"), F.col(text_col).cast("string").alias("text"))
    return X.mapped(rows, run, f"`{id_col}` {kind.simpleString()}, n_words long, n_matches long, licenses string, spans string, spans_sha256 string")
