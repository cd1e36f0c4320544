"""License scan: winnowed template fingerprints, an inverted index, banded alignment.

A template's runs of ``gram`` words are winnowed (of any ``winnow`` neighbours the smallest
hash stays) into an inverted index hash -> (template, place). A document's run hashes
that are in the index pick candidate places; hits on diagonals up to ``band`` apart are one
place, and a template shorter than a run is one run itself. There a banded local alignment of words (match +2, else -1, at most ``band`` off the diagonal)
reports how much of the template is matched, in order, and where it stands.

The templates are a fixed list or a caller's; every ``MAX_TEMPLATES`` bytes of them are one
scan of the documents. They go to every executor and documents do not move.

Special inputs: null, empty and wordless texts match nothing; repeated rows give repeated
results; of overlapping places of one template the better (then first) is reported; an
empty table gives no rows; other columns are ignored. Spans are word numbers.
"""

from __future__ import annotations

from collections import defaultdict
from collections.abc import Iterator

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from hdvec.llm.common import blocks, gram_hashes, joined, words
from hdvec.llm.decontaminate import normal

# Notices as commonly published.
TEMPLATES = {
    "gpl-3": "This work is licensed under the GNU General Public License, version 3.",
    "cc-by-nc-4": "Licensed under CC BY-NC 4.0.",
    "mit-line": "Released under the MIT License.",
    "apache-2-line": "Licensed under the Apache License, Version 2.0.",
    "mit": "Permission is hereby granted, free of charge, to any person obtaining a copy of this software and associated documentation files (the \"Software\"), to deal in the Software without restriction, including without limitation the rights to use, copy, modify, merge, publish, distribute, sublicense, and/or sell copies of the Software, and to permit persons to whom the Software is furnished to do so, subject to the following conditions:",
    "apache-2": "Licensed under the Apache License, Version 2.0 (the \"License\"); you may not use this file except in compliance with the License. You may obtain a copy of the License at http://www.apache.org/licenses/LICENSE-2.0 Unless required by applicable law or agreed to in writing, software distributed under the License is distributed on an \"AS IS\" BASIS, WITHOUT WARRANTIES OR CONDITIONS OF ANY KIND, either express or implied.",
    "bsd": "Redistribution and use in source and binary forms, with or without modification, are permitted provided that the following conditions are met:",
    "isc": "Permission to use, copy, modify, and/or distribute this software for any purpose with or without fee is hereby granted, provided that the above copyright notice and this permission notice appear in all copies.",
    "isc-full": "Permission to use, copy, modify, and/or distribute this software for any purpose with or without fee is hereby granted, provided that the above copyright notice and this permission notice appear in all copies. THE SOFTWARE IS PROVIDED \"AS IS\" AND THE AUTHOR DISCLAIMS ALL WARRANTIES WITH REGARD TO THIS SOFTWARE INCLUDING ALL IMPLIED WARRANTIES OF MERCHANTABILITY AND FITNESS. IN NO EVENT SHALL THE AUTHOR BE LIABLE FOR ANY SPECIAL, DIRECT, INDIRECT, OR CONSEQUENTIAL DAMAGES OR ANY DAMAGES WHATSOEVER RESULTING FROM LOSS OF USE, DATA OR PROFITS, WHETHER IN AN ACTION OF CONTRACT, NEGLIGENCE OR OTHER TORTIOUS ACTION, ARISING OUT OF OR IN CONNECTION WITH THE USE OR PERFORMANCE OF THIS SOFTWARE.",
    "mit-full": "Permission is hereby granted, free of charge, to any person obtaining a copy of this software and associated documentation files (the \"Software\"), to deal in the Software without restriction, including without limitation the rights to use, copy, modify, merge, publish, distribute, sublicense, and/or sell copies of the Software, and to permit persons to whom the Software is furnished to do so, subject to the following conditions: The above copyright notice and this permission notice shall be included in all copies or substantial portions of the Software. THE SOFTWARE IS PROVIDED \"AS IS\", WITHOUT WARRANTY OF ANY KIND, EXPRESS OR IMPLIED, INCLUDING BUT NOT LIMITED TO THE WARRANTIES OF MERCHANTABILITY, FITNESS FOR A PARTICULAR PURPOSE AND NONINFRINGEMENT. IN NO EVENT SHALL THE AUTHORS OR COPYRIGHT HOLDERS BE LIABLE FOR ANY CLAIM, DAMAGES OR OTHER LIABILITY, WHETHER IN AN ACTION OF CONTRACT, TORT OR OTHERWISE, ARISING FROM, OUT OF OR IN CONNECTION WITH THE SOFTWARE OR THE USE OR OTHER DEALINGS IN THE SOFTWARE.",
    "bsd-2-full": "Redistribution and use in source and binary forms, with or without modification, are permitted provided that the following conditions are met: 1. Redistributions of source code must retain the above copyright notice, this list of conditions and the following disclaimer. 2. Redistributions in binary form must reproduce the above copyright notice, this list of conditions and the following disclaimer in the documentation and/or other materials provided with the distribution. THIS SOFTWARE IS PROVIDED BY THE COPYRIGHT HOLDERS AND CONTRIBUTORS \"AS IS\" AND ANY EXPRESS OR IMPLIED WARRANTIES, INCLUDING, BUT NOT LIMITED TO, THE IMPLIED WARRANTIES OF MERCHANTABILITY AND FITNESS FOR A PARTICULAR PURPOSE ARE DISCLAIMED. IN NO EVENT SHALL THE COPYRIGHT HOLDER OR CONTRIBUTORS BE LIABLE FOR ANY DIRECT, INDIRECT, INCIDENTAL, SPECIAL, EXEMPLARY, OR CONSEQUENTIAL DAMAGES (INCLUDING, BUT NOT LIMITED TO, PROCUREMENT OF SUBSTITUTE GOODS OR SERVICES; LOSS OF USE, DATA, OR PROFITS; OR BUSINESS INTERRUPTION) HOWEVER CAUSED AND ON ANY THEORY OF LIABILITY, WHETHER IN CONTRACT, STRICT LIABILITY, OR TORT (INCLUDING NEGLIGENCE OR OTHERWISE) ARISING IN ANY WAY OUT OF THE USE OF THIS SOFTWARE, EVEN IF ADVISED OF THE POSSIBILITY OF SUCH DAMAGE.",
    "cc-by-sa-4": "This work is licensed under a Creative Commons Attribution-ShareAlike 4.0 International License.",
}
GRAM, WINNOW, BAND, COVERAGE, MAX_TEMPLATES = 3, 2, 8, 0.8, 16 << 20


def winnow(g: np.ndarray, w: int) -> list[int]:
    """Places of the smallest (rightmost of equals) hash of every ``w`` neighbours."""
    if not len(g):
        return []
    w = min(w, len(g))
    return sorted({i + w - 1 - int(np.argmin(g[i : i + w][::-1])) for i in range(len(g) - w + 1)})


def align(doc: np.ndarray, item: np.ndarray, diagonal: int, band: int) -> tuple[int, int, int]:
    """(matched words, first, end) of the best banded local alignment around document place = item place + diagonal."""
    best, width = (0, 0, 0, 0), 2 * band + 1
    score = [(0, 0, 0, 0)] * (width + 2)  # score, matched, first, end: first is -1 before a match
    for i, x in enumerate(item):
        new = [(0, 0, 0, 0)] * (width + 2)
        for k in range(1, width + 1):
            d = i + diagonal + k - 1 - band
            if not 0 <= d < len(doc):
                continue
            s, m, a, e = score[k]
            if doc[d] == x:
                here = (s + 2, m + 1, a if m else d, d + 1)
            else:
                here = max(((s - 1, m, a, e), (new[k - 1][0] - 1, *new[k - 1][1:]), (score[k + 1][0] - 1, *score[k + 1][1:])), key=lambda t: t[0])
            new[k] = here if here[0] > 0 else (0, 0, 0, 0)
            if new[k][0] > best[0]:
                best = new[k]
        score = new
    return best[1], best[2], best[3]


def nearby(diagonals: list[int], band: int) -> Iterator[tuple[int, int]]:
    """(middle, band) of each group of diagonals at most ``band`` apart; the band reaches as far as those of its members."""
    group: list[int] = []
    for d in [*diagonals, None]:
        if group and (d is None or d - group[0] > band):
            middle = (group[0] + group[-1]) // 2
            yield middle, band + group[-1] - middle
            group = []
        if d is not None:
            group.append(d)


class Index:
    def __init__(self, templates: dict[str, str], gram: int, winnow_size: int):
        self.names, self.words, self.sizes = [], [], set()
        self.postings: dict[int, list[tuple[int, int]]] = defaultdict(list)
        for name, text in templates.items():
            h = words(normal(text))[0]
            size = min(gram, max(1, len(h)))
            self.sizes.add(size)  # a shorter template is one run
            g = gram_hashes(h, size)
            for p in winnow(g, winnow_size):
                self.postings[int(g[p])].append((len(self.names), p))
            self.names.append(name)
            self.words.append(h)
        self.keys = np.array(sorted(self.postings), np.uint64)

    def hits(self, g: np.ndarray) -> np.ndarray:
        """Places of a block's run hashes that are in the index."""
        if not len(self.keys) or not len(g):
            return np.empty(0, np.int64)
        at = np.minimum(np.searchsorted(self.keys, g), len(self.keys) - 1)
        return np.flatnonzero(self.keys[at] == g)

    def match(self, h: np.ndarray, places: list[tuple[int, int]], band: int, coverage: float) -> list[tuple]:
        """(name, coverage, first word, end) found in one document."""
        diagonals = defaultdict(set)
        for p, g in places:
            for t, q in self.postings[g]:
                diagonals[t].add(p - q)
        out = []
        for t, ds in diagonals.items():
            item, found = self.words[t], set()
            for d, wide in nearby(sorted(ds), band):
                todo = [(max(0, d - wide), min(len(h), d + len(item) + wide + 1))]
                while todo:
                    lo, hi = todo.pop()
                    n, a, e = align(h[lo:hi], item, d - lo, wide) if hi - lo >= coverage * len(item) else (0, 0, 0)
                    if n and n >= coverage * len(item):  # what stands beside a place may hold another
                        found.add((n, lo + a, lo + e))
                        todo += [(lo, lo + a), (lo + e, hi)]
            used: list[tuple[int, int]] = []
            for n, a, e in sorted(found, key=lambda x: (-x[0], x[1])):
                if all(e <= b or a >= c for b, c in used):
                    used.append((a, e))
                    out.append((self.names[t], n / len(self.words[t]), a, e))
        return sorted(out, key=lambda x: (x[2], x[0]))


DDL = "doc_id long, license string, coverage double, first_word int, end_word int"


def _scan(batches, shared, gram: int, winnow_size: int, band: int, coverage: float) -> Iterator[pa.RecordBatch]:
    index = Index(shared.value, gram, winnow_size)
    for _, ids, texts in blocks(batches):
        buf, at = joined([normal(t) for t in texts])
        h, start, _ = words(buf)
        cut = np.searchsorted(start, at)
        places, rows = defaultdict(list), []
        for size in index.sizes:
            g = gram_hashes(h, size)
            for p in index.hits(g).tolist():
                doc = int(np.searchsorted(cut, p, "right")) - 1
                if p + size <= cut[doc + 1]:
                    places[doc].append((p - int(cut[doc]), int(g[p])))
        for doc, found in places.items():
            rows += [(ids[doc], *m) for m in index.match(h[cut[doc] : cut[doc + 1]], found, band, coverage)]
        cols = list(zip(*rows)) or [()] * 5
        yield pa.RecordBatch.from_arrays([pa.array(c, t) for c, t in zip(cols, (pa.int64(), pa.string(), pa.float64(), pa.int32(), pa.int32()))], ["doc_id", "license", "coverage", "first_word", "end_word"])


def license_scan(docs: DataFrame, templates: dict[str, str] | None = None, id_col: str = "doc_id", text_col: str = "text", gram: int = GRAM, winnow_size: int = WINNOW, band: int = BAND, coverage: float = COVERAGE) -> DataFrame:
    """doc_id, license, coverage, first_word, end_word of every template found."""
    parts, size = [{}], 0
    for name, text in (TEMPLATES if templates is None else templates).items():
        if parts[-1] and size + len(text) > MAX_TEMPLATES:
            parts, size = [*parts, {}], 0
        parts[-1][name] = text
        size += len(text)
    docs, out = docs.select(F.col(id_col).cast("long"), F.col(text_col).cast("binary")), None
    for part in parts:
        shared = docs.sparkSession.sparkContext.broadcast(part)
        found = docs.mapInArrow(_scanner(shared, gram, winnow_size, band, coverage), DDL)
        out = found if out is None else out.unionByName(found)
    return out


def _scanner(shared, *how):
    return lambda batches: _scan(batches, shared, *how)
