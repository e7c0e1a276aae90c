"""Licence scan with a positional index of rare words.

Each template is indexed under its own words of highest inverse document frequency, by place, and every
word of a document is looked up; postings of one template at one relative place add up to a candidate, which
is then compared word by word and must hold the template's key phrases.  A template has so many words indexed
that one which matches well enough always becomes a candidate, whatever else the document holds.  Words are
looked up by their hashes, and compared as bytes wherever something is found.
"""

from __future__ import annotations

import math
from collections import defaultdict
from collections.abc import Iterator
from dataclasses import dataclass

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from gridweave.llm.common import map_batches
from gridweave.llm.decontaminate import normalised, words_of

# Phrases of the base labels.
BASE = {"cc by": "cc-by", "general public license": "gpl", "all rights reserved": "reserved"}

# Notices by which works name their licence, short licences as a whole, and the phrases that must stand in each.
_MIT = """Permission is hereby granted, free of charge, to any person obtaining a copy of this software and associated documentation files (the "Software"), to deal in the Software without restriction, including without limitation the rights to use, copy, modify, merge, publish, distribute, sublicense, and/or sell copies of the Software, and to permit persons to whom the Software is furnished to do so, subject to the following conditions:
The above copyright notice and this permission notice shall be included in all copies or substantial portions of the Software.
THE SOFTWARE IS PROVIDED "AS IS", WITHOUT WARRANTY OF ANY KIND, EXPRESS OR IMPLIED, INCLUDING BUT NOT LIMITED TO THE WARRANTIES OF MERCHANTABILITY, FITNESS FOR A PARTICULAR PURPOSE AND NONINFRINGEMENT. IN NO EVENT SHALL THE AUTHORS OR COPYRIGHT HOLDERS BE LIABLE FOR ANY CLAIM, DAMAGES OR OTHER LIABILITY, WHETHER IN AN ACTION OF CONTRACT, TORT OR OTHERWISE, ARISING FROM, OUT OF OR IN CONNECTION WITH THE SOFTWARE OR THE USE OR OTHER DEALINGS IN THE SOFTWARE."""
_ISC = """Permission to use, copy, modify, and/or distribute this software for any purpose with or without fee is hereby granted, provided that the above copyright notice and this permission notice appear in all copies.
THE SOFTWARE IS PROVIDED "AS IS" AND THE AUTHOR DISCLAIMS ALL WARRANTIES WITH REGARD TO THIS SOFTWARE INCLUDING ALL IMPLIED WARRANTIES OF MERCHANTABILITY AND FITNESS. IN NO EVENT SHALL THE AUTHOR BE LIABLE FOR ANY SPECIAL, DIRECT, INDIRECT, OR CONSEQUENTIAL DAMAGES OR ANY DAMAGES WHATSOEVER RESULTING FROM LOSS OF USE, DATA OR PROFITS, WHETHER IN AN ACTION OF CONTRACT, NEGLIGENCE OR OTHER TORTIOUS ACTION, ARISING OUT OF OR IN CONNECTION WITH THE USE OR PERFORMANCE OF THIS SOFTWARE."""
_BSD_HEAD = """Redistribution and use in source and binary forms, with or without modification, are permitted provided that the following conditions are met:
1. Redistributions of source code must retain the above copyright notice, this list of conditions and the following disclaimer.
2. Redistributions in binary form must reproduce the above copyright notice, this list of conditions and the following disclaimer in the documentation and/or other materials provided with the distribution.
"""
_BSD_THIRD = """3. Neither the name of the copyright holder nor the names of its contributors may be used to endorse or promote products derived from this software without specific prior written permission.
"""
_BSD_TAIL = """THIS SOFTWARE IS PROVIDED BY THE COPYRIGHT HOLDERS AND CONTRIBUTORS "AS IS" AND ANY EXPRESS OR IMPLIED WARRANTIES, INCLUDING, BUT NOT LIMITED TO, THE IMPLIED WARRANTIES OF MERCHANTABILITY AND FITNESS FOR A PARTICULAR PURPOSE ARE DISCLAIMED. IN NO EVENT SHALL THE COPYRIGHT HOLDER OR CONTRIBUTORS BE LIABLE FOR ANY DIRECT, INDIRECT, INCIDENTAL, SPECIAL, EXEMPLARY, OR CONSEQUENTIAL DAMAGES (INCLUDING, BUT NOT LIMITED TO, PROCUREMENT OF SUBSTITUTE GOODS OR SERVICES; LOSS OF USE, DATA, OR PROFITS; OR BUSINESS INTERRUPTION) HOWEVER CAUSED AND ON ANY THEORY OF LIABILITY, WHETHER IN CONTRACT, STRICT LIABILITY, OR TORT (INCLUDING NEGLIGENCE OR OTHERWISE) ARISING IN ANY WAY OUT OF THE USE OF THIS SOFTWARE, EVEN IF ADVISED OF THE POSSIBILITY OF SUCH DAMAGE."""
_ZLIB = """This software is provided 'as-is', without any express or implied warranty. In no event will the authors be held liable for any damages arising from the use of this software.
Permission is granted to anyone to use this software for any purpose, including commercial applications, and to alter it and redistribute it freely, subject to the following restrictions:
1. The origin of this software must not be misrepresented; you must not claim that you wrote the original software. If you use this software in a product, an acknowledgment in the product documentation would be appreciated but is not required.
2. Altered source versions must be plainly marked as such, and must not be misrepresented as being the original software.
3. This notice may not be removed or altered from any source distribution."""
_APACHE = """Licensed under the Apache License, Version 2.0 (the "License"); you may not use this file except in compliance with the License. You may obtain a copy of the License at
http://www.apache.org/licenses/LICENSE-2.0
Unless required by applicable law or agreed to in writing, software distributed under the License is distributed on an "AS IS" BASIS, WITHOUT WARRANTIES OR CONDITIONS OF ANY KIND, either express or implied. See the License for the specific language governing permissions and limitations under the License."""
TEMPLATES = [
    ("mit", _MIT, ["permission is hereby granted", "the software is provided as is"]),
    ("isc", _ISC, ["with or without fee is hereby granted", "the author disclaims all warranties"]),
    ("bsd-2-clause", _BSD_HEAD + _BSD_TAIL, ["redistribution and use in source and binary forms", "even if advised of the possibility of such damage"]),
    ("bsd-3-clause", _BSD_HEAD + _BSD_THIRD + _BSD_TAIL, ["redistribution and use in source and binary forms", "endorse or promote products derived from this software"]),
    ("zlib", _ZLIB, ["must not be misrepresented", "altered source versions must be plainly marked as such"]),
    ("apache-2.0", _APACHE, ["apache license", "limitations under the license"]),
    ("apache-2.0", "Licensed under the Apache License, Version 2.0", ["apache license", "version 2 0"]),
    ("apache-2.0", "you may not use this file except in compliance with the License. You may obtain a copy of the License at http://www.apache.org/licenses/LICENSE-2.0", ["except in compliance with the license", "apache org licenses"]),
    ("mit", "Released under the MIT License", ["mit license"]),
    ("mit", "Licensed under the MIT License", ["mit license"]),
    ("mit", "Permission is hereby granted, free of charge, to any person obtaining a copy of this software and associated documentation files (the Software), to deal in the Software without restriction", ["permission is hereby granted", "without restriction"]),
    ("gpl-3.0", "licensed under the GNU General Public License, version 3", ["gnu general public license", "version 3"]),
    ("gpl-2.0", "licensed under the GNU General Public License, version 2", ["gnu general public license", "version 2"]),
    ("gpl", "under the terms of the GNU General Public License as published by the Free Software Foundation", ["gnu general public license", "free software foundation"]),
    ("lgpl", "under the terms of the GNU Lesser General Public License as published by the Free Software Foundation", ["gnu lesser general public license"]),
    ("agpl-3.0", "licensed under the GNU Affero General Public License, version 3", ["gnu affero general public license"]),
    ("bsd", "Redistribution and use in source and binary forms, with or without modification, are permitted provided that the following conditions are met", ["redistribution and use in source and binary forms", "following conditions"]),
    ("isc", "Permission to use, copy, modify, and/or distribute this software for any purpose with or without fee is hereby granted", ["with or without fee is hereby granted"]),
    ("mpl-2.0", "This Source Code Form is subject to the terms of the Mozilla Public License, v. 2.0", ["mozilla public license"]),
    ("unlicense", "This is free and unencumbered software released into the public domain", ["unencumbered software", "public domain"]),
    ("cc-by-4.0", "Licensed under CC BY 4.0", ["cc by 4 0"]),
    ("cc-by-sa-4.0", "Licensed under CC BY-SA 4.0", ["cc by sa 4 0"]),
    ("cc-by-nc-4.0", "Licensed under CC BY-NC 4.0", ["cc by nc 4 0"]),
    ("cc-by-nd-4.0", "Licensed under CC BY-ND 4.0", ["cc by nd 4 0"]),
    ("cc-by-4.0", "licensed under a Creative Commons Attribution 4.0 International License", ["creative commons attribution 4 0"]),
    ("cc0-1.0", "released under CC0 1.0 Universal public domain dedication", ["cc0 1 0"]),
]


@dataclass(frozen=True)
class ScanRules:
    """How many rare words of a template are indexed where fewer would do, the share of them that must agree on a place, and the share of all words.

    More words are indexed, and fewer must agree, where the share of all words could else be met unnoticed.
    """

    rare_words: int = 12
    vote_share: float = 0.6
    min_score: float = 0.8


class TemplateIndex:
    """Templates and base phrases as word numbers (from 1), postings, and IDF by word."""

    def __init__(self, templates=TEMPLATES, base=BASE):
        self.vocab: dict[str, int] = {}
        number = lambda text: [self.vocab.setdefault(w, len(self.vocab) + 1) for w in words_of(text)]
        self.labels = [label for label, _, _ in templates]
        self.bodies = [np.array(number(text), np.int64) for _, text, _ in templates]
        self.phrases = [[number(p) for p in keys] for _, _, keys in templates]
        self.base = [(number(phrase), label) for phrase, label in base.items()]
        self.rare: dict[ScanRules, tuple[dict[int, np.ndarray], np.ndarray]] = {}
        self.idf = np.zeros(len(self.vocab) + 1)
        self.words = [b"", *(w.encode() for w in self.vocab)]
        hashes = normalised(" ".join(self.vocab))[1]
        self.numbers = np.argsort(hashes) + 1
        self.hashes = hashes[self.numbers - 1]

    def ids(self, hashes: np.ndarray) -> np.ndarray:
        """Numbers of the words of these hashes, 0 where a word is in no template."""
        at = np.minimum(np.searchsorted(self.hashes, hashes), len(self.hashes) - 1)
        return np.where(self.hashes[at] == hashes, self.numbers[at], 0)

    def weigh(self, found: dict[str, int], n_docs: int) -> None:
        """Set the IDF from document counts of the whole corpus."""
        for w, i in self.vocab.items():
            self.idf[i] = math.log((n_docs + 1) / (found.get(w, 0) + 1)) + 1
        self.rare.clear()

    def rare_postings(self, rules: ScanRules) -> tuple[dict[int, np.ndarray], np.ndarray]:
        """Template and place of the indexed words, and the votes that each template needs."""
        if rules not in self.rare:
            post: dict[int, list[tuple[int, int]]] = defaultdict(list)
            need = []
            for t, body in enumerate(self.bodies):
                misses = sum(m / len(body) >= rules.min_score for m in range(len(body) + 1)) - 1
                least = max(misses + 1, min(rules.rare_words, 2 * (misses + 1)))
                places = 0
                for w in sorted(set(body.tolist()), key=lambda w: (-self.idf[w], w)):
                    if places >= least:
                        break
                    at = np.flatnonzero(body == w).tolist()
                    post[w] += [(t, q) for q in at]
                    places += len(at)
                need.append(max(1, min(math.ceil(rules.vote_share * places), places - misses)))
            self.rare[rules] = {w: np.array(x, np.int64) for w, x in post.items()}, np.array(need)
        return self.rare[rules]

    def places(self, ids: np.ndarray, phrase: list[int]) -> np.ndarray:
        """Where a phrase's words stand consecutively."""
        n = len(ids) - len(phrase) + 1
        if n <= 0:
            return np.zeros(0, np.int64)
        ok = np.flatnonzero(ids[:n] == phrase[0])
        for j in range(1, len(phrase)):
            ok = ok[ids[ok + j] == phrase[j]]
        return ok

    def matches(self, ids: np.ndarray, rules: ScanRules) -> list[tuple[str, int, float, int]]:
        """(label, start, score, words) of the templates that hold: candidates by relative place, compared whole, key phrases verified."""
        postings, need = self.rare_postings(rules)
        at = np.flatnonzero(ids)
        words = [w for w in np.unique(ids[at]).tolist() if w in postings]
        if not words:
            return []
        tags, starts = [], []
        for w in words:
            post, where = postings[w], at[ids[at] == w]
            tags.append(np.repeat(post[:, 0], len(where)))
            starts.append((where[None, :] - post[:, 1][:, None]).ravel())
        tag, start = np.concatenate(tags), np.concatenate(starts)
        low = int(start.min())
        both, votes = np.unique(((start - low) << 16) | tag, return_counts=True)
        both = both[votes >= need[both & 0xFFFF]]
        out = []
        for t, s in zip((both & 0xFFFF).tolist(), ((both >> 16) + low).tolist(), strict=True):
            body = self.bodies[t]
            lo, hi = max(0, -s), min(len(body), len(ids) - s)
            score = float((ids[s + lo : s + hi] == body[lo:hi]).sum()) / len(body)
            part = ids[max(0, s) : s + len(body)]
            if score >= rules.min_score and all(len(self.places(part, p)) for p in self.phrases[t]):
                out.append((self.labels[t], s, score, len(body)))
        return out

    def scan(self, text: str | None, rules: ScanRules) -> tuple:
        """n_words, n_base, first, last, base labels, labels, score."""
        raw, hashes, first, past = normalised(text)
        ids = self.ids(hashes)
        while ids.any():
            base, starts, told = set(), [np.zeros(0, np.int64)], np.zeros(len(ids) + 1, np.int64)
            for phrase, label in self.base:
                if len(found := self.places(ids, phrase)):
                    base.add(label)
                    starts.append(found)
                    told[found] += 1
                    told[found + len(phrase)] -= 1
            found = self.matches(ids, rules)
            for _, s, _, n in found:
                told[max(0, s)] += 1
                told[min(len(ids), s + n)] -= 1
            # where something is told of, the words themselves are compared; a word that only has the hash of another is struck out
            told = np.flatnonzero((np.cumsum(told)[:-1] > 0) & (ids > 0))
            wrong = [i for i in told.tolist() if raw[first[i] : past[i]] != self.words[ids[i]]]
            if wrong:
                ids[wrong] = 0
                continue
            starts = np.concatenate(starts)
            score = max([0.0, *(x[2] for x in found), *([1.0] if base else [])])
            edge = (int(starts.min()), int(starts.max())) if len(starts) else (None, None)
            return (len(ids), len(starts), *edge, ",".join(sorted(base)), ",".join(sorted(base | {x[0] for x in found})), score)
        return (len(ids), 0, None, None, "", "", 0.0)


def document_frequencies(docs: DataFrame, index: TemplateIndex, text: str = "text") -> tuple[dict[str, int], int]:
    """In how many documents each licence word stands, and the number of documents: one row a task."""

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        got = np.zeros(len(index.words), np.int64)
        for batch in batches:
            for t in batch.column(0):
                ids = np.unique(index.ids(normalised(t.as_py())[1]))
                got[ids[ids > 0]] += 1
                got[0] += 1
        at = np.flatnonzero(got)
        yield pa.RecordBatch.from_arrays([pa.array(at), pa.array(got[at])], ["word", "n"])

    rows = map_batches(docs.select(F.col(text).cast("string").alias("text")), run, "word long, n long").groupBy("word").agg(F.sum("n").alias("n")).collect()
    found = {r["word"]: r["n"] for r in rows}  # at most a row a licence word
    return {index.words[w].decode(): n for w, n in found.items() if w}, found.get(0, 0)


SCHEMA = "n_words long, n_base long, first_word long, last_word long, base_labels string, labels string, score double"


def scan_licenses(docs: DataFrame, index: TemplateIndex | None = None, rules: ScanRules | None = None, *, doc_id: str = "doc_id", text: str = "text") -> DataFrame:
    """One row a document: doc_id, n_words, n_base, first_word, last_word, base_labels, labels, score.

    Null text is empty: no words, empty label strings, null places, score 0.  Repeated ids stay; an
    empty table gives an empty result; other columns are ignored.  The document frequencies come from a
    first pass over all texts; the index is as large as the templates.
    """
    index, rules = index or TemplateIndex(), rules or ScanRules()
    index.weigh(*document_frequencies(docs, index, text))
    shared = docs.sparkSession.sparkContext.broadcast(index)
    rows = docs.select(F.col(doc_id).alias("doc_id"), F.col(text).cast("string").alias("text"))
    kinds = [pa.int64()] * 4 + [pa.string()] * 2 + [pa.float64()]
    names = ["doc_id", *(x.split()[0] for x in SCHEMA.split(", "))]

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in batches:
            out = [shared.value.scan(t.as_py(), rules) for t in batch.column(1)]
            yield pa.RecordBatch.from_arrays([batch.column(0), *(pa.array([x[i] for x in out], k) for i, k in enumerate(kinds))], names)

    return map_batches(rows, run, f"doc_id {rows.schema['doc_id'].dataType.simpleString()}, {SCHEMA}")
