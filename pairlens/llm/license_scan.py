"""Licence scan by a positional index of rare words.

Templates are word sequences (short notices, grants, and whole licence texts) with mandatory key phrases (runs of their words). Document frequencies of all template words are
counted over the whole corpus, which gives every word its IDF; an index holds, for each word, its postings (phrase, position). In each file the licence words that it has are looked up from the one of the highest IDF
downwards, until every phrase whose words are all in the file has had ANCHORS of its words looked up. A word at file place p with posting position q speaks for the phrase at start p - q;
starts that all looked-up words of a phrase have in common are verified word by word. A template is found if all its key phrases are, in
its order and at its distances, give or take SLACK words a phrase (0: exact); its score is the share of the template's words that stand at
their places. Every occurrence counts.

Null, empty and wordless texts have no licences; a very long text is one file like others; rows are independent: of rows that repeat an id, each gives its own results. Templates without a
key phrase, or none at all, find nothing; an empty table gives an empty result. Words are those of vectext, so case, spaces and punctuation don't matter. Ids may be of any type; other columns are ignored, whatever their names.
"""

from __future__ import annotations

import math
from collections import defaultdict
from collections.abc import Iterator
from dataclasses import dataclass, field

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from . import vectext as V
from .shared import id_of, id_type, lean

ANCHORS, SLACK = 2, 0
SCHEMA = "doc_id {id}, license STRING, n_found BIGINT, first_word BIGINT, last_word BIGINT, score DOUBLE"


@dataclass(frozen=True)
class Template:
    """A licence: its text, and the phrases of it that must be there."""

    name: str
    text: str
    phrases: tuple[str, ...] = field(default=())


def _t(name: str, text: str, *phrases: str) -> Template:
    return Template(name, text, phrases or (text,))


#: Notices and grants as their publishers print them.
TEMPLATES = (
    _t("mit", "Released under the MIT License."),
    _t("mit", "Licensed under the MIT License."),
    _t(
        "mit",
        "Permission is hereby granted, free of charge, to any person obtaining a copy of this software and associated documentation files (the Software), to deal in the Software without restriction",
        "permission is hereby granted free of charge",
        "to deal in the software without restriction",
    ),
    _t("apache-2.0", "Licensed under the Apache License, Version 2.0"),
    _t("gpl-3.0", "licensed under the GNU General Public License, version 3"),
    _t(
        "gpl-2.0",
        "This program is free software; you can redistribute it and/or modify it under the terms of the GNU General Public License as published by the Free Software Foundation; either version 2 of the License",
        "terms of the gnu general public license as published by the free software foundation",
        "version 2 of the license",
    ),
    _t(
        "gpl-3.0",
        "you can redistribute it and/or modify it under the terms of the GNU General Public License as published by the Free Software Foundation, either version 3 of the License",
        "terms of the gnu general public license as published by the free software foundation",
        "version 3 of the license",
    ),
    _t("lgpl-2.1", "licensed under the GNU Lesser General Public License, version 2.1"),
    _t("mpl-2.0", "This Source Code Form is subject to the terms of the Mozilla Public License, v. 2.0", "subject to the terms of the mozilla public license v 2 0"),
    _t(
        "bsd",
        "Redistribution and use in source and binary forms, with or without modification, are permitted provided that the following conditions are met",
        "redistribution and use in source and binary forms with or without modification",
        "provided that the following conditions are met",
    ),
    _t("cc-by-4.0", "Licensed under CC BY 4.0"),
    _t("cc-by-nc-4.0", "Licensed under CC BY-NC 4.0"),
    _t("cc-by-sa-4.0", "Licensed under CC BY-SA 4.0"),
    _t("cc-by-4.0", "licensed under a Creative Commons Attribution 4.0 International License"),
    _t("cc0-1.0", "CC0 1.0 Universal"),
    _t("unlicense", "This is free and unencumbered software released into the public domain"),
    _t(
        "isc",
        "Permission to use, copy, modify, and/or distribute this software for any purpose with or without fee is hereby granted",
        "permission to use copy modify and or distribute this software for any purpose with or without fee is hereby granted",
    ),
    _t("proprietary", "All rights reserved."),
    # whole texts
    _t(
        "mit",
        "Permission is hereby granted, free of charge, to any person obtaining a copy of this software and associated documentation files (the Software), to deal in the Software without restriction, including without limitation the rights "
        "to use, copy, modify, merge, publish, distribute, sublicense, and/or sell copies of the Software, and to permit persons to whom the Software is furnished to do so, subject to the following conditions: "
        "The above copyright notice and this permission notice shall be included in all copies or substantial portions of the Software. "
        "THE SOFTWARE IS PROVIDED AS IS, WITHOUT WARRANTY OF ANY KIND, EXPRESS OR IMPLIED, INCLUDING BUT NOT LIMITED TO THE WARRANTIES OF MERCHANTABILITY, FITNESS FOR A PARTICULAR PURPOSE AND NONINFRINGEMENT. "
        "IN NO EVENT SHALL THE AUTHORS OR COPYRIGHT HOLDERS BE LIABLE FOR ANY CLAIM, DAMAGES OR OTHER LIABILITY, WHETHER IN AN ACTION OF CONTRACT, TORT OR OTHERWISE, ARISING FROM, OUT OF OR IN CONNECTION WITH THE SOFTWARE OR THE USE OR OTHER DEALINGS IN THE SOFTWARE.",
        "permission is hereby granted free of charge",
        "shall be included in all copies or substantial portions of the software",
        "authors or copyright holders be liable for any claim",
    ),
    _t(
        "isc",
        "Permission to use, copy, modify, and/or distribute this software for any purpose with or without fee is hereby granted, provided that the above copyright notice and this permission notice appear in all copies. "
        "THE SOFTWARE IS PROVIDED AS IS AND THE AUTHOR DISCLAIMS ALL WARRANTIES WITH REGARD TO THIS SOFTWARE INCLUDING ALL IMPLIED WARRANTIES OF MERCHANTABILITY AND FITNESS. IN NO EVENT SHALL THE AUTHOR BE LIABLE FOR ANY SPECIAL, DIRECT, "
        "INDIRECT, OR CONSEQUENTIAL DAMAGES OR ANY DAMAGES WHATSOEVER RESULTING FROM LOSS OF USE, DATA OR PROFITS, WHETHER IN AN ACTION OF CONTRACT, NEGLIGENCE OR OTHER TORTIOUS ACTION, ARISING OUT OF OR IN CONNECTION WITH THE USE OR PERFORMANCE OF THIS SOFTWARE.",
        "distribute this software for any purpose with or without fee is hereby granted",
        "the author disclaims all warranties with regard to this software",
    ),
    _t(
        "bsd-3-clause",
        "Redistribution and use in source and binary forms, with or without modification, are permitted provided that the following conditions are met: "
        "1. Redistributions of source code must retain the above copyright notice, this list of conditions and the following disclaimer. "
        "2. Redistributions in binary form must reproduce the above copyright notice, this list of conditions and the following disclaimer in the documentation and/or other materials provided with the distribution. "
        "3. Neither the name of the copyright holder nor the names of its contributors may be used to endorse or promote products derived from this software without specific prior written permission.",
        "redistributions of source code must retain the above copyright notice",
        "redistributions in binary form must reproduce the above copyright notice",
        "contributors may be used to endorse or promote products derived from this software",
    ),
    _t(
        "unlicense",
        "This is free and unencumbered software released into the public domain. Anyone is free to copy, modify, publish, use, compile, sell, or distribute this software, either in source code form or as a compiled binary, for any purpose, "
        "commercial or non-commercial, and by any means. In jurisdictions that recognize copyright laws, the author or authors of this software dedicate any and all copyright interest in the software to the public domain.",
        "free and unencumbered software released into the public domain",
        "dedicate any and all copyright interest in the software to the public domain",
    ),
    _t(
        "zlib",
        "This software is provided as-is, without any express or implied warranty. In no event will the authors be held liable for any damages arising from the use of this software. "
        "Permission is granted to anyone to use this software for any purpose, including commercial applications, and to alter it and redistribute it freely, subject to the following restrictions: "
        "1. The origin of this software must not be misrepresented; you must not claim that you wrote the original software. If you use this software in a product, an acknowledgment in the product documentation would be appreciated but is not required. "
        "2. Altered source versions must be plainly marked as such, and must not be misrepresented as being the original software. 3. This notice may not be removed or altered from any source distribution.",
        "the origin of this software must not be misrepresented",
        "altered source versions must be plainly marked as such",
        "this notice may not be removed or altered from any source distribution",
    ),
)


def _hash(words: list[str]) -> np.ndarray:
    data = np.frombuffer("".join(words).encode(), np.uint8)
    ends = np.cumsum([len(w.encode()) for w in words])
    return V.span_hashes(data, np.concatenate([[0], ends[:-1]]), ends)


class RareWordIndex:
    """Templates, their key phrases, and the postings of all words of the phrases; words are numbered by falling IDF."""

    def __init__(self, templates: tuple[Template, ...], df: dict[str, int], n_docs: int, anchors: int = ANCHORS):
        self.names, self.words, self.runs, self.anchors = [], [], [], anchors
        phrases: list[tuple[int, int, list[str]]] = []
        for t in templates:
            text = V.python_words(t.text)
            runs, at = [], 0
            for p in t.phrases:
                w = V.python_words(p)
                at = next((i for i in range(at, len(text) - len(w) + 1) if w and text[i : i + len(w)] == w), -1)
                if at < 0:
                    raise ValueError(f"{t.name}: its text doesn't hold the phrase {p!r} in this order")
                runs.append((at, len(w)))
            if not runs:
                continue
            k = len(self.names)
            self.names.append(t.name)
            self.words.append(_hash(text))
            self.runs.append(runs)
            phrases += [(k, r, text[a : a + n]) for r, (a, n) in enumerate(runs)]
        idf = lambda w: math.log((n_docs + 1) / (df.get(w, 0) + 1))
        order = sorted({w for _, _, ws in phrases for w in ws}, key=lambda w: (-idf(w), w))
        number = {w: i for i, w in enumerate(order)}
        h = _hash(order) if order else np.zeros(0, np.uint64)
        self.by_hash = np.argsort(h)
        self.hashes = h[self.by_hash]
        self.phrases = [(k, r, _hash(ws)) for k, r, ws in phrases]
        self.postings: list[dict[int, list[int]]] = [defaultdict(list) for _ in order]
        for x, (_, _, ws) in enumerate(phrases):
            for q, w in enumerate(ws):
                self.postings[number[w]][x].append(q)
        self.needs = np.array([len(set(ws)) for _, _, ws in phrases], np.int64)
        self.rarest = np.zeros(len(order), bool)
        self.rarest[[min(number[w] for w in ws) for _, _, ws in phrases]] = True
        pairs = sorted((i, x) for i, p in enumerate(self.postings) for x in p)
        self.post_word = np.array([i for i, _ in pairs], np.int64)
        self.post_phrase = np.array([x for _, x in pairs], np.int64)
        self.post_at = np.searchsorted(self.post_word, np.arange(len(order) + 1))

    def search(self, h: np.ndarray, first: np.ndarray) -> Iterator[tuple[int, str, int, int, float]]:
        """(text number, licence, first word, last word, score) of every occurrence in hashed words of texts."""
        if not self.hashes.size or not h.size:
            return
        at = np.searchsorted(self.hashes, h)
        at[at == self.hashes.size] = 0
        hits = np.flatnonzero(self.hashes[at] == h)
        doc, word = np.searchsorted(first, hits, "right") - 1, self.by_hash[at[hits]]
        # files without the rarest word of any phrase are out
        may = np.zeros(len(first) - 1, bool)
        may[doc[self.rarest[word]]] = True
        hits, doc, word = hits[may[doc]], doc[may[doc]], word[may[doc]]
        if not hits.size:
            return
        n_words, n_phrases = len(self.postings), len(self.phrases)
        has = np.unique(doc * n_words + word)
        size = np.diff(self.post_at)[has % n_words]
        phrase = self.post_phrase[np.repeat(self.post_at[has % n_words] - np.cumsum(size) + size, size) + np.arange(int(size.sum()))]
        cell, count = np.unique(np.repeat(has // n_words, size) * n_phrases + phrase, return_counts=True)
        whole = cell[count == self.needs[cell % n_phrases]]  # phrases whose words are all in the file
        starts: dict[tuple[int, int, int], list[int]] = {}
        for d in np.unique(whole // n_phrases).tolist():
            mine = set((whole[whole // n_phrases == d] % n_phrases).tolist())
            a, b = np.searchsorted(doc, [d, d + 1])
            places, ids = hits[a:b], word[a:b]
            common: dict[int, set[int]] = {}
            looked: dict[int, int] = defaultdict(int)
            todo = set(mine)
            for w in np.unique(ids).tolist():  # from the highest IDF downwards
                if not todo:
                    break
                at_w = None
                for x, offsets in self.postings[w].items():
                    if x in todo:
                        at_w = places[ids == w].tolist() if at_w is None else at_w
                        begin = {p - q for p in at_w for q in offsets}
                        common[x] = begin if x not in common else common[x] & begin
                        looked[x] += 1
                        if looked[x] == min(self.anchors, int(self.needs[x])) or not common[x]:
                            todo.discard(x)
            low, high = int(first[d]), int(first[d + 1])
            for x in sorted(mine):
                k, r, ws = self.phrases[x]
                good = [s for s in sorted(common.get(x, ())) if low <= s and s + ws.size <= high and np.array_equal(h[s : s + ws.size], ws)]
                if good:
                    starts[d, k, r] = good
        for (d, k, r), found in sorted(starts.items()):
            if r:
                continue
            runs = self.runs[k]
            for s in found:
                last, ok = s, True
                for j in range(1, len(runs)):
                    want = last + runs[j][0] - runs[j - 1][0]
                    near = [x for x in starts.get((d, k, j), ()) if abs(x - want) <= SLACK]
                    if not near:
                        ok = False
                        break
                    last = min(near, key=lambda x: (abs(x - want), x))
                if ok:
                    base = s - runs[0][0]
                    w = self.words[k]
                    a, b = max(base, int(first[d])), min(base + w.size, int(first[d + 1]))
                    same = int((h[a:b] == w[a - base : b - base]).sum())
                    yield d, self.names[k], s - int(first[d]), last + runs[-1][1] - 1 - int(first[d]), same / w.size


def word_frequencies(docs: DataFrame, templates: tuple[Template, ...] = TEMPLATES, text_col: str = "text") -> tuple[dict[str, int], int]:
    """Over all documents: in how many each template word occurs, and the number of documents. One map and one small aggregate."""
    vocabulary = sorted({w for t in templates for w in V.python_words(t.text)})
    h = _hash(vocabulary) if vocabulary else np.zeros(0, np.uint64)
    order = np.argsort(h)
    keys = h[order]

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        total, n = np.zeros(keys.size, np.int64), 0
        for batch in batches:
            for a, b, raw, offsets in V.chunks(batch.column(0)):
                folded = V.fold(raw)
                starts, ends, first = V.words(folded, offsets)
                x = V.span_hashes(folded, starts, ends)
                n += b - a
                if keys.size and x.size:
                    at = np.searchsorted(keys, x)
                    at[at == keys.size] = 0
                    hit = np.flatnonzero(keys[at] == x)
                    pair = np.unique((np.searchsorted(first, hit, "right") - 1) * keys.size + at[hit])
                    total += np.bincount(pair % keys.size, minlength=keys.size)
        yield pa.RecordBatch.from_arrays([pa.array([*range(keys.size), -1]), pa.array([*total.tolist(), n])], ["k", "n"])

    rows = docs.select(text_col).mapInArrow(lean(run), "k BIGINT, n BIGINT").groupBy("k").agg(F.sum("n").alias("n")).collect()
    got = {r.k: r.n for r in rows}
    return {vocabulary[order[k]]: n for k, n in got.items() if k >= 0}, got.get(-1, 0)


def scan(docs: DataFrame, templates: tuple[Template, ...] = TEMPLATES, anchors: int = ANCHORS, id_col: str = "doc_id", text_col: str = "text") -> DataFrame:
    """One row a document's row and licence: occurrences, the word span from the first to the last of them, and the best score."""
    df, n_docs = word_frequencies(docs, templates, text_col)
    index = RareWordIndex(templates, df, n_docs, anchors)
    shared = docs.sparkSession.sparkContext.broadcast(index)

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in batches:
            for a, b, raw, offsets in V.chunks(batch.column(1)):
                folded = V.fold(raw)
                starts, ends, first = V.words(folded, offsets)
                best: dict[tuple[int, str], list] = {}
                for d, name, x, y, score in shared.value.search(V.span_hashes(folded, starts, ends), first):
                    r = best.setdefault((d, name), [set(), x, y, score])
                    r[0].add(x)
                    r[1:] = [min(r[1], x), max(r[2], y), max(r[3], score)]
                keys = list(best)
                yield pa.RecordBatch.from_arrays(
                    [
                        batch.column(0).slice(a, b - a).take(pa.array([d for d, _ in keys], pa.int64())),
                        pa.array([n for _, n in keys], pa.string()),
                        pa.array([len(best[k][0]) for k in keys], pa.int64()),
                        pa.array([best[k][1] for k in keys], pa.int64()),
                        pa.array([best[k][2] for k in keys], pa.int64()),
                        pa.array([best[k][3] for k in keys], pa.float64()),
                    ],
                    [x.split()[0] for x in SCHEMA.split(", ")],
                )

    return docs.select(id_of(docs, id_col).alias("doc_id"), F.col(text_col).alias("text")).mapInArrow(lean(run), SCHEMA.format(id=id_type(docs, id_col)))


def sql(templates: tuple[Template, ...] = TEMPLATES) -> str:
    """The scan of templates that are one key phrase each or have key phrases at exact distances, as SQL over normalised words."""
    rows = []
    for k, t in enumerate(templates):
        text = V.python_words(t.text)
        at = 0
        for r, p in enumerate(t.phrases):
            w = V.python_words(p)
            at = next(i for i in range(at, len(text)) if text[i : i + len(w)] == w)
            rows.append(f"({k}, '{t.name}', {r}, {len(t.phrases)}, {at}, {len(w)}, '{' '.join(w)}', {len(text)}, '{' '.join(text)}')")
    sizes = sorted({len(V.python_words(p)) for t in templates for p in t.phrases})
    grams = " UNION ALL ".join(f"SELECT doc_id, i, {n} AS size, array_to_string(ws[i : i + {n - 1}], ' ') AS gram FROM d, LATERAL unnest(generate_series(1, len(ws) - {n - 1})) AS u(i)" for n in sizes)
    return rf"""
WITH d AS (SELECT doc_id, regexp_extract_all(lower(text), '{V.WORD_RE}') AS ws FROM documents WHERE text IS NOT NULL),
t(k, name, r, n_r, pos, size, gram, n_words, words) AS (VALUES {", ".join(rows)}),
g AS ({grams}),
hit AS (SELECT doc_id, k, name, r, n_r, t.size, i, i - pos AS base, n_words, words FROM g JOIN t USING (gram)),
found AS (SELECT doc_id, k, name, base, min(i) AS x, max(i + size - 1) AS y, any_value(n_words) AS n_words, any_value(words) AS words FROM hit GROUP BY doc_id, k, name, base, n_r HAVING count(*) = n_r),
scored AS (SELECT f.doc_id, name, x, y, list_sum(list_transform(generate_series(1, n_words), lambda j: CASE WHEN base + j - 1 >= 1 AND ws[base + j - 1] = string_split(words, ' ')[j] THEN 1 ELSE 0 END)) / n_words::DOUBLE AS score FROM found f JOIN d USING (doc_id))
SELECT doc_id, name AS license, count(DISTINCT x) AS n_found, min(x) - 1 AS first_word, max(y) - 1 AS last_word, max(score) AS score FROM scored GROUP BY doc_id, name
"""
