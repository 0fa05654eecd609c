"""Benchmark decontamination with a generalised suffix automaton over words.

The test items' words, normalised as in vectext, make one automaton. All training words are streamed through it; at each word it holds the length of the longest
passage of any item that ends there. Passages of MATCH_WORDS words or more are removed (from the first to the last character
of the passage); a document of which more than COVERAGE of its words are removed is dropped as a whole. longest_match is the longest passage of any length.

The automaton is in its first state wherever a word is in no item, and holds 1 where a word is in an item but not after the word before it: a sorted table of the items' words and word pairs tells these
places for a whole chunk at once, and the automaton steps through the others word by word. No length is changed by that.

Benchmarks of more than AUTOMATON_WORDS words are split by item into several automata, none of them larger than that in the mean; each is built and broadcast on its own, and documents pass one after the other, carrying what was found.

Null texts stay null with no words; empty and wordless texts are kept as they are; very long texts are streamed whole; rows are independent, repeated ones too. An empty
benchmark leaves all documents as they are; an empty table gives an empty result. Ids may be of any type. decontaminate adds no column, whatever the names of the input's.
"""

from __future__ import annotations

from collections.abc import Iterator

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F
from pyspark.sql import types as T

from . import vectext as V
from .shared import id_of, lean, materialise, packed

MATCH_WORDS, COVERAGE = 8, 0.5
AUTOMATON_WORDS = 200_000
FACTS = [("n_words", "BIGINT"), ("longest_match", "BIGINT"), ("n_removed", "BIGINT"), ("action", "STRING"), ("clean_text", "STRING")]


class SuffixAutomaton:
    """All passages of several word sequences; symbols are integers, sequences share states but never run on into each other."""

    def __init__(self) -> None:
        self.next: list[dict[int, int]] = [{}]
        self.link, self.length = [-1], [0]

    def add(self, sequence: list[int]) -> None:
        last = 0
        for c in sequence:
            last = self._extend(last, c)

    def _extend(self, last: int, c: int) -> int:
        nxt, link, length = self.next, self.link, self.length
        if c in nxt[last]:
            q = nxt[last][c]
            return q if length[q] == length[last] + 1 else self._clone(last, c, q)
        cur = self._state({}, length[last] + 1)
        p = last
        while p >= 0 and c not in nxt[p]:
            nxt[p][c] = cur
            p = link[p]
        if p < 0:
            link[cur] = 0
        else:
            q = nxt[p][c]
            link[cur] = q if length[q] == length[p] + 1 else self._clone(p, c, q)
        return cur

    def _state(self, edges: dict[int, int], length: int) -> int:
        self.next.append(edges)
        self.link.append(0)
        self.length.append(length)
        return len(self.next) - 1

    def _clone(self, p: int, c: int, q: int) -> int:
        new = self._state(dict(self.next[q]), self.length[p] + 1)
        self.link[new] = self.link[q]
        self.link[q] = new
        while p >= 0 and self.next[p].get(c) == q:
            self.next[p][c] = new
            p = self.link[p]
        return new

    def lengths(self, sequence: list[int]) -> list[int]:
        """For each place, the length of the longest passage that ends there."""
        nxt, link, length = self.next, self.link, self.length
        state, n, out = 0, 0, []
        for c in sequence:
            while state and c not in nxt[state]:
                state = link[state]
                n = length[state]
            if c in nxt[state]:
                state = nxt[state][c]
                n += 1
            out.append(n)
        return out


class Matcher:
    """One automaton with the sorted table of its word pairs."""

    def __init__(self, items: list[str], match_words: int = MATCH_WORDS):
        raw, offsets = V.buffers(pa.array(sorted({x for x in items if x}), pa.string()))
        folded = V.fold(raw)
        starts, ends, first = V.words(folded, offsets)
        h = V.span_hashes(folded, starts, ends)
        self.match_words = match_words
        self.vocabulary, symbol = np.unique(h, return_inverse=True)
        last = np.zeros(h.size, bool)
        last[first[1:][np.diff(first) > 0] - 1] = True
        inner = np.flatnonzero(~last)
        self.pairs = np.unique(symbol[inner] << 32 | symbol[np.minimum(inner + 1, max(h.size - 1, 0))]) if inner.size else np.zeros(0, np.int64)
        self.automaton = SuffixAutomaton()
        for a, b in zip(first[:-1].tolist(), first[1:].tolist()):
            self.automaton.add(symbol[a:b].tolist())

    def match(self, h: np.ndarray, first: np.ndarray) -> tuple[np.ndarray, np.ndarray]:
        """(removed words, longest match of each text)."""
        m, removed = self.match_words, np.zeros(h.size, bool)
        length = np.zeros(h.size, np.int64)
        if h.size and self.vocabulary.size:
            symbol = np.searchsorted(self.vocabulary, h)
            symbol[symbol == self.vocabulary.size] = 0
            length[self.vocabulary[symbol] == h] = 1
            link = np.zeros(h.size, bool)  # the word goes on from the one before
            if self.pairs.size and h.size > 1:
                pair = symbol[:-1] << 32 | symbol[1:]
                at = np.searchsorted(self.pairs, pair)
                at[at == self.pairs.size] = 0
                link[1:] = (self.pairs[at] == pair) & (length[:-1] > 0) & (length[1:] > 0)
                link[first[:-1][first[:-1] < h.size]] = False
            length[link] = 2
            # stretches of more than one link are walked; of one link, two words are all that can match
            edge = np.diff(np.concatenate([[0], link.view(np.int8), [0]]))
            begin, end = np.flatnonzero(edge == 1), np.flatnonzero(edge == -1)
            for a, b in zip(begin[end - begin > 1].tolist(), end[end - begin > 1].tolist()):
                length[a - 1 : b] = self.automaton.lengths(symbol[a - 1 : b].tolist())
            for k in np.flatnonzero(length >= m).tolist():
                removed[k + 1 - length[k] : k + 1] = True
        longest = np.zeros(len(first) - 1, np.int64)
        some = np.flatnonzero(np.diff(first))
        if some.size:
            longest[some] = np.maximum.reduceat(length, first[some])
        return removed, longest


def _find(matcher, text_col: str):
    """(row, removed, longest): adds what one automaton finds to what earlier ones found; removed is a bit a word."""

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        found: Matcher = matcher.value
        for batch in batches:
            for a, b, raw, offsets in V.chunks(batch.column(0).field(text_col)):
                folded = V.fold(raw)
                starts, ends, first = V.words(folded, offsets)
                removed, longest = found.match(V.span_hashes(folded, starts, ends), first)
                if batch.num_columns > 1:
                    longest = np.maximum(longest, batch.column(2).slice(a, b - a).to_numpy())
                    before = [np.unpackbits(np.frombuffer(x, np.uint8), count=n) for x, n in zip(batch.column(1).slice(a, b - a).to_pylist(), np.diff(first).tolist())]
                    removed = removed | np.concatenate([*before, np.zeros(0, np.uint8)]).astype(bool)
                bits = [np.packbits(removed[x:y]).tobytes() for x, y in zip(first[:-1].tolist(), first[1:].tolist())]
                yield pa.RecordBatch.from_arrays([batch.column(0).slice(a, b - a), pa.array(bits, pa.binary()), pa.array(longest)], ["row", "removed", "longest"])

    return run


def _clean(matcher, coverage: float, text_col: str = "text"):
    """The last automaton's pass: cut, and decide."""

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        found: Matcher = matcher.value
        for batch in batches:
            for a, b, raw, offsets in V.chunks(batch.column(0).field(text_col)):
                part = batch.slice(a, b - a)
                folded = V.fold(raw)
                starts, ends, first = V.words(folded, offsets)
                removed, longest = found.match(V.span_hashes(folded, starts, ends), first)
                if batch.num_columns > 1:
                    longest = np.maximum(longest, part.column(2).to_numpy())
                    before = [np.unpackbits(np.frombuffer(x, np.uint8), count=n) for x, n in zip(part.column(1).to_pylist(), np.diff(first).tolist())]
                    removed = removed | np.concatenate([*before, np.zeros(0, np.uint8)]).astype(bool)
                total = np.concatenate([[0], np.cumsum(removed)])
                n, gone = np.diff(first), total[first[1:]] - total[first[:-1]]
                drop = gone > coverage * n
                text = part.column(0).field(text_col)
                touched = np.flatnonzero(gone)
                if touched.size:
                    values = text.to_pylist()
                    for d in touched.tolist():
                        if drop[d]:
                            values[d] = None
                            continue
                        w = np.arange(first[d], first[d + 1])[removed[first[d] : first[d + 1]]]
                        cut = np.flatnonzero(np.diff(w) != 1)
                        begin, end = starts[w[np.concatenate([[0], cut + 1])]], ends[w[np.append(cut, w.size - 1)]]
                        keep = np.ones(offsets[d + 1] - offsets[d], bool)
                        for x, y in zip(begin - offsets[d], end - offsets[d]):
                            keep[x:y] = False
                        values[d] = raw[offsets[d] : offsets[d + 1]][keep].tobytes().decode()
                    text = pa.array(values, pa.string())
                elif text.type != pa.string():
                    text = text.cast(pa.string())
                action = pa.array(np.where(drop, "drop", np.where(gone > 0, "trim", "keep")))
                yield pa.RecordBatch.from_arrays([part.column(0), pa.array(n), pa.array(longest), pa.array(gone), action, text], ["row", *(k for k, _ in FACTS)])

    return run


def _parts(benchmark: DataFrame, item_col: str) -> tuple[DataFrame, int]:
    """((item, part) of the distinct items, number of parts): by the words that they hold in all."""
    items = benchmark.select(F.col(f"`{item_col}`").cast("string").alias("item")).filter("item IS NOT NULL").distinct()
    words = items.agg(F.sum(F.regexp_count("item", F.lit(r"\S+")))).first()[0] or 0
    n = max(1, -(-words // AUTOMATON_WORDS))
    return items.withColumn("part", F.pmod(F.xxhash64("item"), F.lit(n)).cast("int")), n


def _matched(docs: DataFrame, benchmark: DataFrame, match_words: int, coverage: float, text_col: str, item_col: str) -> DataFrame:
    """(row, FACTS), row being a struct of all columns of documents. A map without shuffle for each part of the benchmark; only one part is on the driver, and in a worker, at a time."""
    items, n = _parts(benchmark, item_col)
    rows = packed(docs)
    row = rows.schema["row"]
    for k in range(n):
        some = [r.item for r in items.filter(F.col("part") == k).select("item").toLocalIterator()]
        shared = docs.sparkSession.sparkContext.broadcast(Matcher(some, match_words))
        if k < n - 1:
            rows = materialise(rows.mapInArrow(lean(_find(shared, text_col)), T.StructType([row, T.StructField("removed", T.BinaryType()), T.StructField("longest", T.LongType())])))
    schema = T.StructType([row, *T._parse_datatype_string(", ".join(f"{k} {t}" for k, t in FACTS)).fields])
    return rows.mapInArrow(lean(_clean(shared, coverage, text_col)), schema)


def decontamination_report(docs: DataFrame, benchmark: DataFrame, match_words: int = MATCH_WORDS, coverage: float = COVERAGE, id_col: str = "doc_id", text_col: str = "text", item_col: str = "text") -> DataFrame:
    """One row a document: words, longest match, removed words, action (keep, trim, drop) and the text that is left (null if dropped)."""
    rows = docs.select(id_of(docs, id_col).alias("doc_id"), F.col(f"`{text_col}`").alias("text"))
    return _matched(rows, benchmark, match_words, coverage, "text", item_col).select("row.doc_id", *(k for k, _ in FACTS))


def decontaminate(docs: DataFrame, benchmark: DataFrame, match_words: int = MATCH_WORDS, coverage: float = COVERAGE, text_col: str = "text", item_col: str = "text", chars_col: str = "n_chars") -> DataFrame:
    """The documents' own columns without benchmark passages: dropped ones gone, trimmed ones with their new text and, if there is such a column, their new number of characters."""
    rows = _matched(docs, benchmark, match_words, coverage, text_col, item_col).filter("action <> 'drop'")
    new = {text_col: F.col("clean_text")}
    if chars_col in docs.columns:
        new[chars_col] = F.when(F.col("action") == "trim", F.length("clean_text").cast(docs.schema[chars_col].dataType)).otherwise(F.col(f"row.`{chars_col}`"))
    return rows.select(*(new.get(c, F.col(f"row.`{c}`")).alias(c) for c in docs.columns))


SQL = rf"""
WITH b AS (SELECT row_number() OVER (ORDER BY text) AS item, regexp_extract_all(lower(text), '{V.WORD_RE}') AS ws FROM (SELECT DISTINCT text FROM benchmark WHERE text IS NOT NULL)),
bg AS (SELECT item, i AS bp, array_to_string(ws[i : i + {MATCH_WORDS - 1}], ' ') AS gram FROM b, LATERAL unnest(generate_series(1, len(ws) - {MATCH_WORDS - 1})) AS u(i)),
d AS (SELECT doc_id, text, regexp_extract_all(lower(text), '{V.WORD_RE}') AS ws FROM documents),
dg AS (SELECT doc_id, i AS dp, array_to_string(ws[i : i + {MATCH_WORDS - 1}], ' ') AS gram FROM d, LATERAL unnest(generate_series(1, len(ws) - {MATCH_WORDS - 1})) AS u(i)),
hit AS (SELECT DISTINCT doc_id, dp, item, dp - bp AS diag FROM dg JOIN bg USING (gram)),
b2 AS (SELECT item, i AS bp, ws[i] AS u, ws[i + 1] AS v FROM b, LATERAL unnest(generate_series(1, len(ws) - 1)) AS t(i)),
d2 AS (SELECT doc_id, i AS dp, ws[i] AS u, ws[i + 1] AS v FROM d, LATERAL unnest(generate_series(1, len(ws) - 1)) AS t(i)),
pair AS (SELECT DISTINCT doc_id, dp, item, dp - bp AS diag FROM d2 JOIN b2 USING (u, v)),
run AS (SELECT doc_id, count(*) + 1 AS len FROM (SELECT *, dp - row_number() OVER (PARTITION BY doc_id, item, diag ORDER BY dp) AS island FROM pair) GROUP BY doc_id, item, diag, island),
one AS (SELECT doc_id, 1 AS len FROM (SELECT doc_id, unnest(ws) AS word FROM d) SEMI JOIN (SELECT unnest(ws) AS word FROM b) USING (word)),
longest AS (SELECT doc_id, max(len) AS longest_match FROM (SELECT * FROM run UNION ALL SELECT * FROM one) GROUP BY 1),
gone AS (SELECT DISTINCT doc_id, dp + j AS w FROM hit, LATERAL unnest(generate_series(0, {MATCH_WORDS - 1})) AS u(j)),
n AS (SELECT doc_id, count(*) AS n_removed FROM gone GROUP BY 1),
piece AS (SELECT doc_id, regexp_extract_all(text, '[0-9A-Za-z\x{{80}}-\x{{10FFFF}}]+|[^0-9A-Za-z\x{{80}}-\x{{10FFFF}}]+') AS ps, regexp_matches(text, '^[0-9A-Za-z\x{{80}}-\x{{10FFFF}}]') AS at_word FROM documents JOIN n USING (doc_id)),
el AS (SELECT doc_id, k, ps[k] AS piece, (k % 2 = 1) = at_word AS is_word, CASE WHEN at_word THEN (k + 1) // 2 ELSE k // 2 END AS w FROM piece, LATERAL unnest(generate_series(1, len(ps))) AS u(k)),
kept AS (SELECT el.doc_id, string_agg(piece, '' ORDER BY k) AS clean FROM el LEFT JOIN gone g ON g.doc_id = el.doc_id AND g.w = el.w LEFT JOIN gone h ON h.doc_id = el.doc_id AND h.w = el.w + 1
  WHERE NOT (CASE WHEN is_word THEN g.w IS NOT NULL ELSE g.w IS NOT NULL AND h.w IS NOT NULL END) GROUP BY 1)
SELECT doc_id, CAST(coalesce(len(ws), 0) AS BIGINT) AS n_words, CAST(coalesce(longest_match, 0) AS BIGINT) AS longest_match, CAST(coalesce(n_removed, 0) AS BIGINT) AS n_removed,
  CASE WHEN coalesce(n_removed, 0) > {COVERAGE} * len(ws) THEN 'drop' WHEN n_removed > 0 THEN 'trim' ELSE 'keep' END AS action,
  CASE WHEN coalesce(n_removed, 0) > {COVERAGE} * len(ws) THEN NULL WHEN n_removed > 0 THEN coalesce(clean, '') ELSE text END AS clean_text
FROM d LEFT JOIN longest USING (doc_id) LEFT JOIN n USING (doc_id) LEFT JOIN kept USING (doc_id)
"""
