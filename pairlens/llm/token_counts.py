"""Token counts by section or field: a document is encoded once as a whole, and its tokens' spans are joined to the sections' spans.

Spans are half-open byte ranges of the UTF-8 text, reported as character ranges. A token that crosses a boundary goes, by ``rule``:
``first``: to the section of its first byte; ``last``: to that of its last byte; ``majority``: to the section with most of its bytes, of equals the earliest;
``split``: to every section in proportion to its bytes (counts are then fractions). Under each rule the counts of a document add up to its tokens.
Sections are sentences (``.``, ``!`` or ``?`` and the spaces after it end one; so does a line end) or lines; each byte belongs to one section. The
space after a sentence counts with that sentence while byte-level tokens hold it with the next word, so most sentence bounds are crossed.
An empty or null text has one empty section; a very long one is encoded whole; rows are independent, repeated ones too; an empty table gives an empty result. Ids may be of any type; other columns are
ignored, whatever their names.
"""

from __future__ import annotations

from collections.abc import Iterator

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from . import bpe
from .shared import id_of, id_type, lean

RULES = ("first", "last", "majority", "split")
SCHEMA = "doc_id {id}, section BIGINT, char_start BIGINT, char_end BIGINT, n_tokens DOUBLE, n_crossing BIGINT"


def attribute(token_ends: np.ndarray, cuts: np.ndarray, rule: str) -> tuple[np.ndarray, np.ndarray]:
    """(tokens of each section, tokens that touch it and cross one of its bounds), for token ends and section bounds over one byte axis.

    cuts: the first byte of every section and, last, the end of all. Every token's bytes lie within the axis.
    """
    n = cuts.size - 1
    token_starts = np.concatenate([[0], token_ends[:-1]]) if token_ends.size else token_ends
    # the last section that starts at or before a byte: of empty sections at one place, the one that has the byte
    a = np.searchsorted(cuts[:-1], token_starts, "right") - 1
    b = np.searchsorted(cuts[:-1], token_ends - 1, "right") - 1
    cross = np.flatnonzero(a != b)
    crossing = np.zeros(n, np.int64)
    counts = np.bincount(b if rule == "last" else a, minlength=n).astype(float)
    pair = cross[b[cross] == a[cross] + 1]  # the usual case: one bound within the token
    if pair.size:
        i, cut = a[pair], cuts[b[pair]]
        np.add.at(crossing, i, 1)
        np.add.at(crossing, i + 1, 1)
        left, right = cut - token_starts[pair], token_ends[pair] - cut
        if rule in ("majority", "split"):
            share = right / (left + right) if rule == "split" else (right > left).astype(float)
            np.subtract.at(counts, i, share)
            np.add.at(counts, i + 1, share)
        cross = cross[b[cross] != a[cross] + 1]
    for k in cross.tolist():
        s, e, i, j = token_starts[k], token_ends[k], a[k], b[k]
        part = np.minimum(cuts[i + 1 : j + 2], e) - np.maximum(cuts[i : j + 1], s)
        crossing[i : j + 1] += part > 0
        if rule in ("majority", "split"):
            counts[i] -= 1
            if rule == "split":
                counts[i : j + 1] += part / (e - s)
            else:
                counts[i + int(part.argmax())] += 1
    return counts, crossing


def section_starts(raw: np.ndarray, sections: str) -> np.ndarray:
    """Bytes after which a new section begins; the start of a text always is one."""
    line = raw == 10
    if sections == "lines":
        return np.flatnonzero(line) + 1
    space = (raw == 32) | ((raw >= 9) & (raw <= 13))
    stop = (raw == 46) | (raw == 33) | (raw == 63)
    # a run of spaces ends a section if it follows a stop or holds a line end
    head = np.flatnonzero(space & ~np.concatenate([[False], space[:-1]]))
    tail = np.flatnonzero(space & ~np.concatenate([space[1:], [False]]))
    lines = np.concatenate([[0], np.cumsum(line)])
    ends = (lines[tail + 1] > lines[head]) | ((head > 0) & stop[head - 1])
    return tail[ends] + 1


def _rows(tokenizer: str, rule: str, sections: str):
    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        size = bpe.Bpe.load(tokenizer).token_bytes
        for batch in batches:
            for a, b, raw, offsets, ids, first in bpe.encode_column(batch.column(1), tokenizer):
                n = b - a
                if sections == "fields":
                    lens = batch.column(2).slice(a, n)
                    flat = lens.flatten().to_numpy()
                    k = flat.size // n
                    inner = offsets[:-1, None] + np.concatenate([np.zeros((n, 1), np.int64), np.cumsum(flat.reshape(n, k), 1)], 1)[:, :-1]
                    starts, per = inner.ravel(), np.full(n, k)
                else:
                    line = section_starts(raw, sections)
                    line = line[~np.isin(line, offsets)]
                    starts = np.sort(np.concatenate([offsets[:-1], line]))  # empty texts keep a start of their own
                    per = np.diff(np.concatenate([[0], np.searchsorted(line, offsets[1:], "left")])) + 1
                ends = np.cumsum(size[ids])
                cuts = np.append(starts, raw.size)
                counts, crossing = attribute(ends, cuts, rule)
                chars = np.concatenate([[0], np.cumsum((raw & 0xC0) != 0x80)])
                doc = np.repeat(np.arange(n), per)
                number = np.arange(doc.size) - np.repeat(np.cumsum(per) - per, per)
                stop = np.append(starts[1:], raw.size)
                base = chars[offsets[:-1]][doc]
                yield pa.RecordBatch.from_arrays(
                    [batch.column(0).slice(a, n).take(pa.array(doc)), pa.array(number), pa.array(chars[starts] - base), pa.array(chars[stop] - base), pa.array(counts), pa.array(crossing)],
                    [x.split()[0] for x in SCHEMA.split(", ")],
                )

    return run


def section_counts(docs: DataFrame, rule: str = "majority", sections: str = "sentences", tokenizer: str = bpe.TOKENIZER, id_col: str = "doc_id", text_col: str = "text") -> DataFrame:
    """One row a section of every document: its character span, its tokens and how many tokens cross its bounds. A map without shuffle."""
    if rule not in RULES or sections not in ("sentences", "lines"):
        raise ValueError(f"rule is one of {RULES}, sections are sentences or lines")
    return docs.select(id_of(docs, id_col).alias("doc_id"), F.col(text_col).alias("text")).mapInArrow(lean(_rows(tokenizer, rule, sections), "bpe"), SCHEMA.format(id=id_type(docs, id_col)))


def field_counts(rows: DataFrame, fields: list[str], rule: str = "majority", separator: str = "\n", tokenizer: str = bpe.TOKENIZER, id_col: str = "doc_id") -> DataFrame:
    """The same for fields joined by a separator, which counts with the field before it; section k is fields[k]. Null fields are empty."""
    if rule not in RULES:
        raise ValueError(f"rule is one of {RULES}")
    cols = [F.coalesce(F.col(c).cast("string"), F.lit("")) for c in fields]
    cols = [F.concat(c, F.lit(separator)) for c in cols[:-1]] + cols[-1:]
    sized = rows.select(id_of(rows, id_col).alias("doc_id"), F.concat(*cols).alias("text"), F.array(*[F.octet_length(c).cast("bigint") for c in cols]).alias("lens"))
    return sized.mapInArrow(lean(_rows(tokenizer, rule, "fields"), "bpe"), SCHEMA.format(id=id_type(rows, id_col)))
