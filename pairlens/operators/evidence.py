"""From pairs to predicate bits, and from bits to tallies (n, k). Pairs end here; only bits and counts go on."""

from __future__ import annotations

from collections.abc import Iterator
from functools import reduce

import numpy as np
import pyarrow as pa
from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

from pairlens.functions.predicates import WORD, PredicateSpace


def evidence_bits(pairs: DataFrame, space: PredicateSpace) -> DataFrame:
    """(draw_no, w0, ..): bit i of the words is predicate i. Plain columns, so that it stays in generated code."""
    words = []
    for k in range(space.words):
        part = space.predicates[k * WORD : (k + 1) * WORD]
        bits = [F.when(p.column("x", "y", space.null_mode), F.lit(1 << i)).otherwise(F.lit(0)).cast("bigint") for i, p in enumerate(part)]
        words.append(reduce(Column.bitwiseOR, bits).alias(f"w{k}"))
    keep = [c for c in pairs.columns if c not in ("x", "y")]
    return pairs.select(*keep, *words)


def histogram(bits: DataFrame, *by: str) -> DataFrame:
    """Distinct evidence with its number of draws; partial aggregation leaves little to shuffle."""
    words = [c for c in bits.columns if c[0] == "w" and c[1:].isdigit()]
    return bits.groupBy(*by, *words).agg(F.count("*").alias("draws"))


def tally(hist: DataFrame, candidates: DataFrame) -> DataFrame:
    """(candidate columns, n, k): candidates have ``mask``, an array of words, and are broadcast to the histogram; one partial aggregate.

    With columns slice (of the histogram) and from_slice, to_slice (of the candidates), each counts its own range of slices.
    """
    words = sorted((c for c in hist.columns if c[0] == "w" and c[1:].isdigit()), key=lambda c: int(c[1:]))
    hit = reduce(lambda a, b: a & b, (F.col(w).bitwiseAND(F.col("mask")[i]) == F.col("mask")[i] for i, w in enumerate(words)))
    ranged = "from_slice" in candidates.columns
    on = (F.col("slice") >= F.col("from_slice")) & (F.col("slice") < F.col("to_slice")) if ranged else F.lit(True)
    joined = hist.join(F.broadcast(candidates), on, "inner") if ranged else hist.crossJoin(F.broadcast(candidates))
    return joined.groupBy(*candidates.columns).agg(F.sum("draws").alias("n"), F.sum(F.when(hit, F.col("draws")).otherwise(0)).alias("k"))


class Bitmaps:
    """One bit vector a predicate over all draws so far, and one of the draws that count; counting a conjunction is an AND and a population count."""

    def __init__(self, n_predicates: int):
        self.n_predicates, self.n = n_predicates, 0
        self.rows = np.zeros((n_predicates + 1, 0), np.uint64)
        self.ends = np.zeros(0, np.int64)

    def append(self, words: np.ndarray, valid: np.ndarray | None = None) -> None:
        """Evidence words of further draws, in the order of their numbers; their count is a multiple of 64 but for the last time. Draws that aren't valid never count."""
        if self.n % 64:
            raise ValueError("draws are appended in multiples of 64")
        n = words.shape[0]
        valid = np.ones(n, bool) if valid is None else valid
        out = np.zeros((self.n_predicates + 1, -(-n // 64) * 8), np.uint8)
        for i in range(self.n_predicates):
            bit = (words[:, i // WORD] >> np.int64(i % WORD)) & 1
            packed = np.packbits(bit.astype(bool) & valid, bitorder="little")
            out[i, : packed.size] = packed
        packed = np.packbits(valid, bitorder="little")
        out[-1, : packed.size] = packed
        self.rows = np.concatenate([self.rows, out.view(np.uint64)], 1)
        self.ends = np.concatenate([self.ends, self.n + np.flatnonzero(valid) + 1])
        self.n += n

    def end_of(self, start: int, n: int) -> int:
        """The end of the first n valid draws from ``start`` on, or of all draws if there are fewer."""
        if n <= 0:
            return start
        at = int(np.searchsorted(self.ends, start, "right")) + n - 1
        return int(self.ends[at]) if at < self.ends.size else self.n

    def room(self, start: int) -> int:
        """Valid draws from ``start`` on."""
        return self.ends.size - int(np.searchsorted(self.ends, start, "right"))

    def count(self, bits: list[int], start: int = 0, stop: int | None = None) -> int:
        """Valid draws of start..stop - 1 (start a multiple of 64) in which all the predicates hold."""
        stop = self.n if stop is None else min(stop, self.n)
        if stop <= start:
            return 0
        a, b = start // 64, -(-stop // 64)
        x = self.rows[bits[0] if bits else -1, a:b]
        for i in bits[1:]:
            x = x & self.rows[i, a:b]
        if stop % 64 and b * 64 > stop:
            x = x.copy()
            x[-1] &= np.uint64((1 << stop % 64) - 1)
        return int(np.bitwise_count(x).sum())

    def cells(self, bits: list[int], start: int = 0, stop: int | None = None, memo: dict | None = None) -> list[int]:
        """Counts for all subsets of the predicates: bit j of an index stands for bits[j]."""
        memo = {} if memo is None else memo
        out = []
        for s in range(1 << len(bits)):
            some = tuple(b for j, b in enumerate(bits) if s >> j & 1)
            key = (some, start, stop)
            if key not in memo:
                memo[key] = self.count(list(some), start, stop)
            out.append(memo[key])
        return out


def tally_bitmaps(candidates: DataFrame, maps: Bitmaps) -> DataFrame:
    """(dc_id, n, k) for very many candidates (dc_id, bits ARRAY<INT>): bit vectors are broadcast, their size being bound by draws and predicates, candidates are spread."""
    shared = candidates.sparkSession.sparkContext.broadcast(maps)

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in batches:
            k = [shared.value.count(b) for b in batch.column(1).to_pylist()]
            yield pa.RecordBatch.from_arrays([batch.column(0), pa.array([shared.value.n] * len(k), pa.int64()), pa.array(k, pa.int64())], ["dc_id", "n", "k"])

    return candidates.select("dc_id", "bits").mapInArrow(run, "dc_id STRING, n BIGINT, k BIGINT")


def collect_words(bits: DataFrame, space: PredicateSpace, start: int = 0, stop: int | None = None) -> tuple[np.ndarray, np.ndarray]:
    """(evidence words, whether the draw is there) of draws start..stop - 1 in order: bound by the draws of a round, whatever the table's size."""
    names = [f"w{k}" for k in range(space.words)]
    t = bits.select("draw_no", *names).toArrow()
    at = t["draw_no"].to_numpy() - start
    n = (int(at.max()) + 1 if at.size else 0) if stop is None else stop - start
    words, valid = np.zeros((n, len(names)), np.int64), np.zeros(n, bool)
    for k, w in enumerate(names):
        words[at, k] = t[w].to_numpy()
    valid[at] = True
    return words, valid
