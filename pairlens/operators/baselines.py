"""The classical ways, to compare with: all pairs, evidence sets with minimal covers, the same on a sample, and exact upkeep of the evidence."""

from __future__ import annotations

from dataclasses import dataclass, field

import numpy as np
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from pairlens.functions.predicates import PredicateSpace
from pairlens.operators import draws, evidence, multiset
from pairlens.operators.exact import numbered
from pairlens.sources.rows import RowSource, fetch_pairs

MAX_PAIRS, MAX_ATTRIBUTES, MAX_SETS = 50_000_000, 25, 2_000_000


class GaveUp(RuntimeError):
    """A classical method met its cap of pairs, attributes or sets."""


def all_pair_bits(x: DataFrame, y: DataFrame, space: PredicateSpace) -> DataFrame:
    """Evidence histogram of all pairs of rows of x and y (columns __row and the space's) that aren't the same row."""
    cols = [c for c in x.columns if c != "__row"]
    pairs = x.select(F.col("__row").alias("rx"), F.struct(*cols).alias("x")).crossJoin(y.select(F.col("__row").alias("ry"), F.struct(*cols).alias("y"))).filter("rx <> ry").drop("rx", "ry")
    return evidence.histogram(evidence.evidence_bits(pairs, space))


def evidence_multiset(df: DataFrame, space: PredicateSpace, max_pairs: int | None = None) -> DataFrame:
    """(w0, .., draws) over all pairs of distinct rows, counted without comparing pairs, at any number of rows.

    A space with other predicates than such of an attribute with itself, or too wide to count (operators/multiset.py), is compared pair by pair: quadratic in rows, at most MAX_PAIRS.
    With max_pairs it gives up beyond that many, in either way.
    """
    if max_pairs is not None:
        _refuse_beyond(df, max_pairs)
    counted = multiset.counted(df, space)
    if counted is not None:
        words = [f"w{k}" for k in range(space.words)]
        return df.sparkSession.createDataFrame([(*space.split(m), n) for m, n in counted], ", ".join(f"{c} BIGINT" for c in (*words, "draws")))
    if max_pairs is None:
        _refuse_beyond(df, MAX_PAIRS)
    rows = numbered(df, space.columns)
    return all_pair_bits(rows, rows, space)


def _refuse_beyond(df: DataFrame, max_pairs: int) -> None:
    n = df.count()
    if n * max(n - 1, 0) > max_pairs:
        raise GaveUp(f"{n * (n - 1)} pairs")


@dataclass
class Found:
    mask: int
    k: int
    n: int


def minimal_covers(hist: list[tuple[int, int]], space: PredicateSpace, eps: float, max_level: int, max_sets: int = MAX_SETS) -> list[Found]:
    """All minimal sets of predicates whose share of pairs is at most eps, level by level over the weighted multiset (evidence, pairs).

    A set may hold one predicate an attribute. Exponential in attributes: it gives up at its cap.
    """
    words = np.array([space.split(m) for m, _ in hist], np.int64).reshape(len(hist), space.words)
    weight = np.array([w for _, w in hist], np.int64)
    n = int(weight.sum())
    has = [((words[:, b // 60] >> np.int64(b % 60)) & 1).astype(bool) for b in range(len(space))]
    out, covers = [], []
    level = {0: np.ones(len(hist), bool)}
    seen_sets = 0
    for _ in range(max_level):
        nxt: dict[int, np.ndarray] = {}
        for m, rows in level.items():
            top = m.bit_length()
            for b in space.bits(space.free(m)):
                if b < top:
                    continue
                s = m | 1 << b
                if any(c & s == c for c in covers):
                    continue
                seen_sets += 1
                if seen_sets > max_sets:
                    raise GaveUp(f"more than {max_sets} sets")
                hit = rows & has[b]
                k = int(np.add.reduce(weight, where=hit))
                if k <= eps * n:
                    out.append(Found(s, k, n))
                else:
                    nxt[s] = hit
        covers += [f.mask for f in out[len(covers) :]]
        level = nxt
    keep = {}
    for f in out:
        m = space.canonical(f.mask)  # of mirror images, which hold of as many pairs, the canonical one's own count where there is one
        if m == f.mask or m not in keep:
            keep[m] = Found(m, f.k, f.n)
    return list(keep.values())


def _collected(hist: DataFrame, space: PredicateSpace) -> list[tuple[int, int]]:
    return [(space.join(r[: space.words]), r.draws) for r in hist.select(*[f"w{k}" for k in range(space.words)], "draws").collect()]


@dataclass
class AllPairs:
    """Point estimates k / n of given sets over all pairs."""

    space: PredicateSpace
    eps: float = 0.0
    max_pairs: int | None = None

    def fit(self, df: DataFrame, masks: list[int]) -> list[Found]:
        hist = _collected(evidence_multiset(df, self.space, self.max_pairs), self.space)
        n = sum(w for _, w in hist)
        counted = [Found(m, sum(w for e, w in hist if e & m == m), n) for m in masks]
        return [f for f in counted if f.k <= self.eps * n]


@dataclass
class EvidenceCover:
    """The two stages: evidence multiset over all pairs, then minimal covers; eps = 0 is the exact kind."""

    space: PredicateSpace
    eps: float = 0.0
    max_level: int = 3
    max_pairs: int | None = None
    max_attributes: int = MAX_ATTRIBUTES
    max_sets: int = MAX_SETS

    def fit(self, df: DataFrame) -> list[Found]:
        if len(self.space.columns) > self.max_attributes:
            raise GaveUp(f"{len(self.space.columns)} attributes")
        return minimal_covers(_collected(evidence_multiset(df, self.space, self.max_pairs), self.space), self.space, self.eps, self.max_level, self.max_sets)


@dataclass
class SampledClassic:
    """Classical validity, k / n <= eps, on a uniform sample of pairs: fast in rows, but with all its unrelated constraints."""

    space: PredicateSpace
    n: int
    eps: float
    max_level: int = 3
    seed: int = 7
    max_sets: int = MAX_SETS

    def fit(self, source: RowSource) -> list[Found]:
        d = draws.draw_pairs(source.df.sparkSession, source.n_rows, 0, self.n, self.seed)
        hist = evidence.histogram(evidence.evidence_bits(fetch_pairs(source, d, self.space.columns, self.n), self.space))
        return minimal_covers(_collected(hist, self.space), self.space, self.eps, self.max_level, self.max_sets)


@dataclass
class IncrementalEvidence:
    """Exact upkeep: the whole multiset is kept, and all pairs that a batch adds or removes are compared."""

    space: PredicateSpace
    rows: DataFrame | None = None
    multiset: DataFrame | None = None
    history: list[int] = field(default_factory=list)

    def _delta(self, old: DataFrame | None, batch: DataFrame) -> DataFrame:
        parts = [all_pair_bits(batch, batch, self.space)]
        if old is not None:
            parts += [all_pair_bits(old, batch, self.space), all_pair_bits(batch, old, self.space)]
        out = parts[0]
        for p in parts[1:]:
            out = out.unionByName(p)
        return out

    def _merge(self, delta: DataFrame, sign: int) -> DataFrame:
        words = [f"w{k}" for k in range(self.space.words)]
        signed = delta.withColumn("draws", F.col("draws") * sign)
        both = signed if self.multiset is None else self.multiset.unionByName(signed)
        return both.groupBy(*words).agg(F.sum("draws").alias("draws")).filter("draws <> 0")

    def insert(self, batch: DataFrame) -> DataFrame:
        """batch: __row, a number that no other row has, and the space's columns."""
        self.multiset = self._merge(self._delta(self.rows, batch), 1)
        self.rows = batch if self.rows is None else self.rows.unionByName(batch)
        return self.multiset

    def remove(self, batch: DataFrame) -> DataFrame:
        rest = self.rows.join(batch.select("__row"), "__row", "left_anti")
        self.multiset = self._merge(self._delta(rest, batch), -1)
        self.rows = rest
        return self.multiset
