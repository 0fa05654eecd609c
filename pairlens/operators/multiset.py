"""The evidence of all ordered pairs of distinct rows, counted without comparing pairs.

Of a pair, an attribute is in one of a few states: x < y, x = y, x > y, or a null; for nominal ones =, != or a null. Easier to count are pairs that are, in each attribute,
under one of "any", "both" (no null), "=" and "<": those in one group by the "=" attributes with the "<" ones in strict dominance. ">" , "!=" and null follow by subtraction, axis by axis.

Dominance goes by the bits of dense ranks: x < y exactly if, for one bit, the higher bits agree, x has 0 there and y has 1. So each "<" but one turns into further groups
and a side, one unit of work a bit, and the last one is a sort. N log N a unit; the units are spread over tasks. Ranks, 4 bytes a value, are broadcast; the driver collects 8.
"""

from __future__ import annotations

from collections.abc import Iterator
from dataclasses import dataclass
from itertools import product
from math import prod

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F
from pyspark.sql import types as T

from pairlens.functions.predicates import PredicateSpace

#: Units of work, beyond which a space is left to the comparing of pairs, and units a task takes at once.
UNITS, AT_ONCE = 20_000, 8
_LARGE = 1 << 61
_PLAIN = (T.ByteType, T.ShortType, T.IntegerType, T.LongType, T.FloatType, T.DoubleType, T.DateType, T.TimestampType, T.TimestampNTZType)


@dataclass
class Ranked:
    """Dense ranks by column, -1 for null, in the order of Spark's comparisons."""

    codes: dict[str, np.ndarray]
    sizes: dict[str, int]

    @property
    def n(self) -> int:
        return next(iter(self.codes.values())).size

    def has_null(self, c: str) -> bool:
        return bool((self.codes[c] < 0).any())


def ranked(df: DataFrame, columns: list[str]) -> Ranked:
    """Numbers and times come as they are; of other types, sorted distinct values are numbered and only the numbers come."""
    rows = df.select(*columns)
    for c in columns:
        if not isinstance(df.schema[c].dataType, _PLAIN):
            values = df.select(c).dropna().distinct().sort(c).select(c, F.monotonically_increasing_id().alias("__code"))
            rows = rows.join(values, c, "left").drop(c).withColumnRenamed("__code", c)
    table = rows.select(*columns).toArrow()
    codes, sizes = {}, {}
    for c in columns:
        col = table[c]
        if pa.types.is_temporal(col.type):
            col = col.cast(pa.int32() if pa.types.is_date32(col.type) else pa.int64())
        null = col.is_null().to_numpy()
        values, at = np.unique(col.drop_null().to_numpy(), return_inverse=True)
        codes[c], sizes[c] = np.full(null.size, -1, np.int32), values.size
        codes[c][~null] = at
    return Ranked(codes, sizes)


def _joined(key: np.ndarray, card: int, code: np.ndarray, size: int) -> tuple[np.ndarray, int]:
    """Group numbers by (key, code), below the returned number."""
    if card * size >= _LARGE:
        values, key = np.unique(key, return_inverse=True)
        card = values.size
    return key * size + code, card * size


def _across(group: np.ndarray, card: int, code: np.ndarray, size: int, side: np.ndarray) -> int:
    """Pairs in one group with x on side 0, y on side 1 and x.code < y.code."""
    if not group.size:
        return 0
    both = np.sort(_joined(group, card, 2 * code.astype(np.int64) + 1 - side, 2 * size)[0])  # of equal codes, side 1 comes first
    less = both & 1
    seen = np.cumsum(less)
    groups = both // (2 * size)
    starts = np.concatenate([[0], np.flatnonzero(groups[1:] != groups[:-1]) + 1])
    before = np.concatenate([[0], seen[starts[1:] - 1]])
    return int(seen[less == 0].sum()) - int((before * np.add.reduceat(1 - less, starts)).sum())


def _runs(values: np.ndarray) -> np.ndarray:
    """Sizes of the runs of equal values in sorted order."""
    v = np.sort(values)
    return np.diff(np.concatenate([[0], np.flatnonzero(v[1:] != v[:-1]) + 1, [v.size]])) if v.size else np.zeros(0, np.int64)


def count(data: Ranked, less: tuple[str, ...], equal: tuple[str, ...], both: tuple[str, ...], bits: list[tuple[int, ...]]) -> int:
    """Ordered pairs of distinct rows with x < y in all of ``less``, x = y in all of ``equal`` and no null in ``both``: the share of them that the given bits of all of ``less`` but the last decide."""
    keep = np.ones(data.n, bool)
    for c in (*less, *equal, *both):
        keep &= data.codes[c] >= 0
    group, card = np.zeros(int(keep.sum()), np.int64), 1
    for c in equal:
        group, card = _joined(group, card, data.codes[c][keep], data.sizes[c])
    if equal and less:  # rows alone in their group are in no pair
        if card > 4 * group.size + 1024:
            values, group = np.unique(group, return_inverse=True)
            card = values.size
        many = np.bincount(group, minlength=card)[group] > 1
        group = group[many]
        keep[np.flatnonzero(keep)[~many]] = False
    codes = {c: data.codes[c][keep] for c in less}
    if not less:
        runs = _runs(group)
        return int((runs * (runs - 1)).sum())
    *first, last = less
    if not first:
        runs, ties = _runs(group), _runs(_joined(group, card, codes[last], data.sizes[last])[0])
        return (int((runs * runs).sum()) - int((ties * ties).sum())) // 2
    total = 0
    for levels in bits:
        sides = [codes[c] >> b & 1 for c, b in zip(first, levels)]
        pick = np.ones(group.size, bool)
        for s in sides[1:]:
            pick &= s == sides[0]
        key, k = group[pick], card
        for c, b in zip(first, levels):
            key, k = _joined(key, k, codes[c][pick] >> b + 1, (data.sizes[c] >> b + 1) + 1)
        total += _across(key, k, codes[last][pick], data.sizes[last], sides[0][pick])
    return total


def _forms(space: PredicateSpace) -> dict[str, set[str]] | None:
    """Operators by attribute, if all predicates compare an attribute with itself."""
    if space.null_mode != "false" or any(p.kind != "pair" or p.a != p.b for p in space.predicates) or not space.predicates:
        return None
    ops: dict[str, set[str]] = {}
    for p in space.predicates:
        ops.setdefault(p.a, set()).add(p.op)
    return ops


def counted(df: DataFrame, space: PredicateSpace) -> list[tuple[int, int]] | None:
    """(evidence, pairs) of all ordered pairs of distinct rows; None for spaces with other predicates or with too many units."""
    ops = _forms(space)
    if ops is None:
        return None
    columns = list(ops)
    ordered = {c for c in columns if ops[c] - {"=", "!="}}
    if prod(3 if c in ordered else 2 for c in columns) > UNITS:
        return None
    spark, data = df.sparkSession, ranked(df, columns)
    axes = [["any", *(["both"] if data.has_null(c) else []), "=", *(["<"] if c in ordered else [])] for c in columns]
    height = {c: (data.sizes[c] - 1).bit_length() if data.sizes[c] > 1 else 0 for c in columns}
    if prod(map(len, axes)) > UNITS:
        return None
    cells, n_units = [], 0
    for at, how in enumerate(product(*axes)):
        less = sorted((c for c, h in zip(columns, how) if h == "<"), key=lambda c: height[c])
        n_units += max(1, prod(height[c] for c in less[:-1]))
        cells.append((at, tuple(less), tuple(c for c, h in zip(columns, how) if h == "="), tuple(c for c, h in zip(columns, how) if h == "both")))
    if n_units > UNITS:
        return None
    work = []
    for at, less, equal, both in cells:
        units = list(product(*(range(height[c]) for c in less[:-1])))
        if all(height[c] for c in less):  # a column of one value has nothing below another
            work += [(at, less, equal, both, units[i : i + AT_ONCE]) for i in range(0, len(units), AT_ONCE)]
    work = [work[i] for i in np.random.default_rng(0).permutation(len(work))]  # heavy ones are spread
    shared = spark.sparkContext.broadcast((data, work))

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        data, work = shared.value
        for batch in batches:
            mine = [work[i] for i in batch.column(0).to_pylist()]
            yield pa.RecordBatch.from_arrays([pa.array([w[0] for w in mine], pa.int64()), pa.array([count(data, *w[1:]) for w in mine], pa.int64())], ["at", "n"])

    tasks = min(len(work), 4 * spark.sparkContext.defaultParallelism)
    found = spark.range(0, len(work), 1, tasks).mapInArrow(run, "at BIGINT, n BIGINT").groupBy("at").agg(F.sum("n").alias("n")).collect()
    shared.destroy()
    pairs = np.zeros(prod(map(len, axes)), object)
    for r in found:
        pairs[r["at"]] = r["n"]
    return _evidence(pairs.reshape([len(a) for a in axes]), axes, columns, space)


#: Which operators hold in each state.
_HOLD = {"<": {"<", "<=", "!="}, "=": {"=", "<=", ">="}, ">": {">", ">=", "!="}, "!=": {"!="}, "null": set()}


def _evidence(pairs: np.ndarray, axes: list[list[str]], columns: list[str], space: PredicateSpace) -> list[tuple[int, int]]:
    states = []
    for i, axis in enumerate(axes):
        part = {h: np.take(pairs, j, i) for j, h in enumerate(axis)}
        full = part.get("both", part["any"])
        out = {"=": part["="]}
        if "<" in part:
            out |= {"<": part["<"], ">": full - part["<"] - part["="]}
        else:
            out["!="] = full - part["="]
        if "both" in part:
            out["null"] = part["any"] - full
        pairs = np.stack(list(out.values()), i)
        states.append(list(out))
    masks: dict[int, int] = {}
    for where, n in np.ndenumerate(pairs):
        if n:
            of = {c: _HOLD[states[i][s]] for i, (c, s) in enumerate(zip(columns, where))}
            m = sum(1 << b for b, p in enumerate(space.predicates) if p.op in of[p.a])
            masks[m] = masks.get(m, 0) + int(n)
    return list(masks.items())
