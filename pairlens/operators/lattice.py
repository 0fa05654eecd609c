"""The gated lattice of predicate sets: which supersets a related set lets in."""

from __future__ import annotations

from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from pairlens.functions.predicates import PredicateSpace

GATES = ("any_parent", "all_parents", "off")


def seed(space: PredicateSpace) -> list[int]:
    """The empty set and, admitted by it without evidence, all single predicates."""
    return [0, *sorted({space.canonical(1 << i) for i in range(len(space))})]


def supersets(mask: int, space: PredicateSpace) -> set[int]:
    """A set with one predicate more, on an attribute pair that it doesn't use, in canonical form. For single predicates, both ways of a mirror."""
    out = set()
    for m in {mask, space.mirror(mask)} - {None}:
        out |= {space.canonical(m | 1 << b) for b in space.bits(space.free(m))}
    return out


def expand(related: list[int], known, space: PredicateSpace, gate: str = "any_parent", is_related=None) -> list[int]:
    """New sets over related ones. all_parents: each subset of one predicate less must be related too (single predicates count as such)."""
    if gate not in GATES:
        raise ValueError(f"gates are {GATES}")
    fresh = {m for r in related for m in supersets(r, space)} - set(known)
    if gate == "all_parents" and is_related:
        fresh = {m for m in fresh if all(is_related(space.canonical(m & ~(1 << b))) for b in space.bits(m))}
    return sorted(fresh)


def expand_table(related: DataFrame, predicates: DataFrame, known: DataFrame) -> DataFrame:
    """The same over tables: related (bits ARRAY<INT>), predicates (bit, attribute), known (bits). A broadcast of the predicates, one de-duplication, one anti-join."""
    owner = predicates.select(F.col("bit").alias("b"), F.col("attribute").alias("a"))
    used = related.withColumn("b", F.explode("bits")).join(F.broadcast(owner), "b").groupBy("bits").agg(F.collect_set("a").alias("used"))
    more = used.crossJoin(F.broadcast(predicates.select("bit", "attribute"))).filter(~F.array_contains("used", F.col("attribute")))
    fresh = more.select(F.array_sort(F.array_append("bits", F.col("bit"))).alias("bits")).distinct()
    return fresh.join(known.select("bits"), "bits", "left_anti")


def lattice_size(space: PredicateSpace, level: int) -> int:
    """Sets of that many predicates without the gate, mirror images counted singly, for comparison; by counting choices of attribute slots."""
    slots: dict[int, int] = {}
    for r in space.rivals:
        slots[r] = r.bit_count()
    ways = [1] + [0] * level
    for size in slots.values():
        for k in range(level, 0, -1):
            ways[k] += ways[k - 1] * size
    return ways[level]
