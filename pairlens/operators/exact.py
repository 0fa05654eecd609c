"""Exact numbers of ordered pairs of distinct rows that satisfy a constraint's predicates; without looking at pairs where that can be had.

A null in a column that a predicate uses makes the predicate false, so such rows are left out first.
"""

from __future__ import annotations

from collections.abc import Iterator
from decimal import Decimal
from itertools import combinations

import numpy as np
import pyarrow as pa
from pyspark.sql import Column, DataFrame, Window
from pyspark.sql import functions as F

from pairlens.functions.predicates import Dc, PredicateSpace
from pairlens.operators import multiset

BUCKETS, MAX_BUCKETS, BUCKET_ROWS = 64, 1024, 250_000


def _pairs(c: Column) -> Column:
    return _wide(c) * (_wide(c) - 1)


def _wide(c: Column) -> Column:
    """A count whose square doesn't overflow."""
    return c.cast("decimal(19,0)")


def exact_agree(df: DataFrame, cols: list[str]) -> DataFrame:
    """(n_pairs): pairs that agree on all the columns; one shuffle of group counts, with map-side combining."""
    groups = df.select(*cols).dropna().groupBy(*cols).agg(F.count("*").alias("c")) if cols else df.agg(F.count("*").alias("c"))
    return groups.agg(F.coalesce(F.sum(_pairs(F.col("c"))), F.lit(0)).cast("bigint").alias("n_pairs"))


def exact_eq_neq(df: DataFrame, eq: list[str], neq: list[str]) -> DataFrame:
    """(n_pairs): pairs that agree on all of eq and differ on each of neq: inclusion and exclusion over one set of grouping sets."""
    cols = [*eq, *neq]
    rows = df.select(*cols).dropna()
    sets = [[*eq, *s] for k in range(len(neq) + 1) for s in combinations(neq, k)]
    if not neq:
        return exact_agree(df, eq)
    sign = F.lit(1)
    for c in neq:
        sign = sign * F.when(F.grouping(c) == 0, -1).otherwise(1)
    counted = rows.groupingSets([[F.col(c) for c in s] for s in sets], *[F.col(c) for c in cols]).agg(F.count("*").alias("c"), sign.alias("s"))
    return counted.agg(F.coalesce(F.sum(F.col("s") * (_wide(F.col("c")) * _wide(F.col("c")))), F.lit(0)).cast("bigint").alias("n_pairs"))


def exact_one_order(df: DataFrame, eq: list[str], col: str, strict: bool = True) -> DataFrame:
    """(n_pairs): pairs that agree on eq with x.col < y.col, which are as many as with >; with strict=False, <=."""
    by = df.select(*eq, col).dropna().groupBy(*eq, col).agg(F.count("*").alias("c"))
    outer = by.groupBy(*eq).agg(F.sum("c").alias("n"), F.sum(_wide(F.col("c")) * _wide(F.col("c"))).alias("q"), F.sum(_pairs(F.col("c"))).alias("t"))
    less = (_wide(F.col("n")) * _wide(F.col("n")) - F.col("q")) / 2
    return outer.agg(F.coalesce(F.sum(less if strict else less + F.col("t")), F.lit(0)).cast("bigint").alias("n_pairs"))


def descents(b: np.ndarray) -> int:
    """Pairs i < j with b[i] > b[j], by merging."""
    n, total = b.size, 0
    if n < 2:
        return 0
    if n <= 48:
        return int(np.triu(b[:, None] > b[None, :], 1).sum())
    half = n // 2
    left, right = np.sort(b[:half]), b[half:]
    total = int((half - np.searchsorted(left, right, "right")).sum())
    return total + descents(b[:half]) + descents(right)


def _descents_by_run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
    """The sum of descents of ``__b`` over runs of equal ``g``; a run may go on in the next batches, whose parts are joined when it ends."""
    total, last, parts = 0, None, []
    for batch in batches:
        g, b = batch.column(0).to_numpy(), batch.column(1).to_numpy(zero_copy_only=False)
        cut = [0, *(np.flatnonzero(g[1:] != g[:-1]) + 1).tolist(), g.size]
        for x, y in zip(cut, cut[1:]):
            if y > x:
                if last is None or g[x] != last:
                    total += descents(np.concatenate(parts)) if parts else 0
                    parts, last = [], g[x]
                parts.append(b[x:y])
    total += descents(np.concatenate(parts)) if parts else 0
    yield pa.RecordBatch.from_arrays([pa.array([total], pa.int64())], ["n"])


def _placed(df: DataFrame, column: str, cuts: list[float], to: str) -> DataFrame:
    """Add the number of cuts that are at or below the column: a binary search in the JVM."""
    from pyspark.ml.feature import Bucketizer

    splits = [-float("inf"), *sorted(set(map(float, cuts))), float("inf")]
    return Bucketizer(splits=splits, inputCol=column, outputCol=to, handleInvalid="keep").transform(df).withColumn(to, F.col(to).cast("int")) if len(splits) > 2 else df.withColumn(to, F.lit(0))


def exact_two_order(df: DataFrame, eq: list[str], a: str, b: str, same: bool = False, buckets: int | None = None) -> DataFrame:
    """(n_pairs): pairs that agree on eq with x.a < y.a and x.b > y.b (same: x.b < y.b), in N log N.

    Rows go to cells of a-bucket and b-bucket. Pairs in other rows and columns of cells are counted from the cells' counts alone;
    those of one a-bucket, and those of one b-bucket but different a-buckets, by merging within the bucket. Buckets grow with the rows (BUCKET_ROWS each), up to MAX_BUCKETS;
    without eq the grid of cells, MAX_BUCKETS^2 numbers at most, is summed on the driver.
    """
    sign = -1 if same else 1
    types = dict(df.dtypes)
    exact = lambda c: F.unix_micros(F.col(c).cast("timestamp")) if types[c].startswith("timestamp") else F.unix_date(c) if types[c] == "date" else F.col(c)
    rows = df.select(*eq, exact(a).alias("__a"), (exact(b) * sign).alias("__b")).dropna()
    rows = rows.withColumn("__x", F.col("__a").cast("double")).withColumn("__y", F.col("__b").cast("double"))
    if buckets is None:
        buckets = BUCKETS if eq else min(MAX_BUCKETS, max(BUCKETS, -(-df.count() // BUCKET_ROWS)))
    cuts = rows.stat.approxQuantile(["__x", "__y"], [i / buckets for i in range(1, buckets)], min(0.001, 0.1 / buckets)) if buckets > 1 else [[], []]
    cells = _placed(_placed(rows, "__x", cuts[0], "__i"), "__y", cuts[1], "__j")
    counts = cells.groupBy(*eq, "__i", "__j").agg(F.count("*").alias("c"))
    if eq:  # cells of a smaller a-bucket and a greater b-bucket of the same group
        left = counts.select(*eq, F.col("__i").alias("i"), F.col("__j").alias("j"), F.col("c").alias("d"))
        far = counts.join(left, eq).filter((F.col("i") < F.col("__i")) & (F.col("j") > F.col("__j"))).agg(F.sum(_wide(F.col("c")) * _wide(F.col("d"))).alias("n"))
    else:
        grid = np.zeros((buckets + 1, buckets + 2), object)
        for r in counts.toArrow().to_pylist():
            grid[r["__i"], r["__j"]] = r["c"]
        # above[i, j]: rows of smaller a-buckets and of b-buckets from j on
        above = np.cumsum(np.cumsum(grid[:, ::-1], 1)[:, ::-1], 0)
        n = int((grid[1:, :-1] * above[:-1, 1:]).sum())
        far = df.sparkSession.createDataFrame([(Decimal(n),)], "n decimal(38,0)")

    def within(bucket: str, order: list[str]) -> DataFrame:
        keyed = cells.select(F.xxhash64(*eq, F.col(bucket)).alias("g"), *dict.fromkeys([*order, "__b"]))
        return keyed.repartition("g").sortWithinPartitions("g", *order).select("g", "__b").mapInArrow(_descents_by_run, "n bigint")

    parts = far.unionByName(within("__i", ["__a", "__b"])).unionByName(within("__j", ["__i", "__b"]))
    return parts.agg(F.coalesce(F.sum("n"), F.lit(0)).cast("bigint").alias("n_pairs"))


def exact_bruteforce(df: DataFrame, dc: Dc, max_pairs: int = 1_000_000_000, null_mode: str = "false") -> DataFrame:
    """(n_pairs) of any constraint by comparing all pairs; refuses tables that are too large. Rows are told apart by their place, so duplicates count as distinct."""
    n = df.count()
    if n * max(n - 1, 0) > max_pairs:
        raise ValueError(f"{n} rows make {n * (n - 1)} pairs; more than {max_pairs}")
    cols = sorted({c for p in dc.predicates for c in p.attributes})
    rows = numbered(df, cols)
    pairs = rows.alias("x").crossJoin(rows.alias("y")).filter("x.__row <> y.__row")
    return pairs.filter(dc.column("x", "y", null_mode)).agg(F.count("*").alias("n_pairs"))


def exact_all_pairs(df: DataFrame, dc: Dc) -> DataFrame:
    """(n_pairs) of any constraint over all pairs of distinct rows: from their evidence, which is counted at any number of rows; where the constraint's predicates don't allow that, by comparing."""
    space = PredicateSpace(tuple(dict.fromkeys(dc.predicates)))
    evidence = multiset.counted(df, space)
    if evidence is None:
        return exact_bruteforce(df, dc)
    full = (1 << len(space)) - 1
    return df.sparkSession.createDataFrame([(sum(n for m, n in evidence if m == full),)], "n_pairs BIGINT")


def numbered(df: DataFrame, cols: list[str]) -> DataFrame:
    """Rows with a number each, for small tables: the number is part of a local copy, so both sides of a self-join see the same one."""
    rows = [(i, *r) for i, r in enumerate(df.select(*cols).collect())]
    from pyspark.sql import types as T

    return df.sparkSession.createDataFrame(rows, T.StructType([T.StructField("__row", T.LongType()), *[df.schema[c] for c in cols]]))


def exact_count(df: DataFrame, dc: Dc, max_pairs: int = 1_000_000_000) -> DataFrame:
    """(n_pairs) by the cheapest way that the constraint's form allows."""
    if all(p.kind == "pair" and p.a == p.b for p in dc.predicates):
        eq = [p.a for p in dc.predicates if p.op == "="]
        neq = [p.a for p in dc.predicates if p.op == "!="]
        order = [p for p in dc.predicates if p.op not in ("=", "!=")]
        if not order:
            return exact_eq_neq(df, eq, neq)
        if not neq and len(order) == 1:
            return exact_one_order(df, eq, order[0].a, order[0].op in ("<", ">"))
        if not neq and len(order) == 2 and all(p.op in ("<", ">") for p in order):
            return exact_two_order(df, eq, order[0].a, order[1].a, same=order[0].op == order[1].op)
    return exact_bruteforce(df, dc, max_pairs)


def violating_pairs(df: DataFrame, dc: Dc, key: str, limit: int | None = None) -> DataFrame:
    """(kx, ky) of the offending pairs: equalities are join keys, the rest is filtered within them."""
    cols = sorted({key, *(c for p in dc.predicates for c in p.attributes)})
    x, y = df.select(*cols).alias("x"), df.select(*cols).alias("y")
    out = x.join(y, dc.column("x", "y") & (F.col(f"x.{key}") != F.col(f"y.{key}"))).select(F.col(f"x.{key}").alias("kx"), F.col(f"y.{key}").alias("ky"))
    return out if limit is None else out.orderBy("kx", "ky").limit(limit)


def top_violators(df: DataFrame, dc: Dc, key: str, k: int) -> DataFrame:
    """(key, n_violations): the k rows in most offending pairs, on either side. With = and != only, from group counts; else the pairs are made."""
    if all(p.kind == "pair" and p.a == p.b and p.op in ("=", "!=") and (p.a != key or p.op == "!=") for p in dc.predicates):
        eq = list(dict.fromkeys(p.a for p in dc.predicates if p.op == "="))
        counted = _violations_by_key(df, eq, [c for c in dict.fromkeys(p.a for p in dc.predicates if p.op == "!=") if c != key], key)
    else:
        counted = violating_pairs(df, dc, key).select(F.explode(F.array("kx", "ky")).alias(key)).groupBy(key).agg(F.count("*").alias("n_violations"))
    return counted.orderBy(F.desc("n_violations"), key).limit(k)


def _violations_by_key(df: DataFrame, eq: list[str], neq: list[str], key: str) -> DataFrame:
    """(key, n_violations) above 0 of pairs that agree on all of eq and differ on each of neq and on the key: inclusion and exclusion over the counts of groups.

    Each pair counts for both of its rows, once a direction. Rows of one key, where it has several, are taken out by counts within the key.
    """
    rows = df.select(*eq, *neq, key).dropna()
    by = rows.repartition(key).groupBy(key, *eq, *neq).agg(F.count("*").alias("__c"))  # what follows within a key needs no further shuffle
    n = F.lit(0)
    for i, some in enumerate(s for j in range(len(neq) + 1) for s in combinations(neq, j)):
        on = [*eq, *some]
        total = rows.groupBy(*on).agg(F.count("*").alias(f"__t{i}"))
        by = by.withColumn(f"__o{i}", F.sum("__c").over(Window.partitionBy(key, *on)))
        by = by.join(total, on) if on else by.crossJoin(total)
        n = n + (-1) ** len(some) * (F.col(f"__t{i}") - F.col(f"__o{i}"))
    return by.groupBy(key).agg(F.sum(2 * F.col("__c") * n).alias("n_violations")).filter("n_violations > 0")


def exact_uccs(df: DataFrame, columns: list[str] | None = None) -> DataFrame:
    """(column, n_rows, n_distinct, is_key) of single columns, in one pass."""
    cols = columns or [c for c, t in df.dtypes if not t.startswith("map")]
    row = df.agg(F.count("*").alias("n"), *[F.count_distinct(F.col(c)).alias(f"d_{c}") for c in cols])
    stack = ", ".join(f"'{c}', `d_{c}`" for c in cols)
    return row.selectExpr("n AS n_rows", f"stack({len(cols)}, {stack}) AS (column, n_distinct)").select("column", "n_rows", "n_distinct", (F.col("n_rows") == F.col("n_distinct")).alias("is_key"))


def exact_fds(df: DataFrame, pairs: list[tuple[str, str]]) -> DataFrame:
    """(lhs, rhs, violating_pairs, holds) of dependencies between single columns."""
    parts = [exact_eq_neq(df, [a], [b]).select(F.lit(a).alias("lhs"), F.lit(b).alias("rhs"), F.col("n_pairs").alias("violating_pairs")) for a, b in pairs]
    out = parts[0]
    for p in parts[1:]:
        out = out.unionByName(p)
    return out.withColumn("holds", F.col("violating_pairs") == 0)


def exact_ods(df: DataFrame, pairs: list[tuple[str, str]]) -> DataFrame:
    """(lhs, rhs, holds): whether a greater lhs never has a lesser rhs, by one pass over range partitions of lhs, of any ordered type, with a running maximum in each and a check across their few ends."""
    parts, ranges = [], max(BUCKETS, int(df.sparkSession.conf.get("spark.sql.shuffle.partitions")))
    for a, b in pairs:
        by = df.select(F.col(a).alias("a"), F.col(b).alias("b")).dropna().groupBy("a").agg(F.min("b").alias("lo"), F.max("b").alias("hi"))
        w = Window.partitionBy("k").orderBy("a").rowsBetween(Window.unboundedPreceding, -1)
        rows = by.repartitionByRange(ranges, "a").withColumn("k", F.spark_partition_id())
        inner = rows.withColumn("m", F.max("hi").over(w)).groupBy("k").agg(F.min("lo").alias("lo"), F.max("hi").alias("hi"), F.coalesce(F.bool_or(F.col("m") > F.col("lo")), F.lit(False)).alias("bad"))
        across = inner.withColumn("m", F.max("hi").over(Window.orderBy("k").rowsBetween(Window.unboundedPreceding, -1)))  # a row a range
        parts.append(across.agg(F.coalesce(F.bool_or(F.col("bad") | F.coalesce(F.col("m") > F.col("lo"), F.lit(False))), F.lit(False)).alias("bad")).select(F.lit(a).alias("lhs"), F.lit(b).alias("rhs"), (~F.col("bad")).alias("holds")))
    out = parts[0]
    for p in parts[1:]:
        out = out.unionByName(p)
    return out
