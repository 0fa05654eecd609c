"""Uniform draws of ordered pairs of distinct rows, by counter: draw i is a function of (seed, i) alone.

So any part of a sequence can be made again at any time, on any executor: for retries, for later candidates, and to find the draws that a deletion hits.
"""

from __future__ import annotations

from pyspark.sql import Column, DataFrame, SparkSession
from pyspark.sql import functions as F

SEED = 7
_LIMIT = 1 << 60


def hashed(draw: Column, side: str, seed: int = SEED, method: str = "md5") -> Column:
    """A number in [0, 2^60) for a draw and a side. md5 is the same in every engine, xxhash64 is faster."""
    if method == "md5":
        return F.conv(F.substring(F.md5(F.concat_ws("|", F.lit(str(seed)), draw.cast("string"), F.lit(side))), 1, 15), 16, 10).cast("bigint")
    return F.xxhash64(F.lit(seed), draw, F.lit(side)).bitwiseAND(F.lit(_LIMIT - 1))


def draw_pairs(spark: SparkSession, n_rows: int, start: int, stop: int, seed: int = SEED, method: str = "md5", base: int = 0) -> DataFrame:
    """(draw_no, rx, ry) for draws start..stop - 1: uniform over the n (n - 1) ordered pairs off the diagonal. Reads no data."""
    if n_rows < 2:
        return spark.range(0).select(F.col("id").alias("draw_no"), F.col("id").alias("rx"), F.col("id").alias("ry"))
    rx = F.pmod(hashed(F.col("draw_no"), "x", seed, method), F.lit(n_rows))
    step = F.pmod(hashed(F.col("draw_no"), "y", seed, method), F.lit(n_rows - 1))
    d = spark.range(start, stop).withColumnRenamed("id", "draw_no").withColumn("rx", rx).withColumn("ry", F.pmod(F.col("rx") + 1 + step, F.lit(n_rows)))
    return d.select("draw_no", (F.col("rx") + base).alias("rx"), (F.col("ry") + base).alias("ry")) if base else d


def region_sizes(n_old: int, n_new: int) -> dict[str, int]:
    """Pairs of D' x D' outside D x D, by part; exact at any size, as Python integers."""
    m = n_new - n_old
    return {"new_old": m * n_old, "old_new": n_old * m, "new_new": m * (m - 1)}


def draw_region(spark: SparkSession, n_old: int, n_new: int, start: int, stop: int, seed: int = SEED, method: str = "md5") -> DataFrame:
    """(draw_no, region, rx, ry): uniform over the pairs that n_new - n_old appended rows add. Each part has its share of draws in the mean."""
    m, size = n_new - n_old, region_sizes(n_old, n_new)
    total = sum(size.values())
    if m <= 0 or total == 0:
        return spark.range(0).select(F.col("id").alias("draw_no"), F.lit("none").alias("region"), F.col("id").alias("rx"), F.col("id").alias("ry"))
    # region by a fraction of 2^60, so that sizes beyond BIGINT do no harm
    cut1, cut2 = size["new_old"] * _LIMIT // total, (size["new_old"] + size["old_new"]) * _LIMIT // total
    h = lambda side: hashed(F.col("draw_no"), side, seed, method)
    new_x, old = F.pmod(h("x"), F.lit(m)), F.pmod(h("y"), F.lit(max(n_old, 1)))
    other = F.pmod(new_x + 1 + F.pmod(h("y"), F.lit(max(m - 1, 1))), F.lit(m))
    d = spark.range(start, stop).withColumnRenamed("id", "draw_no").withColumn("__r", h("r"))
    region = F.when(F.col("__r") < cut1, "new_old").when(F.col("__r") < cut2, "old_new").otherwise("new_new")
    return d.withColumn("region", region).select(
        "draw_no", "region", F.when(F.col("region") == "old_new", old).otherwise(new_x + n_old).alias("rx"), F.when(F.col("region") == "new_old", old).when(F.col("region") == "old_new", new_x + n_old).otherwise(other + n_old).alias("ry")
    )


def draw_agreeing(df: DataFrame, attrs: list[str], key: str, start: int, stop: int, seed: int = SEED) -> DataFrame:
    """(draw_no, kx, ky): uniform over ordered pairs of distinct rows that agree on ``attrs`` (a focused sample, never mixed with uniform tallies).

    Groups are weighted by c (c - 1); one aggregate, then a range join of draws to groups by cumulated weight, and to rows by their number in the group.
    """
    from pyspark.sql import Window

    spark = df.sparkSession
    rows = df.select(key, *attrs).dropna(subset=attrs).withColumn("__at", F.row_number().over(Window.partitionBy(*attrs).orderBy(key)) - 1)
    groups = rows.groupBy(*attrs).agg(F.count("*").alias("__c")).filter("__c > 1").withColumn("__w", F.col("__c") * (F.col("__c") - 1))
    # cumulated weights by hash bucket, so that no window runs over all groups in one task
    bucketed = groups.withColumn("__b", F.pmod(F.xxhash64(*attrs), F.lit(256)).cast("int"))
    before = Window.orderBy("__b").rowsBetween(Window.unboundedPreceding, -1)
    base = bucketed.groupBy("__b").agg(F.sum("__w").alias("__s")).withColumn("__base", F.coalesce(F.sum("__s").over(before), F.lit(0)))
    total = base.agg(F.sum("__s")).first()[0] or 0
    if not total:
        return spark.range(0).select(F.col("id").alias("draw_no"), F.lit(None).cast(df.schema[key].dataType).alias("kx"), F.lit(None).cast(df.schema[key].dataType).alias("ky"))
    inner = Window.partitionBy("__b").orderBy(*attrs).rowsBetween(Window.unboundedPreceding, -1)
    spans = bucketed.join(F.broadcast(base.select("__b", "__base")), "__b").withColumn("__lo", F.col("__base") + F.coalesce(F.sum("__w").over(inner), F.lit(0)))
    draws = spark.range(start, stop).withColumnRenamed("id", "draw_no").withColumn("__t", F.pmod(hashed(F.col("draw_no"), "g", seed), F.lit(total)))
    placed = spans.join(F.broadcast(draws), (F.col("__t") >= F.col("__lo")) & (F.col("__t") < F.col("__lo") + F.col("__w")))
    i = F.pmod(hashed(F.col("draw_no"), "x", seed), F.col("__c"))
    placed = placed.withColumn("__i", i).withColumn("__j", F.pmod(F.col("__i") + 1 + F.pmod(hashed(F.col("draw_no"), "y", seed), F.col("__c") - 1), F.col("__c"))).select("draw_no", *attrs, "__i", "__j")
    x = rows.select(*attrs, F.col("__at").alias("__i"), F.col(key).alias("kx"))
    y = rows.select(*attrs, F.col("__at").alias("__j"), F.col(key).alias("ky"))
    return placed.join(x, [*attrs, "__i"]).join(y, [*attrs, "__j"]).select("draw_no", "kx", "ky")


def focused_tally(df: DataFrame, attrs: list[str], key: str, predicate: str, n: int, seed: int = SEED) -> tuple[int, int]:
    """(k, n): of n draws among the pairs that agree on ``attrs``, those that satisfy a predicate, i.e. a tally of p(predicate | agreement); not to be mixed with uniform tallies."""
    from pairlens.functions.predicates import Predicate

    p = Predicate.parse(predicate)
    cols = sorted(p.attributes)
    d = draw_agreeing(df, attrs, key, 0, n, seed)
    side = lambda name: df.select(F.col(key).alias(f"k{name}"), F.struct(*cols).alias(name))
    row = d.join(side("x"), "kx").join(side("y"), "ky").agg(F.count_if(p.column()).alias("k"), F.count("*").alias("n")).first()
    return row.k, row.n
