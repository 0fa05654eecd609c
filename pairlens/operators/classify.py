"""The kinds of constraints: keys, functional and order dependencies, their conditional forms, and the rest."""

from __future__ import annotations

from pyspark.sql import Column, DataFrame, SparkSession
from pyspark.sql import functions as F

from pairlens.functions.predicates import Dc

PRED = "STRUCT<a: STRING, op: STRING, b: STRING, kind: STRING>"


def dc_table(spark: SparkSession, dcs: list[str | Dc]) -> DataFrame:
    """(dc_id, preds) of constraints in text or as objects."""
    parsed = [Dc.parse(d) if isinstance(d, str) else d for d in dcs]
    return spark.createDataFrame([(i, [(p.a, p.op, p.b, p.kind) for p in d.predicates]) for i, d in enumerate(parsed)], f"dc_id INT, preds ARRAY<{PRED}>")


def classify(dcs: DataFrame) -> DataFrame:
    """Add kind (UCC, FD, OD, CFD, COD, CUCC, DC), lhs and rhs to (dc_id, preds): higher-order functions over the predicate array, no shuffle."""
    pairs = F.filter("preds", lambda p: p["kind"] != "constant")
    const = F.size(F.filter("preds", lambda p: p["kind"] == "constant")) > 0
    own = F.forall(pairs, lambda p: (p["a"] == p["b"]) & (p["kind"] == "pair"))
    of = lambda ops: F.transform(F.filter(pairs, lambda p: p["op"].isin(*ops)), lambda p: p["a"])
    eq, ne, order = of(("=",)), of(("!=",)), of(("<", "<=", ">", ">="))
    n_eq, n_ne, n_or = F.size(eq), F.size(ne), F.size(order)
    base: Column = (
        F.when(~own, "DC")
        .when((n_eq > 0) & (n_ne == 0) & (n_or == 0), "UCC")
        .when((n_eq > 0) & (n_ne == 1) & (n_or == 0), "FD")
        .when((n_eq == 0) & (n_ne == 0) & (n_or == 2), "OD")
        .otherwise("DC")
    )
    kind = F.when(const & (base != "DC"), F.concat(F.lit("C"), base)).otherwise(base)
    return dcs.withColumn("kind", kind).withColumn("lhs", F.array_sort(F.when(base == "OD", F.slice(order, 1, 1)).otherwise(eq))).withColumn("rhs", F.when(base == "OD", F.slice(order, 2, 1)).when(base == "FD", ne).otherwise(F.array_except(order, F.array().cast("array<string>"))))


def of_kind(classified: DataFrame, *kinds: str) -> DataFrame:
    return classified.filter(F.col("kind").isin(*kinds))
