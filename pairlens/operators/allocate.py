"""The budget of a round among candidates, by the width of their distributions."""

from __future__ import annotations

import numpy as np
from pyspark.sql import DataFrame, Window
from pyspark.sql import functions as F

from pairlens.functions import posterior

WEIGHTS = ("variance", "uniform", "threshold")


def weights(n, k, eps: float, how: str = "variance", prior=posterior.JEFFREYS) -> np.ndarray:
    """variance: Var[ln p]; uniform: 1; threshold: the doubt about p <= eps, c (1 - c)."""
    if how == "variance":
        return posterior.moments(n, k, prior)[1]
    if how == "uniform":
        return np.ones(np.shape(n))
    if how == "threshold":
        c = posterior.p_below(n, k, eps, prior)
        return c * (1 - c) + 1e-6
    raise ValueError(f"weights are {WEIGHTS}")


def shares(w: np.ndarray, budget: int, step: int = 1) -> np.ndarray:
    """The budget in proportion to w, in whole steps, by largest remainders."""
    units = budget // step
    if not len(w) or units <= 0 or not np.sum(w):
        return np.zeros(len(w), int)
    exact = units * np.asarray(w, float) / np.sum(w)
    out = np.floor(exact).astype(int)
    out[np.argsort(-(exact - out), kind="stable")[: units - out.sum()]] += 1
    return out * step


def allocate(candidates: DataFrame, budget: int, weight: str = "var_lnp") -> DataFrame:
    """Add dn to open candidates (dc_id, weight column): the same rule over a table; the ranks that settle remainders are taken by bucket of remainder."""
    total = candidates.agg(F.sum(weight).alias("__w"))
    rows = candidates.crossJoin(F.broadcast(total)).withColumn("__e", F.lit(budget) * F.col(weight) / F.col("__w")).withColumn("__f", F.floor("__e"))
    left = rows.agg((F.lit(budget) - F.sum("__f")).alias("__left"))
    by_rest = Window.orderBy(F.desc("__r"), "dc_id")  # candidates number max_candidates at most
    rows = rows.withColumn("__r", F.col("__e") - F.col("__f")).withColumn("__k", F.row_number().over(by_rest)).crossJoin(F.broadcast(left))
    return rows.withColumn("dn", (F.col("__f") + (F.col("__k") <= F.col("__left")).cast("int")).cast("bigint")).select(*candidates.columns, "dn")
