"""Measures of quality, cost and upkeep."""

from __future__ import annotations

import math

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from pairlens.functions import posterior
from pairlens.operators.draws import region_sizes
from pairlens.operators.lattice import lattice_size
from pairlens.plans.state import ProfileState


def precision_recall(found: DataFrame, truth: DataFrame, on: str = "dc") -> DataFrame:
    """(n_found, n_true, n_hit, precision, recall, f1) of two sets of constraints in canonical text."""
    f, t = found.select(on).distinct(), truth.select(on).distinct()
    both = f.withColumn("f", F.lit(1)).join(t.withColumn("t", F.lit(1)), on, "full")
    row = both.agg(F.count("f").alias("n_found"), F.count("t").alias("n_true"), F.count_if(F.col("f").isNotNull() & F.col("t").isNotNull()).alias("n_hit"))
    row = row.withColumn("precision", F.try_divide("n_hit", "n_found")).withColumn("recall", F.try_divide("n_hit", "n_true"))
    return row.withColumn("f1", F.try_divide(2 * F.col("precision") * F.col("recall"), F.col("precision") + F.col("recall")))


def run_report(spark: SparkSession, state: ProfileState, seconds: float | None = None) -> DataFrame:
    """One row of a run's measures: constraints, candidates against the whole lattice, draws, evaluations, spread, state size."""
    from pairlens.plans.profiler import emitted

    top = max((c.level for c in state.candidates.values()), default=0)
    n = [c for c in state.candidates.values() if c.mask and c.n]
    spread = [float(v) for v in posterior.moments([c.n for c in n], [c.k for c in n])[1]] if n else []
    row = (
        len(emitted(state)), len(state.candidates), sum(lattice_size(state.space, k) for k in range(1, top + 1)), state.rounds, state.physical_draws, 2 * state.physical_draws, state.pair_evaluations,
        sum(c.status == "EXHAUSTED" for c in state.candidates.values()), state.truncated, int(state.options.get("fetch_jobs", 0)), sum(8 * len(c.counts) for c in state.candidates.values()), max(spread, default=0.0), seconds,
    )
    return spark.createDataFrame([row], "n_dcs INT, candidates INT, lattice BIGINT, rounds INT, physical_draws BIGINT, rows_fetched BIGINT, pair_evaluations BIGINT, exhausted INT, truncated BOOLEAN, fetch_jobs INT, tally_bytes BIGINT, max_var_lnp DOUBLE, seconds DOUBLE")


def coverage(intervals: list[tuple[float, float]], truth: float) -> float:
    """The share of intervals that hold the true value."""
    return sum(lo <= truth <= hi for lo, hi in intervals) / max(len(intervals), 1)


def region_chi2(counts: dict[str, int], n_old: int, n_new: int) -> float:
    """Chi-square of draws by region against the regions' areas (two degrees of freedom)."""
    size = region_sizes(n_old, n_new)
    n, total = sum(counts.values()), sum(size.values())
    return sum((counts.get(r, 0) - n * s / total) ** 2 / (n * s / total) for r, s in size.items() if s)


def churn(diff: dict[str, list[str]]) -> dict[str, int]:
    return {k: len(v) for k, v in diff.items()}


def spread_by_n(p: float, ns: list[int]) -> list[tuple[int, float]]:
    """The width of the 95 % interval of ln p at k = p n, by sample size."""
    out = []
    for n in ns:
        lo, hi = posterior.interval(n, round(p * n))
        out.append((n, float(math.log(hi) - math.log(max(lo, 1e-300)))))
    return out
