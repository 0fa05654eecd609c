"""The distribution of ln p behind a tally (n, k): Beta posterior moments, tail probabilities, quantiles and decisions.

The same formulas come as NumPy functions for the driver's few candidates, as columns inside code generation for large candidate
tables, and as an Arrow UDF for the incomplete beta function, which Spark lacks.
"""

from __future__ import annotations

import math

import numpy as np
import pandas as pd
from pyspark.sql import Column, DataFrame, SparkSession
from pyspark.sql import functions as F

JEFFREYS, UNIFORM = (0.5, 0.5), (1.0, 1.0)
_SHIFT = 10


def digamma(x):
    x = np.asarray(x, float)
    out = np.zeros_like(x)
    for j in range(_SHIFT):
        out -= 1 / (x + j)
    y = x + _SHIFT
    r = 1 / (y * y)
    return out + np.log(y) - 0.5 / y - r * (1 / 12 - r * (1 / 120 - r * (1 / 252 - r * (1 / 240 - r / 132))))


def trigamma(x):
    x = np.asarray(x, float)
    out = np.zeros_like(x)
    for j in range(_SHIFT):
        out += 1 / (x + j) ** 2
    y = x + _SHIFT
    r = 1 / (y * y)
    return out + (1 + 0.5 / y + r * (1 / 6 - r * (1 / 30 - r * (1 / 42 - r / 30)))) / y


def _column_series(x: Column, which: str) -> Column:
    y = x + F.lit(float(_SHIFT))
    r = 1 / (y * y)
    if which == "digamma":
        head = F.ln(y) - 0.5 / y - r * (1 / 12 - r * (1 / 120 - r * (1 / 252 - r * (1 / 240 - r / 132))))
        for j in range(_SHIFT):
            head = head - 1 / (x + float(j))
        return head
    head = (1 + 0.5 / y + r * (1 / 6 - r * (1 / 30 - r * (1 / 42 - r / 30)))) / y
    for j in range(_SHIFT):
        head = head + 1 / ((x + float(j)) * (x + float(j)))
    return head


def mean_lnp(n: Column, k: Column, prior: tuple[float, float] = JEFFREYS) -> Column:
    a, b = prior
    return _column_series(k + F.lit(a), "digamma") - _column_series(n + F.lit(a + b), "digamma")


def var_lnp(n: Column, k: Column, prior: tuple[float, float] = JEFFREYS) -> Column:
    a, b = prior
    return _column_series(k + F.lit(a), "trigamma") - _column_series(n + F.lit(a + b), "trigamma")


def moments(n, k, prior: tuple[float, float] = JEFFREYS) -> tuple[np.ndarray, np.ndarray]:
    """(mean, variance) of ln p."""
    a, b = prior
    n, k = np.asarray(n, float), np.asarray(k, float)
    return digamma(k + a) - digamma(n + a + b), trigamma(k + a) - trigamma(n + a + b)


_lgamma = np.vectorize(math.lgamma, otypes=[float])


def beta_cdf(x, a, b):
    """The regularised incomplete beta function by its continued fraction."""
    x, a, b = np.broadcast_arrays(np.asarray(x, float), np.asarray(a, float), np.asarray(b, float))
    swap = x > (a + 1) / (a + b + 2)
    p, q, t = np.where(swap, b, a), np.where(swap, a, b), np.where(swap, 1 - x, x)
    tiny = 1e-300
    with np.errstate(divide="ignore", invalid="ignore"):
        front = np.exp(_lgamma(p + q) - _lgamma(p) - _lgamma(q) + p * np.log(np.maximum(t, tiny)) + q * np.log(np.maximum(1 - t, tiny))) / p
        c, d = np.ones_like(t), 1 - (p + q) * t / (p + 1)
        d = 1 / np.where(np.abs(d) < tiny, tiny, d)
        h = d.copy()
        for m in range(1, 400):
            for step in (m * (q - m) * t / ((p + 2 * m - 1) * (p + 2 * m)), -(p + m) * (p + q + m) * t / ((p + 2 * m) * (p + 2 * m + 1))):
                d = 1 + step * d
                d = 1 / np.where(np.abs(d) < tiny, tiny, d)
                c = 1 + step / np.where(np.abs(c) < tiny, tiny, c)
                c = np.where(np.abs(c) < tiny, tiny, c)
                h = h * d * c
            if np.all(np.abs(d * c - 1) < 1e-15):
                break
    out = np.where(t <= 0, 0.0, front * h)
    return np.clip(np.where(swap, 1 - out, out), 0, 1)


def p_below(n, k, eps, prior: tuple[float, float] = JEFFREYS, method: str = "beta"):
    """Pr(p <= eps) by the Beta posterior, or by a normal approximation on ln p."""
    a, b = prior
    n, k = np.asarray(n, float), np.asarray(k, float)
    if method == "normal":
        m, v = moments(n, k, prior)
        return 0.5 * (1 + np.vectorize(math.erf, otypes=[float])((math.log(eps) - m) / np.sqrt(2 * v)))
    return beta_cdf(eps, k + a, n - k + b)


def beta_ppf(q, a, b):
    """Quantiles by bisection on ln p, which also resolves p near 0."""
    q, a, b = np.broadcast_arrays(np.asarray(q, float), np.asarray(a, float), np.asarray(b, float))
    lo, hi = np.full(q.shape, -700.0), np.zeros(q.shape)
    for _ in range(80):
        mid = (lo + hi) / 2
        low = beta_cdf(np.exp(mid), a, b) < q
        lo, hi = np.where(low, mid, lo), np.where(low, hi, mid)
    return np.exp((lo + hi) / 2)


def interval(n, k, confidence: float = 0.95, prior: tuple[float, float] = JEFFREYS):
    """The central credible interval of p."""
    a, b = np.asarray(k, float) + prior[0], np.asarray(n, float) - np.asarray(k, float) + prior[1]
    return beta_ppf((1 - confidence) / 2, a, b), beta_ppf((1 + confidence) / 2, a, b)


def decide(n, k, eps: float, confidence: float, prior: tuple[float, float] = JEFFREYS, method: str = "beta") -> np.ndarray:
    """BELOW, ABOVE or OPEN for each tally."""
    c = p_below(n, k, eps, prior, method)
    return np.where(c >= confidence, "BELOW", np.where(c <= 1 - confidence, "ABOVE", "OPEN"))


def draws_for_zero(eps: float, confidence: float) -> int:
    """Draws without a hit after which p <= eps is sure at that confidence under a likelihood bound; it depends on eps alone."""
    return math.ceil(math.log(1 - confidence) / math.log1p(-eps))


def posterior(df: DataFrame, eps: float, confidence: float = 0.95, prior: tuple[float, float] = JEFFREYS) -> DataFrame:
    """Add mean_lnp, var_lnp, p_le_eps, lo, hi and decision to rows with n and k."""
    a, b = prior

    @F.pandas_udf("p_le_eps double, lo double, hi double")
    def tails(n: pd.Series, k: pd.Series) -> pd.DataFrame:
        n, k = n.to_numpy(), k.to_numpy()
        lo, hi = interval(n, k, confidence, (a, b))
        return pd.DataFrame({"p_le_eps": p_below(n, k, eps, (a, b)), "lo": lo, "hi": hi})

    rows = df.withColumn("mean_lnp", mean_lnp(F.col("n"), F.col("k"), prior)).withColumn("var_lnp", var_lnp(F.col("n"), F.col("k"), prior)).withColumn("__t", tails("n", "k"))
    rows = rows.select(*df.columns, "mean_lnp", "var_lnp", "__t.p_le_eps", "__t.lo", "__t.hi")
    return rows.withColumn("decision", F.when(F.col("p_le_eps") >= confidence, "BELOW").when(F.col("p_le_eps") <= 1 - confidence, "ABOVE").otherwise("OPEN"))


def register(spark: SparkSession) -> None:
    """SQL functions beta_cdf(n, k, eps) and beta_ppf(q, n, k), as Arrow UDFs."""

    def cdf(n: pd.Series, k: pd.Series, eps: pd.Series) -> pd.Series:
        return pd.Series(p_below(n.to_numpy(float), k.to_numpy(float), eps.to_numpy(float)))

    def ppf(q: pd.Series, n: pd.Series, k: pd.Series) -> pd.Series:
        n, k = n.to_numpy(float), k.to_numpy(float)
        return pd.Series(beta_ppf(q.to_numpy(float), k + 0.5, n - k + 0.5))

    spark.udf.register("beta_cdf", F.pandas_udf(cdf, "double"))
    spark.udf.register("beta_ppf", F.pandas_udf(ppf, "double"))
