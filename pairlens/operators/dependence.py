"""The dependence criterion: each predicate must shift how likely some partner predicate is, given all the others of the constraint.

For P, Q of a set S with rest R, the effect is ln p(S) - ln p(R+P) - ln p(R+Q) + ln p(R), i.e. ln p(Q | R, P) - ln p(Q | R).
Half counts go to the cells of the 2 x 2 table of P and Q within R. A relation counts only where chance would give
MIN_EXPECTED joint hits; with fewer, either more draws are needed or the exact hypergeometric tail decides.
"""

from __future__ import annotations

import math
from dataclasses import dataclass
from statistics import NormalDist

import numpy as np
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

MIN_EXPECTED = 10.0


ERRORS = ("shared", "independent", "beta")


def cells_effect(s, p, q, r, error: str = "shared", seed: int = 7) -> tuple[np.ndarray, np.ndarray, np.ndarray]:
    """(effect, standard error, expected joint count) from counts of S, R+P, R+Q and R over the same draws (arrays).

    error: shared (with the covariances of tallies of one sample), independent (as if each were of a sample of its own: safe, but blunt), beta (Monte Carlo on
    the posteriors of the three conditional shares).
    """
    s, p, q, r = (np.asarray(x, float) for x in (s, p, q, r))
    a, kp, kq, kr = s + 0.5, p + 1.0, q + 1.0, r + 2.0
    delta = np.log(a) - np.log(kp) - np.log(kq) + np.log(kr)
    if error == "independent":
        from pairlens.functions.posterior import trigamma

        var = trigamma(a) + trigamma(kp) + trigamma(kq) + trigamma(kr)
    elif error == "beta":
        var = np.empty(np.shape(s))
        for k in range(0, var.size, 512):  # the 2 x 2 table within R is a Dirichlet over its four cells
            part = [np.atleast_1d(np.maximum(x, 0.0))[k : k + 512] for x in (s, p - s, q - s, r - p - q + s)]
            rng = np.random.default_rng([seed, k])
            table = [rng.standard_gamma(x + 0.5, size=(2000, x.size)) for x in part]
            draw = np.log(table[0]) - np.log(table[0] + table[1]) - np.log(table[0] + table[2]) + np.log(sum(table))
            np.atleast_1d(var)[k : k + 512] = np.var(draw, axis=0)
    elif error == "shared":
        var = 1 / a - 1 / kp - 1 / kq + 2 * a / (kp * kq) - 1 / kr
    else:
        raise ValueError(f"errors are {ERRORS}")
    return delta, np.sqrt(np.maximum(var, 1e-12)), kp * kq / kr


def hypergeometric_tail(k: int, k_p: int, k_q: int, n: int, lower: bool = True) -> float:
    """Pr(joint <= k), or >= k, with fixed margins: the exact test for small counts."""
    lo, hi = max(0, k_p + k_q - n), min(k_p, k_q)
    log = lambda a, b: math.lgamma(a + 1) - math.lgamma(b + 1) - math.lgamma(a - b + 1)
    base = log(n, k_q)
    rng = range(lo, min(k, hi) + 1) if lower else range(max(k, lo), hi + 1)
    return min(1.0, sum(math.exp(log(k_p, j) + log(n - k_p, k_q - j) - base) for j in rng))


@dataclass
class Judgement:
    """By set: related (some pair of predicates alters the other), lowering (every predicate lowers some partner, or all of them), undecided (some pair needs more draws), the least effect."""

    related: np.ndarray
    lowering: np.ndarray
    undecided: np.ndarray
    effect: np.ndarray


def judge(counts: np.ndarray, z: np.ndarray | float, error: str = "shared", min_expected: float = MIN_EXPECTED, minimum: float = 0.0, partner: str = "exists", small: str = "guard", shrink: np.ndarray | float = 1.0) -> Judgement:
    """The criterion for sets of one size, from their counts by subset (rows: sets; columns: as in Candidate.counts).

    small: what is done where chance would give fewer than min_expected joint hits: "guard" leaves the pair undecided, "exact" takes the
    hypergeometric tail. shrink: share of the sample size that is effective (below 1 where rows are drawn from a pool).
    """
    n_sets, width = counts.shape
    level, full = width.bit_length() - 1, width - 1
    z = np.broadcast_to(np.asarray(z, float), n_sets)
    low = np.zeros((n_sets, level, level), bool)
    related, undecided, least = np.zeros(n_sets, bool), np.zeros(n_sets, bool), np.zeros(n_sets)
    for i in range(level):
        for j in range(i + 1, level):
            s, p, q, r = (counts[:, full & ~m] for m in (0, 1 << j, 1 << i, 1 << i | 1 << j))
            delta, se, expected = cells_effect(s, p, q, r, error)
            se = se / np.sqrt(shrink)
            lowers, alters, open_ = -delta - minimum >= z * se, np.abs(delta) - minimum >= z * se, expected * shrink < min_expected
            if small == "exact" and not minimum:
                for t in np.flatnonzero(open_ & (r > 0)).tolist():
                    tail = NormalDist().cdf(-z[t])
                    below = hypergeometric_tail(int(s[t]), int(p[t]), int(q[t]), int(r[t])) <= tail
                    above = hypergeometric_tail(int(s[t]), int(p[t]), int(q[t]), int(r[t]), False) <= tail
                    lowers[t], alters[t], open_[t] = below, below or above, not (below or above)
            lowers, alters = lowers & ~open_, alters & ~open_
            low[:, i, j] = low[:, j, i] = lowers
            related |= alters
            undecided |= open_
            least = np.minimum(least, delta)
    if level < 2:
        return Judgement(related, related.copy(), undecided, least)
    if partner == "all":
        low[:, range(level), range(level)] = True
    return Judgement(related, (low.all(2) if partner == "all" else low.any(2)).all(1), undecided, least)


def dependence(candidates: DataFrame, z: float = 4.0, min_expected: float = MIN_EXPECTED, minimum: float = 0.0, partner: str = "exists") -> DataFrame:
    """The criterion over a large candidate table (bits ARRAY<INT> sorted, n, k), n being equal within a set and its subsets.

    Gives (bits, p, q, delta, se, expected, decidable, lowers, alters) for ordered pairs (p, q): three equi-joins on the subsets' keys. ``lowering_of`` sums it up by set.
    """
    key = lambda c: F.concat_ws(",", c)
    own = candidates.select("bits", F.col("n").cast("double").alias("n"), F.col("k").cast("double").alias("k"))
    keyed = own.select(key(F.col("bits")).alias("key"), F.col("k").alias("v"))
    pairs = own.filter(F.size("bits") > 1).withColumn("p", F.explode("bits")).withColumn("q", F.explode("bits")).filter("p <> q")
    less = lambda *xs: key(F.array_except("bits", F.array(*xs)))
    pairs = pairs.withColumn("kp", less(F.col("q"))).withColumn("kq", less(F.col("p"))).withColumn("kr", less(F.col("p"), F.col("q")))
    for c in ("kp", "kq", "kr"):
        pairs = pairs.join(keyed.select(F.col("key").alias(c), F.col("v").alias(f"v_{c}")), c, "left")
    pairs = pairs.withColumn("v_kr", F.when(F.size("bits") == 2, F.col("n")).otherwise(F.col("v_kr")))
    a, p, q, r = F.col("k") + 0.5, F.col("v_kp") + 1.0, F.col("v_kq") + 1.0, F.col("v_kr") + 2.0
    var = 1 / a - 1 / p - 1 / q + 2 * a / (p * q) - 1 / r
    out = pairs.filter("v_kp IS NOT NULL AND v_kq IS NOT NULL AND v_kr IS NOT NULL").select(
        "bits", "p", "q", (F.ln(a) - F.ln(p) - F.ln(q) + F.ln(r)).alias("delta"), F.sqrt(F.greatest(var, F.lit(1e-12))).alias("se"), (p * q / r).alias("expected")
    )
    out = out.withColumn("decidable", F.col("expected") >= min_expected)
    return out.withColumn("lowers", F.col("decidable") & (-F.col("delta") - minimum >= z * F.col("se"))).withColumn("alters", F.col("decidable") & (F.abs("delta") - minimum >= z * F.col("se")))


def lowering_of(pairs: DataFrame, partner: str = "exists") -> DataFrame:
    """(bits, related, lowering, best_effect) by set."""
    by = F.bool_and if partner == "all" else F.bool_or
    per = pairs.groupBy("bits", "p").agg(by("lowers").alias("ok"), F.bool_or("alters").alias("alters"), F.min("delta").alias("least"))
    return per.groupBy("bits").agg(F.bool_or("alters").alias("related"), F.bool_and("ok").alias("lowering"), F.min("least").alias("best_effect"))
