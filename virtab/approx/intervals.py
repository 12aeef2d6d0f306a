"""Intervals: bounds on bias, on strata shares and on deviation."""

from __future__ import annotations

import math
from dataclasses import dataclass
from statistics import NormalDist

import numpy as np
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from ..functions.hashing import unit
from .estimators import Moments
from .sampling import poisson


def binomial_tail(n: int, k: int, p: float) -> float:
    """P(X >= k) for X ~ Binomial(n, p), summed in logs."""
    if k <= 0:
        return 1.0
    if p <= 0:
        return 0.0
    if p >= 1:
        return 1.0
    lp, lq, logs = math.log(p), math.log1p(-p), []
    for x in range(k, n + 1):
        logs.append(math.lgamma(n + 1) - math.lgamma(x + 1) - math.lgamma(n - x + 1) + x * lp + (n - x) * lq)
        if len(logs) > 60 and logs[-1] < max(logs) - 40:
            break
    top = max(logs)
    return min(1.0, math.exp(top) * sum(math.exp(v - top) for v in logs))


def clopper_pearson(n: int, k: int, risk: float) -> tuple[float, float]:
    """Two-sided limits of a proportion, each side missing with probability risk/2 at most."""

    def solve(f) -> float:
        lo, hi = 0.0, 1.0
        for _ in range(60):
            mid = (lo + hi) / 2
            lo, hi = (mid, hi) if f(mid) else (lo, mid)
        return (lo + hi) / 2

    low = 0.0 if k == 0 else solve(lambda p: binomial_tail(n, k, p) < risk / 2)
    high = 1.0 if k == n else solve(lambda p: 1 - binomial_tail(n, k + 1, p) > risk / 2)
    return low, high


def _chi2_one(level: float) -> float:
    return NormalDist().inv_cdf(0.5 + level / 2) ** 2


def share_limits(counts: dict[int, int], confidence: float = 0.95, method: str = "bonferroni") -> dict[int, tuple[float, float]]:
    """Simultaneous limits of multinomial shares: Clopper-Pearson with the risk split, or Goodman's."""
    n, groups = sum(counts.values()), max(1, len(counts))
    risk = (1 - confidence) / groups
    if method == "bonferroni":
        return {k: clopper_pearson(n, c, risk) for k, c in counts.items()}
    if method != "goodman":
        raise ValueError(f"unknown method {method!r}")
    a = _chi2_one(1 - risk)
    out = {}
    for k, c in counts.items():
        half = math.sqrt(a * (a + 4 * c * (n - c) / n))
        out[k] = ((a + 2 * c - half) / (2 * (n + a)), (a + 2 * c + half) / (2 * (n + a)))
    return out


def unseen_mass(n: int, risk: float) -> float:
    """Upper limit of the share of blobs whose stratum no draw hit."""
    return min(1.0, math.log(1 / risk) / n) if n else 1.0


@dataclass
class BiasBound:
    """The printed form over observed strata, over the user's floor, and with the unseen mass. Only what is no guess is a guarantee."""

    observed: float
    with_floor: float | None
    unseen: float
    guaranteed: bool


def bias_bound(counts: dict[int, int], fanout: int, vmax: float, confidence: float = 0.95, floor: float | None = None, declared: bool = False) -> BiasBound:
    """fanout * vmax * (1 - least share)**n, the share being of blobs.

    ``declared`` says that fanout and vmax come from the schema; else they are only what was seen.
    """
    n = sum(counts.values())
    low = min((lo for lo, _ in share_limits(counts, confidence).values()), default=0.0)
    cap = fanout * vmax
    miss = unseen_mass(n, 1 - confidence)
    return BiasBound(cap * (1 - low) ** n, None if floor is None else cap * (1 - floor) ** n, cap * miss, declared and floor is not None)


def half_width(m: Moments, agg: str, blobs: int, confidence: float = 0.95, kind: str = "normal", bound: float | None = None) -> float:
    """Half-width of the deviation term. ``bound``: largest value of a blob's z (or w) for the finite-sample kinds."""
    risk = 1 - confidence
    if kind == "normal":
        q = student(confidence, m.n - 1)
        return q * m.spread(agg, blobs)
    if kind == "subgaussian":
        return math.sqrt(2 * math.log(2 / risk)) * m.spread(agg, blobs)
    if kind == "bernstein":
        if agg == "avg":
            raise ValueError("the empirical Bernstein interval is for totals and counts")
        span = bound if bound is not None else m.kmax * (m.vmax if agg == "sum" else 1.0)
        v = m.var("z" if agg == "sum" else "w")
        log = math.log(4 / risk)
        return blobs * (math.sqrt(2 * v * log / m.n) + 7 * span * log / (3 * max(1, m.n - 1)))
    if kind == "hoeffding":
        span = bound if bound is not None else m.kmax * (m.vmax if agg == "sum" else 1.0)
        return blobs * span * math.sqrt(math.log(2 / risk) / (2 * m.n))
    raise ValueError(f"unknown interval {kind!r}")


def student(confidence: float, df: int) -> float:
    """Two-sided quantile of Student's t by its expansion around the normal's."""
    z = NormalDist().inv_cdf(0.5 + confidence / 2)
    if df <= 0:
        return float("inf")
    g1, g2, g3 = (z**3 + z) / 4, (5 * z**5 + 16 * z**3 + 3 * z) / 96, (3 * z**7 + 19 * z**5 + 17 * z**3 - 15 * z) / 384
    return z + g1 / df + g2 / df**2 + g3 / df**3


def combined(estimate: float, bias: float, deviation: float) -> tuple[float, float]:
    """The interval that allows for both: a bias bound and a deviation, each at half the risk."""
    return estimate - bias - deviation, estimate + bias + deviation


def bootstrap(stats: DataFrame, key: list[str], agg: str, blobs: int, reps: int = 200, confidence: float = 0.95, seed: int = 0) -> tuple[float, float]:
    """Percentile interval over resampled *blobs*, as rows of one blob depend on each other. Weights are Poisson(1) by hash; a rep is a group."""
    rep = stats.withColumn("rep", F.explode(F.sequence(F.lit(1), F.lit(reps)))).withColumn("__c", poisson(unit([*key, "rep"], seed), 1.0, 12))
    sums = rep.groupBy("rep").agg(F.sum(F.col("__c") * F.col("z")).alias("z"), F.sum(F.col("__c") * F.col("w")).alias("w"), F.sum("__c").alias("n"))
    value = {"sum": F.col("z") / F.col("n") * blobs, "count": F.col("w") / F.col("n") * blobs, "avg": F.col("z") / F.col("w")}[agg]
    got = np.array([r.v for r in sums.select(value.alias("v")).collect() if r.v is not None])  # reps rows
    risk = (1 - confidence) / 2
    return (float(np.quantile(got, risk)), float(np.quantile(got, 1 - risk))) if len(got) else (float("-inf"), float("inf"))
