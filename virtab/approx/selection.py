"""Approximate selection: blobs that hold enough of the matching rows (recall), or mostly hold them (precision).

The unit is the matching *row*: a blob's score predicts how many rows of it match. Blobs are drawn with probability
growing with that score and weighed by its inverse; cutoffs on the score are then judged by limits on the matches above and below.
"""

from __future__ import annotations

import math
from collections.abc import Callable
from dataclasses import dataclass
from statistics import NormalDist

import numpy as np
from pyspark.sql import DataFrame, Window
from pyspark.sql import functions as F

from ..session import stored
from .sampling import mixed_weight, proportional

CORRECTIONS = ("certify", "inflate", "ratio", "none")


@dataclass
class Selection:
    """``verified``: drawn blobs with a match; ``above``: blobs at or above the cutoff not known to be empty."""

    blobs: DataFrame
    cutoff: float
    total: float
    above_low: float
    below_high: float
    drawn: int
    correction: str


def cutoff_quantities(sample: DataFrame, confidence: float = 0.95) -> DataFrame:
    """At each drawn score: estimated matches in all, at or above it, below it, with limits. Needs (score, matches, pi).

    Inverse-probability sums accumulate down the score; variances are those of independent draws.
    """
    z = NormalDist().inv_cdf(confidence)
    y = F.col("matches") / F.col("pi")
    v = F.col("matches") * F.col("matches") * (1 - F.col("pi")) / (F.col("pi") * F.col("pi"))
    by = sample.groupBy("score").agg(F.sum(y).alias("y"), F.sum(v).alias("v"))
    down = Window.orderBy(F.desc("score")).rowsBetween(Window.unboundedPreceding, 0)
    everything = Window.partitionBy()
    acc = by.select("score", F.sum("y").over(down).alias("above"), F.sum("v").over(down).alias("va"), F.sum("y").over(everything).alias("total"), F.sum("v").over(everything).alias("vt"))
    return acc.select(
        "score", "total", "above", (F.col("total") - F.col("above")).alias("below"),
        F.greatest(F.lit(0.0), F.col("above") - z * F.sqrt("va")).alias("above_low"),
        (F.col("total") - F.col("above") + z * F.sqrt(F.greatest(F.lit(0.0), F.col("vt") - F.col("va")))).alias("below_high"))


def _curve(drawn: np.ndarray, cuts: np.ndarray) -> tuple[np.ndarray, ...]:
    """For each cutoff: matches above and below, and their variances. ``drawn`` holds (score, matches, pi) rows."""
    s, m, pi = drawn.T
    y, v = m / pi, m * m * (1 - pi) / (pi * pi)
    order = np.argsort(-s, kind="stable")
    ys, vs = np.concatenate([[0], np.cumsum(y[order])]), np.concatenate([[0], np.cumsum(v[order])])
    at = np.searchsorted(-s[order], -cuts, side="right")
    return ys[at], vs[at], ys[-1] - ys[at], np.maximum(0, vs[-1] - vs[at])


def choose_cutoff(drawn: np.ndarray, recall: float, confidence: float = 0.95, correction: str = "certify", grid: int = 64, bonferroni: bool = True) -> tuple[float, dict]:
    """Largest cutoff whose recall is certified, -inf (everything) if none is.

    ``certify``: lower(above) / (lower(above) + upper(below)). ``inflate``: the target is raised by the limits at the cutoff the
    plain estimate picks. ``ratio``: one linearised limit of the ratio. ``none``: the estimate itself. The risk is split over both
    limits and, with ``bonferroni``, over the cutoffs tried.
    """
    if correction not in CORRECTIONS:
        raise ValueError(f"unknown correction {correction!r}")
    found = drawn[drawn[:, 1] > 0]
    if not len(found):
        return float("-inf"), {"total": 0.0, "above_low": 0.0, "below_high": 0.0}
    cuts = np.unique(np.quantile(drawn[:, 0], np.linspace(0, 1, grid)))
    above, va, below, vb = _curve(drawn, cuts)
    risk = (1 - confidence) / (len(cuts) if bonferroni and correction in ("certify", "ratio") else 1)
    z1, z2 = NormalDist().inv_cdf(1 - risk), NormalDist().inv_cdf(1 - risk / 2)
    total = above + below
    plain = above / np.maximum(total, 1e-12)
    if correction == "none":
        value, goal = plain, recall
    elif correction == "ratio":
        var = ((1 - plain) ** 2 * va + plain**2 * vb) / np.maximum(total, 1e-12) ** 2
        value, goal = plain - z1 * np.sqrt(var), recall
    elif correction == "inflate":
        ok = np.flatnonzero(plain >= recall)
        k = ok[-1] if len(ok) else 0
        hi, lo = above[k] + z2 * math.sqrt(va[k]), max(0.0, below[k] - z2 * math.sqrt(vb[k]))
        value, goal = plain, max(recall, hi / max(hi + lo, 1e-12))
    else:
        low, high = np.maximum(0, above - z2 * np.sqrt(va)), below + z2 * np.sqrt(vb)
        value, goal = np.where(low > 0, low / np.maximum(low + high, 1e-12), 0.0), recall
    ok = np.flatnonzero(value >= goal)
    if not len(ok):
        return float("-inf"), {"total": float(total[0]), "above_low": 0.0, "below_high": float("inf")}
    k = ok[-1]
    return float(cuts[k]), {"total": float(total[k]), "above_low": float(max(0, above[k] - z2 * math.sqrt(va[k]))), "below_high": float(below[k] + z2 * math.sqrt(vb[k]))}


def _draw(base: DataFrame, key: list[str], score: str, n: int, seed: int, power: float, uniform: bool) -> DataFrame:
    m = base.count()
    if uniform:
        return proportional(base, key, F.lit(1.0), n, seed)
    total = base.agg(F.sum(F.pow(F.greatest(F.col(score).cast("double"), F.lit(0.0)), F.lit(power)))).first()[0] or 0.0
    return proportional(base, key, mixed_weight(F.col(score), total, m, power), n, seed)


def select_recall(base: DataFrame, key: list[str], score: str, matches_of: Callable[[DataFrame], DataFrame], recall: float, n: int, confidence: float = 0.95, seed: int = 0, correction: str = "certify", power: float = 0.5, uniform: bool = False, clip: bool = False) -> Selection:
    """Blobs with at least ``recall`` of the matching rows, with the given confidence.

    ``matches_of`` runs the models on drawn blobs and gives (key, matches). The drawn sample, at most about n rows of three
    numbers, is what reaches the driver. ``clip`` counts a blob at most once: the plain method for one row a blob.
    """
    drawn = _draw(base, key, score, n, seed, power, uniform)
    counts = drawn.join(matches_of(drawn.select(*key)), key, "left").withColumn("matches", F.coalesce("matches", F.lit(0)))
    if clip:
        counts = counts.withColumn("matches", F.least("matches", F.lit(1)))
    counts = counts.select(*key, F.col(score).cast("double").alias("score"), F.col("matches").cast("double").alias("matches"), "pi")
    counts = stored(counts, "drawn")
    sample = counts.select("score", "matches", "pi").toPandas().to_numpy(float)
    cut, info = choose_cutoff(sample.reshape(-1, 3), recall, confidence, correction)
    empty = counts.filter("matches = 0").select(*key)
    verified = counts.filter("matches > 0").select(*key)
    above = base.filter(F.col(score) >= cut) if cut > float("-inf") else base
    blobs = above.select(*key).join(empty, key, "left_anti").unionAll(verified).distinct()
    return Selection(blobs, cut, info["total"], info["above_low"], info["below_high"], len(sample), correction)


def select_precision(base: DataFrame, key: list[str], score: str, matches_of: Callable[[DataFrame], DataFrame], precision: float, n: int, confidence: float = 0.95, seed: int = 0, power: float = 0.5) -> Selection:
    """The largest set above a cutoff of whose blobs at least ``precision`` hold a match; only verified blobs where no cutoff is certified."""
    drawn = _draw(base, key, score, n, seed, power, False)
    counts = drawn.join(matches_of(drawn.select(*key)), key, "left").withColumn("matches", F.coalesce("matches", F.lit(0)))
    counts = counts.select(*key, F.col(score).cast("double").alias("score"), F.col("matches").cast("double").alias("matches"), "pi")
    counts = stored(counts, "drawn")
    s = counts.select("score", "matches", "pi").toPandas().to_numpy(float).reshape(-1, 3)
    verified = counts.filter("matches > 0").select(*key)
    cut = float("inf")
    if len(s):
        cuts = np.unique(np.quantile(s[:, 0], np.linspace(0, 1, 64)))
        hit = (s[:, 1] > 0).astype(float)
        z = NormalDist().inv_cdf(1 - (1 - confidence) / len(cuts))
        for c in cuts:  # from the largest set on
            at = s[:, 0] >= c
            w = 1 / s[at, 2]
            p = float((w * hit[at]).sum() / w.sum())
            var = float((w * w * (hit[at] - p) ** 2).sum() / w.sum() ** 2)
            if at.sum() >= 10 and p - z * math.sqrt(max(var, p * (1 - p) / at.sum(), 0.25 / at.sum() ** 2)) >= precision:
                cut = float(c)
                break
    above = base.filter(F.col(score) >= cut).select(*key) if cut < float("inf") else base.select(*key).limit(0)
    empty = counts.filter("matches = 0").select(*key)
    return Selection(above.join(empty, key, "left_anti").unionAll(verified).distinct(), cut, 0.0, 0.0, 0.0, len(s), "precision")


def greedy_cover(counts: DataFrame, key: list[str], recall: float) -> DataFrame:
    """With true counts: the fewest blobs that hold the share, most matches first, ties by key.

    Only a histogram of counts is ordered globally. Of the last count that is needed, the first blobs by key are taken: by range, with
    the sizes of the ranges summed, so no task holds a class.
    """
    hits = counts.filter("matches > 0")
    hist = hits.groupBy("matches").agg(F.count(F.lit(1)).alias("blobs"), (F.sum("matches")).alias("rows"))
    down = Window.orderBy(F.desc("matches"))
    before = hist.select("matches", (F.sum("rows").over(down) - F.col("rows")).alias("before"), F.sum("rows").over(Window.partitionBy()).alias("total"))
    goal = F.col("total") * F.lit(recall)
    # whole classes below the goal, and of the one that passes it the first blobs by key
    last = before.filter(F.col("before") < goal).orderBy("matches").limit(1).select("matches", F.ceil((goal - F.col("before")) / F.col("matches")).alias("need")).first()
    if last is None:
        return hits.select(*key, "matches")
    whole = hits.filter(F.col("matches") > last.matches).select(*key, "matches")
    return whole.unionAll(first_by_key(hits.filter(F.col("matches") == last.matches).select(*key, "matches"), key, last.need))


def first_by_key(rows: DataFrame, key: list[str], n: int) -> DataFrame:
    """The n first rows by key: rows are numbered within ranges of the key, and a range's number starts where the ranges before it end."""
    number = F.monotonically_increasing_id()
    placed = stored(rows.repartitionByRange(*key).sortWithinPartitions(*key).withColumn("__n", number), "by-key")
    part, at = F.shiftright("__n", 33), F.col("__n").bitwiseAND(F.lit((1 << 33) - 1))
    sizes = placed.groupBy(part.alias("__p")).agg(F.count(F.lit(1)).alias("__c"))
    starts = sizes.select("__p", (F.sum("__c").over(Window.orderBy("__p")) - F.col("__c")).alias("__s"))  # a row a partition
    return placed.join(F.broadcast(starts), part == F.col("__p")).filter(at + F.col("__s") < n).select(rows.columns)
