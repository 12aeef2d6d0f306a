"""Linear aggregates from blob samples: strata by fan-out, totals, counts and averages.

A stratum holds the sampled blobs of one fan-out k. Its share is of *blobs*, as blobs are what is drawn uniformly;
sum over strata of k * share * mean is then the mean total of a blob, so the total is that times the number of
blobs M, the count is M times sum of k * share * pass rate, and the average is their ratio. Totals and counts are exactly
unbiased at any n, as a stratum that was not hit counts 0 and is owed 0 in expectation; the average is biased like 1/n.
"""

from __future__ import annotations

from dataclasses import dataclass

from pyspark.sql import DataFrame
from pyspark.sql import functions as F


class NonLinearAggregate(ValueError):
    """An aggregate that no sample of blobs estimates: minimum, maximum, distinct count."""


LINEAR = frozenset({"sum", "count", "avg"})


def require_linear(agg: str) -> str:
    if agg.lower() not in LINEAR:
        raise NonLinearAggregate(f"{agg} is not linear: it can only run exactly")
    return agg.lower()


def strata(stats: DataFrame, bins: str | None = None) -> DataFrame:
    """(k, n_k, share, mean, pass_rate, m2): blobs of a fan-out, their share, and the mean and spread of their row means.

    ``bins="log2"`` merges fan-outs of one power of two; the estimators keep each blob's own k.
    """
    group = F.col("k") if bins is None else F.when(F.col("k") > 0, F.floor(F.log2("k"))).otherwise(-1).cast("long")
    row_mean = F.when(F.col("k") > 0, F.col("z") / F.col("k")).otherwise(0.0)
    n = stats.agg(F.count(F.lit(1)).alias("n"))
    return (
        stats.groupBy(group.alias("k")).agg(
            F.count(F.lit(1)).alias("n_k"), F.avg(row_mean).alias("mean"), F.avg(F.when(F.col("k") > 0, F.col("w") / F.col("k")).otherwise(0.0)).alias("pass_rate"), F.coalesce(F.var_samp(row_mean), F.lit(0.0)).alias("m2"))
        .join(F.broadcast(n)).select("k", "n_k", (F.col("n_k") / F.col("n")).alias("share"), "mean", "pass_rate", "m2"))  # fmt: skip  (n is one row)


def from_strata(table: DataFrame, blobs: int) -> DataFrame:
    """(total, count, average, per_blob_total, pooled) of a strata table by exact k."""
    z = F.sum(F.col("k") * F.col("share") * F.col("mean"))
    w = F.sum(F.col("k") * F.col("share") * F.col("pass_rate"))
    pooled = F.sum(F.when(F.col("k") > 0, F.col("n_k") * F.col("mean"))) / F.sum(F.when(F.col("k") > 0, F.col("n_k") * F.col("pass_rate")))
    return table.agg((z * blobs).alias("total"), (w * blobs).alias("count"), (z / w).alias("average"), z.alias("per_blob_total"), pooled.alias("pooled"))


@dataclass
class Moments:
    """Mergeable moments of (z, w) over sampled blobs; control variates add a third variable s."""

    n: int
    z: float
    w: float
    zz: float
    ww: float
    zw: float
    kmax: int
    vmax: float
    s: float = 0.0
    ss: float = 0.0
    zs: float = 0.0
    ws: float = 0.0

    @staticmethod
    def of(stats: DataFrame, score: str | None = None) -> "Moments":
        s = F.col(score).cast("double") if score else F.lit(0.0)
        z, w = F.col("z"), F.col("w")
        add = lambda c: F.coalesce(F.sum(c), F.lit(0.0))
        r = stats.agg(
            F.count(F.lit(1)).alias("n"), add(z).alias("z"), add(w).alias("w"), add(z * z).alias("zz"), add(w * w).alias("ww"), add(z * w).alias("zw"),
            F.coalesce(F.max("k"), F.lit(0)).alias("kmax"), F.coalesce(F.max(F.abs(F.when(F.col("k") > 0, z / F.col("k")))), F.lit(0.0)).alias("vmax"),
            add(s).alias("s"), add(s * s).alias("ss"), add(z * s).alias("zs"), add(w * s).alias("ws")).first()
        return Moments(**r.asDict())

    def __add__(self, other: "Moments") -> "Moments":
        names = ("n", "z", "w", "zz", "ww", "zw", "s", "ss", "zs", "ws")
        return Moments(**{k: getattr(self, k) + getattr(other, k) for k in names}, kmax=max(self.kmax, other.kmax), vmax=max(self.vmax, other.vmax))

    def var(self, a: str, b: str | None = None) -> float:
        b = b or a
        pair = getattr(self, "".join(sorted(a + b, key="zws".index)))
        return max(0.0 if a == b else float("-inf"), (pair - getattr(self, a) * getattr(self, b) / self.n) / (self.n - 1)) if self.n > 1 else 0.0

    def estimate(self, agg: str, blobs: int) -> float | None:
        if not self.n:
            return None
        if agg == "sum":
            return blobs * self.z / self.n
        if agg == "count":
            return blobs * self.w / self.n
        return self.z / self.w if self.w else None

    def spread(self, agg: str, blobs: int) -> float:
        """Standard error, with the correction for a finite population."""
        if self.n < 2:
            return float("inf")
        rest = max(0.0, 1.0 - self.n / blobs) if blobs else 1.0
        if agg == "sum":
            return blobs * (self.var("z") / self.n * rest) ** 0.5
        if agg == "count":
            return blobs * (self.var("w") / self.n * rest) ** 0.5
        if not self.w:
            return float("inf")
        r, mean = self.z / self.w, self.w / self.n
        return (max(0.0, self.var("z") - 2 * r * self.var("z", "w") + r * r * self.var("w")) / self.n * rest) ** 0.5 / mean


def strata_known(rows: DataFrame, blob: list[str], value) -> DataFrame:
    """The classical stratified mean where all rows are at hand: strata sizes are counted, not estimated."""
    fan = rows.withColumn("__v", value.cast("double")).groupBy(*blob).agg(F.count(F.lit(1)).alias("k"), F.sum("__v").alias("__z"))
    by = fan.groupBy("k").agg((F.count(F.lit(1)) * F.col("k")).alias("size"), (F.sum("__z") / (F.count(F.lit(1)) * F.col("k"))).alias("mean"))
    return by.agg((F.sum(F.col("size") * F.col("mean")) / F.sum("size")).alias("average"), F.sum("size").cast("long").alias("rows"))


def combine(parts: dict[str, float], weights: dict[str, float]) -> float:
    """A linear combination of estimated sums and counts."""
    return sum(weights[k] * parts[k] for k in weights)


def control_variate(m: Moments, mean_score: float, blobs: int) -> tuple[float, float]:
    """(total, standard error) with a score known for every blob: z less b times (s less its true mean), b = cov/var."""
    b = m.var("z", "s") / m.var("s") if m.var("s") else 0.0
    left = max(0.0, m.var("z") - b * m.var("z", "s"))
    return blobs * (m.z / m.n - b * (m.s / m.n - mean_score)), blobs * (left / m.n * max(0.0, 1 - m.n / blobs)) ** 0.5
