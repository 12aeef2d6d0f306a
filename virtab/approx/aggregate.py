"""Approximate aggregates to an error target or within a budget."""

from __future__ import annotations

import math
from collections.abc import Callable
from dataclasses import dataclass, field
from decimal import Decimal

from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

from ..exec.ledger import Budget, BudgetExceeded, Ledger
from ..exec.materialize import Generator
from ..memo.store import Memo
from ..model.schema import Schema
from ..session import shared_path, stored
from .estimators import Moments, require_linear
from .intervals import bootstrap, combined, half_width, student, unseen_mass
from .sampling import blob_stats, sample_blobs


@dataclass
class Answer:
    estimate: float | None
    low: float
    high: float
    blobs: int
    total_blobs: int
    calls: int
    dollars: Decimal
    flags: list[str] = field(default_factory=list)

    @property
    def relative(self) -> float:
        return (self.high - self.low) / 2 / abs(self.estimate) if self.estimate else float("inf")


def aggregate_over(base: DataFrame, key: list[str], rows_of: Callable[[DataFrame], DataFrame], agg: str, value: Column | None, where: Column | None = None, error: float | None = None, confidence: float = 0.95,
                   budget: Budget | None = None, pilot: int = 100, seed: int = 0, kind: str = "normal", ledger: Ledger | None = None, looks: int = 3, row_key: list[str] | None = None, per_blob: int | None = None, max_fanout: int | None = None, value_bound: float | None = None, parts: tuple[str, ...] = ("variance",)) -> Answer:
    """Grows a hash-ordered sample until the interval is narrow enough, the budget is spent, or every blob is in.

    The risk is split over at most ``looks`` looks at the data, most of it for the one after the pilot, which is sized to be the last. A sample of all blobs is exact. With ``parts`` naming "bias", half of the
    risk goes to blobs of strata that no draw hit: their rows may move the answer by ``max_fanout * value_bound`` times
    their share at most, which widens the limits on both sides; both constants must be declared.
    """
    require_linear(agg)
    ledger = ledger if ledger is not None else Ledger()
    total = base.count()
    budget = budget or Budget()
    n, look, flags = min(pilot, total), 0, []
    risks = [(1 - confidence) * share for share in look_shares(looks if error is not None else 1)]
    biased = "bias" in parts
    if biased and (max_fanout is None or (value_bound is None and agg != "count")):
        raise ValueError("the bias term needs a declared max_fanout and value bound")
    while True:
        risk = risks[look] / 2 if biased else risks[look]
        look += 1
        if budget.blobs is not None:
            n = min(n, budget.blobs)
        blobs = sample_blobs(base, key, n, seed)
        stats = blob_stats(blobs, rows_of(blobs), key, value, where, row_key, per_blob, seed)
        m = Moments.of(stats)
        est = m.estimate(agg, total)
        if n >= total and per_blob is None:
            return Answer(est, est or 0.0, est or 0.0, n, total, ledger.calls(), ledger.dollars(), ["exact"])
        if kind == "bootstrap":
            lo, hi = bootstrap(stats, key, agg, total, confidence=1 - risk, seed=seed)
            half = (hi - lo) / 2
        else:
            half = half_width(m, agg, total, 1 - risk, kind)
            lo, hi = ((est or 0.0) - half, (est or 0.0) + half)
        if biased:
            share = unseen_mass(m.n, risk)
            moved = max_fanout * share * {"sum": value_bound, "count": 1.0}.get(agg, 0.0) * total
            if agg == "avg":  # unseen rows may all lie at the bound, beside the mean number of rows seen
                moved = share * max_fanout * (value_bound + abs(est or 0.0)) / max(m.w / m.n, 1e-12)
            lo, hi = combined(est or 0.0, moved, half)
            half = (hi - lo) / 2
        reached = error is not None and est and half <= error * abs(est)
        spent = not budget.allows(ledger, n) or (budget.blobs is not None and n >= budget.blobs)
        flags = ["assumed_k"] if max_fanout is None else ["bias_included"] if biased else []
        if error is None or reached or spent or look >= looks or n >= total:
            if error is not None and not reached:
                flags.append("target_missed")
            if m.n and m.kmax and unseen(m.n) * m.kmax > m.w / m.n:
                flags.append("unseen_mass")
            return Answer(est, lo, hi, n, total, ledger.calls(), ledger.dollars(), flags)
        # the size whose interval should be narrow enough, with an allowance for a spread the pilot saw too small
        q = student(1 - risks[look] / (2 if biased else 1), max(1, m.n - 1))
        one = m.spread(agg, 0) * math.sqrt(m.n) if agg == "avg" else m.spread(agg, total) * math.sqrt(m.n) / math.sqrt(max(1e-9, 1 - m.n / total))
        need = (q * one / (error * abs(est))) ** 2 if est else 4 * n
        need = need / (1 + need / total)
        n = min(total, max(math.ceil(1.25 * n), math.ceil(1.15 * need)), affordable(budget, ledger, n))


def look_shares(looks: int) -> list[float]:
    """Shares of the risk: a tenth for the pilot's look, most for the next, the rest evenly for those after it."""
    if looks <= 1:
        return [1.0]
    if looks == 2:
        return [0.1, 0.9]
    return [0.1, 0.7, *[0.2 / (looks - 2)] * (looks - 2)]


def affordable(budget: Budget, ledger: Ledger, n: int) -> int:
    """Blobs that the budget still allows at the price and calls a blob has taken so far; at least one more than now, which ends the loop."""
    most = [math.inf]
    if budget.dollars is not None and ledger.dollars():
        most.append(float(budget.dollars * n / ledger.dollars()))
    if budget.calls is not None and ledger.calls():
        most.append(budget.calls * n / ledger.calls())
    return max(n + 1, int(min(most))) if min(most) < math.inf else 1 << 62


def unseen(n: int) -> float:
    return min(1.0, math.log(20) / n) if n else 1.0


def linear(terms: list[tuple[float, Column | None, Column | None]]) -> Column:
    """The row value whose sum is a linear combination of sums and counts: (weight, value or None for a count, filter or None)."""
    out = F.lit(0.0)
    for weight, value, where in terms:
        v = F.lit(weight) * (F.coalesce(value.cast("double"), F.lit(0.0)) if value is not None else F.lit(1.0))
        out = out + (v if where is None else F.when(where, v).otherwise(0.0))
    return out


def group_estimates(stats: DataFrame, by: list[str], agg: str, blobs: int, sampled: int, confidence: float = 0.95, few: int = 30) -> DataFrame:
    """(by, estimate, low, high, blobs_seen, small): each group a domain of its own.

    ``stats`` has a row per blob and group with rows (``blob_stats`` with ``by``). A sampled blob without rows in a group counts 0 there: it is
    in the number of blobs and in no sum. Groups that fewer than ``few`` blobs hold are flagged, as their limits rest on little.
    """
    n, z, w = F.lit(float(sampled)), F.col("z"), F.col("w")
    mo = stats.groupBy(*by).agg(F.count(F.lit(1)).alias("blobs_seen"), *[F.sum(e).alias(c) for c, e in (("z", z), ("w", w), ("zz", z * z), ("ww", w * w), ("zw", z * w))])
    var = lambda aa, a, b: (aa - a * b / n) / F.lit(max(1, sampled - 1))
    zz, ww, zw = (var(F.col(c), F.col(c[0]), F.col(c[1])) for c in ("zz", "ww", "zw"))
    rest, q = max(0.0, 1 - sampled / max(1, blobs)), student(confidence, max(1, sampled - 1))
    r = z / w
    est, spread = {
        "sum": (z / n * blobs, F.sqrt(F.greatest(zz, F.lit(0.0)) / n * rest) * blobs), "count": (w / n * blobs, F.sqrt(F.greatest(ww, F.lit(0.0)) / n * rest) * blobs),
        "avg": (r, F.sqrt(F.greatest(zz - 2 * r * zw + r * r * ww, F.lit(0.0)) / n * rest) / (w / n))}[require_linear(agg)]
    out = mo.select(*by, est.alias("estimate"), (q * spread).alias("__h"), "blobs_seen", (F.col("blobs_seen") < few).alias("small"))
    return out.select(*by, "estimate", (F.col("estimate") - F.col("__h")).alias("low"), (F.col("estimate") + F.col("__h")).alias("high"), "blobs_seen", "small")


def approx_groups(schema: Schema, table: str, agg: str, value: str | Column | None, by: list[str], error: float = 0.05, confidence: float = 0.95, where: Column | None = None, generator: Generator | None = None, pilot: int = 200, seed: int = 0, looks: int = 4, budget: Budget | None = None) -> tuple[DataFrame, int]:
    """(estimates per group, blobs): the sample grows until every group that is not small is within the error, at most ``looks`` times, or the budget is spent."""
    require_linear(agg)
    g = remember(generator or Generator(schema))
    key = list(schema.blob_key(table))
    base = next(b for b in schema.bases.values() if list(b.key) == key)
    v = F.col(value) if isinstance(value, str) else value
    wanted = {f"{table}.{c}" for c in ([value] if isinstance(value, str) else []) + [*schema.virtuals[table].key, *[c for c in by if c in schema.virtuals[table].columns.names]]}
    stored_by = [c for c in by if c not in schema.virtuals[table].columns.names]
    total, n, budget = base.rows.count(), pilot, budget or Budget()
    for look in range(looks):
        n = min(n, total, budget.blobs or total)
        blobs = base.rows if n >= total else sample_blobs(base.rows, key, n, seed)
        rows = g.materialize(wanted, blobs, base.name)[table]
        rows = rows.join(blobs.select(*key, *stored_by), key) if stored_by else rows
        stats = stored(blob_stats(blobs, rows, key, v, where, by=by), "group-stats")
        got = group_estimates(stats, by, agg, total, n, 1 - (1 - confidence) / looks)
        wide = got.filter("not small").agg(F.max((F.col("high") - F.col("low")) / 2 / F.abs("estimate")).alias("e")).first().e
        if n >= total or (wide is not None and wide <= error) or not budget.allows(g.ledger, n) or (budget.blobs is not None and n >= budget.blobs):
            break
        n = min(total, math.ceil(n * min(8.0, max(2.0, 1.1 * ((wide or 1.0) / error) ** 2))))
    return got, n


def remember(g: Generator) -> Generator:
    """The generator, with a memo where it has none, so that a larger sample does not pay again for the smaller one."""
    if g.memo is not None:
        return g
    spark = next(iter(g.schema.bases.values())).rows.sparkSession
    return Generator(g.schema, Memo(spark, shared_path(spark, "approx-memo")), g.ledger)


def approx_agg(schema: Schema, table: str, agg: str, value: str | Column | None, where: Column | None = None, needs: tuple[str, ...] = (), generator: Generator | None = None, survivors: DataFrame | None = None, **options) -> Answer:
    """Over a virtual table: only sampled blobs' rows are generated. ``needs`` names columns that ``where`` reads."""
    require_linear(agg)
    g = remember(generator or Generator(schema))
    key = list(schema.blob_key(table))
    base = next(b for b in schema.bases.values() if list(b.key) == key)
    wanted = {f"{table}.{value}"} if isinstance(value, str) else {f"{table}.{c}" for c in schema.virtuals[table].key}
    bounds = [m.value_bounds[value] for m in schema.mappings.values() if m.target == table and isinstance(value, str) and value in m.value_bounds]
    options.setdefault("value_bound", bounds[0] if bounds else None)
    fan = [m.max_fanout for m in schema.mappings.values() if m.target == table and m.cardinality == "many"]

    def rows_of(blobs: DataFrame) -> DataFrame:
        have = g.materialize(wanted | set(needs), blobs, base.name)
        out = have[table]
        for c in needs:
            t = c.split(".")[0]
            if t != table and t in schema.virtuals:
                shared = [x for x in have[t].columns if x in out.columns]
                out = out.join(have[t], shared, "left")
        return out

    return aggregate_over(survivors if survivors is not None else base.rows, key, rows_of, agg, F.col(value) if isinstance(value, str) else value, where, ledger=g.ledger, row_key=[k for k in schema.virtuals[table].key if k not in key], max_fanout=fan[0] if fan else None, **options)


def guard(estimate_high: float, most: Decimal | None) -> None:
    if most is not None and Decimal(estimate_high) > most:
        raise BudgetExceeded(f"the query may cost ${estimate_high:.2f}, more than ${most}")
