"""Selection by a recall or precision target over what models generate, with what it costs.

The score that steers the draw is bought, too: a pilot of hash-sampled blobs tells how many matching rows a blob of each group
holds per unit of size. Groups and sizes are expressions over stored columns; an index or any other supplied score may take their place.
"""

from __future__ import annotations

from collections.abc import Callable
from dataclasses import dataclass

from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

from ..exec.exact import Query, remembering, run_on
from ..exec.ledger import Ledger
from ..exec.materialize import Generator
from ..session import stored
from .sampling import sample_blobs
from .selection import Selection, select_precision, select_recall


def pilot_score(base: DataFrame, key: list[str], rows_of: Callable[[DataFrame], DataFrame], groups: Column | None, size: Column | None, pilot: int, seed: int) -> DataFrame:
    """(key, score): matching rows per unit of size in the blob's group among the pilot, times the blob's size.

    A group's rate is drawn to that of all groups by the weight of one blob, so that no score rests on nothing.
    """
    judged = base.select(*key, (groups if groups is not None else F.lit("")).cast("string").alias("__g"), F.greatest((size if size is not None else F.lit(1.0)).cast("double"), F.lit(1e-9)).alias("__size"))
    some = stored(sample_blobs(judged, key, pilot, seed), "pilot")
    counts = rows_of(some.select(*key)).groupBy(*key).agg(F.count(F.lit(1)).alias("__m"))
    seen = some.join(counts, key, "left").groupBy("__g").agg(F.count(F.lit(1)).alias("n"), F.sum("__size").alias("s"), F.coalesce(F.sum("__m"), F.lit(0)).cast("double").alias("m"))
    found = seen.collect()  # a row per group of the pilot
    n, total, hits = (sum(r[c] for r in found) for c in ("n", "s", "m"))
    whole, unit = (hits + 0.5) / max(total, 1e-9), total / max(n, 1)
    rate = F.lit(float(whole))
    for r in found:
        rate = F.when(F.col("__g").eqNullSafe(F.lit(r["__g"])), F.lit(float((r.m + whole * unit) / (r.s + unit)))).otherwise(rate)
    return judged.select(*key, (rate * F.col("__size")).alias("score"))


@dataclass
class Selected:
    """``blobs`` of the selection and, where asked for, their matching ``rows``; ``paid`` for blobs alone and with the rows."""

    selection: Selection
    rows: DataFrame | None
    pilot_calls: int
    blob_dollars: float
    dollars: float
    calls: int


def approx_select(base: DataFrame, key: list[str], rows_of: Callable[[DataFrame], DataFrame], ledger: Ledger, recall: float | None = None, precision: float | None = None, confidence: float = 0.95, draws: int = 300, pilot: int = 50, seed: int = 0, groups: Column | None = None, size: Column | None = None,
                  scored: DataFrame | None = None, with_rows: bool = True, **options) -> Selected:
    """``rows_of`` generates the matching rows of given blobs, with their key; results are remembered by its generator, so blobs of the pilot and the draw are not bought again."""
    if (recall is None) == (precision is None):
        raise ValueError("give a recall or a precision")
    before = ledger.calls()
    scores = stored(scored if scored is not None else pilot_score(base, key, rows_of, groups, size, pilot, seed), "scores")
    pilot_calls = ledger.calls() - before
    matches_of = lambda blobs: rows_of(blobs).groupBy(*key).agg(F.count(F.lit(1)).alias("matches"))
    if recall is not None:
        sel = select_recall(scores, key, "score", matches_of, recall, draws, confidence, seed, **options)
    else:
        sel = select_precision(scores, key, "score", matches_of, precision, draws, confidence, seed, **options)
    sel.blobs = stored(sel.blobs, "selected")
    blob_dollars = float(ledger.dollars())
    rows = stored(rows_of(sel.blobs), "selected-rows") if with_rows else None
    return Selected(sel, rows, pilot_calls, blob_dollars, float(ledger.dollars()), ledger.calls())


def select_query(q: Query, key: list[str] | None = None, generator: Generator | None = None, **options) -> Selected:
    """The matching rows of a query, by target. Options as for ``approx_select``."""
    g = remembering(generator or Generator(q.schema))
    key = key or list(q.base().key)
    full = q.survivors()

    def rows_of(blobs: DataFrame) -> DataFrame:
        return run_on(Query(q.schema, q.columns, q.where), full.join(blobs, key, "left_semi"), g)[0]

    return approx_select(full, key, rows_of, g.ledger, **options)
