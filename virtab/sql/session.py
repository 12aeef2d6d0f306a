"""SQL over a schema: remembered rows first, then only the models that the text needs."""

from __future__ import annotations

import re
from decimal import Decimal

from pyspark.sql import Column, DataFrame, SparkSession

from ..approx.aggregate import approx_agg, approx_groups
from ..approx.sampling import sample_blobs
from ..exec.ledger import Ledger
from ..exec.materialize import Generator
from ..exec.pruned import declared, generate
from ..memo.store import Memo
from ..model.graph import plan_models
from ..model.schema import BaseTable, Schema
from ..plans.analyze import Demand, demand, mentioned
from ..session import shared_path
from .grammar import TargetError, Targets, split_targets

_AGG = re.compile(r"^\s*select\s+(avg|sum|count|min|max|count\s*\(\s*distinct)\s*\(?\s*([\w*.]+)\s*\)\s*(?:as\s+\w+\s*)?from\s+(\w+)(?:\s+where\s+(.*))?\s*$", re.I | re.S)

_GROUPED = re.compile(r"^\s*select\s+(\w+)\s*,\s*(avg|sum|count)\s*\(\s*([\w*.]+)\s*\)\s*(?:as\s+\w+\s*)?from\s+(\w+)(?:\s+where\s+(.*?))?\s+group\s+by\s+(\w+)\s*$", re.I | re.S)


class VirtualSession:
    """Runs SQL text over stored and virtual tables; the caller never names a model."""

    def __init__(self, spark: SparkSession, schema: Schema, memo: Memo | None = None):
        self.spark, self.schema, self.memo = spark, schema.validate(), memo
        self.ledger = Ledger()
        self.proxies: dict[str, dict] = {}

    def proxy(self, base: str, groups: Column | None = None, size: Column | None = None, scored: DataFrame | None = None) -> None:
        """What steers selections over a base: groups and sizes of blobs, whose rates a pilot buys, or a table (key, score)."""
        self.proxies[base] = {"groups": groups, "size": size, "scored": scored}

    def sql(self, text: str, max_dollars: Decimal | None = None, seed: int = 0) -> DataFrame:
        query, targets = split_targets(text)
        if targets.error is not None:
            return self._approximate(query, targets.error, targets.confidence, targets.spend or max_dollars, seed)
        if targets.recall is not None or targets.precision is not None:
            return self._select(query, targets, seed)
        if max_dollars is not None or targets.spend is not None:
            self._guard(query, min(x for x in (max_dollars, targets.spend) if x is not None))
        return self._exact(query)

    def _guard(self, text: str, most: Decimal, sample: int = 100) -> None:
        """Refuses a text whose estimated price is over the limit: what it needs runs on a few blobs of each base."""
        from ..approx.aggregate import guard

        want = demand(self.spark, self.schema, text)
        price = 0.0
        for base in self._bases(want):
            g = Generator(self.schema, self.memo, Ledger())
            total = base.rows.count()
            n = min(sample, total)
            have = generate(g, want, {base.name: sample_blobs(base.rows, list(base.key), n)})
            self.ledger.rows += g.ledger.rows
            blobs = total
            if want.limit is not None:  # rounds of blobs, each twice the last, until the rows are found
                found = self._over(declared(self.schema, have, self._mentioned(text)), text).count()
                blobs = min(total, 2 * n * want.limit / max(found, 1) if found < want.limit else n)
            price += float(g.ledger.dollars()) / max(1, n) * blobs
        guard(price, most)

    def _mentioned(self, text: str) -> list[str]:
        return mentioned(text, [*self.schema.virtuals, *self.schema.bases, *self.schema.metas])

    def _bases(self, want: Demand) -> list[BaseTable]:
        """Base tables that models of the text start from."""
        keys = {self.schema.blob_key(u.table) for u in want.uses if u.table in self.schema.virtuals}
        return [b for b in self.schema.bases.values() if b.key in keys]

    def remembered(self, text: str) -> DataFrame:
        """The query over what the memo holds: no model runs."""
        have = {b.name: b.rows for b in (*self.schema.bases.values(), *self.schema.metas.values())}
        for name in mentioned(text, self.schema.virtuals):
            makers = [m for m in self.schema.mappings.values() if m.target == name]
            g = Generator(self.schema, self.memo, Ledger())
            rows = None
            for m in makers:
                base = self.schema.virtuals[name]
                kinds = base.columns
                got = self.memo.read(m, kinds.__class__([f for f in kinds if f.name in base.key or f"{name}.{f.name}" in m.outputs]))
                rows = got if rows is None else rows.join(got, [c for c in got.columns if c in rows.columns], "left")
            del g
            have[name] = rows
        return self._over(have, text)

    def _over(self, have: dict[str, DataFrame], text: str) -> DataFrame:
        for name, df in have.items():
            df.createOrReplaceTempView(name)
        return self.spark.sql(text)

    def _exact(self, text: str) -> DataFrame:
        limit = re.search(r"\blimit\s+(\d+)\s*$", text, re.I)
        if limit and self.memo is not None and not re.search(r"\border\s+by\b", text, re.I):
            first = self.remembered(text)
            if first.count() >= int(limit[1]):
                return first
        want = demand(self.spark, self.schema, text)
        bases = self._bases(want)
        if want.limit is not None and len(bases) == 1:
            return self._limited(text, want, bases[0])
        have = generate(Generator(self.schema, self.memo, self.ledger), want)
        return self._over(declared(self.schema, have, self._mentioned(text)), text)

    def _limited(self, text: str, want: Demand, base: BaseTable, first: int = 64, growth: int = 4) -> DataFrame:
        """Any so many rows of the answer: rounds of blobs below a growing hash threshold, until there are enough.

        A round keeps the blobs of the one before, whose results are remembered, so nothing is bought twice.
        """
        memo = self.memo or Memo(self.spark, shared_path(self.spark, "limit-memo"))
        total, n = base.rows.count(), first
        while True:
            some = base.rows if n >= total else sample_blobs(base.rows, list(base.key), n, by="threshold", total=total)
            have = generate(Generator(self.schema, memo, self.ledger), want, {base.name: some})
            rows = self._over(declared(self.schema, have, self._mentioned(text)), text)
            if n >= total or rows.count() >= want.limit:
                return rows
            n *= growth

    def _select(self, text: str, targets: Targets, seed: int) -> DataFrame:
        """Rows of the text that lie in a set of blobs which meets the target. The text is a plain selection that gives the base's key."""
        from ..approx.select_query import approx_select

        want = demand(self.spark, self.schema, text)
        bases = self._bases(want)
        if not want.monotone or len(bases) != 1:
            raise TargetError("RECALL and PRECISION take a plain selection of rows that start from one base")
        base = bases[0]
        if base.name not in self.proxies:
            raise TargetError(f"RECALL and PRECISION need a proxy: tell it with session.proxy({base.name!r}, groups, size)")
        g = Generator(self.schema, self.memo or Memo(self.spark, shared_path(self.spark, "select-memo")), self.ledger)

        def rows_of(blobs: DataFrame) -> DataFrame:
            have = generate(g, want, {base.name: base.rows.join(blobs, list(base.key), "left_semi")})
            out = self._over(declared(self.schema, have, self._mentioned(text)), text)
            if not set(base.key) <= set(out.columns):
                raise TargetError(f"the text must give {', '.join(base.key)}, so that its rows are known by blob")
            return out

        got = approx_select(base.rows, list(base.key), rows_of, self.ledger, targets.recall, targets.precision, targets.confidence, seed=seed, **self.proxies[base.name])
        return got.rows

    def _approximate(self, text: str, error: float, confidence: float, spend: Decimal | None, seed: int) -> DataFrame:
        from pyspark.sql import functions as F

        from ..exec.ledger import Budget

        m = _AGG.match(text)
        if not m and (m := _GROUPED.match(text)) and m[1].lower() == m[6].lower():
            g = Generator(self.schema, self.memo, self.ledger)
            column = m[3].split(".")[-1]
            got, _ = approx_groups(self.schema, m[4], m[2].lower(), None if column == "*" else column, [m[1]], error, confidence, F.expr(m[5]) if m[5] else None, g, seed=seed, budget=Budget(dollars=spend))
            return got
        if not m:
            raise TargetError("WITHIN takes one aggregate of one virtual table, with an optional filter, alone or by one column")
        agg, column, name, where = m[1].lower(), m[2].split(".")[-1], m[3], m[4]
        value = None if column == "*" else column
        g = Generator(self.schema, self.memo, self.ledger)
        a = approx_agg(self.schema, name, agg.split("(")[0].strip() if "distinct" not in agg else "count distinct", value, F.expr(where) if where else None, generator=g, error=error, confidence=confidence, budget=Budget(dollars=spend), seed=seed)
        return self.spark.createDataFrame([(a.estimate, a.low, a.high, a.blobs, a.total_blobs, a.calls, a.dollars, ",".join(a.flags))], "estimate double, low double, high double, blobs long, total_blobs long, calls long, dollars decimal(18,8), flags string")

    def models(self, text: str) -> list[str]:
        """Names of the models a text needs."""
        want = demand(self.spark, self.schema, text)
        return [m.name for m in plan_models(self.schema, [f"{t}.{c}" for t, cs in want.columns.items() if t in self.schema.virtuals for c in (cs or self.schema.virtuals[t].key)])]
