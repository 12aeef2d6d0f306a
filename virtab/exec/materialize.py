"""Generation of virtual rows: models in topological order over a set of blobs, remembered results first."""

from __future__ import annotations

from collections.abc import Iterable
from decimal import Decimal

from pyspark.sql import DataFrame
from pyspark.sql import functions as F
from pyspark.sql.types import StructField, StructType

from ..memo.store import Memo
from ..model.graph import plan_models
from ..model.schema import Mapping, Schema, SchemaError, split_name
from ..session import stored
from .ledger import Ledger


class FanoutError(RuntimeError):
    pass


class Generator:
    """Runs models over blobs, keeps the ledger, and keeps or reads the memo where there is one."""

    def __init__(self, schema: Schema, memo: Memo | None = None, ledger: Ledger | None = None):
        self.schema, self.memo, self.ledger = schema, memo, ledger if ledger is not None else Ledger()

    # inputs -----------------------------------------------------------------
    def input_keys(self, m: Mapping) -> tuple[str, ...]:
        """Key columns among a model's inputs: they tie outputs to inputs."""
        keys: list[str] = []
        for c in m.inputs:
            t, name = split_name(c)
            owner = self.schema.bases.get(t) or self.schema.virtuals.get(t) or self.schema.metas.get(t)
            if name in owner.key and name not in keys:
                keys.append(name)
        return tuple(keys)

    def inputs(self, m: Mapping, have: dict[str, DataFrame]) -> DataFrame:
        """Distinct input rows of a model, from tables joined by the keys they share."""
        by_table: dict[str, list[str]] = {}
        for c in m.inputs:
            t, name = split_name(c)
            by_table.setdefault(t, []).append(name)
        out = None
        for t, names in by_table.items():
            rows = have[t].select(*dict.fromkeys(names))
            if out is None:
                out = rows
                continue
            shared = [n for n in names if n in out.columns]
            if not shared:
                raise SchemaError(f"model {m.name}: {t} shares no key with its other inputs")
            out = out.join(rows, shared)
        return out.dropDuplicates(list(self.input_keys(m)))

    # running ----------------------------------------------------------------
    def output_schema(self, m: Mapping, inputs: DataFrame) -> StructType:
        v = self.schema.virtuals[m.target]
        keys = self.input_keys(m)
        names = [split_name(c)[1] for c in m.outputs]
        return StructType([inputs.schema[k] for k in keys] + [StructField(n, v.columns[n].dataType) for n in names if n not in keys])

    def run(self, m: Mapping, inputs: DataFrame, run_id: str = "") -> DataFrame:
        """Outputs of a model for these inputs: what is remembered, and what is run for the rest."""
        keys, schema = self.input_keys(m), self.output_schema(m, inputs)

        def call(rows: DataFrame) -> DataFrame:
            raw = m.model.run(rows, keys, m.batch)
            return raw.select(*[F.col(f.name).cast(f.dataType) for f in schema])

        if self.memo is None or not m.deterministic:
            rows = stored(inputs, f"in-{m.name}")
            self.ledger.add(m, rows.count(), run_id, self._units(m, rows))
            out = call(rows)
        else:
            todo = stored(self.memo.missing(m, inputs, keys), f"in-{m.name}")
            if todo.isEmpty():
                self.ledger.add(m, 0, run_id)
            else:
                run, calls = self.memo.commit(m, todo, call(todo), keys)
                self.ledger.add(m, calls, run, self._units(m, todo))
            out = self.memo.read(m, schema).join(inputs.select(*keys), list(keys), "left_semi")
        if m.cardinality == "many" and m.max_fanout is not None:
            over = out.groupBy(*keys).count().filter(F.col("count") > m.max_fanout)
            if not over.isEmpty():
                raise FanoutError(f"model {m.name} gave more than {m.max_fanout} rows for an input")
        return out

    @staticmethod
    def _units(m: Mapping, rows: DataFrame) -> Decimal | None:
        """Sum of the column that a price per unit goes by."""
        if m.price.per_unit is None or m.price.unit_col is None:
            return None
        return Decimal(str(rows.agg(F.coalesce(F.sum(m.price.unit_col), F.lit(0))).first()[0]))

    def materialize(self, columns: Iterable[str], blobs: DataFrame | None = None, base: str | None = None, run_id: str = "") -> dict[str, DataFrame]:
        """Every table that the wanted columns need, generated for the blobs (all of them by default)."""
        have: dict[str, DataFrame] = {n: b.rows for n, b in (*self.schema.bases.items(), *self.schema.metas.items())}
        if blobs is not None:
            have[base or next(iter(self.schema.bases))] = blobs
        for m in plan_models(self.schema, columns):
            self.merge(have, m, self.run(m, self.inputs(m, have), run_id))
        return have

    def merge(self, have: dict[str, DataFrame], m: Mapping, out: DataFrame) -> None:
        """Adds a model's outputs to its table."""
        t = m.target
        have[t] = out if t not in have else have[t].join(out, list(self.input_keys(m)), "inner" if m.cardinality == "one" else "left")


def count_calls(schema: Schema, columns: Iterable[str], blobs: DataFrame | None = None, base: str | None = None) -> Ledger:
    """What generating the columns for the blobs (all of them by default) would be charged, by counting the inputs of each model."""
    g = Generator(schema)
    have: dict[str, DataFrame] = {n: b.rows for n, b in (*schema.bases.items(), *schema.metas.items())}
    if blobs is not None:
        have[base or next(iter(schema.bases))] = blobs
    for m in plan_models(schema, columns):
        inputs = g.inputs(m, have)
        g.ledger.add(m, inputs.count(), "", g._units(m, inputs))
        kinds = g.output_schema(m, inputs)
        g.merge(have, m, m.model.run(inputs, g.input_keys(m), m.batch).select(*[F.col(f.name).cast(f.dataType) for f in kinds]))
    return g.ledger


def materialize(schema: Schema, columns: Iterable[str], blobs: DataFrame | None = None, memo: Memo | None = None, ledger: Ledger | None = None) -> dict[str, DataFrame]:
    return Generator(schema, memo, ledger).materialize(columns, blobs)
