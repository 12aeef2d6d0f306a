"""Schemas of base, virtual and metadata tables, and the models that map columns to columns."""

from __future__ import annotations

from collections.abc import Iterable
from dataclasses import dataclass, field
from decimal import Decimal

from pyspark.sql import DataFrame
from pyspark.sql.types import StructType


class SchemaError(ValueError):
    """A rule that a schema breaks; the message names the column or model."""


@dataclass(frozen=True)
class Price:
    """Dollars per call (input row) and per unit of a column (a token, a second)."""

    per_call: Decimal | None = None
    per_unit: Decimal | None = None
    unit_col: str | None = None


@dataclass
class BaseTable:
    name: str
    key: tuple[str, ...]
    rows: DataFrame
    meta: tuple[str, ...] = ()


@dataclass
class VirtualTable:
    name: str
    key: tuple[str, ...]
    columns: StructType


@dataclass
class Mapping:
    """One model: input columns to output columns, as ``table.column`` names."""

    name: str
    inputs: tuple[str, ...]
    outputs: tuple[str, ...]
    cardinality: str
    model: object = None
    price: Price = field(default_factory=Price)
    batch: int = 1
    max_fanout: int | None = None
    value_bounds: dict[str, float] = field(default_factory=dict)
    seed: int = 0
    version: str = "1"
    deterministic: bool = True

    @property
    def fingerprint(self) -> str:
        return f"{self.name}-v{self.version}-s{self.seed}"

    @property
    def target(self) -> str:
        return self.outputs[0].split(".")[0]


def split_name(column: str) -> tuple[str, str]:
    t, _, c = column.partition(".")
    if not c:
        raise SchemaError(f"{column!r} is not of the form table.column")
    return t, c


class Schema:
    def __init__(self):
        self.bases: dict[str, BaseTable] = {}
        self.virtuals: dict[str, VirtualTable] = {}
        self.metas: dict[str, BaseTable] = {}
        self.mappings: dict[str, Mapping] = {}

    # declarations -----------------------------------------------------------
    def base(self, name: str, rows: DataFrame, key: Iterable[str], meta: Iterable[str] = ()) -> BaseTable:
        self.bases[name] = BaseTable(name, tuple(key), rows, tuple(meta))
        return self.bases[name]

    def meta(self, name: str, rows: DataFrame, key: Iterable[str]) -> BaseTable:
        self.metas[name] = BaseTable(name, tuple(key), rows)
        return self.metas[name]

    def virtual(self, name: str, columns: StructType | str, key: Iterable[str]) -> VirtualTable:
        kinds = columns if isinstance(columns, StructType) else StructType.fromDDL(columns)
        self.virtuals[name] = VirtualTable(name, tuple(key), kinds)
        return self.virtuals[name]

    def mapping(self, name: str, inputs: Iterable[str], outputs: Iterable[str], cardinality: str = "one", **options) -> Mapping:
        self.mappings[name] = Mapping(name, tuple(inputs), tuple(outputs), cardinality, **options)
        return self.mappings[name]

    # lookups ----------------------------------------------------------------
    def stored_columns(self) -> set[str]:
        return {f"{t.name}.{c}" for t in (*self.bases.values(), *self.metas.values()) for c in t.rows.columns}

    def virtual_columns(self) -> set[str]:
        return {f"{v.name}.{c}" for v in self.virtuals.values() for c in v.columns.names}

    def producer(self, column: str) -> Mapping | None:
        return next((m for m in self.mappings.values() if column in m.outputs), None)

    def blob_key(self, table: str | None = None) -> tuple[str, ...]:
        """Key of the base table that a virtual table hangs from: the base whose key columns it carries."""
        if table in self.bases:
            return self.bases[table].key
        owned = self.virtuals[table].key if table else ()
        fit = [b for b in self.bases.values() if table is None or set(b.key) <= set(owned)]
        if not fit:
            raise SchemaError(f"{table} carries the key of no base table")
        return max(fit, key=lambda b: len(b.key)).key

    # validation -------------------------------------------------------------
    def validate(self, check_keys: bool = False) -> "Schema":
        from .graph import topological

        topological(self)  # V1: no cycle
        stored, virtual = self.stored_columns(), self.virtual_columns()
        made: dict[str, str] = {}
        for m in self.mappings.values():
            if m.cardinality not in ("one", "many", "optional"):
                raise SchemaError(f"model {m.name}: cardinality {m.cardinality!r}")
            if not m.inputs:
                raise SchemaError(f"column {m.outputs[0]} is generated but has no parent")  # V2
            for c in m.inputs:
                if c not in stored and c not in virtual:
                    raise SchemaError(f"model {m.name} reads {c}, which no table has")
            for c in m.outputs:
                if c in made:
                    raise SchemaError(f"column {c} has two producers: {made[c]} and {m.name}")  # V6
                if c not in virtual:
                    raise SchemaError(f"column {c} of model {m.name} has no declared type")  # V7
                made[c] = m.name
            target = split_name(m.outputs[0])[0]
            blob = self.blob_key(target)
            given = {split_name(c)[1] for c in m.inputs}
            if not set(blob) <= given:
                raise SchemaError(f"model {m.name} lacks the blob key {', '.join(sorted(set(blob) - given))} among its inputs")  # V4
            sources = {split_name(c)[0] for c in m.inputs}
            for t in sources & set(self.virtuals):  # V5: tables read together are joined by keys
                missing = set(self.virtuals[t].key) - given
                if len(sources) > 1 and missing:
                    raise SchemaError(f"model {m.name} reads several tables but not the key {', '.join(sorted(missing))} of {t}")
        for c in sorted(virtual):  # V3: a column without a parent must be stored; keys come with the parent rows
            t, name = split_name(c)
            if c not in made and name not in self.virtuals[t].key:
                raise SchemaError(f"column {c} has no parent and is not stored")
        if check_keys:
            for b in self.bases.values():
                if not b.rows.groupBy(*b.key).count().filter("count > 1").isEmpty():
                    raise SchemaError(f"base table {b.name}: its key is not unique")
        return self
