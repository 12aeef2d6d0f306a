"""Schemas from YAML files."""

from __future__ import annotations

import importlib
from decimal import Decimal

import yaml
from pyspark.sql import SparkSession

from ..mappers.models import PythonModel, ReplayModel, RestModel, SqlModel
from .schema import Price, Schema, SchemaError


def _callable(path: str):
    module, _, name = path.partition(":")
    return getattr(importlib.import_module(module), name)


def _model(spec: dict, spark: SparkSession, sf_dir: str):
    kind = spec.get("kind")
    if kind == "sql":
        return SqlModel(tuple(spec["exprs"]), explode=spec.get("explode"), where=spec.get("where"))
    if kind == "python":
        return PythonModel(_callable(spec["call"]), spec["returns"])
    if kind == "rest":
        return RestModel(spec["url"], spec["returns"], float(spec.get("timeout", 10)), int(spec.get("retries", 2)))
    if kind == "replay":
        rows = spark.sql(spec["query"]) if "query" in spec else spark.read.parquet(spec["path"].replace("{sf_dir}", sf_dir))
        return ReplayModel(rows, tuple(spec["keys"]))
    raise SchemaError(f"unknown kind of model {kind!r}")


def load_schema(path: str, spark: SparkSession, sf_dir: str = "") -> Schema:
    """Reads ``tables`` (stored files as views), ``base``, ``meta``, ``virtual`` and ``models``; the result is validated."""
    with open(path) as f:
        spec = yaml.safe_load(f)
    for name, where in (spec.get("tables") or {}).items():
        spark.read.parquet(where.replace("{sf_dir}", sf_dir)).createOrReplaceTempView(name)
    s = Schema()
    for name, b in (spec.get("base") or {}).items():
        s.base(name, spark.sql(b["query"]), b["key"], b.get("meta", ()))
    for name, b in (spec.get("meta") or {}).items():
        s.meta(name, spark.sql(b["query"]), b["key"])
    for name, v in (spec.get("virtual") or {}).items():
        s.virtual(name, v["columns"], v["key"])
    for name, m in (spec.get("models") or {}).items():
        price = Price(*(Decimal(str(m[k])) if k in m else None for k in ("price", "unit_price")), m.get("unit"))
        s.mapping(name, m.get("inputs", ()), m["outputs"], m.get("cardinality", "one"), model=_model(m["model"], spark, sf_dir), price=price,
                  batch=int(m.get("batch", 1)), max_fanout=m.get("max_fanout"), seed=int(m.get("seed", 0)), version=str(m.get("version", "1")))
    return s.validate()
