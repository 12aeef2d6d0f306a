"""Generation for a text: each model runs only on rows that can still reach the answer.

A use of a table is restricted by its own filters on key columns and by the filtered rows of uses it is joined with.
Models whose tables bear filters run first, the cheaper ones before the dearer ones, so that what they reject
spares the others. Where a table is used several times, a row is generated if any of the uses may need it.
"""

from __future__ import annotations

from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from ..model.graph import parents_of, plan_models
from ..model.schema import Mapping, Schema
from ..plans.analyze import Demand, Use
from .materialize import Generator


def _price(m: Mapping):
    return (m.price.per_call or 0) + (m.price.per_unit or 0)


def order_models(schema: Schema, want: Demand) -> list[tuple[Mapping, list[Use]]]:
    """Needed models with the uses that need them, parents first; of those ready, ancestors of filtered tables, at equal price those of one row a blob, whose filter rejects whole blobs."""
    needs: dict[str, list[Use]] = {}
    first: dict[str, float] = {}
    for u in want.uses:
        if u.table in schema.virtuals:
            models = plan_models(schema, [f"{u.table}.{c}" for c in {*u.columns, *schema.virtuals[u.table].key}])
            chain = float(sum(_price(m) for m in models))
            for m in models:
                needs.setdefault(m.name, []).append(u)
                if u.filters:
                    first[m.name] = min(chain, first.get(m.name, chain))
    out: list[tuple[Mapping, list[Use]]] = []
    left = dict(needs)
    while left:
        ready = [n for n in left if not parents_of(schema, schema.mappings[n]) & set(left)]
        n = min(ready, key=lambda n: (first.get(n, float("inf")), schema.mappings[n].cardinality == "many", float(_price(schema.mappings[n])), n))
        out.append((schema.mappings[n], left.pop(n)))
    return out


def _restricted(g: Generator, m: Mapping, inputs: DataFrame, uses: list[Use], have: dict[str, DataFrame], done: set[str]) -> DataFrame:
    """Inputs of a model that some use may need, by what is known so far."""
    keys = g.input_keys(m)
    branches = []
    for u in uses:
        own = [c for c in u.filters if c.columns <= set(keys)]
        others = []
        for w, pairs in u.limits:
            stored = w.table not in g.schema.virtuals
            shared = {a: b for a, b in pairs if a in keys and (b in g.schema.virtuals[w.table].key if not stored else True)}
            if shared and w.filters and (stored or w.table in done and {c for f in w.filters for c in f.columns} <= set(have[w.table].columns)):
                others.append((w, shared))
        if not own and not others:
            return inputs
        branches.append((u, own, others))
    parts = []
    for u, own, others in branches:
        rows = u.keep(inputs, own)
        for w, shared in others:
            side = w.keep(have[w.table]).select(*[F.col(b).alias(a) for a, b in shared.items()]).distinct()
            rows = rows.join(side, list(shared), "left_semi")
        parts.append(rows.select(inputs.columns))
    out = parts[0]
    for p in parts[1:]:
        out = out.unionAll(p)
    return out if len(parts) == 1 else out.dropDuplicates(list(keys))


def generate(g: Generator, want: Demand, blobs: dict[str, DataFrame] | None = None) -> dict[str, DataFrame]:
    """Every table the text mentions; ``blobs`` gives the part of a base that models may run on."""
    schema = g.schema
    stored = {n: b.rows for n, b in (*schema.bases.items(), *schema.metas.items())}
    have = {**stored, **(blobs or {})}
    models = order_models(schema, want)
    to_come: dict[str, int] = {}
    for m, _ in models:
        to_come[m.target] = to_come.get(m.target, 0) + 1
    done: set[str] = set()
    for m, uses in models:
        out = g.run(m, _restricted(g, m, g.inputs(m, have), uses, have, done))
        g.merge(have, m, out)
        to_come[m.target] -= 1
        if not to_come[m.target]:
            done.add(m.target)
    return {**{t: df for t, df in have.items() if t in schema.virtuals}, **stored}


def declared(schema: Schema, have: dict[str, DataFrame], tables) -> dict[str, DataFrame]:
    """The tables with all their declared columns: those that no model was asked for are null, as nothing reads them."""
    out = {}
    for n in tables:
        if n not in schema.virtuals:
            out[n] = have[n]
            continue
        v = schema.virtuals[n]
        spark = next(iter(schema.bases.values())).rows.sparkSession
        rows = have[n] if n in have else spark.createDataFrame([], v.columns)
        out[n] = rows.select(*[F.col(f.name) if f.name in rows.columns else F.lit(None).cast(f.dataType).alias(f.name) for f in v.columns])
    return out
