"""The column graph: order of models, and what a set of wanted columns needs."""

from __future__ import annotations

from collections.abc import Iterable

from .schema import Mapping, Schema, SchemaError, split_name


def parents_of(schema: Schema, m: Mapping) -> set[str]:
    """Models whose outputs a model reads; a key that its parent table's producer makes counts too."""
    out = set()
    for c in m.inputs:
        p = schema.producer(c)
        if p is not None:
            out.add(p.name)
            continue
        t, name = split_name(c)
        if t in schema.virtuals and name in schema.virtuals[t].key:
            out |= {x.name for x in schema.mappings.values() if x.name != m.name and split_name(x.outputs[0])[0] == t and any(split_name(o)[1] in schema.virtuals[t].key for o in x.outputs)}
    return out


def topological(schema: Schema) -> list[str]:
    """Models so that each comes after those it reads; a cycle is an error that names its columns."""
    needs = {m.name: parents_of(schema, m) for m in schema.mappings.values()}
    done: list[str] = []
    while len(done) < len(needs):
        ready = sorted(n for n, p in needs.items() if n not in done and p <= set(done))
        if not ready:
            left = [schema.mappings[n] for n in needs if n not in done]
            raise SchemaError("cycle among columns " + ", ".join(sorted({c for m in left for c in m.outputs})))
        done += ready
    return done


def plan_models(schema: Schema, columns: Iterable[str]) -> list[Mapping]:
    """The least set of models that the wanted columns need, parents first."""
    wanted: set[str] = set()
    todo: list[str] = []

    def want(column: str) -> None:
        p = schema.producer(column)
        if p is not None:
            todo.append(p.name)
            return
        t, name = split_name(column)
        if t in schema.virtuals:  # a key column: whoever makes the table's rows
            makers = [m for m in schema.mappings.values() if split_name(m.outputs[0])[0] == t]
            own = [m for m in makers if any(split_name(o)[1] in schema.virtuals[t].key for o in m.outputs)] or makers
            todo.extend(m.name for m in own[:1])

    for c in columns:
        want(c)
    while todo:
        n = todo.pop()
        if n not in wanted:
            wanted.add(n)
            todo.extend(parents_of(schema, schema.mappings[n]))
    return [schema.mappings[n] for n in topological(schema) if n in wanted]
