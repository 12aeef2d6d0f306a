"""Exact queries over chains of virtual tables: exhaustive, filtered, and in a static order of predicates.

A query names a table chain by the columns it reads. Its rows are the flattened rows of the chain. A model runs
once for each distinct input among the rows that are still alive, so the ledger counts what would be paid.
"""

from __future__ import annotations

from dataclasses import dataclass, field
from decimal import Decimal
from itertools import permutations

from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

from ..functions.hashing import portable
from ..mappers.models import cost_of
from ..memo.store import Memo
from ..model.graph import plan_models
from ..model.schema import Mapping, Schema, split_name
from ..plans.predicate import Predicate, atoms, clause_expr, to_cnf
from ..session import shared_path, stored
from .adaptive import calibrated, greedy_order, step_column
from .ledger import Ledger
from .materialize import Generator


@dataclass
class Query:
    """Rows of the chain that hold ``columns``; ``stored`` filters base columns, ``where`` everything else."""

    schema: Schema
    columns: tuple[str, ...]
    where: Predicate | None = None
    stored: Column | None = None
    limit: int | None = None

    def clauses(self) -> list[frozenset]:
        return to_cnf(self.where) if self.where is not None else []

    def base(self):
        names = {split_name(c)[0] for c in self.columns} | {split_name(a.column)[0] for a in (atoms(self.where) if self.where is not None else ())}
        for n in sorted(names):
            if n in self.schema.virtuals:
                key = self.schema.blob_key(n)
                return next(b for b in self.schema.bases.values() if b.key == key)
        return self.schema.bases[sorted(names)[0]]

    def survivors(self) -> DataFrame:
        rows = self.base().rows
        return rows.filter(self.stored) if self.stored is not None else rows


def clause_columns(c: frozenset) -> set[str]:
    return {a.column for part in c for a in atoms(part)}


def clause_models(schema: Schema, c: frozenset) -> list[Mapping]:
    return plan_models(schema, clause_columns(c))


def clause_price(schema: Schema, c: frozenset, done: set[str] = frozenset()) -> Decimal:
    """Price of the models a clause still needs."""
    return sum((m.price.per_call or Decimal(0) for m in clause_models(schema, c) if m.name not in done), Decimal(0))


def static_order(schema: Schema, clauses: list[frozenset], order: str, seed: int = 0) -> list[frozenset]:
    """``cost_asc``, ``cost_desc`` or ``random``; ties by the clause's columns."""
    name = lambda c: sorted(clause_columns(c))
    if order == "random":
        import random

        out = sorted(clauses, key=name)
        random.Random(seed).shuffle(out)
        return out
    if order not in ("cost_asc", "cost_desc"):
        raise ValueError(f"unknown order {order!r}")
    sign = 1 if order == "cost_asc" else -1
    return sorted(clauses, key=lambda c: (sign * clause_price(schema, c), name(c)))


@dataclass
class Flow:
    """Flattened rows so far, with the models that have run on them.

    Keys keep their names; any other column is ``table__column``, as tables of a chain may use a name twice.
    """

    generator: Generator
    base: str
    rows: DataFrame
    done: set[str] = field(default_factory=set)

    def __post_init__(self):
        s = self.generator.schema
        self.keys = {k for t in (*s.bases.values(), *s.virtuals.values(), *s.metas.values()) for k in t.key}
        self.rows = self._named(self.rows, self.base)

    def _named(self, df: DataFrame, table: str) -> DataFrame:
        return df.select(*[F.col(c).alias(c if c in self.keys or c.startswith("__") else f"{table}__{c}") for c in df.columns])

    def column(self, name: str) -> Column:
        t, c = split_name(name)
        return F.col(c if c in self.keys else f"{t}__{c}")

    def keep(self, clause: frozenset) -> None:
        self.rows = self.rows.filter(clause_expr(clause, self.column))

    def apply(self, m: Mapping) -> None:
        if m.name in self.done:
            return
        keys = list(self.generator.input_keys(m))
        wanted = {split_name(c)[1]: self.column(c) for c in m.inputs}
        inputs = self.rows.select(*[c.alias(n) for n, c in wanted.items()]).filter(" and ".join(f"`{k}` is not null" for k in keys)).dropDuplicates(keys)
        out = self._named(self.generator.run(m, inputs), m.target)
        self.rows = self.rows.join(out, [c for c in out.columns if c in self.rows.columns], "left")
        self.done.add(m.name)

    def answer(self, columns) -> DataFrame:
        """The wanted columns of rows that exist in every virtual table they name: a blob without outputs has none."""
        rows = self.rows
        for m in plan_models(self.generator.schema, columns):
            if m.cardinality != "one" and any(split_name(c)[0] == m.target for c in columns):
                rows = rows.filter(self.column(m.outputs[0]).isNotNull())
        return rows.select(*[c.alias(n) for n, c in {split_name(x)[1]: self.column(x) for x in columns}.items()])


def run_exact(q: Query, strategy: str = "filtered", order: str = "cost_asc", seed: int = 0, generator: Generator | None = None, clauses: list[frozenset] | None = None, **adaptive) -> tuple[DataFrame, Ledger]:
    """(rows, ledger). ``exhaustive`` runs every needed model on every blob; ``filtered`` runs stored predicates first;
    ``ordered`` runs the clauses one by one in a static order, each on the rows the former left; ``adaptive`` gives each
    blob an order of its own (options of ``run_adaptive``)."""
    g = generator or Generator(q.schema)
    if strategy == "adaptive":
        rows, plan = run_adaptive(q, g, seed=seed, **adaptive)
        return (rows.limit(q.limit) if q.limit is not None else rows), g.ledger
    cs = clauses if clauses is not None else q.clauses()
    late = strategy == "exhaustive" and q.stored is not None
    flow = Flow(g, q.base().name, q.base().rows.withColumn("__stored", q.stored) if late else q.survivors())
    if strategy == "ordered":
        for c in cs if clauses is not None else static_order(q.schema, cs, order, seed):
            for m in clause_models(q.schema, c):
                flow.apply(m)
            flow.keep(c)
        for m in plan_models(q.schema, q.columns):
            flow.apply(m)
    else:
        for m in plan_models(q.schema, set(q.columns) | {c for x in cs for c in clause_columns(x)}):
            flow.apply(m)
        if late:
            flow.rows = flow.rows.filter("__stored")
        for c in cs:
            flow.keep(c)
    out = flow.answer(q.columns)
    return (out.limit(q.limit) if q.limit is not None else out), g.ledger


@dataclass
class AdaptivePlan:
    """What a pilot told: chance of each clause by group of blobs, calls a blob takes of each model, and the orders that came of it."""

    clauses: dict[str, frozenset]
    chances: dict[str, Column]
    calls: dict[str, float]
    orders: list[tuple[str, ...]]
    pilot_calls: int


def clause_name(c: frozenset) -> str:
    return " or ".join(sorted(repr(x) if not hasattr(x, "column") else f"{'not ' * x.negated}{x.column} {x.op} {x.value}" for x in c))


def _pilot(q: Query, g: Generator, blobs: DataFrame, clauses: dict[str, frozenset]) -> DataFrame:
    """The pilot blobs, with two columns per clause: the share of the blob's rows that pass, and whether any does."""
    key = list(q.base().key)
    out = blobs
    for i, c in enumerate(clauses.values()):
        flow = Flow(g, q.base().name, blobs)
        for m in clause_models(q.schema, c):
            flow.apply(m)
        passed = flow.rows.withColumn("__p", F.coalesce(clause_expr(c, flow.column), F.lit(False)).cast("double"))
        out = out.join(passed.groupBy(*key).agg(F.sum("__p").alias(f"__s{i}"), F.count(F.lit(1)).alias(f"__n{i}"), F.max("__p").alias(f"__b{i}")), key, "left")
    return out


def _chance(hits: Column, of: Column, seen: DataFrame, score: Column | None) -> Column:
    """The chance of a clause as an expression of a blob's group, or as a monotone step of its score, from what the pilot saw.

    A group's rate is drawn to that of all by the weight of one row.
    """
    if score is not None:
        return step_column(score.cast("double"), calibrated(seen.select(score.cast("double").alias("score"), (hits / of).alias("truth")), "score", "truth"))
    by = seen.groupBy("__group").agg(F.sum(hits).alias("s"), F.sum(of).alias("n")).collect()  # a row per group of the pilot
    whole = (sum(r.s for r in by) + 0.5) / (sum(r.n for r in by) + 1)
    out = F.lit(float(whole))
    for r in by:
        out = F.when(F.col("__group").eqNullSafe(F.lit(r["__group"])), F.lit(float((r.s + whole) / (r.n + 1)))).otherwise(out)
    return out


def run_adaptive(q: Query, g: Generator, groups: Column | None = None, scores: dict[str, Column] | None = None, pilot: int = 200, seed: int = 0, rank: str = "rejection", objective: str = "dollars") -> tuple[DataFrame, AdaptivePlan]:
    """Each blob's clauses in the order that its own chances and prices make best.

    A pilot of hash-sampled blobs runs every clause; what it bought is remembered, so the full run does not buy it again. The chance
    that a clause passes comes from the pilot: by ``groups`` (an expression of few values over stored columns), or by a
    monotone step of the clause's proxy in ``scores``. It is the share of passing rows where models to come run on rows, and that of
    blobs with a passing row where they run on blobs. A clause costs its models' calls a blob, as the pilot took them, times
    their prices, or their profiled seconds with the objective ``throughput``; models that an earlier clause has run cost nothing more.
    Blobs of one order go through its clauses one by one, each model on the rows the former clauses left.
    """
    from ..approx.sampling import sample_blobs

    own = remembering(g)
    spark = q.base().rows.sparkSession
    key = list(q.base().key)
    clauses = {clause_name(c): c for c in q.clauses()}
    names = list(clauses)
    rows = q.survivors().withColumn("__group", (groups if groups is not None else F.lit("")).cast("string"))
    before, old = g.ledger.calls(), len(g.ledger.rows)
    sampled = stored(sample_blobs(rows, key, pilot, seed), "pilot")
    seen = stored(_pilot(q, own, sampled, clauses), "pilot-passes")
    n = max(1, sampled.count())
    calls: dict[str, float] = {}
    for r in g.ledger.rows[old:]:
        calls[r[1]] = calls.get(r[1], 0.0) + r[2] / n
    pilot_calls = g.ledger.calls() - before
    unit = {m.name: cost_of(m, objective, lambda m=m: own.inputs(m, own.materialize([c for c in m.inputs if split_name(c)[0] in q.schema.virtuals], sampled.select(q.base().rows.columns), q.base().name))) for c in clauses.values() for m in clause_models(q.schema, c)}
    models = {name: {m.name: unit[m.name] * calls.get(m.name, 1.0) for m in clause_models(q.schema, c)} for name, c in clauses.items()}
    on_blobs = {m for m in unit if set(own.input_keys(q.schema.mappings[m])) <= set(key)}
    one, score = F.lit(1.0), lambda name: (scores or {}).get(name)
    by_row = {name: _chance(F.col(f"__s{i}"), F.col(f"__n{i}").cast("double"), seen, score(name)) for i, name in enumerate(names)}
    by_blob = {name: _chance(F.col(f"__b{i}"), one, seen, score(name)) for i, name in enumerate(names)}
    # a chance takes a value per group or step, so there are few different rows of them: each has its order
    at = [f"__c{i}" for i in range(2 * len(names))]
    judged = rows.withColumns(dict(zip(at, [*by_row.values(), *by_blob.values()]))) if names else rows
    found = [tuple(r) for r in judged.select(*at).distinct().collect()] if names else []
    best = {v: greedy_order(dict(zip(names, v)), models, rank, dict(zip(names, v[len(names) :])), on_blobs) for v in found}
    orders = sorted(set(best.values()))
    if best:
        table = spark.createDataFrame([(*v, orders.index(o)) for v, o in best.items()], ", ".join(f"`{c}` double" for c in at) + ", `__order` int")
        judged = judged.join(F.broadcast(table), at)
    else:
        judged = judged.withColumn("__order", F.lit(0))
    part, out = Query(q.schema, q.columns, q.where), None
    for i, o in enumerate(orders or [tuple(names)]):
        mine = judged.filter(F.col("__order") == i).select(q.base().rows.columns)
        got, _ = run_on(part, mine, own, clauses=[clauses[n] for n in o])
        out = got if out is None else out.unionAll(got)
    return out, AdaptivePlan(clauses, by_row, calls, orders, pilot_calls)


def best_static(q: Query) -> tuple[list[frozenset], Decimal]:
    """The cheapest order of at most six clauses, by trying all: needs the truth, so it only judges other orders."""
    cs = q.clauses()
    if len(cs) > 6:
        raise ValueError("more than six clauses")
    tried = []
    for p in permutations(cs):
        _, ledger = run_exact(q, "ordered", clauses=list(p))
        tried.append((ledger.dollars(), list(p)))
    cost, order = min(tried, key=lambda t: (t[0], repr(t[1])))
    return order, cost


def limit_query(q: Query, k: int, first: int = 64, growth: int = 2, seed: int = 0, score: Column | None = None, generator: Generator | None = None) -> tuple[DataFrame, Ledger, int]:
    """k rows: rounds of blobs, in hash order or by falling score, until enough are found.

    Returns (rows, ledger, blobs tried). Rounds grow, so there are about log2 of the blobs of them; results are remembered between
    them, so that a round pays only for its new blobs. Up to ``EXACT_PREFIX`` blobs a round is an exact prefix of the order, beyond
    that what lies above a threshold, so no task ever holds a large prefix.
    """
    g = remembering(generator or Generator(q.schema))
    base = q.base()
    key = list(base.key)
    ranked = q.survivors().withColumn("__s", score.cast("double") if score is not None else portable(key, seed))
    total, size = ranked.count(), first

    def some(n: int) -> DataFrame:
        if n >= total:
            return ranked.drop("__s")
        order = [F.desc("__s"), *key] if score is not None else ["__s", *key]
        if n <= EXACT_PREFIX:
            return ranked.orderBy(*order).limit(n).drop("__s")
        edge = ranked.agg(F.percentile_approx("__s", 1 - n / total if score is not None else n / total, 10_000)).first()[0]
        return ranked.filter(F.col("__s") >= edge if score is not None else F.col("__s") <= edge).drop("__s")

    while True:
        tried = min(total, size)
        found, _ = run_on(Query(q.schema, q.columns, q.where, None), some(tried), g)
        if tried >= total or found.limit(k).count() >= k:
            return found.limit(k), g.ledger, tried
        size = tried * growth


EXACT_PREFIX = 1_000_000


def remembering(g: Generator) -> Generator:
    """The generator, with a memo of its own where it has none, so that nothing is bought twice within a query."""
    if g.memo is not None:
        return g
    spark = next(iter(g.schema.bases.values())).rows.sparkSession
    return Generator(g.schema, Memo(spark, shared_path(spark, "query-memo")), g.ledger)


def run_on(q: Query, blobs: DataFrame, g: Generator, order: str = "cost_asc", clauses: list[frozenset] | None = None) -> tuple[DataFrame, Ledger]:
    """The ordered strategy over given blobs."""
    flow = Flow(g, q.base().name, blobs)
    for c in clauses if clauses is not None else static_order(q.schema, q.clauses(), order):
        for m in clause_models(q.schema, c):
            flow.apply(m)
        flow.keep(c)
    for m in plan_models(q.schema, q.columns):
        flow.apply(m)
    return flow.answer(q.columns), g.ledger


def estimate_cost(q: Query, sample: int = 200, confidence: float = 0.95, seed: int = 0, order: str = "cost_asc") -> dict:
    """Mean dollars a blob over a sample, scaled: estimate, limits, and the estimate per model. Costs the sample's calls only.

    The markers of the sample's runs tell what each blob took; limits are Student's over blobs, with the correction for a finite population.
    """
    from ..approx.intervals import student
    from ..approx.sampling import sample_blobs

    key = list(q.base().key)
    rows = q.survivors()
    total = rows.count()
    n = min(sample, total)
    g = remembering(Generator(q.schema))
    blobs = stored(sample_blobs(rows, key, n, seed), "cost-sample")
    run_on(q, blobs, g, order)
    per_model: dict[str, Decimal] = {}
    for r in g.ledger.rows:
        per_model[r[1]] = per_model.get(r[1], Decimal(0)) + r[4]
    paid = blobs.select(*key, F.lit(0.0).alias("__d"))
    for name in per_model:
        m = q.schema.mappings[name]
        calls = g.ledger.calls(name)
        if calls:
            inputs = blobs.select(*key).limit(0) if set(g.input_keys(m)) <= set(key) else None
            kinds = inputs if inputs is not None else rows.sparkSession.createDataFrame([], q.schema.virtuals[m.target].columns)
            marks = g.memo.marks(m, kinds, g.input_keys(m))
            paid = paid.unionAll(marks.select(*key, F.lit(float(per_model[name]) / calls).alias("__d")))
    each = paid.groupBy(*key).agg(F.sum("__d").alias("d"))
    s = each.agg(F.coalesce(F.sum("d"), F.lit(0.0)).alias("s"), F.coalesce(F.var_samp("d"), F.lit(0.0)).alias("v"), F.count(F.lit(1)).alias("n")).first()
    mean = s.s / max(1, n)
    half = student(confidence, max(1, n - 1)) * (s.v / max(1, n) * max(0.0, 1 - n / max(1, total))) ** 0.5
    return {"estimate": mean * total, "low": max(0.0, mean - half) * total, "high": (mean + half) * total, "blobs": n, "total": total, "models": {k: float(v) / max(1, n) * total for k, v in per_model.items()}}


def explain_cost(q: Query, generator: Generator) -> list[tuple[str, int, Decimal]]:
    """Without running a model: inputs that a filtered run would newly pay, by memo counts; -1 where they are not known.

    At the first level that is the stored inputs that no marker names. Below it, inputs are rows that other models make: known where the memo holds
    the parent's results for every blob, and then counted from them.
    """
    out = []
    keys = list(q.base().key)
    base = q.survivors()
    have: dict[str, DataFrame] = {q.base().name: base}
    for m in plan_models(q.schema, set(q.columns) | {c for x in q.clauses() for c in clause_columns(x)}):
        ks = generator.input_keys(m)
        tables = {split_name(c)[0] for c in m.inputs}
        if not tables <= set(have):
            out.append((m.name, -1, Decimal(0)))
            continue
        inputs = generator.inputs(m, have) if len(tables) > 1 or not set(ks) <= set(keys) else base.select(*dict.fromkeys(split_name(c)[1] for c in m.inputs)).dropDuplicates(list(ks))
        left = generator.memo.missing(m, inputs, ks).count() if generator.memo else inputs.count()
        out.append((m.name, left, (m.price.per_call or Decimal(0)) * left))
        if not left and generator.memo:
            known = generator.memo.read(m, generator.output_schema(m, inputs)).join(base.select(*keys), [k for k in keys if k in ks], "left_semi")
            generator.merge(have, m, known)
    return out
