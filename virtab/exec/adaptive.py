"""Per-row order of costly predicates, and the batching operator that runs it.

Two forms. ``row_order`` is declarative: each row gets its own order of clauses from its own selectivities, and the
clauses run position by position on the rows still alive. ``AdaptiveRun`` is one ``mapInPandas`` stage for Python models:
a queue for each model, rows waiting in the queue of the model they need next, a queue running when its batch is
full. Executed calls leave on the same stream as tagged rows, so a repeated task counts nothing twice.
"""

from __future__ import annotations

from collections import deque
from collections.abc import Callable, Iterator
from dataclasses import dataclass, field

import pandas as pd
from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

RANKS = ("product", "rejection")


def rank_score(selectivity: Column, cost: Column, rank: str = "rejection") -> Column:
    """``product``: selectivity times cost, least first. ``rejection``: cost over the chance to reject, least first."""
    if rank == "product":
        return selectivity * cost
    if rank == "rejection":
        return F.when(selectivity < 1.0, cost / (1.0 - selectivity)).otherwise(F.lit(1e300))
    raise ValueError(f"unknown rank {rank!r}")


def greedy_order(chances: dict[str, float], models: dict[str, dict[str, float]], rank: str = "rejection", by_blob: dict[str, float] | None = None, on_blobs: set[str] = frozenset()) -> tuple[str, ...]:
    """Clauses position by position, the best score first, ties by name.

    ``models`` gives each clause's models and their cost; one that an earlier clause has run costs nothing more. Where all models still to
    come after a clause are ``on_blobs``, its chance is that of a blob (``by_blob``), else that of a row.
    """
    left, done, out = dict(chances), set(), []
    while left:

        def score(name: str) -> float:
            later = {m for other in left if other != name for m in models[other]} - done - set(models[name])
            p = by_blob[name] if by_blob and later <= set(on_blobs) else left[name]
            p, cost = min(max(p, 0.0), 1.0), sum(c for m, c in models[name].items() if m not in done)
            if rank == "product":
                return p * cost
            if rank != "rejection":
                raise ValueError(f"unknown rank {rank!r}")
            return cost / (1 - p) if p < 1 else (0.0 if not cost else float("inf"))

        name = min(left, key=lambda n: (score(n), n))
        out.append(name)
        done |= set(models[name])
        del left[name]
    return tuple(out)


def row_order(rows: DataFrame, clauses: dict[str, tuple[Column, Column]], rank: str = "rejection") -> DataFrame:
    """Adds ``order``: names of the clauses, the row's best first. ``clauses`` gives (selectivity, cost) columns."""
    scored = F.array(*[F.struct(rank_score(s, c, rank).alias("score"), F.lit(name).alias("name")) for name, (s, c) in sorted(clauses.items())])
    return rows.withColumn("order", F.transform(F.array_sort(scored), lambda x: x["name"]))


def run_row_order(rows: DataFrame, tests: dict[str, Column]) -> DataFrame:
    """Adds ``kept`` and ``tried``: whether all clauses hold, and which ran until the first that failed, for rows with an ``order``."""
    names = sorted(tests)
    held = F.create_map(*[x for n in names for x in (F.lit(n), F.coalesce(tests[n], F.lit(False)))])
    state = F.aggregate(
        F.col("order"), F.struct(F.lit(True).alias("alive"), F.expr("cast(array() as array<string>)").alias("tried")),
        lambda acc, n: F.when(acc["alive"], F.struct(F.element_at(held, n).alias("alive"), F.array_append(acc["tried"], n).alias("tried"))).otherwise(acc))
    return rows.withColumn("__state", state).withColumn("kept", F.col("__state.alive")).withColumn("tried", F.col("__state.tried")).drop("__state")


def calibrated(rows: DataFrame, score: str, truth: str, bins: int = 10) -> list[tuple[float, float]]:
    """(upper edge, pass rate) of a step from score to chance, made monotone by pooling neighbours; from remembered rows."""
    binned = rows.groupBy(F.least(F.floor(F.col(score) * bins), F.lit(bins - 1)).alias("b")).agg(F.count(F.lit(1)).alias("n"), F.sum(F.col(truth).cast("double")).alias("s")).orderBy("b").collect()
    pools: list[list[float]] = []
    for r in binned:
        pools.append([r.n, r.s or 0.0, (r.b + 1) / bins])
        while len(pools) > 1 and pools[-2][1] / pools[-2][0] > pools[-1][1] / pools[-1][0]:
            n, s, e = pools.pop()
            pools[-1] = [pools[-1][0] + n, pools[-1][1] + s, e]
    return [(e, (s + 0.5) / (n + 1)) for n, s, e in pools]


def step_column(score: Column, steps: list[tuple[float, float]], prior: float = 0.5) -> Column:
    out = F.lit(steps[-1][1] if steps else prior)
    for edge, p in reversed(steps[:-1]):
        out = F.when(score < edge, F.lit(p)).otherwise(out)
    return out


@dataclass
class Step:
    """A model of the fused run: reads rows (dicts), gives per row a list of output dicts; ``needs`` names models before it."""

    name: str
    call: Callable[[list[dict]], list[list[dict]]]
    cost: float
    batch: int = 1
    needs: tuple[str, ...] = ()
    blob_level: bool = False


@dataclass
class Test:
    """A clause: models it needs, its truth on a row, and the chance that it holds, as a function of the row."""

    name: str
    needs: tuple[str, ...]
    holds: Callable[[dict], bool | None]
    chance: Callable[[dict], float] = lambda row: 0.5


@dataclass
class AdaptiveRun:
    """Rows of a partition through models and tests, each row in its own order."""

    steps: dict[str, Step]
    tests: list[Test]
    key: tuple[str, ...]
    rank: str = "rejection"
    most_waiting: int = 100_000
    memo: dict[str, dict[tuple, list[dict]]] = field(default_factory=dict)

    def _next(self, row: dict, have: set[str], open_: list[int]) -> tuple[int, str]:
        """(test, model) to run next: scores anew, as finished models cost nothing."""
        best = None
        for t in open_:
            test = self.tests[t]
            todo = self._order(test.needs, have)
            cost = sum(self.steps[m].cost for m in todo)
            p = min(max(test.chance(row), 0.0), 1.0)
            score = p * cost if self.rank == "product" else (cost / (1 - p) if p < 1 else float("inf"))
            if best is None or (score, test.name) < best[0]:
                best = ((score, test.name), t, todo[0] if todo else "")
        return best[1], best[2]

    def _order(self, needs: tuple[str, ...], have: set[str]) -> list[str]:
        out: list[str] = []

        def add(m: str) -> None:
            for p in self.steps[m].needs:
                add(p)
            if m not in have and m not in out:
                out.append(m)

        for m in needs:
            add(m)
        return out

    def _forget(self, blob_done: dict[tuple, dict], row: dict, queues: dict[str, deque]) -> None:
        """Drops what is known of blobs that no waiting row belongs to; rows of a blob come one after the other."""
        if len(blob_done) > self.most_waiting:
            needed = {tuple(r[k] for k in self.key) for q in queues.values() for r, _, _ in q} | {tuple(row[k] for k in self.key)}
            for k in [k for k in blob_done if k[1:] not in needed]:
                del blob_done[k]

    def run(self, rows: Iterator[dict], wanted: tuple[str, ...] = ()) -> Iterator[tuple[str, dict]]:
        """Yields ("row", row) for answers and ("call", {model, key..., inputs}) for executed batches."""
        queues: dict[str, deque] = {m: deque() for m in self.steps}
        waiting = 0
        blob_done: dict[tuple, dict] = {}

        def settle(row: dict, have: set[str], open_: list[int]) -> tuple[str, dict] | None:
            nonlocal waiting
            while True:
                left = []
                for t in open_:
                    if set(self._order(self.tests[t].needs, have)):
                        left.append(t)
                    elif not self.tests[t].holds(row):
                        return None
                open_ = left
                todo = self._next(row, have, open_)[1] if open_ else next(iter(self._order(wanted, have)), "")
                if not todo:
                    return ("row", row)
                known = blob_done.get((todo, *[row[k] for k in self.key])) if self.steps[todo].blob_level else None
                if known is None:
                    queues[todo].append((row, have, open_))
                    waiting += 1
                    return None
                row, have = {**row, **known}, have | {todo}

        def fire(m: str, n: int) -> Iterator[tuple[str, dict]]:
            nonlocal waiting
            step = self.steps[m]
            taken = [queues[m].popleft() for _ in range(min(n, len(queues[m])))]
            waiting -= len(taken)
            fresh, seen = [], set()
            for row, _, _ in taken:
                k = tuple(row[c] for c in self.key)
                if not step.blob_level or ((m, *k) not in blob_done and k not in seen):
                    fresh.append(row)
                    seen.add(k)
            if fresh:
                results = step.call(fresh)
                yield ("call", {"model": m, "inputs": len(fresh), "first": [fresh[0][c] for c in self.key], "blobs": len({tuple(r[c] for c in self.key) for r in fresh})})
            by_row = {id(r): out for r, out in zip(fresh, results)} if fresh else {}
            if step.blob_level:
                for r in fresh:
                    out = by_row[id(r)]
                    blob_done[(m, *[r[c] for c in self.key])] = out[0] if out else {}
            for row, have, open_ in taken:
                outs = [blob_done[(m, *[row[c] for c in self.key])]] if step.blob_level else by_row[id(row)]
                for o in outs:
                    got = settle({**row, **o}, have | {m}, list(open_))
                    if got is not None:
                        yield got

        for row in rows:
            self._forget(blob_done, row, queues)
            got = settle(dict(row), set(), list(range(len(self.tests))))
            if got is not None:
                yield got
            while True:
                full = [m for m, q in queues.items() if len(q) >= self.steps[m].batch]
                if waiting > self.most_waiting and not full:
                    full = [max(queues, key=lambda m: len(queues[m]))]
                if not full:
                    break
                for m in full:
                    yield from fire(m, self.steps[m].batch)
        while any(queues.values()):  # the tail: parents first, so that children still share batches
            m = next(m for m in self._order(tuple(self.steps), set()) if queues[m])
            yield from fire(m, self.steps[m].batch)


def run_fused(rows: DataFrame, plan: AdaptiveRun, columns: str, wanted: tuple[str, ...] = (), sort: bool = True) -> DataFrame:
    """Rows tagged ``row`` (answers, with ``columns``) or ``call`` (model and inputs of an executed batch).

    The caller stores it once and splits it. Blobs stay together and in order, so that a batch holds neighbours.
    """
    from pyspark.sql.types import StructType

    names = StructType.fromDDL(columns).names

    def work(frames: Iterator[pd.DataFrame]) -> Iterator[pd.DataFrame]:
        out: list[dict] = []
        source = (r for f in frames for r in f.to_dict("records"))
        for tag, r in plan.run(source, wanted):
            out.append({"tag": tag, "model": r.get("model"), "inputs": r.get("inputs", 0)} if tag == "call" else {"tag": tag, "model": None, "inputs": 0, **{n: r.get(n) for n in names}})
            if len(out) >= 5000:
                yield pd.DataFrame(out, columns=["tag", "model", "inputs", *names])
                out = []
        if out:
            yield pd.DataFrame(out, columns=["tag", "model", "inputs", *names])

    if sort:
        rows = rows.repartitionByRange(*plan.key).sortWithinPartitions(*plan.key)
    return rows.mapInPandas(work, f"tag string, model string, inputs long, {columns}")
