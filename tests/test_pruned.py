"""SQL text pays only for what it needs; adaptive orders against static ones."""

import pytest
from pyspark.sql import functions as F

from virtab.exec.adaptive import greedy_order
from virtab.exec.exact import Query, best_static, clause_name, limit_query, run_adaptive, run_exact
from virtab.exec.ledger import BudgetExceeded, Ledger
from virtab.exec.materialize import Generator
from virtab.plans.analyze import demand
from virtab.plans.predicate import Atom, conj, disj
from virtab.session import stored
from virtab.sql.session import VirtualSession
from virtab.workloads import analogues as wl

TINY = "/root/testdata/sf0.001"

TEXTS = [
    "select colour, count(*) as n from colours c join frames f on c.blob_id = f.blob_id where f.total > 300000 group by colour",
    "select c.blob_id, c.object_id from colours c join objects o on c.blob_id = o.blob_id and c.object_id = o.object_id where o.x < 5 and c.colour = 'blue'",
    "select c.blob_id, c.object_id from colours c join scene s using (blob_id) where s.light = 'F' and colour = 'blue'",
    "select f.blob_id, c.colour from frames f left join colours c on c.blob_id = f.blob_id where f.total > 400000",
    "select count(*) as n from colours c where exists (select 1 from frames f where f.blob_id = c.blob_id and f.total > 300000) and c.blob_id < 1000",
    "select count(*) as n, (select max(x) from objects) as m from frames f where f.total > 300000",
    "select blob_id from frames f where not exists (select 1 from colours c where c.blob_id = f.blob_id and colour = 'blue') and f.total > 200000",
    "select count(*) as n from (select blob_id from colours where blob_id < 40 union all select blob_id from objects where blob_id > 1400)",
    "select a.blob_id, count(*) as n from colours a join colours b on a.blob_id = b.blob_id and a.colour = b.colour join frames f on f.blob_id = a.blob_id where a.object_id < b.object_id and f.total > 350000 group by a.blob_id",
    "select distinct colour from colours where colour in (select colour from colours where blob_id = 32)",
    "select s.light, max(o.x) as m from objects o full outer join scene s on o.blob_id = s.blob_id group by s.light",
    "select t.blob_id, t.n from (select blob_id, count(*) as n from objects group by blob_id) t join frames f on f.blob_id = t.blob_id where f.total > 400000 and t.n > 1",
    "select blob_id, rank() over (order by total) as r from frames where blob_id in (select blob_id from makers where brand = 'Brand#11')",
    "select colour from colours where 1 = 0",
    "with b as (select blob_id, colour from colours where colour = 'blue') select b1.blob_id, f.total from b b1 join frames f on f.blob_id = b1.blob_id where f.total > (select avg(total) from frames)"]


@pytest.fixture(scope="module")
def everything(spark):
    """All tables, every row of which is generated, and the calls that took."""
    schema = wl.street(spark, TINY)
    g = Generator(schema)
    have = g.materialize([f"{n}.{c}" for n, v in schema.virtuals.items() for c in v.columns.names])
    return {n: stored(df.select(schema.virtuals[n].columns.names) if n in schema.virtuals else df, f"all-{n}") for n, df in have.items()}, g.ledger.calls()


@pytest.mark.parametrize("text", TEXTS)
def test_text_equals_exhaustive_generation(spark, everything, text):
    s = VirtualSession(spark, wl.street(spark, TINY))
    got = sorted(map(str, s.sql(text).collect()))
    tables, calls = everything
    for n, df in tables.items():
        df.createOrReplaceTempView(n)
    assert got == sorted(map(str, spark.sql(text).collect()))
    assert s.ledger.calls() <= calls


def test_filters_that_are_no_sql_prune_nothing(spark, everything):
    spark.udf.register("low_total", lambda t: t < 100000, "boolean")
    s = VirtualSession(spark, wl.street(spark, TINY))
    text = "select c.blob_id, c.object_id from colours c join frames f on c.blob_id = f.blob_id where low_total(f.total) and f.ts > timestamp_ntz '1997-01-01 00:00:00' and f.camera in (0, 7)"
    got = sorted(map(str, s.sql(text).collect()))
    for n, df in everything[0].items():
        df.createOrReplaceTempView(n)
    assert got == sorted(map(str, spark.sql(text).collect())) and got and s.ledger.calls() < everything[1] / 2


def test_calls_are_those_of_the_rows_that_count(spark):
    s = VirtualSession(spark, wl.street(spark, TINY))
    objects, frames = wl.objects(spark, TINY), wl.frames(spark, TINY)
    rich = frames.filter("total > 300000")
    s.sql(TEXTS[0]).count()
    assert s.ledger.calls("detect") == rich.count() and s.ledger.calls("colour") == objects.join(rich, "blob_id", "left_semi").count() and not s.ledger.calls("scene")
    s = VirtualSession(spark, wl.street(spark, TINY))
    s.sql(TEXTS[1]).count()
    assert s.ledger.calls("colour") == objects.filter("x < 5").count()
    s = VirtualSession(spark, wl.street(spark, TINY))
    s.sql(TEXTS[2]).count()
    lit = wl.scene(spark, TINY).filter("light = 'F'")
    assert s.ledger.calls("scene") == frames.count() and s.ledger.calls("detect") == lit.count()
    s = VirtualSession(spark, wl.street(spark, TINY))
    s.sql("select colour from colours where 1 = 0").count()
    assert s.ledger.calls() == 0


def test_limits_stop_early_and_only_where_any_row_will_do(spark):
    s = VirtualSession(spark, wl.street(spark, TINY))
    assert s.sql("select blob_id, colour from colours where colour = 'blue' limit 10").count() == 10
    assert s.ledger.calls() < 1000
    whole = VirtualSession(spark, wl.street(spark, TINY))
    assert whole.sql("select blob_id, colour from colours where colour = 'no such' limit 10").count() == 0
    assert whole.ledger.calls("detect") == 1500  # every blob once, in however many rounds
    for text in ("select colour, count(*) as n from colours group by colour limit 3", "select blob_id from objects order by x limit 3"):
        assert demand(spark, s.schema, text).limit is None


def test_guard_prices_what_would_run(spark):
    from decimal import Decimal

    s = VirtualSession(spark, wl.street(spark, TINY))
    text = "select c.colour from colours c join frames f on c.blob_id = f.blob_id where f.total > 450000"
    with pytest.raises(BudgetExceeded):
        s.sql("select colour from colours", max_dollars=Decimal("5"))
    assert s.sql(text, max_dollars=Decimal("5")).count() > 0
    assert s.sql("select colour from colours where colour = 'blue' limit 5", max_dollars=Decimal("5")).count() == 5


def test_limit_rounds_buy_nothing_twice(spark):
    q = Query(wl.street(spark, TINY), ("colours.blob_id", "colours.object_id"), Atom("colours.colour", "=", "no such"))
    rows, ledger, tried = limit_query(q, 10, first=100)
    assert rows.count() == 0 and tried == 1500 and ledger.calls("detect") == 1500
    rows, ledger, tried = limit_query(Query(q.schema, q.columns, Atom("colours.colour", "=", "blue")), 40, first=32)
    assert rows.count() == 40 and tried < 1500 and ledger.calls("detect") == tried


def test_greedy_order():
    m = {"a": {"x": 1.0}, "b": {"x": 1.0, "y": 5.0}, "c": {"z": 3.0}}
    assert greedy_order({"a": 1.0, "b": 0.5, "c": 0.9}, m) == ("b", "a", "c")  # what b has run makes a free
    assert greedy_order({"a": 1.0, "b": 0.5}, {"a": {"x": 1.0}, "b": {"y": 100.0}}, "product") == ("a", "b")
    assert greedy_order({"a": 1.0, "b": 0.5}, {"a": {"x": 1.0}, "b": {"y": 100.0}}, "rejection") == ("b", "a")
    few, one = {"a": 0.1, "b": 0.3}, {"a": {"x": 1.0}, "b": {"y": 1.0}}  # many rows of a blob fail a, yet most blobs have one that passes
    assert greedy_order(few, one) == ("a", "b") == greedy_order(few, one, "rejection", {"a": 0.9, "b": 0.3}, set())
    assert greedy_order(few, one, "rejection", {"a": 0.9, "b": 0.3}, {"x", "y"}) == ("b", "a")


def test_objective_takes_measured_seconds(spark):
    s = wl.papers(spark, TINY)
    q = Query(s, ("lines.doc_id", "lines.line_no"), LINES)
    want = {tuple(r) for r in run_exact(q, "exhaustive")[0].collect()}
    rows, _ = run_exact(q, "adaptive", groups=F.col("lang"), pilot=30, objective="throughput")
    assert {tuple(r) for r in rows.collect()} == want
    with pytest.raises(ValueError):
        run_exact(q, "adaptive", objective="x")


LINES = conj(Atom("line_sentiment.score", ">", 0.5), Atom("mentions.has_un", "=", True))


def test_adaptive_rows_and_cost(spark):
    s = wl.papers(spark, TINY)
    q = Query(s, ("lines.doc_id", "lines.line_no"), LINES)
    want = {tuple(r) for r in run_exact(q, "exhaustive")[0].collect()}
    for rank in ("product", "rejection"):
        rows, ledger = run_exact(q, "adaptive", groups=F.col("lang"), pilot=30, seed=1, rank=rank)
        assert {tuple(r) for r in rows.collect()} == want
    g = Generator(s)
    _, plan = run_adaptive(q, g, groups=F.col("lang"), pilot=30, seed=1)
    assert 1 <= len(plan.orders) <= 2 and plan.pilot_calls > 0
    best = best_static(q)[1]
    assert g.ledger.dollars() <= best + sum(x[4] for x in g.ledger.rows[:4])  # the pilot, at most
    assert all(set(o) == {clause_name(c) for c in q.clauses()} for o in plan.orders)


def test_adaptive_with_scores_or_and_no_rows(spark):
    s = wl.street(spark, TINY)
    where = conj(disj(Atom("scene.light", "=", "F"), Atom("scene.weather", "=", "1-URGENT")), Atom("colours.colour", "in", ("blue", "red")))
    q = Query(s, ("colours.blob_id", "colours.object_id"), where)
    want = {tuple(r) for r in run_exact(q, "exhaustive")[0].collect()}
    light = next(n for n in map(clause_name, q.clauses()) if "light" in n)
    rows, ledger = run_exact(q, "adaptive", scores={light: F.col("total") / 500000}, pilot=50)
    assert {tuple(r) for r in rows.collect()} == want and ledger.calls("scene") == 1500
    empty = Query(s, q.columns, where, F.lit(False))
    assert run_exact(empty, "adaptive")[0].count() == 0
    assert run_exact(Query(s, q.columns), "adaptive", pilot=10)[0].count() == wl.colours(spark, TINY).count()
