import itertools
import random
from decimal import Decimal

import pytest
from hypothesis import given, settings
from hypothesis import strategies as st

from virtab.exec import adaptive
from virtab.exec.exact import Query, best_static, clause_price, estimate_cost, explain_cost, limit_query, run_exact, static_order
from virtab.exec.materialize import Generator
from virtab.memo.store import Memo
from virtab.operators.virtual import LIGHT_BLUE, OR_CNF
from virtab.plans.predicate import And, Atom, Not, Or, clause_expr, conj, disj, expr, negation_inward, test as truth, to_cnf
from virtab.workloads import analogues as wl

SF, TINY = "/root/testdata/sf0.01", "/root/testdata/sf0.001"

ATOMS = st.builds(Atom, st.sampled_from(["t.x", "t.y"]), st.sampled_from(["=", "<", ">", "<>"]), st.sampled_from([0, 1, 2]))
PREDICATES = st.recursive(ATOMS, lambda p: st.one_of(st.builds(lambda a, b: And((a, b)), p, p), st.builds(lambda a, b: Or((a, b)), p, p), st.builds(Not, p)), max_leaves=8)


@settings(max_examples=150, deadline=None)
@given(PREDICATES)
def test_normal_form_keeps_three_valued_truth(p):
    clauses = to_cnf(p, 16)
    for x, y in itertools.product((0, 1, 2, None), repeat=2):
        row = {"t.x": x, "t.y": y}
        each = [truth(Or(tuple(c)), row) if len(c) > 1 else truth(next(iter(c)), row) for c in clauses]
        whole = False if False in each else None if None in each else True
        assert whole == truth(p, row)
        assert truth(negation_inward(p), row) == truth(p, row)


def test_predicates_agree_with_spark(spark):
    rows = [(x, y) for x in (0, 2, None) for y in (0, 2, None)]
    df = spark.createDataFrame(rows, "x int, y int")
    for p in (Not(conj(Atom("t.x", ">", 1), Atom("t.y", ">", 1))), disj(Atom("t.x", "in", (2, 5)), Atom("t.y", "is null", None)), conj(Atom("t.x", "<>", 0, True), Atom("t.y", ">=", 0))):
        for r in df.withColumn("r", expr(p)).collect():
            assert r.r == truth(p, {"t.x": r.x, "t.y": r.y})
        for c in to_cnf(p):
            df.filter(clause_expr(c)).count()


def test_large_clauses_stay_whole():
    p = Or(tuple(conj(Atom("t.x", "=", i), Atom("t.y", "=", i)) for i in range(8)))
    assert len(to_cnf(p, 64)) == 1 and len(to_cnf(Or(p.parts[:3]), 64)) == 8


@pytest.fixture(scope="module")
def query(spark):
    return Query(wl.street(spark, SF), ("colours.blob_id", "colours.object_id"), LIGHT_BLUE)


def test_golden_calls_of_the_static_orders(query):
    calls = {}
    for name, args in (("exhaustive", ("exhaustive",)), ("light", ("ordered", "cost_asc")), ("colour", ("ordered", "cost_desc"))):
        rows, ledger = run_exact(query, *args)
        calls[name] = ledger.calls()
        assert rows.count() == 2150 and rows.select("blob_id").distinct().count() == 1740
    assert calls == {"exhaustive": 90000, "light": 39789, "colour": 80197}
    order, cost = best_static(query)
    assert cost == Decimal(39789) * Decimal("0.00225") and "scene.light" in {a.column for a in order[0]}


def test_static_orders(query):
    cs = query.clauses()
    asc, desc = static_order(query.schema, cs, "cost_asc"), static_order(query.schema, cs, "cost_desc")
    assert asc == desc[::-1] and clause_price(query.schema, asc[0]) < clause_price(query.schema, asc[1])
    assert sorted(map(repr, static_order(query.schema, cs, "random", 5))) == sorted(map(repr, cs))
    with pytest.raises(ValueError):
        static_order(query.schema, cs, "best")


def test_or_query(spark):
    rows, _ = run_exact(Query(wl.street(spark, SF), ("colours.blob_id", "colours.object_id"), OR_CNF), "ordered")
    assert rows.count() == 5832 and rows.select("blob_id").distinct().count() == 3925


def test_full_scan_costs_the_same_under_every_strategy(spark):
    q = Query(wl.street(spark, TINY), ("colours.blob_id", "colours.object_id", "colours.colour"))
    costs = {run_exact(q, s)[1].calls() for s in ("exhaustive", "filtered", "ordered")}
    assert len(costs) == 1


def test_limit_stops_early_and_uses_the_memo(spark, tmp_path):
    q = Query(wl.street(spark, SF), ("colours.blob_id", "colours.object_id"), Atom("colours.colour", "=", "blue"))
    memo = Memo(spark, f"file://{tmp_path}/m")
    rows, ledger, blobs = limit_query(q, 10, generator=Generator(q.schema, memo))
    assert rows.count() == 10 and blobs <= 256 and ledger.calls() < 2000
    again, second, _ = limit_query(q, 10, generator=Generator(q.schema, memo))
    assert again.count() == 10 and second.calls() == 0
    assert explain_cost(q, Generator(q.schema, memo))[0][1] == 15000 - blobs


def test_cost_estimate_covers_the_truth(query):
    true = float(run_exact(query, "ordered")[1].dollars())
    e = estimate_cost(query, 400, seed=3)
    assert e["blobs"] == 400 and abs(e["estimate"] - true) / true < 0.2 and set(e["models"]) == {"scene", "detect", "colour"}


def test_ranks(spark):
    from pyspark.sql import functions as F

    two = {"a": (F.lit(1.0), F.lit(1.0)), "b": (F.lit(0.5), F.lit(100.0))}
    assert adaptive.row_order(spark.range(1), two, "product").first().order == ["a", "b"]
    assert adaptive.row_order(spark.range(1), two, "rejection").first().order == ["b", "a"]
    with pytest.raises(ValueError):
        adaptive.rank_score(F.lit(1.0), F.lit(1.0), "x")


def test_per_row_order_beats_both_static_orders(spark):
    from virtab.operators.virtual import cost_adaptive, exact_papers_per_row

    got = {r.how: r.calls for r in cost_adaptive(spark, SF).collect()}
    assert (got["positive first"], got["mention first"]) == (12477, 12739)  # a thousand layouts, and the lines
    assert got["adaptive"] < got["positive first"] and got["exhaustive"] > got["mention first"]
    assert exact_papers_per_row(spark, SF).count() == 348


def fused(rows, order_rank="rejection", batch=3, memo=None, p=(0.5, 0.5), wait=100_000):
    a = adaptive.Step("a", lambda rs: [[{"kid": k, "v": (r["id"] + k) % 5} for k in range(r["id"] % 3)] for r in rs], 5.0, batch)
    b = adaptive.Step("b", lambda rs: [[{"w": r["id"] % 2}] for r in rs], 1.0, batch, (), True)
    c = adaptive.Step("c", lambda rs: [[{"u": r["v"] * 2}] for r in rs], 2.0, batch, ("a",))
    tests = [adaptive.Test("w", ("b",), lambda r: r["w"] == 1, lambda r: p[0]), adaptive.Test("u", ("c",), lambda r: r["u"] > 2, lambda r: p[1])]
    run = adaptive.AdaptiveRun({"a": a, "b": b, "c": c}, tests, ("id",), order_rank, wait)
    return list(run.run(iter(rows)))


@pytest.mark.parametrize("batch", [1, 3, 100])
@pytest.mark.parametrize("rank,p", [("rejection", (0.5, 0.5)), ("product", (0.9, 0.1)), ("rejection", (0.99, 0.01))])
def test_fused_run_answers_the_same_in_every_order(batch, rank, p):
    rows = [{"id": i} for i in range(40)]
    random.Random(1).shuffle(rows)
    out = fused(rows, rank, batch, p=p, wait=10)
    want = {(i, k) for i in range(40) for k in range(i % 3) if i % 2 == 1 and ((i + k) % 5) * 2 > 2}
    assert {(r["id"], r["kid"]) for t, r in out if t == "row"} == want
    calls = {m: sum(r["inputs"] for t, r in out if t == "call" and r["model"] == m) for m in "abc"}
    assert calls["b"] <= 40 and calls["a"] <= 40  # a blob-level model runs once a blob
    if rank == "rejection" and p == (0.5, 0.5):
        assert calls["a"] == 20  # the cheap test first spares half


def test_batches_follow_the_preferred_size():
    from virtab.operators.virtual import batch_calls  # noqa: F401  (the frame is checked by its SQL twin)

    a = adaptive.Step("a", lambda rows: [[{"child": 0}, {"child": 1}] for _ in rows], 1.0, 32)
    seen = []
    b = adaptive.Step("b", lambda rows: (seen.append(len({r["id"] for r in rows})), [[{"ok": True}] for _ in rows])[1], 1.0, 32, ("a",))
    run = adaptive.AdaptiveRun({"a": a, "b": b}, [adaptive.Test("ok", ("b",), lambda r: r["ok"])], ("id",))
    out = [r["model"] for t, r in run.run({"id": i} for i in range(320)) if t == "call"]
    assert out.count("a") == 10 and out.count("b") == 20 and set(seen) == {16}


def test_fused_frame_equals_exact(spark, query):
    from virtab.operators.virtual import _fused

    out = _fused(spark, SF).collect()
    assert sum(r.tag == "row" for r in out) == 2150
    assert sum(r.inputs for r in out if r.tag == "call") <= 39789


def test_calibration_is_monotone(spark):
    from pyspark.sql import functions as F

    df = spark.range(1000).selectExpr("id / 1000.0 as s", "(id % 10) < (id div 100) as hit")
    steps = adaptive.calibrated(df, "s", "hit")
    assert [p for _, p in steps] == sorted(p for _, p in steps)
    assert df.select(adaptive.step_column(F.col("s"), steps).alias("p")).distinct().count() == len(steps)


def test_both_memo_runs_cover_all_frames(spark):
    from virtab.operators.virtual import _memo_runs

    first, second = _memo_runs(spark, TINY)
    s = wl.street(spark, TINY)
    assert first.calls("detect") == s.bases["frames"].rows.count() and first.calls("colour") == wl.objects(spark, TINY).count()
    assert second.calls() == 0 and {r[1] for r in second.rows} == {r[1] for r in first.rows}
