from decimal import Decimal

import pytest

from virtab.memo.store import Memo
from virtab.operators import experiments, extra, live, relational, virtual  # noqa: F401
from virtab.operators.registry import QUERIES, SQL
from virtab.plans.analyze import demand
from virtab.sql.grammar import TargetError, Targets, split_targets
from virtab.sql.session import VirtualSession
from virtab.workloads import analogues as wl

SF, TINY = "/root/testdata/sf0.01", "/root/testdata/sf0.001"


def test_targets_in_any_order():
    q, t = split_targets("select avg(x) from t where s = 'WITHIN 5 PERCENT' CONFIDENCE 90 SPEND 2.50 WITHIN 5 PERCENT;")
    assert q.endswith("'WITHIN 5 PERCENT'") and t == Targets(0.05, None, None, 0.9, Decimal("2.50")) and t.approximate
    assert split_targets("select 1 -- RECALL 75\n") == ("select 1", Targets())
    assert split_targets("select 1 from t recall 75")[1].recall == 0.75
    for bad in ("select 1 WITHIN 5 PERCENT WITHIN 6 PERCENT", "select 1 RECALL 0", "select 1 RECALL 50 PRECISION 50", "RECALL 50"):
        with pytest.raises(TargetError):
            split_targets(bad)


def test_demand_prunes_columns_and_models(spark):
    s = VirtualSession(spark, wl.street(spark, TINY))
    assert s.models("select count(*) from scene where light = 'F'") == ["scene"]
    assert s.models("select colour from colours") == ["detect", "colour"]
    d = demand(spark, s.schema, "select colour, count(*) from colours where colour = 'blue' group by colour")
    assert "colour" in d.columns["colours"] and any("blue" in p for p in d.predicates["colours"])
    d = demand(spark, s.schema, "select sum(x) from objects")
    assert "x" in d.columns["objects"] and "kind" not in d.columns["objects"]


def test_text_and_builder_agree_and_memo_answers_first(spark, tmp_path):
    s = VirtualSession(spark, wl.street(spark, TINY), Memo(spark, f"file://{tmp_path}/memo"))
    n = s.sql("select * from colours").count()
    paid = s.ledger.calls()
    assert n > 0 and paid > 0
    assert s.sql("select * from colours limit 5").count() == 5 and s.sql("select * from colours").count() == n
    assert s.ledger.calls() == paid
    with pytest.raises(TargetError):
        s.sql("select blob_id from colours RECALL 75")
    with pytest.raises(TargetError):
        s.sql("select blob_id, x from objects WITHIN 5 PERCENT")


def test_command_line(spark, capsys):
    from pathlib import Path

    from virtab.sql.cli import main

    at = Path(__file__).parents[1] / "examples" / "papers.yaml"
    assert main(["--schema", str(at), "--data", TINY, "select count(*) as n from lines"]) == 0
    assert "calls 200" in capsys.readouterr().out


def test_late_rows_are_dropped_after_a_restart(spark):
    r = QUERIES["stream_late_rows"](spark, TINY).first()
    assert r.arrived == 1000 and 0 < r.in_closed_windows <= r.on_time and r.from_late_file < r.arrived - r.on_time


def test_pushed_filters_narrow_the_range():
    from pyspark import cloudpickle
    from pyspark.sql.datasource import EqualTo, GreaterThan, LessThanOrEqual
    from pyspark.sql.types import StructType

    from virtab.sources.virtual_source import RangeReader

    r = RangeReader(StructType.fromDDL("id long"), {"key": "id", "low": "0", "high": "99", "call": cloudpickle.dumps(print).hex()})
    rest = list(r.take([GreaterThan(("id",), 10), LessThanOrEqual(("id",), 20), EqualTo(("other",), 1)]))
    assert (r.low, r.high) == (11, 20) and len(rest) == 1
    parts = r.partitions()
    assert parts[0].low == 11 and parts[-1].high == 20
    list(r.take([EqualTo(("id",), 500)]))
    assert r.partitions()[0].high < r.partitions()[0].low


def test_plans(spark):
    plan = lambda n: QUERIES[n](spark, TINY)._jdf.queryExecution().executedPlan().toString()
    scan = plan("scan_pushdown")
    assert "GreaterThan(o_total" in scan and "o_custkey" not in scan.split("ReadSchema")[1]
    assert "BroadcastHashJoin" in plan("join_broadcast") and "SortMergeJoin" in plan("join_merge") and "ShuffledHashJoin" in plan("join_shuffled_hash")
    assert plan("agg_basic").count("HashAggregate") >= 2
    for n in ("strat_avg", "join_range", "join_asof", "naive_blob_mean_lines", "exact_light_blue"):
        assert "CartesianProduct" not in plan(n)


def norm(rows, names):
    out = []
    for r in rows:
        vals = []
        for n in sorted(names):
            v = r[n]
            vals.append("∅" if v is None or v != v else f"{v:.9g}" if isinstance(v, float) else str(v))
        out.append("|".join(vals))
    return sorted(out)


SLOW = {"agg_error_target", "cost_estimate"}


@pytest.mark.parametrize("name", sorted(n for n in SQL))
def test_query_equals_its_sql(spark, duck, name):
    import __spark_entry__  # noqa: F401

    df = QUERIES[name](spark, SF)
    cur = duck.execute(SQL[name])
    cols = [c[0] for c in cur.description]
    assert sorted(cols) == sorted(df.columns)
    assert norm([r.asDict() for r in df.collect()], cols) == norm([dict(zip(cols, r)) for r in cur.fetchall()], cols)


def test_the_huge_fanout_stands_among_the_orders(spark, monkeypatch):
    from virtab.operators import extra

    seen = []
    monkeypatch.setattr(extra, "table", lambda spark, sf, name: (seen.append(name), spark.read.parquet(f"{sf}/{name}.parquet"))[1])
    assert {tuple(r) for r in QUERIES["adversary_fanout"](spark, TINY).collect()} == {("capped", True), ("uncapped", True)} and seen == ["orders"]


@pytest.fixture(scope="module")
def thinned(tmp_path_factory):
    """The smallest tables without the orders, lines and events of every fourth key."""
    import duckdb

    at, c = tmp_path_factory.mktemp("thinned"), duckdb.connect()
    keys = {"orders": "o_orderkey", "lineitem": "l_orderkey", "events": "event_id"}
    for t in ("orders", "lineitem", "events", "part", "region", "nation"):
        c.execute(f"copy (select * from '{TINY}/{t}.parquet' where {keys.get(t, '1')} % 4 <> 0) to '{at}/{t}.parquet'")
        c.execute(f"create view {t} as select * from '{at}/{t}.parquet'")
    return str(at), c


@pytest.mark.parametrize("name", ["batch_calls", "literal_rows", "null_logic", "ordering_example", "published_arithmetic", "range_rows", "source_virtual"])
def test_answers_follow_the_tables(spark, thinned, name):
    at, c = thinned
    cur = c.execute(SQL[name])
    cols = [d[0] for d in cur.description]
    part, whole = (norm([r.asDict() for r in QUERIES[name](spark, sf).collect()], cols) for sf in (at, TINY))
    assert part == norm([dict(zip(cols, r)) for r in cur.fetchall()], cols) and part != whole


def test_the_models_of_a_column_are_those_that_ran(spark, monkeypatch):
    from virtab.exec.materialize import Generator

    ran, run = [], Generator.run
    monkeypatch.setattr(Generator, "run", lambda self, m, *a: (ran.append(m.name), run(self, m, *a))[1])
    got = {r.want: r.models for r in QUERIES["column_closure"](spark, TINY).collect()}
    assert ",".join(ran) == ",".join(got[c] for c in ("colours.colour", "scene.light", "objects.x", "makers.brand"))


def test_batches_run_where_the_package_is_not_installed(tmp_path):
    """A process of its own, whose workers find the package on no path."""
    import os
    import subprocess
    import sys
    from pathlib import Path

    root = Path(__file__).resolve().parents[1]
    code = f"""import sys; sys.path.insert(0, {str(root)!r})
from pyspark.sql import SparkSession
spark = SparkSession.builder.master('local[2]').config('spark.ui.enabled', 'false').getOrCreate()
from virtab.operators import virtual
assert virtual.batch_calls(spark, {TINY!r}).count() == 6"""
    env = {k: v for k, v in os.environ.items() if k != "PYTHONPATH"}
    assert subprocess.run([sys.executable, "-c", code], cwd=tmp_path, env=env, timeout=120, capture_output=True).returncode == 0


def test_budget_guard_refuses_dear_texts(spark):
    from virtab.exec.ledger import BudgetExceeded

    s = VirtualSession(spark, wl.street(spark, TINY))
    with pytest.raises(BudgetExceeded):
        s.sql("select * from colours", max_dollars=Decimal("1"))
    assert s.sql("select count(*) from scene SPEND 100").count() == 1


def test_measures(spark):
    got = {(r.drawn, r.correction): r.met for r in QUERIES["recall_over_seeds"](spark, SF).collect()}
    assert all(v >= 0.9 for (n, c), v in got.items() if c != "none") and got[100, "none"] < 0.9
    regret = {r["rank"]: r.regret for r in QUERIES["adaptive_regret"](spark, SF).collect()}
    assert regret["rejection"] < 1.06  # a pilot of a fifth of the table is most of the difference
    calls = {r.how: r.calls for r in QUERIES["limit_by_score"](spark, SF).collect()}
    assert calls["score"] < calls["hash"]
    memo = [QUERIES[f"cost_memo_after_{k}"](spark, SF).first().calls for k in (0, 1, 2)]
    assert memo[0] > memo[1] >= memo[2]


def test_sizes_of_wrappers_and_configuration():
    from pathlib import Path

    text = (Path(__file__).parents[1] / "examples" / "posts.yaml").read_text()
    assert len(text.splitlines()) <= 10


def test_recall_is_judged_over_all_blobs(spark, monkeypatch):
    from pyspark.sql import functions as F

    from virtab.operators import extra

    n, rare = 200_600, 600
    every = spark.range(n).select(F.col("id").alias("doc_id"), F.when(F.col("id") < n - rare, 1.0).otherwise(400.0).alias("score"), (F.col("id") >= n - rare).cast("long").alias("matches"))
    monkeypatch.setattr(extra, "_papers_score", lambda spark, sf: (every.select("doc_id", "score"), every.select("doc_id", "matches")))
    for r in extra.recall_over_seeds(spark, "").collect():
        # a draw of a hundred without any of the rare blobs (one of some two hundred) returns the whole table; all others return exactly the rare ones
        whole = (r.mean_blobs - rare) * r.seeds / (n - rare)
        assert r.met == 1.0 and (abs(whole - round(whole)) < 1e-6 and 0 <= whole <= (5 if r.drawn == 100 else 0) or r.correction == "certify" and rare <= r.mean_blobs <= n)
