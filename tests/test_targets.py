"""Selections that pay for their proxies, groups with limits, linear combinations, the manifest, cost estimates."""

from decimal import Decimal

import numpy as np
import pytest
from pyspark.sql import functions as F

from virtab.approx import sampling
from virtab.approx.aggregate import aggregate_over, approx_agg, approx_groups, linear
from virtab.approx.select_query import select_query
from virtab.approx.selection import first_by_key
from virtab.exec.exact import Query, estimate_cost, explain_cost, run_exact
from virtab.exec.ledger import Ledger
from virtab.exec.materialize import Generator, count_calls
from virtab.memo.store import Memo
from virtab.plans.predicate import Atom
from virtab.sql.grammar import TargetError
from virtab.sql.session import VirtualSession
from virtab.workloads import analogues as wl

SF, TINY = "/root/testdata/sf0.01", "/root/testdata/sf0.001"
POSITIVE = Atom("line_sentiment.score", ">", 0.5)


def test_selection_pays_for_its_proxy_and_its_rows(spark):
    s = wl.papers(spark, SF)
    q = Query(s, ("lines.doc_id", "lines.line_no"), POSITIVE)
    got = select_query(q, groups=F.col("lang"), size=F.col("n_chars"), recall=0.75, draws=150, pilot=100, seed=3)
    truth = wl.scored_lines(spark, SF).filter("score > 0.5")
    rows = got.rows.count()
    assert rows >= 0.75 * truth.count() and rows == truth.join(got.selection.blobs, "doc_id", "left_semi").count()
    full = count_calls(s, ["lines.text", "line_sentiment.score"])
    assert 0 < got.pilot_calls < got.calls < full.calls() and got.blob_dollars < got.dollars < float(full.dollars())


def test_counted_calls_are_those_of_a_full_run(spark):
    for make, columns in ((wl.street, ["colours.colour", "scene.light"]), (wl.scans, ["ocr_sentiment.score"]), (wl.posts, ["entities.entity"])):
        s = make(spark, TINY)
        g = Generator(s)
        g.materialize(columns)
        counted = count_calls(s, columns)
        assert {m: counted.calls(m) for m in s.mappings} == {m: g.ledger.calls(m) for m in s.mappings} and counted.dollars() == g.ledger.dollars()


def test_targets_in_text(spark):
    s = VirtualSession(spark, wl.papers(spark, SF))
    text = "select l.doc_id, l.line_no from lines l join line_sentiment s on l.doc_id = s.doc_id and l.line_no = s.line_no where s.score > 0.5 RECALL 75 CONFIDENCE 95"
    with pytest.raises(TargetError, match="proxy"):
        s.sql(text)
    s.proxy("docs", groups=F.col("lang"), size=F.col("n_chars"))
    got = s.sql(text, seed=5)
    truth = wl.scored_lines(spark, SF).filter("score > 0.5").select("doc_id", "line_no")
    assert got.count() >= 0.75 * truth.count() and got.join(truth, ["doc_id", "line_no"], "left_anti").isEmpty()
    assert s.ledger.dollars() < count_calls(s.schema, ["lines.text", "line_sentiment.score"]).dollars()
    with pytest.raises(TargetError):
        s.sql("select count(*) from line_sentiment RECALL 75")
    with pytest.raises(TargetError, match="doc_id"):
        s.sql("select score from line_sentiment where score > 0.9 RECALL 75")
    few = s.sql("select doc_id, line_no from line_sentiment where score > 0.5 PRECISION 80", seed=5)
    assert few.join(truth, ["doc_id", "line_no"], "left_anti").isEmpty()


def test_groups_have_limits_and_flags(spark):
    rows = wl.scored_lines(spark, SF)
    truth = {r.lang: r.v for r in rows.groupBy("lang").agg(F.avg("score").alias("v")).collect()}
    g = Generator(wl.papers(spark, SF))
    got, n = approx_groups(g.schema, "line_sentiment", "avg", "score", ["lang"], error=0.08, generator=g, pilot=150, seed=2)
    got = got.collect()
    assert n <= 1000 and all(r.low - 1e-9 <= truth[r.lang] <= r.high + 1e-9 for r in got if not r.small) and any(not r.small for r in got)
    whole, _ = approx_groups(wl.papers(spark, SF), "line_sentiment", "count", None, ["lang"], pilot=10_000)
    count = {r.lang: r.n for r in rows.groupBy("lang").agg(F.count(F.lit(1)).alias("n")).collect()}
    assert {r.lang: (round(r.estimate), r.high - r.low) for r in whole.collect()} == {k: (v, 0.0) for k, v in count.items()}
    s = VirtualSession(spark, wl.street(spark, TINY))
    by = s.sql("select kind, sum(x) from objects where x > 10 group by kind WITHIN 20 PERCENT").collect()
    want = {r.kind: r.v for r in wl.objects(spark, TINY).filter("x > 10").groupBy("kind").agg(F.sum("x").alias("v")).collect()}
    assert set(r.kind for r in by) <= set(want) and sum(r.low <= want[r.kind] <= r.high for r in by) >= len(by) - 1


def test_groups_equal_brute_force(spark):
    from virtab.approx.aggregate import group_estimates

    r = np.random.default_rng(0)
    data = [(int(b), "xyz"[int(r.integers(3))], float(r.normal(5, 2))) for b in range(60) for _ in range(int(r.integers(0, 5)))]
    rows = spark.createDataFrame(data, "b long, g string, v double")
    blobs = spark.range(60).withColumnRenamed("id", "b")
    stats = sampling.blob_stats(blobs, rows, ["b"], F.col("v"), by=["g"])
    for agg in ("sum", "count", "avg"):
        for row in group_estimates(stats, ["g"], agg, 600, 60).collect():
            z = np.array([sum(v for b, g, v in data if b == k and g == row.g) for k in range(60)])
            w = np.array([sum(1.0 for b, g, v in data if b == k and g == row.g) for k in range(60)])
            ratio = z.sum() / w.sum()
            est, e = {"sum": (600 * z.mean(), 600 * z), "count": (600 * w.mean(), 600 * w), "avg": (ratio, (z - ratio * w) / w.mean())}[agg]
            half = 2.00099 * np.std(e, ddof=1) / 60**0.5 * 0.9**0.5
            assert row.estimate == pytest.approx(est) and (row.high - row.low) / 2 == pytest.approx(half, rel=1e-3)


def test_linear_combinations_and_the_bias_term(spark):
    objects = wl.objects(spark, SF)
    v = linear([(2.0, F.col("x"), None), (-1.0, None, F.col("conf") > 0.95), (0.5, F.col("y"), F.col("x") < 10)])
    truth = objects.agg((2 * F.sum("x") - F.count_if(F.col("conf") > 0.95) + 0.5 * F.sum(F.when(F.col("x") < 10, F.col("y")))).alias("t")).first().t
    a = approx_agg(wl.street(spark, SF), "objects", "sum", v, error=0.1, seed=4)
    assert a.low <= truth <= a.high and a.relative <= 0.1
    plain = approx_agg(wl.street(spark, SF), "objects", "sum", "x", pilot=400, seed=4)
    wide = approx_agg(wl.street(spark, SF), "objects", "sum", "x", pilot=400, seed=4, parts=("bias", "variance"))
    assert wide.low < plain.low and wide.high > plain.high and "bias_included" in wide.flags
    with pytest.raises(ValueError):
        aggregate_over(objects.select("blob_id").distinct(), ["blob_id"], lambda b: objects, "sum", F.col("x"), parts=("bias",))


def test_one_row_at_each_level(spark):
    pages = spark.read.parquet(f"{TINY}/pages.parquet").select("page_id")
    blocks, entities = wl.blocks(spark, TINY).select("page_id", "block_no", "text"), wl.block_entities(spark, TINY)
    truth, picks = entities.count(), []
    for seed in range(12):
        one = sampling.pick_levels(pages, ["page_id"], [(blocks, ["page_id", "block_no"]), (entities, ["page_id", "block_no", "entity_no"])], seed)
        assert one.count() <= pages.count() and one.groupBy("page_id").count().filter("count > 1").isEmpty()
        picks.append(one.agg(F.sum("weight")).first()[0])
    assert abs(np.mean(picks) - truth) < 4 * np.std(picks, ddof=1) / 12**0.5 + 1


def test_first_rows_by_key(spark):
    rows = spark.range(1000).selectExpr("id * 7919 % 1009 as k", "id as v").repartition(7)
    for n in (0, 1, 333, 5000):
        want = sorted(r.k for r in rows.collect())[:n]
        assert sorted(r.k for r in first_by_key(rows, ["k"], n).collect()) == want


def test_samples_beyond_the_exact_prefix(spark, monkeypatch):
    base = spark.range(20_000)
    exact = {r.id for r in sampling.sample_blobs(base, ["id"], 3000, 5).collect()}
    monkeypatch.setattr(sampling, "EXACT_PREFIX", 100)
    some = {r.id for r in sampling.sample_blobs(base, ["id"], 3000, 5).collect()}
    more = {r.id for r in sampling.sample_blobs(base, ["id"], 6000, 5).collect()}
    assert abs(len(some) - 3000) < 250 and some < more and (some <= exact or exact <= some)


def test_manifest_of_two_sessions(spark, tmp_path):
    s = wl.street(spark, TINY)
    m, memo = s.mappings["scene"], Memo(spark, f"file://{tmp_path}/memo")
    frames = s.bases["frames"].rows.select("blob_id")
    rows = lambda cond: (frames.filter(cond), m.model.run(frames.filter(cond), ("blob_id",)).select("blob_id", "weather", "light"))
    claim, inner = Memo._claim, []

    def late(self, mapping, number, entry):
        if not inner:  # another session commits an overlapping run in between
            inner.append(1)
            Memo(spark, memo.root).commit(m, *rows("blob_id < 500"), ("blob_id",))
        return claim(self, mapping, number, entry)

    Memo._claim = late
    try:
        _, calls = memo.commit(m, *rows("blob_id < 900"), ("blob_id",))
    finally:
        Memo._claim = claim
    kind = s.virtuals["scene"].columns
    want = frames.filter("blob_id < 900").count()
    assert calls == want and memo.read(m, kind).count() == want == memo.read(m, kind).distinct().count() and memo.stats(m)["inputs"] == want
    old = [r for r, _, _ in memo.runs(m)]
    memo.compact(m, kind, frames.schema)
    assert memo.stats(m) == {"runs": 1, "inputs": want, "outputs": want} and memo.read(m, kind).count() == want and len(old) == 2
    memo.clear(m)
    assert memo.stats(m)["runs"] == 0


def test_cost_estimates_hold_the_truth(spark):
    for q in (Query(wl.street(spark, SF), ("colours.blob_id",), Atom("colours.colour", "=", "blue")), Query(wl.papers(spark, SF), ("lines.doc_id", "lines.line_no"), POSITIVE)):
        truth = float(run_exact(q, "ordered")[1].dollars())
        held = 0
        for seed in range(4):
            e = estimate_cost(q, 100, seed=seed)
            held += e["low"] <= truth <= e["high"]
            assert abs(e["estimate"] / truth - 1) < 0.6 and sum(e["models"].values()) == pytest.approx(e["estimate"], rel=1e-6)
        assert held >= 3


def test_static_report_below_the_first_level(spark, tmp_path):
    s = wl.street(spark, TINY)
    g = Generator(s, Memo(spark, f"file://{tmp_path}/memo"))
    q = Query(s, ("colours.blob_id", "colours.object_id"), Atom("colours.colour", "=", "blue"))
    assert dict((n, c) for n, c, _ in explain_cost(q, g)) == {"detect": 1500, "colour": -1}
    g.materialize(["objects.x"])
    assert dict((n, c) for n, c, _ in explain_cost(q, g)) == {"detect": 0, "colour": wl.objects(spark, TINY).count()}
    g.materialize(["colours.colour"])
    assert [c for _, c, _ in explain_cost(q, g)] == [0, 0]


def test_service_cost_is_a_line_of_its_own():
    import time

    led = Ledger()
    time.sleep(0.01)
    assert Decimal(0) < led.service_dollars(Decimal("3.6"), 2) < Decimal("0.01") and led.dollars() == 0
