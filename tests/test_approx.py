import itertools
import random

import numpy as np
import pytest
from pyspark.sql import functions as F

from virtab.approx import estimators as es
from virtab.approx import intervals as iv
from virtab.approx import selection as sl
from virtab.approx.aggregate import aggregate_over, approx_agg
from virtab.functions.hashing import unit
from virtab.approx.sampling import blob_stats, pick_rows, poisson, sample_blobs
from virtab.exec.ledger import Budget
from virtab.exec.materialize import Generator
from virtab.workloads import analogues as wl

SF, TINY = "/root/testdata/sf0.01", "/root/testdata/sf0.001"


def test_expectations_over_all_draws():
    """Blobs {10} and {1, 1}: the total of a blob is 6 at every n; the average's bias falls like 1/n; pooled stays at 5.5."""
    blob = {0: (1, 10.0), 1: (2, 2.0)}
    want = {1: 5.5, 2: 4.75, 4: 4.3589, 8: 4.1734, 12: 4.1142}
    for n, avg in want.items():
        per_blob, ratios, pooled = [], [], []
        for draw in itertools.product((0, 1), repeat=n):
            z, w = sum(blob[b][1] for b in draw), sum(blob[b][0] for b in draw)
            per_blob.append(z / n)
            ratios.append(z / w)
            pooled.append(sum(blob[b][1] / blob[b][0] for b in draw) / n)
        assert abs(np.mean(per_blob) - 6) < 1e-9 and abs(np.mean(ratios) - avg) < 1e-4 and abs(np.mean(pooled) - 5.5) < 1e-9


def example(spark):
    blobs = spark.createDataFrame([(1,), (2,), (3,)], "b int")
    rows = spark.createDataFrame([(1, 0, 10.0), (2, 0, 1.0), (2, 1, 1.0)], "b int, i int, v double")
    return blobs, rows


def test_full_sample_is_exact_with_empty_blobs(spark):
    blobs, rows = example(spark)
    stats = blob_stats(blobs, rows, ["b"], F.col("v"))
    r = es.from_strata(es.strata(stats), 3).first()
    assert (r.total, r["count"], r.average, r.pooled) == pytest.approx((12.0, 3.0, 4.0, 5.5))
    assert es.strata(stats).agg(F.sum("share")).first()[0] == pytest.approx(1.0)
    m = es.Moments.of(stats)
    assert m.estimate("sum", 3) == 12 and m.estimate("avg", 3) == 4 and m.spread("sum", 3) == 0
    assert es.strata_known(rows, ["b"], F.col("v")).first().average == 4.0


def test_rejected_rows_leave_their_blob_in_the_sample(spark):
    blobs, rows = example(spark)
    stats = blob_stats(blobs, rows, ["b"], F.col("v"), F.col("v") > 5)
    m = es.Moments.of(stats)
    assert m.n == 3 and m.estimate("count", 3) == 1 and m.estimate("sum", 3) == 10 and m.estimate("avg", 3) == 10


def test_moments_merge(spark):
    docs = spark.range(100).selectExpr("id", "id % 4 as k", "cast(id as double) as z", "cast(id % 4 as double) as w")
    a, b, c = (es.Moments.of(docs.filter(f)) for f in ("id < 30", "id >= 30", "true"))
    merged = a + b
    assert (merged.n, merged.kmax) == (c.n, c.kmax) and merged.zz == pytest.approx(c.zz) and merged.zw == pytest.approx(c.zw)


def test_samples_are_nested_and_ignore_partitions(spark):
    base = spark.range(500)
    small = {r.id for r in sample_blobs(base, ["id"], 50, 3).collect()}
    large = {r.id for r in sample_blobs(base.repartition(7), ["id"], 120, 3).collect()}
    assert len(small) == 50 and small < large
    near = sample_blobs(base, ["id"], 100, 3, "threshold").count()
    assert 60 < near < 140
    drawn = sample_blobs(base, ["id"], 300, 3, "with_replacement")
    assert drawn.count() == 300 and drawn.distinct().count() < 300
    mean = spark.range(20000).select(poisson(unit(["id"], 1), 1.0).alias("c")).agg(F.avg("c"), F.var_samp("c")).first()
    assert abs(mean[0] - 1) < 0.05 and abs(mean[1] - 1) < 0.08


def test_picked_rows(spark):
    rows = spark.range(60).selectExpr("id % 6 as b", "id as i")
    assert pick_rows(rows, ["b"], ["i"], 1).count() == 6 and pick_rows(rows, ["b"], ["i"], 3).count() == 18 and pick_rows(rows, ["b"], ["i"], None).count() == 60


def test_total_is_unbiased_and_the_naive_mean_is_not():
    r = random.Random(0)
    blobs = [(k := r.choice([1, 1, 1, 2, 30]), k * (300.0 if k < 3 else 100.0)) for _ in range(500)]
    truth = sum(z for _, z in blobs) / sum(k for k, _ in blobs)
    est, naive = [], []
    for _ in range(400):
        s = r.sample(blobs, 60)
        est.append(sum(z for _, z in s) / 60 * 500)
        naive.append(np.mean([z / k for k, z in s]))
    assert abs(np.mean(est) / sum(z for _, z in blobs) - 1) < 0.03 and np.mean(naive) > 1.5 * truth


def test_coverage_and_bias_on_documents(spark):
    from virtab.operators.virtual import coverage_over_seeds

    r = coverage_over_seeds(spark, SF).first()
    assert r.seeds == 200 and r.coverage >= 0.85 and abs(r.bias) < 0.03 * r.truth and abs(r.truth - 257.0126) < 1e-3


def test_non_linear_aggregates_are_rejected(spark):
    for agg in ("min", "max", "count distinct"):
        with pytest.raises(es.NonLinearAggregate):
            approx_agg(wl.papers(spark, TINY), "line_sentiment", agg, "score")
    assert es.combine({"a": 3.0, "b": 2.0}, {"a": 2.0, "b": -1.0}) == 4.0


def test_error_target_and_incremental_cost(spark):
    g = Generator(wl.street(spark, SF))
    a = approx_agg(g.schema, "objects", "avg", "x", generator=g, error=0.05, seed=1)
    assert a.low <= 25.40225 <= a.high and a.relative <= 0.05 and a.blobs < 1500
    assert a.calls == a.blobs  # the pilot's blobs are not paid for again
    tiny = approx_agg(wl.street(spark, TINY), "objects", "sum", "y", error=0.001, seed=1, looks=5)
    assert tiny.flags == ["exact"] or "target_missed" in tiny.flags or tiny.relative <= 0.001


def test_budget_stops(spark):
    from decimal import Decimal

    g = Generator(wl.street(spark, SF))
    a = approx_agg(g.schema, "objects", "avg", "x", generator=g, error=0.0001, budget=Budget(dollars=Decimal("0.3")), seed=1)
    assert "target_missed" in a.flags and a.blobs < 1000


def test_whole_population_is_exact(spark):
    blobs, rows = example(spark)
    a = aggregate_over(blobs, ["b"], lambda b: rows.join(b, "b", "left_semi"), "avg", F.col("v"), error=0.05)
    assert (a.estimate, a.low, a.high, a.flags) == (4.0, 4.0, 4.0, ["exact"])


def test_limits_of_shares():
    assert iv.clopper_pearson(20, 0, 0.05)[1] == pytest.approx(0.16843, abs=1e-4)
    assert iv.clopper_pearson(20, 5, 0.05) == (pytest.approx(0.08657, abs=1e-4), pytest.approx(0.49105, abs=1e-4))
    counts = {0: 5, 1: 60, 2: 35}
    for method in ("bonferroni", "goodman"):
        lim = iv.share_limits(counts, 0.95, method)
        assert all(lo < counts[k] / 100 < hi for k, (lo, hi) in lim.items())
    assert iv.unseen_mass(300, 0.05) == pytest.approx(0.009986, abs=1e-5)
    b = iv.bias_bound(counts, 10, 5.0, floor=0.02, declared=True)
    assert b.guaranteed and b.with_floor == pytest.approx(50 * 0.98**100) and not iv.bias_bound(counts, 10, 5.0).guaranteed


def test_interval_kinds():
    r = np.random.default_rng(0)
    k = r.integers(0, 9, 400)
    z = k * r.uniform(1, 3, 400)
    m = es.Moments(400, z.sum(), k.sum(), (z * z).sum(), (k * k).sum(), (z * k).sum(), 8, 3.0)
    widths = {kind: iv.half_width(m, "sum", 10_000, kind=kind) for kind in ("normal", "subgaussian", "bernstein", "hoeffding")}
    assert widths["normal"] < widths["subgaussian"] < widths["hoeffding"] and widths["normal"] < widths["bernstein"]
    assert iv.student(0.95, 5) == pytest.approx(2.5706, abs=0.01) and iv.student(0.95, 10**6) == pytest.approx(1.96, abs=1e-3)
    assert iv.combined(5, 1, 2) == (2, 8)
    with pytest.raises(ValueError):
        iv.half_width(m, "avg", 100, kind="bernstein")


def drawn(r, n=400, m=4000):
    score = r.uniform(0, 10, m)
    matches = r.poisson(score / 4)
    pi = np.minimum(1, n * (0.1 / m + 0.9 * np.sqrt(score) / np.sqrt(score).sum()))
    at = r.uniform(size=m) < pi
    return score, matches, np.stack([score, matches, pi], axis=1)[at]


@pytest.mark.parametrize("correction", ["certify", "inflate", "ratio"])
def test_recall_target_is_met(correction):
    ok = 0
    for seed in range(120):
        score, matches, d = drawn(np.random.default_rng(seed))
        cut, info = sl.choose_cutoff(d, 0.75, 0.95, correction)
        ok += matches[score >= cut].sum() >= 0.75 * matches.sum()
    assert ok >= 0.95 * 120 - 3


def test_no_correction_misses_more_often():
    miss = {}
    for c in ("none", "certify"):
        miss[c] = 0
        for seed in range(120):
            score, matches, d = drawn(np.random.default_rng(seed), 120)
            cut, _ = sl.choose_cutoff(d, 0.75, 0.95, c)
            miss[c] += matches[score >= cut].sum() < 0.75 * matches.sum()
    assert miss["none"] > miss["certify"]


def test_selection_edges():
    assert sl.choose_cutoff(np.zeros((0, 3)), 0.75)[0] == float("-inf")
    assert sl.choose_cutoff(np.array([[1.0, 0.0, 0.5]]), 0.75)[0] == float("-inf")
    with pytest.raises(ValueError):
        sl.choose_cutoff(np.zeros((0, 3)), 0.75, correction="x")


def test_greedy_cover_golden(spark):
    from virtab.operators.virtual import greedy_cover

    rows = greedy_cover(spark, SF).agg(F.count(F.lit(1)), F.sum("matches")).first()
    assert tuple(rows) == (3615, 4746)


def test_selections_reach_their_targets(spark):
    from virtab.operators.registry import QUERIES

    for name in ("select_recall_certify", "select_recall_ratio", "select_recall_uniform"):
        assert QUERIES[name](spark, SF).first().recall >= 0.75
    assert QUERIES["select_precision"](spark, SF).first().precision >= 0.9


def test_index_scores_follow_the_trait_but_not_the_label(spark):
    from virtab.operators.virtual import index_knn

    r = index_knn(spark, SF).first()
    assert r.trait > 0.3 and abs(r.label) < 0.2


def test_control_variate_narrows():
    r = np.random.default_rng(2)
    s = r.uniform(0, 10, 300)
    z = 3 * s + r.normal(size=300)
    m = es.Moments(300, z.sum(), 300, (z * z).sum(), 300, z.sum(), 1, 30, s.sum(), (s * s).sum(), (z * s).sum(), s.sum())
    total, err = es.control_variate(m, 5.0, 10_000)
    assert err < 0.2 * m.spread("sum", 10_000) and abs(total / 10_000 - 15) < 0.5


def test_nearest_in_blocks_and_every_50th(spark):
    from virtab.operators.registry import QUERIES
    from virtab.proxy.index import nearest

    rows = spark.read.parquet(f"{TINY}/embeddings.parquet").select("vec_id", "embedding")
    m = {r.vec_id: np.array(r.embedding, float) for r in rows.collect()}

    def brute(q):
        return [v for _, v in sorted((float(((m[q] - m[v]) ** 2).sum()), v) for v in m if v != q)[:3]]

    few = rows.filter("vec_id < 30")
    got = {}
    for r in nearest(few, rows, "vec_id", "embedding", 3, most_queries=7).orderBy("query", "rank").collect():
        got.setdefault(r["query"], []).append(r.neighbour)
    assert got == {q: brute(q) for q in m if q < 30}
    # copies of one vector, more than a task keeps, and a query among them
    twins = rows.unionAll(spark.createDataFrame([(10_000 + i, list(map(float, m[3]))) for i in range(40)], rows.schema)).repartition(3)
    close = nearest(rows.filter("vec_id = 3"), twins, "vec_id", "embedding", 5).orderBy("rank").collect()
    assert [r.neighbour for r in close] == [10_000 + i for i in range(5)] and {r.distance for r in close} == {0.0}
    assert nearest(rows.limit(0), rows, "vec_id", "embedding", 5).count() == 0 and nearest(few, rows.limit(0), "vec_id", "embedding", 5).count() == 0
    found = QUERIES["vector_nearest"](spark, TINY).collect()
    assert {r["query"] for r in found} == {q for q in m if q % 50 == 0} and len(found) == 5 * len({r["query"] for r in found})
    assert all(r.neighbour == brute(r["query"])[r["rank"] - 1] for r in found if r["rank"] <= 3)
