import zlib

import pytest
import xxhash

from virtab.llm import exact_dedup, sharding

DOCS = "doc_id long, text string, text_sha256 string, h long, id string"
ROWS = [(1, "a b"), (2, "a  b"), (3, "ab"), (4, None), (5, ""), (6, " \t\n"), (7, "c"), (8, "d\x0be"), (9, "de"), (10, "é x"), (11, "x é"), (7, "c"), (None, "ab")]


def frame(spark, rows):
    return spark.createDataFrame([(i, t, "z", 0, "q") for i, t in rows], DOCS)  # extra columns with clashing names


def test_exact_groups_match_brute_force(spark):
    import hashlib

    got = exact_dedup.exact_groups(frame(spark, ROWS)).collect()
    norm = lambda t: "".join(c for c in t or "" if c not in exact_dedup.SPACE)
    assert len(got) == len(ROWS)
    for r in got:
        if r.doc_id is None:
            text = "ab"
        else:
            text = norm(dict((i, t) for i, t in ROWS if i is not None)[r.doc_id])
        group = [(i, t) for i, t in ROWS if norm(t) == text]
        keep = min(group, key=lambda x: (-len(x[1] or ""), -1 if x[0] is None else x[0]))
        assert (r.keep_id, r.group_size, r.text_sha256) == (keep[0], len(group), hashlib.sha256(text.encode()).hexdigest())
        assert r.kept == (r.doc_id == r.keep_id)


def test_full_filter_gives_the_same(spark):
    rows = [(i, f"text {i % 400}") for i in range(1000)]
    small = exact_dedup.exact_groups(frame(spark, rows), max_bits=exact_dedup.BLOCK_BITS).collect()
    large = exact_dedup.exact_groups(frame(spark, rows)).collect()
    assert sorted(map(tuple, small)) == sorted(map(tuple, large))
    assert sum(r.kept for r in large) == 400


def test_slices_give_the_same(spark):
    rows = [(i, f"text {i % 5000}") for i in range(9000)]
    df, small = frame(spark, rows), exact_dedup.BLOCK_BITS  # a filter for 4,096 rows: three slices
    got = exact_dedup.exact_groups(df, max_bits=small)
    assert sorted(map(tuple, got.collect())) == sorted(map(tuple, exact_dedup.exact_groups(df).collect()))
    kept = exact_dedup.keep_exact(df, max_bits=small)
    assert kept.columns == df.columns and {r.doc_id for r in kept.collect()} == {r.doc_id for r in exact_dedup.keep_exact(df).collect()} and kept.count() == 5000


def test_filter_has_no_false_negatives(spark):
    df = spark.range(3000).selectExpr("id", "xxhash64(id % 2000) as h")
    bits = exact_dedup.repeated_bits(df, "h", 2)
    flagged = {r.id: r.maybe for r in exact_dedup.flag_candidates(df, "h", bits, 2, "maybe").collect()}
    assert all(flagged[i] for i in range(3000) if i % 2000 < 1000)


def test_keep_exact_keeps_one_row_a_group_with_all_columns(spark):
    kept = exact_dedup.keep_exact(frame(spark, ROWS))
    assert kept.columns == ["doc_id", "text", "text_sha256", "h", "id"]
    assert sorted((r.doc_id, r.text) for r in kept.collect() if r.doc_id not in (7,)) == [(2, "a  b"), (6, " \t\n"), (8, "d\x0be"), (10, "é x"), (11, "x é")]
    assert kept.filter("doc_id = 7").count() == 1


def test_hot_group_and_empty_table(spark):
    rows = [(i, "same text" if i % 3 == 0 else f"t{i}") for i in range(600)]
    got = exact_dedup.exact_groups(frame(spark, rows))
    assert got.filter("kept").count() == 401 and got.agg({"group_size": "max"}).first()[0] == 200
    assert exact_dedup.exact_groups(frame(spark, rows).limit(0)).count() == 0
    assert exact_dedup.keep_exact(frame(spark, rows).limit(0)).count() == 0


def test_plan_is_native(spark):
    plan = exact_dedup.exact_groups(frame(spark, ROWS))._jdf.queryExecution().executedPlan().toString()
    assert not any(w in plan for w in ("Python", "Arrow", "Pandas"))


def best(key: int, shards: dict[int, float]) -> int:
    import math
    import struct

    def cost(s, w):
        h = xxhash.xxh64_intdigest(struct.pack("<q", key), 42)
        h = xxhash.xxh64_intdigest(struct.pack("<i", s), h)
        return (-math.log(((h >> 11) + 1) / 2**53) / w, s)

    return min(shards, key=lambda s: cost(s, shards[s]))


def test_rendezvous_matches_brute_force(spark):
    from pyspark.sql import functions as F

    for shards in ({s: 1.0 for s in range(24)}, {0: 1.0, 3: 2.0, 9: 0.5}):
        got = spark.range(300).select("id", sharding.rendezvous(F.col("id"), shards).alias("s")).collect()
        assert [r.s for r in got] == [best(r.id, shards) for r in got]


def test_shards(spark):
    rows = [(i, None if i % 10 == 0 else f"té{i}") for i in range(2000)] + [(5, "x"), (5, "x"), (None, "n")]
    got = sharding.shard_rows(frame(spark, rows), bucket_rows=16).collect()
    assert len(got) == len(rows)
    by = {}
    for r in got:
        by.setdefault(r.shard, []).append(r.slot)
        assert r.grown_shard in (r.shard, 24) and r.law == "key"
        if r.doc_id not in (5, None):
            t = dict(rows)[r.doc_id] or ""
            assert r["size"] == len(t.encode()) + 8 and r.text_crc32 == zlib.crc32(t.encode())
    assert set(by) == set(range(24)) and all(sorted(v) == list(range(len(v))) for v in by.values())
    assert sharding.shard_rows(frame(spark, rows).limit(0)).count() == 0
    moved = sum(r.grown_shard == 24 for r in got)
    assert 0 < moved < len(rows) * 0.08


def test_weights_decide_sizes(spark):
    from pyspark.sql import functions as F

    got = {r.s: r["count"] for r in spark.range(6000).select(sharding.rendezvous(F.col("id"), {0: 1.0, 1: 2.0}).alias("s")).groupBy("s").count().collect()}
    assert abs(got[1] / got[0] - 2) < 0.2
    with pytest.raises(ValueError):
        sharding.rendezvous(F.col("id"), {})
