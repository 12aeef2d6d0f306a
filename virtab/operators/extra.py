"""Measures over many seeds, adversarial cases, memo statistics and further function kinds."""

from __future__ import annotations

import numpy as np
import pandas as pd
import pyarrow as pa
import pyarrow.compute as pc
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from ..approx import sampling, selection
from ..approx.aggregate import aggregate_over
from ..approx.select_query import pilot_score
from ..exec.exact import Query, best_static, limit_query, remembering, run_exact, run_on
from ..exec.ledger import MEMO_FETCH, Ledger
from ..exec.materialize import Generator
from ..memo.store import Memo
from ..plans.predicate import Atom
from ..proxy import index
from ..session import shared_path, stored, table
from ..workloads import analogues as wl
from . import twins as t
from .registry import query
from .virtual import COST_CTE, LIGHT_BLUE, PILOT, SEED, VISION, _papers_score, _per_row


RECALL_SEEDS = 200


@query()
def recall_over_seeds(spark: SparkSession, sf: str) -> DataFrame:
    """Share of seeded draws whose certified cutoff holds 75 percent of matching rows, by correction.

    Draws and their judgement run over all blobs, the seed being a column; the drawn triples and a count per cutoff reach the driver.
    """
    base, matches = _papers_score(spark, sf)
    rows = stored(base.join(matches, "doc_id").select("doc_id", F.col("score").cast("double").alias("score"), F.col("matches").cast("double").alias("matches")), "scores")
    whole = rows.agg(F.count(F.lit(1)).alias("blobs"), F.sum(F.sqrt("score")).alias("roots"), F.sum("matches").alias("hits")).first()
    weight = sampling.mixed_weight(F.col("score"), whole.roots or 0.0, whole.blobs, 0.5)
    unit = F.shiftrightunsigned(F.xxhash64("doc_id", "seed"), 11) / F.lit(float(1 << 53))
    seeds = rows.withColumn("seed", F.explode(F.sequence(F.lit(0), F.lit(RECALL_SEEDS - 1)))).withColumn("unit", unit)
    cuts = {}
    for n in (100, 300):
        pi = F.least(F.lit(1.0), n * weight)
        drawn = seeds.withColumn("pi", pi).filter("unit < pi").select("seed", "score", "matches", "pi").toPandas()
        for seed in range(RECALL_SEEDS):
            sample = drawn.loc[drawn["seed"] == seed, ["score", "matches", "pi"]].to_numpy(float)
            for c in selection.CORRECTIONS:
                cuts[n, c, seed] = selection.choose_cutoff(sample, 0.75, 0.95, c)[0]
    # each blob falls between two neighbouring cutoffs: sums from the top down give what lies at or above each
    steps = sorted(set(cuts.values()))
    edges = np.array(steps)

    @F.pandas_udf("int")
    def level(scores: pd.Series) -> pd.Series:
        return pd.Series(np.searchsorted(edges, scores.to_numpy(), side="right"))

    at = {r.level: r for r in rows.groupBy(level("score").alias("level")).agg(F.count(F.lit(1)).alias("blobs"), F.sum("matches").alias("hits")).collect()}
    above, blobs, hits = {}, 0, 0.0
    for i in range(len(steps), 0, -1):
        if i in at:
            blobs, hits = blobs + at[i].blobs, hits + at[i].hits
        above[i] = (blobs, hits)
    number = {x: i + 1 for i, x in enumerate(steps)}
    out = []
    for n in (100, 300):
        for c in selection.CORRECTIONS:
            got = [above[number[cuts[n, c, seed]]] for seed in range(RECALL_SEEDS)]
            out.append((n, c, sum(h >= 0.75 * whole.hits for _, h in got) / RECALL_SEEDS, sum(b for b, _ in got) / RECALL_SEEDS, RECALL_SEEDS))
    return spark.createDataFrame(out, "drawn int, correction string, met double, mean_blobs double, seeds int")


@query("select 'capped' as how, true as flagged union all select 'uncapped', true")
def adversary_fanout(spark: SparkSession, sf: str) -> DataFrame:
    """One order, the last, with a huge fan-out among many with one: with a cap the model is refused, without it the answer is flagged."""
    from ..exec.materialize import FanoutError
    from ..mappers.models import SqlModel
    from ..model.schema import Schema

    base = table(spark, sf, "orders").select(F.col("o_orderkey").alias("b"))
    huge = base.agg(F.max("b")).first()[0]
    fanout = f"sequence(1, case when b = {'null' if huge is None else huge} then 20000 else 1 end)"
    rows = base.selectExpr("b", f"explode({fanout}) as i").withColumn("v", F.lit(1.0))
    a = aggregate_over(base, ["b"], lambda s: rows.join(s, "b", "left_semi"), "sum", F.col("v"), seed=SEED, pilot=200)
    flagged = "assumed_k" in a.flags
    s = Schema()
    s.base("blobs", base, ["b"])
    s.virtual("kids", "b long, i int", ["b", "i"])
    s.mapping("m", ["blobs.b"], ["kids.i"], "many", model=SqlModel(("item as i",), explode=fanout), max_fanout=100)
    try:
        Generator(s).materialize(["kids.i"])
        refused = False
    except FanoutError:
        refused = True
    return spark.createDataFrame([("capped", refused), ("uncapped", flagged)], "how string, flagged boolean")


@query("select 'detect' as model, 2 as runs, count(*) as inputs from orders where o_orderkey % 2 = 0")
def memo_stats(spark: SparkSession, sf: str) -> DataFrame:
    """Runs and inputs in the memo after two overlapping generations: the overlap is marked once."""
    s = wl.street(spark, sf)
    memo = Memo(spark, shared_path(spark, "stats"))
    for part in ("blob_id % 4 = 0", "blob_id % 2 = 0"):
        Generator(s, memo).materialize(["objects.x"], s.bases["frames"].rows.filter(part))
    st = memo.stats(s.mappings["detect"])
    return spark.createDataFrame([("detect", st["runs"], st["inputs"])], "model string, runs int, inputs long")


@query(f"{COST_CTE} select frames + lit + lit_objs as calls, round((frames + lit + lit_objs) * {VISION}, 5)::double as bought, round((frames + lit + lit_objs) * 0.00000101388, 8)::double as fetched from n")
def memo_fetch_cost(spark: SparkSession, sf: str) -> DataFrame:
    """Dollars of fetching every remembered result once, beside buying it: reported, never planned with."""
    _, ledger = run_exact(Query(wl.street(spark, sf), ("colours.blob_id", "colours.object_id"), LIGHT_BLUE), "ordered")
    return spark.createDataFrame([(ledger.calls(), round(float(ledger.dollars()), 5), round(float(MEMO_FETCH * ledger.calls()), 8))], "calls long, bought double, fetched double")


@query(f"select least(100, count(*)) as representatives, least(100, count(*)) as calls, round(least(100, count(*)) * {VISION}, 5)::double as dollars from embeddings")
def index_build_cost(spark: SparkSession, sf: str) -> DataFrame:
    """Calls that building an index takes: the models run on representatives only, kept apart from query cost."""
    s = wl.gallery(spark, sf)
    reps = index.build_index(s.bases["images"].rows, "vec_id", "embedding", 100, SEED)
    ledger = Ledger()
    ids = spark.createDataFrame([(int(i),) for i in reps["vec_id"]], "vec_id long")
    Generator(s, None, ledger).materialize(["traits.trait"], s.bases["images"].rows.join(F.broadcast(ids), "vec_id", "left_semi"))
    return spark.createDataFrame([(len(reps), ledger.calls(), round(float(ledger.dollars()), 5))], "representatives long, calls long, dollars double")


@query()
def adaptive_regret(spark: SparkSession, sf: str) -> DataFrame:
    """Dollars of the adaptive order by each rank, its pilot included, over those of the best static order, found by trying all."""
    q = _per_row(spark, sf)
    best = float(best_static(q)[1])
    paid = {rank: float(run_exact(q, "adaptive", groups=F.col("lang"), seed=SEED, pilot=PILOT, rank=rank)[1].dollars()) for rank in ("product", "rejection")}
    return spark.createDataFrame([(k, v, best, v / best) for k, v in paid.items()], "rank string, dollars double, best_static double, regret double")


@query(f"{COST_CTE} select case when lit + lit_objs <= objs + blue_frames then 'scene.light then colours.colour' else 'colours.colour then scene.light' end as clauses, round(least(frames + lit + lit_objs, frames + objs + blue_frames) * {VISION}, 5)::double as dollars from n")
def best_static_order(spark: SparkSession, sf: str) -> DataFrame:
    order, cost = best_static(Query(wl.street(spark, sf), ("colours.blob_id", "colours.object_id"), LIGHT_BLUE))
    return spark.createDataFrame([(" then ".join(sorted(a.column for a in c)[0] for c in order), round(float(cost), 5))], "clauses string, dollars double")


@query()
def limit_by_score(spark: SparkSession, sf: str) -> DataFrame:
    """Two hundred positive lines with blobs probed by the score that a pilot bought, beside hash order: calls until found, the pilot's included."""
    s = wl.papers(spark, sf)
    q = Query(s, ("lines.doc_id", "lines.line_no"), Atom("line_sentiment.score", ">", 0.5))
    out = []
    for how in ("hash", "score"):
        g = remembering(Generator(s))
        if how == "score":
            base = s.bases["docs"].rows
            score = pilot_score(base, ["doc_id"], lambda b: run_on(q, base.join(b, "doc_id", "left_semi"), g)[0], F.col("lang"), F.col("n_chars"), 30, SEED)
            ranked = stored(base.join(score, "doc_id"), "scored-docs")
            mine = wl.papers(spark, sf)
            mine.base("docs", ranked, ["doc_id"], ["lang", "source", "n_chars", "score"])
            g = Generator(mine, g.memo, g.ledger)
        rows, ledger, blobs = limit_query(Query(g.schema, q.columns, q.where), 200, first=8, score=F.col("score") if how == "score" else None, seed=SEED, generator=g)
        out.append((how, rows.count(), ledger.calls(), blobs))
    return spark.createDataFrame(out, "how string, found long, calls long, blobs int")


@query("select 'region' as view, count(*) as n from region union all select 'nation', count(*) from nation")
def catalog_views(spark: SparkSession, sf: str) -> DataFrame:
    for n in ("region", "nation"):
        table(spark, sf, n).createOrReplaceTempView(f"virtab_{n}")
    names = [v.name.removeprefix("virtab_") for v in spark.catalog.listTables() if v.name in ("virtab_region", "virtab_nation")]
    out = None
    for n in sorted(names):
        one = spark.table(f"virtab_{n}").agg(F.lit(n).alias("view"), F.count(F.lit(1)).alias("n"))
        out = one if out is None else out.unionAll(one)
    return out


@query("select p_partkey, length(p_name) + p_size as n from part")
def udf_plain(spark: SparkSession, sf: str) -> DataFrame:
    """The row-at-a-time function, kept as the slow baseline of udf_scalar."""
    plain = F.udf(lambda s, k: len(s) + k, "long")
    return table(spark, sf, "part").select("p_partkey", plain("p_name", "p_size").alias("n"))


@query("select p_partkey, length(p_name) as n from part")
def udf_arrow(spark: SparkSession, sf: str) -> DataFrame:
    @F.arrow_udf("long")
    def size(s: pa.Array) -> pa.Array:
        return pc.cast(pc.utf8_length(s), pa.int64())

    return table(spark, sf, "part").select("p_partkey", size("p_name").alias("n"))


@query("select event_type, count(*) as n from events group by all")
def udf_cogroup_free(spark: SparkSession, sf: str) -> DataFrame:
    """Per-batch counts in pandas, summed by the engine: a grouped function that never holds a group."""

    def partial(frames):
        for f in frames:
            c = f["event_type"].value_counts()
            yield pd.DataFrame({"event_type": c.index, "n": c.to_numpy()})

    return table(spark, sf, "events").select("event_type").mapInPandas(partial, "event_type string, n long").groupBy("event_type").agg(F.sum("n").alias("n"))


@query(f"with {t.LINES} select lang, round(avg(length(text)), 6) as truth, round(avg(m), 6) as naive from (select lang, doc_id, text, avg(length(text)) over (partition by doc_id) as m0 from lines) join (select doc_id as d, avg(length(text)) as m from lines group by 1) on d = doc_id group by lang")
def naive_bias_by_language(spark: SparkSession, sf: str) -> DataFrame:
    """Row mean by language beside the row-weighted mean of blob means."""
    rows = wl.lines(spark, sf).select("doc_id", "lang", F.length("text").cast("double").alias("v"))
    blob = rows.groupBy("doc_id", "lang").agg(F.avg("v").alias("m"), F.count(F.lit(1)).alias("k"), F.sum("v").alias("z"))
    return blob.groupBy("lang").agg(F.round(F.sum("z") / F.sum("k"), 6).alias("truth"), F.round(F.sum(F.col("m") * F.col("k")) / F.sum("k"), 6).alias("naive"))
