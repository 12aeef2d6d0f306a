"""Experiments of the exact and approximate strategies, each with what it costs, and further schema kinds."""

from __future__ import annotations

from decimal import Decimal

import pyarrow as pa
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from ..approx import estimators, sampling
from ..approx.aggregate import approx_agg, approx_groups, group_estimates, linear
from ..approx.intervals import student
from ..approx.select_query import Selected, select_query
from ..exec.exact import Query, explain_cost
from ..exec.ledger import TEXT_CALL
from ..exec.materialize import Generator, count_calls
from ..mappers.models import ReplayModel
from ..memo.store import Memo
from ..model.schema import Schema
from ..plans.predicate import Atom, conj
from ..proxy import index
from ..session import shared_path, stored, table
from ..sql.session import VirtualSession
from ..workloads import analogues as wl
from . import twins as t
from .registry import query
from .virtual import LIGHT_BLUE, PILOT, SEED, VISION, _line_stats, cost_rows, judged_selection

TEXT = float(TEXT_CALL)


# text that pays only for what it needs ------------------------------------------------
@query(f"with {t.OBJECTS}, r as (select o_orderkey as b from orders where o_totalprice > 300000) select 'detect' as model, (select count(*) from r) as calls union all select 'colour', (select count(*) from objects where blob_id in (from r)) union all select 'scene', 0")
def sql_calls_filtered(spark: SparkSession, sf: str) -> DataFrame:
    """Calls by model of a text whose stored predicate comes through a join: only frames that pass it are looked at."""
    s = VirtualSession(spark, wl.street(spark, sf))
    s.sql("select colour, count(*) as n from colours c join frames f on c.blob_id = f.blob_id where f.total > 300000 group by colour")
    return spark.createDataFrame([(m, s.ledger.calls(m)) for m in ("detect", "colour", "scene")], "model string, calls long")


@query(f"with {t.OBJECTS}, {t.SCENE}, r as (select blob_id as b from scene where light = 'F') select 'scene' as model, (select count(*) from scene) as calls union all select 'detect', (select count(*) from r) union all select 'colour', (select count(*) from objects where blob_id in (from r) and x < 10)")
def sql_calls_joined(spark: SparkSession, sf: str) -> DataFrame:
    """A predicate on one virtual table spares the models of the others: light first, then boxes, colour last."""
    s = VirtualSession(spark, wl.street(spark, sf))
    s.sql("select c.colour, count(*) as n from colours c join objects o using (blob_id, object_id) join scene s on s.blob_id = c.blob_id where s.light = 'F' and o.x < 10 and c.colour = 'blue' group by c.colour")
    return spark.createDataFrame([(m, s.ledger.calls(m)) for m in ("scene", "detect", "colour")], "model string, calls long")


LIMIT_CALLS_SQL = f"""
with {t.OBJECTS}, {t.COLOURS}, n as (select count(*) as m from orders), u as (select o_orderkey as b, {t.unit('o_orderkey', 0)} / 4294967296.0 as u from orders),
r as (select size, b from u, n, (values (64), (256), (1024), (4096), (16384), (65536), (262144)) v(size) where u < size::double / m or size >= m),
f as (select size, count(distinct b) as blobs, count(o.blob_id) as objs, count(o.blob_id) filter (where split_part(p_name, ' ', 1) = 'blue' and kind <> 'PROMO') as found from r left join objects o on o.blob_id = b group by size)
select (blobs + objs)::bigint as calls from f where size = (select min(size) from f, n where found >= 10 or size >= m)
"""


@query(LIMIT_CALLS_SQL)
def sql_calls_limit(spark: SparkSession, sf: str) -> DataFrame:
    """Calls of a text with a limit and no order: rounds of blobs until the rows are there, remembered between rounds."""
    s = VirtualSession(spark, wl.street(spark, sf))
    s.sql("select blob_id, object_id from colours where colour = 'blue' limit 10").count()
    return spark.createDataFrame([(s.ledger.calls(),)], "calls long")


# adaptive order, the printed conjunctions -------------------------------------------------
STREET_SQL = f"""
with {t.OBJECTS}, {t.COLOURS}, {t.SCENE}, pilot as (select o_orderkey as b from orders order by {t.unit('o_orderkey', SEED)}, o_orderkey limit {PILOT}),
n as (select (select count(*) from orders) as frames, (select count(*) from objects) as objs, (select count(*) from scene where light = 'F') as lit,
  (select count(*) from objects where blob_id in (select blob_id from scene where light = 'F')) as lit_objs, (select count(distinct blob_id) from colours where colour = 'blue') as blue_frames,
  (select count(*) from scene where light = 'F' or blob_id in (from pilot)) as tried, (select count(*) from objects where blob_id in (select blob_id from scene where light = 'F' union select b from pilot)) as tried_objs),
c as (select 'adaptive' as how, frames + tried + tried_objs as calls from n union all select 'light first', frames + lit + lit_objs from n union all select 'blue first', frames + objs + blue_frames from n union all select 'exhaustive', 2 * frames + objs from n)
select how, calls::bigint as calls, round(calls * {VISION}, 5)::double as dollars from c
"""


@query(STREET_SQL)
def cost_adaptive_street(spark: SparkSession, sf: str) -> DataFrame:
    q = Query(wl.street(spark, sf), ("colours.blob_id", "colours.object_id"), LIGHT_BLUE)
    return cost_rows(spark, q, {"light first": [1, 0], "blue first": [0, 1]})


EARLY_SQL = f"""
with {t.LINES}, pilot as (select doc_id from documents order by {t.unit('doc_id', SEED)}, doc_id limit {PILOT}), d as (select count(*) as docs from documents),
c as (select 'adaptive' as how, count(*) filter (where line_no <= 3 or doc_id in (from pilot)) as n from lines union all select 'early first', count(*) filter (where line_no <= 3) from lines
  union all select 'positive first', count(*) from lines union all select 'exhaustive', count(*) from lines)
select how, (n + docs)::bigint as calls, round(n * {TEXT} + docs * {VISION}, 5)::double as dollars from c, d
"""


@query(EARLY_SQL)
def cost_adaptive_papers(spark: SparkSession, sf: str) -> DataFrame:
    """Positive and among the first lines: the line number comes with the layout, so that clause goes first at no further cost."""
    q = Query(wl.papers(spark, sf), ("lines.doc_id", "lines.line_no"), conj(Atom("line_sentiment.score", ">", 0.5), Atom("lines.line_no", "<=", 3)))
    return cost_rows(spark, q, {"early first": [1, 0], "positive first": [0, 1]}, groups=F.col("lang"))


FILINGS_SQL = f"""
with {t.BLOCKS}, {t.ENTITIES}, pilot as (select page_id from pages order by {t.unit('page_id', SEED)}, page_id limit {PILOT}),
e as (select distinct page_id, block_no from block_entities where entity = 'The'),
c as (select b.page_id in (from pilot) as bought, score > 0.5 as pos, e.page_id is not null as named from blocks b left join e on b.page_id = e.page_id and b.block_no = e.block_no),
k as (select 'adaptive' as how, sum(case when bought then 2 else 1 + named::int end) as n from c union all select 'entity first', sum(1 + named::int) from c union all select 'positive first', sum(1 + pos::int) from c union all select 'exhaustive', 2 * count(*) from c), d as (select count(*) as pages from pages)
select how, (n + pages)::bigint as calls, round(n * {TEXT} + pages * {VISION}, 5)::double as dollars from k, d
"""


@query(FILINGS_SQL)
def cost_adaptive_filings(spark: SparkSession, sf: str) -> DataFrame:
    """Positive blocks that hold an entity: both models cost alike, and few entities are the one, so that clause goes first."""
    q = Query(wl.filings(spark, sf), ("blocks.page_id", "blocks.block_no"), conj(Atom("block_sentiment.score", ">", 0.5), Atom("block_entities.entity", "=", "The")))
    return cost_rows(spark, q, {"entity first": [0, 1], "positive first": [1, 0]}, groups=F.regexp_extract("url", "/(en|de|fr|es)/", 1))


POSTS_SQL = f"""
with p as (select conv_id, turn from conversations order by {t.unit("conv_id || '|' || turn", SEED)}, conv_id, turn limit {PILOT}),
c as (select c.role, p.turn is not null as bought, {t.score('text')} > 0.5 as pos, list_contains(regexp_extract_all(text, '[A-Z][a-z]+'), 'The') as named from conversations c left join p on c.conv_id = p.conv_id and c.turn = p.turn),
seen as (select role, sum(named::int) as e, sum(pos::int) as p, count(*) as n from c where bought group by role), w as (select (sum(e) + 0.5) / (sum(n) + 1) as e, (sum(p) + 0.5) / (sum(n) + 1) as p from seen),
r as (select c.*, coalesce((s.e + w.e) / (s.n + 1), w.e) <= coalesce((s.p + w.p) / (s.n + 1), w.p) as first from c left join seen s on c.role is not distinct from s.role, w),
k as (select 'adaptive' as how, sum(case when bought then 2 when first then 1 + named::int else 1 + pos::int end) as n from r
  union all select 'entity first', sum(1 + named::int) from r union all select 'positive first', sum(1 + pos::int) from r union all select 'exhaustive', 2 * count(*) from r)
select how, n::bigint as calls, round(n * {TEXT}, 5)::double as dollars from k
"""


@query(POSTS_SQL)
def cost_adaptive_posts(spark: SparkSession, sf: str) -> DataFrame:
    """Positive turns that name an entity: both models run on turns, so the chance is that of a turn."""
    q = Query(wl.posts(spark, sf), ("turns.conv_id", "turns.turn"), conj(Atom("post_sentiment.score", ">", 0.5), Atom("entities.entity", "=", "The")))
    return cost_rows(spark, q, {"entity first": [0, 1], "positive first": [1, 0]}, groups=F.col("role"))


# selection, by data set ----------------------------------------------------------------------
def _selection(spark: SparkSession, q: Query, key: list[str], truth: DataFrame, columns: list[str], **options) -> DataFrame:
    got = select_query(q, recall=0.75, seed=SEED, correction="ratio", **options)
    full = float(count_calls(q.schema, columns).dollars())
    return judged_selection(spark, got, truth, key, full, q.base().rows.count())


@query()
def select_street(spark: SparkSession, sf: str) -> DataFrame:
    """Blue objects. Nothing stored tells how many a frame holds but its total, so much of the table comes back."""
    q = Query(wl.street(spark, sf), ("colours.blob_id", "colours.object_id"), Atom("colours.colour", "=", "blue"))
    truth = wl.colours(spark, sf).groupBy("blob_id").agg(F.count_if(F.col("colour") == "blue").alias("matches"))
    return _selection(spark, q, ["blob_id"], truth, ["colours.colour"], size=F.col("total"), draws=1000)


@query()
def select_posts(spark: SparkSession, sf: str) -> DataFrame:
    """Entities of hateful turns, steered by the length of the turn."""
    s = wl.posts(spark, sf)
    q = Query(s, ("entities.conv_id", "entities.turn", "entities.entity_no"), Atom("hate.hate", "=", True))
    have = Generator(s).materialize(["entities.entity", "hate.hate"])
    truth = have["entities"].join(have["hate"].filter("hate"), ["conv_id", "turn"]).groupBy("conv_id", "turn").agg(F.count(F.lit(1)).alias("matches"))
    return _selection(spark, q, ["conv_id", "turn"], truth, ["entities.entity", "hate.hate"], groups=F.col("role"), size=F.length("text"))


@query()
def select_filings(spark: SparkSession, sf: str) -> DataFrame:
    """Positive blocks, steered by the language in the url and the size of the page."""
    q = Query(wl.filings(spark, sf), ("blocks.page_id", "blocks.block_no"), Atom("block_sentiment.score", ">", 0.5))
    truth = wl.blocks(spark, sf).groupBy("page_id").agg(F.count_if(F.col("score") > 0.5).alias("matches"))
    return _selection(spark, q, ["page_id"], truth, ["blocks.text", "block_sentiment.score"], groups=F.regexp_extract("url", "/(en|de|fr|es)/", 1), size=F.length("html"))


@query()
def select_gallery(spark: SparkSession, sf: str) -> DataFrame:
    """The tenth of the images of highest trait, steered by an index whose representatives are paid for."""
    s = wl.gallery(spark, sf)
    g = Generator(s, Memo(spark, shared_path(spark, "gallery-memo")))
    images = s.bases["images"].rows
    reps = index.build_index(images, "vec_id", "embedding", 100, SEED)
    chosen = images.join(F.broadcast(spark.createDataFrame([(int(i),) for i in reps["vec_id"]], "vec_id long")), "vec_id", "left_semi")
    known = g.materialize(["traits.trait"], chosen)["traits"].toPandas().set_index("vec_id")
    scored = index.propagate(images, "vec_id", "embedding", reps, known.loc[reps["vec_id"], "trait"].to_numpy(), name="trait_guess")
    low = float(known["trait"].min())
    scored = scored.select("vec_id", F.exp((F.col("trait_guess") - F.lit(low)) * F.lit(12.0)).alias("score"))
    edge = 0.2266  # the upper tenth of the sum of two coordinates of a unit vector of 64
    q = Query(s, ("images.vec_id", "traits.trait"), Atom("traits.trait", ">", edge))
    truth = table(spark, sf, "embeddings").select("vec_id", (F.col("embedding")[0].cast("double") + F.col("embedding")[1].cast("double") > edge).cast("long").alias("matches"))
    return _selection(spark, q, ["vec_id"], truth, ["traits.trait"], scored=scored, generator=g)


SQL_RECALL = "select doc_id, line_no from line_sentiment where score > 0.5 RECALL 75 CONFIDENCE 95"


@query("select true as met, true as only_matches, true as cheaper")
def sql_recall(spark: SparkSession, sf: str) -> DataFrame:
    """A recall target in text: enough of the matching rows, no other rows, for less than everything costs."""
    s = VirtualSession(spark, wl.papers(spark, sf))
    s.proxy("docs", groups=F.col("lang"), size=F.col("n_chars"))
    got = s.sql(SQL_RECALL, seed=SEED)
    truth = wl.scored_lines(spark, sf).filter("score > 0.5").select("doc_id", "line_no")
    other = got.join(truth, ["doc_id", "line_no"], "left_anti").isEmpty()
    return spark.createDataFrame([(got.count() >= 0.75 * truth.count(), other, s.ledger.dollars() < count_calls(s.schema, ["lines.text", "line_sentiment.score"]).dollars())], "met boolean, only_matches boolean, cheaper boolean")


# groups, combinations, levels -------------------------------------------------------------------
GROUPS_SQL = f"""
with {t.LINES}, {t.sample('documents', 'doc_id', 400, SEED)}, m as (select count(*)::double as m, least(400, count(*))::double as n from documents),
b as (select doc_id, lang, sum(score) as z, count(*)::double as w from lines where doc_id in (select b from picked) group by 1, 2),
g as (select lang, count(*) as blobs_seen, sum(z) as z, sum(w) as w, sum(z*z) as zz, sum(w*w) as ww, sum(z*w) as zw from b group by lang),
v as (select *, z / w as r, (zz - z*z/n) / (n-1) as vz, (ww - w*w/n) / (n-1) as vw, (zw - z*w/n) / (n-1) as c from g, m)
select lang, round(r, 6) as estimate, round(r - {student(0.95, 399)!r} * sqrt(greatest(0, vz - 2*r*c + r*r*vw) / n * (1 - n / m)) / (w / n), 5) as low, blobs_seen, blobs_seen < 30 as small from v
"""


@query(GROUPS_SQL)
def strat_groupby_intervals(spark: SparkSession, sf: str) -> DataFrame:
    """Mean line score by language with its lower limit; groups that few blobs hold are flagged."""
    docs, blobs, stats = _line_stats(spark, sf, value=F.col("score"), by=["lang"])
    got = group_estimates(stats, ["lang"], "avg", docs.count(), blobs.count())
    return got.select("lang", F.round("estimate", 6).alias("estimate"), F.round("low", 5).alias("low"), "blobs_seen", "small")


@query()
def groups_error_target(spark: SparkSession, sf: str) -> DataFrame:
    """Mean line score by language, grown until every group that is not small is within ten percent."""
    g = Generator(wl.papers(spark, sf))
    got, n = approx_groups(g.schema, "line_sentiment", "avg", "score", ["lang"], error=0.1, generator=g, seed=SEED)
    return got.withColumn("blobs", F.lit(n)).withColumn("dollars", F.lit(float(g.ledger.dollars())))


@query(f"with {t.LINES}, {t.sample('documents', 'doc_id', 400, SEED)}, {t.stats('lines', 'doc_id', 'score')} select case when k = 0 then -1 else floor(log2(k)) end::bigint as k, count(*) as n_k, round(avg(case when k > 0 then z / k else 0 end), 6) as mean from stats group by 1")
def strata_log_bins(spark: SparkSession, sf: str) -> DataFrame:
    """Strata of fan-outs within one power of two, where single fan-outs hold too few blobs."""
    _, _, stats = _line_stats(spark, sf, value=F.col("score"))
    return estimators.strata(stats, "log2").select("k", "n_k", F.round("mean", 6).alias("mean"))


LINEAR_SQL = f"with {t.OBJECTS}, m as (select count(*) as m from orders), {t.sample('orders', 'o_orderkey', 400, SEED)}, z as (select sum(2 * x - (conf > 0.95)::int + case when x < 10 then 0.5 * y else 0 end) as z from objects where blob_id in (select b from picked)) select round(z * m / least(400, m), 2)::double as total from z, m"


@query(LINEAR_SQL)
def strat_linear(spark: SparkSession, sf: str) -> DataFrame:
    """A linear combination of sums and counts: twice the x, less the sure objects, plus half the y of those on the left."""
    value = linear([(2.0, F.col("x"), None), (-1.0, None, F.col("conf") > 0.95), (0.5, F.col("y"), F.col("x") < 10)])
    a = approx_agg(wl.street(spark, sf), "objects", "sum", value, pilot=400, seed=SEED)
    return spark.createDataFrame([(round(a.estimate, 2),)], "total double")


@query()
def interval_combined(spark: SparkSession, sf: str) -> DataFrame:
    """The total of x with the deviation alone, and with what blobs of unseen strata may add, by declared bounds."""
    out = []
    for name, parts in (("variance", ("variance",)), ("bias and variance", ("bias", "variance"))):
        a = approx_agg(wl.street(spark, sf), "objects", "sum", "x", pilot=2000, seed=SEED, parts=parts)
        out.append((name, a.estimate, a.low, a.high, ",".join(a.flags)))
    return spark.createDataFrame(out, "parts string, estimate double, low double, high double, flags string")


LEVELS_SQL = f"""
with {t.BLOCKS}, {t.ENTITIES}, p as (select page_id, block_no, count(*) over (partition by page_id) as k, row_number() over (partition by page_id order by {t.unit("page_id || '|' || block_no", SEED)}, block_no) as i from blocks),
e as (select e.page_id, p.k, count(*) over (partition by e.page_id) as j, row_number() over (partition by e.page_id order by {t.unit("e.page_id || '|' || e.block_no || '|' || entity_no", SEED)}, entity_no) as i from block_entities e join p on e.page_id = p.page_id and e.block_no = p.block_no and p.i = 1)
select page_id, (k * j)::double as weight from e where i = 1
"""


@query(LEVELS_SQL)
def sample_levels(spark: SparkSession, sf: str) -> DataFrame:
    """One block a page and one entity a block, weighted by both fan-outs."""
    s = table(spark, sf, "pages").select("page_id")
    blocks = stored(wl.blocks(spark, sf).select("page_id", "block_no"), "blocks")
    ents = wl.block_entities(spark, sf)
    return sampling.pick_levels(s, ["page_id"], [(blocks, ["page_id", "block_no"]), (ents, ["page_id", "block_no", "entity_no"])], SEED).select("page_id", F.col("weight").cast("double").alias("weight"))


# schemas of several bases and of metadata tables ------------------------------------------------
def meeting(spark: SparkSession, sf: str) -> Schema:
    """Two bases of one meeting, a screen and a camera, joined by time: frames of even and of odd cameras."""
    s = Schema()
    frames, objects = wl.frames(spark, sf), wl.objects(spark, sf)
    for name, camera in (("screen", 0), ("room", 1)):
        mine = frames.filter(F.col("camera") == camera).select(F.col("blob_id").alias(f"{name}_id"), F.to_date("ts").alias("day"), "total")
        s.base(f"{name}s", mine, [f"{name}_id"], ["day", "total"])
        s.virtual(f"{name}_objects", f"{name}_id long, object_id int, x double", [f"{name}_id", "object_id"])
        answers = objects.select(F.col("blob_id").alias(f"{name}_id"), "object_id", "x")
        s.mapping(f"detect_{name}", [f"{name}s.{name}_id"], [f"{name}_objects.object_id", f"{name}_objects.x"], "many", model=ReplayModel(answers, (f"{name}_id",)), price=wl.VISION, batch=32)
    return s.validate()


MEETING_SQL = f"""
with {t.OBJECTS}, f as (select o_orderkey as b, o_orderdate::date as day, o_totalprice as total, o_custkey % 2 as camera from orders),
s as (select day, count(*) as n from f join objects on b = blob_id where camera = 0 and total > 400000 group by day), r as (select day, count(*) as n from f join objects on b = blob_id where camera = 1 and total > 400000 and x < 10 group by day),
c as (select (select count(*) from f where camera = 0 and total > 400000) as screen_calls, (select count(*) from f where camera = 1 and total > 400000) as room_calls)
select count(*) as days, coalesce(sum(s.n * r.n), 0)::bigint as pairs, any_value(screen_calls)::bigint as screen_calls, any_value(room_calls)::bigint as room_calls from s join r using (day), c
"""


@query(MEETING_SQL)
def two_bases(spark: SparkSession, sf: str) -> DataFrame:
    """Objects on the screen and in the room on the same day, from two bases; each base's filter spares its own model."""
    s = VirtualSession(spark, meeting(spark, sf))
    text = """
    with s as (select day, count(*) as n from screen_objects o join screens b on o.screen_id = b.screen_id where b.total > 400000 group by day),
    r as (select day, count(*) as n from room_objects o join rooms b on o.room_id = b.room_id where b.total > 400000 and o.x < 10 group by day)
    select count(*) as days, coalesce(sum(s.n * r.n), 0) as pairs from s join r using (day)"""
    one = s.sql(text).first()
    return spark.createDataFrame([(one.days, one.pairs, s.ledger.calls("detect_screen"), s.ledger.calls("detect_room"))], "days long, pairs long, screen_calls long, room_calls long")


META_SQL = f"with {t.LINES}, q as (select quality, count(*) as n, round(avg(l.score), 6) as mean from lines l join labels using (doc_id) where toxic = 0 group by quality), c as (select count(*) as layouts from documents where doc_id in (select doc_id from labels where toxic = 0)) select quality, n, mean, layouts from q, c"


@query(META_SQL)
def meta_join(spark: SparkSession, sf: str) -> DataFrame:
    """A metadata table of the user joined with virtual rows: only documents that its filter keeps are laid out."""
    schema = wl.papers(spark, sf)
    schema.meta("labels", table(spark, sf, "labels"), ["doc_id"])
    s = VirtualSession(spark, schema)
    rows = s.sql("select quality, count(*) as n, round(avg(score), 6) as mean from line_sentiment l join labels t on l.doc_id = t.doc_id where t.toxic = 0 group by quality")
    return rows.withColumn("layouts", F.lit(s.ledger.calls("layout")))


# costs beside the models ------------------------------------------------------------------------
@query("select true as below_one_percent")
def service_share(spark: SparkSession, sf: str) -> DataFrame:
    """Machines against models for running everything: at a dollar an hour the service is below one percent of the bill."""
    g = Generator(wl.street(spark, sf))
    g.materialize(["colours.colour", "scene.light"])
    return spark.createDataFrame([(g.ledger.service_dollars(Decimal(1)) < g.ledger.dollars() / 100,)], "below_one_percent boolean")


@query(f"with {t.OBJECTS} select 'detect' as model, 0 as missing, 0.0 as dollars union all select 'colour', (select count(*) from objects), round((select count(*) from objects) * {VISION}, 5)::double")
def cost_report(spark: SparkSession, sf: str) -> DataFrame:
    """Without running a model: what the memo lacks for a query after the objects were generated once."""
    s = wl.street(spark, sf)
    g = Generator(s, Memo(spark, shared_path(spark, "report-memo")))
    g.materialize(["objects.x"])
    rows = explain_cost(Query(s, ("colours.blob_id", "colours.object_id"), Atom("colours.colour", "=", "blue")), g)
    return spark.createDataFrame([(m, n, round(float(d), 5)) for m, n, d in rows], "model string, missing long, dollars double")


@query("select p_partkey, unnest(string_split(p_name, ' ')) as word from part")
def udtf_arrow(spark: SparkSession, sf: str) -> DataFrame:
    """A table function over Arrow batches."""
    from pyspark.sql.functions import arrow_udtf

    @arrow_udtf(returnType="p_partkey long, word string")
    class Words:
        def eval(self, rows: pa.RecordBatch):
            pairs = [(k, w) for k, n in zip(rows.column("p_partkey").to_pylist(), rows.column("p_name").to_pylist()) for w in n.split(" ")]
            yield pa.table({"p_partkey": pa.array([p[0] for p in pairs], pa.int64()), "word": pa.array([p[1] for p in pairs], pa.string())})

    return Words(table(spark, sf, "part").select("p_partkey", "p_name").asTable())


@query("select o_orderpriority, count(*) as n, sum(l_quantity) as quantity from orders join lineitem on o_orderkey = l_orderkey group by all")
def bucketed_join(spark: SparkSession, sf: str) -> DataFrame:
    """Both sides stored in buckets of the key: the join needs no exchange."""
    import uuid

    mark = uuid.uuid4().hex[:8]
    names = {n: f"virtab_{n}_{mark}" for n in ("orders", "lineitem")}
    try:
        for n, key in (("orders", "o_orderkey"), ("lineitem", "l_orderkey")):
            table(spark, sf, n).write.bucketBy(8, key).sortBy(key).saveAsTable(names[n])
        joined = spark.table(names["orders"]).join(spark.table(names["lineitem"]), F.col("o_orderkey") == F.col("l_orderkey"))
        return stored(joined.groupBy("o_orderpriority").agg(F.count(F.lit(1)).alias("n"), F.sum("l_quantity").alias("quantity")), "bucketed")
    finally:
        for n in names.values():
            spark.sql(f"drop table if exists {n}")


__all__ = ["Selected"]
