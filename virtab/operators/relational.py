"""Scans, projections, joins, aggregates, windows and functions around virtual tables, each with a SQL twin."""

from __future__ import annotations

import pandas as pd
from pyspark.sql import DataFrame, SparkSession, Window
from pyspark.sql import functions as F

from ..session import shared_path, table
from .registry import query

D2 = "round({}, 2)"


# scans and sinks -----------------------------------------------------------
@query("select o_orderkey, o_totalprice from orders where o_orderstatus = 'F' and o_totalprice > 100000")
def scan_pushdown(spark: SparkSession, sf: str) -> DataFrame:
    kinds = "o_orderkey long, o_custkey long, o_orderstatus string, o_totalprice double, o_orderdate timestamp, o_orderpriority string"
    return spark.read.schema(kinds).parquet(f"{sf}/orders.parquet").filter("o_orderstatus = 'F' and o_totalprice > 100000").select("o_orderkey", "o_totalprice")


@query("select 'csv' as kind, count(*) as n, sum(n_nationkey)::bigint as total from nation union all select 'json', count(*), sum(event_id)::bigint from events union all select 'orc', count(*), sum(p_partkey)::bigint from part union all select 'text', count(*), sum(item_id)::bigint from benchmark")
def format_round_trips(spark: SparkSession, sf: str) -> DataFrame:
    at = shared_path(spark, "formats")
    nation, events, part, bench = (table(spark, sf, t) for t in ("nation", "events", "part", "benchmark"))
    nation.write.option("header", True).csv(f"{at}/csv")
    events.write.json(f"{at}/json")
    part.write.orc(f"{at}/orc")
    bench.select(F.col("item_id").cast("string").alias("value")).write.text(f"{at}/text")
    parts = [
        ("csv", spark.read.schema(nation.schema).option("header", True).csv(f"{at}/csv"), "n_nationkey"), ("json", spark.read.schema(events.schema).json(f"{at}/json"), "event_id"),
        ("orc", spark.read.orc(f"{at}/orc"), "p_partkey"), ("text", spark.read.text(f"{at}/text"), "cast(value as long)")]
    out = None
    for kind, df, c in parts:
        one = df.selectExpr(f"{c} as c").agg(F.lit(kind).alias("kind"), F.count(F.lit(1)).alias("n"), F.sum("c").cast("long").alias("total"))
        out = one if out is None else out.unionAll(one)
    return out


@query("select page_id, strlen(html)::bigint as bytes from pages")
def binary_blobs(spark: SparkSession, sf: str) -> DataFrame:
    """A folder of files as blobs, the path giving the id."""
    at = shared_path(spark, "blobs")
    table(spark, sf, "pages").select("page_id", F.col("html").alias("value")).write.partitionBy("page_id").text(at)
    files = spark.read.format("binaryFile").option("recursiveFileLookup", "true").option("pathGlobFilter", "part-*").load(at)
    return files.select(F.regexp_extract("path", r"page_id=(\d+)", 1).cast("long").alias("page_id"), (F.col("length") - 1).alias("bytes"))


@query("select l_returnflag, count(*) as n from lineitem group by all")
def partitioned_sink(spark: SparkSession, sf: str) -> DataFrame:
    at = shared_path(spark, "partitioned")
    table(spark, sf, "lineitem").select("l_returnflag", "l_orderkey").write.partitionBy("l_returnflag").parquet(at)
    return spark.read.parquet(at).groupBy("l_returnflag").agg(F.count(F.lit(1)).alias("n"))


@query("select id, id % 7 as m from (select unnest(range(max(l_orderkey) + 1)) as id from lineitem) where id not in (select l_orderkey from lineitem where l_orderkey is not null)")
def range_rows(spark: SparkSession, sf: str) -> DataFrame:
    """The ids of a range up to the greatest key that no line has."""
    keys = table(spark, sf, "lineitem").select(F.col("l_orderkey").alias("id"))
    top = keys.agg(F.max("id")).first()[0]
    return spark.range(0 if top is None else top + 1).join(keys, "id", "left_anti").select("id", (F.col("id") % 7).alias("m"))


@query("select o_orderkey as blob, v::double as v from orders join (values (1, 0.0), (2, 3.0), (2, 6.0)) t(rest, v) on o_orderkey % 3 = rest")
def literal_rows(spark: SparkSession, sf: str) -> DataFrame:
    """Literal rows beside stored blobs: some blobs have none of them, one or two."""
    rows = spark.createDataFrame([(1, 0.0), (2, 3.0), (2, 6.0)], "rest int, v double")
    blobs = table(spark, sf, "orders").select(F.col("o_orderkey").alias("blob"))
    return blobs.join(F.broadcast(rows), F.col("blob") % 3 == F.col("rest")).select("blob", "v")


# projections and predicates ------------------------------------------------
@query("select l_orderkey, l_linenumber, l_partkey, l_extendedprice * (1 - l_discount) as net, l_extendedprice * (1 - l_discount) * (1 + l_tax) as gross from lineitem")
def computed_columns(spark: SparkSession, sf: str) -> DataFrame:
    net = F.col("l_extendedprice") * (1 - F.col("l_discount"))
    return table(spark, sf, "lineitem").select("l_orderkey", "l_linenumber", "l_partkey", net.alias("net"), (net * (1 + F.col("l_tax"))).alias("gross"))


@query("select l_returnflag, sum(cast(l_extendedprice as decimal(18,2)))::decimal(28,2) as money, count(try_cast(l_linestatus as int)) as numbers from lineitem group by all")
def casts(spark: SparkSession, sf: str) -> DataFrame:
    return table(spark, sf, "lineitem").groupBy("l_returnflag").agg(F.sum(F.col("l_extendedprice").cast("decimal(18,2)")).cast("decimal(28,2)").alias("money"), F.count(F.col("l_linestatus").try_cast("int")).alias("numbers"))


@query("select o_orderkey, case when o_totalprice > 200000 then 'high' when o_totalprice > 100000 then 'mid' else 'low' end as band, coalesce(nullif(o_orderstatus, 'O'), 'open') as status from orders")
def conditionals(spark: SparkSession, sf: str) -> DataFrame:
    band = F.when(F.col("o_totalprice") > 200000, "high").when(F.col("o_totalprice") > 100000, "mid").otherwise("low")
    return table(spark, sf, "orders").select("o_orderkey", band.alias("band"), F.coalesce(F.nullif(F.col("o_orderstatus"), F.lit("O")), F.lit("open")).alias("status"))


@query("select l_orderkey, l_partkey, l_quantity from lineitem where (l_quantity between 10 and 20 and l_returnflag in ('A', 'R')) or not (l_discount < 0.09)")
def predicates(spark: SparkSession, sf: str) -> DataFrame:
    q = F.col("l_quantity").between(10, 20) & F.col("l_returnflag").isin("A", "R") | ~(F.col("l_discount") < 0.09)
    return table(spark, sf, "lineitem").filter(q).select("l_orderkey", "l_partkey", "l_quantity")


@query("select o_orderkey, x, y, not (x > 1 and y > 1) as r from (select o_orderkey, nullif(o_orderkey % 3, 1) as x, nullif(o_custkey % 3, 1) as y from orders)")
def null_logic(spark: SparkSession, sf: str) -> DataFrame:
    """Three-valued logic over orders: x and y are 0, 2 or null."""
    part = lambda c: F.nullif(F.col(c) % 3, F.lit(1))
    rows = table(spark, sf, "orders").select("o_orderkey", part("o_orderkey").alias("x"), part("o_custkey").alias("y"))
    return rows.select("o_orderkey", "x", "y", (~((F.col("x") > 1) & (F.col("y") > 1))).alias("r"))


@query("select p_partkey, p_name like 'blue%' as blue, p_name ilike '%HOT%' as hot, regexp_matches(p_name, '^(red|old) ') as old_red from part")
def patterns(spark: SparkSession, sf: str) -> DataFrame:
    n = F.col("p_name")
    return table(spark, sf, "part").select("p_partkey", n.like("blue%").alias("blue"), n.ilike("%HOT%").alias("hot"), n.rlike("^(red|old) ").alias("old_red"))


@query("select o_orderkey, l_orderkey is null as lone, o_orderkey is not distinct from l_orderkey as same from orders left join (select distinct l_orderkey from lineitem) on o_orderkey = l_orderkey")
def null_safe(spark: SparkSession, sf: str) -> DataFrame:
    k = table(spark, sf, "lineitem").select("l_orderkey").distinct()
    j = table(spark, sf, "orders").join(k, F.col("o_orderkey") == F.col("l_orderkey"), "left")
    return j.select("o_orderkey", F.col("l_orderkey").isNull().alias("lone"), F.col("o_orderkey").eqNullSafe(F.col("l_orderkey")).alias("same"))


SUBQUERIES = """
select c_custkey, c_acctbal from customer c
where exists (select 1 from orders o where o.o_custkey = c.c_custkey and o.o_totalprice > 150000)
  and c_nationkey in (select n_nationkey from nation where n_regionkey = 1)
  and c_acctbal > (select avg(c_acctbal) from customer)
"""


@query(SUBQUERIES)
def subqueries(spark: SparkSession, sf: str) -> DataFrame:
    o, n, c = (table(spark, sf, t) for t in ("orders", "nation", "customer"))
    rich = o.filter("o_totalprice > 150000").select(F.col("o_custkey").alias("c_custkey"))
    mean = c.agg(F.avg("c_acctbal"))
    here = n.filter("n_regionkey = 1").select(F.col("n_nationkey").alias("c_nationkey"))
    return c.join(rich, "c_custkey", "left_semi").join(here, "c_nationkey", "left_semi").filter(F.col("c_acctbal") > mean.scalar()).select("c_custkey", "c_acctbal")


# joins ---------------------------------------------------------------------
@query("select o_orderpriority, count(*) as n, round(sum(l_quantity), 2) as q from orders join lineitem on o_orderkey = l_orderkey group by all")
def join_merge(spark: SparkSession, sf: str) -> DataFrame:
    o, l = table(spark, sf, "orders"), table(spark, sf, "lineitem")
    return o.hint("merge").join(l, o.o_orderkey == l.l_orderkey).groupBy("o_orderpriority").agg(F.count(F.lit(1)).alias("n"), F.round(F.sum("l_quantity"), 2).alias("q"))


@query("select n_name, r_name from nation join region on n_regionkey = r_regionkey")
def join_broadcast(spark: SparkSession, sf: str) -> DataFrame:
    n, r = table(spark, sf, "nation"), table(spark, sf, "region")
    return n.join(F.broadcast(r), n.n_regionkey == r.r_regionkey).select("n_name", "r_name")


@query("select c_mktsegment, count(*) as n from customer join orders on c_custkey = o_custkey group by all")
def join_shuffled_hash(spark: SparkSession, sf: str) -> DataFrame:
    c, o = table(spark, sf, "customer"), table(spark, sf, "orders")
    return o.join(c.hint("shuffle_hash"), c.c_custkey == o.o_custkey).groupBy("c_mktsegment").agg(F.count(F.lit(1)).alias("n"))


@query("select 'left' as how, count(*) as n, count(l_orderkey) as r from orders left join lineitem on o_orderkey = l_orderkey union all select 'right', count(*), count(l_orderkey) from orders right join lineitem on o_orderkey = l_orderkey union all select 'full', count(*), count(l_orderkey) from orders full join lineitem on o_orderkey = l_orderkey")
def join_outer(spark: SparkSession, sf: str) -> DataFrame:
    o, l = table(spark, sf, "orders").select("o_orderkey"), table(spark, sf, "lineitem").select("l_orderkey")
    out = None
    for how in ("left", "right", "full"):
        one = o.join(l, o.o_orderkey == l.l_orderkey, how).agg(F.lit(how).alias("how"), F.count(F.lit(1)).alias("n"), F.count("l_orderkey").alias("r"))
        out = one if out is None else out.unionAll(one)
    return out


@query("select 'semi' as how, count(*) as n from orders where o_orderkey in (select l_orderkey from lineitem) union all select 'anti', count(*) from orders where o_orderkey not in (select l_orderkey from lineitem)")
def join_semi_anti(spark: SparkSession, sf: str) -> DataFrame:
    o, l = table(spark, sf, "orders"), table(spark, sf, "lineitem")
    one = lambda how: o.join(l, o.o_orderkey == l.l_orderkey, f"left_{how}").agg(F.lit(how).alias("how"), F.count(F.lit(1)).alias("n"))
    return one("semi").unionAll(one("anti"))


@query("select n_name, r_name from nation, region where n_regionkey < r_regionkey")
def join_theta(spark: SparkSession, sf: str) -> DataFrame:
    n, r = table(spark, sf, "nation"), table(spark, sf, "region")
    return n.join(F.broadcast(r), n.n_regionkey < r.r_regionkey).select("n_name", "r_name")


RANGE_SQL = """
with w as (select event_id as w_id, user_id, ts as lo, ts + interval 1 hour as hi from events where event_type = 'purchase')
select w.w_id, count(*) as n from w join events e on e.user_id = w.user_id and e.ts >= w.lo and e.ts < w.hi group by w.w_id
"""


@query(RANGE_SQL)
def join_range(spark: SparkSession, sf: str) -> DataFrame:
    """Points within intervals: intervals are filed under the hours they touch, and points meet them there."""
    e = table(spark, sf, "events")
    w = e.filter("event_type = 'purchase'").select(F.col("event_id").alias("w_id"), F.col("user_id").alias("w_user"), F.col("ts").alias("lo"), (F.col("ts") + F.expr("interval 1 hour")).alias("hi"))
    hour = lambda c: F.floor(F.unix_micros(c.cast("timestamp")) / F.lit(3_600_000_000))
    filed = w.withColumn("cell", F.explode(F.sequence(hour(F.col("lo")), hour(F.col("hi")))))
    at = e.select("user_id", "ts", hour(F.col("ts")).alias("e_cell"))
    hit = filed.join(at, (filed.cell == at.e_cell) & (filed.w_user == at.user_id) & (at.ts >= filed.lo) & (at.ts < filed.hi))
    return hit.groupBy("w_id").agg(F.count(F.lit(1)).alias("n"))


ASOF_SQL = """
select p.event_id, max_by(v.event_id, (v.ts, v.event_id)) as view_id from events p
left join events v on v.user_id = p.user_id and v.event_type = 'view' and (v.ts < p.ts or (v.ts = p.ts and v.event_id < p.event_id))
where p.event_type = 'purchase' group by p.event_id
"""


@query(ASOF_SQL)
def join_asof(spark: SparkSession, sf: str) -> DataFrame:
    """Each purchase with the user's last view before it: one shuffle by user, no join."""
    e = table(spark, sf, "events").filter("event_type in ('purchase', 'view')")
    w = Window.partitionBy("user_id").orderBy("ts", "event_id").rowsBetween(Window.unboundedPreceding, -1)
    seen = F.last(F.when(F.col("event_type") == "view", F.col("event_id")), ignorenulls=True).over(w)
    return e.withColumn("view_id", seen).filter("event_type = 'purchase'").select("event_id", "view_id")


@query("select doc_id, count(*) as lines, sum(length(line))::bigint as chars from (select doc_id, unnest(string_split(text, chr(10))) as line from documents) group by doc_id")
def lateral_lines(spark: SparkSession, sf: str) -> DataFrame:
    d = table(spark, sf, "documents").select("doc_id", F.explode(F.split("text", "\n")).alias("line"))
    return d.groupBy("doc_id").agg(F.count(F.lit(1)).alias("lines"), F.sum(F.length("line")).cast("long").alias("chars"))


@query("select d.source, count(*) as n from documents d join (select source, count(*) as c from documents group by 1) s on d.source = s.source group by 1")
def join_salted(spark: SparkSession, sf: str) -> DataFrame:
    """A join on a hot key: the large side gets a salt, the small one a copy for each."""
    salts = 8
    d = table(spark, sf, "documents").select("doc_id", "source").withColumn("salt", F.pmod(F.xxhash64("doc_id"), F.lit(salts)))
    s = d.groupBy(F.col("source").alias("s")).agg(F.count(F.lit(1)).alias("c")).withColumn("s_salt", F.explode(F.sequence(F.lit(0), F.lit(salts - 1))))
    return d.join(s, (d.source == s.s) & (d.salt == s.s_salt)).groupBy("source").agg(F.count(F.lit(1)).alias("n"))


# aggregates ----------------------------------------------------------------
@query("select l_returnflag, l_linestatus, count(*) as n, round(sum(l_quantity), 2) as total, round(avg(l_quantity), 6) as mean, min(l_shipdate) as first, max(l_shipdate) as last from lineitem group by all")
def agg_basic(spark: SparkSession, sf: str) -> DataFrame:
    return table(spark, sf, "lineitem").groupBy("l_returnflag", "l_linestatus").agg(
        F.count(F.lit(1)).alias("n"), F.round(F.sum("l_quantity"), 2).alias("total"), F.round(F.avg("l_quantity"), 6).alias("mean"), F.min("l_shipdate").alias("first"), F.max("l_shipdate").alias("last"))


@query("select event_type, count(distinct user_id) as users from events group by all")
def agg_distinct(spark: SparkSession, sf: str) -> DataFrame:
    return table(spark, sf, "events").groupBy("event_type").agg(F.countDistinct("user_id").alias("users"))


@query()
def agg_distinct_sketch(spark: SparkSession, sf: str) -> DataFrame:
    e = table(spark, sf, "events")
    return e.groupBy("event_type").agg(F.approx_count_distinct("user_id").alias("approx"), F.hll_sketch_estimate(F.hll_sketch_agg("user_id")).alias("sketch"))


@query("select l_returnflag, round(var_samp(l_quantity), 4) as v, round(covar_samp(l_quantity, l_extendedprice), 2) as c, round(corr(l_quantity, l_discount), 6) as r from lineitem group by all")
def agg_moments(spark: SparkSession, sf: str) -> DataFrame:
    return table(spark, sf, "lineitem").groupBy("l_returnflag").agg(
        F.round(F.var_samp("l_quantity"), 4).alias("v"), F.round(F.covar_samp("l_quantity", "l_extendedprice"), 2).alias("c"), F.round(F.corr("l_quantity", "l_discount"), 6).alias("r"))


@query("select l_returnflag, round(quantile_cont(l_extendedprice, 0.5), 4) as median, round(quantile_cont(l_extendedprice, 0.9), 4) as p90 from lineitem group by all")
def agg_quantiles(spark: SparkSession, sf: str) -> DataFrame:
    return table(spark, sf, "lineitem").groupBy("l_returnflag").agg(F.round(F.percentile("l_extendedprice", F.lit(0.5)), 4).alias("median"), F.round(F.percentile("l_extendedprice", F.lit(0.9)), 4).alias("p90"))


@query()
def agg_quantiles_sketch(spark: SparkSession, sf: str) -> DataFrame:
    return table(spark, sf, "lineitem").groupBy("l_returnflag").agg(F.percentile_approx("l_extendedprice", 0.5, 10000).alias("median"))


@query("select o_custkey, max_by(o_orderkey, (o_totalprice, o_orderkey)) as dearest, min_by(o_orderkey, (o_totalprice, o_orderkey)) as cheapest from orders group by all")
def agg_arg(spark: SparkSession, sf: str) -> DataFrame:
    at = F.struct("o_totalprice", "o_orderkey")
    return table(spark, sf, "orders").groupBy("o_custkey").agg(F.max_by("o_orderkey", at).alias("dearest"), F.min_by("o_orderkey", at).alias("cheapest"))


@query("select user_id, string_agg(event_type, ',' order by event_type) as types from (select distinct user_id, event_type from events) group by user_id")
def agg_collect(spark: SparkSession, sf: str) -> DataFrame:
    return table(spark, sf, "events").groupBy("user_id").agg(F.concat_ws(",", F.array_sort(F.collect_set("event_type"))).alias("types"))


@query("select l_returnflag, bool_and(l_quantity > 0) as all_positive, bool_or(l_quantity > 49) as any_large, count(*) filter (where l_discount = 0) as undiscounted from lineitem group by all")
def agg_boolean(spark: SparkSession, sf: str) -> DataFrame:
    return table(spark, sf, "lineitem").groupBy("l_returnflag").agg(F.bool_and(F.col("l_quantity") > 0).alias("all_positive"), F.bool_or(F.col("l_quantity") > 49).alias("any_large"), F.count_if(F.col("l_discount") == 0).alias("undiscounted"))


@query("select l_returnflag, l_linestatus, count(*) as n, grouping(l_returnflag)::int * 2 + grouping(l_linestatus)::int as level from lineitem group by rollup (l_returnflag, l_linestatus)")
def agg_rollup(spark: SparkSession, sf: str) -> DataFrame:
    return table(spark, sf, "lineitem").rollup("l_returnflag", "l_linestatus").agg(F.count(F.lit(1)).alias("n"), F.grouping_id().cast("int").alias("level"))


@query("select l_returnflag, l_linestatus, count(*) as n from lineitem group by cube (l_returnflag, l_linestatus)")
def agg_cube(spark: SparkSession, sf: str) -> DataFrame:
    return table(spark, sf, "lineitem").cube("l_returnflag", "l_linestatus").agg(F.count(F.lit(1)).alias("n"))


@query("select l_returnflag, l_linestatus, count(*) as n from lineitem group by grouping sets ((l_returnflag), (l_linestatus), ())")
def agg_grouping_sets(spark: SparkSession, sf: str) -> DataFrame:
    l = table(spark, sf, "lineitem")
    return l.groupingSets([["l_returnflag"], ["l_linestatus"], []], "l_returnflag", "l_linestatus").agg(F.count(F.lit(1)).alias("n"))


@query("select user_id, count(*) filter (where event_type = 'view') as views, count(*) filter (where event_type = 'purchase') as purchases from events group by user_id having count(*) > 50")
def agg_pivot(spark: SparkSession, sf: str) -> DataFrame:
    e = table(spark, sf, "events")
    wide = e.groupBy("user_id").pivot("event_type", ["view", "purchase"]).agg(F.count(F.lit(1)))
    many = e.groupBy("user_id").count().filter("count > 50").select("user_id")
    return wide.join(many, "user_id", "left_semi").select("user_id", F.coalesce("view", F.lit(0)).alias("views"), F.coalesce("purchase", F.lit(0)).alias("purchases"))


@query("select s_suppkey, 'nation' as name, s_nationkey::double as v from supplier union all select s_suppkey, 'balance', s_acctbal from supplier")
def unpivot(spark: SparkSession, sf: str) -> DataFrame:
    s = table(spark, sf, "supplier").select("s_suppkey", F.col("s_nationkey").cast("double").alias("nation"), F.col("s_acctbal").alias("balance"))
    return s.unpivot(["s_suppkey"], ["nation", "balance"], "name", "v")


# windows, order, sets --------------------------------------------------------
@query("select o_orderkey, row_number() over w as rn, rank() over w2 as rk, dense_rank() over w2 as dr, ntile(4) over w as nt, round(percent_rank() over w2, 6) as pr from orders window w as (partition by o_custkey order by o_totalprice, o_orderkey), w2 as (partition by o_custkey order by o_orderpriority)")
def window_ranks(spark: SparkSession, sf: str) -> DataFrame:
    w, w2 = Window.partitionBy("o_custkey").orderBy("o_totalprice", "o_orderkey"), Window.partitionBy("o_custkey").orderBy("o_orderpriority")
    big = lambda c: c.cast("long")
    return table(spark, sf, "orders").select("o_orderkey", big(F.row_number().over(w)).alias("rn"), big(F.rank().over(w2)).alias("rk"), big(F.dense_rank().over(w2)).alias("dr"), big(F.ntile(4).over(w)).alias("nt"), F.round(F.percent_rank().over(w2), 6).alias("pr"))


@query("select event_id, lag(event_id) over w as prev, lead(event_id, 2) over w as next2, first_value(event_id) over w as first, nth_value(event_id, 2) over (partition by user_id order by ts, event_id rows between unbounded preceding and unbounded following) as second from events window w as (partition by user_id order by ts, event_id)")
def window_offsets(spark: SparkSession, sf: str) -> DataFrame:
    w = Window.partitionBy("user_id").orderBy("ts", "event_id")
    whole = w.rowsBetween(Window.unboundedPreceding, Window.unboundedFollowing)
    return table(spark, sf, "events").select("event_id", F.lag("event_id").over(w).alias("prev"), F.lead("event_id", 2).over(w).alias("next2"), F.first("event_id").over(w).alias("first"), F.nth_value("event_id", 2).over(whole).alias("second"))


@query("select event_id, round(sum(value) over (partition by user_id order by ts, event_id rows unbounded preceding), 4) as running, round(avg(value) over (partition by user_id order by ts, event_id rows between 2 preceding and current row), 4) as moving, count(*) over (partition by user_id order by epoch_us(ts) range between 3600000000 preceding and current row) as last_hour from events")
def window_frames(spark: SparkSession, sf: str) -> DataFrame:
    w = Window.partitionBy("user_id").orderBy("ts", "event_id")
    hour = Window.partitionBy("user_id").orderBy(F.unix_micros(F.col("ts").cast("timestamp"))).rangeBetween(-3_600_000_000, 0)
    return table(spark, sf, "events").select("event_id", F.round(F.sum("value").over(w.rowsBetween(Window.unboundedPreceding, 0)), 4).alias("running"), F.round(F.avg("value").over(w.rowsBetween(-2, 0)), 4).alias("moving"), F.count(F.lit(1)).over(hour).alias("last_hour"))


@query("select o_orderkey, o_totalprice from orders order by o_totalprice desc, o_orderkey limit 20 offset 5")
def top_offset(spark: SparkSession, sf: str) -> DataFrame:
    return table(spark, sf, "orders").orderBy(F.desc("o_totalprice"), "o_orderkey").select("o_orderkey", "o_totalprice").offset(5).limit(20)


@query("select o_custkey, o_orderkey from (select *, row_number() over (partition by o_custkey order by o_totalprice desc, o_orderkey) as r from orders) where r <= 2")
def top_per_group(spark: SparkSession, sf: str) -> DataFrame:
    w = Window.partitionBy("o_custkey").orderBy(F.desc("o_totalprice"), "o_orderkey")
    return table(spark, sf, "orders").withColumn("r", F.row_number().over(w)).filter("r <= 2").select("o_custkey", "o_orderkey")


@query("select l_orderkey, l_partkey, l_shipdate from lineitem")
def sort_within(spark: SparkSession, sf: str) -> DataFrame:
    return table(spark, sf, "lineitem").select("l_orderkey", "l_partkey", "l_shipdate").repartitionByRange("l_orderkey").sortWithinPartitions(F.col("l_orderkey").asc_nulls_last())


SETS_SQL = """
select 'union all' as op, count(*) as n from (select c_custkey as k from customer union all select o_custkey from orders)
union all select 'union', count(*) from (select c_custkey as k from customer union select o_custkey from orders)
union all select 'intersect', count(*) from (select c_custkey as k from customer intersect select o_custkey from orders)
union all select 'except', count(*) from (select c_custkey as k from customer except select o_custkey from orders)
union all select 'except all', count(*) from (select o_custkey as k from orders except all select c_custkey from customer)
union all select 'intersect all', count(*) from (select o_custkey as k from orders intersect all select c_custkey from customer)
"""


@query(SETS_SQL)
def set_operations(spark: SparkSession, sf: str) -> DataFrame:
    c, o = table(spark, sf, "customer").selectExpr("c_custkey as k"), table(spark, sf, "orders").selectExpr("o_custkey as k")
    ops = {"union all": c.unionByName(o), "union": c.unionByName(o).distinct(), "intersect": c.intersect(o), "except": c.subtract(o), "except all": o.exceptAll(c), "intersect all": o.intersectAll(c)}
    out = None
    for name, df in ops.items():
        one = df.agg(F.lit(name).alias("op"), F.count(F.lit(1)).alias("n"))
        out = one if out is None else out.unionAll(one)
    return out


# functions ---------------------------------------------------------------------
@query("select p_partkey, upper(p_name) as up, length(trim(p_name)) as len, substr(p_name, 2, 3) as mid, split_part(p_name, ' ', 2) as second, regexp_replace(p_name, '[aeiou]', '*', 'g') as masked, regexp_extract(p_type, '^[A-Z]+') as head, concat_ws('-', p_brand, p_type) as tag, levenshtein(p_name, p_brand) as dist from part")
def string_functions(spark: SparkSession, sf: str) -> DataFrame:
    n = F.col("p_name")
    return table(spark, sf, "part").select(
        "p_partkey", F.upper(n).alias("up"), F.length(F.trim(n)).cast("long").alias("len"), F.substring(n, 2, 3).alias("mid"), F.split_part(n, F.lit(" "), F.lit(2)).alias("second"), F.regexp_replace(n, "[aeiou]", "*").alias("masked"),
        F.regexp_extract("p_type", "^[A-Z]+", 0).alias("head"), F.concat_ws("-", "p_brand", "p_type").alias("tag"), F.levenshtein("p_name", "p_brand").cast("long").alias("dist"))


@query("select o_orderkey, md5(o_orderkey::varchar) as m, sha256(o_orderkey::varchar) as s, ('0x' || substr(md5('7:' || o_orderkey), 1, 8))::bigint as h from orders")
def hash_functions(spark: SparkSession, sf: str) -> DataFrame:
    from ..functions.hashing import portable

    k = F.col("o_orderkey").cast("string")
    return table(spark, sf, "orders").select("o_orderkey", F.md5(k).alias("m"), F.sha2(k, 256).alias("s"), portable(["o_orderkey"], 7).alias("h"))


@query()
def hash_functions_native(spark: SparkSession, sf: str) -> DataFrame:
    return table(spark, sf, "orders").select("o_orderkey", F.xxhash64("o_orderkey").alias("x"), F.crc32(F.col("o_orderkey").cast("string")).alias("c"))


@query("select o_orderkey, date_trunc('month', o_orderdate)::timestamp as month, (o_orderdate + interval 30 day)::date as due, date_diff('day', date '1992-01-01', o_orderdate::date) as days, year(o_orderdate) as y, strftime(o_orderdate, '%Y-%m') as ym from orders")
def date_functions(spark: SparkSession, sf: str) -> DataFrame:
    d = F.col("o_orderdate")
    return table(spark, sf, "orders").select(
        "o_orderkey", F.date_trunc("month", d).alias("month"), F.date_add(F.to_date(d), 30).alias("due"), F.datediff(F.to_date(d), F.lit("1992-01-01").cast("date")).cast("long").alias("days"), F.year(d).cast("long").alias("y"), F.date_format(d, "yyyy-MM").alias("ym"))


@query("select l_orderkey, l_partkey, l_suppkey, round(abs(l_discount - 0.05), 4) as a, round(ln(l_quantity), 6) as l, round(exp(l_discount), 6) as e, round(pow(l_quantity, 2), 2) as p, round(sqrt(l_extendedprice), 6) as s, l_orderkey % 7 as m, greatest(l_tax, l_discount) as g, least(l_tax, l_discount) as t, least(greatest(floor((l_quantity - 0) / 10) + 1, 0), 6)::bigint as bucket from lineitem")
def math_functions(spark: SparkSession, sf: str) -> DataFrame:
    q, d, t = F.col("l_quantity"), F.col("l_discount"), F.col("l_tax")
    return table(spark, sf, "lineitem").select(
        "l_orderkey", "l_partkey", "l_suppkey", F.round(F.abs(d - 0.05), 4).alias("a"), F.round(F.ln(q), 6).alias("l"), F.round(F.exp(d), 6).alias("e"), F.round(F.pow(q, F.lit(2)), 2).alias("p"), F.round(F.sqrt("l_extendedprice"), 6).alias("s"),
        F.pmod(F.col("l_orderkey"), F.lit(7)).alias("m"), F.greatest(t, d).alias("g"), F.least(t, d).alias("t"), F.width_bucket(q, F.lit(0.0), F.lit(50.0), F.lit(5)).alias("bucket"))


@query("select vec_id, round(list_sum(list_transform(embedding, lambda x: x::double * x::double)), 4) as norm, len(list_filter(embedding, lambda x: x > 0)) as positive, round(embedding[1]::double + embedding[2]::double, 6) as head, len(embedding) as n from embeddings")
def array_functions(spark: SparkSession, sf: str) -> DataFrame:
    e = F.col("embedding")
    return table(spark, sf, "embeddings").select(
        "vec_id", F.round(F.aggregate(F.transform(e, lambda x: x.cast("double") * x.cast("double")), F.lit(0.0), lambda a, x: a + x), 4).alias("norm"), F.size(F.filter(e, lambda x: x > 0)).cast("long").alias("positive"),
        F.round(e[0].cast("double") + e[1].cast("double"), 6).alias("head"), F.size(e).cast("long").alias("n"))


@query("select event_type, count(*) as n from events group by 1")
def map_functions(spark: SparkSession, sf: str) -> DataFrame:
    e = table(spark, sf, "events").select(F.map_from_arrays(F.array("event_type"), F.array(F.lit(1))).alias("m"))
    up = e.select(F.transform_values("m", lambda k, v: v * 1).alias("m")).select(F.explode(F.map_keys("m")).alias("event_type"))
    return up.groupBy("event_type").agg(F.count(F.lit(1)).alias("n"))


@query("select event_id, (props->>'$.k')::int as k, json_extract_string(props, '$.k') as raw from events")
def json_functions(spark: SparkSession, sf: str) -> DataFrame:
    e = table(spark, sf, "events")
    return e.select("event_id", F.from_json("props", "k int")["k"].alias("k"), F.get_json_object("props", "$.k").alias("raw"))


@query()
def json_variant(spark: SparkSession, sf: str) -> DataFrame:
    return table(spark, sf, "events").select("event_id", F.variant_get(F.parse_json("props"), "$.k", "int").alias("k"))


@query("select page_id, regexp_extract(url, '^[a-z]+://([^/?#]+)', 1) as host, length(regexp_replace(html, '<[^>]*>', '', 'g')) as chars from pages")
def url_and_markup(spark: SparkSession, sf: str) -> DataFrame:
    return table(spark, sf, "pages").select("page_id", F.parse_url(F.col("url"), F.lit("HOST")).alias("host"), F.length(F.regexp_replace("html", "<[^>]*>", "")).cast("long").alias("chars"))


KNN_SQL = """
with q as (select vec_id as query, embedding as e from embeddings where vec_id % 50 = 0),
d as (select query, vec_id as neighbour, list_sum(list_transform(list_zip(embedding, e), lambda p: (p[1]::double - p[2]::double) * (p[1]::double - p[2]::double))) as dist from embeddings, q where vec_id <> query),
r as (select *, row_number() over (partition by query order by dist, neighbour) as rank from d)
select query, neighbour, rank, round(dist, 6) as distance from r where rank <= 5
"""


@query(KNN_SQL)
def vector_nearest(spark: SparkSession, sf: str) -> DataFrame:
    """The five nearest of every vector whose id is divisible by 50, against all vectors."""
    from ..proxy.index import nearest

    v = table(spark, sf, "embeddings")
    found = nearest(v.filter("vec_id % 50 = 0"), v, "vec_id", "embedding", 5)
    return found.select("query", "neighbour", F.col("rank").cast("long").alias("rank"), F.round("distance", 6).alias("distance"))


# samples ---------------------------------------------------------------------
@query("select count(*) as n, sum(o_orderkey)::bigint as keys from orders where ('0x' || substr(md5('7:' || o_orderkey), 1, 8))::bigint / 4294967296.0 < 0.1")
def sample_threshold(spark: SparkSession, sf: str) -> DataFrame:
    from ..functions.hashing import unit

    return table(spark, sf, "orders").filter(unit(["o_orderkey"], 7) < 0.1).agg(F.count(F.lit(1)).alias("n"), F.sum("o_orderkey").alias("keys"))


@query("select o_orderkey from orders order by ('0x' || substr(md5('7:' || o_orderkey), 1, 8))::bigint, o_orderkey limit 100")
def sample_exact_n(spark: SparkSession, sf: str) -> DataFrame:
    from ..approx.sampling import sample_blobs

    return sample_blobs(table(spark, sf, "orders"), ["o_orderkey"], 100, 7).select("o_orderkey")


@query("select o_orderpriority, o_orderkey from (select *, row_number() over (partition by o_orderpriority order by ('0x' || substr(md5('7:' || o_orderkey), 1, 8))::bigint, o_orderkey) as r from orders) where r <= 10")
def sample_stratified(spark: SparkSession, sf: str) -> DataFrame:
    from ..approx.sampling import reservoir

    return reservoir(table(spark, sf, "orders"), ["o_orderkey"], 10, ["o_orderpriority"], 7).select("o_orderpriority", "o_orderkey")


POISSON_SQL = """
with p as (select 500.0 / count(*) as m from orders), c as (select k, (select sum(exp(-m) * pow(m, j) / factorial(j::int)) from range(0, 30) t(j) where j <= k) as below from range(0, 30) v(k), p),
u as (select o_orderkey, ('0x' || substr(md5('7:' || o_orderkey), 1, 8))::bigint / 4294967296.0 as u from orders)
select o_orderkey, count(*)::int as copies from u join c on u >= below group by o_orderkey
"""


@query(POISSON_SQL)
def sample_poisson(spark: SparkSession, sf: str) -> DataFrame:
    from ..approx.sampling import sample_blobs

    return sample_blobs(table(spark, sf, "orders").select("o_orderkey"), ["o_orderkey"], 500, 7, "poisson")


@query()
def sample_with_replacement(spark: SparkSession, sf: str) -> DataFrame:
    from ..approx.sampling import sample_blobs

    return sample_blobs(table(spark, sf, "orders").select("o_orderkey"), ["o_orderkey"], 500, 7, "with_replacement")


@query("with t as (select sum(o_totalprice) as s from orders) select o_orderkey, round(least(1.0, 200 * o_totalprice / s), 8) as pi from orders, t where ('0x' || substr(md5('7:' || o_orderkey), 1, 8))::bigint / 4294967296.0 < least(1.0, 200 * o_totalprice / s)")
def sample_proportional(spark: SparkSession, sf: str) -> DataFrame:
    from ..approx.sampling import proportional

    return proportional(table(spark, sf, "orders"), ["o_orderkey"], F.col("o_totalprice"), 200, 7).select("o_orderkey", F.round("pi", 8).alias("pi"))


# time ------------------------------------------------------------------------
@query("select time_bucket(interval 1 hour, ts) as start, event_type, count(*) as n from events group by all")
def window_tumbling(spark: SparkSession, sf: str) -> DataFrame:
    e = table(spark, sf, "events").groupBy(F.window("ts", "1 hour"), "event_type").agg(F.count(F.lit(1)).alias("n"))
    return e.select(F.col("window.start").alias("start"), "event_type", "n")


@query("select start, count(*) as n from (select unnest([time_bucket(interval 1 hour, ts), time_bucket(interval 1 hour, ts) - interval 1 hour]) as start from events) group by start")
def window_sliding(spark: SparkSession, sf: str) -> DataFrame:
    return table(spark, sf, "events").groupBy(F.window("ts", "2 hours", "1 hour")).agg(F.count(F.lit(1)).alias("n")).select(F.col("window.start").alias("start"), "n")


SESSION_SQL = """
with g as (select user_id, ts, case when ts - lag(ts) over w < interval 30 minute then 0 else 1 end as fresh from events window w as (partition by user_id order by ts)),
s as (select user_id, ts, sum(fresh) over (partition by user_id order by ts rows unbounded preceding) as k from g)
select user_id, min(ts) as start, count(*) as n from s group by user_id, k
"""


@query(SESSION_SQL)
def window_session(spark: SparkSession, sf: str) -> DataFrame:
    e = table(spark, sf, "events").groupBy("user_id", F.session_window("ts", "30 minutes")).agg(F.count(F.lit(1)).alias("n"))
    return e.select("user_id", F.col("session_window.start").alias("start"), "n")


# functions of the user ---------------------------------------------------------
@query("select p_partkey, length(p_name) as n from part")
def udf_scalar(spark: SparkSession, sf: str) -> DataFrame:
    @F.pandas_udf("long")
    def size(s: pd.Series) -> pd.Series:
        return s.str.len()

    return table(spark, sf, "part").select("p_partkey", size("p_name").alias("n"))


@query("select l_returnflag, round(avg(l_quantity), 6) as m from lineitem group by all")
def udf_grouped(spark: SparkSession, sf: str) -> DataFrame:
    """A user's aggregate in two steps: partial sums in Arrow batches, then a plain sum, so that no group is gathered whole."""
    def partial(frames):
        for f in frames:
            g = f.groupby("l_returnflag")["l_quantity"].agg(["sum", "count"]).reset_index()
            yield pd.DataFrame({"l_returnflag": g["l_returnflag"], "s": g["sum"].astype(float), "n": g["count"]})

    parts = table(spark, sf, "lineitem").select("l_returnflag", "l_quantity").mapInPandas(partial, "l_returnflag string, s double, n long")
    return parts.groupBy("l_returnflag").agg(F.round(F.sum("s") / F.sum("n"), 6).alias("m"))


@query("select doc_id, length(text) as n from documents")
def batch_arrow(spark: SparkSession, sf: str) -> DataFrame:
    import pyarrow as pa
    import pyarrow.compute as pc

    def work(batches):
        for b in batches:
            yield pa.RecordBatch.from_arrays([b.column(0), pc.cast(pc.utf8_length(b.column(1)), pa.int64())], names=["doc_id", "n"])

    return table(spark, sf, "documents").select("doc_id", "text").mapInArrow(work, "doc_id long, n long")
