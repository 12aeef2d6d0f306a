"""Rendezvous sharding: a record goes to the shard with the best hash of (key, shard).

Only the key and the set of weighted shards decide, so adding a shard takes rows only into that
shard, and removing one moves only its rows. All in DataFrame functions.

Law of the query: ``key``. Copies of a text stay together only if the caller shards by a digest
of the text (``key="text_sha"``); with doc_id as the key, its hash alone decides.

Defined results: null keys share one shard; null text has size 8 and checksum 0; rows that repeat
get distinct slots; extra columns of the input are not looked at; an empty table gives no rows.
Slots number each shard's rows from 0 without gaps: rows fall into hashed buckets of about
``bucket_rows``, each bucket is numbered on its own, and a running sum of bucket counts is added,
so no task ever holds a whole shard.
"""

from __future__ import annotations

import math
from collections.abc import Mapping

from pyspark.sql import Column, DataFrame, Window
from pyspark.sql import functions as F

from .store import materialise


def rendezvous(key: Column, shards: Mapping[int, float]) -> Column:
    """Shard of a key: least -ln(u) / weight, with u in (0, 1] a hash of key and shard."""
    if not shards or min(shards.values()) <= 0:
        raise ValueError("shards need positive weights")
    table = F.array(*[F.struct(F.lit(int(s)).alias("s"), F.lit(float(w)).alias("w")) for s, w in sorted(shards.items())])

    def cost(x: Column) -> Column:
        u = (F.shiftrightunsigned(F.xxhash64(key, x["s"]), 11) + F.lit(1)).cast("double") / F.lit(float(1 << 53))
        return F.struct((-F.log(u) / x["w"]).alias("cost"), x["s"].alias("s"))

    return F.array_min(F.transform(table, cost))["s"]


def slots(rows: DataFrame, shard: str, order: list[str], bucket_rows: int = 4096) -> DataFrame:
    """Adds slot: 0, 1, 2, ... within each shard. ``rows`` must be a stored table, as it is read twice."""
    shards = max(1, rows.select(shard).distinct().count())
    buckets = max(1, math.ceil(rows.count() / shards / bucket_rows))
    placed = rows.withColumn("__bucket", F.pmod(F.xxhash64(*order), F.lit(buckets)).cast("int"))
    counts = placed.groupBy(shard, "__bucket").agg(F.count(F.lit(1)).alias("__n"))
    before = Window.partitionBy(shard).orderBy("__bucket").rowsBetween(Window.unboundedPreceding, -1)
    starts = counts.select(F.col(shard).alias("__s"), F.col("__bucket").alias("__b"), F.coalesce(F.sum("__n").over(before), F.lit(0)).alias("__start"))
    within = F.row_number().over(Window.partitionBy(shard, "__bucket").orderBy(*order)) - 1
    numbered = placed.withColumn("__i", within)
    return (
        numbered.join(starts, (F.col(shard) == F.col("__s")) & (F.col("__bucket") == F.col("__b")))
        .withColumn("slot", (F.col("__start") + F.col("__i")).cast("long")).drop("__s", "__b", "__start", "__i", "__bucket"))


def shard_rows(docs: DataFrame, n_shards: int = 24, id_col: str = "doc_id", text_col: str = "text", weights: Mapping[int, float] | None = None, bucket_rows: int = 4096) -> DataFrame:
    """One row per document: id, size, text_crc32, law, shard, slot, grown_shard (with one shard more, of mean weight)."""
    now = dict(weights or {s: 1.0 for s in range(n_shards)})
    grown = now | {max(now) + 1: sum(now.values()) / len(now)}
    key, text = F.col(id_col), F.coalesce(F.col(text_col), F.lit(""))
    thin = docs.select(
        key.alias("doc_id"), (F.octet_length(text) + 8).cast("long").alias("size"), F.crc32(F.encode(text, "UTF-8")).alias("text_crc32"), F.lit("key").alias("law"),
        rendezvous(key, now).alias("shard"), rendezvous(key, grown).alias("grown_shard"))
    out = slots(materialise(thin, "shards"), "shard", ["doc_id", "text_crc32", "size"], bucket_rows)
    return out.select(F.col("doc_id").alias(id_col), "size", "text_crc32", "law", "shard", "slot", "grown_shard")


def op7_sharding(spark, sf_dir: str) -> DataFrame:
    return shard_rows(spark.read.parquet(f"{sf_dir}/documents.parquet"))
