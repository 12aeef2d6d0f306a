"""Exact deduplication by two Bloom passes, in DataFrame functions only.

Pass one counts how many rows set each bit of a blocked Bloom filter and keeps, as one bitmap
per block, the bits that two rows or more have set. Pass two tests each row against those
bitmaps: a row with a bit that only it has set cannot have a copy and goes straight through.
Only the others shuffle. A filter has at most ``max_bits`` bits (32 MiB by default) and serves an eighth as
many rows, so that about one row of twenty without a copy takes the exact path; more rows are cut by hash into
slices, stored by slice, and each slice has its turn with a filter of its own. Pass one moves two small
pairs (block, bit) a row, counted before they move.

Defined results: null text counts as empty; rows of equal text are one group even if their ids
are null or repeat (an id that repeats within a group is marked kept on each of its rows, while
``keep_exact`` returns one row); a null id sorts first; an empty table gives an empty result.
"""

from __future__ import annotations

from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

from .store import materialise, new_path

#: The white space that equality disregards, [\x20\x09-\x0D].
SPACE = " \t\n\x0b\x0c\r"
BLOCK_BITS = 32768


def squeezed(text: Column) -> Column:
    out = F.coalesce(text, F.lit(""))
    for c in SPACE:
        out = F.replace(out, F.lit(c), F.lit(""))
    return out


def filter_bits(rows: int, max_bits: int) -> int:
    bits = BLOCK_BITS
    while bits < 16 * rows and bits < max_bits:
        bits *= 2
    return bits


def _places(h: Column, blocks: int) -> tuple[Column, list[Column]]:
    """Block of a 64-bit hash, and its two bits there."""
    block = F.pmod(F.shiftrightunsigned(h, 30), F.lit(blocks)).cast("int")
    return block, [F.shiftrightunsigned(h, s).bitwiseAND(F.lit(BLOCK_BITS - 1)).cast("int") for s in (0, 15)]


def repeated_bits(hashes: DataFrame, h: str, blocks: int) -> DataFrame:
    """(block, bits): bitmap of the bits that two rows or more have set."""
    block, bits = _places(F.col(h), blocks)
    return (
        hashes.select(block.alias("block"), F.explode(F.array_distinct(F.array(*bits))).alias("bit"))
        .groupBy("block", "bit").agg(F.count(F.lit(1)).alias("n")).filter("n > 1")
        .groupBy("block").agg(F.bitmap_construct_agg(F.col("bit").cast("long")).alias("bits"))
    )


def flag_candidates(rows: DataFrame, h: str, bitmaps: DataFrame, blocks: int, flag: str) -> DataFrame:
    """Adds a boolean: may another row have this hash? One lookup in a broadcast of at most max_bits bits."""
    block, bits = _places(F.col(h), blocks)

    def lit_up(bit: Column) -> Column:
        byte = F.conv(F.hex(F.substring(F.col("__bits"), F.shiftright(bit, 3) + 1, F.lit(1))), 16, 10).cast("long")
        return F.getbit(byte, bit.bitwiseAND(F.lit(7))) == 1

    side = bitmaps.select(F.col("block").alias("__block"), F.col("bits").alias("__bits"))
    joined = rows.withColumn("__at", block).join(F.broadcast(side), F.col("__at") == F.col("__block"), "left")
    return joined.withColumn(flag, F.coalesce(lit_up(bits[0]) & lit_up(bits[1]), F.lit(False))).drop("__at", "__block", "__bits")


def flag_all(rows: DataFrame, count: int, max_bits: int, flag: str) -> DataFrame:
    """Both passes over rows with a 64-bit hash ``h``: adds the boolean, by one filter or slice by slice."""
    blocks = filter_bits(count, max_bits) // BLOCK_BITS
    slices = -(-count // (max_bits // 8)) or 1
    if slices == 1:
        return flag_candidates(rows, "h", materialise(repeated_bits(rows.select("h"), "h", blocks), "exact-bits"), blocks, flag)
    spark, at, out = rows.sparkSession, new_path(rows.sparkSession, "exact-slices"), new_path(rows.sparkSession, "exact-flagged")
    sliced = rows.withColumn("__slice", F.pmod(F.shiftrightunsigned("h", 44), F.lit(slices)).cast("int"))
    sliced.write.partitionBy("__slice").parquet(at)
    for s in range(slices):
        part = spark.read.schema(sliced.schema).parquet(at).filter(F.col("__slice") == s).drop("__slice")
        bitmaps = materialise(repeated_bits(part.select("h"), "h", blocks), "exact-bits")
        flagged = flag_candidates(part, "h", bitmaps, blocks, flag)
        flagged.write.mode("append").parquet(out)
    return spark.read.schema(flagged.schema).parquet(out)


def exact_groups(docs: DataFrame, id_col: str = "doc_id", text_col: str = "text", max_bits: int = 1 << 28) -> DataFrame:
    """One row per document: id, keep_id, group_size, kept, text_sha256."""
    thin = materialise(
        docs.select(F.col(id_col).alias("id"), F.char_length(F.coalesce(F.col(text_col), F.lit(""))).alias("len"),
                    F.unhex(F.sha2(squeezed(F.col(text_col)), 256)).alias("sha"))
        .withColumn("h", F.xxhash64("sha")), "exact-thin")
    flagged = flag_all(thin, thin.count(), max_bits, "maybe")
    again = flagged.filter("maybe")
    groups = materialise(
        again.groupBy("sha").agg(F.count(F.lit(1)).alias("group_size"), F.min(F.struct((-F.col("len")).alias("l"), F.col("id"))).alias("best"))
        .select(F.col("sha").alias("g"), "group_size", F.col("best.id").alias("keep_id")), "exact-groups")
    shared = again.join(groups, F.col("sha") == F.col("g")).select("id", "keep_id", "group_size", "sha")
    alone = flagged.filter("not maybe").select("id", F.col("id").alias("keep_id"), F.lit(1).cast("long").alias("group_size"), "sha")
    return shared.unionAll(alone).select(
        F.col("id").alias(id_col), "keep_id", "group_size", F.col("id").eqNullSafe(F.col("keep_id")).alias("kept"), F.lower(F.hex("sha")).alias("text_sha256"))


def keep_exact(docs: DataFrame, id_col: str = "doc_id", text_col: str = "text", max_bits: int = 1 << 28) -> DataFrame:
    """The rows that stay, with all their columns: those with no possible copy untouched, one of each group of the others."""
    names = docs.columns
    data = docs.select(F.struct(*[docs[c] for c in names]).alias("row"), F.unhex(F.sha2(squeezed(F.col(text_col)), 256)).alias("sha")).withColumn("h", F.xxhash64("sha"))
    flagged = flag_all(data, docs.count(), max_bits, "maybe")
    order = F.struct(-F.char_length(F.coalesce(F.col(f"row.{text_col}"), F.lit(""))), F.col(f"row.{id_col}"))
    best = flagged.filter("maybe").groupBy("sha").agg(F.min_by("row", order).alias("row"))
    return flagged.filter("not maybe").select("row").unionAll(best.select("row")).select("row.*")


def op2_exact_dedup(spark, sf_dir: str) -> DataFrame:
    return exact_groups(spark.read.parquet(f"{sf_dir}/documents.parquet"))


OP2_SQL = r"""
with t as (select doc_id, length(coalesce(text, '')) as len,
                  sha256(regexp_replace(coalesce(text, ''), '[\x20\x09-\x0D]', '', 'g')) as text_sha256 from documents),
g as (select text_sha256, count(*) as group_size, first(doc_id order by len desc, doc_id) as keep_id from t group by 1)
select t.doc_id, g.keep_id, g.group_size, t.doc_id = g.keep_id as kept, t.text_sha256 from t join g using (text_sha256)
"""
