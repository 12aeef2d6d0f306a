"""The experiment data sets, re-expressed on the given tables, and their models.

Answers are replayed from the tables; costs are calls times price. Every column is plain SQL, so that the same
rows come from any engine.
"""

from __future__ import annotations

from decimal import Decimal

from pyspark.sql import DataFrame, SparkSession, Window
from pyspark.sql import functions as F

from ..exec.ledger import TEXT_CALL, VISION_CALL
from ..mappers.models import ReplayModel, SqlModel
from ..model.schema import Price, Schema
from ..session import table

VISION, TEXT = Price(VISION_CALL), Price(TEXT_CALL)


def count_of(text: str, part: str) -> str:
    return f"(length({text}) - length(replace({text}, '{part}', ''))) / {len(part)}"


def score_sql(text: str) -> str:
    """Sentiment in [0, 1]: p counts "ing", q counts "tion"; ((p - q) / max(1, p + q) + 1) / 2."""
    p, q = count_of(text, "ing"), count_of(text, "tion")
    return f"(({p} - {q}) / greatest(1.0, {p} + {q}) + 1) / 2"


def frames(spark: SparkSession, sf: str) -> DataFrame:
    return table(spark, sf, "orders").selectExpr("o_orderkey as blob_id", "o_orderdate as ts", "o_custkey % 2 as camera", "o_totalprice as total")


def scene(spark: SparkSession, sf: str) -> DataFrame:
    return table(spark, sf, "orders").selectExpr("o_orderkey as blob_id", "o_orderpriority as weather", "o_orderstatus as light")


def objects(spark: SparkSession, sf: str, names: bool = False) -> DataFrame:
    """Objects of a frame: numbered within it, with kind, box and confidence; ``names`` adds the part's name and brand."""
    order = Window.partitionBy("l_orderkey").orderBy("l_linenumber", "l_partkey", "l_suppkey", "l_shipdate")
    lines = table(spark, sf, "lineitem").select("l_orderkey", "l_linenumber", "l_partkey", "l_suppkey", "l_shipdate", "l_quantity", "l_extendedprice", "l_tax", "l_discount").withColumn("object_id", F.row_number().over(order))
    part = table(spark, sf, "part").select("p_partkey", "p_type", *(["p_name", "p_brand"] if names else []))
    seen = table(spark, sf, "orders").select("o_orderkey")
    joined = lines.join(part, lines.l_partkey == part.p_partkey).join(seen, lines.l_orderkey == seen.o_orderkey, "left_semi")
    return joined.selectExpr("l_orderkey as blob_id", "object_id", "p_type as kind", "l_quantity as x", "l_extendedprice as y", "l_tax as w", "l_discount as h", "1 - l_discount as conf", *(["p_name", "p_brand"] if names else []))


def colours(spark: SparkSession, sf: str) -> DataFrame:
    return objects(spark, sf, True).filter("kind <> 'PROMO'").selectExpr("blob_id", "object_id", "split(p_name, ' ')[0] as colour")


def makers(spark: SparkSession, sf: str) -> DataFrame:
    return objects(spark, sf, True).filter("kind <> 'PROMO'").selectExpr("blob_id", "object_id", "p_brand as brand")


def street(spark: SparkSession, sf: str) -> Schema:
    s = Schema()
    s.base("frames", frames(spark, sf), ["blob_id"], ["ts", "camera", "total"])
    s.virtual("scene", "blob_id long, weather string, light string", ["blob_id"])
    s.virtual("objects", "blob_id long, object_id int, kind string, x double, y double, w double, h double, conf double", ["blob_id", "object_id"])
    s.virtual("colours", "blob_id long, object_id int, colour string", ["blob_id", "object_id"])
    s.virtual("makers", "blob_id long, object_id int, brand string", ["blob_id", "object_id"])
    s.mapping("scene", ["frames.blob_id"], ["scene.weather", "scene.light"], "one", model=ReplayModel(scene(spark, sf), ("blob_id",)), price=VISION, batch=32)
    s.mapping("detect", ["frames.blob_id"], [f"objects.{c}" for c in ("object_id", "kind", "x", "y", "w", "h", "conf")], "many", model=ReplayModel(objects(spark, sf), ("blob_id",)), price=VISION, batch=32, max_fanout=64, value_bounds={"x": 50.0})
    box = [f"objects.{c}" for c in ("blob_id", "object_id", "x", "y", "w", "h")]
    s.mapping("colour", box, ["colours.colour"], "optional", model=ReplayModel(colours(spark, sf), ("blob_id", "object_id")), price=VISION, batch=32)
    s.mapping("maker", box, ["makers.brand"], "optional", model=ReplayModel(makers(spark, sf), ("blob_id", "object_id")), price=VISION, batch=32)
    return s.validate()


def lines(spark: SparkSession, sf: str) -> DataFrame:
    return table(spark, sf, "documents").selectExpr("doc_id", "lang", "n_chars", "posexplode(split(text, '\\n')) as (pos, text)").selectExpr("doc_id", "cast(pos + 1 as int) as line_no", "text", "lang", "n_chars")


def scored_lines(spark: SparkSession, sf: str) -> DataFrame:
    return lines(spark, sf).selectExpr("*", f"{score_sql('text')} as score", "contains(text, 'un') as has_un")


def papers(spark: SparkSession, sf: str) -> Schema:
    s = Schema()
    s.base("docs", table(spark, sf, "documents"), ["doc_id"], ["lang", "source", "n_chars"])
    s.virtual("lines", "doc_id long, line_no int, text string", ["doc_id", "line_no"])
    s.virtual("line_sentiment", "doc_id long, line_no int, score double", ["doc_id", "line_no"])
    s.virtual("mentions", "doc_id long, line_no int, has_un boolean", ["doc_id", "line_no"])
    s.mapping("layout", ["docs.doc_id", "docs.text"], ["lines.line_no", "lines.text"], "many", model=SqlModel(("cast(pos + 1 as int) as line_no", "item as text"), explode="split(text, '\\n')"), price=VISION, batch=16)
    at = ["lines.doc_id", "lines.line_no", "lines.text"]
    s.mapping("sentiment", at, ["line_sentiment.score"], "one", model=SqlModel((f"{score_sql('text')} as score",)), price=TEXT, batch=64, value_bounds={"score": 1.0})
    s.mapping("mention", at, ["mentions.has_un"], "one", model=SqlModel(("contains(text, 'un') as has_un",)), price=TEXT, batch=64)
    return s.validate()


def blocks(spark: SparkSession, sf: str) -> DataFrame:
    pieces = table(spark, sf, "pages").selectExpr("page_id", "url", "posexplode(split(html, '<p>')) as (block_no, raw)").filter("block_no > 0")
    return pieces.selectExpr("page_id", "url", "cast(block_no as int) as block_no", "trim(regexp_replace(raw, '<[^>]*>', '')) as text").selectExpr("*", f"{score_sql('text')} as score")


def block_entities(spark: SparkSession, sf: str) -> DataFrame:
    found = blocks(spark, sf).selectExpr("page_id", "block_no", "posexplode(regexp_extract_all(text, '[A-Z][a-z]+', 0)) as (pos, entity)")
    return found.selectExpr("page_id", "block_no", "cast(pos + 1 as int) as entity_no", "entity")


def filings(spark: SparkSession, sf: str) -> Schema:
    s = Schema()
    s.base("pages", table(spark, sf, "pages"), ["page_id"], ["url"])
    s.virtual("blocks", "page_id long, block_no int, text string", ["page_id", "block_no"])
    s.virtual("block_sentiment", "page_id long, block_no int, score double", ["page_id", "block_no"])
    s.virtual("block_entities", "page_id long, block_no int, entity_no int, entity string", ["page_id", "block_no", "entity_no"])
    s.mapping("layout_ocr", ["pages.page_id", "pages.html"], ["blocks.block_no", "blocks.text"], "many", price=VISION, batch=16,
              model=SqlModel(("cast(pos as int) as block_no", "trim(regexp_replace(item, '<[^>]*>', '')) as text"), explode="split(html, '<p>')", where="block_no > 0"))
    at = ["blocks.page_id", "blocks.block_no", "blocks.text"]
    s.mapping("block_sentiment", at, ["block_sentiment.score"], "one", model=SqlModel((f"{score_sql('text')} as score",)), price=TEXT, batch=64)
    s.mapping("block_entities", at, ["block_entities.entity_no", "block_entities.entity"], "many", model=SqlModel(("cast(pos + 1 as int) as entity_no", "item as entity"), explode="regexp_extract_all(text, '[A-Z][a-z]+', 0)"), price=TEXT, batch=64)
    return s.validate()


def scans(spark: SparkSession, sf: str) -> Schema:
    """As filings, but layout finds places and a second model reads them: a chain of three levels."""
    s = Schema()
    s.base("pages", table(spark, sf, "pages"), ["page_id"], ["url"])
    s.virtual("layout", "page_id long, block_no int, start int, length int", ["page_id", "block_no"])
    s.virtual("ocr", "page_id long, block_no int, text string", ["page_id", "block_no"])
    s.virtual("ocr_sentiment", "page_id long, block_no int, score double", ["page_id", "block_no"])
    before = "coalesce(sum(length(item) + 3) over (partition by page_id order by pos rows between unbounded preceding and 1 preceding), 0)"  # within one page
    s.mapping("layout", ["pages.page_id", "pages.html"], ["layout.block_no", "layout.start", "layout.length"], "many", price=VISION, batch=16,
              model=SqlModel(("cast(pos as int) as block_no", f"cast({before} as int) as start", "length(item) as length"), explode="split(html, '<p>')", where="block_no > 0"))
    s.mapping("ocr", ["pages.page_id", "pages.html", "layout.page_id", "layout.block_no", "layout.start", "layout.length"], ["ocr.text"], "one", model=SqlModel(("trim(regexp_replace(substring(html, start + 1, length), '<[^>]*>', '')) as text",)), price=VISION, batch=16)
    s.mapping("ocr_sentiment", ["ocr.page_id", "ocr.block_no", "ocr.text"], ["ocr_sentiment.score"], "one", model=SqlModel((f"{score_sql('text')} as score",)), price=TEXT, batch=64)
    return s.validate()


def posts(spark: SparkSession, sf: str) -> Schema:
    s = Schema()
    s.base("turns", table(spark, sf, "conversations"), ["conv_id", "turn"], ["role"])
    key = ["turns.conv_id", "turns.turn"]
    for name, columns, expr in (
        ("topic", "topic int", "cast(pmod(length(text), 5) as int) as topic"),
        ("hate", "hate boolean", "conv(substring(md5(text), 1, 8), 16, 10) % 100 < 8 as hate"),
        ("post_sentiment", "score double", f"{score_sql('text')} as score")):
        s.virtual(name, f"conv_id long, turn long, {columns}", ["conv_id", "turn"])
        s.mapping(name, [*key, "turns.text"], [f"{name}.{columns.split()[0]}"], "one", model=SqlModel((expr,)), price=TEXT, batch=64)
    s.virtual("entities", "conv_id long, turn long, entity_no int, entity string", ["conv_id", "turn", "entity_no"])
    s.mapping("entities", [*key, "turns.text"], ["entities.entity_no", "entities.entity"], "many", model=SqlModel(("cast(pos + 1 as int) as entity_no", "item as entity"), explode="regexp_extract_all(text, '[A-Z][a-z]+', 0)"), price=TEXT, batch=64)
    return s.validate()


INSULTS = "idiot|moron|worthless|stupid|scum|trash|pathetic|clown|disgusting"


def archive(spark: SparkSession, sf: str) -> Schema:
    """The labelled documents; the proxy is a lexicon."""
    docs, labels = table(spark, sf, "documents"), table(spark, sf, "labels")
    s = Schema()
    s.base("docs", docs.join(labels.select("doc_id"), "doc_id", "left_semi").withColumn("proxy", F.col("text").rlike(INSULTS).cast("double")), ["doc_id"], ["lang", "proxy"])
    s.virtual("flags", "doc_id long, toxic int, quality int", ["doc_id"])
    s.mapping("judge", ["docs.doc_id"], ["flags.toxic", "flags.quality"], "one", model=ReplayModel(labels, ("doc_id",)), price=TEXT)
    return s.validate()


def gallery(spark: SparkSession, sf: str) -> Schema:
    vecs = table(spark, sf, "embeddings")
    s = Schema()
    s.base("images", vecs.select("vec_id", "embedding"), ["vec_id"])
    s.virtual("traits", "vec_id long, trait double", ["vec_id"])
    s.virtual("classes", "vec_id long, label int", ["vec_id"])
    s.mapping("trait", ["images.vec_id", "images.embedding"], ["traits.trait"], "one", model=SqlModel(("cast(embedding[0] as double) + cast(embedding[1] as double) as trait",)), price=VISION)
    s.mapping("class", ["images.vec_id"], ["classes.label"], "one", model=ReplayModel(vecs.select("vec_id", "label"), ("vec_id",)), price=VISION)
    return s.validate()


ALL = {"street": street, "papers": papers, "filings": filings, "scans": scans, "posts": posts, "archive": archive, "gallery": gallery}

#: Published arithmetic that the cost model must give again.
MONTH_OF_VIDEO = Decimal(30) * 86400 * 365 / 12 * VISION_CALL
