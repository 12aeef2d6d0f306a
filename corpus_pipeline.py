"""Corpus pipeline: five stages over documents, each written as Parquet and read again by the next.

Each stage takes (spark, docs, sf_dir) and works on all that its predecessor kept; all but the last return
the columns of documents. ``run`` returns the last stage's rows.

Defined results: documents without a letter are rejected by the first stage, so empty texts end there; of equal
texts the longest original, then the smallest id, stays; of each group of near copies (five-word shingles,
similarity 0.8 or more) the smallest id stays; contaminated documents go; an empty table gives no rows.
"""

from __future__ import annotations

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from virtab.llm import decontamination, exact_dedup, jaccard, language_id, sentencepieces
from virtab.llm.store import materialise, new_path, table

#: Language predictions below this are rejected, as are texts without a letter.
LEAST_SCORE = 0.05
BROADCAST_IDS = 1 << 20


def identify_language(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    model = language_id.fit(docs.filter(~language_id.held_out()))
    return language_id.accepted(docs, model, LEAST_SCORE)


def drop_exact_copies(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    return exact_dedup.keep_exact(docs)


def drop_near_copies(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    _, labels = jaccard.join_components(docs, width=5, num=80, den=100)
    gone = materialise(labels.filter("id <> label").select(F.col("id").alias("gone")), "near-gone")
    side = F.broadcast(gone) if gone.count() <= BROADCAST_IDS else gone
    return docs.join(side, docs.doc_id == gone.gone, "left_anti")


def drop_contaminated(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    return decontamination.drop_contaminated(docs, table(spark, sf_dir, "benchmark"))


def encode_pieces(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    return sentencepieces.piece_digests(docs)


STAGES = [
    ("language_id", identify_language),
    ("exact_dedup", drop_exact_copies),
    ("near_duplicates", drop_near_copies),
    ("decontamination", drop_contaminated),
    ("sentencepiece", encode_pieces),
]

#: The Viterbi, shingle and merge stages are beyond SQL; tests/llm compares run() with a brute-force version.
ORACLE_SQL = None


def run(spark: SparkSession, sf_dir: str) -> DataFrame:
    docs = table(spark, sf_dir, "documents")
    for name, stage in STAGES:
        path = new_path(spark, f"stage-{name}")
        stage(spark, docs, sf_dir).write.parquet(path)
        docs = spark.read.parquet(path)
    return docs
