"""The baselines: naive samplers, functions inside ordinary queries, and single-row selection."""

from __future__ import annotations

import pandas as pd
from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F
from pyspark.sql.types import DoubleType

from .approx.sampling import pick_rows
from .approx.selection import Selection, select_recall


def naive_blob_mean(rows: DataFrame, blob: list[str], value: Column) -> DataFrame:
    """Uniform over blobs, then the mean of each blob's mean: wrong wherever fan-out and value depend on each other."""
    return rows.withColumn("__v", value).groupBy(*blob).agg(F.avg("__v").alias("m")).agg(F.avg("m").alias("estimate"), F.count(F.lit(1)).alias("blobs"))


def naive_two_stage(rows: DataFrame, blob: list[str], row_key: list[str], value: Column, seed: int = 0) -> DataFrame:
    """A uniform blob, then one uniform row of it: the same expectation as naive_blob_mean."""
    picked = pick_rows(rows.withColumn("__v", value), blob, row_key, 1, seed)
    return picked.agg(F.avg("__v").alias("estimate"), F.count(F.lit(1)).alias("blobs"))


def row_sample(rows: DataFrame, keys: list[str], fraction: float, value: Column, seed: int = 0) -> DataFrame:
    """Uniform rows of a table that is already there: out of reach for virtual rows, so a bound on efficiency."""
    from .functions.hashing import unit

    some = rows.filter(unit(keys, seed) < fraction)
    return some.agg(F.avg(value).alias("estimate"), F.count(F.lit(1)).alias("rows"))


def single_row_selection(base: DataFrame, key: list[str], score: str, matches_of, recall: float, n: int, **options) -> Selection:
    """Selection on blobs as if each had one row."""
    return select_recall(base, key, score, matches_of, recall, n, clip=True, **options)


def generator_query(docs: DataFrame) -> DataFrame:
    """Line generation as a table function called in a query, once for every row of the table."""
    from pyspark.sql.functions import udtf

    @udtf(returnType="line_no int, line string")
    class Lines:
        def eval(self, text: str):
            for i, line in enumerate((text or "").split("\n"), 1):
                yield i, line

    return docs.lateralJoin(Lines(F.col("text").outer())).select("doc_id", "line_no", "line")


@F.pandas_udf(DoubleType())
def sentiment_udf(text: pd.Series) -> pd.Series:
    """The scalar-function baseline of the sentiment model."""
    p, q = text.str.count("ing"), text.str.count("tion")
    return ((p - q) / (p + q).clip(lower=1) + 1) / 2
