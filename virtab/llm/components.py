"""Connected components of a link table, by repeated neighbour minima and pointer jumps."""

from __future__ import annotations

from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from .store import materialise


def components(links: DataFrame, a: str = "a", b: str = "b", max_rounds: int = 60) -> DataFrame:
    """(id, label): each linked id with the smallest id that it reaches.

    Links and labels are stored tables, so that joins on a hot id have two plain shuffles and can be
    split; a round costs two such joins. The diameter is halved each round.
    """
    pairs = links.filter(F.col(a) != F.col(b))
    both = materialise(pairs.select(F.col(a).alias("u"), F.col(b).alias("v")).unionAll(pairs.select(F.col(b).alias("u"), F.col(a).alias("v"))).distinct(), "links")
    labels = materialise(both.groupBy("u").agg(F.least(F.col("u"), F.min("v")).alias("label")).withColumnRenamed("u", "id"), "labels")
    for _ in range(max_rounds):
        near = both.join(labels, both.u == labels.id).groupBy("v").agg(F.min("label").alias("near"))
        low = labels.join(near, labels.id == near.v).select("id", F.col("label").alias("old"), F.least("label", "near").alias("new"))
        low = materialise(low, "labels")
        jump = low.select(F.col("id").alias("at"), F.col("new").alias("further"))
        new = materialise(low.join(jump, low.new == jump["at"]).select("id", F.least("new", "further").alias("label"), (F.col("old") != F.least("new", "further")).alias("moved")), "labels")
        labels = new.select("id", "label")
        if new.filter("moved").isEmpty():
            return labels
    raise RuntimeError("components did not settle")
