"""Embedding indexes: representatives by farthest-first, and scores spread from them to every vector."""

from __future__ import annotations

from collections.abc import Iterator

import numpy as np
import pandas as pd
import pyarrow as pa
from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

from ..functions.hashing import portable


def farthest_first(vectors: np.ndarray, n: int, first: int = 0) -> list[int]:
    """Each next one is the vector farthest from those chosen."""
    chosen = [first]
    near = ((vectors - vectors[first]) ** 2).sum(axis=1)
    while len(chosen) < min(n, len(vectors)):
        i = int(near.argmax())
        chosen.append(i)
        near = np.minimum(near, ((vectors - vectors[i]) ** 2).sum(axis=1))
    return chosen


def build_index(vectors: DataFrame, key: str, column: str, n: int, seed: int = 0, sample: int = 100_000, spread: float = 0.5) -> pd.DataFrame:
    """n representatives (key, vector): a part by farthest-first over a hash sample of at most ``sample`` vectors, the rest at random."""
    some = vectors.withColumn("__h", portable([key], seed)).orderBy("__h", key).limit(sample).select(key, column).toPandas()
    m = np.array(some[column].tolist(), np.float32)
    far = farthest_first(m, max(1, int(n * spread)))
    left = [i for i in range(len(some)) if i not in set(far)]
    return some.iloc[far + left[: n - len(far)]].reset_index(drop=True)


def propagate(vectors: DataFrame, key: str, column: str, reps: pd.DataFrame, values: np.ndarray, k: int = 5, vote: bool = False, name: str = "score") -> DataFrame:
    """Adds a score: mean of the values of the k nearest representatives by inverse distance, or their majority. Representatives are broadcast; their number is the index's."""
    table = np.array(reps[column].tolist(), np.float32)
    shared = vectors.sparkSession.sparkContext.broadcast((table, np.asarray(values, float)))

    @F.pandas_udf("double")
    def spread(batches: Iterator[pd.Series]) -> Iterator[pd.Series]:
        t, v = shared.value
        norm = (t**2).sum(axis=1)
        for b in batches:
            x = np.array(b.tolist(), np.float32).reshape(len(b), -1)
            d = np.sqrt(np.maximum(0, (x**2).sum(axis=1)[:, None] + norm[None] - 2 * x @ t.T))
            at = np.argpartition(d, min(k, len(t)) - 1, axis=1)[:, : min(k, len(t))]
            w = 1 / (np.take_along_axis(d, at, axis=1) + 1e-6)
            s = (w * v[at]).sum(axis=1) / w.sum(axis=1)
            yield pd.Series((s >= 0.5).astype(float) if vote else s)

    return vectors.withColumn(name, spread(F.col(column)))


def dot(a: Column, b: Column) -> Column:
    return F.aggregate(F.zip_with(a, b, lambda x, y: x.cast("double") * y.cast("double")), F.lit(0.0), lambda s, x: s + x)


def squared_distance(a: Column, b: Column) -> Column:
    return F.aggregate(F.zip_with(a, b, lambda x, y: (x.cast("double") - y.cast("double")) * (x.cast("double") - y.cast("double"))), F.lit(0.0), lambda s, x: s + x)


def nearest(queries: DataFrame, vectors: DataFrame, key: str, column: str, k: int, most_queries: int = 20_000) -> DataFrame:
    """(query, neighbour, rank, distance) of the queries against all vectors: exact, ties by neighbour.

    Queries are broadcast in blocks of about ``most_queries``, dealt by the hash of the key. A task goes over its vectors with matrix products and
    keeps its k best for a query, so that what moves is k rows a query and task.
    """
    from pyspark.sql import Window

    spark = vectors.sparkSession
    blocks = max(1, -(-queries.count() // most_queries))
    kind = vectors.schema[key].dataType.simpleString()
    rows = vectors.select(F.col(key).cast("long").alias("id"), F.col(column).cast("array<double>").alias("v")).filter("id is not null and v is not null")
    out = None
    for i in range(blocks):
        part = queries if blocks == 1 else queries.filter(F.pmod(F.xxhash64(key), F.lit(blocks)) == i)
        some = part.select(F.col(key).cast("long").alias("id"), F.col(column).cast("array<double>").alias("v")).filter("id is not null and v is not null").toPandas()
        if some.empty:
            continue
        shared = spark.sparkContext.broadcast((some["id"].to_numpy(np.int64), np.array(some["v"].tolist(), float)))
        found = rows.mapInArrow(lambda batches, shared=shared: _best_of_task(batches, *shared.value, k), "query long, neighbour long, distance double")
        out = found if out is None else out.unionAll(found)
    if out is None:
        out = spark.createDataFrame([], "query long, neighbour long, distance double")
    w = Window.partitionBy("query").orderBy("distance", "neighbour")
    best = out.withColumn("rank", F.row_number().over(w)).filter(F.col("rank") <= k)
    return best.select(F.col("query").cast(kind).alias("query"), F.col("neighbour").cast(kind).alias("neighbour"), "rank", "distance")


def _best_of_task(batches: Iterator[pa.RecordBatch], ids: np.ndarray, points: np.ndarray, k: int, step: int = 1024) -> Iterator[pa.RecordBatch]:
    """The k nearest of a task's vectors for each query, by distance and id."""
    near = np.full((len(ids), k), np.inf)
    who = np.full((len(ids), k), np.iinfo(np.int64).max)
    norm = (points**2).sum(axis=1)
    for batch in batches:
        if not batch.num_rows:
            continue
        n, x = batch.column(0).to_numpy(), batch.column(1).values.to_numpy().reshape(batch.num_rows, -1)
        order = np.lexsort((n, *x.T[::-1])) if len(n) > 1 else np.array([0])
        n, x = n[order], x[order]
        fresh = np.concatenate([[True], (x[1:] != x[:-1]).any(axis=1)])
        first = np.flatnonzero(fresh)[np.cumsum(fresh) - 1]
        few = np.arange(len(n)) - first <= k  # of equal vectors, k besides the query itself suffice
        n, x = n[few], x[few]
        own = (x**2).sum(axis=1)
        for s in range(0, len(ids), step):
            q, c = points[s : s + step], ids[s : s + step]
            d = own[:, None] + norm[None, s : s + step] - 2 * x @ q.T
            d[n[:, None] == c[None]] = np.inf
            edge = near[s : s + step, -1].copy()
            if len(n) > k:
                edge = np.minimum(edge, np.partition(d, k - 1, axis=0)[k - 1])
            at, col = np.nonzero(d <= edge + 1e-9 * (1 + np.abs(edge)))  # the product rounds: what may be near is measured anew
            for lo in range(0, len(at), 200_000):
                a, j = at[lo : lo + 200_000], col[lo : lo + 200_000]
                exact = ((x[a] - q[j]) ** 2).sum(axis=1)
                _keep_best(near[s : s + step], who[s : s + step], j, exact, n[a], k)
    got = np.isfinite(near)
    yield pa.RecordBatch.from_arrays([pa.array(np.repeat(ids, got.sum(axis=1))), pa.array(who[got]), pa.array(near[got])], names=["query", "neighbour", "distance"])


def _keep_best(near: np.ndarray, who: np.ndarray, query: np.ndarray, distance: np.ndarray, ids: np.ndarray, k: int) -> None:
    """Merges found (query, distance, id) into the k best of each query, in place."""
    touched = np.unique(query)
    q = np.concatenate([np.repeat(touched, k), query])
    d = np.concatenate([near[touched].ravel(), distance])
    i = np.concatenate([who[touched].ravel(), ids])
    order = np.lexsort((i, d, q))
    q, d, i = q[order], d[order], i[order]
    start = np.searchsorted(q, touched)
    take = start[:, None] + np.arange(k)
    near[touched], who[touched] = d[take], i[take]


class Proxy:
    """A cheap score of a blob: an expression over stored columns."""

    def __init__(self, expr: Column, name: str = "score"):
        self.expr, self.name = expr, name

    def on(self, base: DataFrame) -> DataFrame:
        return base.withColumn(self.name, self.expr.cast("double"))
