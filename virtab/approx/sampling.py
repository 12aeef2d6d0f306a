"""Samples of blobs and of their rows, decided by hashes and so the same under any partitioning."""

from __future__ import annotations

from pyspark.sql import DataFrame, Window
from pyspark.sql import functions as F

from ..functions.hashing import portable, unit


#: Blobs of a sample that may be found by merging the best of every task on the driver.
EXACT_PREFIX = 1_000_000


def sample_blobs(base: DataFrame, key: list[str], n: int, seed: int = 0, by: str = "hash", total: int | None = None, kind: str = "portable") -> DataFrame:
    """n blobs of the base.

    ``hash``: the n smallest hashes, ties by key; a larger n extends the same order, so nothing is bought twice. Beyond
    ``EXACT_PREFIX`` blobs it is ``threshold``, a prefix of the same order of about n.
    ``threshold``: blobs whose hash falls below n/total; about n of them, one narrow pass, for n beyond what
    a merge on the driver should hold. ``poisson``: a Poisson(n/total) number of copies of each blob, as column
    ``copies``. ``with_replacement``: n draws; a blob drawn twice has two rows.
    """
    if by == "hash" and n <= EXACT_PREFIX:
        h = base.withColumn("__h", portable(key, seed) if kind == "portable" else unit(key, seed, kind))
        return h.orderBy("__h", *key).limit(n).drop("__h")
    total = total if total is not None else base.count()
    if by in ("threshold", "hash"):
        return base.filter(unit(key, seed, kind) < n / max(1, total))
    if by == "poisson":
        return base.withColumn("copies", poisson(unit(key, seed, kind), n / max(1, total))).filter("copies > 0")
    if by == "with_replacement":
        cut = 24 if total < 10_000_000 else 12  # 256 runs of hashes, or a million
        draws = base.sparkSession.range(n).select(F.pmod(F.xxhash64("id", F.lit(seed)), F.lit(max(1, total))).alias("__i"))
        order = base.withColumn("__h", portable(key, seed))
        low = order.withColumn("__i", (F.row_number().over(Window.partitionBy(F.shiftright("__h", cut)).orderBy("__h", *key)) - 1).cast("long"))
        sizes = low.groupBy(F.shiftright("__h", cut).alias("__g")).agg(F.count(F.lit(1)).alias("__c"))
        starts = sizes.select("__g", (F.sum("__c").over(Window.orderBy("__g")) - F.col("__c")).alias("__s"))  # a row a run
        numbered = low.join(F.broadcast(starts), F.shiftright("__h", cut) == F.col("__g")).withColumn("__i", F.col("__i") + F.col("__s")).drop("__g", "__s", "__h")
        return numbered.join(draws, "__i").drop("__i")
    raise ValueError(f"unknown way to sample {by!r}")


def poisson(u, mean: float, most: int = 30):
    """Inverse of the Poisson distribution at u, as an expression."""
    import math

    out, p, total = F.lit(most), math.exp(-mean), 0.0
    steps = []
    for k in range(most):
        total += p
        steps.append(total)
        p *= mean / (k + 1)
    for k in range(most - 1, -1, -1):
        out = F.when(u < steps[k], F.lit(k)).otherwise(out)
    return out


def pick_rows(rows: DataFrame, blob: list[str], row_key: list[str], per_blob: int | None = 1, seed: int = 0) -> DataFrame:
    """Rows of each blob with the smallest hashes; all of them where per_blob is None. One row a blob needs no sort."""
    if per_blob is None:
        return rows
    h = portable([*blob, *row_key], seed)
    if per_blob == 1:
        best = rows.groupBy(*blob).agg(F.min_by(F.struct(*rows.columns), F.struct(h.alias("h"), *row_key)).alias("__r"))
        return best.select("__r.*")
    w = Window.partitionBy(*blob).orderBy(h, *row_key)
    return rows.withColumn("__i", F.row_number().over(w)).filter(F.col("__i") <= per_blob).drop("__i")


def pick_levels(blobs: DataFrame, blob: list[str], levels: list[tuple[DataFrame, list[str]]], seed: int = 0) -> DataFrame:
    """One row per blob at each level of a chain, with the product of the fan-outs as ``weight``: leaf models run on one row a blob.

    ``levels`` holds (rows, key) from the blob's children on, each key extending the one before. A blob without rows at some level has no row here and
    counts 0 in totals over all sampled blobs.
    """
    above, weight, have = blob, F.lit(1.0), blobs.select(*blob)
    for rows, key in levels:
        mine = rows.join(have.select(*above), above, "left_semi")
        fan = mine.groupBy(*above).agg(F.count(F.lit(1)).alias("__k"))
        picked = pick_rows(mine, above, [k for k in key if k not in above], 1, seed)
        new = [c for c in picked.columns if c not in have.columns]
        have = have.join(fan, above).join(picked.select(*above, *new), above).withColumn("__w", weight * F.col("__k")).drop("__k")
        have = have.drop("weight").withColumnRenamed("__w", "weight")
        above, weight = key, F.col("weight")
    return have


def blob_stats(blobs: DataFrame, rows: DataFrame, blob: list[str], value, where=None, row_key: list[str] | None = None, per_blob: int | None = None, seed: int = 0, by: list[str] = []) -> DataFrame:
    """Per sampled blob: k (all its rows), z and w (k times the mean over picked rows of value*passes, and of passes).

    A blob without rows keeps its place with k = 0. With ``by``, one row per blob and group among its rows.
    """
    passes = F.lit(1.0) if where is None else F.coalesce(where.cast("double"), F.lit(0.0))
    v = F.coalesce(value.cast("double"), F.lit(0.0)) if value is not None else F.lit(1.0)
    mine = rows.join(blobs.select(*blob), blob, "left_semi").withColumn("__a", passes).withColumn("__v", F.when(F.col("__a") > 0, v).otherwise(0.0))
    if per_blob is None:
        got = mine.groupBy(*blob, *by).agg(F.count(F.lit(1)).alias("k"), F.sum("__v").alias("z"), F.sum("__a").alias("w"))
        if by:
            return got
    else:
        fan = mine.groupBy(*blob).agg(F.count(F.lit(1)).alias("k"))
        picked = pick_rows(mine, blob, row_key or [], per_blob, seed)
        means = picked.groupBy(*blob).agg(F.avg("__v").alias("__z"), F.avg("__a").alias("__w"))
        got = fan.join(means, blob).select(*blob, "k", (F.col("k") * F.col("__z")).alias("z"), (F.col("k") * F.col("__w")).alias("w"))
    return blobs.select(*blob).join(got, blob, "left").select(*blob, F.coalesce("k", F.lit(0)).alias("k"), F.coalesce("z", F.lit(0.0)).alias("z"), F.coalesce("w", F.lit(0.0)).alias("w"))


def proportional(base: DataFrame, key: list[str], weight, n: int, seed: int = 0) -> DataFrame:
    """Draws each blob with probability min(1, n * weight / sum of weights), kept as column ``pi``; about n blobs."""
    weighed = base.withColumn("__w", weight.cast("double"))
    total = weighed.agg(F.sum("__w")).first()[0] or 0.0
    pi = F.least(F.lit(1.0), F.col("__w") * F.lit(n / total)) if total else F.lit(0.0)
    return weighed.withColumn("pi", pi).filter(unit(key, seed) < F.col("pi")).drop("__w")


def mixed_weight(score, total: float, m: int, power: float = 0.5, floor: float = 0.1):
    """Weights proportional to score**power mixed with a uniform share, so that no blob has probability 0. ``total`` sums score**power over m blobs."""
    s = F.pow(F.greatest(score.cast("double"), F.lit(0.0)), F.lit(power)) if power != 1.0 else F.greatest(score.cast("double"), F.lit(0.0))
    return F.lit(floor / max(1, m)) + (s * F.lit((1.0 - floor) / total) if total else F.lit(0.0))


def reservoir(rows: DataFrame, keys: list[str], n: int, by: list[str], seed: int = 0) -> DataFrame:
    """n rows of each group, by hash order."""
    w = Window.partitionBy(*by).orderBy(portable(keys, seed), *keys)
    return rows.withColumn("__i", F.row_number().over(w)).filter(F.col("__i") <= n).drop("__i")
