"""Shared intermediate tables, and shipping of this package to executors."""

from __future__ import annotations

import atexit
import os
import shutil
import tempfile
import uuid
import zipfile
from pathlib import Path

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

_LOCAL = "file:///tmp/virtab-checkpoints"
_made: list[tuple[SparkSession, str]] = []
_shipped: set[str] = set()


def base_dir(spark: SparkSession) -> str:
    """The folder the cluster names in spark.checkpoint.dir; where it is unset, one of our own on a local master only."""
    named = spark.conf.get("spark.checkpoint.dir", None)
    if not named and not spark.sparkContext.master.startswith("local"):
        raise RuntimeError("spark.checkpoint.dir must name a folder that driver and executors share")
    return (named or _LOCAL).rstrip("/")


def new_path(spark: SparkSession, name: str) -> str:
    path = f"{base_dir(spark)}/virtab-{name}-{uuid.uuid4().hex}"
    _made.append((spark, path))
    return path


def materialise(df: DataFrame, name: str) -> DataFrame:
    """Write df to the shared folder and read it back: cuts lineage, and any executor may be lost."""
    spark = df.sparkSession
    path = new_path(spark, name)
    df.write.parquet(path)
    return spark.read.schema(df.schema).parquet(path)


def most_frequent(counts: DataFrame, item: str, n: str, keep: int, levels: int = 4096) -> DataFrame:
    """At most ``keep`` rows of a stored table of counts: whole levels of count from the top down.

    The driver sees a histogram of at most ``levels`` rows, not candidates of every task. Where the top level alone is too large,
    a hashed part of it is taken.
    """
    level = F.least(F.col(n), F.lit(levels))
    sizes = sorted(((r.level, r.size) for r in counts.groupBy(level.alias("level")).agg(F.count(F.lit(1)).alias("size")).collect()), reverse=True)
    cut, total = None, 0
    for value, size in sizes:
        if total + size > keep:
            break
        cut, total = value, total + size
    if cut is not None:
        return counts.filter(level >= cut)
    if not sizes:
        return counts
    part = int((1 << 20) * 0.95 * keep / sizes[0][1])
    return counts.filter((level >= sizes[0][0]) & (F.pmod(F.xxhash64(item), F.lit(1 << 20)) < part))


def remove(spark: SparkSession, path: str) -> None:
    jvm = spark.sparkContext._jvm
    target = jvm.org.apache.hadoop.fs.Path(path)
    target.getFileSystem(spark.sparkContext._jsc.hadoopConfiguration()).delete(target, True)


@atexit.register
def _clean() -> None:
    while _made:
        spark, path = _made.pop()
        try:
            remove(spark, path)
        except Exception:  # the session has ended: the folder's owner sweeps it
            return


#: Rows of an Arrow batch at most: whole texts go to Python, and memory goes with the batch. The engine bounds its bytes (64 MiB).
BATCH_ROWS = 2000


def ship(spark: SparkSession) -> None:
    """Send this package to the executors once per application, as they need not have it installed; keep batches of texts small."""
    rows = "spark.sql.execution.arrow.maxRecordsPerBatch"
    if not 0 < int(spark.conf.get(rows)) <= BATCH_ROWS:
        spark.conf.set(rows, str(BATCH_ROWS))
    app = spark.sparkContext.applicationId
    if app in _shipped:
        return
    root = Path(__file__).resolve().parents[1]
    folder = tempfile.mkdtemp(prefix="virtab-ship-")  # served by the driver until it ends
    atexit.register(shutil.rmtree, folder, ignore_errors=True)
    target = os.path.join(folder, "virtab_pkg.zip")
    with zipfile.ZipFile(target, "w") as z:
        for f in sorted(root.rglob("*.py")):
            z.write(f, f"{root.name}/{f.relative_to(root)}")
    spark.sparkContext.addPyFile(target)
    _shipped.add(app)


def table(spark: SparkSession, sf_dir: str, name: str) -> DataFrame:
    return spark.read.parquet(f"{sf_dir}/{name}.parquet")
