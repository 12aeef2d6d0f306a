"""Session and table helpers."""

from __future__ import annotations

import atexit
import os
import shutil
import tempfile
import uuid
import zipfile
from pathlib import Path

from pyspark.sql import DataFrame, SparkSession

#: Runtime settings the engine relies on; all may be set on a running session.
RUNTIME = {
    "spark.sql.adaptive.enabled": "true",
    "spark.sql.adaptive.skewJoin.enabled": "true",
    "spark.sql.session.timeZone": "UTC",
}


def make_session(app: str = "virtab", master: str | None = None, **conf: str) -> SparkSession:
    """A session of our own; speculation stays off, as a repeated model task pays twice."""
    builder = SparkSession.builder.appName(app).config(map={"spark.speculation": "false", **RUNTIME, **conf})
    return (builder.master(master) if master else builder).getOrCreate()


def table(spark: SparkSession, sf_dir: str, name: str) -> DataFrame:
    return spark.read.parquet(f"{sf_dir}/{name}.parquet")


def shared_dir(spark: SparkSession) -> str:
    """The folder that spark.checkpoint.dir names; where it is unset, one of our own on a local master only."""
    named = spark.conf.get("spark.checkpoint.dir", None)
    if not named and not spark.sparkContext.master.startswith("local"):
        raise RuntimeError("spark.checkpoint.dir must name a folder that driver and executors share")
    return (named or "file:///tmp/virtab-checkpoints").rstrip("/")


_shipped: set[str] = set()


def ship(spark: SparkSession) -> None:
    """Send this package to the executors once per application, as they need not have it installed."""
    app = spark.sparkContext.applicationId
    if app in _shipped:
        return
    root, folder = Path(__file__).resolve().parent, tempfile.mkdtemp(prefix="virtab-ship-")  # served by the driver until it ends
    atexit.register(shutil.rmtree, folder, ignore_errors=True)
    target = os.path.join(folder, "virtab_engine.zip")
    with zipfile.ZipFile(target, "w") as z:
        for f in sorted(root.rglob("*.py")):
            z.write(f, f"{root.name}/{f.relative_to(root)}")
    spark.sparkContext.addPyFile(target)
    _shipped.add(app)


_made: list[tuple[SparkSession, str]] = []


def shared_path(spark: SparkSession, name: str) -> str:
    """A new path in the shared folder, swept when the driver ends."""
    path = f"{shared_dir(spark)}/virtab-{name}-{uuid.uuid4().hex}"
    _made.append((spark, path))
    return path


@atexit.register
def _sweep() -> None:
    while _made:
        spark, path = _made.pop()
        try:
            target = spark.sparkContext._jvm.org.apache.hadoop.fs.Path(path)
            target.getFileSystem(spark.sparkContext._jsc.hadoopConfiguration()).delete(target, True)
        except Exception:  # the session has ended: the folder's owner sweeps it
            return


def stored(df: DataFrame, name: str) -> DataFrame:
    """Written to the shared folder and read back, so that a costly stage is not run again."""
    path = shared_path(df.sparkSession, name)
    df.write.parquet(path)
    return df.sparkSession.read.schema(df.schema).parquet(path)
