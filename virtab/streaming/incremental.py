"""Blobs that arrive over time: generation as they come, and running estimates."""

from __future__ import annotations

from collections.abc import Iterator

import pandas as pd
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F
from pyspark.sql.streaming import StatefulProcessor, StatefulProcessorHandle
from pyspark.sql.types import DoubleType, LongType, StructField, StructType

from ..exec.ledger import Ledger
from ..exec.materialize import Generator
from ..memo.store import Memo
from ..model.schema import Schema
from ..session import shared_path


def arriving(spark: SparkSession, path: str, schema: StructType, files: int = 1) -> DataFrame:
    return spark.readStream.schema(schema).option("maxFilesPerTrigger", files).parquet(path)


def materialise_stream(stream: DataFrame, schema: Schema, base: str, columns: list[str], memo: Memo, checkpoint: str, event_time: str | None = None, lateness: str = "1 hour") -> Ledger:
    """Generates what each micro-batch needs and has not been remembered. A batch that is replayed finds its markers and pays nothing."""
    ledger = Ledger()
    key = list(schema.bases[base].key)
    rows = stream.withWatermark(event_time, lateness).dropDuplicatesWithinWatermark(key) if event_time else stream

    def step(batch: DataFrame, batch_id: int) -> None:
        Generator(schema, memo, ledger).materialize(columns, batch.dropDuplicates(key), base, run_id=str(batch_id))

    query = rows.writeStream.foreachBatch(step).option("checkpointLocation", checkpoint).trigger(availableNow=True).start()
    query.awaitTermination()
    return ledger


class RunningMoments(StatefulProcessor):
    """Per key: how many values were seen, their sum and sum of squares, kept as state."""

    def __init__(self, value: str):
        self.value = value

    def init(self, handle: StatefulProcessorHandle) -> None:
        self.state = handle.getValueState("moments", StructType([StructField("n", LongType()), StructField("s", DoubleType()), StructField("ss", DoubleType())]))

    def handleInputRows(self, key, rows: Iterator[pd.DataFrame], timers) -> Iterator[pd.DataFrame]:
        n, s, ss = self.state.get() if self.state.exists() else (0, 0.0, 0.0)
        for f in rows:
            v = f[self.value].astype(float)
            n, s, ss = n + len(v), s + float(v.sum()), ss + float((v * v).sum())
        self.state.update((n, s, ss))
        yield pd.DataFrame({"key": [key[0]], "n": [n], "mean": [s / n if n else 0.0], "m2": [ss - s * s / n if n else 0.0]})

    def close(self) -> None:
        pass


def running_moments(stream: DataFrame, key: str, value: str) -> DataFrame:
    kind = stream.schema[key].dataType.simpleString()
    return stream.groupBy(key).transformWithStateInPandas(statefulProcessor=RunningMoments(value), outputStructType=f"key {kind}, n long, mean double, m2 double", outputMode="Update", timeMode="None")


#: The state store that keeps several kinds of state for a key.
ROCKS = "org.apache.spark.sql.execution.streaming.state.RocksDBStateStoreProvider"
STORE = "spark.sql.streaming.stateStore.providerClass"


def to_table(stream: DataFrame, mode: str = "append", checkpoint: str | None = None, store: str | None = None) -> DataFrame:
    """Runs a stream over what is there now, into files, and reads them back. ``store`` holds for this run only."""
    spark = stream.sparkSession
    if store is not None:
        before = spark.conf.get(STORE)
        spark.conf.set(STORE, store)
        try:
            return to_table(stream, mode, checkpoint)
        finally:
            spark.conf.set(STORE, before)
    out = shared_path(spark, "stream")
    point = checkpoint or shared_path(spark, "point")
    files = mode == "append" and checkpoint is None  # a file sink cannot go on in another folder
    if files:
        q = stream.writeStream.format("parquet").option("path", out).option("checkpointLocation", point).trigger(availableNow=True).start()
    else:
        q = stream.writeStream.foreachBatch(lambda b, i: b.withColumn("batch", F.lit(i).cast("long")).write.mode("append").parquet(out)).outputMode(mode).option("checkpointLocation", point).trigger(availableNow=True).start()
    q.awaitTermination()
    kinds = stream.schema if files else StructType([*stream.schema, StructField("batch", LongType())])
    return spark.read.schema(kinds).parquet(out)
