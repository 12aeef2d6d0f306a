"""Remembered model results: outputs, and a marker for every input that was run, even one without output.

A commit writes outputs and markers of one run under its run id, then a numbered entry of the manifest, which makes both
visible together. An entry's file is created only where its number is still free, so of two sessions that end
at the same time one is second: it looks at what the other has marked, leaves those inputs out and takes the next number.
A failed or repeated task's files are in no manifest, so calls are counted once and no input has two sets of outputs.
"""

from __future__ import annotations

import json
import uuid

from py4j.protocol import Py4JJavaError
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F
from pyspark.sql.types import BooleanType, StructField, StructType

from ..model.schema import Mapping


class Memo:
    def __init__(self, spark: SparkSession, root: str):
        self.spark, self.root = spark, root.rstrip("/")

    def _at(self, m: Mapping, part: str) -> str:
        return f"{self.root}/{m.fingerprint}/{part}"

    def _fs(self, path: str):
        jvm, conf = self.spark.sparkContext._jvm, self.spark.sparkContext._jsc.hadoopConfiguration()
        p = jvm.org.apache.hadoop.fs.Path(path)
        return p.getFileSystem(conf), p

    def _entries(self, m: Mapping) -> list[tuple[int, dict]]:
        """(number, entry) of the manifest in order: one small file a run, read by the driver."""
        fs, p = self._fs(self._at(m, "manifest"))
        if not fs.exists(p):
            return []
        out = []
        for f in fs.listStatus(p):
            name = f.getPath().getName()
            if name.endswith(".json") and f.getLen():
                stream = fs.open(f.getPath())
                try:
                    text = bytes(self.spark.sparkContext._jvm.org.apache.commons.io.IOUtils.toByteArray(stream)).decode()
                finally:
                    stream.close()
                out.append((int(name[:-5]), json.loads(text)))
        return sorted(out, key=lambda e: e[0])

    def _claim(self, m: Mapping, number: int, entry: dict) -> bool:
        """Creates the entry's file; False where another session has taken the number."""
        fs, p = self._fs(f"{self._at(m, 'manifest')}/{number:08d}.json")
        try:
            stream = fs.create(p, False)
        except Py4JJavaError:
            if fs.exists(p):
                return False
            raise
        try:
            stream.write(bytearray(json.dumps(entry).encode()))
        finally:
            stream.close()
        return True

    def runs(self, m: Mapping) -> list[tuple[str, int, int]]:
        """(run id, inputs, outputs) of committed runs; a compaction stands for all runs before it."""
        out: list[tuple[str, int, int]] = []
        for _, e in self._entries(m):
            if e.get("replaces"):
                gone = set(e["replaces"])
                out = [r for r in out if r[0] not in gone]
            out.append((e["run_id"], e["inputs"], e["outputs"]))
        return out

    def _read(self, m: Mapping, part: str, schema: StructType) -> DataFrame:
        paths = [f"{self._at(m, part)}/run={r}" for r, _, _ in self.runs(m)]
        if not paths:
            return self.spark.createDataFrame([], schema)
        return self.spark.read.schema(schema).parquet(*paths)

    def read(self, m: Mapping, schema: StructType) -> DataFrame:
        return self._read(m, "rows", schema)

    def marks(self, m: Mapping, inputs: DataFrame, keys: tuple[str, ...]) -> DataFrame:
        return self._read(m, "marks", inputs.select(*keys).schema)

    def missing(self, m: Mapping, inputs: DataFrame, keys: tuple[str, ...]) -> DataFrame:
        """Inputs that no committed run has marked."""
        if not m.deterministic or not self.runs(m):
            return inputs
        done = self.marks(m, inputs, keys)
        return inputs.join(done, list(keys), "left_anti")

    def commit(self, m: Mapping, inputs: DataFrame, outputs: DataFrame, keys: tuple[str, ...]) -> tuple[str, int]:
        """Stores outputs and markers; returns (run id, calls). Nothing is stored for a model that is not deterministic."""
        if not m.deterministic:
            raise ValueError(f"model {m.name} is not deterministic: its results are not remembered")
        run = uuid.uuid4().hex
        known = {r for r, _, _ in self.runs(m)}
        at = lambda part: f"{self._at(m, part)}/run={run}"
        outputs.write.parquet(at("rows"))
        inputs.select(*keys).withColumn("done", F.lit(True)).write.parquet(at("marks"))
        calls = self.spark.read.parquet(at("marks")).count()
        while True:
            entries = self._entries(m)
            others = [e["run_id"] for _, e in entries if e["run_id"] not in known]
            if others:
                run = self._without(m, run, others, keys, inputs, outputs)
                known |= set(others)
            size = self.spark.read.schema(inputs.select(*keys).schema).parquet(at("marks")).count()
            n = self.spark.read.schema(outputs.schema).parquet(at("rows")).count()
            if self._claim(m, entries[-1][0] + 1 if entries else 1, {"run_id": run, "inputs": size, "outputs": n}):
                return run, calls

    def _without(self, m: Mapping, run: str, others: list[str], keys: tuple[str, ...], inputs: DataFrame, outputs: DataFrame) -> str:
        """The run written anew under another id, without the inputs that other sessions have marked meanwhile."""
        new, schema = uuid.uuid4().hex, inputs.select(*keys).schema
        taken = self.spark.read.schema(schema).parquet(*[f"{self._at(m, 'marks')}/run={r}" for r in others])
        for part, kind in (("rows", outputs.schema), ("marks", StructType([*schema.fields, StructField("done", BooleanType())]))):
            mine = self.spark.read.schema(kind).parquet(f"{self._at(m, part)}/run={run}")
            mine.join(taken, list(keys), "left_anti").select(kind.names).write.parquet(f"{self._at(m, part)}/run={new}")
        return new

    def stats(self, m: Mapping) -> dict[str, int]:
        runs = self.runs(m)
        return {"runs": len(runs), "inputs": sum(r[1] for r in runs), "outputs": sum(r[2] for r in runs)}

    def clear(self, m: Mapping) -> None:
        fs, p = self._fs(f"{self.root}/{m.fingerprint}")
        fs.delete(p, True)

    def compact(self, m: Mapping, schema: StructType, mark_schema: StructType) -> None:
        """Rewrites all runs of a model as one; the old files go once the manifest names the new ones alone."""
        while True:
            entries, runs = self._entries(m), self.runs(m)
            if not runs:
                return
            run = uuid.uuid4().hex
            self.read(m, schema).write.parquet(f"{self._at(m, 'rows')}/run={run}")
            self._read(m, "marks", mark_schema).withColumn("done", F.lit(True)).write.parquet(f"{self._at(m, 'marks')}/run={run}")
            old = [r for r, _, _ in runs]
            if self._claim(m, entries[-1][0] + 1, {"run_id": run, "inputs": sum(r[1] for r in runs), "outputs": sum(r[2] for r in runs), "replaces": old}):
                break
        for r in old:
            for part in ("rows", "marks"):
                fs, p = self._fs(f"{self._at(m, part)}/run={r}")
                fs.delete(p, True)
