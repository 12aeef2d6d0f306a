"""The kinds of model: native SQL, replay of stored answers, Python functions, remote services."""

from __future__ import annotations

import json
import time
from collections.abc import Callable, Iterator
from dataclasses import dataclass
from typing import Protocol

import pandas as pd
from pyspark.sql import DataFrame
from pyspark.sql import functions as F
from pyspark.sql.types import StructType


class Model(Protocol):
    def run(self, inputs: DataFrame, keys: tuple[str, ...], batch: int) -> DataFrame:
        """Input key columns and outputs, a row per output row."""


@dataclass
class SqlModel:
    """Expressions ``expr as name`` over the inputs; with ``explode``, ``posexplode``-style generation of ordinal and item first.

    An expression may be a window over one input's rows. ``where`` filters what comes out.
    """

    exprs: tuple[str, ...]
    explode: str | None = None
    where: str | None = None

    def run(self, inputs: DataFrame, keys: tuple[str, ...], batch: int = 1) -> DataFrame:
        rows = inputs
        if self.explode:
            rows = inputs.selectExpr("*", f"posexplode({self.explode}) as (pos, item)")
        out = rows.selectExpr(*[f"`{k}`" for k in keys], *self.exprs)
        return out.filter(self.where) if self.where else out


@dataclass
class ReplayModel:
    """Answers computed beforehand, joined on keys; calls are counted as if the model had run."""

    answers: DataFrame
    on: tuple[str, ...]

    def run(self, inputs: DataFrame, keys: tuple[str, ...], batch: int = 1) -> DataFrame:
        return inputs.select(*keys).join(self.answers, list(self.on))


def _checked(out: pd.DataFrame, names: list[str], who: str) -> pd.DataFrame:
    missing = [n for n in names if n not in out.columns]
    if missing:
        raise ValueError(f"{who}: the output lacks {', '.join(missing)}")
    return out[names]


@dataclass
class PythonModel:
    """A function of a frame of inputs; its output carries ``_row``, the ordinal of the input row of each output row.

    The function sees frames of the model's batch size whatever Arrow's is. ``load`` makes the function once per
    task, for models that load weights.
    """

    fn: Callable[[pd.DataFrame], pd.DataFrame]
    returns: str
    load: Callable[[], Callable] | None = None

    def run(self, inputs: DataFrame, keys: tuple[str, ...], batch: int = 1) -> DataFrame:
        fn, load, names = self.fn, self.load, StructType.fromDDL(self.returns).names
        key_names = list(keys)

        def work(frames: Iterator[pd.DataFrame]) -> Iterator[pd.DataFrame]:
            call = load() if load else fn
            for part in rebatch(frames, max(1, batch)):
                part = part.reset_index(drop=True)
                out = call(part)
                if "_row" not in out.columns:
                    out = out.assign(_row=range(len(out)))
                got = _checked(out, ["_row", *names], "model")
                yield pd.concat([part.loc[got["_row"], key_names].reset_index(drop=True), got[names].reset_index(drop=True)], axis=1)

        kinds = ", ".join(f"`{k}` {inputs.schema[k].dataType.simpleString()}" for k in keys)
        return inputs.mapInPandas(work, f"{kinds}, {self.returns}")


def rebatch(frames: Iterator[pd.DataFrame], size: int, wait_for: int = 1) -> Iterator[pd.DataFrame]:
    """Frames of exactly ``size`` rows, but for the last."""
    held: list[pd.DataFrame] = []
    n = 0
    for f in frames:
        held.append(f)
        n += len(f)
        if n >= size:
            every = pd.concat(held, ignore_index=True) if len(held) > 1 else held[0]
            full = len(every) // size * size
            for i in range(0, full, size):
                yield every.iloc[i : i + size]
            held, n = ([every.iloc[full:]] if full < len(every) else []), len(every) - full
    if n:
        yield pd.concat(held, ignore_index=True)


class RemoteError(RuntimeError):
    pass


@dataclass
class RestModel:
    """A service that takes and gives JSON rows over HTTP, one request a batch; failures are retried, then raised."""

    url: str
    returns: str
    timeout: float = 10.0
    retries: int = 2
    pause: float = 0.2
    parallelism: int | None = None  # requests at once, at most: the number of tasks

    def run(self, inputs: DataFrame, keys: tuple[str, ...], batch: int = 1) -> DataFrame:
        inputs = inputs if self.parallelism is None else inputs.coalesce(self.parallelism)
        url, timeout, retries, pause = self.url, self.timeout, self.retries, self.pause

        def load():
            import requests

            session = requests.Session()

            def call(part: pd.DataFrame) -> pd.DataFrame:
                body = json.loads(part.to_json(orient="records"))
                last = ""
                for attempt in range(retries + 1):
                    try:
                        r = session.post(url, json={"rows": body}, timeout=timeout)
                        if r.status_code == 200:
                            return pd.DataFrame(r.json()["rows"])
                        last = f"status {r.status_code}"
                    except requests.RequestException as e:
                        last = type(e).__name__
                    time.sleep(pause * 2**attempt)
                raise RemoteError(f"{url}: {last} after {retries + 1} attempts")

            return call

        return PythonModel(None, self.returns, load).run(inputs, keys, batch)


def profile(mapping, inputs: DataFrame, n: int = 20) -> float:
    """Mean seconds a call takes, over n input rows: the price of a model that has none."""
    keys = tuple(dict.fromkeys(c.split(".")[1] for c in mapping.inputs))
    some = inputs.limit(n).cache()
    count = some.count()
    began = time.time()
    mapping.model.run(some, keys, mapping.batch).agg(F.count(F.lit(1))).collect()
    took = time.time() - began
    some.unpersist()
    return took / max(1, count)


_profiled: dict[tuple[str, str], float] = {}


def cost_of(mapping, objective: str = "dollars", inputs: Callable[[], DataFrame] | None = None, n: int = 20) -> float:
    """What orders weigh a call with: the user's price, or for ``throughput`` (and where there is no price) the mean seconds of a few calls.

    Seconds are measured once for a model and its version, and kept. ``inputs`` makes input rows; it is only called to measure.
    """
    if objective not in ("dollars", "throughput"):
        raise ValueError(f"unknown objective {objective!r}")
    if objective == "dollars" and (mapping.price.per_call is not None or mapping.price.per_unit is not None):
        return float(mapping.price.per_call or 0)
    at = (mapping.fingerprint, ",".join(mapping.inputs))
    if at not in _profiled:
        if inputs is None:
            return 0.0
        _profiled[at] = profile(mapping, inputs(), n)
    return _profiled[at]


def spread(inputs: DataFrame, batch: int, objective: str, parallelism: int) -> DataFrame:
    """Input rows dealt to tasks: ``throughput`` to as many as run at once, ``dollars`` to no more than there are full batches, as a service bills each batch."""
    if objective == "throughput":
        return inputs.repartition(parallelism)
    return inputs.coalesce(max(1, min(parallelism, -(-inputs.count() // max(1, batch)))))
