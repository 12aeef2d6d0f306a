"""What models cost: calls by model, dollars by price."""

from __future__ import annotations

import time
from dataclasses import dataclass, field
from decimal import Decimal

from pyspark.sql import DataFrame, SparkSession

from ..model.schema import Mapping

#: Published price of fetching one remembered result, for reports only: plans treat it as 0.
MEMO_FETCH = Decimal("0.00000101388")
#: Published list price of a hosted vision call.
VISION_CALL = Decimal("0.00225")
#: Placeholder for text models, for which no price is published.
TEXT_CALL = Decimal("0.001")


@dataclass
class Ledger:
    """Rows (run, model, calls, batches, dollars); calls come from committed markers or counts, never from accumulators."""

    rows: list[tuple[str, str, int, int, Decimal]] = field(default_factory=list)
    began: float = field(default_factory=time.monotonic)

    def add(self, m: Mapping, calls: int, run: str = "", units: Decimal | None = None) -> None:
        price = (m.price.per_call or Decimal(0)) * calls + (m.price.per_unit or Decimal(0)) * (units or 0)
        self.rows.append((run, m.name, calls, -(-calls // max(1, m.batch)), price))

    def calls(self, model: str | None = None) -> int:
        return sum(r[2] for r in self.rows if model in (None, r[1]))

    def dollars(self) -> Decimal:
        return sum((r[4] for r in self.rows), Decimal(0))

    def service_dollars(self, per_hour: Decimal, machines: int = 1) -> Decimal:
        """What the machines cost since the ledger was opened: a line of its own, never part of ``dollars``."""
        return Decimal(str(time.monotonic() - self.began)) / 3600 * per_hour * machines

    def frame(self, spark: SparkSession) -> DataFrame:
        return spark.createDataFrame(self.rows, "run string, model string, calls long, batches long, dollars decimal(18,8)").groupBy("model").agg({"calls": "sum", "batches": "sum", "dollars": "sum"}).selectExpr("model", "`sum(calls)` as calls", "`sum(batches)` as batches", "`sum(dollars)` as dollars")


class BudgetExceeded(RuntimeError):
    pass


@dataclass
class Budget:
    """Limits of a query; None is no limit."""

    dollars: Decimal | None = None
    calls: int | None = None
    blobs: int | None = None

    def allows(self, ledger: Ledger, blobs: int = 0) -> bool:
        return (self.dollars is None or ledger.dollars() <= self.dollars) and (self.calls is None or ledger.calls() <= self.calls) and (self.blobs is None or blobs <= self.blobs)
