"""python -m virtab.sql.cli --schema s.yaml [--data DIR] [--memo DIR] "select ..." """

from __future__ import annotations

import argparse

from ..memo.store import Memo
from ..model.config import load_schema
from ..session import make_session
from .session import VirtualSession


def main(argv: list[str] | None = None) -> int:
    p = argparse.ArgumentParser(prog="virtab")
    p.add_argument("--schema", required=True)
    p.add_argument("--data", default="")
    p.add_argument("--memo")
    p.add_argument("--rows", type=int, default=20)
    p.add_argument("sql")
    a = p.parse_args(argv)
    spark = make_session()
    s = VirtualSession(spark, load_schema(a.schema, spark, a.data), Memo(spark, a.memo) if a.memo else None)
    s.sql(a.sql).show(a.rows, truncate=False)
    print(f"calls {s.ledger.calls()}, dollars {s.ledger.dollars()}")
    return 0


if __name__ == "__main__":
    raise SystemExit(main())
