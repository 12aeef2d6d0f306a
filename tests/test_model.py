from decimal import Decimal

import pandas as pd
import pytest

from virtab.exec.ledger import MEMO_FETCH, VISION_CALL, Ledger
from virtab.exec.materialize import FanoutError, Generator
from virtab.mappers.models import PythonModel, RemoteError, RestModel, SqlModel, profile, rebatch
from virtab.memo.store import Memo
from virtab.model.config import load_schema
from virtab.model.graph import plan_models, topological
from virtab.model.schema import Price, Schema, SchemaError
from virtab.workloads import analogues as wl

TINY = "/root/testdata/sf0.001"


def small(spark):
    s = Schema()
    s.base("blobs", spark.createDataFrame([(i,) for i in range(10)], "id long"), ["id"])
    s.virtual("kids", "id long, kid int, v double", ["id", "kid"])
    return s


def test_closure_is_minimal_and_ordered(spark):
    s = wl.street(spark, TINY)
    assert [m.name for m in plan_models(s, ["colours.colour"])] == ["detect", "colour"]
    assert [m.name for m in plan_models(s, ["scene.light"])] == ["scene"]
    order = topological(s)
    assert order.index("detect") < order.index("colour")


@pytest.mark.parametrize("name", sorted(wl.ALL))
def test_workload_schemas_are_valid(spark, name):
    wl.ALL[name](spark, TINY).validate(check_keys=True)


def test_validation_names_the_culprit(spark):
    def broken(change):
        s = small(spark)
        change(s)
        with pytest.raises(SchemaError) as e:
            s.validate(check_keys=True)
        return str(e.value)

    make = ["kids.kid", "kids.v"]
    assert "no parent" in broken(lambda s: s.mapping("m", [], make, "many"))
    assert "two producers" in broken(lambda s: (s.mapping("m", ["blobs.id"], make, "many"), s.mapping("n", ["blobs.id"], ["kids.v"], "one")))
    assert "kids.v" in broken(lambda s: s.mapping("m", ["blobs.id"], ["kids.kid"], "many"))
    assert "no declared type" in broken(lambda s: s.mapping("m", ["blobs.id"], [*make, "kids.z"], "many"))
    assert "no table has" in broken(lambda s: s.mapping("m", ["blobs.id", "blobs.zz"], make, "many"))
    assert "cardinality" in broken(lambda s: s.mapping("m", ["blobs.id"], make, "lots"))

    def cycle(s):
        s.virtual("a", "id long, x double", ["id"])
        s.virtual("b", "id long, y double", ["id"])
        s.mapping("m", ["blobs.id"], make, "many")
        s.mapping("p", ["blobs.id", "b.id", "b.y"], ["a.x"], "one")
        s.mapping("q", ["blobs.id", "a.id", "a.x"], ["b.y"], "one")

    assert "cycle" in broken(cycle) and "a.x" in broken(cycle)
    assert "blob key" in broken(lambda s: (s.meta("side", s.bases["blobs"].rows.selectExpr("id as k"), ["k"]), s.mapping("m", ["side.k"], make, "many")))
    twice = lambda s: (s.base("blobs", s.bases["blobs"].rows.union(s.bases["blobs"].rows), ["id"]), s.mapping("m", ["blobs.id"], make, "many"))
    assert "not unique" in broken(twice)


def test_generation_memo_and_zero_outputs(spark, tmp_path):
    s = small(spark)
    calls = []
    s.mapping("m", ["blobs.id"], ["kids.kid", "kids.v"], "many", model=SqlModel(("cast(pos as int) as kid", "cast(item as double) as v"), explode="filter(sequence(1, 3), x -> x <= id % 4)"), price=Price(Decimal("0.5")), max_fanout=3)
    s.validate()
    memo = Memo(spark, f"file://{tmp_path}/memo")
    one, two = Ledger(), Ledger()
    rows = Generator(s, memo, one).materialize(["kids.v"])["kids"]
    assert rows.count() == sum(i % 4 for i in range(10)) and one.calls() == 10 and one.dollars() == Decimal("5.0")
    again = Generator(s, memo, two).materialize(["kids.v"])["kids"]
    assert sorted(map(tuple, again.collect())) == sorted(map(tuple, rows.collect())) and two.calls() == 0
    m = s.mappings["m"]
    assert memo.stats(m) == {"runs": 1, "inputs": 10, "outputs": rows.count()}
    memo.compact(m, s.virtuals["kids"].columns, s.bases["blobs"].rows.schema)
    assert memo.stats(m)["runs"] == 1 and memo.missing(m, s.bases["blobs"].rows, ("id",)).count() == 0
    assert [tuple(r) for r in one.frame(spark).collect()] == [("m", 10, 10, Decimal("5.00000000"))]
    memo.clear(m)
    assert memo.missing(m, s.bases["blobs"].rows, ("id",)).count() == 10
    assert not calls


def test_uncommitted_files_are_invisible(spark, tmp_path):
    s = small(spark)
    m = s.mapping("m", ["blobs.id"], ["kids.kid", "kids.v"], "many")
    memo = Memo(spark, f"file://{tmp_path}/memo")
    s.bases["blobs"].rows.write.parquet(f"file://{tmp_path}/memo/{m.fingerprint}/marks/run=lost")
    assert memo.missing(m, s.bases["blobs"].rows, ("id",)).count() == 10 and memo.runs(m) == []


def test_fanout_cap(spark):
    s = small(spark)
    s.mapping("m", ["blobs.id"], ["kids.kid", "kids.v"], "many", model=SqlModel(("cast(pos as int) as kid", "cast(item as double) as v"), explode="sequence(1, 5)"), max_fanout=3)
    with pytest.raises(FanoutError):
        Generator(s).materialize(["kids.v"])


def test_python_model_batches_and_row_ordinals(spark):
    def double(part: pd.DataFrame) -> pd.DataFrame:
        assert len(part) <= 4
        rows = [(r, k, float(v)) for r, v in enumerate(part["id"]) for k in range(int(v) % 3)]
        return pd.DataFrame(rows, columns=["_row", "kid", "v"])

    got = PythonModel(double, "kid int, v double").run(spark.range(10), ("id",), 4)
    assert got.count() == sum(i % 3 for i in range(10)) and got.filter("v <> id").count() == 0
    with pytest.raises(Exception, match="lacks nope"):
        PythonModel(lambda p: p.assign(_row=range(len(p))), "nope int").run(spark.range(3), ("id",), 2).collect()


def test_rebatch_sizes():
    frames = [pd.DataFrame({"a": range(n)}) for n in (3, 0, 8, 1)]
    assert [len(f) for f in rebatch(iter(frames), 5)] == [5, 5, 2]


def test_rest_model_retries_then_raises(spark):
    import json
    import threading
    from http.server import BaseHTTPRequestHandler, HTTPServer

    class Stub(BaseHTTPRequestHandler):
        fails = {"flaky": 1}

        def do_POST(self):
            body = json.loads(self.rfile.read(int(self.headers["Content-Length"])))
            if self.path == "/down" or (self.path == "/flaky" and self.fails["flaky"] > 0):
                self.fails["flaky"] -= 1
                self.send_response(500)
                self.end_headers()
                return
            out = json.dumps({"rows": [{"_row": i, "v": r["id"] * 2} for i, r in enumerate(body["rows"])]}).encode()
            self.send_response(200)
            self.end_headers()
            self.wfile.write(out)

        def log_message(self, *a):
            pass

    server = HTTPServer(("127.0.0.1", 0), Stub)
    threading.Thread(target=server.serve_forever, daemon=True).start()
    url = f"http://127.0.0.1:{server.server_port}"
    got = RestModel(f"{url}/flaky", "v long", pause=0.01).run(spark.range(5).coalesce(1), ("id",), 2).collect()
    assert {(r.id, r.v) for r in got} == {(i, 2 * i) for i in range(5)}
    with pytest.raises(Exception, match=RemoteError.__name__):
        RestModel(f"{url}/down", "v long", retries=1, pause=0.01).run(spark.range(2), ("id",), 2).collect()
    server.shutdown()


def test_profile_measures_time(spark):
    s = small(spark)
    m = s.mapping("m", ["blobs.id"], ["kids.kid", "kids.v"], "many", model=SqlModel(("1 as kid", "1.0 as v")))
    assert profile(m, s.bases["blobs"].rows, 5) > 0


def test_prices():
    assert int(VISION_CALL / MEMO_FETCH) == 2219 and int(wl.MONTH_OF_VIDEO) == 177390
    led, m = Ledger(), type("M", (), {"name": "m", "price": Price(Decimal("0.1"), Decimal("0.01"), "tokens"), "batch": 3})()
    led.add(m, 7, units=Decimal(10))
    assert led.rows[0][3] == 3 and led.dollars() == Decimal("0.80")


@pytest.mark.parametrize("name", ["street", "papers", "filings", "posts", "gallery"])
def test_example_schemas_load(spark, name):
    from pathlib import Path

    path = Path(__file__).parents[1] / "examples" / f"{name}.yaml"
    s = load_schema(str(path), spark, TINY)
    assert s.mappings
    out = Generator(s).materialize([c for m in s.mappings.values() for c in m.outputs])
    assert all(out[m.target].columns for m in s.mappings.values())


@pytest.mark.parametrize("name,word", [("bad_cycle", "cycle"), ("bad_orphan", "no parent"), ("bad_two_producers", "two producers"), ("bad_type", "no declared type"), ("bad_no_blob_key", "blob key"), ("bad_parentless", "not stored"), ("bad_missing_fk", "key")])
def test_bad_examples_fail(spark, name, word):
    from pathlib import Path

    with pytest.raises(SchemaError, match=word):
        load_schema(str(Path(__file__).parents[1] / "examples" / f"{name}.yaml"), spark, TINY)
