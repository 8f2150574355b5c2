import pytest
from pyspark.sql import functions as F

from querydelta.carry import SlotTable
from querydelta.metastore import Metastore
from querydelta.model import Increasing
from querydelta.operators import windows as wn
from querydelta.runtime import BatchController, Runtime, recompute_method
from querydelta.sinks import QueueSink, TableSink
from querydelta.statement import Require, parse

TEXT = "WATCH debt KEY (acct) KINDS (I, D, U) REFRESH ON REQUEST {mode} INTO TABLE '/x' AS select acct, sum(amt) as total from {{tx}} group by acct having sum(amt) < 0"


def images(spark):
    rows = [("p", -5, 1), ("q", 9, 1), ("q", -20, 2), ("p", 6, 3), ("q", 1, 3)]

    def at(table, version):
        return spark.createDataFrame(rows, "acct string, amt int, v int").where(F.col("v") <= version)

    return at


def runtime(spark, path, mode, head):
    rt = Runtime(spark, f"{path}/meta", lambda: head[0])
    sink = TableSink(spark, f"{path}/out")
    rt.execute(TEXT.format(mode=mode), recompute_method(spark, images(spark), ["tx"]), sink)
    return rt, sink


def test_batched_misses_what_transactional_sees(spark, tmp_path):
    for mode, want in (("BATCHED", {("I", "q")}), ("PER TRANSACTION", {("I", "p"), ("D", "p"), ("I", "q"), ("U", "q")})):
        head = [0]
        rt, sink = runtime(spark, str(tmp_path / mode[:3]), mode, head)
        head[0] = 3
        done = rt.refresh("debt")
        assert done == ([3] if mode == "BATCHED" else [1, 2, 3])
        assert {(r["_kind"], r.acct) for r in sink.read("debt", done).collect()} == want
        assert rt.refresh("debt") == []


def test_states(spark, tmp_path):
    head = [0]
    rt, _ = runtime(spark, str(tmp_path), "BATCHED", head)
    rt.execute("CHANGE WATCH debt PAUSE")
    head[0] = 2
    assert rt.refresh("debt") == [] and rt.keep_from() == 0
    rt.execute("CHANGE WATCH debt RESUME")
    assert rt.refresh("debt") == [2]
    rt.execute("CHANGE WATCH debt RETIRE")
    head[0] = 3
    assert rt.keep_from() == 3
    assert rt.execute("CHANGE WATCH debt REVIVE").last == 3
    with pytest.raises(ValueError):
        rt.execute("CHANGE WATCH debt RESUME")


def test_replay_leaves_one_copy(spark, tmp_path):
    head = [0]
    rt, sink = runtime(spark, str(tmp_path), "BATCHED", head)
    head[0] = 2
    rt.methods["debt"](rt.get("debt"), 0, 2)
    sink.write("debt", 2, rt.methods["debt"](rt.get("debt"), 0, 2))  # written, then the driver was lost
    assert rt.refresh("debt") == [2]
    assert sink.read("debt", [2]).count() == 2


def test_queue(spark, tmp_path):
    q = QueueSink(spark, str(tmp_path / "q"), Metastore(spark, str(tmp_path / "m")))
    q.subscribe("w", "one")
    q.subscribe("w", "two")
    for v in (1, 2):
        q.write("w", v, spark.createDataFrame([(v,)], "x int"))
    assert q.dequeue("w", "one", [1, 2]).count() == 2
    assert q.dequeue("w", "one", [1, 2]) is None
    assert q.dequeue("w", "two", [1]).count() == 1
    assert q.purge("w", [1, 2]) == [1]
    assert q.dequeue("w", "two", [2]).count() == 1


def test_schedule(spark, tmp_path):
    head, now = [1], [1_700_000_000.0]
    rt = Runtime(spark, str(tmp_path), lambda: head[0], clock=lambda: now[0])
    rt.execute("WATCH w REFRESH EVERY 1 HOURS FROM '2023-01-01' AS select 1 as x", recompute_method(spark, images(spark), []))
    assert rt.tick() == ["w"] and rt.tick() == []
    now[0] += 3600
    assert rt.tick() == ["w"]


def test_statements():
    assert parse("REQUIRE STRICTLY INCREASING ts WITHIN acct ON tx") == Require("tx", Increasing("ts", ("acct",), True))
    with pytest.raises(ValueError):
        parse("SELECT 1")
    with pytest.raises(ValueError):
        parse("WATCH w KINDS (U) REFRESH ON COMMIT AS select 1")


def test_slots(spark, tmp_path):
    t = SlotTable(spark, str(tmp_path), "state")
    assert t.read() is None
    for v in (1, 2):
        slot = t.write(spark.createDataFrame([(v,)], "x int"))
        assert (t.version or 0) == v - 1
        t.turn(slot, v)
        assert t.read().first().x == v


def test_increasing_and_frames(spark):
    new = spark.createDataFrame([("a", 3), ("a", 4), ("b", 1), (None, 2)], "p string, t int")
    top = spark.createDataFrame([("a", 3), (None, 1)], "p string, _max int")
    assert [(r.p, r.t) for r in wn.violations(new, top, Increasing("t", ("p",))).collect()] == [("a", 3)]
    with pytest.raises(ValueError):
        wn.widest([(-1, 2)])


def test_cumulative_carry_over_refreshes(spark):
    rows = [("a", 1, 5), ("a", 2, None), ("b", 1, None), (None, 1, 2), ("a", 3, 1), (None, 2, 4), ("b", 2, 7)]
    df = spark.createDataFrame(rows, "p string, t int, v int").withColumn("v", F.col("v").cast("decimal(18,2)"))
    carry = wn.cumulative_state(df.limit(0), ["p"], ["t"], "v")
    for t in (1, 2, 3):
        new = df.where(F.col("t") == t)
        got = {(r.p, r.t): (r.run_rows, r.run_sum) for r in wn.cumulative_refresh(new, carry, ["p"], ["t"], "v").collect()}
        for (p, at), (n, s) in got.items():
            past = [x for x in rows if x[0] == p and x[1] <= at]
            known = [x[2] for x in past if x[2] is not None]
            assert n == len(past) and (s is None if not known else float(s) == sum(known))
        carry = wn.cumulative_carry(new, carry, ["p"], ["t"], "v")


def test_batch_controller():
    c = BatchController()
    assert c.observe(1.0, 1.2) == 2 and c.observe(0.9, 1.0) == 4 and c.observe(0.01, 1.0) == 2
