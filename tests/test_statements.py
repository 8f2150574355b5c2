"""Watches that are known by their text alone: planning, sinks, rules, crashes, many at once."""

import random

import pytest
from pyspark.sql import functions as F

from querydelta import bag
from querydelta.analysis import analyse
from querydelta.changelog import VersionedTable, intervals_to_log
from querydelta.database import Database
from querydelta.metastore import Metastore
from querydelta.model import ForeignKey
from querydelta.operators import aggregates as ag, windows as wn
from querydelta.plans import planner
from querydelta.runtime import BatchController, Runtime
from querydelta.sinks import CallbackSink, ShapeMismatch, TableSink

FKS = [ForeignKey("line", "ord", ("l_ord",), ("o_id",), units=True), ForeignKey("ord", "cust", ("o_cust",), ("c_id",))]
SHAPES = {"line": "l_id int, l_ord int, l_qty int", "ord": "o_id int, o_cust int, o_sum decimal(10,2)", "cust": "c_id int, c_name string, c_due int"}
RID = {"line": ["l_id"], "ord": ["o_id"], "cust": ["c_id"]}
JOIN = "SELECT l_id, l_qty, o_sum, c_name FROM line, ord, cust WHERE l_ord = o_id AND o_cust = c_id AND c_due < 0"


class Shop:
    """A database with its plain images beside it."""

    def __init__(self, spark, path):
        self.spark, self.db = spark, Database(spark, f"{path}/db", FKS)
        self.now = {"cust": {i: (i, f"n{i}", i % 3 - 1) for i in range(6)}, "ord": {i: (i, i % 6, 10 * i) for i in range(8)}, "line": {i: (i, i % 8, i) for i in range(16)}}
        for t in self.now:
            self.db.create(t, self.frame(t), RID[t])
        self.images = {0: {t: dict(v) for t, v in self.now.items()}}

    def frame(self, t, rows=None):
        from decimal import Decimal

        rows = list((self.now[t] if rows is None else rows).values())
        return self.spark.createDataFrame([(a, b, Decimal(c)) if t == "ord" else (a, b, c) for a, b, c in rows], SHAPES[t])

    def commit(self, changes):
        """changes: table -> {id: new row, or None to delete}."""
        logs = {}
        for t, rows in changes.items():
            out = []
            for i, new in rows.items():
                old = self.now[t].get(i)
                kind = "D" if new is None else "U" if old else "I"
                out += [(old, "O", kind, 0)] * (old is not None) + [(new, "N", kind, 1)] * (new is not None)
                self.now[t][i] = new
                if new is None:
                    del self.now[t][i]
            df = self.frame(t, {k: r[0] for k, r in enumerate(out)})
            meta = self.spark.createDataFrame([(k, *r[1:]) for k, r in enumerate(out)], "k int, _image string, _dml string, _seq int").coalesce(1)
            pairs = [(*tuple(x), *r[1:]) for x, r in zip(df.collect(), out)]
            logs[t] = self.spark.createDataFrame(pairs, f"{SHAPES[t]}, _image string, _dml string, _seq int")
            del meta
        v = self.db.commit(logs)
        self.images[v] = {t: dict(rows) for t, rows in self.now.items()}
        return v

    def bought(self, v):
        image = self.images[v]
        return {(i, q, image["ord"][o][2], image["cust"][image["ord"][o][1]][1]) for i, o, q in image["line"].values() if image["cust"][image["ord"][o][1]][2] < 0}


def runtime(spark, shop, path, **options):
    return Runtime(spark, f"{path}/rt", db=shop.db, **options)


def watch(path, name="w", query=JOIN, key="KEY (l_id) ", mode="BATCHED", on="REQUEST"):
    return f"WATCH {name} {key}REFRESH ON {on} {mode} INTO TABLE '{path}/out' AS {query}"


def applied(before, delta):
    """The rows after a delta of (l_id, ...) rows."""
    rows = set(before)
    for r in delta.collect():
        row = (r.l_id, r.l_qty, int(r.o_sum), r.c_name)
        if r["_kind"] == "I":
            assert row not in rows
            rows.add(row)
        elif r["_kind"] == "D":
            rows.remove(row)
        else:
            rows.remove((r["_old"].l_id, r["_old"].l_qty, int(r["_old"].o_sum), r["_old"].c_name))
            rows.add(row)
    return rows


def test_text_alone_makes_a_planned_watch(spark, tmp_path):
    shop = Shop(spark, str(tmp_path))
    rt = runtime(spark, shop, str(tmp_path))
    spec = rt.execute(watch(tmp_path))
    steps = [
        ({"ord": {20: (20, 0, 5)}, "line": {30: (30, 20, 1), 31: (31, 20, 2)}}, planner.UNITS_SPLIT),
        ({"line": {32: (32, 0, 7)}}, "child's inserts"),
        ({"line": {30: None, 31: None, 32: None}, "ord": {20: None}}, planner.UNITS_SPLIT),
        ({"line": {1: (1, 1, 99), 3: None}, "ord": {21: (21, 3, 4)}}, "child's changes"),
        ({"cust": {3: (3, "m3", -4)}, "ord": {3: (3, 3, 77)}}, "general, signed"),
    ]
    for k, (change, method) in enumerate(steps, 1):
        assert shop.commit(change) == k and rt.refresh("w") == [k]
        assert rt.last_run["w"][0].method == method
        assert applied(shop.bought(k - 1), rt.sink(spec).read("w", [k])) == shop.bought(k)
    assert "signed" in rt.explain("w", 4, 5)


def test_random_commits_batched_and_by_transaction(spark, tmp_path):
    r = random.Random(4)
    shop = Shop(spark, str(tmp_path))
    rt = runtime(spark, shop, str(tmp_path))
    specs = [rt.execute(watch(tmp_path, "b")), rt.execute(watch(tmp_path, "t", mode="PER TRANSACTION"))]
    for _ in range(4):
        line, order, cust = {}, {}, {}
        for _ in range(3):
            i = r.randrange(20)
            line[i] = r.choice([None, (i, r.randrange(8), r.randrange(50))]) if i in shop.now["line"] else (i, r.randrange(8), r.randrange(50))
        order[r.randrange(8)] = (0, r.randrange(6), r.randrange(90))
        order = {i: (i, *v[1:]) for i, v in order.items()}
        cust[r.randrange(6)] = (0, "x", r.choice([-1, 1]))
        shop.commit({"line": line, "ord": order, "cust": {i: (i, f"x{r.randrange(9)}", v[2]) for i, v in cust.items()}})
    done = rt.refresh_all()
    assert done == {"b": [4], "t": [1, 2, 3, 4]}
    assert applied(shop.bought(0), rt.sink(specs[0]).read("b", [4])) == shop.bought(4)
    rows = shop.bought(0)
    for v in done["t"]:
        rows = applied(rows, rt.sink(specs[1]).read("t", [v]))
        assert rows == shop.bought(v)


def test_a_refresh_does_not_see_commits_that_land_meanwhile(spark, tmp_path, monkeypatch):
    shop = Shop(spark, str(tmp_path))
    rt = runtime(spark, shop, str(tmp_path))
    spec = rt.execute(watch(tmp_path))
    shop.commit({"line": {40: (40, 0, 1)}})
    real = rt._delta
    monkeypatch.setattr(rt, "_delta", lambda *a: (shop.commit({"line": {41: (41, 0, 2)}}), real(*a))[1])
    assert rt.refresh("w") == [1]
    assert applied(shop.bought(0), rt.sink(spec).read("w", [1])) == shop.bought(1) != shop.bought(2)
    monkeypatch.setattr(rt, "_delta", real)
    assert rt.refresh("w") == [2] and applied(shop.bought(1), rt.sink(spec).read("w", [2])) == shop.bought(2)


DUE = "SELECT o_cust, sum(o_sum) AS total, count(*) AS n, avg(o_sum) AS mean FROM ord WHERE o_id > 0 GROUP BY o_cust HAVING sum(o_sum) > 40 AND count(*) > 0"


def due(image):
    by = {}
    for i, c, s in image["ord"].values():
        if i > 0:
            by.setdefault(c, []).append(s)
    return {c: (sum(v), len(v), sum(v) / len(v)) for c, v in by.items() if sum(v) > 40}


@pytest.mark.parametrize("lost", ["sink", "carry", "none"])
def test_driver_lost_between_sink_and_commit(spark, tmp_path, lost):
    """Whatever was written when the driver was lost, a new runtime delivers the refresh once."""
    shop = Shop(spark, str(tmp_path))
    rt = runtime(spark, shop, str(tmp_path))
    spec = rt.execute(watch(tmp_path, query=DUE, key="KEY (o_cust) "))
    shop.commit({"ord": {1: (1, 1, 100), 2: None, 9: (9, 4, 3)}})
    if lost != "none":
        def dies(*_):
            raise KeyboardInterrupt

        if lost == "sink":
            rt._slots = lambda s, real=rt._slots: type("S", (), {"read_at": lambda self, v: real(s).read_at(v), "version": None, "write": dies, "turn": dies})()
        else:
            rt._save = dies
        with pytest.raises(KeyboardInterrupt):
            rt.refresh("w")
    again = runtime(spark, shop, str(tmp_path))
    assert again.recover() == {"w": 0}
    assert again.sink(spec).versions("w") == []
    assert again.refresh("w") == [1] and again.sink(spec).versions("w") == [1]
    shop.commit({"ord": {1: None, 10: (10, 2, 500)}})
    third = runtime(spark, shop, str(tmp_path))
    assert third.refresh("w") == [2]
    state = due(shop.images[0])
    for v in (1, 2):
        for r in third.sink(spec).read("w", [v]).collect():
            if r["_kind"] == "D":
                del state[r.o_cust]
            else:
                state[r.o_cust] = (int(r.total), r.n, r["mean"])
        assert state == {c: (s, n, m) for c, (s, n, m) in due(shop.images[v]).items()}


def test_many_watches_share_a_window(spark, tmp_path, monkeypatch):
    shop = Shop(spark, str(tmp_path))
    rt = runtime(spark, shop, str(tmp_path))
    specs = [rt.execute(watch(tmp_path, f"w{k}", JOIN.replace("c_due < 0", f"c_due < 0 AND l_qty >= {k}"))) for k in range(12)]
    shop.commit({"line": {50: (50, 0, 5), 51: (51, 3, 9)}})
    calls = []
    real = shop.db.tables
    monkeypatch.setattr(shop.db, "tables", lambda *a: (calls.append(a), real(*a))[1])
    assert rt.refresh_all() == {f"w{k}": [1] for k in range(12)}
    assert len(calls) == 1 and rt.plans.hits == 0
    for k, s in enumerate(specs):
        keep = lambda v: {x for x in shop.bought(v) if x[1] >= k}  # noqa: E731, B023
        assert applied(keep(0), rt.sink(s).read(s.name, [1])) == keep(1)
    shop.commit({"line": {52: (52, 0, 5)}})
    rt.refresh("w0")
    assert rt.plans.hits == 1  # planned before


def test_rules_are_held_at_refresh(spark, tmp_path):
    db = Database(spark, str(tmp_path / "db"))
    db.create("tx", spark.createDataFrame([("a", 1, 5), ("b", 4, 5)], "acct string, at int, amt int"), ["acct", "at"])
    rt = Runtime(spark, str(tmp_path / "rt"), db=db)
    rt.execute("REQUIRE STRICTLY INCREASING at WITHIN acct ON tx")
    rt.execute("REQUIRE STRICTLY INCREASING at WITHIN acct ON tx")
    assert len(rt.rules) == 1
    rt.execute(f"WATCH w KEY (acct) REFRESH ON REQUEST INTO TABLE '{tmp_path}/out' AS SELECT acct, sum(amt) AS total FROM tx GROUP BY acct")
    log = lambda rows: {"tx": spark.createDataFrame([(*r, "N", "I", 1) for r in rows], "acct string, at int, amt int, _image string, _dml string, _seq int")}
    db.commit(log([("a", 2, 1), ("c", 1, 1)]))
    assert rt.refresh("w") == [1]
    db.commit(log([("a", 3, 1), ("b", 4, 1), ("c", 1, 2)]))
    again = Runtime(spark, str(tmp_path / "rt"), db=db)
    with pytest.raises(wn.OrderViolated):
        again.refresh("w")
    assert again.get("w").last == 1
    assert {(r.acct, r["at"]) for r in spark.read.parquet(str(tmp_path / "rt/quarantine/tx")).collect()} == {("b", 4), ("c", 1)}


def test_increasing_without_partition(spark):
    from querydelta.model import Increasing

    new = spark.createDataFrame([(5,), (6,), (6,), (None,), (3,)], "t int")
    top = spark.createDataFrame([(4,)], "_max int")
    assert sorted(str(r.t) for r in wn.violations(new, top, Increasing("t")).collect()) == ["3", "6", "None"]
    assert sorted(str(r.t) for r in wn.violations(new, top, Increasing("t", strict=False)).collect()) == ["3", "None"]


def test_set_takes_only_what_fits(spark, tmp_path):
    shop = Shop(spark, str(tmp_path))
    rt = runtime(spark, shop, str(tmp_path))
    rt.execute(watch(tmp_path))
    assert rt.execute("CHANGE WATCH w SET kinds = 'i,d'").kinds == ("I", "D")
    assert rt.execute("CHANGE WATCH w SET mode = 'transactional'").mode == "transactional"
    for bad in ("mode = 'sometimes'", "kinds = 'X'", "every = 0", "refresh = 'never'", "last = 3"):
        with pytest.raises(ValueError):
            rt.execute(f"CHANGE WATCH w SET {bad}")
    with pytest.raises(ValueError):
        rt.execute("WATCH x REFRESH ON REQUEST AS SELECT a FROM nowhere")


def test_on_commit_waits_as_long_as_pays(spark, tmp_path):
    shop = Shop(spark, str(tmp_path))
    rt = runtime(spark, shop, str(tmp_path))
    spec = rt.execute(watch(tmp_path, on="COMMIT"))
    rt.adaptive("w", BatchController(size=2, fixed_s=1e9))
    ran = []
    for k in range(1, 8):
        shop.commit({"line": {60 + k: (60 + k, 0, k)}})
        ran.append(rt.committed() == ["w"])
    assert ran == [False, True, False, False, False, True, False] and rt.last_run["w"][2] >= 0
    assert rt.sink(spec).versions("w") == [2, 6] and rt.keep_from() == 6


def test_images_by_snapshot_and_log(spark, tmp_path):
    shop = Shop(spark, str(tmp_path))
    for k in range(3):
        shop.commit({"line": {k: None, 70 + k: (70 + k, 1, 1)}, "cust": {k: (k, "z", 0)}})
    get = lambda t, v: {tuple(r) for r in shop.db.image(t, v).collect()}
    for v in range(4):
        assert get("line", v) == set(shop.images[v]["line"].values())
    shop.db.snapshot("line")
    assert get("line", 3) == set(shop.images[3]["line"].values())
    shop.db.forget_before(3)
    with pytest.raises(RuntimeError):
        shop.db.image("line", 2)


def test_what_a_select_is(spark):
    cols = {"line": ["l_id", "l_ord", "l_qty"], "ord": ["o_id", "o_cust", "o_sum"], "cust": ["c_id", "c_name", "c_due"]}
    look = lambda q, key=(): analyse(spark, q, cols.__getitem__, key, FKS)
    got = look("SELECT c.c_name, l.l_id FROM cust c JOIN ord o ON o.o_cust = c.c_id JOIN line l ON l.l_ord = o.o_id WHERE c.c_due < 0 AND c_name LIKE 'a%' AND o_sum > 3", ("l_id",)).join
    assert got.tables[0] == "line" and set(got.tables) == set(cols) and got.key == ("l_id",)
    assert got.filters.keys() == {"cust", "ord"} and {frozenset(p) for e in got.edges for p in e.on} == {frozenset(("o_cust", "c_id")), frozenset(("l_ord", "o_id"))}
    a = look("SELECT o_cust, sum(o_sum) AS s FROM ord GROUP BY o_cust HAVING avg(o_sum) > 2").aggregate
    assert (a.table, a.group, a.value, a.outputs) == ("ord", ("o_cust",), "o_sum", (("s", "sum"),)) and "{avg}" in a.having
    for q in ("SELECT l_id FROM line WHERE EXISTS (SELECT 1 FROM ord)", "SELECT l_id + 1 AS x FROM line", "SELECT l_id FROM line LEFT JOIN ord ON l_ord = o_id", "SELECT l_id FROM line, ord WHERE l_ord < o_id",
              "SELECT o_cust, max(o_sum) AS m FROM ord GROUP BY o_cust", "SELECT l_id FROM line UNION ALL SELECT o_id FROM ord"):
        got = look(q)
        assert got.join is None and got.aggregate is None and got.reason and set(got.tables) <= set(cols)


def test_facts_survive_a_lost_writer(spark, tmp_path):
    m = Metastore(spark, str(tmp_path))
    m.put("w", {"v": 1})
    real = m._fs

    class Dies:
        def __getattr__(self, n):
            return getattr(real, n)

        def rename(self, *_):
            raise KeyboardInterrupt

    m._fs = Dies()
    with pytest.raises(KeyboardInterrupt):
        m.put("w", {"v": 2})
    assert Metastore(spark, str(tmp_path)).get("w") == {"v": 1} and Metastore(spark, str(tmp_path)).names() == ["w"]
    m._fs = real
    m.put("w", {"v": 3})
    assert m.get("w") == {"v": 3} and m.get("other") is None


def test_other_shapes_are_refused(spark, tmp_path):
    sink = TableSink(spark, str(tmp_path / "out"), Metastore(spark, str(tmp_path / "m")))
    sink.write("w", 1, spark.createDataFrame([(1,)], "x int"))
    with pytest.raises(ShapeMismatch):
        sink.write("w", 2, spark.createDataFrame([("1",)], "x string"))


def test_callbacks_get_rows_and_keys(spark, tmp_path):
    delta = spark.createDataFrame([(1, "I"), (2, "D"), (3, "I")], "x int, _kind string").coalesce(1)
    at = str(tmp_path)
    CallbackSink(lambda r: open(f"{at}/{r['x']}", "w").write(r["_message"])).write("w", 7, delta)
    CallbackSink(on_batch=lambda rows: open(f"{at}/batch", "w").write(",".join(str(r["x"]) for r in rows))).write("w", 7, delta)
    keys = [open(f"{at}/{x}").read() for x in (1, 2, 3)]
    assert len(set(keys)) == 3 and all(k.startswith("w/7/") for k in keys) and open(f"{at}/batch").read() == "1,2,3"
    with pytest.raises(ValueError):
        CallbackSink()


def test_versions_over_a_hundred_and_open_ends(spark):
    h = spark.createDataFrame([(1, 0, 120), (2, 100, None), (3, 0, 99), (4, 0, None)], "k int, _from int, _to int")
    log = intervals_to_log(h, ["k"])
    assert {(r.k, r["_image"], r["_ver"]) for r in log.collect()} == {(1, "O", 120), (2, "N", 100), (3, "O", 99)}
    t = VersionedTable("t", h, log, ["k"], 0, h)
    assert {r.k for r in t.at(110).collect()} == {1, 2, 4} and {r.k for r in t.at(10**6).collect()} == {2, 4}


@pytest.mark.parametrize("kind,values", [("double", [0.004, 0.004, 1e17]), ("decimal(20,6)", ["0.004", "0.000001"]), ("int", [2**31 - 1, 5]), ("bigint", [10**17, 10**17])])
def test_sums_keep_their_scale(spark, kind, values):
    from decimal import Decimal

    rows = spark.createDataFrame([("g", str(v)) for v in values], "g string, v string").withColumn("v", F.col("v").cast(kind))
    s = ag.state(rows, ["g"], "v")
    assert s.first().total == sum(Decimal(str(v)) if kind == "double" else Decimal(v) for v in values)
    gone = ag.delta_state(bag.signed(rows, -1), ["g"], "v")
    assert ag.merged(s, gone, ["g"]).count() == 0
    left = ag.merged(s, ag.delta_state(bag.signed(rows.limit(1), -1), ["g"], "v"), ["g"]).first()
    assert left.n_rows == len(values) - 1


def test_watch_names_are_no_tables(spark, tmp_path):
    shop = Shop(spark, str(tmp_path))
    runtime(spark, shop, str(tmp_path)).execute(watch(tmp_path, "not_a_table"))
    assert not spark.catalog.tableExists("not_a_table")


def test_large_tables_come_first(spark):
    from querydelta.operators import joins
    from querydelta.plans import algebra
    from querydelta.workloads import K1

    order = joins.order_tables(K1, {}, {"lineitem": 600, "orders": 150, "customer": 15})
    assert order == ["lineitem", "orders", "customer"]
    terms = algebra.telescope(order, {"lineitem", "orders"}, "chg", "old", "new")
    assert all(t.of("lineitem") != "old" for t in terms)  # the largest never needs its past image
    assert joins.choose_form({"a": 1, "b": 2}, "a", "b") == "old_left" and joins.choose_form({"a": 2, "b": 1}, "a", "b") == "old_right"


@pytest.mark.parametrize("probe", ["empty", "count", "observe"])
def test_probes_find_lone_children(spark, tmp_path, probe):
    from querydelta.operators import fk

    clean = spark.createDataFrame([(1, True), (2, True)], "x int, _unit boolean")
    assert fk._none_lone(clean, probe) and not fk._none_lone(clean.union(spark.createDataFrame([(3, False)], clean.schema)), probe)


def test_planner_takes_each_method(spark):
    from dataclasses import replace

    from querydelta import workloads as w

    units = [replace(k, units=k.child in ("lineitem", "orders")) for k in w.FKS]
    one = [replace(k, units=k.child == "lineitem") for k in w.FKS]
    none = spark.range(0).selectExpr("id", "'N' as _image", "'I' as _dml", "0L as _ver", "0 as _seq")
    tables = {t: VersionedTable(t, none.select("id"), none, ["id"], 0, changed=t != "customer") for t in w.K1.tables}
    every = {t: VersionedTable(t, none.select("id"), none, ["id"], 0) for t in w.CHAIN5.tables}
    pick = lambda kind, keys=one, shape=w.K1, t=tables, **known: planner.choose(shape, t, keys, {x: set(kind) for x in shape.tables if t[x].changed}, **known).method
    assert pick("I") == planner.UNITS_SPLIT and pick("D") == planner.UNITS_SPLIT
    assert pick("I", dirty_share=0.9) == pick("I", w.FKS) == "child's inserts"
    assert pick("I", units_hold=True) == pick("D", units_hold=True) == planner.UNITS_ONLY
    assert pick("I", units, w.CHAIN5, every) == planner.UNITS_CHAIN
    assert "D" not in pick("D", w.FKS) and pick("I", []) == "general, inserts" and pick("ID", []) == "general, signed"
    assert pick("I", delta_share=0.5) == planner.RECOMPUTE
    cache = planner.PlanCache()
    for share in (0.0, 0.1, 0.9):
        cache.choose(w.K1, tables, one, {t: {"I"} for t in ("lineitem", "orders")}, dirty_share=share)
    assert len(cache.plans) == 2 and cache.hits == 1
