"""Random scenarios over literal tables: every method gives the delta of its definition."""

import random

import pytest
from pyspark.sql import functions as F

from querydelta import bag
from querydelta.changelog import PastImageUnavailable, VersionedTable, intervals_to_log, net, window
from querydelta.model import Edge, ForeignKey, JoinShape
from querydelta.operators import fk, joins
from querydelta.plans import algebra, planner
from querydelta.plans.algebra import closed_choices

SHAPE = JoinShape(("a", "b"), (Edge("a", "b", (("a_b", "b_id"),)),), ("a_id", "a_v", "b_v"), ("a_id",))
KEY = ForeignKey("a", "b", ("a_b",), ("b_id",))


def table(spark, name, rows, columns, rid, lo=0, hi=9, changed=True):
    history = spark.createDataFrame(rows, f"{columns}, _from int, _to int")
    current = history.where((F.col("_from") <= hi) & (F.col("_to") > hi)).drop("_from", "_to")
    return VersionedTable(name, current, window(intervals_to_log(history, rid), lo, hi), rid, lo, history, changed=changed)


def store(spark, seed, parents_change):
    r = random.Random(seed)
    b, a = [], []
    for i in range(6):
        born, died = r.choice([0, 0, 3]), 99
        if parents_change and born == 0 and r.random() < 0.5:
            b += [(i, "x", born, 5), (i, "y", 5, died)]
        else:
            b.append((i, "x", born, died))
    for i in range(14):
        p = r.randrange(6)
        born = max(r.choice([0, 0, 2, 4]), min(x[2] for x in b if x[0] == p))
        if r.random() < 0.3:
            a += [(i, p, 1, born, 6), (i, p, 2, 6, r.choice([8, 99]))]
        else:
            a.append((i, p, 1, born, r.choice([7, 99, 99])))
    return {"a": table(spark, "a", a, "a_id int, a_b int, a_v int", ["a_id"]), "b": table(spark, "b", b, "b_id int, b_v string", ["b_id"])}


def as_set(df):
    return sorted(map(str, df.collect()))


@pytest.mark.parametrize("seed,parents", [(1, False), (2, True)])
def test_methods_agree(spark, seed, parents):
    t = store(spark, seed, parents)
    truth = as_set(algebra.recompute(SHAPE, t))
    for plan in (joins.two_way(SHAPE, t, "old_left"), joins.two_way(SHAPE, t, "no_old"), joins.refresh_mixed(SHAPE, t), joins.refresh_signed(SHAPE, t), fk.guarded_mixed(SHAPE, t, [KEY])):
        assert as_set(algebra.run(plan, SHAPE, t)) == truth, plan
    assert fk.parent_touched(t, [KEY]).isEmpty() is not parents


def test_bag_minus_keeps_copies(spark):
    left = spark.createDataFrame([("p",), ("p",), ("q",)], "v string")
    right = spark.createDataFrame([("p",), ("q",)], "v string")
    assert [r.v for r in bag.bag_minus(left, right).collect()] == ["p"]


def test_net_drops_what_comes_and_goes(spark):
    history = spark.createDataFrame([(1, 5, 0, 3), (1, 6, 3, 99), (2, 1, 2, 4), (3, 7, 0, 2), (3, 8, 2, 5), (3, 7, 5, 99), (4, 9, 0, 6)], "id int, v int, _from int, _to int")
    got = {(r.id, r.v, r._w) for r in net(window(intervals_to_log(history, ["id"]), 0, 9), ["id"]).collect()}
    assert got == {(1, 5, -1), (1, 6, 1), (4, 9, -1)}


def test_window_is_half_open(spark):
    history = spark.createDataFrame([(1, 3, 99), (2, 5, 99)], "id int, _from int, _to int")
    assert [r.id for r in window(intervals_to_log(history, ["id"]), 3, 5).collect()] == [2]


def test_key_change_stays_two_rows(spark):
    rows = spark.createDataFrame([(1, "a", -1), (2, "a", 1), (3, "b", -1), (3, "c", 1), (None, "n", -1), (None, "m", 1)], "k int, v string, _w long")
    assert sorted((r["_kind"], r.k or 0) for r in bag.pair_updates(rows, ["k"]).collect()) == [("D", 1), ("I", 2), ("U", 0), ("U", 3)]


def test_purged_history_falls_back(spark):
    t = store(spark, 3, True)["b"]
    t.kept = 5
    with pytest.raises(PastImageUnavailable):
        t.at(0)
    assert as_set(t.image("old", "version")) == as_set(t.old())


def test_choices_of_chain_and_star():
    assert len(closed_choices("t1", {"t1": ["t2"], "t2": ["t3"]})) == 3
    assert len(closed_choices("c", {"c": ["p", "q", "r"]})) == 8


def test_planner_reasons(spark):
    t = store(spark, 4, False)
    assert planner.choose(SHAPE, t, [KEY], {}).method == "nothing"
    assert planner.choose(SHAPE, t, [KEY], {"a": {"I"}}).method == "child's inserts"
    assert len(planner.choose(SHAPE, t, [KEY], {"a": {"D"}, "b": {"D"}}).terms) == 2
    no_cascade = ForeignKey("a", "b", ("a_b",), ("b_id",), cascade=False)
    assert planner.choose(SHAPE, t, [no_cascade], {"b": {"D"}}).terms == ()
    assert planner.choose(SHAPE, t, [], {"a": {"I", "D"}}, {"a": 10, "b": 99}).method == "two-way, old_left"
    assert planner.choose(SHAPE, t, [KEY], {"a": {"I"}}, delta_share=0.9).method == "recompute"


@pytest.mark.parametrize("via", ["query", "version"])
def test_large_deltas_are_recomputed(spark, via):
    t = store(spark, 2, True)
    truth = as_set(algebra.recompute(SHAPE, t))
    plan = planner.choose(SHAPE, t, [KEY], {"a": {"I", "D", "U"}, "b": {"I", "U"}}, delta_share=0.9)
    assert plan.method == "recompute" and truth
    assert as_set(algebra.run(plan, SHAPE, t, via)) == truth
    unpaired = algebra.run(plan, SHAPE, t, via, paired=False)
    assert as_set(bag.pair_updates(unpaired, list(SHAPE.key))) == truth
