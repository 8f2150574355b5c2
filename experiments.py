"""The refresh experiments: sweeps over delta size, lone child rows, past images, mixes and frequency.

    python experiments.py [FILE [SWEEP...]]     at BENCH_SF_DIR, as JSON to FILE (after each sweep) or the screen

Tables, logs and images are files, as a database has them.  Every measurement starts from them: kept
frames are dropped before it, each method nets its own log, and a run that is not counted precedes
the first of each sweep.  Figures are medians of REPEATS runs, seconds of one refresh unless said.
"""

from __future__ import annotations

import json
import os
import statistics
import sys
import time
import uuid
from collections.abc import Callable

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from querydelta import workloads as w
from querydelta.carry import SlotTable
from querydelta.changelog import BUCKET, ChangeLog, VersionedTable, intervals_to_log
from querydelta.model import JoinShape
from querydelta.operators import fk, joins
from querydelta.plans import algebra
from querydelta.sources.scenarios import RID
from querydelta.storage import release, shared_dir

SF = os.environ.get("BENCH_SF_DIR", "/root/testdata/sf0.1")
REPEATS = 3
#: Orders of a sweep are those of one residue of this; a step is a hundredth or so of 0.1 %.
MODULO = 1500


def session() -> SparkSession:
    cpus = os.environ.get("BENCH_CPUS", "4")
    spark = SparkSession.builder.master(f"local[{cpus}]").config("spark.sql.shuffle.partitions", "8").config("spark.ui.enabled", "false").config("spark.ui.showConsoleProgress", "false").config("spark.driver.memory", "8g").config("spark.sql.session.timeZone", "UTC").getOrCreate()
    spark.sparkContext.setLogLevel("ERROR")
    return spark


def seconds(df: DataFrame) -> float:
    t = time.time()
    df.write.format("noop").mode("overwrite").save()
    return time.time() - t


class Stored:
    """A store whose orders and lines come at versions that expressions tell; 0 is before the window."""

    def __init__(self, spark: SparkSession, order: str, line: str, updated: str = "1 = 0", last: int = 1):
        """order, line: version of a row; updated: lines whose quantity grows at version 1."""
        self.spark, self.last, self.path = spark, last, f"{shared_dir(spark)}/sweep-{uuid.uuid4().hex}"
        base = {t: spark.read.parquet(f"{SF}/{t}.parquet") for t in ("orders", "lineitem", "customer")}
        stamp = lambda t, e: base[t].withColumn("_from", F.expr(e).cast("int")).withColumn("_to", F.lit(None).cast("int"))
        past = {"orders": stamp("orders", order), "customer": stamp("customer", "0")}
        lines = stamp("lineitem", line)
        again = F.expr(updated) & (F.col("_from") == 0)
        past["lineitem"] = lines.withColumn("_to", F.when(again, 1)).unionByName(lines.where(again).withColumn("l_quantity", F.col("l_quantity") + 1).withColumn("_from", F.lit(1)))
        self.rows = {}
        for t, history in past.items():
            history.write.parquet(f"{self.path}/{t}/history")
            history = spark.read.parquet(f"{self.path}/{t}/history")
            VersionedTable(t, history, history, RID[t], 0, history).at(last).write.parquet(f"{self.path}/{t}/now")
            log = intervals_to_log(history, RID[t])
            if t != "customer":
                ChangeLog(spark, f"{self.path}/{t}/log").append(log)
                self.rows[t] = spark.read.parquet(f"{self.path}/{t}/log").count()

    def tables(self, lo: int = 0, hi: int | None = None) -> dict[str, VersionedTable]:
        release()
        hi = self.last if hi is None else hi
        out = {}
        for t in ("orders", "lineitem", "customer"):
            past = self.spark.read.parquet(f"{self.path}/{t}/history")
            now = self.spark.read.parquet(f"{self.path}/{t}/now") if hi == self.last else VersionedTable(t, past, past, RID[t], lo, past).at(hi)
            changed = t != "customer"
            log = ChangeLog(self.spark, f"{self.path}/{t}/log").window(lo, hi) if changed else intervals_to_log(past, RID[t]).limit(0)
            out[t] = VersionedTable(t, now, log, RID[t], lo, past, changed=changed, log_rows=self.rows.get(t, 0))
            if changed:
                out[t].persist()
        return out


Method = Callable[[dict[str, VersionedTable]], DataFrame]
_run = lambda plan, via="query", shape=w.K1: lambda t: algebra.run(plan(shape, t), shape, t, via)
METHODS: dict[str, Method] = {
    "recompute": lambda t: algebra.recompute(w.K1, t),
    "general": _run(joins.refresh_inserts),
    "general, stored past image": _run(joins.refresh_inserts, "version"),
    "one term on keys": _run(fk.insert_single),
    "unit split, one plan": lambda t: fk.units_split(w.K1, t, w.UNIT),
    "unit split, two steps": lambda t: fk.units_split(w.K1, t, w.UNIT, one_plan=False),
    "units only": lambda t: fk.units_only(w.K1, t, w.UNIT),
}


def measured(stored: Stored, methods: dict[str, Method], repeats: int, lo: int = 0, hi: int | None = None, narrow: bool = True) -> dict[str, float]:
    """Methods take turns, so that a slow moment of the machine doesn't hit one of them only."""
    times: dict[str, list[float]] = {m: [] for m in methods}
    for _ in range(repeats):
        for name, method in methods.items():
            tables = stored.tables(lo, hi)
            t = time.time()
            seconds(method(algebra.narrowed(w.K1, tables) if narrow else tables))
            times[name].append(time.time() - t)
    release()
    return {m: round(statistics.median(v), 3) for m, v in times.items()}


def counters(stored: Stored, methods: dict[str, Method]) -> dict[str, dict[str, int]]:
    """Per method: rows and bytes read, shuffle bytes and stages of one refresh, by Spark's own counts."""
    sc, out = stored.spark.sparkContext, {}
    store, none = sc._jsc.sc().statusStore(), sc._gateway.new_array(sc._gateway.jvm.double, 0)

    def stages() -> dict[tuple[int, int], tuple[int, int, int]]:
        found = store.stageList(None, False, False, none, None)
        return {(s.stageId(), s.attemptId()): (s.inputRecords(), s.inputBytes(), s.shuffleWriteBytes()) for s in (found.apply(i) for i in range(found.size()))}

    for name, method in methods.items():
        df, before = method(algebra.narrowed(w.K1, stored.tables())), stages()
        seconds(df)
        time.sleep(0.3)  # the counts arrive a moment later
        new = [v for k, v in stages().items() if k not in before]
        out[name] = {"rows_read": sum(v[0] for v in new), "bytes_read": sum(v[1] for v in new), "shuffle_bytes": sum(v[2] for v in new), "stages": len(new)}
    release()
    return out


def inserted(spark: SparkSession, step: int, dirty_percent: int = 0) -> Stored:
    """100 * step orders (at sf0.1) with their lines new at version 1, and lines of older orders, so many
    that they are dirty_percent of the unit lines."""
    new = f"% {MODULO} < {step}"
    late = f"pmod(xxhash64(l_orderkey, l_linenumber, l_extendedprice), {100 * MODULO}) < {step * dirty_percent}"
    return Stored(spark, f"if(o_orderkey {new}, 1, 0)", f"if(l_orderkey {new} or {late}, 1, 0)")


def delta_sizes(spark: SparkSession, steps: list[int], repeats: int = REPEATS) -> list[dict]:
    out = []
    for step in steps:
        s = inserted(spark, step)
        if not out:
            measured(s, METHODS, 1)
        t = measured(s, METHODS, repeats)
        out.append({"orders": 100 * step, "log_rows": s.rows, "seconds": t, "general_over_one_term": round(t["general"] / t["one term on keys"], 2), "one_term_over_unit_split": round(t["one term on keys"] / t["unit split, one plan"], 2), "general_over_stored_past": round(t["general"] / t["general, stored past image"], 2), "recompute_over_one_term": round(t["recompute"] / t["one term on keys"], 2)})
        if step == steps[-1]:
            plans = {"general": joins.refresh_inserts(w.K1, s.tables()), "one term on keys": fk.insert_single(w.K1, s.tables())}
            out[-1]["plans"] = {n: {"terms": len(p.terms), "past_images": p.past_images} for n, p in plans.items()}
            out[-1]["counters"] = counters(s, METHODS)
    return out


def dirty_shares(spark: SparkSession, percents: list[int], repeats: int = REPEATS) -> list[dict]:
    some, out = {m: METHODS[m] for m in ("one term on keys", "unit split, one plan", "unit split, two steps")}, []
    for p in percents:
        s = inserted(spark, 10, p)
        if not out:
            measured(s, some, 1)
        t = measured(s, some, repeats)
        out.append({"unmatched_percent": p, "seconds": t, "one_term_over_split": round(t["one term on keys"] / t["unit split, one plan"], 2)})
    return out


def dirty_transactions(spark: SparkSession, percents: list[int], transactions: int = 10) -> list[dict]:
    """Seconds of all refreshes, one per transaction of 100 orders; of `percents` of the transactions half
    as many lines again belong to older orders."""
    some, out = {m: METHODS[m] for m in ("one term on keys", "unit split, two steps")}, []
    at = f"if(o_orderkey % {MODULO} < {transactions}, 1 + o_orderkey % {MODULO}, 0)"
    for p in percents:
        dirty = transactions * p // 100
        late = f"pmod(xxhash64(l_orderkey, l_linenumber, l_extendedprice), {2 * MODULO})"
        line = f"case when l_orderkey % {MODULO} < {transactions} then 1 + l_orderkey % {MODULO} when {late} < {dirty} then 1 + {late} else 0 end"
        s = Stored(spark, at, line, last=transactions)
        total = dict.fromkeys(some, 0.0)
        for v in range(transactions):
            for m, t in measured(s, some, 1, v, v + 1).items():
                total[m] += t
        out.append({"dirty_transactions_percent": p, "seconds": {m: round(t, 3) for m, t in total.items()}, "one_term_over_split": round(total["one term on keys"] / total["unit split, two steps"], 2)})
    return out


def frequencies(spark: SparkSession, transactions: int, batches: list[int]) -> list[dict]:
    """Total seconds of all refreshes over one-order transactions, by how many a refresh takes in."""
    new = f"case when o_orderkey < 15 * {transactions} and o_orderkey % 15 = 0 then 1 + o_orderkey div 15 else 0 end"
    s = Stored(spark, new, new.replace("o_orderkey", "l_orderkey"), last=transactions)
    single, out = {"one term on keys": METHODS["one term on keys"]}, []
    empty = measured(s, single, REPEATS, transactions, transactions)["one term on keys"]
    for b in batches:
        total = sum(measured(s, single, 1, lo, min(transactions, lo + b))["one term on keys"] for lo in range(0, transactions, b))
        n = -(-transactions // b)
        # a change waits for the rest of its batch, on average half of it, and then for the refresh
        out.append({"batch": b, "refreshes": n, "seconds": round(total, 3), "empty_refresh_seconds": empty, "delay_transactions": (b - 1) / 2, "delay_seconds": round(total / n, 3)})
    return out


def inserts_and_updates(spark: SparkSession, steps: list[int], repeats: int = REPEATS) -> list[dict]:
    """New orders with lines, and as many lines updated in place: two terms on keys against the general
    signed expression and the one in two phases."""
    methods: dict[str, Method] = {"recompute": METHODS["recompute"], "general, signed": _run(joins.refresh_signed), "general, two phases": _run(joins.refresh_mixed), "two terms on keys": _run(fk.mixed)}
    out = []
    for step in steps:
        new = f"% {MODULO} < {step}"
        s = Stored(spark, f"if(o_orderkey {new}, 1, 0)", f"if(l_orderkey {new}, 1, 0)", updated=f"l_orderkey % {MODULO} between 700 and {699 + step}")
        if not out:
            measured(s, methods, 1)
        t = measured(s, methods, repeats)
        out.append({"orders": 100 * step, "seconds": t, "signed_over_two_terms": round(t["general, signed"] / t["two terms on keys"], 2)})
    return out


def past_image_forms(spark: SparkSession, steps: list[int], repeats: int = REPEATS) -> list[dict]:
    """Two tables: past image of either, or of none; and the past image read of touched keys only."""

    def near(form: str, via: str) -> Method:
        def run(t: dict[str, VersionedTable]) -> DataFrame:
            return algebra.run(joins.two_way(PAIR, t, form), PAIR, t, via)

        return run

    def selective(via: str) -> Method:
        """Images cut to the keys of either log first: what an index would find."""

        def run(t: dict[str, VersionedTable]) -> DataFrame:
            keys = t["orders"].chg().select(F.col("o_orderkey").alias("k")).union(t["lineitem"].chg().select("l_orderkey")).distinct()
            cut = {}
            for n, c in (("orders", "o_orderkey"), ("lineitem", "l_orderkey")):
                cut[n] = t[n].cut(c, keys)
                if via == "version":
                    cut[n].history = t[n].history.join(F.broadcast(keys), F.col(c) == F.col("k"), "left_semi")  # keys of one small delta
            return algebra.run(joins.two_way(PAIR, cut, "old_left"), PAIR, cut, via)

        return run

    methods = {"past orders": near("old_left", "query"), "past lines": near("old_right", "query"), "none": near("no_old", "query"), "past orders, stored": near("old_left", "version"), "touched keys, derived": selective("query"), "touched keys, stored": selective("version")}
    PAIR: JoinShape = JoinShape(("orders", "lineitem"), w.PAIR.edges, w.PAIR.output, w.PAIR.key, w.PAIR.filters)
    out = []
    for step in steps:
        s = inserted(spark, step)
        if not out:
            measured(s, methods, 1, narrow=False)
        out.append({"orders": 100 * step, "seconds": measured(s, methods, repeats, narrow=False)})
    return out


def carry_cleanup(spark: SparkSession, repeats: int = REPEATS) -> dict:
    """A carried table renewed: by writing the idle slot and turning to it, or by deleting what went and
    adding what came in place."""
    rows = spark.read.parquet(f"{SF}/events.parquet").groupBy("user_id").agg(F.max("ts").alias("ts"), F.max("value").alias("value"))
    folder = f"{shared_dir(spark)}/carry-{uuid.uuid4().hex}"
    slots, table = SlotTable(spark, folder, "slots"), f"{folder}/deleted"
    slots.turn(slots.write(rows), 0)
    rows.withColumn(BUCKET, F.pmod("user_id", F.lit(8))).write.partitionBy(BUCKET).parquet(table)
    new = rows.where("user_id % 4 = 1").withColumn("value", F.col("value") + 1)

    def turned(k: int) -> None:
        now = slots.read()
        slots.turn(slots.write(now.join(new.select("user_id"), "user_id", "left_anti").unionByName(new)), k)

    def deleted(k: int) -> None:
        kept = spark.read.parquet(table).join(new.select("user_id"), "user_id", "left_anti")
        kept.write.mode("overwrite").partitionBy(BUCKET).parquet(f"{table}-kept")  # deletion rewrites files
        spark.read.parquet(f"{table}-kept").unionByName(new.withColumn(BUCKET, F.pmod("user_id", F.lit(8)).cast("int"))).write.mode("overwrite").partitionBy(BUCKET).parquet(table)

    out = {}
    for name, f in (("two slots", turned), ("delete and add", deleted)):
        f(0)
        times = []
        for k in range(repeats):
            t = time.time()
            f(k + 1)
            times.append(time.time() - t)
        out[name] = round(statistics.median(times), 3)
    return out


def short(spark: SparkSession) -> dict:
    """Points of the sweeps, for the bench."""
    return {"delta_sizes": delta_sizes(spark, [1, 10], 2), "dirty_shares": dirty_shares(spark, [0, 50, 100], 2)}


SWEEPS: dict[str, Callable[[SparkSession], object]] = {
    "dirty_shares": lambda spark: dirty_shares(spark, list(range(0, 101, 20))),
    "delta_sizes": lambda spark: delta_sizes(spark, list(range(1, 11))),
    "frequencies": lambda spark: frequencies(spark, 700, [10, 20, 50, 100, 200, 700]),
    "past_image_forms": lambda spark: past_image_forms(spark, [1, 4, 7, 10]),
    "inserts_and_updates": lambda spark: inserts_and_updates(spark, [1, 4, 7, 10]),
    "carry_cleanup": carry_cleanup,
    "dirty_transactions": lambda spark: dirty_transactions(spark, list(range(0, 101, 20))),
}


def everything(spark: SparkSession, save: Callable[[dict], None] = lambda _: None, names: list[str] | None = None) -> dict:
    """All sweeps, or those named; `save` gets what there is after each."""
    out: dict = {"sf": SF, "cpus": os.environ.get("BENCH_CPUS", "4"), "repeats": REPEATS}
    for name in names or SWEEPS:
        out[name] = SWEEPS[name](spark)
        save(out)
    return out


def _to_file(path: str) -> Callable[[dict], None]:
    def save(found: dict) -> None:
        with open(path, "w") as f:
            f.write(json.dumps(found, indent=1) + "\n")

    return save


if __name__ == "__main__":
    if len(sys.argv) > 1:
        everything(session(), _to_file(sys.argv[1]), sys.argv[2:] or None)
    else:
        print(json.dumps(everything(session()), indent=1))
