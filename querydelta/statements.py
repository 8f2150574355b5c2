"""Watches made from their text alone, over the scenarios' stored tables, as queries with their SQL."""

from __future__ import annotations

import uuid
from collections.abc import Callable
from dataclasses import replace

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from querydelta import workloads as w
from querydelta.database import Database
from querydelta.functions import delta as fd
from querydelta.runtime import Runtime
from querydelta.sinks import TableSink
from querydelta.sources import scenarios as sc
from querydelta.storage import release, shared_dir

QUERIES: dict[str, Callable[[SparkSession, str], DataFrame]] = {}
ORACLES: dict[str, str] = {}
UNITS = [replace(k, units=k.child in ("lineitem", "orders")) for k in w.FKS]


def store_database(spark: SparkSession, sf_dir: str, scenario: str) -> Database:
    """The store's tables at version 0 with all later commits of a scenario."""

    def write(path: str) -> None:
        db, tables = Database(spark, path), sc.store_tables(spark, sf_dir, scenario)
        for n, t in tables.items():
            db.create(n, t.at(sc.START), t.rid, sc.START)
        db.load({n: t.log for n, t in tables.items() if t.changed})

    return Database(spark, sc._stored(spark, sf_dir, f"database-{scenario}", write), UNITS)


def event_database(spark: SparkSession, sf_dir: str) -> Database:
    """The events as of day 27 with the commits of later versions."""

    def write(path: str) -> None:
        db, t = Database(spark, path), sc.events_table(spark, sf_dir, "events_mixed", 27, 31)
        db.create("events", t.at(27), t.rid, 27)
        db.load({"events": t.log})

    return Database(spark, sc._stored(spark, sf_dir, "database-events", write))


class Session:
    """A runtime whose current version the caller moves on."""

    def __init__(self, spark: SparkSession, db: Database, at: int):
        self.at = at
        self.folder = f"{shared_dir(spark)}/runtime-{uuid.uuid4().hex}"
        self.runtime = Runtime(spark, self.folder, head=lambda: self.at, db=db)
        release()

    def run(self, text: str, to: int) -> DataFrame:
        """Makes the watch now, refreshes it at version `to` and reads what its sink then holds."""
        spec = self.runtime.execute(text.format(out=f"{self.folder}/out"))
        self.at = to
        return self.runtime.sink(spec).read(spec.name, self.runtime.refresh(spec.name)).drop("_watch", "_version")


def _key(shape) -> str:
    return f"KEY ({', '.join(shape.key)}) " if shape.key else ""


def statement(name: str, shape, mode: str = "BATCHED") -> str:
    on = " and ".join(f"{a} = {b}" for e in shape.edges for a, b in e.on)
    where = " and ".join([on, *shape.filters.values()])
    return f"WATCH {name} {_key(shape)}REFRESH ON REQUEST {mode} INTO TABLE '{{out}}' AS SELECT {', '.join(shape.output)} FROM {', '.join(shape.tables)} WHERE {where}"


def _join_watch(name: str, shape, scenario: str) -> None:
    def make(spark: SparkSession, sf_dir: str) -> DataFrame:
        got = Session(spark, store_database(spark, sf_dir, scenario), sc.START).run(statement("bought", shape), sc.END)
        return fd.flat_old(got, [c for c in shape.output if c not in shape.key])

    QUERIES[name], ORACLES[name] = make, w.watch_sql(shape, scenario)


_join_watch("statement_join_mixed", w.K1, "mixed_all")
_join_watch("statement_join_units", w.K1, "ins_dirty")
_join_watch("statement_join_deletes", w.K1, "del_cascade")
_join_watch("statement_join_pair", w.PAIR, "mixed_child")

_DEBT = "SELECT user_id, sum(amt) AS total, count(*) AS n FROM events GROUP BY user_id HAVING sum(amt) < 0"


def _debt(spark: SparkSession, sf_dir: str) -> DataFrame:
    got = Session(spark, event_database(spark, sf_dir), 27).run("WATCH debt KEY (user_id) REFRESH ON REQUEST INTO TABLE '{out}' AS " + _DEBT, 31)
    return got.select("user_id", F.col("total").cast("double").alias("total"), "n", F.col("_kind").alias("kind"), F.col("_old.total").cast("double").alias("old_total"), F.col("_old.n").alias("old_n"))


QUERIES["statement_aggregate"] = _debt
_debt_sql = lambda s: f"select user_id, cast(sum(amt) as double) as total, count(*) as n from events_{s} group by user_id having sum(amt) < 0"
ORACLES["statement_aggregate"] = w.paired_sql(w.event_images_sql("events_mixed", 27, 31), _debt_sql("o"), _debt_sql("n"), ["user_id", "total", "n"], ["user_id"])


def _transactional(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Each day's entries and exits, a refresh a version from the carried state of the one before."""
    session = Session(spark, event_database(spark, sf_dir), 27)
    spec = session.runtime.execute(f"WATCH debt KEY (user_id) REFRESH ON REQUEST PER TRANSACTION INTO TABLE '{session.folder}/out' AS SELECT user_id, sum(amt) AS total FROM events GROUP BY user_id HAVING sum(amt) < 0")
    session.at = 31
    got = session.runtime.sink(spec).read("debt", session.runtime.refresh("debt"))
    return got.select(F.col("_version").cast("long").alias("ver"), "user_id", F.col("total").cast("double").alias("total"), F.col("_kind").alias("kind"), F.col("_old.total").cast("double").alias("old_total"))


QUERIES["statement_transactional"] = _transactional
_day = lambda s: f"select user_id, cast(sum(amt) as double) as total from events_{s} group by user_id having sum(amt) < 0"
ORACLES["statement_transactional"] = " union all ".join(f"select cast({v} as bigint) as ver, * from ({w.paired_sql(w.event_images_sql('events_mixed', v - 1, v), _day('o'), _day('n'), ['user_id', 'total'], ['user_id'])})" for v in range(28, 32))


_OUTER = "SELECT o_orderkey, o_totalprice, c_name FROM orders LEFT JOIN customer ON o_custkey = c_custkey AND c_acctbal < 0"


def _recomputed(spark: SparkSession, sf_dir: str) -> DataFrame:
    """A query that no method covers: both results are computed."""
    got = Session(spark, store_database(spark, sf_dir, "mixed_all"), sc.START).run("WATCH outer_rows KEY (o_orderkey) REFRESH ON REQUEST INTO TABLE '{out}' AS " + _OUTER, sc.END)
    return fd.flat_old(got, ["o_totalprice", "c_name"])


QUERIES["statement_recompute"] = _recomputed
_outer_sql = lambda s: _OUTER.replace("FROM orders", f"FROM orders{s}").replace("JOIN customer", f"JOIN customer{s}")
ORACLES["statement_recompute"] = w.paired_sql(w.images_sql(("orders", "customer"), "mixed_all"), _outer_sql("_o"), _outer_sql("_n"), ["o_orderkey", "o_totalprice", "c_name"], ["o_orderkey"])


def _together(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Three watches over one log, refreshed together; rows per watch and kind."""
    session = Session(spark, store_database(spark, sf_dir, "mixed_all"), sc.START)
    specs = [session.runtime.execute(statement(n, s).format(out=f"{session.folder}/out")) for n, s in _THREE.items()]
    session.at = sc.END
    done = session.runtime.refresh_all()
    parts = [TableSink(spark, f"{session.folder}/out").read(s.name, done[s.name]).groupBy(F.lit(s.name).alias("watch"), F.col("_kind").alias("kind")).agg(F.count("*").alias("n")) for s in specs]
    return parts[0].unionByName(parts[1]).unionByName(parts[2])


_THREE = {"in_debt": w.K1, "dear": w.PAIR, "rich": replace(w.K1, filters={"customer": "c_acctbal > 9000"})}
QUERIES["refresh_all_watches"] = _together
ORACLES["refresh_all_watches"] = " union all ".join(f"select '{n}' as watch, kind, count(*) as n from ({w.watch_sql(s, 'mixed_all')}) group by kind" for n, s in _THREE.items())
