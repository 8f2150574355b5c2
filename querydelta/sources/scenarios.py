"""Change scenarios derived from the given tables' keys by arithmetic only.

Each table becomes rows with an interval [_from, _to) of commit versions.  The same SELECT text runs
in Spark and in any other SQL engine (only integer division is spelled differently), so that images
and logs need no shared files.  0 means present at the start, 99 never removed; windows are (0, 12].

The engine reads stored tables: on first use a session writes each scenario's history, its log and
the current image of a version to the shared storage, as a database would hold them.
"""

from __future__ import annotations

import re
import uuid
from collections.abc import Callable
from dataclasses import dataclass

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from querydelta.carry import SlotTable
from querydelta.changelog import BUCKET, ChangeLog, VersionedTable, intervals_to_log, window
from querydelta.metastore import Metastore
from querydelta.storage import release, shared_dir

START, END, NEVER = 0, 12, 99
RID = {
    "region": ["r_regionkey"], "nation": ["n_nationkey"], "customer": ["c_custkey"], "orders": ["o_orderkey"],
    "lineitem": ["l_orderkey", "l_linenumber", "l_extendedprice"], "part": ["p_partkey"], "supplier": ["s_suppkey"],
    "events": ["event_id"], "documents": ["doc_id"], "labels": ["doc_id"], "embeddings": ["vec_id"],
}
COLUMNS = {
    "customer": "c_custkey, c_name, c_nationkey, c_acctbal, c_mktsegment",
    "orders": "o_orderkey, o_custkey, o_orderstatus, o_totalprice, o_orderdate, o_orderpriority",
    "lineitem": "l_orderkey, l_partkey, l_suppkey, l_linenumber, l_quantity, l_extendedprice, l_discount, l_tax, l_returnflag, l_linestatus, l_shipdate",
}


@dataclass(frozen=True)
class Store:
    """Which rules a scenario switches on."""

    new: bool = False
    dirty: bool = False
    gone: bool = False
    line_updates: bool = False
    parent_updates: bool = False

    @property
    def changed(self) -> set[str]:
        every = self.new or self.gone
        return {t for t, on in (("customer", every or self.parent_updates), ("orders", every or self.parent_updates), ("lineitem", every or self.dirty or self.line_updates)) if on}


STORES = {
    "ins_units": Store(new=True),
    "ins_dirty": Store(new=True, dirty=True),
    "del_cascade": Store(gone=True),
    "mixed_child": Store(new=True, dirty=True, gone=True, line_updates=True),
    "mixed_all": Store(new=True, dirty=True, gone=True, line_updates=True, parent_updates=True),
}


def _div(a: str, b: int, spark: bool) -> str:
    return f"({a} div {b})" if spark else f"({a} // {b})"


def interval_sql(table: str, name: str, spark: bool) -> str:
    """SELECT of a table's columns with _from and _to under a scenario."""
    s = STORES[name]
    on = lambda flag, cond: f"({cond})" if flag else "(1 = 0)"
    if table == "customer":
        born = f"case when {on(s.new, 'c_custkey % 100 = 99')} then 1 else 0 end"
        died = f"case when {on(s.gone, 'c_custkey % 100 = 50')} then 11 else 99 end"
        upd = on(s.parent_updates, "c_custkey % 20 = 7")
        cols = COLUMNS["customer"]
        turned = cols.replace("c_acctbal", "-c_acctbal as c_acctbal")
        return (
            f"select {cols}, {born} as _from, case when {upd} then 5 else {died} end as _to from customer"
            f" union all select {turned}, 5 as _from, {died} as _to from customer where {upd}"
        )
    is_new = on(s.new, "o_orderkey % 10 = 9 or o_custkey % 100 = 99")
    born = f"case when {is_new} then 2 + {_div('o_orderkey', 10, spark)} % 8 else 0 end"
    died = f"case when {on(s.gone, 'o_orderkey % 50 = 3')} then 10 when {on(s.gone, 'o_custkey % 100 = 50')} then 11 else 99 end"
    if table == "orders":
        upd = f"({on(s.parent_updates, 'o_orderkey % 50 = 5')} and not {is_new})"
        cols = COLUMNS["orders"]
        raised = cols.replace("o_totalprice", "o_totalprice + 100 as o_totalprice")
        return (
            f"select {cols}, {born} as _from, case when {upd} then 4 else {died} end as _to from orders"
            f" union all select {raised}, 4 as _from, {died} as _to from orders where {upd}"
        )
    if table != "lineitem":
        return f"select *, 0 as _from, 99 as _to from {table}"
    cols = COLUMNS["lineitem"]
    dirty = f"({on(s.dirty, 'l_partkey % 40 = 1')} and not {is_new})"
    upd = f"({on(s.line_updates, 'l_partkey % 40 = 2')} and not {is_new})"
    twice = f"({upd} and l_partkey % 80 = 2)"
    start = f"case when {dirty} then 2 + l_orderkey % 8 else {born} end"
    first, second = "2 + l_orderkey % 7", "9"
    both = "from lineitem join orders on l_orderkey = o_orderkey"
    plus = lambda n: cols.replace("l_quantity", f"l_quantity + {n} as l_quantity")
    return (
        f"select {cols}, {start} as _from, case when {upd} then {first} else {died} end as _to {both}"
        f" union all select {plus(1)}, {first} as _from, case when {twice} then {second} else {died} end as _to {both} where {upd}"
        f" union all select {plus(2)}, {second} as _from, {died} as _to {both} where {twice}"
    )


def image_sql(table: str, name: str, version: int) -> str:
    """The table at a version, for the oracle."""
    cols = COLUMNS.get(table, "*")
    if cols == "*":
        return f"select * from {table}"
    return f"select {cols} from ({interval_sql(table, name, spark=False)}) where _from <= {version} and _to > {version}"


def _views(spark: SparkSession, sf_dir: str, tables: tuple[str, ...]) -> dict[str, DataFrame]:
    return {t: _read(spark, f"{sf_dir}/{t}.parquet") for t in tables}


_written: dict[tuple, str] = {}
_frames: dict[tuple, DataFrame] = {}
_counts: dict[str, dict[str, int]] = {}


def _read(spark: SparkSession, path: str) -> DataFrame:
    """Files that never change again: listed and their schema read once per session."""
    return _kept(spark, path, lambda: spark.read.parquet(path))


def _kept(spark: SparkSession, path: str, read: Callable[[], DataFrame]) -> DataFrame:
    key = (spark.sparkContext.applicationId, spark._jsparkSession.sessionUUID(), path)
    if key not in _frames:
        _frames[key] = read()
    return _frames[key]


def _stored(spark: SparkSession, sf_dir: str, what: str, write: Callable[[str], None]) -> str:
    """A folder of the shared storage that `write` has filled once in this application."""
    key = (spark.sparkContext.applicationId, sf_dir, what)
    if key not in _written:
        path = f"{shared_dir(spark)}/engine-{re.sub('[^A-Za-z0-9.]', '_', sf_dir)}-{uuid.uuid4().hex}/{what}"
        write(path)
        _written[key] = path
    return _written[key]


def stored_table(spark: SparkSession, sf_dir: str, what: str, table: str, history: Callable[[], DataFrame], lo: int, hi: int, changed: bool = True) -> VersionedTable:
    """A table at a window, from stored files: history, log by version and the image at `hi`."""

    def write(path: str) -> None:
        history().withColumn("_to", F.when(F.col("_to") != NEVER, F.col("_to"))).write.parquet(f"{path}/history")
        ChangeLog(spark, f"{path}/log").append(intervals_to_log(spark.read.parquet(f"{path}/history"), RID[table]))
        per = spark.read.parquet(f"{path}/log").groupBy("_ver").count().collect()  # a row per version
        Metastore(spark, f"{path}/facts").put("rows", {str(r["_ver"]): r["count"] for r in per})

    path = _stored(spark, sf_dir, f"{what}-{table}", write)
    past = _read(spark, f"{path}/history")
    image = VersionedTable(table, past, past, RID[table], lo, past)
    now = _stored(spark, sf_dir, f"{what}-{table}-at-{hi}", lambda p: image.at(hi).write.parquet(p))
    log = window(_read(spark, f"{path}/log"), lo, hi).drop(BUCKET) if changed else intervals_to_log(past, RID[table]).limit(0)
    if path not in _counts:
        _counts[path] = Metastore(spark, f"{path}/facts").get("rows") or {}
    rows = sum(n for v, n in _counts[path].items() if lo < int(v) <= hi)
    out = VersionedTable(table, _read(spark, now), log, RID[table], lo, past, changed=changed, log_rows=rows if changed else 0)
    return out.persist() if changed else out  # the refresh's terms all read the netted log


def carried(spark: SparkSession, sf_dir: str, what: str, version: int, build: Callable[[], DataFrame]) -> DataFrame:
    """The state that a watch carries at a version.  It is built once in full, as when the watch is
    defined; a refresh reads it and none of the past image."""

    def write(path: str) -> None:
        slots = SlotTable(spark, path, "state")
        slots.turn(slots.write(build()), version)

    path = _stored(spark, sf_dir, f"{what}-{version}", write)
    return _kept(spark, path, lambda: SlotTable(spark, path, "state").read())


def store_tables(spark: SparkSession, sf_dir: str, name: str, lo: int = START, hi: int = END, extra: tuple[str, ...] = ()) -> dict[str, VersionedTable]:
    """The store's tables at a window of a scenario; `extra` tables never change."""
    release()
    base = _views(spark, sf_dir, ("customer", "orders", "lineitem", *extra))

    def history(t: str) -> DataFrame:
        text = interval_sql(t, name, spark=True)
        for view in ("customer", "orders", "lineitem"):
            text = text.replace(f"from {view}", f"from {{{view}}}").replace(f"join {view}", f"join {{{view}}}")
        return spark.sql(text, **{v: base[v] for v in ("customer", "orders", "lineitem") if f"{{{v}}}" in text})

    out = {t: stored_table(spark, sf_dir, name, t, lambda t=t: history(t), lo, hi, changed=t in STORES[name].changed) for t in ("customer", "orders", "lineitem")}
    for t in extra:
        out[t] = VersionedTable(t, base[t], base[t].limit(0), RID.get(t, []), lo, base[t].withColumn("_from", F.lit(0)).withColumn("_to", F.lit(None).cast("int")), changed=False)
    return out


def versioned(name: str, history: DataFrame, lo: int, hi: int, changed: bool = True) -> VersionedTable:
    """A table at a window straight from its row intervals, for tables that are not stored."""
    history = history.withColumn("_to", F.when(F.col("_to") != NEVER, F.col("_to")))
    image = VersionedTable(name, history, history, RID[name], lo, history)
    log = window(intervals_to_log(history, RID[name]), lo, hi)
    table = VersionedTable(name, image.at(hi), log, RID[name], lo, history, changed=changed)
    return table.persist() if changed else table


# signed amounts per event; the version of an event is its day
AMOUNT = "cast(case when event_type in ('purchase', 'error') then -value else value end as decimal(18,2))"


def day_sql(spark: bool) -> str:
    return "1 + datediff(cast(ts as date), date '2024-01-01')" if spark else "1 + date_diff('day', date '2024-01-01', cast(ts as date))"


def event_sql(name: str, spark: bool) -> str:
    """Events with acct, amt, value and the interval of versions; from `events`."""
    day = day_sql(spark)
    cols = "event_id, ts, user_id, event_type, cast(value as decimal(18,2)) as value"
    if name == "events_append":
        return f"select {cols}, {AMOUNT} as amt, {day} as _from, 99 as _to from events"
    gone, upd = "(event_id % 17 = 0)", "(event_id % 17 <> 0 and event_id % 19 = 1)"
    early = f"({day} <= 27)"
    doubled = cols.replace("cast(value as decimal(18,2)) as value", "cast(value * 2 as decimal(18,2)) as value")
    return (
        f"select {cols}, {AMOUNT} as amt, {day} as _from, case when {early} and ({gone} or {upd}) then 31 else 99 end as _to from events"
        f" union all select {doubled}, cast({AMOUNT} * 2 as decimal(18,2)) as amt, 31 as _from, 99 as _to from events where {early} and {upd}"
    )


def event_image_sql(name: str, version: int) -> str:
    return f"select event_id, ts, user_id, event_type, value, amt from ({event_sql(name, spark=False)}) where _from <= {version} and _to > {version}"


def events_table(spark: SparkSession, sf_dir: str, name: str, lo: int, hi: int) -> VersionedTable:
    release()
    base = spark.read.parquet(f"{sf_dir}/events.parquet")
    return stored_table(spark, sf_dir, name, "events", lambda: spark.sql(event_sql(name, spark=True).replace("from events", "from {events}"), events=base), lo, hi)
