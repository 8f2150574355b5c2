"""Operators that users of watches need around them, with the SQL that states their results."""

from __future__ import annotations

from collections.abc import Callable

from pyspark.sql import DataFrame, SparkSession, Window
from pyspark.sql import functions as F

QUERIES: dict[str, Callable[[SparkSession, str], DataFrame]] = {}
ORACLES: dict[str, str] = {}
_T = lambda s, d, n: s.read.parquet(f"{d}/{n}.parquet")


def _q(name: str, sql: str | None = None) -> Callable:
    def keep(f: Callable[..., DataFrame]) -> Callable[..., DataFrame]:
        tables = f.__code__.co_varnames[: f.__code__.co_argcount]
        QUERIES[name] = lambda s, d: f(*[_T(s, d, t) for t in tables])
        if sql:
            ORACLES[name] = sql
        return f

    return keep


_q("scan_parquet_pruned", "select l_orderkey, l_quantity from lineitem where l_quantity > 45")(lambda lineitem: lineitem.where("l_quantity > 45").select("l_orderkey", "l_quantity"))
_q("proj_case", "select event_id, case when event_type in ('purchase', 'error') then -value else value end as amt from events")(lambda events: events.select("event_id", F.when(F.col("event_type").isin("purchase", "error"), -F.col("value")).otherwise(F.col("value")).alias("amt")))
_q("filter_between_in_null", "select o_orderkey from orders where o_totalprice between 1000 and 200000 and o_orderstatus in ('O', 'F') and o_orderpriority is not null and o_orderpriority like '1%'")(
    lambda orders: orders.where(F.col("o_totalprice").between(1000, 200000) & F.col("o_orderstatus").isin("O", "F") & F.col("o_orderpriority").isNotNull() & F.col("o_orderpriority").like("1%")).select("o_orderkey")
)
_NULLED = "case when c_custkey % 3 = 0 then null else c_nationkey end"
_q("filter_null_safe", f"select a.c_custkey, b.n_nationkey from (select c_custkey, {_NULLED} as k from customer) a join (select n_nationkey, case when n_nationkey = 7 then null else n_nationkey end as k from nation) b on a.k is not distinct from b.k")(
    lambda customer, nation: customer.select("c_custkey", F.expr(_NULLED).alias("k")).join(nation.select("n_nationkey", F.when(F.col("n_nationkey") != 7, F.col("n_nationkey")).alias("k2")), F.col("k").eqNullSafe(F.col("k2"))).select("c_custkey", "n_nationkey")
)
_J = "select o_orderkey, l_linenumber, l_extendedprice from orders join lineitem on o_orderkey = l_orderkey"
for _hint, _name in (("shuffle_hash", "hash"), ("merge", "merge")):
    _q(f"join_inner_{_name}", _J)(lambda orders, lineitem, h=_hint: lineitem.join(orders.hint(h), F.col("o_orderkey") == F.col("l_orderkey")).select("o_orderkey", "l_linenumber", "l_extendedprice"))
    QUERIES[f"join_inner_{_name}"] = lambda s, d, h=_hint: _T(s, d, "lineitem").join(_T(s, d, "orders").hint(h), F.col("o_orderkey") == F.col("l_orderkey")).select("o_orderkey", "l_linenumber", "l_extendedprice")


#: Rows up to which `sent_join` sends a table to every task.
SENT_ROWS = 200_000


def sent_join(left: DataFrame, right: DataFrame, on: tuple[str, str]) -> DataFrame:
    """Inner join that sends the right side to every task.  The driver holds all that is sent, so a right
    side of more than SENT_ROWS rows is merged with the left instead; sorts and shuffles go to disk.
    Without the merge hint Spark might still send it, as it guesses from the size of compressed files."""
    few = right.count() <= SENT_ROWS
    return left.join(right.hint("broadcast" if few else "merge"), F.col(on[0]) == F.col(on[1]))


_q("join_inner_broadcast", _J)(lambda lineitem, orders: sent_join(lineitem, orders.select("o_orderkey"), ("l_orderkey", "o_orderkey")).select("o_orderkey", "l_linenumber", "l_extendedprice"))
_some = lambda df: df.where("l_quantity > 40").select("l_orderkey", "l_linenumber", "l_extendedprice")
for _how, _sql in (("left", "left"), ("right", "right"), ("full", "full")):
    QUERIES[f"join_{_how}_outer"] = lambda s, d, h=_how: _T(s, d, "orders").where("o_orderstatus <> 'F'").select("o_orderkey").join(_some(_T(s, d, "lineitem")), F.col("o_orderkey") == F.col("l_orderkey"), h)
    ORACLES[f"join_{_how}_outer"] = f"select * from (select o_orderkey from orders where o_orderstatus <> 'F') {_sql} join (select l_orderkey, l_linenumber, l_extendedprice from lineitem where l_quantity > 40) on o_orderkey = l_orderkey"
_q("join_semi", "select o_orderkey from orders where exists (select 1 from lineitem where l_orderkey = o_orderkey and l_quantity > 40)")(lambda orders, lineitem: orders.join(_some(lineitem), F.col("o_orderkey") == F.col("l_orderkey"), "left_semi").select("o_orderkey"))
_q("join_anti", "select o_orderkey from orders where not exists (select 1 from lineitem where l_orderkey = o_orderkey and l_quantity > 40)")(lambda orders, lineitem: orders.join(_some(lineitem), F.col("o_orderkey") == F.col("l_orderkey"), "left_anti").select("o_orderkey"))


def _not_in(s: SparkSession, d: str) -> DataFrame:
    from querydelta.operators.existence import not_in

    return not_in(_T(s, d, "orders").select("o_orderkey"), _T(s, d, "lineitem"), ("o_orderkey", "l_orderkey"), "l_quantity > 40")


QUERIES["join_not_in"], ORACLES["join_not_in"] = _not_in, "select o_orderkey from orders where o_orderkey not in (select l_orderkey from lineitem where l_quantity > 40)"
_q("join_theta", "select n_name, r_name from nation join region on n_regionkey < r_regionkey")(lambda nation, region: nation.join(region, F.col("n_regionkey") < F.col("r_regionkey")).select("n_name", "r_name"))
_q("join_cross_small", "select a.r_name, b.r_name as other from region a cross join region b")(lambda region: region.select("r_name").crossJoin(region.select(F.col("r_name").alias("other"))))


def range_join(points: DataFrame, spans: DataFrame, at: str, start: str, stop: str, width: int) -> DataFrame:
    """Points inside [start, stop): both are dealt to cells of `width`, joined by cell, then checked."""
    p = points.withColumn("_cell", F.floor(F.col(at) / width))
    s = spans.withColumn("_cell", F.explode(F.sequence(F.floor(F.col(start) / width), F.floor((F.col(stop) - 1) / width))))
    return p.join(s, "_cell").where((F.col(at) >= F.col(start)) & (F.col(at) < F.col(stop))).drop("_cell")


def _span(s: SparkSession, d: str) -> DataFrame:
    points = _T(s, d, "events").select("event_id", F.unix_micros(F.col("ts").cast("timestamp")).alias("t"))
    spans = points.select(F.col("event_id").alias("span_id"), F.col("t").alias("a"), (F.col("t") + 60_000_000 * 10).alias("b"))
    return range_join(points, spans, "t", "a", "b", 600_000_000).select("event_id", "span_id")


QUERIES["join_range"] = _span
ORACLES["join_range"] = "select e.event_id, s.event_id as span_id from events e join events s on e.ts >= s.ts and e.ts < s.ts + interval 10 minutes"


def _overlap(s: SparkSession, d: str) -> DataFrame:
    from querydelta.sources.scenarios import store_tables

    t = store_tables(s, d, "mixed_all")
    o = t["orders"].history.select("o_orderkey", "o_custkey", F.col("_from").alias("fo"), F.coalesce("_to", F.lit(99)).alias("eo"))
    c = t["customer"].history.select("c_custkey", F.col("_from").alias("fc"), F.coalesce("_to", F.lit(99)).alias("ec"))
    j = o.join(c, (F.col("o_custkey") == F.col("c_custkey")) & (F.col("fo") < F.col("ec")) & (F.col("fc") < F.col("eo")))
    return j.select("o_orderkey", F.greatest("fo", "fc").cast("long").alias("since"), F.least("eo", "ec").cast("long").alias("until"))


def _overlap_sql() -> str:
    from querydelta.sources.scenarios import interval_sql

    return f"with o as ({interval_sql('orders', 'mixed_all', spark=False)}), c as ({interval_sql('customer', 'mixed_all', spark=False)}) select o_orderkey, cast(greatest(o._from, c._from) as bigint) as since, cast(least(o._to, c._to) as bigint) as until from o join c on o_custkey = c_custkey and o._from < c._to and c._from < o._to"


QUERIES["join_interval_versions"], ORACLES["join_interval_versions"] = _overlap, _overlap_sql()


def asof_join(left: DataFrame, right: DataFrame, by: list[str], at: str, value: str) -> DataFrame:
    """Each left row with the value of the latest right row of its group not after it: one union, one
    window, no join."""
    both = left.withColumn("_v", F.lit(None).cast(right.schema[value].dataType)).withColumn("_side", F.lit(1)).unionByName(right.select(*by, at, F.col(value).alias("_v")).withColumn("_side", F.lit(0)), allowMissingColumns=True)
    over = Window.partitionBy(*by).orderBy(at, "_side").rowsBetween(Window.unboundedPreceding, Window.currentRow)
    return both.withColumn("_v", F.last("_v", ignorenulls=True).over(over)).where("_side = 1").drop("_side").withColumnRenamed("_v", value)


QUERIES["join_asof"] = lambda s, d: asof_join(
    _T(s, d, "events").where("event_type = 'purchase'").select("event_id", "user_id", "ts"), _T(s, d, "events").where("event_type = 'click'").select("user_id", "ts", "value"), ["user_id"], "ts", "value"
).select("event_id", "value")
ORACLES["join_asof"] = "select p.event_id, c.value from (select * from events where event_type = 'purchase') p asof left join (select * from events where event_type = 'click') c on p.user_id = c.user_id and p.ts >= c.ts"

_SUMS = "user_id, count(*) as n, cast(sum(cast(value as decimal(18,2))) as double) as total"
_sum = lambda: F.sum(F.col("value").cast("decimal(18,2)")).cast("double").alias("total")
_q("agg_hash", f"select {_SUMS} from events group by user_id")(lambda events: events.groupBy("user_id").agg(F.count("*").alias("n"), _sum()))
_q("agg_partial_final", f"select {_SUMS} from events group by user_id")(
    # two steps by hand over a salt, for groups too large for one task
    lambda events: events.groupBy("user_id", (F.col("event_id") % 16).alias("salt")).agg(F.count("*").alias("n"), F.sum(F.col("value").cast("decimal(18,2)")).alias("t")).groupBy("user_id").agg(F.sum("n").alias("n"), F.sum("t").cast("double").alias("total"))
)
_q("agg_filter_clause", "select user_id, count(*) filter (where event_type = 'click') as clicks from events group by user_id")(lambda events: events.groupBy("user_id").agg(F.count(F.when(F.col("event_type") == "click", 1)).alias("clicks")))
_q("agg_distinct", "select user_id, count(distinct event_type) as kinds from events group by user_id")(lambda events: events.groupBy("user_id").agg(F.countDistinct("event_type").alias("kinds")))
_q("agg_count_null", f"select count(*) as n, count({_NULLED}) as known from customer")(lambda customer: customer.agg(F.count("*").alias("n"), F.count(F.expr(_NULLED)).alias("known")))
_FL = "l_returnflag, l_linestatus, count(*) as n"
_q("agg_rollup", f"select {_FL} from lineitem group by rollup (l_returnflag, l_linestatus)")(lambda lineitem: lineitem.rollup("l_returnflag", "l_linestatus").agg(F.count("*").alias("n")))
_q("agg_cube", f"select {_FL} from lineitem group by cube (l_returnflag, l_linestatus)")(lambda lineitem: lineitem.cube("l_returnflag", "l_linestatus").agg(F.count("*").alias("n")))
_q("agg_grouping_sets", f"select {_FL} from lineitem group by grouping sets ((l_returnflag), (l_linestatus), ())")(
    lambda lineitem: lineitem.groupingSets([[F.col("l_returnflag")], [F.col("l_linestatus")], []], F.col("l_returnflag"), F.col("l_linestatus")).agg(F.count("*").alias("n"))
)
_q("agg_approx_distinct")(lambda events: events.groupBy("event_type").agg(F.approx_count_distinct("user_id").alias("users")))

_by = lambda: Window.partitionBy("user_id").orderBy("ts")
_val = lambda: Window.partitionBy("user_id").orderBy("value")
_win = lambda name, sql, cols: _q(name, f"select event_id, {sql} from events")(lambda events: events.select("event_id", *[c.alias(n) for n, c in cols().items()]))
_BY, _VAL = "over (partition by user_id order by ts", "over (partition by user_id order by value"
_win("win_row_number", f"cast(row_number() {_BY}) as bigint) as n", lambda: dict(n=F.row_number().over(_by()).cast("long")))
_win("win_rank_dense", f"cast(rank() {_VAL}) as bigint) as r, cast(dense_rank() {_VAL}) as bigint) as dr", lambda: dict(r=F.rank().over(_val()).cast("long"), dr=F.dense_rank().over(_val()).cast("long")))
_win("win_ntile", f"cast(ntile(4) {_BY}) as bigint) as q", lambda: dict(q=F.ntile(4).over(_by()).cast("long")))
_win("win_lag", f"lag(value, 2) {_BY}) as v", lambda: dict(v=F.lag("value", 2).over(_by())))
_win("win_first_last", f"first_value(value) {_BY} rows between 2 preceding and current row) as f, last_value(value) {_BY} rows between 2 preceding and 1 preceding) as l", lambda: dict(f=F.first("value").over(_by().rowsBetween(-2, 0)), l=F.last("value").over(_by().rowsBetween(-2, -1))))
_win("win_rows_frame", f"max(value) {_BY} rows between 3 preceding and current row) as m", lambda: dict(m=F.max("value").over(_by().rowsBetween(-3, 0))))
_win("win_range_frame", "count(*) over (partition by user_id order by event_id range between 500 preceding and current row) as n", lambda: dict(n=F.count("*").over(Window.partitionBy("user_id").orderBy("event_id").rangeBetween(-500, 0))))
_win("win_unbounded", f"min(value) {_BY} rows between unbounded preceding and current row) as m", lambda: dict(m=F.min("value").over(_by().rowsBetween(Window.unboundedPreceding, 0))))
_win("win_partition_card", "count(*) over (partition by user_id) as n", lambda: dict(n=F.count("*").over(Window.partitionBy("user_id"))))
_q("sort_limit", "select o_orderkey, o_totalprice from orders order by o_totalprice desc, o_orderkey limit 20")(lambda orders: orders.orderBy(F.desc("o_totalprice"), "o_orderkey").limit(20).select("o_orderkey", "o_totalprice"))
_q("topk_global", "select event_id, value from events order by value desc, event_id limit 10")(lambda events: events.orderBy(F.desc("value"), "event_id").limit(10).select("event_id", "value"))
_q("topk_per_group", "select user_id, event_id from (select *, row_number() over (partition by user_id order by value desc, event_id) as n from events) where n <= 3")(
    lambda events: events.withColumn("n", F.row_number().over(Window.partitionBy("user_id").orderBy(F.desc("value"), "event_id"))).where("n <= 3").select("user_id", "event_id")
)
_A, _B = "select o_custkey as k from orders where o_orderstatus <> 'F'", "select o_custkey as k from orders where o_orderpriority < '3'"
_sets = lambda df: (df.where("o_orderstatus <> 'F'").select(F.col("o_custkey").alias("k")), df.where("o_orderpriority < '3'").select(F.col("o_custkey").alias("k")))
for _name, _f, _sql in (
    ("set_union_all", lambda a, b: a.union(b), "union all"), ("set_union_distinct", lambda a, b: a.union(b).distinct(), "union"), ("set_intersect", lambda a, b: a.intersect(b), "intersect"),
    ("set_intersect_all", lambda a, b: a.intersectAll(b), "intersect all"), ("set_except", lambda a, b: a.subtract(b), "except"), ("set_except_all", lambda a, b: a.exceptAll(b), "except all"),
):
    QUERIES[_name] = lambda s, d, f=_f: f(*_sets(_T(s, d, "orders")))
    ORACLES[_name] = f"{_A} {_sql} {_B}"
_q("fn_string", "select c_custkey, upper(substr(c_name, 1, 5)) || '-' || c_mktsegment as s, cast(length(c_name) as bigint) as n from customer")(
    lambda customer: customer.select("c_custkey", F.concat(F.upper(F.substring("c_name", 1, 5)), F.lit("-"), F.col("c_mktsegment")).alias("s"), F.length("c_name").cast("long").alias("n"))
)
_q("fn_math_decimal", "select l_orderkey, l_linenumber, l_extendedprice, cast(cast(l_extendedprice as decimal(18,2)) * (1 - cast(l_discount as decimal(18,2))) as double) as net, abs(l_quantity - 25) as off from lineitem")(
    lambda lineitem: lineitem.select("l_orderkey", "l_linenumber", "l_extendedprice", (F.col("l_extendedprice").cast("decimal(18,2)") * (1 - F.col("l_discount").cast("decimal(18,2)"))).cast("double").alias("net"), F.abs(F.col("l_quantity") - 25).alias("off"))
)
_q("fn_date_interval", "select o_orderkey, cast(date_diff('day', date '1992-01-01', cast(o_orderdate as date)) as bigint) as days, cast(cast(date_trunc('month', o_orderdate) as date) as varchar) as month, cast(cast(o_orderdate + interval 30 days as date) as varchar) as due from orders")(
    lambda orders: orders.select("o_orderkey", F.datediff(F.col("o_orderdate").cast("date"), F.lit("1992-01-01").cast("date")).cast("long").alias("days"), F.date_trunc("month", "o_orderdate").cast("date").cast("string").alias("month"), F.expr("cast(cast(o_orderdate + interval 30 days as date) as string)").alias("due"))
)
_q("fn_struct_array", "select vec_id, cast(len(embedding) as bigint) as n, cast(len(list_filter(embedding, lambda x: x > 0)) as bigint) as up from embeddings")(
    lambda embeddings: embeddings.select("vec_id", F.size("embedding").cast("long").alias("n"), F.size(F.filter("embedding", lambda x: x > 0)).cast("long").alias("up"))
)
_q("fn_map", "select n_nationkey, n_name as name, null as missing from nation")(lambda nation: nation.select("n_nationkey", F.create_map(F.lit("name"), "n_name").alias("m")).select("n_nationkey", F.col("m")["name"].alias("name"), F.try_element_at("m", F.lit("other")).alias("missing")))
_q("fn_json", "select event_id, cast(json_extract_string(props, '$.k') as bigint) as k from events")(lambda events: events.select("event_id", F.get_json_object("props", "$.k").cast("long").alias("k")))
_HOUR = "date_trunc('hour', ts)"
_q("stream_tumbling", f"select {_HOUR} as start, event_type, count(*) as n from events group by 1, 2")(lambda events: events.groupBy(F.window("ts", "1 hour").alias("w"), "event_type").agg(F.count("*").alias("n")).select(F.col("w.start").alias("start"), "event_type", "n"))
_q("stream_sliding", "select s as start, count(*) as n from (select unnest([date_trunc('hour', ts), date_trunc('hour', ts) - interval 1 hour]) as s from events) group by 1")(
    lambda events: events.groupBy(F.window("ts", "2 hours", "1 hour").alias("w")).agg(F.count("*").alias("n")).select(F.col("w.start").alias("start"), "n")
)
_q("stream_session", "with b as (select *, case when ts >= lag(ts) over (partition by user_id order by ts) + interval 6 hours then 1 else 0 end as cut from events), g as (select *, sum(cut) over (partition by user_id order by ts) as k from b) select user_id, min(ts) as start, count(*) as n from g group by user_id, k")(
    lambda events: events.groupBy("user_id", F.session_window("ts", "6 hours").alias("w")).agg(F.count("*").alias("n")).select("user_id", F.col("w.start").alias("start"), "n")
)
