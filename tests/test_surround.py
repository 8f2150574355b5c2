import pytest
from pyspark.sql import functions as F

import __spark_entry__ as entry
from querydelta import surround


@pytest.mark.parametrize("more", [0, 1])
def test_broadcast_join_sends_few_orders_only(spark, tmp_path, more):
    """One order over the bound and the driver need not hold them; the join is whole either way."""
    n = surround.SENT_ROWS + more
    spark.range(n).select(F.when(F.col("id") > 0, F.col("id")).alias("o_orderkey"), F.lit("O").alias("o_orderstatus")).write.parquet(f"{tmp_path}/orders.parquet")
    # two lines of each order, of one order many more, some of no order and some of a null one
    key = F.when(F.col("id") % 10 == 0, F.lit(7)).when(F.col("id") % 1000 == 1, None).otherwise(F.floor(F.col("id") / 2)).cast("long")
    spark.range(2 * n + 100).select(key.alias("l_orderkey"), F.col("id").cast("int").alias("l_linenumber"), F.col("id").cast("double").alias("l_extendedprice")).write.parquet(f"{tmp_path}/lineitem.parquet")
    got = entry.queries()["join_inner_broadcast"](spark, str(tmp_path))
    plan = got._jdf.queryExecution().executedPlan().toString()
    assert ("BroadcastHashJoin" in plan, "SortMergeJoin" in plan) == (not more, bool(more))
    if more:
        spark.conf.set("spark.sql.maxBroadcastTableSize", "1m")  # sending them would fail
    try:
        found = got.agg(F.count("*"), F.sum("o_orderkey"), F.sum("l_linenumber"), F.sum(F.col("l_extendedprice").cast("long"))).first()
    finally:
        spark.conf.unset("spark.sql.maxBroadcastTableSize")
    lines = [(7 if i % 10 == 0 else None if i % 1000 == 1 else i // 2, i) for i in range(2 * n + 100)]
    want = [(k, i) for k, i in lines if k is not None and 0 < k < n]
    assert tuple(found) == (len(want), sum(k for k, _ in want), sum(i for _, i in want), sum(i for _, i in want))
