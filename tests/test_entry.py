import os

import pandas as pd
import pytest

import __spark_entry__ as entry

SF = "/root/testdata/sf0.001"
needs_data = pytest.mark.skipif(not os.path.isdir(SF), reason="no test data")
TABLES = "region nation customer supplier part orders lineitem events documents embeddings pages benchmark labels conversations".split()
SOME = ["flagship_join_watch", "fk_units_one_plan", "fk_delete_star", "anti_not_exists", "agg_having_mixed", "agg_transactional", "win_rows_lag", "win_cumulative_multi", "join_transactional", "log_net",
        "sink_table_append", "sink_queue_dequeue", "source_python_reader", "stream_log_refresh", "stream_watermark_late", "stream_dedup", "stream_stateful_rows", "udaf_grouped_arrow", "udtf_deltas"]


def rows(frame):
    def plain(v):
        if hasattr(v, "item"):
            v = v.item()
        if v is None or v is pd.NA or v != v:
            return None
        return round(float(v), 4) if isinstance(v, (int, float)) else str(v)

    frame = frame[sorted(frame.columns)]
    return list(frame.columns), sorted([tuple(map(plain, r)) for r in frame.itertuples(index=False)], key=str)


def test_oracles_belong_to_queries():
    assert set(entry.oracle_sql()) <= set(entry.queries())


@needs_data
@pytest.mark.parametrize("name", SOME)
def test_equals_definition(spark, name):
    import duckdb

    con = duckdb.connect()
    for t in TABLES:
        con.execute(f"create view {t} as select * from '{SF}/{t}.parquet'")
    assert rows(entry.queries()[name](spark, SF).toPandas()) == rows(con.execute(entry.oracle_sql()[name]).fetchdf())
