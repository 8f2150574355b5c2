"""A moving frame kept in streaming state: the last row of each partition."""

from __future__ import annotations

from collections.abc import Iterator
from typing import Any

import pandas as pd
from pyspark.sql import DataFrame
from pyspark.sql.streaming import StatefulProcessor, StatefulProcessorHandle

#: The provider that states of this kind need; to be set in the session that starts the stream.
PROVIDER = "org.apache.spark.sql.execution.streaming.state.RocksDBStateStoreProvider"


class Crossings(StatefulProcessor):
    """Rows (event_id, user_id, ts, value) whose value reaches a threshold that the one before was under.

    A user's rows of one micro-batch are ordered in memory: the source's rate limit bounds them.
    A null value neither crosses nor counts as under the threshold for the next row.
    """

    def __init__(self, threshold: float):
        self.threshold = threshold

    def init(self, handle: StatefulProcessorHandle) -> None:
        self.last = handle.getValueState("last", "value double")

    def handleInputRows(self, key: Any, rows: Iterator[pd.DataFrame], timerValues: Any) -> Iterator[pd.DataFrame]:
        new = pd.concat(list(rows)).sort_values("ts")
        kept = self.last.get()
        before = new["value"].shift(1).astype(float)
        before.iloc[0] = kept[0] if kept is not None and kept[0] is not None else float("nan")
        end = new["value"].iloc[-1]
        self.last.update((None if pd.isna(end) else float(end),))
        hit = (before < self.threshold) & (new["value"] >= self.threshold)
        yield pd.DataFrame({"event_id": new["event_id"][hit], "user_id": new["user_id"][hit], "value": new["value"][hit], "before": before[hit]})

    def close(self) -> None:
        pass


def crossings(stream: DataFrame, threshold: float) -> DataFrame:
    return stream.groupBy("user_id").transformWithStateInPandas(Crossings(threshold), "event_id long, user_id long, value double, before double", "Append", "None")
