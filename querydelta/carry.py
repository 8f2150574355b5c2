"""Carried tables in two slots: the idle one is written, then a pointer turns to it."""

from __future__ import annotations

from pyspark.sql import DataFrame, SparkSession

from querydelta.metastore import Metastore


class SlotTable:
    def __init__(self, spark: SparkSession, path: str, name: str):
        self.spark, self.path, self.name = spark, path, name
        self.store = Metastore(spark, f"{path}/pointers")

    def _live(self) -> dict:
        return self.store.get(self.name) or {"slot": 1, "version": None}

    @property
    def version(self) -> int | None:
        return self._live()["version"]

    def read_at(self, version: int) -> DataFrame | None:
        """The state of a version that either slot holds: the live one, or the one before it, which a
        refresh that is repeated after a crash starts from."""
        live = self._live()
        if live["version"] == version:
            return self.read()
        if live.get("before") == version:
            return self.spark.read.parquet(f"{self.path}/{self.name}/slot={1 - live['slot']}")
        return None

    def read(self) -> DataFrame | None:
        live = self._live()
        return None if live["version"] is None else self.spark.read.parquet(f"{self.path}/{self.name}/slot={live['slot']}")

    def write(self, rows: DataFrame) -> int:
        """Fills the idle slot; nothing is seen of it before `turn`."""
        idle = 1 - self._live()["slot"]
        rows.write.mode("overwrite").parquet(f"{self.path}/{self.name}/slot={idle}")
        return idle

    def turn(self, slot: int, version: int) -> None:
        live = self._live()
        self.store.put(self.name, {"slot": slot, "version": version, "before": live["version"] if live["slot"] != slot else None})
