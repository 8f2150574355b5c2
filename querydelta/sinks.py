"""Where deltas go: tables, queues with subscribers, callbacks.

Every output of a refresh is tagged with the watch and the version it reaches, in a folder of its own
that is overwritten when a refresh is repeated after a crash; readers are given committed versions.
"""

from __future__ import annotations

from collections.abc import Callable, Iterator

from pyspark.sql import Column, DataFrame, SparkSession
from pyspark.sql import functions as F

from querydelta.bag import WEIGHT
from querydelta.metastore import Metastore
from querydelta.operators.windows import route

#: Rows of one call of a batch callback, at most.
BATCH = 1024


class ShapeMismatch(ValueError):
    """A delta whose columns aren't those that the sink holds for its watch."""


class TableSink:
    def __init__(self, spark: SparkSession, path: str, store: Metastore | None = None):
        """store: where the shape of each watch's rows is kept, so that other rows are refused."""
        self.spark, self.path, self.store = spark, path, store

    def check_shape(self, watch: str, delta: DataFrame) -> None:
        if not self.store:
            return
        shape = {c: t for c, t in delta.dtypes}
        known = self.store.get(f"shape-{watch}")
        if known is None:
            self.store.put(f"shape-{watch}", shape)
        elif known != shape:
            raise ShapeMismatch(f"{watch}: {shape} instead of {known}")

    def write(self, watch: str, version: int, delta: DataFrame) -> None:
        self.check_shape(watch, delta)
        delta.write.mode("overwrite").parquet(f"{self.path}/_watch={watch}/_version={version}")

    def versions(self, watch: str) -> list[int]:
        """Versions that have rows, committed or not."""
        jvm = self.spark._jvm
        at = jvm.org.apache.hadoop.fs.Path(f"{self.path}/_watch={watch}")
        fs = at.getFileSystem(self.spark._jsc.hadoopConfiguration())
        names = [s.getPath().getName() for s in fs.listStatus(at)] if fs.exists(at) else []
        return sorted(int(n.split("=")[1]) for n in names if n.startswith("_version="))

    def drop(self, watch: str, version: int) -> None:
        jvm = self.spark._jvm
        at = jvm.org.apache.hadoop.fs.Path(f"{self.path}/_watch={watch}/_version={version}")
        at.getFileSystem(self.spark._jsc.hadoopConfiguration()).delete(at, True)

    def read(self, watch: str, versions: list[int]) -> DataFrame | None:
        paths = [f"{self.path}/_watch={watch}/_version={v}" for v in versions]
        return self.spark.read.option("basePath", self.path).parquet(*paths) if paths else None


class QueueSink(TableSink):
    """A table with an offset per subscriber; what all have taken can be purged."""

    def __init__(self, spark: SparkSession, path: str, store: Metastore):
        super().__init__(spark, path, store)

    def _offsets(self, watch: str) -> dict[str, int]:
        return self.store.get(f"queue-{watch}") or {}

    def subscribe(self, watch: str, who: str, after: int = 0) -> None:
        self.store.put(f"queue-{watch}", {**self._offsets(watch), who: after})

    def dequeue(self, watch: str, who: str, committed: list[int]) -> DataFrame | None:
        """Messages after the subscriber's offset; the offset moves on."""
        at = self._offsets(watch)[who]
        fresh = [v for v in committed if v > at]
        out = self.read(watch, fresh)
        if fresh:
            self.store.put(f"queue-{watch}", {**self._offsets(watch), who: max(fresh)})
        return out

    def purge(self, watch: str, committed: list[int]) -> list[int]:
        """Versions that every subscriber has taken, removed."""
        done = min(self._offsets(watch).values(), default=0)
        gone = [v for v in committed if v <= done]
        for v in gone:
            self.store.delete(f"{self.path}/_watch={watch}/_version={v}")
        return gone


class RoutedSink(TableSink):
    """One evaluation of a delta written to several destinations, each row to all whose rule holds."""

    def __init__(self, spark: SparkSession, path: str, rules: dict[str, Column]):
        super().__init__(spark, path)
        self.rules = rules

    def write(self, watch: str, version: int, delta: DataFrame) -> None:
        route(delta, self.rules).write.mode("overwrite").partitionBy("_dest").parquet(f"{self.path}/_watch={watch}/_version={version}")

    def read_route(self, watch: str, versions: list[int], dest: str) -> DataFrame:
        """The rows of one destination; reads its folders only."""
        return self.read(watch, versions).where(F.col("_dest") == dest).drop("_dest", "_watch", "_version")


def signed_changes(delta: DataFrame) -> DataFrame:
    """A delta with `_kind` and `_old` as signed rows, so that a sink can feed another watch."""
    cols = [c for c in delta.columns if c not in ("_kind", "_old", "_watch", "_version")]
    row = F.struct(*cols)
    sides = F.when(F.col("_kind") == "I", F.array(F.struct(F.lit(1).cast("long").alias("w"), row.alias("r"))))
    sides = sides.when(F.col("_kind") == "D", F.array(F.struct(F.lit(-1).cast("long").alias("w"), row.alias("r"))))
    sides = sides.otherwise(F.array(F.struct(F.lit(-1).cast("long").alias("w"), F.struct(*[F.col(f"_old.{c}") for c in cols]).alias("r")), F.struct(F.lit(1).cast("long").alias("w"), row.alias("r"))))
    out = delta.select(F.explode(sides).alias("x"))
    return out.select(*[F.col(f"x.r.{c}").alias(c) for c in cols], F.col("x.w").alias(WEIGHT))


class CallbackSink:
    """Calls a function for every row of a delta, or for every Arrow batch of rows, on the executors: at
    least once, with a key (`_message`) that tells repeats apart."""

    def __init__(self, on_row: Callable[[dict], None] | None = None, on_batch: Callable[[list[dict]], None] | None = None):
        if (on_row is None) == (on_batch is None):
            raise ValueError("one of on_row and on_batch must be given")
        self.on_row, self.on_batch = on_row, on_batch

    def write(self, watch: str, version: int, delta: DataFrame) -> None:
        call, batch, cols = self.on_row, self.on_batch, [c for c in delta.columns if c != "_old"]
        keyed = delta.withColumn("_message", F.concat_ws("/", F.lit(watch), F.lit(str(version)), F.xxhash64(*cols).cast("string")))

        def each(rows: Iterator) -> None:
            held: list[dict] = []
            for r in rows:
                if call:
                    call(r.asDict(recursive=True))
                    continue
                held.append(r.asDict(recursive=True))
                if len(held) == BATCH:
                    batch(held)
                    held = []
            if held:
                batch(held)

        keyed.foreachPartition(each)
