"""Watches fed by Structured Streaming over a stored change log."""

from __future__ import annotations

from collections.abc import Callable

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F
from pyspark.sql.streaming import StreamingQuery
from pyspark.sql.types import StructType


def run_watch(spark: SparkSession, log_path: str, schema: StructType, refresh: Callable[[DataFrame, int], None], checkpoint: str, **trigger) -> StreamingQuery:
    """Calls refresh(log rows, batch id) per micro-batch; the batch id serves as the version reached,
    so that a repeated batch overwrites its own output.  Default trigger: all there is, once."""
    stream = spark.readStream.schema(schema).parquet(log_path)
    return stream.writeStream.foreachBatch(lambda df, n: refresh(df, n)).option("checkpointLocation", checkpoint).trigger(**(trigger or {"availableNow": True})).start()


def late_rows(batch: DataFrame, highest: DataFrame, part: list[str], at: str) -> tuple[DataFrame, DataFrame]:
    """(rows in order, rows later than their partition's highest value): the second go to quarantine."""
    known = highest.select(*[F.col(c).alias(f"_p{i}") for i, c in enumerate(part)], "_max")
    both = batch.join(known, [F.col(c).eqNullSafe(F.col(f"_p{i}")) for i, c in enumerate(part)], "left")
    late = F.coalesce(F.col(at) <= F.col("_max"), F.lit(False))
    return both.where(~late).select(*batch.columns), both.where(late).select(*batch.columns)


def deduplicated(stream: DataFrame, event_time: str, keys: list[str], delay: str = "1 hour") -> DataFrame:
    """Each (watch, version, row) once, within the watermark."""
    return stream.withWatermark(event_time, delay).dropDuplicatesWithinWatermark(keys)
