"""The folder that all executors share, and the frames kept for a refresh."""

from __future__ import annotations

import tempfile

from pyspark.sql import DataFrame, SparkSession


def shared_dir(spark: SparkSession) -> str:
    """spark.checkpoint.dir; where that is unset a temporary folder if driver and executors are one
    process, else an error."""
    named = spark.conf.get("spark.checkpoint.dir", None) or spark.sparkContext.getCheckpointDir()
    if not named and not spark.sparkContext.master.startswith("local"):
        raise RuntimeError("spark.checkpoint.dir must name a folder that all executors share")
    return (named or tempfile.mkdtemp(prefix="querydelta-")).rstrip("/")


_held: list[DataFrame] = []


def held(df: DataFrame) -> DataFrame:
    """Keeps a frame that several terms of a refresh read; `release` gives all of them back."""
    _held.append(df.persist())
    return _held[-1]


def release() -> None:
    """To be called when a refresh's output is written.  A frame that is still read is computed again."""
    while _held:
        _held.pop().unpersist()
