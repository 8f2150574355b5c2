"""What a query over a delta may ask of a row: its kind and its old values."""

from __future__ import annotations

import re

from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F


def delta_kind() -> Column:
    """I, D or U."""
    return F.col("_kind")


def old_value(column: str) -> Column:
    """The value before an update; null for rows that came or went."""
    return F.col("_old")[column]


def only_kinds(delta: DataFrame, kinds: set[str]) -> DataFrame:
    return delta.where(F.col("_kind").isin(*sorted(kinds)))


def flat_old(delta: DataFrame, columns: list[str]) -> DataFrame:
    """Old values as columns named old_<column>."""
    return delta.select(*[c for c in delta.columns if c not in ("_old", "_kind")], F.col("_kind").alias("kind"), *[old_value(c).alias(f"old_{c}") for c in columns])


def rewrite(sql: str) -> str:
    """delta_kind() and old_value(c) in the text of a query over a delta, as columns."""
    sql = re.sub(r"(?i)\bdelta_kind\(\s*\)", "_kind", sql)
    return re.sub(r"(?i)\bold_value\(\s*(\w+)\s*\)", r"_old.\1", sql)
