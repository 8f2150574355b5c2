"""Bags of rows: differences, cancelling and pairing."""

from __future__ import annotations

from pyspark.sql import DataFrame, Window
from pyspark.sql import functions as F

WEIGHT, KIND = "_w", "_kind"


#: Rows up to which a frame of known size is sent to every task rather than shuffled against.
BROADCAST_ROWS = 50_000


def small(df: DataFrame, rows: int | None) -> DataFrame:
    """The frame, marked for broadcast if it is known to have few rows; else the join is a shuffle."""
    return F.broadcast(df) if rows is not None and rows <= BROADCAST_ROWS else df


def bag_minus(a: DataFrame, b: DataFrame) -> DataFrame:
    """Rows of a without those of b, keeping multiplicities."""
    return a.exceptAll(b.select(a.columns))


def signed(df: DataFrame, sign: int) -> DataFrame:
    return df.withColumn(WEIGHT, F.lit(sign).cast("long"))


def cancel(rows: DataFrame) -> DataFrame:
    """Signed rows with equal ones summed up: what remains has the surplus' sign and multiplicity.

    One shuffle of the delta; sums are combined before it."""
    cols = [c for c in rows.columns if c != WEIGHT]
    net = rows.groupBy(*cols).agg(F.sum(WEIGHT).alias(WEIGHT)).where(F.col(WEIGHT) != 0)
    copies = F.explode(F.array_repeat(F.signum(WEIGHT).cast("long"), F.abs(WEIGHT).cast("int")))
    return net.select(*cols, copies.alias(WEIGHT))


def with_kind(rows: DataFrame) -> DataFrame:
    """Signed rows as I and D rows."""
    return rows.withColumn(KIND, F.when(F.col(WEIGHT) > 0, "I").otherwise("D")).drop(WEIGHT)


def pair_updates(rows: DataFrame, key: list[str]) -> DataFrame:
    """Signed rows as I, D and U rows with old values in `_old`: the D and I rows of one key become
    one U row; a key that changes stays D and I.  Null keys pair with null keys; without a key nothing
    pairs."""
    cols = [c for c in rows.columns if c != WEIGHT]
    if not key:
        return with_kind(rows).withColumn("_old", F.lit(None).cast(rows.select(*cols).schema))
    order = Window.partitionBy(*key, WEIGHT).orderBy(*[c for c in cols if c not in key] or key)
    rows = rows.withColumn("_n", F.row_number().over(order))
    row = F.struct(*cols)
    both = rows.groupBy(*key, "_n").agg(F.max(F.when(F.col(WEIGHT) > 0, row)).alias("_new"), F.max(F.when(F.col(WEIGHT) < 0, row)).alias("_old"))
    kind = F.when(F.col("_old").isNull(), "I").when(F.col("_new").isNull(), "D").otherwise("U")
    shown = F.coalesce("_new", "_old")
    return both.select(*[shown[c].alias(c) for c in cols], kind.alias(KIND), F.when(kind == "U", F.col("_old")).alias("_old"))


def query_delta(earlier: DataFrame, later: DataFrame, key: list[str] | None = None) -> DataFrame:
    """The delta by its definition, in one pass over both results: the baseline of all methods."""
    both = signed(later, 1).unionByName(signed(earlier, -1))
    rows = cancel(both)
    return pair_updates(rows, key) if key else with_kind(rows)
