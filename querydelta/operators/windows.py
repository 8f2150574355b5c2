"""Refresh of window-function watches over rows that arrive in increasing order.

Frames reach only backwards, so results once emitted stay; what a refresh needs of the past is the
last rows of each partition (moving frames) or sums so far (cumulative ones).
"""

from __future__ import annotations

from pyspark.sql import Column, DataFrame, Window
from pyspark.sql import functions as F

from querydelta.bag import small
from querydelta.model import Increasing
from querydelta.operators.aggregates import scale_of


class OrderViolated(ValueError):
    """A row arrived whose ordering value isn't greater than what its partition had."""


def violations(new: DataFrame, highest: DataFrame, rule: Increasing) -> DataFrame:
    """New rows that break the rule: those not above (or, if not strict, under) what their partition had,
    rows of equal values but one where the rule is strict, and rows without a value.  New rows come in
    the order of their values.  highest: partition columns and `_max`, the largest value so far.  Equal
    values are counted by their hash partition, so no window holds the whole delta in one task."""
    part, value = list(rule.partition_by), F.col(rule.column)
    known = highest.select(*[F.col(c).alias(f"_p{i}") for i, c in enumerate(part)], "_max")
    rank = F.row_number().over(Window.partitionBy(*part, rule.column).orderBy(F.xxhash64(*new.columns)))
    rows = new.withColumn("_rank", rank) if rule.strict else new.withColumn("_rank", F.lit(1))
    rows = rows.join(known, [F.col(c).eqNullSafe(F.col(f"_p{i}")) for i, c in enumerate(part)], "left") if part else rows.crossJoin(F.broadcast(known))  # one row
    low = value <= F.col("_max") if rule.strict else value < F.col("_max")
    return rows.where(value.isNull() | F.coalesce(low, F.lit(False)) | (F.col("_rank") > 1)).select(*new.columns)


def highest(rows: DataFrame, rule: Increasing) -> DataFrame:
    """Partition columns and `_max`: what a watch with the rule carries."""
    return rows.groupBy(*rule.partition_by).agg(F.max(rule.column).alias("_max"))


def last_rows(rows: DataFrame, part: list[str], order: list[str], m: int) -> DataFrame:
    """The last m rows of each partition."""
    w = Window.partitionBy(*part).orderBy(*[F.col(c).desc() for c in order])
    return rows.withColumn("_rank", F.row_number().over(w)).where(F.col("_rank") <= m).drop("_rank")


def widest(frames: list[tuple[int, int]]) -> int:
    """Rows to carry for several frames (start, end) relative to the current row: the farthest start."""
    if any(end > 0 for _, end in frames):
        raise ValueError("frames must not look ahead")
    return max([0, *(-start for start, _ in frames)])


def _touched(carry: DataFrame, new: DataFrame, part: list[str], n: int | None, there: bool = True) -> DataFrame:
    """Carried rows of partitions that have new rows (at most `n`, if known), or of the others."""
    keys = new.select(*[F.col(c).alias(f"_t{i}") for i, c in enumerate(part)])
    on = [carry[c].eqNullSafe(F.col(f"_t{i}")) for i, c in enumerate(part)]
    return carry.join(small(keys, n), on, "left_semi" if there else "left_anti")


def rows_refresh(new: DataFrame, carry: DataFrame, part: list[str], order: list[str], m: int, outputs: dict[str, Column], n: int | None = None) -> tuple[DataFrame, DataFrame]:
    """(outputs for the new rows, next carry): window functions over new rows and what is carried of
    their partitions; other partitions are carried on as they are.  n: new rows at most, if known."""
    near = _touched(carry, new, part, n)
    both = near.withColumn("_new", F.lit(False)).unionByName(new.withColumn("_new", F.lit(True)))
    done = both.withColumns(outputs).where("_new").drop("_new")
    return done, last_rows(both.drop("_new"), part, order, m).unionByName(_touched(carry, new, part, n, there=False))


def range_refresh(new: DataFrame, carry: DataFrame, part: list[str], key: str, width: int, outputs: dict[str, Column], n: int | None = None) -> tuple[DataFrame, DataFrame]:
    """The same for RANGE frames of `width` back in the key's unit; the order must be strict.  The
    next carry holds what lies within the width of each partition's last key."""
    near = _touched(carry, new, part, n)
    both = near.withColumn("_new", F.lit(False)).unionByName(new.withColumn("_new", F.lit(True)))
    done = both.withColumns(outputs).where("_new").drop("_new")
    last = F.max(key).over(Window.partitionBy(*part))
    moved = both.drop("_new").withColumn("_last", last).where(F.col(key) >= F.col("_last") - width).drop("_last")
    return done, moved.unionByName(_touched(carry, new, part, n, there=False))


CUMULATIVE = ("c_rows", "c_values", "c_sum", "c_squares", "c_low", "c_high", "c_first")


def _exact(rows: DataFrame, value: str) -> str:
    return f"decimal(38,{scale_of(rows, value)})"


def _square(v: Column) -> Column:
    return v.cast("double") * v.cast("double")


def cumulative_state(rows: DataFrame, part: list[str], order: list[str], value: str) -> DataFrame:
    """Per partition: rows, values, sum, squares, extremes and first value so far."""
    v = F.col(value)
    return rows.groupBy(*part).agg(F.count("*").alias("c_rows"), F.count(v).alias("c_values"), F.sum(v.cast(_exact(rows, value))).cast(_exact(rows, value)).alias("c_sum"), F.sum(_square(v)).alias("c_squares"), F.min(v).alias("c_low"), F.max(v).alias("c_high"), F.min_by(F.struct(v.alias("v")), F.struct(*order))["v"].alias("c_first"))


def cumulative_refresh(new: DataFrame, carry: DataFrame, part: list[str], order: list[str], value: str, n: int | None = None) -> DataFrame:
    """New rows with running count, values, sum, average, deviation, extremes and first value of their partition:
    running values over the new rows alone, moved by what is carried.  Null keys are partitions too."""
    run = Window.partitionBy(*part).orderBy(*order).rowsBetween(Window.unboundedPreceding, Window.currentRow)
    v, kind = F.col(value), _exact(new, value)
    own = new.withColumns({"_n": F.count("*").over(run), "_k": F.count(v).over(run), "_s": F.sum(v.cast(kind)).over(run).cast(kind), "_q": F.sum(_square(v)).over(run), "_lo": F.min(v).over(run), "_hi": F.max(v).over(run), "_f": F.first(v).over(run)})
    held = _touched(carry, new, part, n).select(*[F.col(c).alias(f"_p{i}") for i, c in enumerate(part)], *CUMULATIVE)
    own = own.join(held, [own[c].eqNullSafe(held[f"_p{i}"]) for i, c in enumerate(part)], "left")
    zero = F.lit(0)
    k = F.col("_k") + F.coalesce("c_values", zero)
    s = F.when(k > 0, F.coalesce("_s", zero) + F.coalesce("c_sum", zero)).cast(kind)
    q = F.coalesce("_q", F.lit(0.0)) + F.coalesce("c_squares", F.lit(0.0))
    deviation = F.when(k > 1, F.sqrt(F.greatest(F.lit(0.0), (q - s.cast("double") * s.cast("double") / k) / (k - 1))))
    return own.select(
        *new.columns, (F.col("_n") + F.coalesce("c_rows", zero)).alias("run_rows"), k.alias("run_values"), s.alias("run_sum"),
        F.when(k > 0, s.cast("double") / k).alias("run_avg"), deviation.alias("run_stddev"), F.least("_lo", "c_low").alias("run_low"), F.greatest("_hi", "c_high").alias("run_high"),
        F.when(F.col("c_rows") > 0, F.col("c_first")).otherwise(F.col("_f")).alias("run_first"),
    )


def cumulative_carry(new: DataFrame, carry: DataFrame, part: list[str], order: list[str], value: str) -> DataFrame:
    """The carry after the window: touched partitions moved on, others as they were."""
    add = cumulative_state(new, part, order, value)
    both = carry.select(*part, *CUMULATIVE).withColumn("_at", F.lit(0)).unionByName(add.withColumn("_at", F.lit(1)))
    return both.groupBy(*part).agg(F.sum("c_rows").alias("c_rows"), F.sum("c_values").alias("c_values"), F.sum("c_sum").cast(carry.schema["c_sum"].dataType).alias("c_sum"), F.sum("c_squares").alias("c_squares"), F.min("c_low").alias("c_low"), F.max("c_high").alias("c_high"), F.min_by(F.struct("c_first"), "_at")["c_first"].alias("c_first"))


def route(rows: DataFrame, rules: dict[str, Column]) -> DataFrame:
    """Each row once per destination whose rule holds, in one evaluation: `_dest` names it."""
    dest = F.filter(F.array(*[F.when(F.coalesce(c, F.lit(False)), F.lit(n)) for n, c in rules.items()]), lambda d: d.isNotNull())
    return rows.select(*rows.columns, F.explode(dest).alias("_dest"))
