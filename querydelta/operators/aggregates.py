"""Refresh of aggregate watches from a carried state per group.

The state holds per group what the aggregates add up from: row count, and per column the count of
values, sum and sum of squares.  Sums are decimals of the column's own scale, or of a scale the caller
names for doubles, so that adding changes gives what recomputing gives.
"""

from __future__ import annotations

from pyspark.sql import Column, DataFrame, Window
from pyspark.sql import functions as F
from pyspark.sql import types as T

from querydelta.bag import WEIGHT, small

NUMBERS = (T.NumericType,)
#: Digits after the point that sums of doubles keep, unless the caller says.
DOUBLE_SCALE = 10


def scale_of(df: DataFrame, value: str, scale: int | None = None) -> int:
    """Digits after the point of a column's exact sums."""
    kind = df.schema[value].dataType
    if scale is not None:
        return scale
    if isinstance(kind, T.DecimalType):
        return kind.scale
    return 0 if isinstance(kind, T.IntegralType) else DOUBLE_SCALE


def state(image: DataFrame, group: list[str], value: str, scale: int | None = None) -> DataFrame:
    """Carried state from a full image."""
    return delta_state(image.withColumn(WEIGHT, F.lit(1).cast("long")), group, value, scale)


def delta_state(change: DataFrame, group: list[str], value: str, scale: int | None = None) -> DataFrame:
    """The same sums over signed rows: what a window adds to the state.  The sign is the image's.  A
    negative weight is taken as a subtraction, so that no value changes its type by a product.  Squares
    are exact where they fit 38 digits with twice the scale, else doubles."""
    digits = scale_of(change, value, scale)
    kind = change.schema[value].dataType
    exact = isinstance(kind, (T.DecimalType, T.IntegralType)) and digits <= 4 and getattr(kind, "precision", 19) <= 19
    v = F.col(value).cast(f"decimal({min(38, 28 + digits)},{digits})")
    w = F.col(WEIGHT)
    square = (F.col(value).cast(f"decimal(19,{digits})") * F.col(value).cast(f"decimal(19,{digits})")).cast(f"decimal(38,{2 * digits})") if exact else F.col(value).cast("double") * F.col(value).cast("double")
    some = F.when(F.col(value).isNotNull(), w).otherwise(0)
    total_kind, square_kind = f"decimal(38,{digits})", f"decimal(38,{2 * digits})" if exact else "double"
    # signed rows have weights of one: `cancel` and `net` give a row per copy
    signed = lambda x, out: F.coalesce(F.sum(F.when(w < 0, -x).otherwise(x)), F.lit(0)).cast(out)
    return change.groupBy(*group).agg(F.sum(w).alias("n_rows"), F.sum(some).alias("n_values"), signed(v, total_kind).alias("total"), signed(square, square_kind).alias("squares"))


STATE = ("n_rows", "n_values", "total", "squares")


def both_states(carried: DataFrame, change: DataFrame, group: list[str], rows: int | None = None) -> DataFrame:
    """Touched groups only: state before (old_*) and after (new_*).  The change is preserved, so a
    group first seen in it isn't lost; null group keys are groups like any other.  rows: of the window's
    log, if known; the state is then cut to the groups of few before anything is shuffled."""
    if group and rows is not None:
        carried = near(carried, change, group, rows)
    was = carried.select(*[F.col(g).alias(f"_g{i}") for i, g in enumerate(group)], *[F.col(c).alias(f"old_{c}") for c in STATE])
    if group:
        on = [change[g].eqNullSafe(was[f"_g{i}"]) for i, g in enumerate(group)]
        both = change.join(was, on, "left")
    else:
        both = change.crossJoin(was)
    before = [F.coalesce(f"old_{c}", F.lit(0)).alias(f"old_{c}") for c in STATE]
    after = [(F.coalesce(f"old_{c}", F.lit(0)) + F.col(c)).cast(change.schema[c].dataType).alias(f"new_{c}") for c in STATE]
    return both.select(*group, *before, *after)


def near(carried: DataFrame, change: DataFrame, group: list[str], rows: int | None) -> DataFrame:
    """Carried rows of groups that the change (of at most `rows`) touches."""
    keys = change.select(*[F.col(g).alias(f"_t{i}") for i, g in enumerate(group)])
    return carried.join(small(keys, rows), [carried[g].eqNullSafe(F.col(f"_t{i}")) for i, g in enumerate(group)], "left_semi")


def total(prefix: str) -> Column:
    """SUM: null when the group has no value."""
    return F.when(F.col(f"{prefix}_n_values") > 0, F.col(f"{prefix}_total"))


def average(prefix: str) -> Column:
    """AVG as a double; null when the group has no value."""
    return F.when(F.col(f"{prefix}_n_values") > 0, F.col(f"{prefix}_total").cast("double") / F.col(f"{prefix}_n_values"))


def variance(prefix: str) -> Column:
    n = F.col(f"{prefix}_n_values").cast("double")
    s, q = F.col(f"{prefix}_total").cast("double"), F.col(f"{prefix}_squares").cast("double")
    return F.when(n > 1, (q - s * s / n) / (n - 1))


def classify(states: DataFrame, group: list[str], outputs: dict[str, tuple[Column, Column]], having: tuple[Column, Column] | None = None, always: bool = False) -> DataFrame:
    """Per touched group: I if it now qualifies, D if it did, U if both with other values.

    outputs: name -> (value before, value after); `always`: a global aggregate, there with no rows too.
    """
    was = F.lit(True) if always else F.col("old_n_rows") > 0
    now = F.lit(True) if always else F.col("new_n_rows") > 0
    if having is not None:
        was, now = was & F.coalesce(having[0], F.lit(False)), now & F.coalesce(having[1], F.lit(False))
    same = F.lit(True)
    for a, b in outputs.values():
        same = same & a.eqNullSafe(b)
    kind = F.when(~was & now, "I").when(was & ~now, "D").when(was & now & ~same, "U")
    shown = [F.when(now, b).otherwise(a).alias(n) for n, (a, b) in outputs.items()]
    old = [F.when(kind == "U", a).alias(f"old_{n}") for n, (a, b) in outputs.items()]
    return states.select(*group, *shown, kind.alias("kind"), *old).where(F.col("kind").isNotNull())


def sum_refresh(carried: DataFrame, change: DataFrame, group: list[str], value: str, name: str = "total", below: float | None = None, rows: int | None = None) -> DataFrame:
    """Delta of SELECT group, SUM(value) GROUP BY group [HAVING SUM(value) < below]."""
    states = both_states(carried, delta_state(change, group, value), group, rows)
    having = None if below is None else (total("old") < below, total("new") < below)
    return classify(states, group, {name: (total("old"), total("new"))}, having)


def merged(carried: DataFrame, change: DataFrame, group: list[str]) -> DataFrame:
    """The state after the window: sums of both, groups without rows dropped."""
    both = carried.select(*group, *STATE).unionByName(change.select(*group, *STATE))
    return both.groupBy(*group).agg(*[F.sum(c).cast(carried.schema[c].dataType).alias(c) for c in STATE]).where("n_rows > 0")


def value_counts(image: DataFrame, group: list[str], value: str) -> DataFrame:
    """Rows per group and value: the state that count distinct is refreshed from."""
    return image.where(F.col(value).isNotNull()).groupBy(*group, value).agg(F.count("*").alias("n"))


def distinct_refresh(carried: DataFrame, change: DataFrame, group: list[str], value: str, name: str = "kinds") -> tuple[DataFrame, DataFrame]:
    """(touched groups with the number of distinct values gained or lost, the values' new counts of
    touched groups): a value counts from its first row to its last.  carried: value_counts."""
    add = change.where(F.col(value).isNotNull()).groupBy(*group, value).agg(F.sum(WEIGHT).alias("d"))
    was = carried.select(*[F.col(g).alias(f"_g{i}") for i, g in enumerate([*group, value])], F.col("n").alias("_n"))
    both = add.join(was, [add[g].eqNullSafe(was[f"_g{i}"]) for i, g in enumerate([*group, value])], "left")
    both = both.select(*group, value, F.coalesce("_n", F.lit(0)).alias("was"), (F.coalesce("_n", F.lit(0)) + F.col("d")).alias("now"))
    moved = both.groupBy(*group).agg(F.sum((F.col("now") > 0).cast("long") - (F.col("was") > 0).cast("long")).alias(f"{name}_change"))
    return moved, both.select(*group, value, F.col("now").alias("n"))


def extremes(carried: DataFrame, change: DataFrame, image: DataFrame, group: list[str], value: str) -> DataFrame:
    """Touched groups' (low, high): from the state and the inserts, but where a delete took an
    extreme the group is computed from the current image, cut to these groups first."""
    come = change.where(F.col(WEIGHT) > 0).groupBy(*group).agg(F.min(value).alias("in_low"), F.max(value).alias("in_high"))
    gone = change.where(F.col(WEIGHT) < 0).groupBy(*group).agg(F.min(value).alias("out_low"), F.max(value).alias("out_high"))
    all_ = carried.join(come, group, "full").join(gone, group, "full").where(F.coalesce("in_low", "out_low").isNotNull())
    hurt = (F.col("out_low") <= F.col("low")) | (F.col("out_high") >= F.col("high"))
    safe = all_.where(~F.coalesce(hurt, F.lit(False))).select(*group, F.least("low", "in_low").alias("low"), F.greatest("high", "in_high").alias("high"))
    again = all_.where(F.coalesce(hurt, F.lit(False))).select(*group)
    fresh = image.join(again, group, "left_semi").groupBy(*group).agg(F.min(value).alias("low"), F.max(value).alias("high"))
    return safe.unionByName(fresh)


def transactional(carried: DataFrame, log: DataFrame, group: list[str], value: str, below: float) -> DataFrame:
    """Every entry into and exit from HAVING SUM(value) < below, version by version: running sums over
    the versions on top of the carried state, in one pass."""
    sign = F.when(F.col("_image") == "N", 1).otherwise(-1)
    out = carried.schema["total"].dataType
    v = F.col(value).cast(out)
    per = log.groupBy(*group, "_ver").agg(F.sum(sign).alias("n"), F.sum(F.when(F.col("_image") == "N", v).otherwise(-v)).cast(out).alias("s"))
    base = carried.select(*[F.col(g).alias(f"_g{i}") for i, g in enumerate(group)], F.col("n_rows").alias("n0"), F.col("total").alias("s0"))
    per = per.join(base, [per[g].eqNullSafe(base[f"_g{i}"]) for i, g in enumerate(group)], "left")
    run = Window.partitionBy(*group).orderBy("_ver").rowsBetween(Window.unboundedPreceding, Window.currentRow)
    n = F.coalesce("n0", F.lit(0)) + F.sum("n").over(run)
    s = F.coalesce("s0", F.lit(0)) + F.sum("s").over(run)
    per = per.select(*group, "_ver", "n", "s", n.alias("n1"), s.alias("s1"))
    now = (F.col("n1") > 0) & (F.col("s1") < below)
    was = (F.col("n1") - F.col("n") > 0) & (F.col("s1") - F.col("s") < below)
    return per.select(*group, "_ver", F.col("s1").alias("total"), F.when(now & ~was, "I").when(was & ~now, "D").alias("kind")).where(F.col("kind").isNotNull())
