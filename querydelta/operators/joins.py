"""Refresh of join watches without constraints."""

from __future__ import annotations

from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from querydelta.model import JoinShape, RefreshPlan, Term
from querydelta.plans import algebra
from querydelta.plans.algebra import Tables


#: Where the interval of a row ends that still holds.
FOREVER = (1 << 63) - 1


def changed_of(shape: JoinShape, tables: Tables) -> set[str]:
    return {t for t in shape.tables if tables[t].changed}


def order_tables(shape: JoinShape, tables: Tables, rows: dict[str, int] | None = None) -> list[str]:
    """The order in which deltas are taken: large tables first, so that their past image is never
    needed (images before the delta's own place are new ones, behind it old ones)."""
    rows = rows or {}
    return sorted(shape.tables, key=lambda t: (-rows.get(t, 0), shape.tables.index(t)))


def choose_form(rows: dict[str, int], left: str, right: str) -> str:
    """Which of two tables gives its past image: the smaller."""
    return "old_left" if rows[right] > rows[left] else "old_right"


def two_way(shape: JoinShape, tables: Tables, form: str) -> RefreshPlan:
    """Two tables: past image of the left, of the right, or of none."""
    left, right = shape.tables
    changed = changed_of(shape, tables)
    if form == "no_old":
        return RefreshPlan("no past image", tuple(algebra.no_past_images([left, right], changed)))
    order = [right, left] if form == "old_left" else [left, right]
    return RefreshPlan(f"two-way, {form}", tuple(algebra.telescope(order, changed, "chg", "old", "new")))


def refresh_inserts(shape: JoinShape, tables: Tables, order: list[str] | None = None) -> RefreshPlan:
    return RefreshPlan("general, inserts", tuple(algebra.telescope(order or list(shape.tables), changed_of(shape, tables), "ins", "old", "new")))


def refresh_deletes(shape: JoinShape, tables: Tables, order: list[str] | None = None) -> RefreshPlan:
    return RefreshPlan("general, deletes", tuple(algebra.telescope(order or list(shape.tables), changed_of(shape, tables), "dele", "old", "new", sign=-1)))


def refresh_mixed(shape: JoinShape, tables: Tables, order: list[str] | None = None) -> RefreshPlan:
    return RefreshPlan("general, two phases", tuple(algebra.two_phase(order or list(shape.tables), changed_of(shape, tables))))


def refresh_signed(shape: JoinShape, tables: Tables, order: list[str] | None = None) -> RefreshPlan:
    return RefreshPlan("general, signed", tuple(algebra.telescope(order or list(shape.tables), changed_of(shape, tables), "chg", "old", "new")))


def transactional(shape: JoinShape, tables: Tables, lo: int, hi: int) -> DataFrame:
    """Every version's delta in one join over row intervals: a result row holds from the latest start
    to the earliest end of its parts, and comes and goes at these versions.  Rows that one version
    both takes and gives back unchanged don't show."""
    frames = {}
    for t in shape.tables:
        end = F.coalesce(F.col("_to").cast("long"), F.lit(FOREVER))
        df = tables[t].history.withColumn(f"_to_{t}", end).withColumnRenamed("_from", f"_from_{t}").drop("_to")
        frames[t] = df.where(shape.filters[t]) if t in shape.filters else df
    out, have = frames[shape.tables[0]], {shape.tables[0]}
    while len(have) < len(shape.tables):
        e = next(e for e in shape.edges if (e.left in have) != (e.right in have))
        name = e.right if e.left in have else e.left
        overlap = [F.col(f"_from_{a}") < F.col(f"_to_{name}") for a in have] + [F.col(f"_from_{name}") < F.col(f"_to_{a}") for a in have]
        out, have = out.join(frames[name], [*(F.col(a) == F.col(b) for a, b in e.on), *overlap]), have | {name}
    start = F.greatest(*(F.col(f"_from_{t}") for t in shape.tables)) if len(have) > 1 else F.col(f"_from_{shape.tables[0]}")
    stop = F.least(*(F.col(f"_to_{t}") for t in shape.tables)) if len(have) > 1 else F.col(f"_to_{shape.tables[0]}")
    rows = out.select(*shape.output, start.alias("_a"), stop.alias("_b")).where("_a < _b")
    events = rows.select(*shape.output, F.explode(F.array(F.struct(F.col("_a").cast("long").alias("_ver"), F.lit(1).cast("long").alias("_w")), F.struct(F.col("_b").cast("long").alias("_ver"), F.lit(-1).cast("long").alias("_w")))).alias("e"))
    events = events.select(*shape.output, "e._ver", "e._w").where((F.col("_ver") > lo) & (F.col("_ver") <= hi))
    return events.groupBy(*shape.output, "_ver").agg(F.sum("_w").alias("_w")).where("_w <> 0").select(*shape.output, F.col("_ver"), F.when(F.col("_w") > 0, "I").otherwise("D").alias("_kind"))


def describe(terms: list[Term]) -> str:
    return "\n".join(map(str, terms))
