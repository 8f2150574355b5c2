"""Refresh of join watches whose joins follow foreign keys.

The first table of the shape is the child that all others are reached from.
"""

from __future__ import annotations

from functools import reduce

from pyspark.sql import DataFrame, Observation
from pyspark.sql import functions as F

from querydelta.bag import WEIGHT, small
from querydelta.model import ForeignKey, JoinShape, RefreshPlan
from querydelta.operators import joins
from querydelta.plans import algebra
from querydelta.plans.algebra import Tables
from querydelta.storage import held

#: A star of more parents than this takes the expression with past images for deletes.
MOST_CHOICES = 16


def parents_of(shape: JoinShape, fks: list[ForeignKey]) -> dict[str, list[str]]:
    """Parent tables per child, where the shape joins exactly on a declared key."""
    out: dict[str, list[str]] = {}
    for e in shape.edges:
        for child, parent, on in ((e.left, e.right, e.on), (e.right, e.left, tuple((b, a) for a, b in e.on))):
            if any(k.child == child and k.parent == parent and set(zip(k.columns, k.parent_columns)) == set(on) for k in fks):
                out.setdefault(child, []).append(parent)
    return out


def covers(shape: JoinShape, fks: list[ForeignKey]) -> bool:
    """Whether every table is reached from the first along declared keys."""
    up, seen, todo = parents_of(shape, fks), set(), [shape.tables[0]]
    while todo:
        t = todo.pop()
        if t not in seen:
            seen.add(t)
            todo += up.get(t, [])
    return seen == set(shape.tables)


def insert_single(shape: JoinShape, tables: Tables) -> RefreshPlan:
    return RefreshPlan("child's inserts", tuple(algebra.single(list(shape.tables), shape.tables[0], "ins", "new")))


def delete_old(shape: JoinShape, tables: Tables) -> RefreshPlan:
    return RefreshPlan("child's deletes, past images", tuple(algebra.single(list(shape.tables), shape.tables[0], "dele", "old", -1)))


def delete_staircase(shape: JoinShape, tables: Tables, fks: list[ForeignKey]) -> RefreshPlan:
    terms = [t for t in algebra.staircase(list(shape.tables), shape.tables[0], parents_of(shape, fks)) if all(s != "dele" or tables[n].changed for n, s in t.slots)]
    if len(terms) > MOST_CHOICES:
        return delete_old(shape, tables)
    return RefreshPlan("child's deletes, staircase", tuple(terms))


def delete_subset(shape: JoinShape, tables: Tables, fks: list[ForeignKey]) -> RefreshPlan:
    """Deletes on parents only: without cascade no child can have lost its parent, so nothing goes."""
    child = shape.tables[0]
    if not tables[child].changed and not any(k.cascade for k in fks):
        return RefreshPlan("parents only, no cascade", (), ("no child row may refer to a deleted parent",))
    return delete_staircase(shape, tables, fks)


def mixed(shape: JoinShape, tables: Tables) -> RefreshPlan:
    order, child = list(shape.tables), shape.tables[0]
    return RefreshPlan("child's changes", tuple(algebra.single(order, child, "dele", "old", -1) + algebra.single(order, child, "ins", "new")))


def parent_touched(tables: Tables, fks: list[ForeignKey]) -> DataFrame:
    """Keys that a parent both lost and got in the window: rows updated in place, or put back.  Their
    children may stay, so the child's own delta doesn't tell the whole story."""
    found = [tables[k.parent].dele().select(*k.parent_columns).intersect(tables[k.parent].ins().select(*k.parent_columns)).select(F.lit(k.parent).alias("parent"), F.concat_ws("|", *k.parent_columns).alias("key")) for k in fks if k.parent in tables and tables[k.parent].changed]
    if not found:
        any_table = next(iter(tables.values())).current
        return any_table.limit(0).select(F.lit("").alias("parent"), F.lit("").alias("key"))
    return reduce(DataFrame.unionByName, found)


def guarded_mixed(shape: JoinShape, tables: Tables, fks: list[ForeignKey]) -> RefreshPlan:
    """The child's changes alone where that is right, else the general signed expression."""
    if parent_touched(tables, fks).isEmpty():
        return mixed(shape, tables)
    plan = joins.refresh_signed(shape, tables)
    return RefreshPlan(plan.method, plan.terms, ("a parent row changed under its children",))


# --- units: child rows that come or go together with their parent rows -------------------------


def split_units(child: DataFrame, parent: DataFrame, key: ForeignKey, rows: int | None = None) -> DataFrame:
    """The child's delta with its parent's (at most `rows`, if known) where that is in the delta too;
    `_unit` tells which."""
    marked = small(parent.withColumn("_unit", F.lit(True)), rows)
    on = [F.col(a) == F.col(b) for a, b in zip(key.columns, key.parent_columns)]
    return child.join(marked, on, "left").withColumn("_unit", F.coalesce("_unit", F.lit(False)))


def units_hold(tables: Tables, key: ForeignKey, slot: str = "ins") -> DataFrame:
    """One row: child rows of the delta, those with their parent in it, and whether all have."""
    parts = split_units(tables[key.child].image(slot), tables[key.parent].image(slot), key, tables[key.parent].log_rows)
    return parts.agg(F.count("*").alias("child_rows"), F.sum(F.col("_unit").cast("long")).alias("matched")).select("child_rows", F.coalesce("matched", F.lit(0)).alias("matched"), (F.col("child_rows") == F.coalesce("matched", F.lit(0))).alias("holds"))


def _rest(frame: DataFrame, done: set[str], shape: JoinShape, tables: Tables, slot: str) -> DataFrame:
    """The frame joined with current images of the remaining tables, inner and filtered.  It holds rows
    of the child's delta, so few are sent to the tables while these are parents."""
    have, most = set(done), tables[shape.tables[0]].log_rows
    while have != set(shape.tables):
        e = next(e for e in shape.edges if (e.left in have) != (e.right in have))
        name = e.right if e.left in have else e.left
        right = tables[name].image(slot)
        right = right.where(shape.filters[name]) if name in shape.filters else right
        frame, have = small(frame, most).join(right, [F.col(a) == F.col(b) for a, b in e.on]), have | {name}
        most = most if e.parent == name else None
    return frame


def _filtered(df: DataFrame, shape: JoinShape, *names: str) -> DataFrame:
    for n in names:
        if n in shape.filters:
            df = df.where(shape.filters[n])
    return df


def units_only(shape: JoinShape, tables: Tables, key: ForeignKey, slot: str = "ins", rest: str = "new") -> DataFrame:
    """Both deltas joined with each other and with the other tables' current images: right when every
    child row comes (or goes) with its parent."""
    on = [F.col(a) == F.col(b) for a, b in zip(key.columns, key.parent_columns)]
    child = _filtered(tables[key.child].image(slot), shape, key.child)
    parent = _filtered(tables[key.parent].image(slot), shape, key.parent)
    out = _rest(child.join(small(parent, tables[key.parent].log_rows), on), {key.child, key.parent}, shape, tables, rest)
    return _finish(out, shape, slot)


def _none_lone(parts: DataFrame, probe: str) -> bool:
    """Whether no child row is without its parent: by the first such row, by their count, or by a count
    taken along while the split is written."""
    if probe == "count":
        return parts.where("not _unit").count() == 0
    if probe == "observe":
        seen = Observation()
        parts.observe(seen, F.count(F.when(~F.col("_unit"), 1)).alias("lone")).write.format("noop").mode("overwrite").save()
        return seen.get["lone"] == 0
    return parts.where("not _unit").isEmpty()


def units_split(shape: JoinShape, tables: Tables, key: ForeignKey, slot: str = "ins", one_plan: bool = True, rest: str = "new", probe: str = "empty") -> DataFrame:
    """Child rows with their parent in the delta are finished from it; only the others read the
    parent's current image.  The split is kept, so it runs once; with one plan the second branch is
    dropped by adaptive execution when nothing is left for it, with two steps (probe: empty, count or
    observe) it is not even planned."""
    child = _filtered(tables[key.child].image(slot), shape, key.child)
    parts = held(split_units(child, tables[key.parent].image(slot), key, tables[key.parent].log_rows))
    child_columns = tables[key.child].current.columns
    hit = _filtered(parts.where("_unit").drop("_unit"), shape, key.parent)
    done = _rest(hit, {key.child, key.parent}, shape, tables, rest)
    lone = parts.where("not _unit").select(*child_columns)
    if not one_plan and _none_lone(parts, probe):
        return _finish(done, shape, slot)
    return _finish(done.select(*shape.output).unionByName(_rest(lone, {key.child}, shape, tables, rest).select(*shape.output)), shape, slot)


def units_chain(shape: JoinShape, tables: Tables, fks: list[ForeignKey]) -> DataFrame:
    """The split at every hop of a chain: what found its parent in the delta goes on with it, the
    others take the current image; both go on to the next hop together."""
    frame, most = _filtered(tables[shape.tables[0]].ins(), shape, shape.tables[0]), tables[shape.tables[0]].log_rows
    for child, parent in zip(shape.tables, shape.tables[1:]):
        key = next(k for k in fks if k.child == child and k.parent == parent)
        on = [F.col(a) == F.col(b) for a, b in zip(key.columns, key.parent_columns)]
        current = tables[parent].new()
        if not tables[parent].changed:
            frame = small(frame, most).join(_filtered(current, shape, parent), on)
            continue
        parts = held(split_units(frame, tables[parent].ins(), key, tables[parent].log_rows))
        columns = [c for c in parts.columns if c != "_unit"]
        hit = _filtered(parts.where("_unit").select(*columns), shape, parent)
        lone = small(parts.where("not _unit").select(*frame.columns), most).join(_filtered(current, shape, parent), on)
        frame = hit.unionByName(lone.select(*columns))
    return _finish(frame, shape, "ins")


def _finish(rows: DataFrame, shape: JoinShape, slot: str) -> DataFrame:
    return algebra.netted(rows.select(*shape.output, F.lit(1 if slot == "ins" else -1).cast("long").alias(WEIGHT)), shape)


def check_fk(child: DataFrame, parent: DataFrame, key: ForeignKey) -> DataFrame:
    """Child rows that refer to no parent; none if the constraint holds (null keys refer to none)."""
    on = [F.col(a) == F.col(b) for a, b in zip(key.columns, key.parent_columns)]
    given = reduce(lambda a, b: a & b, (F.col(c).isNotNull() for c in key.columns))
    return child.where(given).join(parent.select(*key.parent_columns), on, "left_anti")


def vanishing_term(shape: JoinShape, tables: Tables, middle: str) -> DataFrame:
    """Surviving rows of a child joined with deleted parents: empty while the constraint holds."""
    slots = tuple((t, "dele" if t == middle else "new") for t in shape.tables)
    return algebra.lower(algebra.Term(slots), shape, tables).drop(WEIGHT)
