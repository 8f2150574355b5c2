"""Chooses how a join watch is refreshed, with its reasons, and runs the choice."""

from __future__ import annotations

from pyspark.sql import DataFrame

from querydelta.model import ForeignKey, JoinShape, RefreshPlan
from querydelta.operators import fk, joins
from querydelta.plans import algebra
from querydelta.plans.algebra import RECOMPUTE, Tables

#: Share of transactions with lone child rows up to which deltas are joined with each other first.
MOST_DIRTY = 0.8
UNITS_ONLY, UNITS_SPLIT, UNITS_CHAIN = "units only", "units split", "units split at every hop"


def _unit_keys(shape: JoinShape, tables: Tables, fks: list[ForeignKey]) -> list[ForeignKey]:
    """Keys with unit arrival along the shape, from its child on, while both ends changed."""
    out, at = [], shape.tables[0]
    while key := next((k for k in fks if k.units and k.child == at and k.parent in shape.tables and tables[k.child].changed and tables[k.parent].changed), None):
        out.append(key)
        at = key.parent
    return out


def _is_chain(shape: JoinShape, fks: list[ForeignKey]) -> bool:
    up = fk.parents_of(shape, fks)
    return all(up.get(c) == [p] for c, p in zip(shape.tables, shape.tables[1:]))


def choose(shape: JoinShape, tables: Tables, fks: list[ForeignKey], kinds: dict[str, set[str]], rows: dict[str, int] | None = None, delta_share: float = 0.0, recompute_over: float = 0.3, dirty_share: float = 0.0, units_hold: bool = False) -> RefreshPlan:
    """kinds: the DML kinds (I, D, U) that each table saw in the window, from commit metadata; rows:
    table sizes from file metadata; delta_share: the largest delta as a share of its table;
    dirty_share: how many transactions of late had child rows without their parent; units_hold: a
    check has found that none has in this window."""
    seen = {t: kinds.get(t, set()) for t in shape.tables}
    every = set().union(*seen.values())
    if not every:
        return RefreshPlan("nothing", (), ("no table changed",))
    if delta_share > recompute_over:
        return RefreshPlan(RECOMPUTE, (), (f"the delta is {delta_share:.0%} of a table",))
    child, parents = shape.tables[0], shape.tables[1:]
    order = joins.order_tables(shape, tables, rows)
    if fk.covers(shape, fks):
        if every == {"D"} and not seen[child] and not any(k.cascade for k in fks):
            return RefreshPlan("parents only, no cascade", (), ("only parents lost rows and nothing cascades",))
        why = "foreign keys cover all joins"
        units = _unit_keys(shape, tables, fks)
        if units and every in ({"I"}, {"D"}) and units_hold:
            return RefreshPlan(UNITS_ONLY, (), (why, "every child row comes or goes with its parent"), (units[0],), "ins" if every == {"I"} else "dele")
        if units and every in ({"I"}, {"D"}) and dirty_share <= MOST_DIRTY:
            reasons = (why, "child rows mostly come or go with their parents", f"lone ones in {dirty_share:.0%} of transactions")
            if every == {"I"} and len(units) > 1 and _is_chain(shape, fks):
                return RefreshPlan(UNITS_CHAIN, (), reasons, tuple(units))
            return RefreshPlan(UNITS_SPLIT, (), reasons, (units[0],), "ins" if every == {"I"} else "dele")
        if every == {"I"}:
            plan = fk.insert_single(shape, tables)
        elif every == {"D"}:
            plan = fk.delete_staircase(shape, tables, fks)
        elif any("U" in seen[p] for p in parents) or any({"I", "D"} <= seen[p] for p in parents):
            plan = fk.guarded_mixed(shape, tables, fks)
        else:
            plan = fk.mixed(shape, tables)
        return RefreshPlan(plan.method, plan.terms, (why, *plan.reasons))
    if len(shape.tables) == 2:
        sizes = rows or {t: 0 for t in shape.tables}
        form = joins.choose_form(sizes, *shape.tables)
        plan = joins.two_way(shape, tables, form)
        return RefreshPlan(plan.method, plan.terms, ("two tables; past image of the smaller",))
    if every == {"I"}:
        return joins.refresh_inserts(shape, tables, order)
    if every == {"D"}:
        return joins.refresh_deletes(shape, tables, order)
    return joins.refresh_signed(shape, tables, order)


class PlanCache:
    """Plans by what they were chosen from, so that a refresh like one before plans nothing.  Where the
    choice looked at rows (parents changed in place) it is made anew."""

    def __init__(self) -> None:
        self.plans: dict[tuple, RefreshPlan] = {}
        self.hits = 0

    def choose(self, shape: JoinShape, tables: Tables, fks: list[ForeignKey], kinds: dict[str, set[str]], **known) -> RefreshPlan:
        rows = known.get("rows") or {}
        by_size = tuple(sorted(rows, key=lambda t: -rows[t]))
        over = known.get("delta_share", 0.0) > known.get("recompute_over", 0.3)
        dirty = known.get("dirty_share", 0.0) > MOST_DIRTY
        seen = tuple((t, tuple(sorted(kinds.get(t, ())))) for t in shape.tables)
        key = (repr(shape), tuple(fks), seen, by_size, over, dirty, known.get("units_hold", False))
        parents = shape.tables[1:]
        looks = fk.covers(shape, fks) and any(kinds.get(p, set()) & {"U"} or {"I", "D"} <= kinds.get(p, set()) for p in parents)
        if key in self.plans and not looks:
            self.hits += 1
            return self.plans[key]
        self.plans[key] = choose(shape, tables, fks, kinds, **known)
        return self.plans[key]


def execute(plan: RefreshPlan, shape: JoinShape, tables: Tables, fks: list[ForeignKey], via: str = "query") -> DataFrame:
    """The delta of a plan, paired by the watch's key if it has one."""
    rest = "new" if plan.slot == "ins" else "old"
    if plan.method == UNITS_ONLY:
        return fk.units_only(shape, tables, plan.units[0], plan.slot, rest)
    if plan.method == UNITS_SPLIT:
        return fk.units_split(shape, tables, plan.units[0], plan.slot, rest=rest)
    if plan.method == UNITS_CHAIN:
        return fk.units_chain(shape, tables, fks)
    return algebra.run(plan, shape, tables, via)


def choose_past_image(selective: bool, kept: bool) -> str:
    """A stored version pays where the term reads a small part of the table; for a full scan the
    query-derived image is as fast and never runs out of history."""
    return "version" if kept and selective else "query"
