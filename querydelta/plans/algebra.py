"""Refresh expressions as lists of terms, and terms as DataFrames."""

from __future__ import annotations

from itertools import chain, combinations

from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from querydelta.bag import WEIGHT, cancel, pair_updates, signed, small
from querydelta.changelog import VersionedTable
from querydelta.model import JoinShape, RefreshPlan, Term

Tables = dict[str, VersionedTable]
#: The method of a plan that has no terms and takes both results in full.
RECOMPUTE = "recompute"


def telescope(order: list[str], changed: set[str], delta: str, before: str, after: str, sign: int = 1) -> list[Term]:
    """One term per changed table: its delta, `after` images of the tables before it in the order and
    `before` images of those behind.  Summed up, everything between the two results remains."""
    return [Term(tuple((u, delta if u == t else (after if k < i and u in changed else before if k > i and u in changed else "new")) for k, u in enumerate(order)), sign) for i, t in enumerate(order) if t in changed]


def no_past_images(order: list[str], changed: set[str]) -> list[Term]:
    """Only current images: every non-empty set of deltas, with alternating signs."""
    sets = chain.from_iterable(combinations([t for t in order if t in changed], k) for k in range(1, len(changed) + 1))
    return [Term(tuple((t, "chg" if t in s else "new") for t in order), -1 if len(s) % 2 == 0 else 1) for s in sets]


def two_phase(order: list[str], changed: set[str]) -> list[Term]:
    """Deletes from the old to the core images, then inserts from the core to the new ones."""
    gone = telescope(order, changed, "dele", before="core", after="old", sign=-1)
    return gone + telescope(order, changed, "ins", before="new", after="core")


def single(order: list[str], root: str, delta: str, rest: str, sign: int = 1) -> list[Term]:
    """Only the child's delta against one image of all others."""
    return [Term(tuple((t, delta if t == root else rest) for t in order), sign)]


def closed_choices(root: str, parents: dict[str, list[str]]) -> list[set[str]]:
    """Sets of tables that hold the root and, with a table, the one that refers to it."""
    done: list[set[str]] = []
    todo = [{root}]
    while todo:
        s = todo.pop()
        if s not in done:
            done.append(s)
            todo += [s | {p} for t in s for p in parents.get(t, []) if p not in s]
    return sorted(done, key=lambda s: (len(s), sorted(s)))


def staircase(order: list[str], root: str, parents: dict[str, list[str]]) -> list[Term]:
    """Deletes without past images: a deleted child met its parents either as they still are or as
    deleted with it.  A chain has as many terms as tables, a star two for each parent, multiplied."""
    return [Term(tuple((t, "dele" if t in s else "new") for t in order), -1) for s in closed_choices(root, parents)]


def narrowed(shape: JoinShape, tables: Tables) -> Tables:
    """The shape's tables with the columns that it reads."""
    return {n: t.narrow(shape.columns_of(t.current.columns)) if n in shape.tables else t for n, t in tables.items()}


def lower(term: Term, shape: JoinShape, tables: Tables, via: str = "query") -> DataFrame:
    """The term's rows, signed.  Joins start from the smallest leaf, a delta, and follow the edges;
    filters and columns are left to be pushed down.  While joins go to parents the rows can't become more
    than the delta's, so that few are sent to the tables instead of shuffling these."""
    weights, frames = [], {}
    for name, slot in term.slots:
        df = tables[name].image(slot, via)
        if slot == "chg":
            df = df.withColumnRenamed(WEIGHT, f"_w_{name}")
            weights.append(F.col(f"_w_{name}"))
        if name in shape.filters:
            df = df.where(shape.filters[name])
        frames[name] = df
    rank = {"chg": 0, "ins": 0, "dele": 0, "new": 1, "core": 2, "old": 2}
    first = min(shape.tables, key=lambda t: rank[term.of(t)])
    out, have = frames[first], {first}
    most = tables[first].log_rows if rank[term.of(first)] == 0 else None
    while len(have) < len(shape.tables):
        edges = [e for e in shape.edges if (e.left in have) != (e.right in have)]
        edge = min(edges, key=lambda e: rank[term.of(e.right if e.left in have else e.left)])
        name = edge.right if edge.left in have else edge.left
        on = [F.col(a) == F.col(b) for a, b in edge.on]
        right = small(frames[name], tables[name].log_rows) if rank[term.of(name)] == 0 else frames[name]
        out, have = small(out, most).join(right, on), have | {name}
        most = most if edge.parent == name else None
    weight = F.lit(term.sign).cast("long")
    for w in weights:
        weight = weight * w
    return out.select(*shape.output, weight.alias(WEIGHT))


def signed_rows(terms: list[Term], shape: JoinShape, tables: Tables, via: str = "query") -> DataFrame:
    frames = [lower(t, shape, tables, via) for t in terms]
    if not frames:
        empty = lower(Term(tuple((t, "new") for t in shape.tables)), shape, tables)
        return empty.where(F.lit(False))
    out = frames[0]
    for f in frames[1:]:
        out = out.unionByName(f)
    return out


def run(plan: RefreshPlan | list[Term], shape: JoinShape, tables: Tables, via: str = "query", paired: bool = True) -> DataFrame:
    """The delta of a plan: cancelled, and paired by the watch's key."""
    if isinstance(plan, RefreshPlan) and plan.method == RECOMPUTE:
        return recompute(shape, tables, via, paired)
    terms = list(plan.terms) if isinstance(plan, RefreshPlan) else plan
    return netted(signed_rows(terms, shape, tables, via), shape, paired)


def netted(rows: DataFrame, shape: JoinShape, paired: bool = True) -> DataFrame:
    """Signed rows cancelled and paired.  They are dealt by the key once: what groups by more columns, or
    by the key again, needs no further shuffle."""
    if not paired:
        return cancel(rows)
    return pair_updates(cancel(rows.repartition(*shape.key) if shape.key else rows), list(shape.key))


def result(shape: JoinShape, tables: Tables, slot: str, via: str = "version") -> DataFrame:
    """The watch's result on one image of all tables."""
    return lower(Term(tuple((t, slot) for t in shape.tables)), shape, tables, via).drop(WEIGHT)


def recompute(shape: JoinShape, tables: Tables, via: str = "version", paired: bool = True) -> DataFrame:
    """The baseline: both results in full."""
    return netted(signed(result(shape, tables, "new", via), 1).unionByName(signed(result(shape, tables, "old", via), -1)), shape, paired)
