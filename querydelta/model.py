"""What a watch is made of: shapes, constraints, terms and options."""

from __future__ import annotations

import re
from collections.abc import Iterable
from dataclasses import dataclass, field


@dataclass(frozen=True)
class ForeignKey:
    """child.columns references parent.parent_columns.

    cascade: a deleted parent takes its children along, else it can't go while it has any; units: child
    rows mostly come (and go) in the transaction of their parent rows.
    """

    child: str
    parent: str
    columns: tuple[str, ...]
    parent_columns: tuple[str, ...]
    cascade: bool = True
    units: bool = False


@dataclass(frozen=True)
class Increasing:
    """A column that never falls (or always rises) within each partition."""

    column: str
    partition_by: tuple[str, ...] = ()
    strict: bool = True


@dataclass(frozen=True)
class Edge:
    """An inner equi join.  parent: the side whose columns are a key, if one is known to be."""

    left: str
    right: str
    on: tuple[tuple[str, str], ...]
    parent: str | None = None


@dataclass(frozen=True)
class JoinShape:
    """One query block: tables joined along edges, filtered and projected.

    Column names must be unique over the tables; `key` names output columns that identify a row.
    """

    tables: tuple[str, ...]
    edges: tuple[Edge, ...]
    output: tuple[str, ...]
    key: tuple[str, ...]
    filters: dict[str, str] = field(default_factory=dict)

    def columns_of(self, names: Iterable[str]) -> list[str]:
        """Those of a table's columns that the query reads."""
        words = set(self.output) | {c for e in self.edges for p in e.on for c in p}
        for f in self.filters.values():
            words |= set(re.findall(r"\w+", f))
        return [n for n in names if n in words]

    def __post_init__(self) -> None:
        if missing := set(self.key) - set(self.output):
            raise ValueError(f"key columns are not in the output: {sorted(missing)}")
        reached = {self.tables[0]}
        for _ in self.tables:
            reached |= {t for e in self.edges for t in (e.left, e.right) if {e.left, e.right} & reached}
        if reached != set(self.tables):
            raise ValueError(f"no join reaches {sorted(set(self.tables) - reached)}")


#: Images that a term may take of a table.
SLOTS = ("old", "new", "core", "ins", "dele", "chg")


@dataclass(frozen=True)
class Term:
    """One join product: an image per table, and whether its rows come (+1) or go (-1)."""

    slots: tuple[tuple[str, str], ...]
    sign: int = 1

    def of(self, table: str) -> str:
        return dict(self.slots)[table]

    def __str__(self) -> str:
        return ("-" if self.sign < 0 else "+") + " x ".join(f"{s}({t})" for t, s in self.slots)


@dataclass(frozen=True)
class RefreshPlan:
    """Terms to sum up, or with `units` the keys along which deltas are joined with each other first."""

    method: str
    terms: tuple[Term, ...]
    reasons: tuple[str, ...] = ()
    units: tuple[ForeignKey, ...] = ()
    slot: str = "ins"

    @property
    def past_images(self) -> int:
        return len({(t, s) for term in self.terms for t, s in term.slots if s in ("old", "core")})

    def __str__(self) -> str:
        return "\n".join([f"{self.method}: {len(self.terms)} terms, {self.past_images} derived images", *(f"  {t}" for t in self.terms), *(f"  because {r}" for r in self.reasons)])
