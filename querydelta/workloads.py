"""Watches over the given tables, as shapes and as SQL text for any image of the tables."""

from __future__ import annotations

from querydelta.model import Edge, ForeignKey, JoinShape
from querydelta.sources.scenarios import END, START, event_image_sql, image_sql

LINE_KEY = ("l_orderkey", "l_linenumber", "l_extendedprice")
FKS = [
    ForeignKey("lineitem", "orders", ("l_orderkey",), ("o_orderkey",)),
    ForeignKey("orders", "customer", ("o_custkey",), ("c_custkey",)),
    ForeignKey("customer", "nation", ("c_nationkey",), ("n_nationkey",)),
    ForeignKey("nation", "region", ("n_regionkey",), ("r_regionkey",)),
    ForeignKey("lineitem", "part", ("l_partkey",), ("p_partkey",)),
    ForeignKey("lineitem", "supplier", ("l_suppkey",), ("s_suppkey",)),
]
UNIT = FKS[0]
_JOIN = {(k.child, k.parent): Edge(k.child, k.parent, tuple(zip(k.columns, k.parent_columns)), k.parent) for k in FKS}


def _shape(tables: tuple[str, ...], output: tuple[str, ...], filters: dict[str, str] | None = None) -> JoinShape:
    edges = tuple(_JOIN[a, b] for a in tables for b in tables if (a, b) in _JOIN)
    return JoinShape(tables, edges, (*LINE_KEY, *output), LINE_KEY, filters or {})


#: Lines bought by customers with a negative balance.
K1 = _shape(("lineitem", "orders", "customer"), ("l_partkey", "l_quantity", "c_name"), {"customer": "c_acctbal < 0"})
PAIR = _shape(("lineitem", "orders"), ("l_partkey", "l_quantity", "o_totalprice"), {"orders": "o_totalprice > 200000"})
CHAIN5 = _shape(("lineitem", "orders", "customer", "nation", "region"), ("l_quantity", "c_name", "n_name", "r_name"), {"customer": "c_acctbal < 0"})
STAR = _shape(("lineitem", "orders", "part", "supplier"), ("l_quantity", "o_totalprice", "p_name", "s_name"), {"part": "p_size < 20"})


def shape_sql(shape: JoinShape, suffix: str) -> str:
    """The watch over tables named <table><suffix>."""
    on = " and ".join(f"{a} = {b}" for e in shape.edges for a, b in e.on)
    where = " and ".join([on, *(f"({f})" for f in shape.filters.values())])
    return f"select {', '.join(shape.output)} from {', '.join(t + suffix for t in shape.tables)} where {where}"


def images_sql(tables: tuple[str, ...], scenario: str, lo: int = START, hi: int = END) -> str:
    """CTEs <table>_o and <table>_n."""
    return ", ".join(f"{t}_{s} as ({image_sql(t, scenario, v)})" for t in tables for s, v in (("o", lo), ("n", hi)))


def event_images_sql(scenario: str, lo: int, hi: int) -> str:
    return f"events_o as ({event_image_sql(scenario, lo)}), events_n as ({event_image_sql(scenario, hi)})"


def paired_sql(ctes: str, old: str, new: str, columns: list[str], key: list[str]) -> str:
    """Delta by definition, paired on the key: columns, kind and old_ columns besides the key."""
    rest = [c for c in columns if c not in key]
    on = " and ".join(f"i.{k} is not distinct from d.{k}" for k in key)
    shown = ", ".join(f"case when i.k_ is null then d.{c} else i.{c} end as {c}" for c in columns)
    olds = "".join(f", case when i.k_ = 1 and d.k_ = 1 then d.{c} end as old_{c}" for c in rest)
    return (
        f"with {ctes}, r_o as ({old}), r_n as ({new}), i as (select *, 1 as k_ from (select * from r_n except all select * from r_o)), "
        f"d as (select *, 1 as k_ from (select * from r_o except all select * from r_n)) "
        f"select {shown}, case when d.k_ is null then 'I' when i.k_ is null then 'D' else 'U' end as kind{olds} from i full join d on {on}"
    )


def kinds_sql(ctes: str, old: str, new: str) -> str:
    """Delta by definition as I and D rows."""
    return f"with {ctes}, r_o as ({old}), r_n as ({new}) select *, 'I' as kind from (select * from r_n except all select * from r_o) union all select *, 'D' as kind from (select * from r_o except all select * from r_n)"


def watch_sql(shape: JoinShape, scenario: str) -> str:
    return paired_sql(images_sql(shape.tables, scenario), shape_sql(shape, "_o"), shape_sql(shape, "_n"), list(shape.output), list(shape.key))
