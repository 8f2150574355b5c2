"""Refresh of EXISTS, NOT EXISTS, IN and NOT IN watches: outer rows kept by a subquery's matches.

An outer row that stays may still enter or leave, but only if its key is in the subquery's log; so
the surviving rows are first cut down to these keys, then held against the subquery's images.
"""

from __future__ import annotations

from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from querydelta.bag import WEIGHT, query_delta, signed, small
from querydelta.changelog import VersionedTable
from querydelta.storage import held


def _key(df: DataFrame, column: str, where: str | None) -> DataFrame:
    return (df.where(where) if where else df).select(F.col(column).alias("_s")).where(F.col("_s").isNotNull())


def _has(df: DataFrame, column: str, keys: DataFrame, there: bool = True, rows: int | None = None) -> DataFrame:
    return df.join(small(keys, rows), F.col(column) == F.col("_s"), "left_semi" if there else "left_anti")


def _near(outer: VersionedTable, sub: VersionedTable, on: tuple[str, str], where: str | None) -> tuple[VersionedTable, VersionedTable]:
    """Both tables cut to the keys that a refresh can touch: the subquery's to keys of either log, the
    outer's to keys of the subquery's log.  One scan each, and a shuffle of what is left."""
    a, b = on
    moved = held(_key(sub.chg(), b, where).distinct())
    asked = held(moved.unionByName(_key(outer.chg(), a, None)).distinct())
    both = None if sub.log_rows is None or outer.changed and outer.log_rows is None else sub.log_rows + (outer.log_rows or 0)
    return outer.cut(a, moved, sub.log_rows), sub.cut(b, asked, both)


def semi_refresh(outer: VersionedTable, sub: VersionedTable, on: tuple[str, str], where: str | None = None) -> DataFrame:
    """Signed rows of the delta of: outer rows with a match."""
    a, b = on
    outer, sub = _near(outer, sub, on, where)
    came, went = _key(sub.ins(), b, where), _key(sub.dele(), b, where)
    before, after = _key(sub.old(), b, where), _key(sub.new(), b, where)
    stays = outer.core()
    enter = _has(outer.ins(), a, after).unionByName(_has(_has(stays, a, came, rows=sub.log_rows), a, before, False))
    leave = _has(outer.dele(), a, before).unionByName(_has(_has(stays, a, went, rows=sub.log_rows), a, after, False))
    return signed(enter, 1).unionByName(signed(leave, -1))


def anti_refresh(outer: VersionedTable, sub: VersionedTable, on: tuple[str, str], where: str | None = None) -> DataFrame:
    """Signed rows of the delta of: outer rows without a match (events that did not happen)."""
    a, b = on
    outer, sub = _near(outer, sub, on, where)
    came, went = _key(sub.ins(), b, where), _key(sub.dele(), b, where)
    before, after = _key(sub.old(), b, where), _key(sub.new(), b, where)
    stays = outer.core()
    enter = _has(outer.ins(), a, after, False).unionByName(_has(_has(stays, a, went, rows=sub.log_rows), a, after, False))
    leave = _has(outer.dele(), a, before, False).unionByName(_has(_has(stays, a, came, rows=sub.log_rows), a, before, False))
    return signed(enter, 1).unionByName(signed(leave, -1))


def null_counts(image: DataFrame, column: str, where: str | None = None) -> DataFrame:
    """One row: the subquery's rows and those whose value is null.  A watch carries it."""
    rows = image.where(where) if where else image
    return rows.agg(F.count("*").alias("all_rows"), F.coalesce(F.sum(F.col(column).isNull().cast("long")), F.lit(0)).alias("null_rows"))


def moved_counts(carried: DataFrame, change: DataFrame, column: str, where: str | None = None) -> DataFrame:
    """The carried row after the window's signed rows."""
    rows = change.where(where) if where else change
    add = rows.agg(F.coalesce(F.sum(WEIGHT), F.lit(0)).alias("a"), F.coalesce(F.sum(F.when(F.col(column).isNull(), F.col(WEIGHT))), F.lit(0)).alias("b"))
    return carried.crossJoin(F.broadcast(add)).select((F.col("all_rows") + F.col("a")).alias("all_rows"), (F.col("null_rows") + F.col("b")).alias("null_rows"))  # one row each


def not_in_refresh(outer: VersionedTable, sub: VersionedTable, on: tuple[str, str], where: str | None = None, carried: DataFrame | None = None) -> DataFrame:
    """NOT IN: as without a match, while the subquery holds rows and no null before and after; else
    both results are computed in full, for one null empties the result and an empty subquery keeps
    every row, null keys included.  carried: `null_counts` at the window's start, else counted."""
    a, b = on
    was = carried if carried is not None else null_counts(sub.old(), b, where)
    plain = all(r.all_rows > 0 and r.null_rows == 0 for r in was.unionByName(moved_counts(was, sub.chg(), b, where)).collect())  # two rows
    if plain:
        return anti_refresh(outer, sub, on, where).where(F.col(a).isNotNull())
    return query_rows(not_in(outer.old(), sub.old(), on, where), not_in(outer.new(), sub.new(), on, where))


def not_in(outer: DataFrame, sub: DataFrame, on: tuple[str, str], where: str | None = None) -> DataFrame:
    """NOT IN in full without a broadcast of the subquery: nulls are counted apart."""
    a, b = on
    rows = (sub.where(where) if where else sub).select(b)
    count = rows.agg(F.count("*").alias("_all"), F.count(b).alias("_known"))
    kept = outer.crossJoin(F.broadcast(count))  # one row
    empty = kept.where("_all = 0")
    some = _has(kept.where((F.col("_all") > 0) & (F.col("_all") == F.col("_known")) & F.col(a).isNotNull()), a, _key(rows, b, None), False)
    return empty.unionByName(some).drop("_all", "_known")


def query_rows(earlier: DataFrame, later: DataFrame) -> DataFrame:
    return signed(later, 1).unionByName(signed(earlier, -1))


def subquery_counts(image: DataFrame, column: str, where: str | None = None) -> DataFrame:
    """Matches per key: the state that makes the subquery's images unnecessary."""
    rows = image.where(where) if where else image
    return rows.where(F.col(column).isNotNull()).groupBy(F.col(column).alias("_s")).agg(F.count("*").alias("matches"))


def counted_refresh(outer: VersionedTable, sub: VersionedTable, state: DataFrame, on: tuple[str, str], where: str | None = None, anti: bool = True) -> tuple[DataFrame, DataFrame]:
    """(signed rows, counts of touched keys after the window): a key whose count leaves or reaches zero
    decides, so neither image of the subquery is read, and of the state and the outer table only what
    the window touches."""
    a, b = on
    change = sub.chg()
    change = (change.where(where) if where else change).where(F.col(b).isNotNull()).groupBy(F.col(b).alias("_s")).agg(F.sum(WEIGHT).alias("d"))
    asked = change.unionByName(outer.chg().where(F.col(a).isNotNull()).select(F.col(a).alias("_s"), F.lit(0).cast("long").alias("d"))).groupBy("_s").agg(F.sum("d").alias("d"))
    if sub.log_rows is not None and (outer.log_rows is not None or not outer.changed):
        state = state.join(small(asked.select("_s"), sub.log_rows + (outer.log_rows or 0)), "_s", "left_semi")
    now = held(asked.join(state, "_s", "left").select("_s", F.coalesce("matches", F.lit(0)).alias("was"), (F.coalesce("matches", F.lit(0)) + F.col("d")).alias("now")))
    has_old, has_new = now.where("was > 0").select("_s"), now.where("now > 0").select("_s")
    turned_on, turned_off = now.where("was = 0 and now > 0").select("_s"), now.where("was > 0 and now = 0").select("_s")
    want = not anti
    stays = outer.cut(a, turned_on.unionByName(turned_off), sub.log_rows).core()
    enter = _has(outer.ins(), a, has_new, want).unionByName(_has(stays, a, turned_off if anti else turned_on))
    leave = _has(outer.dele(), a, has_old, want).unionByName(_has(stays, a, turned_on if anti else turned_off))
    return signed(enter, 1).unionByName(signed(leave, -1)), now.select("_s", F.col("now").alias("matches"))


def merged_counts(state: DataFrame, touched: DataFrame) -> DataFrame:
    """The state with touched keys replaced; keys without matches go."""
    return state.join(touched.select("_s"), "_s", "left_anti").unionByName(touched).where("matches > 0")


__all__ = ["anti_refresh", "counted_refresh", "merged_counts", "moved_counts", "not_in", "not_in_refresh", "null_counts", "query_delta", "query_rows", "semi_refresh", "subquery_counts"]
