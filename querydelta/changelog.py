"""Versioned tables: a current image, a log of row images, and the images derived from both.

A log row holds a table's columns, `_image` (O before, N after), `_dml` (I, D, U), `_ver` (commit
version) and `_seq` (order inside a version).  The sign of a row comes from its image.  A refresh
consumes the half-open window (lo, hi].
"""

from __future__ import annotations

from collections.abc import Callable
from dataclasses import dataclass
from functools import cached_property

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from .bag import WEIGHT, small
from .storage import held

META = ("_image", "_dml", "_ver", "_seq")
BUCKET = "_ver_bucket"


class PastImageUnavailable(RuntimeError):
    """The kept history doesn't reach back to the version asked for."""


def window(log: DataFrame, lo: int, hi: int, width: int = 1) -> DataFrame:
    """Log rows of versions in (lo, hi]; prunes the version partitions of a stored log."""
    rows = log.where((F.col("_ver") > lo) & (F.col("_ver") <= hi))
    if BUCKET in log.columns:
        rows = rows.where(F.col(BUCKET).between((lo + 1) // width, hi // width))
    return rows


def net(log: DataFrame, rid: list[str]) -> DataFrame:
    """The window's net effect per row: the earliest image if the row was there before (weight -1)
    and the latest if it is there after (weight +1); a row left as it was, or born and gone inside
    the window, has none.  One shuffle of the log, combined before it."""
    cols = [c for c in log.columns if c not in (*META, BUCKET)]
    at, row = F.struct("_ver", "_seq"), F.struct("_image", *cols)
    ends = log.groupBy(*[F.col(c).alias(f"_k{i}") for i, c in enumerate(rid)]).agg(F.min_by(row, at).alias("a"), F.max_by(row, at).alias("b"))
    gone, come = F.col("a._image") == "O", F.col("b._image") == "N"
    same = F.struct(*[F.col(f"a.{c}") for c in cols]).eqNullSafe(F.struct(*[F.col(f"b.{c}") for c in cols]))
    ends = ends.where((gone | come) & ~(gone & come & same))
    images = F.filter(
        F.array(F.struct(F.lit(-1).cast("long").alias(WEIGHT), gone.alias("use"), F.col("a").alias("r")), F.struct(F.lit(1).cast("long").alias(WEIGHT), come.alias("use"), F.col("b").alias("r"))),
        lambda x: x["use"],
    )
    out = ends.select(F.explode(images).alias("x"))
    return out.select(*[F.col(f"x.r.{c}").alias(c) for c in cols], F.col(f"x.{WEIGHT}").alias(WEIGHT))


@dataclass
class VersionedTable:
    """A table at a pinned window: its current image, its log of the window and its row identity.

    history: rows with the interval [_from, _to) of versions in which they hold, `_to` null while they
    do, for past images read from storage; past: the same by a function of the version; kept: the
    earliest version that history still answers; log_rows: rows of the log in the window, from commit
    metadata, if known.
    """

    name: str
    current: DataFrame
    log: DataFrame
    rid: list[str]
    lo: int
    history: DataFrame | None = None
    kept: int = 0
    changed: bool = True
    log_rows: int | None = None
    past: Callable[[int], DataFrame] | None = None

    @cached_property
    def _net(self) -> DataFrame:
        return net(self.log, self.rid)

    def persist(self) -> "VersionedTable":
        """Keeps the netted log for the refresh's terms, which all read it."""
        self.__dict__["_net"] = held(self._net)
        return self

    def cut(self, column: str, keys: DataFrame, rows: int | None = None) -> "VersionedTable":
        """The table with its current image cut to rows whose column is among `keys` (one column, at most
        `rows` if known); its changes are all kept.  Images derived from it are right for these keys."""
        (key,) = keys.columns
        near = held(self.current.join(small(keys.select(F.col(key).alias("_near")), rows), F.col(column).eqNullSafe(F.col("_near")), "left_semi"))
        out = VersionedTable(self.name, near, self.log, self.rid, self.lo, changed=self.changed, log_rows=self.log_rows)
        out.__dict__["_net"] = self._net
        return out

    def narrow(self, columns: list[str]) -> "VersionedTable":
        """The table with only these columns and its row identity, in the log too: rows of which others
        changed have no net effect, and nothing else is shuffled or kept."""
        keep = [c for c in self.current.columns if c in set(columns) | set(self.rid)]
        if len(keep) == len(self.current.columns):
            return self
        history = self.history.select(*keep, "_from", "_to") if self.history is not None else None
        past = (lambda v: self.past(v).select(*keep)) if self.past else None
        log = self.log.select(*keep, *[c for c in META if c in self.log.columns])
        out = VersionedTable(self.name, self.current.select(*keep), log, self.rid, self.lo, history, self.kept, self.changed, self.log_rows, past)
        return out.persist() if "_net" in self.__dict__ else out

    def new(self) -> DataFrame:
        return self.current

    def chg(self) -> DataFrame:
        return self._net

    def ins(self) -> DataFrame:
        return self._net.where(F.col(WEIGHT) > 0).drop(WEIGHT)

    def dele(self) -> DataFrame:
        return self._net.where(F.col(WEIGHT) < 0).drop(WEIGHT)

    def core(self) -> DataFrame:
        """Rows that were there before and are after: the current image without what came."""
        keys = self.ins().select(*[F.col(c).alias(f"_k{i}") for i, c in enumerate(self.rid)])
        return self.current.join(small(keys, self.log_rows), [self.current[c].eqNullSafe(keys[f"_k{i}"]) for i, c in enumerate(self.rid)], "left_anti")

    def old(self, via: str = "query") -> DataFrame:
        """The image at the window's start: derived from the current one, or read from storage."""
        if not self.changed:
            return self.current
        if via == "version":
            return self.at(self.lo)
        return self.core().unionByName(self.dele())

    def at(self, version: int) -> DataFrame:
        if self.past is not None:
            return self.past(version)
        if self.history is None or version < self.kept:
            raise PastImageUnavailable(f"{self.name} at version {version}")
        return self.history.where((F.col("_from") <= version) & (F.col("_to").isNull() | (F.col("_to") > version))).drop("_from", "_to")

    def image(self, slot: str, via: str = "query") -> DataFrame:
        if slot == "old":
            try:
                return self.old(via)
            except PastImageUnavailable:
                return self.old("query")
        return getattr(self, slot)()


def intervals_to_log(history: DataFrame, rid: list[str]) -> DataFrame:
    """The change log that a table of row intervals implies; `_to` is null for rows that still hold."""
    cols = [c for c in history.columns if c not in ("_from", "_to")]
    come = history.where("_from > 0").select(*cols, F.lit("N").alias("_image"), F.col("_from").alias("_ver"), F.lit(1).alias("_seq"))
    gone = history.where("_to is not null").select(*cols, F.lit("O").alias("_image"), F.col("_to").alias("_ver"), F.lit(0).alias("_seq"))
    both = come.unionByName(gone)
    sides = both.groupBy(*rid, "_ver").agg(F.count("*").alias("_c"), F.min("_image").alias("_only"))
    dml = F.when(F.col("_c") > 1, "U").when(F.col("_only") == "N", "I").otherwise("D")
    return both.join(sides.select(*rid, "_ver", dml.alias("_dml")), [*rid, "_ver"]).select(*cols, "_image", "_dml", F.col("_ver").cast("long").alias("_ver"), "_seq")


class ChangeLog:
    """A stored log, partitioned by version so that a window reads its own files only."""

    def __init__(self, spark: SparkSession, path: str, width: int = 1, files: int = 1):
        """files: into how many a commit's rows of one bucket are dealt."""
        self.spark, self.path, self.width, self.files = spark, path, width, files

    def append(self, rows: DataFrame) -> None:
        rows.withColumn(BUCKET, F.floor(F.col("_ver") / self.width).cast("int")).repartition(F.col(BUCKET), F.pmod(F.xxhash64("_dml", "_ver", "_seq", *rows.columns[:1]), F.lit(self.files))).write.mode("append").partitionBy(BUCKET).parquet(self.path)

    def read(self) -> DataFrame:
        return self.spark.read.parquet(self.path)

    def window(self, lo: int, hi: int) -> DataFrame:
        return window(self.read(), lo, hi, self.width).drop(BUCKET)
