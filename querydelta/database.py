"""Stored tables with numbered commits: snapshots, one change log per table and what each commit held.

A commit writes its log rows first, under the version it will be, and then the fact that it happened;
until then nobody reads them, and a writer that was lost leaves nothing that counts.
"""

from __future__ import annotations

import time
from collections.abc import Iterable

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from querydelta.bag import WEIGHT
from querydelta.changelog import BUCKET, META, PastImageUnavailable, VersionedTable, net, window
from querydelta.metastore import Metastore
from querydelta.model import ForeignKey

#: Commits whose facts share a file.
PAGE = 500


class UnknownTable(ValueError):
    """A statement names a table that the database doesn't hold."""


class Database:
    def __init__(self, spark: SparkSession, path: str, fks: Iterable[ForeignKey] = ()):
        self.spark, self.path, self.fks = spark, path, list(fks)
        self.store = Metastore(spark, f"{path}/facts")

    # --- tables and commits ------------------------------------------------------------------------
    def create(self, name: str, rows: DataFrame, rid: list[str], version: int | None = None) -> None:
        """A table as it stands at a version, the current one unless named."""
        at = self.head() if version is None else version
        rows.write.mode("overwrite").parquet(f"{self.path}/{name}/snapshot={at}")
        self.store.put(f"table-{name}", {"rid": rid, "snapshots": [at], "columns": [[f.name, f.dataType.simpleString()] for f in rows.schema]})

    def table(self, name: str) -> dict:
        found = self.store.get(f"table-{name}")
        if found is None:
            raise UnknownTable(f"no table {name}")
        return found

    def names(self) -> list[str]:
        return [n[6:] for n in self.store.names() if n.startswith("table-")]

    def columns(self, name: str) -> list[str]:
        return [c for c, _ in self.table(name)["columns"]]

    def head(self) -> int:
        return (self.store.get("head") or {"version": 0})["version"]

    def commit(self, changes: dict[str, DataFrame], kinds: dict[str, dict[str, int]] | None = None) -> int:
        """Log rows (columns, _image, _dml, _seq) of each table become the next version.  kinds: rows per
        DML kind of each table, counted if they aren't known."""
        version = self.head() + 1
        facts = {}
        for t, rows in changes.items():
            rows.withColumn("_ver", F.lit(version).cast("long")).select(*self.columns(t), *META).write.mode("overwrite").parquet(f"{self.path}/{t}/log/{BUCKET}={version}")
            facts[t] = (kinds or {}).get(t) or {r["_dml"]: r["count"] for r in rows.groupBy("_dml").count().collect()}  # three rows
        return self.record(version, facts)

    def load(self, logs: dict[str, DataFrame]) -> int:
        """Logs of several versions at once, with their `_ver`, as when a database is taken over."""
        facts: dict[int, dict] = {}
        for t, rows in logs.items():
            rows.select(*self.columns(t), *META).withColumn(BUCKET, F.col("_ver")).repartition(BUCKET).write.mode("overwrite").partitionBy(BUCKET).parquet(f"{self.path}/{t}/log")
            for r in rows.groupBy("_ver", "_dml").count().collect():  # three rows a version
                facts.setdefault(r["_ver"], {}).setdefault(t, {})[r["_dml"]] = r["count"]
        pages: dict[int, dict] = {}
        for v, by in facts.items():
            pages.setdefault(v // PAGE, {})[str(v)] = {"tables": by, "at": time.time()}
        for p, page in pages.items():
            self.store.put(f"commits-{p}", {**(self.store.get(f"commits-{p}") or {}), **page})
        self.store.put("head", {"version": max(facts, default=self.head())})
        return self.head()

    def record(self, version: int, facts: dict[str, dict[str, int]]) -> int:
        """The fact of a commit whose log rows are there."""
        page = f"commits-{version // PAGE}"
        self.store.put(page, {**(self.store.get(page) or {}), str(version): {"tables": facts, "at": time.time()}})
        self.store.put("head", {"version": version})
        return version

    def facts(self, lo: int, hi: int) -> dict[int, dict]:
        """What the commits of (lo, hi] held."""
        pages = [self.store.get(f"commits-{p}") or {} for p in range((lo + 1) // PAGE, hi // PAGE + 1)] if hi > lo else []
        return {int(v): f for page in pages for v, f in page.items() if lo < int(v) <= hi}

    def kinds(self, lo: int, hi: int, names: Iterable[str]) -> dict[str, dict[str, int]]:
        """Log rows per table and DML kind in the window, without reading the log."""
        out: dict[str, dict[str, int]] = {n: {} for n in names}
        for f in self.facts(lo, hi).values():
            for t, by in f["tables"].items():
                for k, n in by.items():
                    if t in out and n:
                        out[t][k] = out[t].get(k, 0) + n
        return out

    # --- images ------------------------------------------------------------------------------------
    def log(self, name: str, lo: int, hi: int) -> DataFrame:
        """Log rows of (lo, hi]; reads the folders of versions that touched the table only."""
        touched = [v for v, f in self.facts(lo, hi).items() if f["tables"].get(name)]
        schema = ", ".join(f"`{c}` {t}" for c, t in self.table(name)["columns"]) + ", _image string, _dml string, _ver bigint, _seq int"
        base = f"{self.path}/{name}/log"
        if not touched:
            return self.spark.createDataFrame([], schema)
        return window(self.spark.read.schema(schema).parquet(*[f"{base}/{BUCKET}={v}" for v in touched]), lo, hi)

    def image(self, name: str, version: int) -> DataFrame:
        """The table at a version: the nearest snapshot before it with the commits since applied."""
        about = self.table(name)
        before = [s for s in about["snapshots"] if s <= version]
        if not before:
            raise PastImageUnavailable(f"{name} at version {version}")
        at = max(before)
        rows = self.spark.read.parquet(f"{self.path}/{name}/snapshot={at}")
        if not self.kinds(at, version, [name])[name]:
            return rows
        change = net(self.log(name, at, version), about["rid"])
        gone = change.select(*[F.col(c).alias(f"_k{i}") for i, c in enumerate(about["rid"])])
        kept = rows.join(gone, [rows[c].eqNullSafe(gone[f"_k{i}"]) for i, c in enumerate(about["rid"])], "left_anti")
        return kept.unionByName(change.where(F.col(WEIGHT) > 0).drop(WEIGHT))

    def snapshot(self, name: str) -> int:
        """Writes the current image, so that later reads start from it."""
        about, head = self.table(name), self.head()
        if head not in about["snapshots"]:
            self.image(name, head).write.mode("overwrite").parquet(f"{self.path}/{name}/snapshot={head}")
            self.store.put(f"table-{name}", {**about, "snapshots": sorted([*about["snapshots"], head])})
        return head

    def tables(self, lo: int, hi: int, names: Iterable[str]) -> dict[str, VersionedTable]:
        """The tables of a refresh, all at the window (lo, hi]."""
        out = {}
        for n, seen in self.kinds(lo, hi, names).items():
            t = VersionedTable(n, self.image(n, hi), self.log(n, lo, hi), self.table(n)["rid"], lo, changed=bool(seen), log_rows=2 * sum(seen.values()), past=lambda v, n=n: self.image(n, v))
            out[n] = t.persist() if seen else t
        return out

    def forget_before(self, version: int) -> None:
        """Drops what no watch needs any more: log folders up to the version and older snapshots."""
        for n in self.names():
            about = self.table(n)
            keep = max((s for s in about["snapshots"] if s <= version), default=None)
            for s in [s for s in about["snapshots"] if keep is not None and s < keep]:
                self.store.delete(f"{self.path}/{n}/snapshot={s}")
            if keep is not None:
                self.store.put(f"table-{n}", {**about, "snapshots": [s for s in about["snapshots"] if s >= keep]})
                for v in self.facts(0, keep):
                    self.store.delete(f"{self.path}/{n}/log/{BUCKET}={v}")
