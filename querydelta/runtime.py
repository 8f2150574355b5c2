"""Registers watches, refreshes them and delivers their deltas.

A refresh pins (lo, hi] first, reads all tables at it, writes its output under the version it
reaches, and only then commits the version; repeated after a crash it writes the same output again.
A watch is known by its statement: a runtime that is started anew reads it, analyses its SELECT,
opens its sink and goes on from the version last committed.
"""

from __future__ import annotations

import time
from collections.abc import Callable, Iterable
from dataclasses import asdict

from pyspark.sql import Column, DataFrame, SparkSession
from pyspark.sql import functions as F

from querydelta import bag
from querydelta.analysis import AggregateShape, Analysis, analyse
from querydelta.carry import SlotTable
from querydelta.changelog import VersionedTable
from querydelta.database import Database
from querydelta.functions.delta import only_kinds
from querydelta.metastore import Metastore
from querydelta.model import Increasing, RefreshPlan
from querydelta.operators import aggregates as ag, fk, windows
from querydelta.plans import algebra, planner
from querydelta.sinks import QueueSink, TableSink
from querydelta.statement import Change, Require, WatchSpec, parse
from querydelta.storage import release

#: (watch, lo, hi) -> the delta with _kind and _old, for watches that bring their own method.
Method = Callable[[WatchSpec, int, int], DataFrame]
#: (table, version) -> its image; what queries of recomputed watches read.
Images = Callable[[str, int], DataFrame]
#: Weight of the last refresh in the running share of transactions with lone child rows.
RECENT = 0.3


class Runtime:
    def __init__(self, spark: SparkSession, path: str, head: Callable[[], int] | None = None, clock: Callable[[], float] = time.time, db: Database | None = None):
        if head is None and db is None:
            raise ValueError("a runtime needs a database, or a function that tells the current version")
        self.spark, self.path, self.db, self.clock = spark, path, db, clock
        self.head = head or db.head
        self.store = Metastore(spark, path)
        self.plans = planner.PlanCache()
        self.methods: dict[str, Method] = {}
        self.sinks: dict[str, object] = {}
        self.controllers: dict[str, BatchController] = {}
        #: name -> (plan, seconds, seconds from the window's last commit to the output) of its last refresh
        self.last_run: dict[str, tuple[RefreshPlan | None, float, float]] = {}
        self._analyses: dict[str, Analysis] = {}
        self._due: dict[str, float] = {}

    # --- statements --------------------------------------------------------------------------------
    def execute(self, text: str, method: Method | None = None, sink: object | None = None) -> WatchSpec | None:
        got = parse(text)
        if isinstance(got, Require):
            return self._require(got)
        if isinstance(got, Change):
            return self._change(got)
        if self.store.get(f"watch-{got.name}"):
            raise ValueError(f"watch {got.name} exists")
        got.last = self.head()
        if method:
            self.methods[got.name] = method
        if sink is not None:
            self.sinks[got.name] = sink
        if self.db and not method:
            self._define(got)
        return self._save(got)

    def _define(self, spec: WatchSpec) -> None:
        """Analyses the SELECT and builds what the watch carries."""
        found = self.analysis(spec)
        for t in found.tables:
            self.db.table(t)  # raises where there is none
        if found.aggregate:
            a, slots = found.aggregate, self._slots(spec)
            slots.turn(slots.write(self._sums(a, self.db.image(a.table, spec.last).withColumn(bag.WEIGHT, F.lit(1).cast("long")))), spec.last)

    def _require(self, got: Require) -> None:
        rules = (self.store.get("rules") or {"rules": []})["rules"]
        rule = {"table": got.table, **asdict(got.rule), "partition_by": list(got.rule.partition_by)}
        if rule not in rules:
            slots = self._highest(got)
            slots.turn(slots.write(windows.highest(self.db.image(got.table, self.head()), got.rule)), self.head())
            self.store.put("rules", {"rules": [*rules, rule]})

    @property
    def rules(self) -> list[Require]:
        return [Require(r["table"], Increasing(r["column"], tuple(r["partition_by"]), r["strict"])) for r in (self.store.get("rules") or {"rules": []})["rules"]]

    def _save(self, spec: WatchSpec) -> WatchSpec:
        self.store.put(f"watch-{spec.name}", asdict(spec))
        return spec

    def names(self) -> list[str]:
        return [n[6:] for n in self.store.names() if n.startswith("watch-")]

    def get(self, name: str) -> WatchSpec:
        found = self.store.get(f"watch-{name}")
        if found is None:
            raise KeyError(name)
        return WatchSpec(**{**found, "key": tuple(found["key"]), "kinds": tuple(found["kinds"]), "sink": tuple(found["sink"]) if found["sink"] else None})

    def _change(self, c: Change) -> WatchSpec:
        spec = self.get(c.name)
        if c.action == "SET":
            setattr(spec, c.attribute, _checked(spec, c.attribute, c.value))
        elif c.action == "PAUSE":
            spec.status = "PAUSED"  # changes are kept and applied on resume
        elif c.action == "RESUME" and spec.status == "PAUSED":
            spec.status = "ACTIVE"
        elif c.action == "RETIRE":
            spec.status = "RETIRED"
        elif c.action == "REVIVE" and spec.status == "RETIRED":
            spec.status, spec.last = "ACTIVE", self.head()  # as if created now
            if self.db and c.name not in self.methods:
                self._define(spec)
        else:
            raise ValueError(f"{c.name} is {spec.status}, it can't {c.action}")
        return self._save(spec)

    def keep_from(self) -> int:
        """Log versions up to this one are needed by no watch."""
        specs = [self.get(n) for n in self.names()]
        return min([s.last for s in specs if s.status != "RETIRED"], default=self.head())

    # --- what a watch is made of -------------------------------------------------------------------
    def analysis(self, spec: WatchSpec) -> Analysis:
        if spec.query not in self._analyses:
            self._analyses[spec.query] = analyse(self.spark, spec.query, self.db.columns, spec.key, self.db.fks)
        return self._analyses[spec.query]

    def sink(self, spec: WatchSpec) -> object | None:
        """The sink given when the watch was made, or the one that its statement names."""
        if spec.name not in self.sinks and spec.sink:
            kind, path = spec.sink
            self.sinks[spec.name] = (QueueSink if kind == "queue" else TableSink)(self.spark, path, self.store)
        return self.sinks.get(spec.name)

    def _slots(self, spec: WatchSpec) -> SlotTable:
        return SlotTable(self.spark, f"{self.path}/carried", spec.name)

    def _highest(self, rule: Require) -> SlotTable:
        return SlotTable(self.spark, f"{self.path}/carried", "-".join(["highest", rule.table, rule.rule.column, *rule.rule.partition_by]))

    # --- refresh -----------------------------------------------------------------------------------
    def refresh(self, name: str, hi: int | None = None, tables: dict[str, VersionedTable] | None = None) -> list[int]:
        """Versions committed: one, or in transactional mode each with a change, in order.  tables: those
        of the window, shared with other watches."""
        spec = self.get(name)
        if spec.status != "ACTIVE":
            return []
        hi = self.head() if hi is None else hi  # pinned: commits that land from here on aren't seen
        steps = [(v - 1, v) for v in range(spec.last + 1, hi + 1)] if spec.mode == "transactional" else [(spec.last, hi)]
        done = []
        for lo, up in steps:
            if lo >= up:
                continue
            began = time.time()
            self._enforce(spec, up)
            plan, delta, then = self._delta(spec, lo, up, tables)
            delta, sink = only_kinds(delta, set(spec.kinds)), self.sink(spec)
            if sink:
                sink.write(name, up, delta)
            if then:
                then()
            spec.last = up
            self._save(spec)
            done.append(up)
            committed = [f["at"] for f in self.db.facts(lo, up).values()] if self.db else []
            self.last_run[name] = plan, time.time() - began, time.time() - max(committed, default=began)
            if tables is None:
                release()
        return done

    def refresh_all(self, names: Iterable[str] | None = None) -> dict[str, list[int]]:
        """Refreshes many watches to one version.  Batched ones that start from the same version share
        the tables, netted logs and images of their window."""
        hi, groups = self.head(), {}
        for n in names or self.names():
            spec = self.get(n)
            shared = self.db is not None and n not in self.methods and spec.mode == "batched" and spec.status == "ACTIVE" and spec.last < hi
            groups.setdefault(spec.last if shared else None, []).append(n)
        out: dict[str, list[int]] = {n: self.refresh(n, hi) for n in groups.pop(None, [])}
        for lo, some in groups.items():
            read = sorted({t for n in some for t in self.analysis(self.get(n)).tables})
            tables = self.db.tables(lo, hi, read)
            for n in some:
                out[n] = self.refresh(n, hi, tables)
            release()
        return out

    def _delta(self, spec: WatchSpec, lo: int, hi: int, tables: dict[str, VersionedTable] | None) -> tuple[RefreshPlan | None, DataFrame, Callable[[], None] | None]:
        """(plan, delta, what to do once it is written)."""
        if spec.name in self.methods or self.db is None:
            return None, self.methods[spec.name](spec, lo, hi), None
        found = self.analysis(spec)
        tables = tables or self.db.tables(lo, hi, found.tables)
        if found.join:
            plan, delta = self._join(spec, found, tables, lo, hi)
            return plan, delta, None
        if found.aggregate:
            return RefreshPlan("sums carried", (), ()), *self._aggregate(spec, found.aggregate, tables, lo, hi)
        return RefreshPlan(planner.RECOMPUTE, (), (found.reason,)), recompute_method(self.spark, self.db.image, list(found.tables))(spec, lo, hi), None

    def _join(self, spec: WatchSpec, found: Analysis, tables: dict[str, VersionedTable], lo: int, hi: int) -> tuple[RefreshPlan, DataFrame]:
        counts, tables = self.db.kinds(lo, hi, found.tables), algebra.narrowed(found.join, {t: tables[t] for t in found.tables})
        kinds = {t: set(by) for t, by in counts.items()}
        dirty = spec.extra.get("dirty_share", 0.0)
        plan = self.plans.choose(found.join, tables, self.db.fks, kinds, dirty_share=dirty)
        if plan.units:
            key = plan.units[0]
            lone = fk.units_hold(tables, key, plan.slot).first()
            share = 0.0 if lone.holds else 1.0
            spec.extra["dirty_share"] = (1 - RECENT) * dirty + RECENT * share
        kept = all(lo in self.db.table(t)["snapshots"] for t in found.tables if counts[t])
        via = planner.choose_past_image(selective=max(t.log_rows or 0 for t in tables.values()) <= bag.BROADCAST_ROWS, kept=kept)
        return plan, planner.execute(plan, found.join, tables, self.db.fks, via)

    def _sums(self, a: AggregateShape, rows: DataFrame) -> DataFrame:
        rows = rows.where(a.where) if a.where else rows
        value = a.value or next(iter(a.group))
        if a.value is None or not isinstance(rows.schema[value].dataType, ag.NUMBERS):
            rows, value = rows.withColumn("_one", F.lit(1).cast("long")), "_one"
        return ag.delta_state(rows, list(a.group), value)

    def _aggregate(self, spec: WatchSpec, a: AggregateShape, tables: dict[str, VersionedTable], lo: int, hi: int) -> tuple[DataFrame, Callable[[], None]]:
        slots, group = self._slots(spec), list(a.group)
        carried = slots.read_at(lo)
        if carried is None:
            carried = self._sums(a, self.db.image(a.table, lo).withColumn(bag.WEIGHT, F.lit(1).cast("long")))
        change = self._sums(a, tables[a.table].chg())
        states = ag.both_states(carried, change, group, tables[a.table].log_rows)
        outputs = {n: (_value(f, "old"), _value(f, "new")) for n, f in a.outputs}
        having = None
        if a.having:
            names = {f: {w: f"_{w}_{f}" for w in ("old", "new")} for f in ("sum", "avg", "count", "rows")}
            for f, by in names.items():
                for w, c in by.items():
                    states = states.withColumn(c, _value(f, w))
            having = tuple(F.expr(a.having.format(**{f: by[w] for f, by in names.items()})) for w in ("old", "new"))
        found = ag.classify(states, group, outputs, having)
        old = F.struct(*[F.col(g) for g in group], *[F.col(f"old_{n}").alias(n) for n in outputs])
        delta = found.select(*group, *outputs, F.col("kind").alias("_kind"), F.when(F.col("kind") == "U", old).alias("_old"))
        delta = delta.select(*[F.col(c) for c in (*group, *outputs)], "_kind", "_old")

        def turn() -> None:
            if slots.version != hi:
                slots.turn(slots.write(ag.merged(carried, change, group)), hi)

        return delta, turn

    def _enforce(self, spec: WatchSpec, hi: int) -> None:
        """Holds the rows that came since the last check against the rules of the watch's tables."""
        if self.db is None or spec.name in self.methods:
            return
        for rule in self.rules:
            slots = self._highest(rule)
            lo = slots.version
            if rule.table not in self.analysis(spec).tables or lo >= hi:
                continue
            top, t = slots.read(), self.db.tables(lo, hi, [rule.table])[rule.table]
            bad = windows.violations(t.ins(), top, rule.rule)
            if not bad.isEmpty():
                bad.write.mode("overwrite").parquet(f"{self.path}/quarantine/{rule.table}/version={hi}")
                raise windows.OrderViolated(f"{rule.table}.{rule.rule.column} in ({lo}, {hi}]; rows are in {self.path}/quarantine")
            part = list(rule.rule.partition_by)
            moved = top.unionByName(windows.highest(t.ins(), rule.rule)).groupBy(*part).agg(F.max("_max").alias("_max"))
            slots.turn(slots.write(moved), hi)

    # --- schedules ---------------------------------------------------------------------------------
    def adaptive(self, name: str, controller: "BatchController") -> None:
        """Lets a watch that is refreshed on commit wait for as many commits as pay."""
        self.controllers[name] = controller

    def committed(self) -> list[str]:
        """To be called after a commit: refreshes the watches that ask for it."""
        ran = []
        for n in self.names():
            spec = self.get(n)
            if spec.refresh != "commit" or spec.status != "ACTIVE" or spec.last >= self.head():
                continue
            controller = self.controllers.get(n)
            if controller and self.head() - spec.last < controller.size:
                continue
            began = time.time()
            self.refresh(n)
            if controller:
                controller.observe(controller.fixed_s, time.time() - began)
            ran.append(n)
        return ran

    def tick(self) -> list[str]:
        """Refreshes periodic watches that are due."""
        now, ran = self.clock(), []
        for n in self.names():
            if (s := self.get(n)).refresh != "every" or s.status != "ACTIVE":
                continue
            first = time.mktime(time.strptime(s.start[:10], "%Y-%m-%d")) if s.start else now
            due = self._due.setdefault(n, first)
            if now >= due:
                self.refresh(n)
                self._due[n] = due + s.every * (1 + int((now - due) // max(1, s.every)))
                ran.append(n)
        return ran

    # --- crashes -----------------------------------------------------------------------------------
    def recover(self) -> dict[str, int]:
        """After a crash: output of refreshes that were not committed goes; watch -> version it goes on
        from.  Carried state of the version before is still in the other slot."""
        out = {}
        for n in self.names():
            spec = self.get(n)
            sink = self.sink(spec)
            if isinstance(sink, TableSink):
                for v in sink.versions(n):
                    if v > spec.last:
                        sink.drop(n, v)
            out[n] = spec.last
        return out

    def explain(self, name: str, lo: int | None = None, hi: int | None = None) -> str:
        """The plan that a refresh of the window would take."""
        spec = self.get(name)
        lo, hi = spec.last if lo is None else lo, self.head() if hi is None else hi
        found = self.analysis(spec)
        if not found.join:
            return f"sums carried for {found.aggregate}" if found.aggregate else f"recompute: {found.reason}"
        tables = self.db.tables(lo, hi, found.tables)
        kinds = {t: set(by) for t, by in self.db.kinds(lo, hi, found.tables).items()}
        return str(planner.choose(found.join, tables, self.db.fks, kinds, dirty_share=spec.extra.get("dirty_share", 0.0)))


def _value(function: str, when: str) -> Column:
    if function == "rows":
        return F.col(f"{when}_n_rows").cast("long")
    if function == "count":
        return F.col(f"{when}_n_values").cast("long")
    return ag.total(when) if function == "sum" else ag.average(when)


def _checked(spec: WatchSpec, attribute: str, value: str) -> object:
    """A value that the attribute may have."""
    if attribute == "every":
        if int(value) < 1:
            raise ValueError("every must be positive seconds")
        return int(value)
    if attribute == "kinds":
        kinds = tuple(k.strip().upper() for k in value.split(","))
        if set(kinds) - {"I", "D", "U"} or ("U" in kinds and not spec.key):
            raise ValueError(f"kinds can't be {value}")
        return kinds
    allowed = {"mode": ("batched", "transactional"), "refresh": ("commit", "request", "every")}
    if attribute in allowed:
        if value not in allowed[attribute]:
            raise ValueError(f"{attribute} can't be {value}")
        return value
    if attribute == "start":
        time.strptime(value[:10], "%Y-%m-%d")
        return value
    raise ValueError(f"no such attribute: {attribute}")


def recompute_method(spark: SparkSession, images: Images, tables: list[str]) -> Method:
    """The fallback for any query: both results in full.  Tables stand in the text by name, or as {name}."""

    def run(spec: WatchSpec, lo: int, hi: int) -> DataFrame:
        results = []
        for v in (lo, hi):
            if all(f"{{{t}}}" in spec.query for t in tables) and tables:
                results.append(spark.sql(spec.query, **{t: images(t, v) for t in tables}))
                continue
            frames = {f"{t}_at": images(t, v) for t in tables}
            heads = ", ".join(f"{t} as (select * from {{{t}_at}})" for t in tables)
            results.append(spark.sql(f"with {heads} select * from ({spec.query})" if tables else spec.query, **frames))
        return bag.query_delta(*results, key=list(spec.key) or None)

    return run


class BatchController:
    """How many transactions a refresh should wait for: doubled while the fixed cost of a refresh is
    more than a share of its time, halved when it is far below."""

    def __init__(self, size: int = 1, share: float = 0.2, most: int = 10_000, fixed_s: float = 0.0):
        self.size, self.share, self.most, self.fixed_s = size, share, most, fixed_s

    def observe(self, fixed_s: float, total_s: float) -> int:
        part = fixed_s / max(total_s, 1e-9)
        if part > self.share:
            self.size = min(self.most, self.size * 2)
        elif part < self.share / 4:
            self.size = max(1, self.size // 2)
        return self.size
