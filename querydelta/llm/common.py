"""What the operators of this subpackage share: inputs, shared storage, components."""

from __future__ import annotations

import gc
import tempfile
from collections.abc import Iterable

import numpy as np
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from querydelta.shipping import ship


def table(spark: SparkSession, sf_dir: str, name: str) -> DataFrame:
    ship(spark)
    return spark.read.parquet(f"{sf_dir}/{name}.parquet")


def shared_dir(spark: SparkSession) -> str:
    """The folder that all executors share: spark.checkpoint.dir.  Where the session names none, a
    temporary one if driver and executors are one process, else an error."""
    set_already = spark.sparkContext.getCheckpointDir()
    if set_already:
        return set_already
    named = spark.conf.get("spark.checkpoint.dir", None)
    if not named and not spark.sparkContext.master.startswith("local"):
        raise RuntimeError("spark.checkpoint.dir must name a folder that all executors share")
    spark.sparkContext.setCheckpointDir(named or tempfile.mkdtemp(prefix="querydelta-"))
    return spark.sparkContext.getCheckpointDir()


def free_name(name: str, taken: Iterable[str]) -> str:
    """A column name that none of `taken` is, in either case."""
    used = {t.lower() for t in taken}
    while name.lower() in used:
        name = f"_{name}"
    return name


def room_for(df: DataFrame, names: Iterable[str]) -> DataFrame:
    """The same rows; columns that bear one of the names get `_given` added to theirs."""
    out, wanted = [], {n.lower() for n in names}
    for c in df.columns:
        name = c
        while name.lower() in wanted or (name != c and name.lower() in {x.lower() for x in [*out, *df.columns]}):
            name = f"{name}_given"
        out.append(name)
    return df.toDF(*out) if out != df.columns else df


def parts_for(df: DataFrame, bytes_each: int, most: int) -> int:
    """Into how many parts to deal the rows: one for so many bytes of the files behind them, as the
    optimizer knows them, but at least the session's shuffle partitions and at most `most`."""
    least = max(1, int(df.sparkSession.conf.get("spark.sql.shuffle.partitions")))
    size = int(str(df._jdf.queryExecution().optimizedPlan().stats().sizeInBytes()))
    return max(least, min(most, size // bytes_each) if size < 1 << 60 else least)


def settled(df: DataFrame) -> DataFrame:
    """The rows written to the shared folder, so that what follows starts from there."""
    shared_dir(df.sparkSession)
    return df.checkpoint()


def tidy(spark: SparkSession) -> None:
    """Lets Spark remove the shuffle files of frames that nothing refers to any more: it does so when the
    driver's JVM collects their references, which between the stages of a long job is seldom by itself."""
    gc.collect()
    spark._jvm.System.gc()


def components(links: DataFrame, a: str = "a", b: str = "b", rounds: int = 40) -> DataFrame:
    """Connected components of an edge list: (id, component), component being the smallest id
    reachable.  Ids on no edge are left out.

    Each round every id points to its smallest neighbour if that is smaller; by pointer jumping all
    reach the root of their tree, a local minimum, in a logarithmic number of steps.  Edges are
    rewritten between roots and those inside a tree dropped, so at least half of the ids that have
    edges left go with each round.  All steps are joins and partial aggregates; the driver learns only
    whether something is left.
    """
    edges = settled(links.select(F.least(a, b).alias("a"), F.greatest(a, b).alias("b")).where("a <> b").distinct())
    moves: list[DataFrame] = []  # (id, up) of each round
    for _ in range(rounds):
        both = edges.union(edges.select("b", "a"))
        near = both.groupBy("a").agg(F.min("b").alias("m")).select(F.col("a").alias("id"), F.least("a", "m").alias("up"))
        near = settled(_hop(near).select("id", "up"))
        while True:  # to the root: twice as far each time
            far = settled(_hop(near))
            near = far.select("id", "up")
            if far.where("moved").isEmpty():
                break
        moves.append(near)
        x = near.select(F.col("id").alias("a"), F.col("up").alias("a2"))
        y = near.select(F.col("id").alias("b"), F.col("up").alias("b2"))
        edges = settled(edges.join(x, "a").join(y, "b").where("a2 <> b2").select(F.least("a2", "b2").alias("a"), F.greatest("a2", "b2").alias("b")).distinct())
        if edges.isEmpty():
            label = moves[0].select("id", F.col("up").alias("component"))
            for near in moves[1:]:
                label = label.join(near.select(F.col("id").alias("component"), "up"), "component", "left").select("id", F.coalesce("up", "component").alias("component"))
            return settled(label)
    raise RuntimeError(f"components did not settle in {rounds} rounds")


def _hop(near: DataFrame) -> DataFrame:
    """(id, up, moved): pointers to where their target points."""
    to = near.select(F.col("id").alias("up"), F.col("up").alias("up2"))
    return near.join(to, "up").select("id", F.col("up2").alias("up"), (F.col("up2") != F.col("up")).alias("moved"))


class Forest:
    """A spanning forest of links that come in parts."""

    def __init__(self, ids: np.ndarray):
        self.ids, self.up, self.edges = np.unique(ids), np.arange(len(np.unique(ids))), [np.zeros((0, 2), np.int64)]

    def add(self, a: np.ndarray, b: np.ndarray) -> None:
        p, q = np.searchsorted(self.ids, a), np.searchsorted(self.ids, b)
        while True:
            while (self.up != self.up[self.up]).any():
                self.up = self.up[self.up]
            r, s = np.minimum(self.up[p], self.up[q]), np.maximum(self.up[p], self.up[q])
            rest = np.flatnonzero(r != s)
            if not len(rest):
                return
            # each larger root hangs itself under one smaller one
            child, at = np.unique(s[rest], return_index=True)
            self.up[child] = r[rest[at]]
            self.edges.append(np.stack([a[rest[at]], b[rest[at]]], axis=1))
