"""Near-duplicate vectors by spherical k-means cells and blocked cosine products.

Centroids are fitted on a bounded sample and every vector goes to the cell of its nearest centroid.
Two unit vectors on opposite sides of the plane between two centroids are at least as far apart as
either is from the plane, so of two cells only the vectors near their plane are compared, and cells
without such vectors not at all; no pair is lost, whatever the centroids.

The vectors of a cell are packed into blocks of bounded size, a row each, and stored once.  Blocks meet
in a cartesian product of partitions that reads them from storage, so nothing is copied per pair of
blocks, and each pair of vectors is met once.  Products are computed in single precision; where its
error bound leaves a pair open, double precision decides.  Two blocks hand on counts and a spanning
forest of their links, not the links.

Equal vectors are compared once: one stands for all, and its number of copies is added to counts.

Cases: vectors that are null, empty, zero or have null or non-finite components link with nothing;
vectors of different lengths aren't compared; equal rows count each other; extra columns are not
read; an empty table gives no rows.
"""

from __future__ import annotations

import math
from collections.abc import Iterator

import numpy as np
import pyarrow as pa
import pyarrow.compute as pc
import xxhash
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from querydelta.shipping import ship

from .common import Forest, components, settled, tidy

#: Vectors that centroids are fitted on, at most, and at least so many for each; rows of a block.
SAMPLE, PER_CELL, BLOCK = 20_000, 20, 4096
#: Bytes of doubles that a block, a slice of a batch or a step of a product holds, about; of the sample.
STEP_BYTES, SAMPLE_BYTES = 1 << 21, 1 << 25
#: Blocks of one partition of the product, at most on average; rows of one step of a product.
TOGETHER, STRIP = 16, 256
_NARROW = "vec_id long, k1 long, k2 long, size int, vec binary"
_BLOCK = "cell int, reaches array<boolean>, ids binary, copies binary, vecs binary"


def unit_rows(column: pa.Array) -> list[np.ndarray | None]:
    """Each vector scaled to length 1, None where it can't be compared."""
    out: list[np.ndarray | None] = [None] * len(column)
    size = pc.fill_null(pc.list_value_length(column), 0).to_numpy(zero_copy_only=False).astype(np.int64)
    flat = column.flatten()
    values = flat.to_numpy(zero_copy_only=False).astype(np.float64)
    if flat.null_count:
        values = np.where(flat.is_null().to_numpy(zero_copy_only=False), np.nan, values)
    at = np.cumsum(size) - size
    for n in np.unique(size[size > 0]).tolist():
        rows = np.flatnonzero(size == n)
        x = values[at[rows][:, None] + np.arange(n)]
        top = np.abs(x).max(axis=1)
        good = np.isfinite(top) & (top > 0)
        x = x[good] / top[good][:, None]
        x /= np.sqrt(np.einsum("ij,ij->i", x, x))[:, None]
        for r, v in zip(rows[good].tolist(), x):
            out[r] = v
    return out


def _slices(batch: pa.RecordBatch, bytes_of_row: int) -> Iterator[pa.RecordBatch]:
    """The batch in parts whose vectors, as doubles, stay within STEP_BYTES."""
    step = max(1, STEP_BYTES // max(1, bytes_of_row))
    for at in range(0, batch.num_rows, step):
        yield batch.slice(at, step)


def _units(raw: bytes | pa.Buffer, kind: str, size: int) -> np.ndarray:
    """Stored vectors, a row each, scaled as in `unit_rows`."""
    x = np.frombuffer(raw, kind).astype(np.float64).reshape(-1, size)
    x /= np.abs(x).max(axis=1)[:, None]
    x /= np.sqrt(np.einsum("ij,ij->i", x, x))[:, None]
    return x


def spherical_kmeans(x: np.ndarray, k: int, rounds: int = 12, seed: int = 7) -> np.ndarray:
    """k unit centroids; a cell that runs empty takes the vector worst served."""
    rng = np.random.default_rng(seed)
    c = x[rng.choice(len(x), k, replace=False)].copy()
    for _ in range(rounds):
        own, best = np.zeros(len(x), np.int64), np.zeros(len(x))
        for at in range(0, len(x), 1024):
            dots = x[at : at + 1024] @ c.T
            own[at : at + 1024], best[at : at + 1024] = dots.argmax(axis=1), dots.max(axis=1)
        total = np.zeros_like(c)
        np.add.at(total, own, x)
        norm = np.linalg.norm(total, axis=1)
        for empty in np.flatnonzero(norm < 1e-12):
            total[empty] = x[best.argmin()]
            norm[empty] = 1.0
        c = total / np.linalg.norm(total, axis=1)[:, None]
    return c


def near_duplicates(vectors: DataFrame, threshold: float = 0.9, cells: int | None = None, id_col: str = "vec_id", vector_col: str = "embedding", sample: int = SAMPLE, block: int = BLOCK) -> DataFrame:
    """id, n_links (other vectors with cosine >= threshold), component_id (smallest id reachable by
    links) and kept (whether the vector stands for its group)."""
    if not 0 < threshold <= 1:
        raise ValueError("threshold must be in (0, 1]")
    ship(vectors.sparkSession)
    reach = np.sqrt(1 - threshold**2) + 1e-9

    # vectors are stored as given where that is in single precision, and scaled again where they are used
    kind = "<f4" if vectors.schema[vector_col].dataType.elementType.typeName() == "float" else "<f8"

    def narrow(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for whole in batches:
            for batch in _slices(whole, 8 * len(whole.column(1).flatten()) // max(1, whole.num_rows)):
                given = batch.column(1)
                rows = unit_rows(given)
                hashes = [(0, 0) if x is None else divmod(xxhash.xxh3_128_intdigest(x.tobytes()), 1 << 64) for x in rows]
                a, b = (np.array([h[k] for h in hashes], np.uint64).view(np.int64) for k in range(2))
                size = [0 if x is None else len(x) for x in rows]
                flat = given.flatten().to_numpy(zero_copy_only=False).astype(kind)
                end = np.cumsum(pc.fill_null(pc.list_value_length(given), 0).to_numpy(zero_copy_only=False).astype(np.int64)).tolist()
                raw = [flat[e - n : e].tobytes() if n else None for e, n in zip(end, size)]
                yield pa.RecordBatch.from_arrays([batch.column(0).cast(pa.int64()), pa.array(a), pa.array(b), pa.array(size, pa.int32()), pa.array(raw, pa.binary())], names=["vec_id", "k1", "k2", "size", "vec"])

    # read twice, for the groups and for the result, rather than stored
    rows = vectors.select(F.col(id_col).cast("long"), vector_col).mapInArrow(narrow, _NARROW)
    # equal vectors: the smallest id stands for them (copies are merged before the shuffle)
    groups = settled(rows.where("size > 0").groupBy("k1", "k2", "size").agg(F.min("vec_id").alias("rep"), F.count("*").alias("copies"), F.min("vec").alias("vec")))
    # several rows may have one id; a number names each distinct vector
    none = vectors.sparkSession.createDataFrame
    label_parts, link_parts = [none([], "a long, b long")], [none([], "rep long, n long")]
    # a length that only one distinct vector has needs no comparison
    for (size,) in groups.groupBy("size").count().where("count > 1").select("size").toLocalIterator():
        counts, forest = _compared(groups.where((F.col("size") == size) & F.col("rep").isNotNull()), int(size), kind, threshold, reach, cells, sample, block)
        link_parts.append(counts)
        label_parts.append(forest)
    own = rows.select("vec_id", "k1", "k2", "size")
    counts, forest = link_parts[0], label_parts[0]
    for c, f in zip(link_parts[1:], label_parts[1:]):
        counts, forest = counts.union(c), forest.union(f)
    label = components(forest)
    counts = settled(counts.groupBy("rep").agg(F.sum("n").alias("n")))
    known = groups.select("k1", "k2", "size", "rep", "copies").join(counts, "rep", "left").join(label, F.col("rep") == label["id"], "left")
    known = settled(known.select("k1", "k2", "size", (F.coalesce("n", F.lit(0)) + F.col("copies") - 1).alias("n_links"), F.coalesce("component", "rep").alias("component_id")))
    out = own.join(known.where("n_links > 0"), ["k1", "k2", "size"], "left")
    component = F.coalesce("component_id", "vec_id")
    return out.select(F.col("vec_id").alias(id_col), F.coalesce("n_links", F.lit(0)).cast("long").alias("n_links"), component.alias("component_id"), (F.col("vec_id") == component).alias("kept"))


def _apart(dots: np.ndarray, home: np.ndarray, centroids: np.ndarray, reach: float) -> np.ndarray:
    """Whether a vector, by its products with the centroids, is too far from the plane between its home
    and another cell to be close to a vector of that cell."""
    width = np.sqrt(np.maximum(2 - 2 * (centroids @ centroids.T), 0) + 1e-12)  # never less than it is
    return dots[np.arange(len(dots)), home][:, None] - dots > width[home] * reach + 1e-12


def _reached(x: np.ndarray, centroids: np.ndarray, reach: float) -> tuple[np.ndarray, np.ndarray]:
    """(home of each vector, which cells may hold a vector close to it, its home among them)."""
    home, meets = np.zeros(len(x), np.int64), np.ones((len(x), len(centroids)), bool)
    for at in range(0, len(x), 1024):
        dots = x[at : at + 1024] @ centroids.T
        home[at : at + 1024] = own = dots.argmax(axis=1)
        meets[at : at + 1024] = ~_apart(dots, own, centroids, reach) | (np.arange(len(centroids)) == own[:, None])
    return home, meets


def _fitted(x: np.ndarray, total: int, reach: float, cells: int | None, block: int) -> np.ndarray:
    """Centroids of as many cells as `total` vectors call for, their number growing with its root.
    Where cells don't part the vectors, because most reach half of them or more, only so many are made
    as blocks are needed: these keep linked vectors together, so that few blocks hand on links of one."""
    k = min(len(x), cells or max(1, min(len(x) // PER_CELL, int(np.sqrt(total) / 2))))
    centroids = spherical_kmeans(x, k)
    fewer = max(1, min(k, total // block))
    if cells or fewer == k or _reached(x, centroids, reach)[1].mean() < 0.5:
        return centroids
    return spherical_kmeans(x, fewer)


def _runs(batches: Iterator[pa.RecordBatch], most: int) -> Iterator[tuple[int, pa.Table]]:
    """(first column, rows) of rows equal in the first two columns, by which they are sorted; at most
    `most` rows at once."""
    held: list[pa.RecordBatch] = []
    key, n = (0, 0), 0
    for batch in batches:
        c, s = (batch.column(i).to_numpy() for i in range(2))
        cuts = np.flatnonzero((c[1:] != c[:-1]) | (s[1:] != s[:-1])) + 1
        for at, end in zip([0, *cuts.tolist()], [*cuts.tolist(), len(c)]):
            while at < end:
                if n and (n == most or key != (c[at], s[at])):
                    yield key[0], pa.Table.from_batches(held)
                    held, n = [], 0
                key, take = (int(c[at]), int(s[at])), min(end - at, most - n)
                held.append(batch.slice(at, take))
                at, n = at + take, n + take
    if n:
        yield key[0], pa.Table.from_batches(held)


def _links(x: np.ndarray, y: np.ndarray, same: bool, threshold: float) -> Iterator[tuple[np.ndarray, np.ndarray]]:
    """(rows of x, rows of y) of the pairs whose product reaches the threshold in double precision, by
    strips; where x and y are the same, each pair once and no row with itself."""
    size = x.shape[1]
    error = (size + 8) * 2.0**-23  # twice the bound of a product of unit vectors in single precision
    narrow_x, narrow_y = x.astype(np.float32), np.ascontiguousarray(y.astype(np.float32).T)
    step = max(1, STEP_BYTES // (8 * size))
    for k in range(0, len(x), STRIP):
        first = k if same else 0
        dots = (narrow_x[k : k + STRIP] @ narrow_y[:, first:]).ravel()
        at = np.flatnonzero(dots >= threshold - error)
        p, q = np.divmod(at, len(y) - first)
        p, q = p + k, q + first
        keep = p < q if same else np.ones(len(p), bool)
        unsure = np.flatnonzero(keep & (dots[at] < threshold + error))
        for u in range(0, len(unsure), step):
            some = unsure[u : u + step]
            keep[some] = np.einsum("ij,ij->i", x[p[some]], y[q[some]]) >= threshold
        if keep.any():
            yield p[keep], q[keep]


def _compared(groups: DataFrame, size: int, kind: str, threshold: float, reach: float, cells: int | None, sample: int, block: int) -> tuple[DataFrame, DataFrame]:
    """((rep, n) per pair of blocks, forest edges a, b) over distinct vectors of one length."""
    spark = groups.sparkSession
    total = groups.count()
    most, block = max(1, min(sample, SAMPLE_BYTES // (8 * size))), max(1, min(block, STEP_BYTES // (8 * size)))
    by = F.xxhash64("rep")
    # rows with the smallest hashes; a bound on these leaves few more than wanted to be ordered
    bound = min(2**63 - 1, int(-(2**63) + 2**64 * min(1.0, (1.2 * most + 1000) / max(1, total))))
    some = groups.where(by <= F.lit(bound)).select("rep", "vec").orderBy(by, "rep").limit(most).collect()
    x = _units(b"".join(r.vec for r in some), kind, size)
    if not len(x):
        return groups.select("rep", F.lit(0).alias("n")).limit(0), groups.select(F.col("rep").alias("a"), F.col("rep").alias("b")).limit(0)
    centroids = _fitted(x, total, reach, cells, block)
    share = np.bincount(_reached(x, centroids, reach)[0], minlength=len(centroids)) / len(x)
    shared = spark.sparkContext.broadcast((centroids, np.maximum(1, np.ceil(share * total / block)).astype(np.uint64)))

    def assigned(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for whole in batches:
            for batch in _slices(whole, 8 * max(size, len(shared.value[0]))):
                y = _units(b"".join(batch.column(2).to_pylist()), kind, size)
                home = (y @ shared.value[0].T).argmax(axis=1)
                mixed = batch.column(0).to_numpy().view(np.uint64) * np.uint64(0x9E3779B97F4A7C15) >> np.uint64(32)
                yield pa.RecordBatch.from_arrays([pa.array(home, pa.int32()), pa.array(mixed % shared.value[1][home], pa.int32()), *batch.columns], names=["cell", "sub", "rep", "copies", "vec"])

    def packed(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        centroids = shared.value[0]
        for cell, rows in _runs(batches, block):
            raw = b"".join(rows.column("vec").to_pylist())
            y, meets = _units(raw, kind, size), np.arange(len(centroids)) == cell
            for at in range(0, len(y) if len(centroids) > 1 else 0, 1024):
                dots = y[at : at + 1024] @ centroids.T
                meets |= ~_apart(dots, np.full(len(dots), cell), centroids, reach).all(axis=0)
            ids, copies = (rows.column(c).to_numpy().astype(np.int64).tobytes() for c in ("rep", "copies"))
            yield pa.RecordBatch.from_arrays([pa.array([cell], pa.int32()), pa.array([meets.tolist()]), *(pa.array([b], pa.binary()) for b in (ids, copies, raw))], names=["cell", "reaches", "ids", "copies", "vecs"])

    parts = max(1, int(spark.conf.get("spark.sql.shuffle.partitions")), total // (TOGETHER * block))
    placed = groups.select("rep", "copies", "vec").mapInArrow(assigned, "cell int, sub int, rep long, copies long, vec binary")
    blocks = settled(placed.repartition(parts, "cell", "sub").sortWithinPartitions("cell", "sub").mapInArrow(packed, _BLOCK).withColumn("block", F.monotonically_increasing_id()))
    tidy(spark)
    n = blocks.count()
    # enough partitions for all cores: the product has a task for each two of them
    blocks = blocks.coalesce(max(1, -(-n // TOGETHER), min(n, math.isqrt(16 * spark.sparkContext.defaultParallelism))))
    left, right = (blocks.select(*(F.col(c).alias(f"{c}_{side}") for c in blocks.columns)) for side in "ab")
    # of the two orders of two blocks one, chosen so that all tasks have about as many
    once = "(block_a = block_b or (block_a < block_b) = (block_a % 2 <> block_b % 2))"
    met = left.hint("shuffle_replicate_nl").join(right, F.expr(f"{once} and reaches_a[cell_b] and reaches_b[cell_a]"))

    def products(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        centroids = shared.value[0]
        for batch in batches:
            for r in range(batch.num_rows):
                same, cell_a, cell_b = (batch.column(i)[r].as_py() for i in range(3))
                (ids_a, copies_a), (ids_b, copies_b) = ([np.frombuffer(batch.column(i + k)[r].as_buffer(), np.int64) for k in range(2)] for i in (3, 6))
                x = _units(batch.column(5)[r].as_buffer(), kind, size)
                y = x if same else _units(batch.column(8)[r].as_buffer(), kind, size)
                if cell_a != cell_b:  # only what is near the plane between the two
                    pair = centroids[[cell_a, cell_b]]
                    near, close = (~_apart(v @ pair.T, np.full(len(v), k), pair, reach)[:, 1 - k] for k, v in enumerate((x, y)))
                    x, ids_a, copies_a, y, ids_b, copies_b = x[near], ids_a[near], copies_a[near], y[close], ids_b[close], copies_b[close]
                if not len(x) or not len(y):
                    continue
                n_a, n_b, forest = np.zeros(len(x), np.int64), np.zeros(len(y), np.int64), Forest(np.concatenate([ids_a, ids_b]))
                at_a, at_b = (np.searchsorted(forest.ids, i) for i in (ids_a, ids_b))
                for p, q in _links(x, y, same, threshold):
                    other = at_a[p] != at_b[q]  # rows of one id aren't linked
                    p, q = p[other], q[other]
                    n_a += np.bincount(p, copies_b[q], len(x)).astype(np.int64)
                    n_b += np.bincount(q, copies_a[p], len(y)).astype(np.int64)
                    new = forest.up[at_a[p]] != forest.up[at_b[q]]
                    if new.any():
                        forest.add(ids_a[p[new]], ids_b[q[new]])
                ids, counts = np.concatenate([ids_a, ids_b]), np.concatenate([n_a, n_b])
                some, e = np.flatnonzero(counts), np.concatenate(forest.edges)
                yield pa.RecordBatch.from_arrays([pa.array(np.append(ids[some], e[:, 0])), pa.array(np.append(counts[some], e[:, 1])), pa.array(np.append(np.zeros(len(some), bool), np.ones(len(e), bool)))], names=["a", "b", "edge"])

    wanted = met.select(F.expr("block_a = block_b").alias("same"), "cell_a", "cell_b", "ids_a", "copies_a", "vecs_a", "ids_b", "copies_b", "vecs_b")
    found = settled(wanted.mapInArrow(products, "a long, b long, edge boolean"))
    return found.where("not edge").select(F.col("a").alias("rep"), F.col("b").alias("n")), found.where("edge").select("a", "b")
