"""Audio fingerprints of media columns and the alignment of recordings.

A recording (16-bit mono samples) becomes frames of 12 pitch-class energies.  Sixteen rectangle
filters, evaluated over an integral image of the frames, give two bits each (Gray-coded), packed into
one 32-bit integer per frame.  All equal integers of two recordings vote in a histogram of offsets;
RUN of them at one offset, in a row or not, make a candidate, and at the offset with most votes the
bit errors of the overlap decide.  Recordings are dealt to blocks and every block meets every other,
so no candidate is lost, whatever a third recording shares with both; a pair of blocks hands on the
best partner of each recording and a spanning forest, not the links.

The tables hold no audio: for the query, `render` plays each embedding as a score, one note per
component, so that near vectors sound alike.

Cases: null or too short recordings have no integers and align with nothing; recordings with equal
fingerprints stand for each other; long recordings are read whole, in blocks of frames; ties in votes
go to the smaller offset; extra columns are not read; an empty table gives no rows.
"""

from __future__ import annotations

from collections.abc import Callable, Iterator
from itertools import groupby

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from querydelta.shipping import ship

from .common import Forest, components, settled

RATE, FRAME, HOP = 11025, 4096, 1365
#: Frames transformed at once.
FRAMES_AT_ONCE = 256
#: Equal integers at one offset that make a candidate; least overlap and most bit errors of an alignment.
RUN, LEAST_OVERLAP, MOST_ERROR = 3, 8, 0.25
#: Integers of a block, about; votes and overlapping integers held at once, about.
BLOCK, VOTES_AT_ONCE = 300_000, 2_000_000
# fixed values: filters as (kind, first pitch class, height, width); kinds are those of `_filtered`
FILTERS = (
    (0, 0, 3, 4), (0, 4, 4, 8), (0, 8, 3, 12), (1, 0, 4, 4), (1, 3, 6, 8), (1, 6, 6, 6), (2, 0, 6, 4), (2, 5, 5, 8),
    (2, 2, 8, 12), (3, 0, 6, 6), (3, 6, 6, 8), (4, 1, 6, 9), (4, 5, 6, 12), (5, 0, 9, 4), (5, 3, 9, 8), (2, 0, 12, 16),
)
LEVELS = (-0.15, 0.0, 0.15)
GRAY = np.array([0, 1, 3, 2], np.uint32)
WIDEST = max(f[3] for f in FILTERS)


def _pitch_table() -> np.ndarray:
    """Which pitch class each spectrum bin adds to; -1 outside 28 to 3520 Hz."""
    hz = np.arange(FRAME // 2 + 1) * RATE / FRAME
    out = np.full(len(hz), -1)
    use = (hz >= 28) & (hz <= 3520)
    out[use] = np.round(12 * np.log2(hz[use] / 440.0)).astype(int) % 12
    return out


_PITCH = _pitch_table()
_WINDOW = np.hamming(FRAME)
_ONTO = np.stack([(_PITCH == k).astype(float) for k in range(12)], axis=1)


def chroma(samples: np.ndarray) -> np.ndarray:
    """(frames, 12): pitch-class energies, smoothed over five frames and scaled to length 1."""
    n = (len(samples) - FRAME) // HOP + 1
    if n < 5:
        return np.zeros((0, 12))
    view = np.lib.stride_tricks.sliding_window_view(samples, FRAME)[::HOP]
    rows = [np.abs(np.fft.rfft(view[k : k + FRAMES_AT_ONCE] * _WINDOW, axis=1)) ** 2 @ _ONTO for k in range(0, n, FRAMES_AT_ONCE)]
    energy = np.concatenate(rows)
    smooth = sum(w * energy[k : n - 4 + k] for k, w in enumerate((0.25, 0.75, 1.0, 0.75, 0.25)))
    norm = np.linalg.norm(smooth, axis=1, keepdims=True)
    return np.where(norm > 0.01, smooth / np.maximum(norm, 1e-12), 0.0)


def _filtered(total: np.ndarray, kind: int, y: int, height: int, width: int, n: int) -> np.ndarray:
    """Filter responses at frames 0..n-1 from the integral image: log of the ratio of two areas."""

    def area(x0: int, y0: int, x1: int, y1: int) -> np.ndarray:
        x = np.arange(n)
        return total[x + x1, y1] - total[x + x0, y1] - total[x + x1, y0] + total[x + x0, y0]

    top, half, mid, third = y + height, y + height // 2, width // 2, max(1, width // 3)
    if kind == 0:  # the whole against nothing
        a, b = area(0, y, width, top), np.zeros(n)
        return np.log((1 + a) / (1 + b)) - np.log1p(width * height / 12**0.5 / 3)
    if kind == 1:  # low against high pitches
        a, b = area(0, y, width, half), area(0, half, width, top)
    elif kind == 2:  # before against after
        a, b = area(0, y, mid, top), area(mid, y, width, top)
    elif kind == 3:  # crossed quarters
        a, b = area(0, y, mid, half) + area(mid, half, width, top), area(mid, y, width, half) + area(0, half, mid, top)
    elif kind == 4:  # middle time against both ends
        a, b = area(third, y, 2 * third, top), area(0, y, third, top) + area(2 * third, y, width, top)
    else:  # middle pitches against outer ones
        h = height // 3
        a, b = area(0, y + h, width, y + 2 * h), area(0, y, width, y + h) + area(0, y + 2 * h, width, top)
    return np.log((1 + a) / (1 + b))


def fingerprint(samples: np.ndarray | None) -> np.ndarray:
    """32-bit integers, one per frame from which the widest filter fits."""
    frames = chroma(np.asarray(samples, np.float64) / 32768.0) if samples is not None else np.zeros((0, 12))
    n = len(frames) - WIDEST + 1
    if n < 1:
        return np.zeros(0, np.uint32)
    total = np.zeros((len(frames) + 1, 13))
    np.cumsum(np.cumsum(frames, axis=0), axis=1, out=total[1:, 1:])
    out = np.zeros(n, np.uint32)
    for f in FILTERS:
        out = (out << np.uint32(2)) | GRAY[np.searchsorted(LEVELS, _filtered(total, *f, n))]
    return out


_NOTES: list[np.ndarray] = []


def render(vector: np.ndarray | None) -> np.ndarray | None:
    """The vector as a score: one note of HOP samples per component, its pitch the component's place
    in steps of a quarter of the spread, over two octaves."""
    if vector is None or not len(vector) or not np.isfinite(vector).all() or not vector.any():
        return None
    if not _NOTES:
        t = np.arange(HOP) / RATE
        _NOTES.append(np.stack([6000 * np.sin(2 * np.pi * 220.0 * 2 ** (k / 12) * t) * np.hanning(HOP) ** 0.25 for k in range(25)]).astype(np.int16))
    spread = np.sqrt((vector.astype(np.float64) ** 2).mean())
    return _NOTES[0][np.clip(np.round(vector / spread * 4) + 12, 0, 24).astype(int)].reshape(-1)


def _samples(value: pa.Scalar) -> np.ndarray | None:
    data = value.as_py()
    return None if data is None else np.frombuffer(data[: len(data) // 2 * 2], "<i2")


def _played(value: pa.Scalar) -> np.ndarray | None:
    v = value.values
    return None if v is None or v.null_count else render(v.to_numpy(zero_copy_only=False))


def fingerprints(media: DataFrame, id_col: str, media_col: str, played: bool = False) -> DataFrame:
    """(id, ints) of a column of 16-bit mono samples at RATE, or with `played` of vectors as scores."""
    ship(media.sparkSession)
    take: Callable = _played if played else _samples

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in batches:
            for k in range(0, batch.num_rows, 512):
                part = batch.slice(k, 512)
                ints = [fingerprint(take(v)).view(np.int32) for v in part.column(1)]
                yield pa.RecordBatch.from_arrays([part.column(0).cast(pa.int64()), pa.array(ints, pa.list_(pa.int32()))], names=["id", "ints"])

    return media.select(id_col, media_col).mapInArrow(run, "id long, ints array<int>")


def _ranges(first: np.ndarray, size: np.ndarray) -> np.ndarray:
    """first, first + 1, ... of each size, one after the other."""
    return np.repeat(first - np.cumsum(size) + size, size) + np.arange(size.sum())


def _cuts(size: np.ndarray, most: int) -> list[int]:
    """Ends of runs whose sizes sum up to about `most`; at least one element each."""
    total, ends = np.cumsum(size), []
    while not ends or ends[-1] < len(size):
        at = ends[-1] if ends else 0
        ends.append(max(at + 1, int(np.searchsorted(total, (total[at - 1] if at else 0) + most, "right"))))
    return ends


class Side:
    """Recordings of a block: ids, lengths, integers one recording after the other."""

    def __init__(self, ids: bytes, sizes: bytes, ints: bytes):
        self.ids, self.sizes, self.ints = np.frombuffer(ids, np.int64), np.frombuffer(sizes, np.int64), np.frombuffer(ints, np.uint32)
        self.starts = np.cumsum(self.sizes) - self.sizes
        self.row = np.repeat(np.arange(len(self.ids)), self.sizes)


def block_links(x: Side, y: Side, same: bool, run: int, least_overlap: int, most_error: float) -> Iterator[tuple[np.ndarray, ...]]:
    """Links between two blocks as (hub, rep, votes, offset, bit_error), hub the smaller id, in parts."""
    order = np.argsort(y.ints, kind="stable")
    low = np.searchsorted(y.ints[order], x.ints, "left")
    n = np.searchsorted(y.ints[order], x.ints, "right") - low
    most = int(max(x.sizes.max(), y.sizes.max()))
    wide = 2 * most + 1
    per_row = np.add.reduceat(n, x.starts)
    row = 0
    for stop in _cuts(per_row, VOTES_AT_ONCE):
        first, last = x.starts[row], x.starts[stop - 1] + x.sizes[stop - 1]
        keys, votes = np.zeros(0, np.int64), np.zeros(0, np.int64)
        at = first
        for end in first + np.array(_cuts(n[first:last], VOTES_AT_ONCE)):
            p, q = np.repeat(np.arange(at, end), n[at:end]), order[_ranges(low[at:end], n[at:end])]
            i, j = x.row[p], y.row[q]
            ahead = x.ids[i] < y.ids[j]
            offset = np.where(ahead, 1, -1) * ((p - x.starts[i]) - (q - y.starts[j]))
            key = (i * len(y.ids) + j) * wide + offset + most
            k, c = np.unique(key[ahead] if same else key, return_counts=True)
            if len(keys):
                k, where = np.unique(np.concatenate([keys, k]), return_inverse=True)
                c = np.bincount(where, np.concatenate([votes, c])).astype(np.int64)
            keys, votes, at = k, c, end
        row = stop
        keys, votes = keys[votes >= run], votes[votes >= run]
        pair, offset = keys // wide, keys % wide - most
        best = np.lexsort((offset, -votes, pair))
        best = best[np.append(True, pair[best][1:] != pair[best][:-1])] if len(best) else best
        i, j, offset, votes = pair[best] // len(y.ids), pair[best] % len(y.ids), offset[best], votes[best]
        ahead = x.ids[i] < y.ids[j]
        # `offset` is counted from the smaller id; back to the place in x less that in y
        shift = np.where(ahead, offset, -offset)
        begin = np.maximum(-shift, 0)
        overlap = np.minimum(y.sizes[j] - begin, x.sizes[i] - begin - shift)
        use = np.flatnonzero(overlap >= least_overlap)
        done = 0
        for end in _cuts(overlap[use], VOTES_AT_ONCE) if len(use) else ():
            u = use[done:end]
            done = end
            size, a, b = overlap[u], x.starts[i[u]] + begin[u] + shift[u], y.starts[j[u]] + begin[u]
            wrong = np.add.reduceat(np.bitwise_count(x.ints[_ranges(a, size)] ^ y.ints[_ranges(b, size)]), np.cumsum(size) - size, dtype=np.int64)
            error = wrong / (32.0 * size)
            ok = error <= most_error
            u, ends = u[ok], (x.ids[i[u]][ok], y.ids[j[u]][ok])
            yield np.minimum(*ends), np.maximum(*ends), votes[u], offset[u], error[ok]


def _best(found: list[np.ndarray]) -> list[np.ndarray]:
    """Of links as columns the one of each rep with most votes, then the smallest hub."""
    hub, rep, votes, *_ = found
    order = np.lexsort((hub, -votes, rep))
    keep = order[np.append(True, rep[order][1:] != rep[order][:-1])] if len(order) else order
    return [c[keep] for c in found]


_BLOCK = "b int, ids binary, sizes binary, ints binary"
_LINK = "hub long, rep long, votes long, offset long, bit_error double, edge boolean"


def _blocks(same: DataFrame) -> tuple[DataFrame, int]:
    """(a row per block: its recordings as binary columns; how many blocks there may be)."""
    total = same.agg(F.coalesce(F.sum(F.size("ints")), F.lit(0)).alias("n")).first().n
    count = max(1, -(-total // BLOCK))

    def pack(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        rows = (r for batch in batches for r in zip(batch.column(0).to_pylist(), batch.column(1).to_pylist(), (v.values.to_numpy() for v in batch.column(2))))
        for b, group in groupby(rows, key=lambda r: r[0]):
            _, ids, ints = zip(*group)
            cells = [np.array(ids, np.int64), np.array([len(v) for v in ints], np.int64), np.concatenate(ints)]
            yield pa.RecordBatch.from_arrays([pa.array([b], pa.int32()), *(pa.array([c.tobytes()], pa.binary()) for c in cells)], names=["b", "ids", "sizes", "ints"])

    dealt = same.select(F.expr(f"cast(pmod(xxhash64(rep), {count}) as int)").alias("b"), "rep", "ints")
    return settled(dealt.repartition("b").sortWithinPartitions("b").mapInArrow(pack, _BLOCK)), count


def _links(same: DataFrame, run: int, least_overlap: int, most_error: float) -> DataFrame:
    """Of each two blocks the best link of each rep and, marked `edge`, a spanning forest."""
    blocks, count = _blocks(same)

    def meet(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        """Rows by pair of blocks: the first one, and behind it the second if that is another."""
        held: tuple | None = None
        for batch in batches:
            for r in batch.to_pylist():
                pair = r["x"], r["y"]
                if not r["side"]:
                    held = pair, Side(r["ids"], r["sizes"], r["ints"])
                    if r["x"] < r["y"]:
                        continue
                elif held is None or held[0] != pair:
                    continue  # the first block holds nothing
                x = held[1]
                y = Side(r["ids"], r["sizes"], r["ints"]) if r["side"] else x
                forest, best = Forest(np.concatenate([x.ids, y.ids])), None
                for found in block_links(x, y, x is y, run, least_overlap, most_error):
                    forest.add(found[0], found[1])
                    best = _best(list(found) if best is None else [np.concatenate(c) for c in zip(best, found)])
                if best is None:
                    continue
                e = np.concatenate(forest.edges)
                none = np.zeros(len(e), np.int64)
                columns = [np.append(best[0], e[:, 0]), np.append(best[1], e[:, 1]), *(np.append(c, none) for c in best[2:]), np.append(np.zeros(len(best[0]), bool), np.ones(len(e), bool))]
                yield pa.RecordBatch.from_arrays([pa.array(c) for c in columns], names=["hub", "rep", "votes", "offset", "bit_error", "edge"])

    body = ("ids", "sizes", "ints")
    first = blocks.select(F.col("b").alias("x"), F.explode(F.sequence(F.col("b"), F.lit(count - 1))).alias("y"), F.lit(0).alias("side"), *body)
    second = blocks.where("b > 0").select(F.explode(F.sequence(F.lit(0), F.col("b") - 1)).alias("x"), F.col("b").alias("y"), F.lit(1).alias("side"), *body)
    parts = int(same.sparkSession.conf.get("spark.sql.shuffle.partitions"))
    both = first.union(second).repartition(parts, "x", "y").sortWithinPartitions("x", "y", "side")
    return settled(both.mapInArrow(meet, _LINK))


def align(prints: DataFrame, run: int = RUN, least_overlap: int = LEAST_OVERLAP, most_error: float = MOST_ERROR) -> DataFrame:
    """Per recording: n_ints, ints, aligned_to (of all partners with a smaller id that hold, the one
    with most votes, the smaller id on ties), offset (places by which this recording is behind it),
    bit_error and component_id."""
    prints = settled(prints)
    named = prints.withColumn("k", F.xxhash64("ints"))
    same = settled(named.where(F.size("ints") > 0).groupBy("k", "ints").agg(F.min("id").alias("rep")))
    found = _links(same.select("rep", "ints"), run, least_overlap, most_error)
    links = found.where("not edge")
    label = components(found.where("edge"), "hub", "rep")
    top = links.groupBy("rep").agg(F.max(F.struct("votes", (-F.col("hub")).alias("h"), "offset", "bit_error")).alias("t"))
    known = same.select("k", "ints", "rep").join(top, "rep", "left").join(label, F.col("rep") == label["id"], "left")
    known = settled(known.select(F.col("k").alias("k2"), F.col("ints").alias("ints2"), "rep", (-F.col("t.h")).alias("aligned_to"), F.col("t.offset").alias("offset"), F.col("t.bit_error").alias("bit_error"), F.coalesce("component", "rep").alias("component")))
    # recordings that nothing else resembles need no row of the table: only the others are joined
    shared = known.where("component <> rep or aligned_to is not null").unionByName(known.join(settled(named.groupBy("k").count().where("count > 1")), F.col("k") == F.col("k2"), "left_semi").where("component = rep and aligned_to is null"))
    out = named.join(shared, (F.col("k") == F.col("k2")) & (F.col("ints") == F.col("ints2")), "left")
    return out.select("id", F.size("ints").cast("long").alias("n_ints"), "ints", "aligned_to", F.col("offset").cast("long").alias("offset"), "bit_error", F.coalesce("component", "id").alias("component_id"))
