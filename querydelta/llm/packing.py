"""Packing of tokenised documents into sequences of a fixed capacity.

Documents are encoded, ended with an end token and cut at multiples of the capacity.  The pieces
are dealt at random into groups whose size does not depend on the input's or its texts', and in each they
are placed by first-fit decreasing: a tournament tree over the bins' free room finds the first bin
that takes a piece in logarithmic time.  Groups are independent, so lost tasks are simply rerun.

Cases: a null or empty text is the end token alone; a document longer than the capacity fills
whole sequences and leaves a rest; equal rows are packed each for itself; extra columns are not
read; an empty table gives no rows.
"""

from __future__ import annotations

import zlib
from collections.abc import Iterator

import numpy as np
import pandas as pd
import pyarrow as pa
from pyspark import TaskContext
from pyspark.sql import DataFrame
from pyspark.sql import functions as F
from pyspark.sql import types as T

from querydelta.shipping import ship

from . import textscan as ts
from .vocabulary import part_encoder

CAPACITY = 4096
END = 2
#: Pieces in a group, on average.
GROUP = 8192


def default_tokenizer() -> str:
    from querydelta import _tokenizer_assets

    return _tokenizer_assets.path("word_bpe_49k.json")


def document_ids(column: pa.Array, path: str, end: int) -> Iterator[tuple[np.ndarray, np.ndarray]]:
    """For windows of texts: (flat ids with `end` after each text, offsets of the texts in them)."""
    encoder = part_encoder(path, fold=True)
    raw, offsets = ts.buffers(column)
    for i, j in ts.windows(offsets):
        own = offsets[i : j + 1] - offsets[i]
        text = raw[offsets[i] : offsets[j]]
        starts, ends, h = encoder.split(text, own)
        index = encoder.lookup(text, starts, ends, h)
        flat, n = ts.ragged(encoder.at, encoder.length, index)
        run = np.append(0, np.cumsum(n))
        stops = run[np.searchsorted(starts, own)]
        yield np.insert(encoder.ids[flat], stops[1:], end).astype("<u4"), stops + np.arange(len(stops))


def cut_documents(docs: DataFrame, capacity: int = CAPACITY, end: int = END, tokenizer: str | None = None, id_col: str = "doc_id", text_col: str = "text", keep_ids: bool = False) -> DataFrame:
    """Pieces of at most `capacity` ids: id, start, length, ids_crc32, doc_tokens, a random draw and,
    with `keep_ids`, the ids themselves."""
    ship(docs.sparkSession)
    path = tokenizer or default_tokenizer()
    names = ["start", "length", "ids_crc32", "doc_tokens", "draw"]
    fields = [docs.select(id_col).schema[0], *(T.StructField(n, T.LongType()) for n in names)]
    if keep_ids:
        fields.append(T.StructField("ids", T.ArrayType(T.IntegerType())))

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        n = TaskContext.get().partitionId() << 36
        for batch in batches:
            done = 0
            for ids, at in document_ids(batch.column(1), path, end):
                data, size = ids.tobytes(), np.diff(at)
                per = -(-size // capacity)
                doc = np.repeat(np.arange(len(size)), per)
                start = (np.arange(len(doc)) - np.repeat(np.cumsum(per) - per, per)) * capacity
                length = np.minimum(capacity, size[doc] - start)
                first = at[doc] + start
                crc = [zlib.crc32(data[4 * a : 4 * (a + b)]) for a, b in zip(first.tolist(), length.tolist())]
                draw = (ts.mix(np.arange(n, n + len(doc), dtype=np.uint64)) >> np.uint64(1)).astype(np.int64)
                n += len(doc)
                cols = [batch.column(0).take(pa.array(done + doc)), *(pa.array(x, pa.int64()) for x in (start, length, crc, size[doc], draw))]
                if keep_ids:
                    cols.append(pa.array([ids[a : a + b] for a, b in zip(first.tolist(), length.tolist())], pa.list_(pa.int32())))
                done += len(size)
                yield pa.RecordBatch.from_arrays(cols, names=[f.name for f in fields])

    return docs.select(id_col, text_col).mapInArrow(run, T.StructType(fields))


class RoomTree:
    """Tournament tree of the bins' free room; finds the first bin with enough of it."""

    def __init__(self, bins: int, capacity: int):
        self.leaves = 1 << max(0, (bins - 1).bit_length())
        self.room = [capacity] * (2 * self.leaves)

    def place(self, size: int) -> tuple[int, int]:
        """(bin, room it had) of the first bin that takes `size`."""
        room, i = self.room, 1
        while i < self.leaves:
            i *= 2
            if room[i] < size:
                i += 1
        bin_, had = i - self.leaves, room[i]
        room[i] -= size
        while i > 1:
            i //= 2
            room[i] = max(room[2 * i], room[2 * i + 1])
        return bin_, had


def first_fit_decreasing(sizes: np.ndarray, capacity: int = CAPACITY) -> tuple[np.ndarray, np.ndarray]:
    """(bin, offset in it) of each size; ties in the order given."""
    order = np.argsort(-sizes, kind="stable")
    bins, offsets = np.zeros(len(sizes), np.int64), np.zeros(len(sizes), np.int64)
    full = int((sizes == capacity).sum())  # they come first and fill a bin each
    bins[order[:full]] = np.arange(full)
    tree = RoomTree(max(1, len(sizes) - full), capacity)
    for i, size in zip(order[full:].tolist(), sizes[order[full:]].tolist()):
        bin_, had = tree.place(size)
        bins[i], offsets[i] = full + bin_, capacity - had
    return bins, offsets


def pack(docs: DataFrame, capacity: int = CAPACITY, group: int = GROUP, id_col: str = "doc_id", text_col: str = "text", tokenizer: str | None = None, end: int = END, keep_ids: bool = False) -> DataFrame:
    """One row per piece with its sequence_id and its offset there."""
    if capacity < 1 or group < 1:
        raise ValueError("capacity and group must be positive")
    # about as many pieces as there are texts and runs of four bytes an id in them
    size = docs.agg((F.count("*") + F.coalesce(F.sum(F.floor(F.octet_length(text_col) / (4 * capacity))), F.lit(0))).alias("n")).first().n
    groups = max(1, -(-size // group))
    cut = cut_documents(docs, capacity, end, tokenizer, id_col, text_col, keep_ids)
    cut = cut.withColumn("group", F.pmod("draw", F.lit(groups)))
    schema = T.StructType([*(f for f in cut.schema if f.name not in ("draw", "group")), T.StructField("sequence_id", T.LongType()), T.StructField("offset", T.LongType())])

    def place(rows: pd.DataFrame) -> pd.DataFrame:
        rows = rows.sort_values("draw", ignore_index=True)
        bins, offsets = first_fit_decreasing(rows["length"].to_numpy(), capacity)
        out = rows.drop(columns=["draw"])
        out["sequence_id"] = (rows["group"].to_numpy() << 32) + bins
        out["offset"] = offsets
        return out[[f.name for f in schema]]

    return cut.groupBy("group").applyInPandas(place, schema)
