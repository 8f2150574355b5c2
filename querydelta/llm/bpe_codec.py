"""Byte-level BPE encoding and decoding through a table of distinct words.

Tasks split the texts of a block of documents into words and send each distinct word of the block
to the partition of its hash.  There every distinct word of the corpus is encoded once and its ids
go back to the blocks that asked.  A block then joins ids to words by position and decodes its
distinct words by a join of their positioned ids with the table of id to piece, which has as many
rows as the vocabulary file.

Words are told apart by their bytes, not by a hash alone.  What is shuffled are the blocks' distinct words, twice, and the texts of the blocks, compressed;
no task holds more than one block or one part of the word table.

Cases: a null or empty text has no ids; special strings in a text are encoded as the library does;
repeated rows give repeated results; extra columns are not read; an empty table gives no rows.
"""

from __future__ import annotations

import hashlib
import json
from collections.abc import Iterator

import numpy as np
import pyarrow as pa
from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F
from pyspark.sql import types as T

from querydelta.shipping import ship

from . import textscan as ts
from .common import parts_for
from .vocabulary import part_encoder

#: Bytes of text in a block; bytes of files for a part of the word table, and its most parts.
BLOCK, PART, MOST_PARTS = 12 << 20, 16 << 20, 4096


def default_tokenizer() -> str:
    from querydelta import _tokenizer_assets

    return _tokenizer_assets.path("byte_bpe_50k.json")


def piece_bytes(path: str) -> list[bytes]:
    """The bytes that each id stands for."""
    with open(path, encoding="utf-8") as f:
        spec = json.load(f)
    printable = [*range(33, 127), *range(161, 173), *range(174, 256)]
    rest = [b for b in range(256) if b not in set(printable)]
    byte = {chr(b): b for b in printable} | {chr(256 + i): b for i, b in enumerate(rest)}
    named = {i: t for t, i in spec["model"]["vocab"].items()} | {x["id"]: x["content"] for x in spec["added_tokens"]}
    return [bytes(byte[c] for c in t) if all(c in byte for c in t) else t.encode() for t in (named.get(i, "") for i in range(max(named) + 1))]


_pieces: dict[str, pa.Table] = {}


def piece_table(path: str) -> pa.Table:
    """(token, piece) of a vocabulary file."""
    if path not in _pieces:
        pieces = piece_bytes(path)
        _pieces[path] = pa.table({"token": pa.array(range(len(pieces)), pa.int32()), "piece": pa.array(pieces, pa.binary())})
    return _pieces[path]


def decoded_words(ids: np.ndarray, lengths: np.ndarray, pieces: pa.Table) -> list[bytes]:
    """The bytes of words given by their ids, one word after the other: positioned ids joined with
    the pieces and put back in order."""
    at = pa.table({"at": pa.array(np.arange(len(ids))), "token": pa.array(ids, pa.int32())})
    rows = at.join(pieces, "token", join_type="left outer").sort_by("at")
    raw, offsets = ts.buffers(rows["piece"])
    data, ends = raw.tobytes(), offsets[np.cumsum(lengths, dtype=np.int64)].tolist()
    return [data[i:j] for i, j in zip([0, *ends[:-1]], ends)] if ends else []


class BlockWords(ts.PartStore):
    """The distinct words of one block, in the order in which they first stand."""

    def __init__(self, encoder, raw: np.ndarray, offsets: np.ndarray):
        super().__init__(16)
        found: list[tuple[np.ndarray, ...]] = [(np.zeros(0, np.int64), np.zeros(0, np.int64), np.zeros(0, np.uint64))]
        for i, j in ts.windows(offsets):
            text = raw[offsets[i] : offsets[j]]
            starts, ends, h = encoder.split(text, offsets[i : j + 1] - offsets[i])
            if len(h):
                self.rows(encoder.folded(text), starts, ends, h, lambda one: found.append((starts[one] + offsets[i], ends[one] + offsets[i], h[one])))
        self.starts, self.ends, self.h = (np.concatenate(x) for x in zip(*found))

    def full(self) -> bool:
        return False


def _blocks(batches: Iterator[pa.RecordBatch], size: int) -> Iterator[tuple[int, pa.Array, np.ndarray, np.ndarray]]:
    """(block id, document ids, bytes, offsets).  Batches name their partition of the documents; that
    of the task won't do, as a union counts partitions anew."""
    done = 0
    for batch in batches:
        n = (batch.column(2)[0].as_py() << 32) + done if batch.num_rows else 0
        raw, offsets = ts.buffers(batch.column(1))
        for i, j in ts.windows(offsets, size):
            yield n, batch.column(0).slice(i, j - i), raw[offsets[i] : offsets[j]], offsets[i : j + 1] - offsets[i]
            n, done = n + 1, done + 1


def _pack(rows: list) -> bytes:
    """Arrays as bytes with their lengths in front."""
    return b"".join(len(x).to_bytes(8, "little") + x for x in (r if isinstance(r, bytes) else r.tobytes() for r in rows))


def _unpack(data: bytes) -> list[bytes]:
    out, at = [], 0
    while at < len(data):
        n = int.from_bytes(data[at : at + 8], "little")
        out.append(data[at + 8 : at + 8 + n])
        at += 8 + n
    return out


def encode_documents(docs: DataFrame, tokenizer: str | None = None, id_col: str = "doc_id", text_col: str = "text", digests: bool = False, block: int = BLOCK) -> DataFrame:
    """id, n_tokens, ids, decoded; with `digests` their SHA-256 (ids as decimals joined by commas)
    in ids_sha256 and decoded_sha256 instead."""
    ship(docs.sparkSession)
    path = tokenizer or default_tokenizer()
    docs = docs.select(id_col, text_col, F.spark_partition_id().alias("partition"))
    parts = parts_for(docs, PART, MOST_PARTS)
    id_field = docs.schema[0]
    results = [("n_tokens", T.LongType()), *((("ids_sha256", T.StringType()), ("decoded_sha256", T.StringType())) if digests else (("ids", T.ArrayType(T.IntegerType())), ("decoded", T.StringType())))]
    schema = T.StructType([id_field, *(T.StructField(n, t) for n, t in results)])
    id_kind = np.uint16 if piece_table(path).num_rows <= 1 << 16 else np.uint32
    id_type = pa.string() if isinstance(id_field.dataType, T.StringType) else pa.int64()

    def distinct(encoder, raw: np.ndarray, offsets: np.ndarray) -> tuple[np.ndarray, np.ndarray, np.ndarray, np.ndarray]:
        """The block's distinct words by part and hash: hashes, starts, ends, bounds of the parts."""
        found = BlockWords(encoder, raw, offsets)
        part = (ts.mix(found.h) % np.uint64(parts)).astype(np.int64)
        order = np.lexsort((found.starts, found.h, part))
        return found.h[order], found.starts[order], found.ends[order], np.searchsorted(part[order], np.arange(parts + 1))

    def words(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        encoder, squeeze = part_encoder(path, False), _squeezer()
        for block_id, _, raw, offsets in _blocks(batches, block):
            h, starts, ends, bounds = distinct(encoder, raw, offsets)
            sizes = ends - starts
            flat, _ = ts.ragged(starts, sizes, np.arange(len(h)))
            chars, run = raw[flat], np.append(0, np.cumsum(sizes))
            full = np.flatnonzero(np.diff(bounds))
            rows = [squeeze.compress(_pack([sizes[a:b].astype(np.uint32), chars[run[a] : run[b]]])) for a, b in zip(bounds[full].tolist(), bounds[full + 1].tolist())]
            for k in range(0, len(rows), 512):
                yield pa.RecordBatch.from_arrays([pa.array(full[k : k + 512], pa.int64()), pa.array([block_id] * len(rows[k : k + 512]), pa.int64()), pa.array(rows[k : k + 512], pa.binary())], names=["part", "block", "body"])

    def encoded(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        """Rows of one partition: every distinct word is encoded when it first comes."""
        encoder, squeeze, open_ = part_encoder(path, False), _squeezer(), _opener()
        encoder.forget()
        for batch in batches:
            out = []
            for body in batch.column(2):
                sizes, chars = _unpack(open_.decompress(body.as_py()))
                sizes, chars = np.frombuffer(sizes, np.uint32).astype(np.int64), np.frombuffer(chars, np.uint8)
                ends = np.cumsum(sizes)
                h = ts.hashes(encoder.folded(chars), ends - sizes, ends)
                index = encoder.lookup(chars, ends - sizes, ends, h)
                flat, n = ts.ragged(encoder.at, encoder.length, index)
                out.append(squeeze.compress(_pack([h.sum(keepdims=True), n.astype(np.uint32), encoder.ids[flat].astype(id_kind)])))
            yield pa.RecordBatch.from_arrays([batch.column(1), batch.column(0), pa.array(out, pa.binary())], names=["block", "part", "body"])

    def texts(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        squeeze = _squeezer()
        for block_id, ids, raw, offsets in _blocks(batches, block):
            sink = pa.BufferOutputStream()
            with pa.ipc.new_stream(sink, pa.schema([("id", id_type)])) as w:
                w.write_batch(pa.RecordBatch.from_arrays([ids.cast(id_type)], names=["id"]))
            body = _pack([squeeze.compress(x) for x in (sink.getvalue().to_pybytes(), offsets.tobytes(), raw.tobytes())])
            yield pa.RecordBatch.from_arrays([pa.array([block_id], pa.int64()), pa.array([parts], pa.int64()), pa.array([body], pa.binary())], names=["block", "part", "body"])

    def assembled(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        """Rows sorted by block and part: a block's answers in the order of its words, then its texts."""
        encoder, table, open_ = part_encoder(path, False), piece_table(path), _opener()
        at: int | None = None
        answers: dict[int, tuple[np.ndarray, ...]] = {}
        for batch in batches:
            for b, part, body in zip(batch.column(0).to_pylist(), batch.column(1).to_pylist(), batch.column(2)):
                if b != at:
                    at, answers = b, {}
                if part < parts:
                    check, n, ids = _unpack(open_.decompress(body.as_py()))
                    answers[part] = np.frombuffer(check, np.uint64), np.frombuffer(n, np.uint32), np.frombuffer(ids, id_kind)
                    continue
                ids_, offsets, raw = (open_.decompress(x) for x in _unpack(body.as_py()))
                doc_ids = pa.ipc.open_stream(ids_).read_all().column(0).combine_chunks()
                offsets, raw = np.frombuffer(offsets, np.int64), np.frombuffer(raw, np.uint8)
                encoder.forget()
                h, starts, ends, bounds = distinct(encoder, raw, offsets)
                # an answer whose words aren't this block's (a rerun that read other rows) isn't used
                good = [p for p, (check, n, _) in answers.items() if bounds[p + 1] - bounds[p] == len(n) and h[bounds[p] : bounds[p + 1]].sum() == check[0]]
                if good:
                    here = np.concatenate([np.arange(bounds[p], bounds[p + 1]) for p in good])
                    n = np.concatenate([answers[p][1] for p in good]).astype(np.int64)
                    ids, place = np.concatenate([answers[p][2] for p in good]).astype(np.int32), np.cumsum(n) - n

                    def told(one: np.ndarray, n=n, ids=ids, place=place) -> None:
                        flat, sizes = ts.ragged(place, n, one)
                        encoder.keep(sizes.astype(np.int32), ids[flat])

                    if len(here):
                        encoder.rows(encoder.folded(raw), starts[here], ends[here], h[here], told)
                note_unanswered(len(h) - sum(len(answers[p][1]) for p in good))
                yield from joined(encoder, table, doc_ids, offsets, raw)

    def joined(encoder, table: pa.Table, doc_ids: pa.Array, offsets: np.ndarray, raw: np.ndarray) -> Iterator[pa.RecordBatch]:
        decimal = [b",%d" % i for i in range(table.num_rows)]
        number: list[bytes] = []
        decoded: list[bytes] = []
        for i, j in ts.windows(offsets):
            own, text = offsets[i : j + 1] - offsets[i], raw[offsets[i] : offsets[j]]
            starts, ends, h = encoder.split(text, own)
            before = encoder.generation
            index = encoder.lookup(text, starts, ends, h)
            if encoder.generation != before:
                number, decoded = [], []
            if len(number) < len(encoder):
                new = slice(len(number), None)
                ids = encoder.ids[encoder.at[len(number)] :]
                decoded += decoded_words(ids, encoder.length[new], table)
                digits = [decimal[t] for t in ids.tolist()]
                stops = np.cumsum(encoder.length[new], dtype=np.int64).tolist()
                number += [b"".join(digits[a:b]) for a, b in zip([0, *stops[:-1]], stops)]
            run = np.append(0, np.cumsum(encoder.length[index], dtype=np.int64))
            first = np.searchsorted(starts, own)
            rows = index.tolist()
            out: list[list] = [[], [], []]
            for d in range(j - i):
                a, b = int(first[d]), int(first[d + 1])
                out[0].append(int(run[b] - run[a]))
                text_ = b"".join([decoded[k] for k in rows[a:b]])
                if digests:
                    out[1].append(hashlib.sha256(b"".join([number[k] for k in rows[a:b]])[1:]).hexdigest())
                    out[2].append(hashlib.sha256(text_).hexdigest())
                else:
                    flat, _ = ts.ragged(encoder.at, encoder.length, index[a:b])
                    out[1].append(encoder.ids[flat].tolist())
                    out[2].append(text_.decode("utf-8", "replace"))
            types = [pa.int64(), *([pa.string()] * 2 if digests else [pa.list_(pa.int32()), pa.string()])]
            yield pa.RecordBatch.from_arrays([doc_ids.slice(i, j - i), *(pa.array(x, t) for x, t in zip(out, types))], names=[f.name for f in schema])

    asked = docs.mapInArrow(words, "part long, block long, body binary").repartition(parts, "part")
    answers = asked.mapInArrow(encoded, "block long, part long, body binary")
    payload = docs.mapInArrow(texts, "block long, part long, body binary")
    rows = answers.union(payload).repartition(parts, "block").sortWithinPartitions("block", "part")
    return rows.mapInArrow(assembled, schema)


def note_unanswered(words: int) -> None:
    """Called per block with the number of words that the word table gave no answer for."""


def _squeezer():
    import zstandard

    return zstandard.ZstdCompressor(level=3)


def _opener():
    import zstandard

    return zstandard.ZstdDecompressor()


def decode_ids(rows: DataFrame, ids_col: str = "ids", id_col: str = "doc_id", tokenizer: str | None = None) -> DataFrame:
    """(id, decoded bytes) by a join of positioned ids with the id-to-piece table; the table's size
    is that of the vocabulary file, so it is broadcast."""
    pieces = rows.sparkSession.createDataFrame(piece_table(tokenizer or default_tokenizer()))
    at = rows.select(id_col, F.posexplode_outer(ids_col).alias("at", "token"))
    one = at.join(F.broadcast(pieces), "token", "left").groupBy(id_col).agg(F.sort_array(F.collect_list(F.struct("at", "piece"))).alias("p"))
    return one.select(id_col, _concat(F.col("p")).alias("decoded"))


def _concat(p: Column) -> Column:
    return F.unhex(F.array_join(F.transform(p, lambda x: F.hex(x["piece"])), ""))
