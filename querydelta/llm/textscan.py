"""Vectorised word scanning shared by the text operators.

Texts arrive as Arrow string columns.  Their bytes lie in one buffer, so word
boundaries and word hashes are computed with numpy over that buffer, without a
Python object per word.  Memory is bounded by WINDOW bytes of text (one longer
text makes a window of its own).

A hash takes eight bytes at a time into a keyed 64-bit state through `mix`; words of over LONG
bytes are hashed by XXH3 with a seed.  Equal words have equal hashes.  Words of up to eight bytes and
equal length never share one; others do by chance only, about 2**-64 per pair.  Where a hash names
stored results, `PartStore` compares length and bytes as well, so that a shared hash can't mix up two
words.
"""

from __future__ import annotations

import ctypes
from collections.abc import Callable, Iterator

import numpy as np
import pyarrow as pa
import xxhash

#: Bytes of text handled at once.
WINDOW = 1 << 19
_ODD = np.uint64(0x9E3779B97F4A7C15)
#: Words of more bytes are hashed one by one.
LONG = 64
_KEYS = np.random.Generator(np.random.PCG64(20240229)).integers(1, 1 << 63, LONG // 8 + 1, dtype=np.uint64)
#: Which bytes of a little-endian group of eight the first n are.
_MASK = np.array([(1 << 8 * n) - 1 for n in range(9)], np.uint64)
_LOWER = np.arange(256, dtype=np.uint8)
_LOWER[65:91] += 32
_SPACE = np.zeros(256, bool)
_SPACE[[0x20, 9, 10, 11, 12, 13]] = True


def mix(h: np.ndarray) -> np.ndarray:
    """A bijection of 64-bit values that spreads every bit."""
    h = (h ^ (h >> np.uint64(30))) * np.uint64(0xBF58476D1CE4E5B9)
    h = (h ^ (h >> np.uint64(27))) * np.uint64(0x94D049BB133111EB)
    return h ^ (h >> np.uint64(31))


def lower_ascii(raw: np.ndarray) -> np.ndarray:
    """The bytes with A-Z as a-z."""
    return _LOWER[raw]


def buffers(column: pa.Array) -> tuple[np.ndarray, np.ndarray]:
    """(bytes, offsets) of a string column; nulls are empty."""
    if isinstance(column, pa.ChunkedArray):
        column = column.combine_chunks()
    if column.null_count:
        column = column.fill_null("" if not pa.types.is_binary(column.type) else b"")
    large = pa.types.is_large_string(column.type) or pa.types.is_large_binary(column.type)
    _, at, data = column.buffers()
    if not len(column):
        return np.zeros(0, np.uint8), np.zeros(1, np.int64)
    offsets = np.frombuffer(at, np.int64 if large else np.int32)[column.offset : column.offset + len(column) + 1].astype(np.int64)
    raw = np.frombuffer(data, np.uint8) if data is not None else np.zeros(0, np.uint8)
    return raw[offsets[0] : offsets[-1]], offsets - offsets[0]


def windows(offsets: np.ndarray, size: int = WINDOW) -> Iterator[tuple[int, int]]:
    """Ranges of documents of at most `size` bytes, or of one document."""
    i, n = 0, len(offsets) - 1
    while i < n:
        j = max(i + 1, int(np.searchsorted(offsets, offsets[i] + size, "right")) - 1)
        yield i, min(j, n)
        i = j
    trim()


def trim() -> None:
    """Gives memory that is free again back to the system; workers live on between tasks."""
    pa.default_memory_pool().release_unused()
    if not _libc:
        try:
            _libc.append(ctypes.CDLL("libc.so.6").malloc_trim)
        except (OSError, AttributeError):
            _libc.append(lambda _: 0)
    _libc[0](0)


_libc: list = []


def _eights(raw: np.ndarray) -> np.ndarray:
    """The eight bytes from each place on as one integer; zeros follow the end."""
    padded = np.zeros(len(raw) + 8, np.uint8)
    padded[: len(raw)] = raw
    return np.ndarray((len(raw) + 1,), "<u8", padded, 0, (1,))


def hashes(raw: np.ndarray, starts: np.ndarray, ends: np.ndarray) -> np.ndarray:
    """A 64-bit hash of each raw[starts[i]:ends[i]]; never 0."""
    if not len(starts):
        return np.zeros(0, np.uint64)
    size, eights = ends - starts, _eights(raw)
    h = mix((eights[starts] & _MASK[np.minimum(size, 8)]) + _KEYS[0])
    h = mix(h + size.astype(np.uint64) * np.uint64(0xD6E8FEB86659FD93))
    left = np.flatnonzero((size > 8) & (size <= LONG))
    for k in range(8, LONG, 8):
        if not len(left):
            break
        h[left] = mix(h[left] * _ODD + (eights[starts[left] + k] & _MASK[np.minimum(size[left] - k, 8)]) + _KEYS[k // 8])
        left = left[size[left] > k + 8]
    for i in np.flatnonzero(size > LONG).tolist():
        h[i] = xxhash.xxh3_64_intdigest(raw[starts[i] : ends[i]].tobytes(), int(_KEYS[-1]))
    h[h == 0] = 1
    return h


def plain_words(raw: np.ndarray, offsets: np.ndarray) -> tuple[np.ndarray, np.ndarray]:
    """Starts and ends of the maximal runs without ASCII white space in each text."""
    if not len(raw):
        return np.zeros(0, np.int64), np.zeros(0, np.int64)
    word = ~_SPACE[raw]
    edge = np.zeros(len(raw) + 1, bool)
    edge[offsets] = True
    first = word.copy()
    first[1:] &= ~word[:-1] | edge[1:-1]
    last = word.copy()
    last[:-1] &= ~word[1:] | edge[1:-1]
    return np.flatnonzero(first), np.flatnonzero(last) + 1


def class_cuts() -> np.ndarray:
    """cut[a, b]: a word-splitting pattern of letters, digits, other signs and white space always
    has a boundary between the ASCII bytes a and b, or before white space.  Apostrophes (which
    begin contractions), control bytes and bytes of longer characters make no cut but the last."""
    signs = {b: "letter" if chr(b).isalpha() else "digit" if chr(b).isdigit() else "sign" for b in range(33, 127) if b != 39}
    cut = np.zeros((256, 256), bool)
    for a, x in signs.items():
        for b, y in signs.items():
            cut[a, b] = x != y
    spaces = [32, 9, 10, 13]
    cut[np.ix_([b for b in range(256) if b not in (*spaces, 11, 12, *range(28, 32))], spaces)] = True
    return cut


#: Last and last but one bytes of white space beyond ASCII.
_WIDE_END, _WIDE_BEFORE = np.zeros(256, bool), np.zeros(256, bool)
_WIDE_END[[0x85, 0xA0, *range(0x80, 0x8B), 0xA8, 0xA9, 0xAF, 0x9F]] = True
_WIDE_BEFORE[[0xC2, 0x80, 0x81, 0x9A]] = True


def pieces(raw: np.ndarray, offsets: np.ndarray, cut: np.ndarray, whole: tuple[bytes, ...] = (), wide_space: bool = False) -> tuple[np.ndarray, np.ndarray]:
    """Starts and ends of pieces that together are the texts: a new one begins at each text and
    where cut[byte before, byte] holds, but not inside a string of `whole`, nor with `wide_space`
    after white space beyond ASCII."""
    if not len(raw):
        return np.zeros(0, np.int64), np.zeros(0, np.int64)
    first = np.zeros(len(raw), bool)
    first[1:] = cut.ravel()[(raw[:-1].astype(np.uint16) << 8) | raw[1:]]
    if wide_space:
        at = np.flatnonzero(_WIDE_END[raw[1:-1]] & _WIDE_BEFORE[raw[:-2]])
        first[at + 2] = False
    for word in whole:
        if (raw == word[0]).any():
            data, at = raw.tobytes(), -1
            while (at := data.find(word, at + 1)) >= 0:
                first[at + 1 : at + len(word)] = False
    first[offsets[:-1][offsets[:-1] < len(raw)]] = True
    starts = np.flatnonzero(first)
    return starts, np.append(starts[1:], len(raw))


class HashIndex:
    """Open-addressing map from 64-bit hashes to small integers, looked up in bulk."""

    def __init__(self, bits: int = 21):
        self.bits, self.n = bits, 0
        self.keys = np.zeros(1 << bits, np.uint64)
        self.values = np.zeros(1 << bits, np.int32)

    @property
    def room(self) -> int:
        return (1 << (self.bits - 1)) - self.n

    def find(self, h: np.ndarray) -> np.ndarray:
        """The value of each hash, -1 where there is none."""
        mask = (1 << self.bits) - 1
        slot = (h >> np.uint64(64 - self.bits)).astype(np.int64)
        got = self.keys[slot]
        out = np.where(got == h, self.values[slot], -1)
        left = np.flatnonzero((got != h) & (got != 0))
        slot, h = slot[left], h[left]
        while len(left):
            slot = (slot + 1) & mask
            got = self.keys[slot]
            hit = got == h
            out[left[hit]] = self.values[slot[hit]]
            on = ~hit & (got != 0)
            left, slot, h = left[on], slot[on], h[on]
        return out

    def add(self, h: np.ndarray, values: np.ndarray) -> None:
        """Hashes must be new and distinct."""
        mask = (1 << self.bits) - 1
        self.n += len(h)
        slot = (h >> np.uint64(64 - self.bits)).astype(np.int64)
        while len(h):
            free = np.flatnonzero(self.keys[slot] == 0)
            self.keys[slot[free]] = h[free]
            mine = self.keys[slot] == h
            self.values[slot[mine]] = values[mine]
            slot, h, values = (slot[~mine] + 1) & mask, h[~mine], values[~mine]


class PartStore:
    """Numbers distinct byte strings, looked up in bulk by hash and then compared by length and
    bytes.  A string whose hash another one holds moves on to a further hash."""

    def __init__(self, bits: int = 18):
        self.bits, self.generation = bits, 0
        self.forget()

    def forget(self) -> None:
        """Empties the store; `generation` tells that row numbers start anew."""
        self.known, self._taken = HashIndex(self.bits), np.zeros(0, np.uint64)
        self._size, self._first, self._last = np.zeros(0, np.int64), np.zeros(0, np.uint64), np.zeros(0, np.uint64)
        self._at, self._body = np.zeros(0, np.int64), np.zeros(0, np.uint8)
        self.generation += 1

    def full(self) -> bool:
        """Whether what is stored should go before more comes."""
        return len(self) > 1 << 19 or len(self._body) > 1 << 26

    def learn(self, raw: np.ndarray, starts: np.ndarray, ends: np.ndarray) -> None:
        """Called with new strings in the order of their rows."""

    def __len__(self) -> int:
        return len(self._size)

    @staticmethod
    def _ends(raw: np.ndarray, starts: np.ndarray, ends: np.ndarray) -> tuple[np.ndarray, np.ndarray, np.ndarray]:
        """Length, first and last eight bytes; with up to 16 bytes they are the whole string."""
        size, eights = ends - starts, _eights(raw)
        mask = _MASK[np.minimum(size, 8)]
        return size, eights[starts] & mask, eights[np.maximum(ends - 8, starts)] & mask

    def _same(self, rows: np.ndarray, raw: np.ndarray, starts: np.ndarray, ends: np.ndarray, parts: tuple[np.ndarray, ...]) -> np.ndarray:
        size, first, last = parts
        same = (self._size[rows] == size) & (self._first[rows] == first) & (self._last[rows] == last)
        long = np.flatnonzero(same & (size > 16))
        if len(long):
            here, n = ragged(starts, size, long)
            there, _ = ragged(self._at, self._size, rows[long])
            off = np.add.reduceat(raw[here] != self._body[there], np.cumsum(n) - n)
            same[long[off > 0]] = False
        return same

    def find(self, raw: np.ndarray, starts: np.ndarray, ends: np.ndarray, h: np.ndarray) -> tuple[np.ndarray, np.ndarray]:
        """(row of each string or -1, the hash that it has or would have)."""
        rows = self.known.find(h)
        parts = self._ends(raw, starts, ends)
        todo = np.flatnonzero(rows >= 0)
        taken = h
        while len(todo):
            same = self._same(rows[todo], raw, starts[todo], ends[todo], tuple(x[todo] for x in parts))
            if same.all():
                break
            if taken is h:
                taken = h.copy()
            todo = todo[~same]
            taken[todo] = mix(taken[todo] + _ODD) | np.uint64(1)
            rows[todo] = self.known.find(taken[todo])
            todo = todo[rows[todo] >= 0]
        return rows, taken

    def add(self, raw: np.ndarray, starts: np.ndarray, ends: np.ndarray, h: np.ndarray) -> None:
        """New strings with distinct free hashes, as `find` gave them."""
        size, first, last = self._ends(raw, starts, ends)
        self._taken = np.append(self._taken, h)
        if self.known.room < len(h):
            self.known = HashIndex(int(2 * len(self._taken) + 2).bit_length() + 1)
            self.known.add(self._taken[: len(self)], np.arange(len(self), dtype=np.int32))
        self.known.add(h, np.arange(len(self), len(self) + len(h), dtype=np.int32))
        kept = np.where(size > 16, size, 0)
        flat, _ = ragged(starts, kept, np.arange(len(h)))
        self._at = np.append(self._at, len(self._body) + np.cumsum(kept) - kept)
        self._body = np.append(self._body, raw[flat])
        self._size, self._first, self._last = np.append(self._size, size), np.append(self._first, first), np.append(self._last, last)

    def rows(self, raw: np.ndarray, starts: np.ndarray, ends: np.ndarray, h: np.ndarray, learn: Callable[[np.ndarray], None] | None = None) -> np.ndarray:
        """The row of each string; new ones are added first, after emptying a full store, and learned:
        by `learn`, which gets their places, or the store's own way."""
        got, taken = self.find(raw, starts, ends, h)
        if (got < 0).any() and self.full():
            self.forget()
            got, taken = np.full(len(h), -1), h
        while (new := np.flatnonzero(got < 0)).size:
            _, one = np.unique(taken[new], return_index=True)
            one = new[one]
            self.add(raw, starts[one], ends[one], taken[one])
            if learn:
                learn(one)
            else:
                self.learn(raw, starts[one], ends[one])
            got, taken = self.find(raw, starts, ends, h)
        return got


def ragged(offsets: np.ndarray, lengths: np.ndarray, index: np.ndarray) -> tuple[np.ndarray, np.ndarray]:
    """Positions in a flat store of the rows `index`, one after the other, and their lengths."""
    n = lengths[index]
    total = int(n.sum())
    ends = np.cumsum(n)
    out = np.arange(total, dtype=np.int64)
    return out + np.repeat(offsets[index] - (ends - n), n), n
