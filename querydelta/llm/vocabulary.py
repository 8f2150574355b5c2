"""Token ids of text parts through a bounded store of parts seen, for `tokenizers` files."""

from __future__ import annotations

import json
import os

import numpy as np

from . import textscan as ts

_loaded: dict[tuple[str, bool], "PartEncoder"] = {}


class PartEncoder(ts.PartStore):
    """Encodes each part once.  Texts are cut where the file's word pattern has a boundary whatever
    stands around, and special strings stay whole, so the ids of a text are those of its parts."""

    def __init__(self, path: str, fold: bool):
        """fold: the file's normaliser lower-cases, so A-Z and a-z have the same ids."""
        os.environ.setdefault("TOKENIZERS_PARALLELISM", "false")
        from tokenizers import Tokenizer

        self.tokenizer = Tokenizer.from_file(path)
        self.tokenizer.no_truncation()
        self.tokenizer.no_padding()
        with open(path, encoding="utf-8") as f:
            added = [x["content"] for x in json.load(f)["added_tokens"]]
        self.special = tuple(x.encode() for x in added)
        self.cut, self.fold = ts.class_cuts(), fold
        super().__init__()

    def forget(self) -> None:
        super().forget()
        self.at, self.length, self.ids = np.zeros(0, np.int64), np.zeros(0, np.int32), np.zeros(0, np.int32)

    def full(self) -> bool:
        return super().full() or len(self.ids) > 1 << 24

    def split(self, raw: np.ndarray, offsets: np.ndarray) -> tuple[np.ndarray, np.ndarray, np.ndarray]:
        starts, ends = ts.pieces(raw, offsets, self.cut, self.special, wide_space=True)
        if self.fold and len(starts):  # white space has no ids there: leave the first one out
            starts = starts + (ts._SPACE[raw[starts]] & (ends - starts > 1))
        return starts, ends, ts.hashes(self.folded(raw), starts, ends)

    def folded(self, raw: np.ndarray) -> np.ndarray:
        """The bytes by which parts are told apart."""
        return ts.lower_ascii(raw) if self.fold else raw

    def encode(self, parts: list[str]) -> list[list[int]]:
        return [x.ids for x in self.tokenizer.encode_batch_fast(parts, add_special_tokens=False)]

    def learn(self, raw: np.ndarray, starts: np.ndarray, ends: np.ndarray) -> None:
        data = raw.tobytes()
        ids = self.encode([data[i:j].decode("utf-8", "replace") for i, j in zip(starts.tolist(), ends.tolist())])
        n = np.array([len(x) for x in ids], np.int32)
        self.keep(n, np.fromiter((i for x in ids for i in x), np.int32, int(n.sum())))

    def keep(self, n: np.ndarray, ids: np.ndarray) -> None:
        """Results of the newest rows: how many ids each has, and the ids."""
        self.at = np.append(self.at, len(self.ids) + np.cumsum(n, dtype=np.int64) - n)
        self.length = np.append(self.length, n)
        self.ids = np.append(self.ids, ids)

    def lookup(self, raw: np.ndarray, starts: np.ndarray, ends: np.ndarray, h: np.ndarray) -> np.ndarray:
        """The row of each part in the store; new parts are encoded first."""
        return self.rows(self.folded(raw), starts, ends, h) if len(h) else np.zeros(0, np.int64)


def part_encoder(path: str, fold: bool) -> PartEncoder:
    if (path, fold) not in _loaded:
        _loaded[path, fold] = PartEncoder(path, fold)
    return _loaded[path, fold]
