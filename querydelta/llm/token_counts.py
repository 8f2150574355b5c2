"""Exact token counts at every prefix of a text, by dynamic programming over prefixes.

For a merge-based piece model, the last token of a prefix determines the rest: a token t may end
the prefix p + t exactly when t keeps apart from the last token of p, that is when the model
encodes the two strings joined as just these two tokens.  So one pass over the characters of a
piece of text gives the last token, and with it the token count, of every prefix, from counts
already stored for shorter prefixes.  Pairs are judged by the library itself, once each.

Texts are cut where the vocabulary holds no piece that spans the two characters; no merge crosses
such a place, so counts add up over the parts, and equal parts share one stored profile.

A part in which the pairs leave no token for a known character is counted by the library, prefix by
prefix.

Cases: a null or empty text has no tokens and no prefixes; a text of any length is read whole;
repeated rows give repeated results; extra columns are not read.
"""

from __future__ import annotations

from collections.abc import Iterator

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import types as T

from querydelta.shipping import ship

from . import textscan as ts

#: Parts of more characters are gone through one by one rather than together.
LONG_PART = 400
_NONE, _RAW = 0, 1  # before the first token; a character that falls back to bytes
_APART = "\n"  # not in the vocabulary: nothing merges with it
_loaded: dict[str, "PrefixCounter"] = {}


def default_model() -> str:
    from querydelta import _tokenizer_assets

    return _tokenizer_assets.path("piece_bpe_32k.model")


class PrefixCounter(ts.PartStore):
    """Prefix counts of text parts for one model, with a bounded store of parts seen."""

    def __init__(self, path: str):
        import sentencepiece

        self.model = sentencepiece.SentencePieceProcessor(model_file=path)
        model = self.model
        self.text = {i + 2: model.id_to_piece(i) for i in range(model.get_piece_size()) if not (model.is_byte(i) or model.is_control(i) or model.is_unknown(i) or model.is_unused(i))}
        self.longest = max(map(len, self.text.values()))
        by_text = list(self.text.items())
        codes, ends = self._codes([x for _, x in by_text])
        sizes = np.array([len(x) for _, x in by_text])
        self.tokens, self.token_ids = ts.PartStore(17), np.zeros(len(by_text), np.int32)
        self.token_ids[self._token_rows(codes, ends - sizes, ends, self.tokens.rows)] = [i for i, _ in by_text]
        self.pairs, self.told = ts.HashIndex(21), {}
        # a cut between two ASCII characters that no piece holds side by side; a space stands for U+2581
        self.cut = np.zeros((256, 256), bool)
        self.cut[:128, :128] = True
        self.cut[128:, 32] = True
        self.cut[0x81, 32] = False
        for x in self.text.values():
            x = x.replace("▁", " ")
            for p, q in zip(x, x[1:]):
                if p < "\x80" and q < "\x80":
                    self.cut[ord(p), ord(q)] = False
                elif q == " ":
                    self.cut[128:, 32] = False
        super().__init__()

    def forget(self) -> None:
        super().forget()
        self.at = np.zeros(0, np.int64)
        self.length = np.zeros(0, np.int64)
        self.count = np.zeros(0, np.int64)
        self.profile = np.zeros(0, np.int32)

    def full(self) -> bool:
        return super().full() or len(self.profile) > 1 << 24

    @staticmethod
    def _codes(parts: list[str]) -> tuple[np.ndarray, np.ndarray]:
        codes = np.frombuffer("".join(parts).encode("utf-32-le", "surrogatepass"), np.uint32)
        return codes, np.cumsum([len(x) for x in parts])

    @staticmethod
    def _token_rows(codes: np.ndarray, starts: np.ndarray, ends: np.ndarray, how):
        raw = np.frombuffer(codes.tobytes(), np.uint8)
        return how(raw, 4 * starts, 4 * ends, ts.hashes(raw, 4 * starts, 4 * ends))

    def _choice(self, codes: np.ndarray, stops: np.ndarray, k: int) -> np.ndarray:
        """The token of exactly the `k` characters before each stop, -1 where there is none."""
        rows, _ = self._token_rows(codes, stops - k, stops, self.tokens.find)
        return np.where(rows >= 0, self.token_ids[rows], -1)

    def _apart(self, before: np.ndarray, token: np.ndarray) -> np.ndarray:
        """Whether each token stays a token after the one before."""
        h = ts.mix(before.astype(np.uint64) * np.uint64(1 << 20) + token.astype(np.uint64) + np.uint64(1 << 60))
        got = self.pairs.find(h)
        new = np.flatnonzero(got < 0)
        if len(new):
            h_new, first = np.unique(h[new], return_index=True)
            if self.pairs.room < len(h_new):
                self.pairs = ts.HashIndex(21)
            p, q = before[new[first]].tolist(), token[new[first]].tolist()
            strings = [_APART + (self.text[x] if x > _RAW else "") + self.text[y] for x, y in zip(p, q)]
            ids = self.model.encode(strings, num_threads=1)
            good = np.array([x[2:] == ([p_ - 2, q_ - 2] if p_ > _RAW else [q_ - 2]) for x, p_, q_ in zip(ids, p, q)], np.int32)
            self.pairs.add(h_new, good)
            got[new] = good[np.searchsorted(h_new, h[new])]
        return got == 1

    def profiles(self, parts: list[str]) -> tuple[np.ndarray, np.ndarray]:
        """(flat counts, one per character; ends of each part's counts)."""
        codes, ends = self._codes([x.replace(" ", "▁") for x in parts])
        sizes = np.diff(ends, prepend=0)
        starts = ends - sizes
        n = len(codes)
        place = np.arange(n) - np.repeat(starts, sizes)  # of a character in its part
        where = np.arange(n)
        choices = np.full((self.longest + 1, n), -1, np.int32)
        for k in range(1, self.longest + 1):
            fits = where[place >= k - 1]
            if len(fits):
                choices[k, fits] = self._choice(codes, fits + 1, k)
        last = np.zeros(n + 1, np.int32)
        count = np.zeros(n + 1, np.int32)
        raw = choices[1] < 0
        lost = np.zeros(n, bool)
        width = 1 + (codes > 0x7F).astype(np.int32) + (codes > 0x7FF) + (codes > 0xFFFF)
        short = np.flatnonzero(np.repeat(sizes <= LONG_PART, sizes))
        order = short[np.argsort(place[short], kind="stable")]
        bounds = np.searchsorted(place[order], np.arange(int(sizes[sizes <= LONG_PART].max(initial=0)) + 1))
        for step in range(len(bounds) - 1):
            todo = order[bounds[step] : bounds[step + 1]]
            begins = step == 0
            for k in range(min(self.longest, step + 1), 0, -1):
                token = choices[k, todo]
                at = np.flatnonzero(token >= 0)
                if not len(at):
                    continue
                i = todo[at]
                alone = k == step + 1
                before = np.zeros(len(i), np.int32) if alone else last[i - k]
                good = self._apart(before, token[at])
                i = i[good]
                last[i] = token[at[good]]
                count[i] = (0 if alone else count[i - k]) + 1
                keep = np.ones(len(todo), bool)
                keep[at[good]] = False
                todo = todo[keep]
                if not len(todo):
                    break
            if len(todo):
                lost[todo] = ~raw[todo]
                last[todo] = _RAW
                count[todo] = (0 if begins else count[todo - 1]) + width[todo]
        for p in np.flatnonzero(sizes > LONG_PART).tolist():
            a, b = int(starts[p]), int(ends[p])
            count[a:b], bad = self._long_profile(choices[:, a:b], width[a:b])
            lost[a] |= bad
        # where no known token may stand the pairs don't tell: the library counts such a part's prefixes
        for p in np.unique(np.searchsorted(ends, np.flatnonzero(lost), "right")).tolist():
            count[starts[p] : ends[p]] = self._plain_profile(parts[p])
        return count[:n], ends

    def _long_profile(self, choices: np.ndarray, width: np.ndarray) -> tuple[list[int], bool]:
        """The counts of one long part, character by character; whether a known character got no token."""
        told, lost = self.told, False
        last, count = [_NONE], [0]
        for i, (column, w) in enumerate(zip(choices.T.tolist(), width.tolist())):
            for k in range(min(self.longest, i + 1), 0, -1):
                token = column[k]
                if token < 0:
                    continue
                pair = last[i + 1 - k], token
                good = told.get(pair)
                if good is None:
                    if len(told) > 1 << 21:
                        told.clear()
                    good = told[pair] = bool(self._apart(np.array([pair[0]]), np.array([token]))[0])
                if good:
                    last.append(token)
                    count.append(count[i + 1 - k] + 1)
                    break
            else:
                lost |= column[1] >= 0
                last.append(_RAW)
                count.append(count[i] + w)
        return count[1:], lost

    def _plain_profile(self, part: str) -> list[int]:
        alone = len(self.model.encode(_APART))
        return [len(x) - alone for x in self.model.encode([_APART + part[: i + 1] for i in range(len(part))], num_threads=1)]

    def learn(self, raw: np.ndarray, starts: np.ndarray, ends: np.ndarray) -> None:
        data = raw.tobytes()
        counts, stops = self.profiles([data[i:j].decode("utf-8", "replace") for i, j in zip(starts.tolist(), ends.tolist())])
        sizes = np.diff(stops, prepend=0)
        self.at = np.append(self.at, len(self.profile) + stops - sizes)
        self.length = np.append(self.length, sizes)
        self.count = np.append(self.count, counts[stops - 1])
        self.profile = np.append(self.profile, counts)

    def lookup(self, raw: np.ndarray, starts: np.ndarray, ends: np.ndarray) -> np.ndarray:
        """The row of each part in the store; parts not seen yet are profiled first."""
        return self.rows(raw, starts, ends, ts.hashes(raw, starts, ends)) if len(starts) else np.zeros(0, np.int64)

    def scan(self, column: pa.Array, limit: int, full: bool) -> Iterator[tuple[np.ndarray, np.ndarray, np.ndarray, list]]:
        """For each window of texts: bytes, tokens, characters of the longest prefix within `limit`
        tokens, and with `full` the counts at every prefix."""
        raw, offsets = ts.buffers(column)
        for i, j in ts.windows(offsets, 4 * ts.WINDOW):
            sizes = np.diff(offsets[i : j + 1])
            own = offsets[i : j + 1] - offsets[i]
            some = sizes > 0
            # the model puts a space before a text
            text = np.insert(raw[offsets[i] : offsets[j]], own[:-1][some], 32)
            bounds = own + np.append(0, np.cumsum(some))
            starts, ends = ts.pieces(text, bounds, self.cut)
            index = self.lookup(text, starts, ends)
            per_part, chars = self.count[index], self.length[index]
            first = np.searchsorted(starts, bounds)
            run, char_run = np.append(0, np.cumsum(per_part)), np.append(0, np.cumsum(chars))
            tokens = run[first[1:]] - run[first[:-1]]
            n_chars = char_run[first[1:]] - char_run[first[:-1]] - some
            within = n_chars.copy()
            for d in np.flatnonzero(tokens > limit).tolist():
                a, b = first[d], first[d + 1]
                p = int(np.searchsorted(run[a : b + 1], run[a] + limit, "right")) - 1 + a  # parts a..p fit whole
                inner = self.profile[self.at[index[p]] :][: self.length[index[p]]]
                fits = np.flatnonzero(inner <= run[a] + limit - run[p])
                within[d] = max(0, char_run[p] - char_run[a] + (fits[-1] + 1 if len(fits) else 0) - 1)
            counts: list = []
            if full:
                flat, n = ts.ragged(self.at, self.length, index)
                values = self.profile[flat] + np.repeat(run[:-1], n)
                for d in range(j - i):
                    a, b = char_run[first[d]], char_run[first[d + 1]]
                    counts.append((values[a:b] - run[first[d]])[1:].tolist())
            yield sizes, tokens, within, counts


def counter(path: str) -> PrefixCounter:
    if path not in _loaded:
        _loaded[path] = PrefixCounter(path)
    return _loaded[path]


def token_counts(docs: DataFrame, limit: int = 4096, model: str | None = None, id_col: str = "doc_id", text_col: str = "text", prefixes: bool = False) -> DataFrame:
    """Token counts of each text and the longest prefix that stays within `limit` tokens.

    Returns id, n_bytes, n_tokens, over_limit and chars_within_limit (the largest number of
    characters whose prefix has at most `limit` tokens); with `prefixes` also prefix_tokens, an
    array whose i-th entry is the exact count of the first i characters, i from 1, from which any
    truncation or budget question is answered without encoding again.
    """
    ship(docs.sparkSession)
    path = model or default_model()
    fields = [docs.select(id_col).schema[0], *(T.StructField(n, t) for n, t in (("n_bytes", T.LongType()), ("n_tokens", T.LongType()), ("over_limit", T.BooleanType()), ("chars_within_limit", T.LongType())))]
    if prefixes:
        fields.append(T.StructField("prefix_tokens", T.ArrayType(T.IntegerType())))

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        count = counter(path)
        for batch in batches:
            done = 0
            for sizes, tokens, within, counts in count.scan(batch.column(1), limit, prefixes):
                ids = batch.column(0).slice(done, len(sizes))
                done += len(sizes)
                cols = [ids, pa.array(sizes, pa.int64()), pa.array(tokens, pa.int64()), pa.array(tokens > limit), pa.array(within, pa.int64())]
                if prefixes:
                    cols.append(pa.array(counts, pa.list_(pa.int32())))
                yield pa.RecordBatch.from_arrays(cols, names=[f.name for f in fields])

    return docs.select(id_col, text_col).mapInArrow(run, T.StructType(fields))
