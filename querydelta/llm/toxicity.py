"""Toxicity by a weighted finite-state grammar over clauses.

Words become classes: INSULT (stems learned from labelled rows, each with a weight), THREAT, TARGET,
NEGATION and REPORT (fixed word lists), OTHER.  One small transducer follows each class: whether an
insult or threat was read, whether a target stands near it, whether it stands under a negation or in
reported speech.  Their composition is one machine that reads a clause once; its end state names the
pattern of the clause.  A text is scored from its matched clauses, by pattern, never from single
words: each match adds the weight of its stem under the weight of its pattern, and a logistic
function fitted on a second part of the labelled sample turns the sums into a probability.

Stems are words and prefixes of 4 to 6 bytes that labelled toxic rows have and others lack.  Labels
are used only of rows outside the held-out fold (crc32 of the id as text, modulo 5, is 0), and of
those at most SAMPLE rows, chosen by a hash of the id.  Language, source and id are never inputs.

Cases: a null or empty text has no clause and gets the base score; long texts are read whole; equal
texts get equal scores; extra columns are kept, one that bears the score's name with `_given` added to
its own; an empty table gives no rows; without labels of both kinds every text gets the smoothed rate.
"""

from __future__ import annotations

import re
from collections.abc import Iterator

import numpy as np
import pyarrow as pa
import pyarrow.compute as pc
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from querydelta.shipping import ship

from . import logistic
from . import textscan as ts
from .common import room_for
from .quality import with_column

#: Labelled rows used, at most.  All stems found in them are kept that weigh enough.
SAMPLE = 30_000
#: Least weights of a stem that are tried; the second part of the sample decides.
FLOORS = (1.5, 2.0, 2.5, 3.0, 3.5, 4.0, 4.5)
PREFIXES = (4, 5, 6)
INSULT, THREAT, TARGET, NEGATION, REPORT, OTHER = range(6)
# fixed values: word lists of the closed classes in four languages
WORDS = {
    THREAT: "kill hurt destroy beat shoot stab burn hang töten schlagen vernichten verletzen tuer frapper détruire brûler matar golpear destruir quemar",
    TARGET: "you your he she they them him her his their this that these du ihr dich euch dein er sie tu toi vous ton votre il elle ils usted ustedes tú él ella ellos",
    NEGATION: "not no never nor neither isn't aren't nicht kein keine nie niemals pas jamais aucun nunca jamás ningún tampoco",
    REPORT: "said says wrote called quoted reported claimed told alleged sagte schrieb nannte dit écrit appelé dijo escribió llamó",
}
#: How many words a negation or a target reaches.
REACH = 4


class Transducer:
    """A deterministic machine over word classes: states, a step, and what its end states emit."""

    def __init__(self, start: int, step: dict[tuple[int, int], int], emit: dict[int, str]):
        self.start, self.step, self.emit = start, step, emit

    def next(self, state: int, kind: int) -> int:
        return self.step.get((state, kind), state)


def _seen(kinds: tuple[int, ...], name: str) -> Transducer:
    return Transducer(0, {(0, k): 1 for k in kinds}, {1: name})


def _near(trigger: int, over: tuple[int, ...], name: str, both_ways: bool) -> Transducer:
    """End state REACH + 1 once a hit stands within REACH words after (or before) a trigger."""
    done, step = REACH + 1, {}
    for left in range(REACH + 1):  # words for which the trigger still reaches
        for kind in range(6):
            step[left, kind] = REACH if kind == trigger else (done if kind in over and left else max(0, left - 1))
    if both_ways:
        shift = done + 1  # hit read, trigger may follow: states shift + words left
        for kind in over:
            step[0, kind] = shift + REACH
        for left in range(REACH + 1):
            for kind in range(6):
                step[shift + left, kind] = (done if left else REACH) if kind == trigger else (shift + REACH if kind in over else (shift + left - 1 if left else 0))
    for kind in range(6):
        step[done, kind] = done
    return Transducer(0, step, {done: name})


PARTS = (
    _seen((INSULT,), "insult"),
    _seen((THREAT,), "threat"),
    _near(TARGET, (INSULT, THREAT), "target", both_ways=True),
    _near(NEGATION, (INSULT, THREAT), "negation", both_ways=False),
    _seen((REPORT,), "report"),
)


class Composed:
    """The product of the parts; rows are built when first reached and kept."""

    def __init__(self, parts: tuple[Transducer, ...] = PARTS):
        self.parts = parts
        self.states: dict[tuple[int, ...], int] = {}
        self.rows: list[list[int]] = []
        self.names: list[tuple[int, ...]] = []
        self.start = self._state(tuple(p.start for p in parts))

    def _state(self, key: tuple[int, ...]) -> int:
        if key not in self.states:
            self.states[key] = len(self.names)
            self.names.append(key)
            self.rows.append([-1] * 6)
        return self.states[key]

    def read(self, kinds: list[int]) -> frozenset[str]:
        """What the machine emits at the end of the clause."""
        s = self.start
        for k in kinds:
            t = self.rows[s][k]
            if t < 0:
                t = self.rows[s][k] = self._state(tuple(p.next(x, k) for p, x in zip(self.parts, self.names[s])))
            s = t
        return frozenset(p.emit[x] for p, x in zip(self.parts, self.names[s]) if x in p.emit)


PATTERNS = ("insult", "insult+target", "insult+negation", "insult+report", "threat", "threat+target")
_CLAUSE = re.compile(r"[.;:!?\n|]+")
#: What a word is; `letter_words` finds the same words in bytes.
_WORD = re.compile(r"[^\W\d_]+(?:'[^\W\d_]+)?")
_FIXED = {w: k for k, words in WORDS.items() for w in words.split()}


_letters: list[np.ndarray] = []


def _letter_table() -> np.ndarray:
    """Which code points are letters as _WORD has them."""
    if not _letters:
        _letters.append(np.fromiter((c.isalnum() and not c.isdecimal() for c in map(chr, range(0x110000))), bool, 0x110000))
    return _letters[0]


def lowered(raw: np.ndarray, offsets: np.ndarray) -> tuple[np.ndarray, np.ndarray]:
    """The texts in lower case, by Unicode's rules for single characters; bytes that are no UTF-8 become U+FFFD."""
    n = len(offsets) - 1
    texts = pa.LargeStringArray.from_buffers(n, pa.py_buffer(np.ascontiguousarray(offsets, np.int64)), pa.py_buffer(np.ascontiguousarray(raw)))
    try:
        texts.validate(full=True)
    except pa.ArrowInvalid:
        texts = pa.array([raw[a:b].tobytes().decode("utf-8", "replace") for a, b in zip(offsets[:-1].tolist(), offsets[1:].tolist())], pa.large_string())
    return ts.buffers(pc.utf8_lower(texts))


def _letter_bytes(raw: np.ndarray) -> np.ndarray:
    """Which bytes are part of a letter; raw is UTF-8."""
    table = _letter_table()
    out = table[:256][raw] & (raw < 128)
    wide = np.flatnonzero(raw >= 128)
    if len(wide):
        lead = raw[wide] >= 0xC0
        at, first = wide[lead], raw[wide[lead]].astype(np.int64)
        size = np.where(first >= 0xF0, 4, np.where(first >= 0xE0, 3, 2))
        point = first & np.array([0, 0, 0x1F, 0x0F, 0x07])[size]
        for k in range(1, 4):
            more = size > k
            point[more] = point[more] << 6 | raw[at[more] + k] & 0x3F
        out[wide] = table[point][np.cumsum(lead) - 1]
    return out


def letter_words(raw: np.ndarray, offsets: np.ndarray) -> tuple[np.ndarray, np.ndarray]:
    """Starts and ends of the words (_WORD) of texts in UTF-8."""
    if not len(raw):
        return np.zeros(0, np.int64), np.zeros(0, np.int64)
    word, edge = _letter_bytes(raw), np.zeros(len(raw) + 1, bool)
    edge[offsets] = True
    # an apostrophe between letters joins them unless one before it already joined the first ones
    mark = np.flatnonzero(raw == 39)
    mark = mark[(mark > 0) & (mark < len(raw) - 1)]
    mark = mark[word[mark - 1] & word[mark + 1] & ~edge[mark] & ~edge[mark + 1]]
    if len(mark):
        breaks = np.cumsum(~word | edge[:-1])
        new = np.append(True, np.diff(breaks[mark]) != 1)
        rank = np.arange(len(mark)) - np.maximum.accumulate(np.where(new, np.arange(len(mark)), 0))
        word[mark[rank % 2 == 0]] = True
    first, last = word.copy(), word.copy()
    first[1:] &= ~word[:-1] | edge[1:-1]
    last[:-1] &= ~word[1:] | edge[1:-1]
    return np.flatnonzero(first), np.flatnonzero(last) + 1


def stem_keys(raw: np.ndarray, starts: np.ndarray, ends: np.ndarray) -> list[np.ndarray]:
    """For each word its key as a whole and its keys as prefixes; 0 where it is too short."""
    raw = ts.lower_ascii(raw)
    out = [ts.hashes(raw, starts, ends)]
    for k in PREFIXES:
        h = ts.mix(ts.hashes(raw, starts, np.minimum(starts + k, ends)) + np.uint64(k))
        h[ends - starts < k] = 0
        out.append(h)
    return out


class ToxicityModel:
    def __init__(self, keys: np.ndarray, stem_weights: np.ndarray, weights: np.ndarray):
        self.keys, self.stem_weights, self.weights = keys, stem_weights, weights  # keys sorted
        self.machine = Composed()

    def __getstate__(self):
        return self.keys, self.stem_weights, self.weights

    def __setstate__(self, state):
        self.__init__(*state)

    def above(self, floor: float) -> "ToxicityModel":
        """The same with stems of more than this weight only."""
        keep = self.stem_weights > floor
        return ToxicityModel(self.keys[keep], self.stem_weights[keep], self.weights.copy())

    def _word_weights(self, keys: list[np.ndarray]) -> np.ndarray:
        best = np.zeros(len(keys[0]))
        if len(self.keys):
            for h in keys:
                at = np.minimum(np.searchsorted(self.keys, h), len(self.keys) - 1)
                best = np.maximum(best, np.where(self.keys[at] == h, self.stem_weights[at], 0.0))
        return best

    def clause_sums(self, raw: np.ndarray, offsets: np.ndarray) -> np.ndarray:
        """Per text and pattern the summed weights of its clauses."""
        out = np.zeros((len(offsets) - 1, len(PATTERNS)))
        raw, offsets = lowered(raw, offsets)
        starts, ends = letter_words(raw, offsets)
        weight = self._word_weights(stem_keys(raw, starts, ends))
        threat = np.isin(ts.hashes(ts.lower_ascii(raw), starts, ends), _threat_hashes())
        hit = np.flatnonzero((weight > 0) | threat)
        doc = np.searchsorted(offsets, starts[hit], "right") - 1
        for d in np.unique(doc).tolist():
            mine = hit[doc == d]
            known = {raw[a:b].tobytes().decode(): w for a, b, w in zip(starts[mine].tolist(), ends[mine].tolist(), weight[mine].tolist())}
            text = raw[offsets[d] : offsets[d + 1]].tobytes().decode()
            for clause in _CLAUSE.split(text):
                words = _WORD.findall(clause)
                found = [known[w] for w in words if known.get(w, 0) > 0]
                kinds = [INSULT if known.get(w, 0) > 0 else _FIXED.get(w, OTHER) for w in words]
                if not found and THREAT not in kinds:
                    continue
                marks = self.machine.read(kinds)
                if "insult" in marks:
                    end = "report" if "report" in marks else "negation" if "negation" in marks else "target" if "target" in marks else ""
                    out[d, PATTERNS.index(f"insult+{end}" if end else "insult")] += sum(found)
                if "threat" in marks and not marks & {"report", "negation"}:
                    out[d, PATTERNS.index("threat+target" if "target" in marks else "threat")] += 1.0
        return out

    def score(self, raw: np.ndarray, offsets: np.ndarray) -> np.ndarray:
        return logistic.sigmoid(np.log1p(self.clause_sums(raw, offsets)) @ self.weights[:-1] + self.weights[-1])


_threats: list[np.ndarray] = []


def _threat_hashes() -> np.ndarray:
    if not _threats:
        raw, offsets = ts.buffers(pa.array(WORDS[THREAT].split()))
        _threats.append(ts.hashes(raw, offsets[:-1], offsets[1:]))
    return _threats[0]


def held_out(id_col: str = "doc_id"):
    return F.crc32(F.col(id_col).cast("string").cast("binary")) % 5 == 0


def train(docs: DataFrame, labels: DataFrame, sample: int = SAMPLE, id_col: str = "doc_id", text_col: str = "text") -> ToxicityModel:
    ship(docs.sparkSession)
    fold = F.crc32(F.col(id_col).cast("string").cast("binary")) % 5
    given = labels.where(F.col("toxic").isNotNull() & F.col(id_col).isNotNull() & (fold != 0)).select(F.col(id_col).alias("_id"), F.col("toxic").cast("int").alias("_y"), (fold == 4).alias("_second"))
    given = given.orderBy(F.xxhash64("_id"), "_id").limit(sample)
    some = docs.select(F.col(id_col).alias("_id"), F.col(text_col).alias("_text")).join(F.broadcast(given), "_id")

    def count_stems(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in batches:
            toxic = batch.column(1).to_numpy(zero_copy_only=False).astype(bool)
            raw, offsets = ts.buffers(batch.column(0))
            for i, j in ts.windows(offsets, 4 * ts.WINDOW):
                text, own = lowered(raw[offsets[i] : offsets[j]], offsets[i : j + 1] - offsets[i])
                starts, ends = letter_words(text, own)
                doc = np.searchsorted(own, starts, "right") - 1
                h, d = np.concatenate(stem_keys(text, starts, ends)), np.tile(doc, 1 + len(PREFIXES))
                h, d = h[h > 0], d[h > 0]
                order = np.lexsort((d, h))
                h, d = h[order], d[order]
                once = np.ones(len(h), bool)
                once[1:] = (h[1:] != h[:-1]) | (d[1:] != d[:-1])
                h, bad = h[once], toxic[i:j][d[once]]
                keys, at = np.unique(h, return_index=True)
                if not len(keys):
                    continue
                n, t = np.diff(np.append(at, len(h))), np.add.reduceat(bad.astype(np.int64), at)
                yield pa.RecordBatch.from_arrays([pa.array(keys.view(np.int64)), pa.array(n, pa.int64()), pa.array(t, pa.int64())], names=["h", "n", "t"])

    first = some.where("not _second").select("_text", "_y")
    size = first.agg(F.count("*").alias("n"), F.coalesce(F.sum("_y"), F.lit(0)).alias("t")).first()
    clean = size.n - size.t
    found = first.mapInArrow(count_stems, "h long, n long, t long").groupBy("h").agg(F.sum("n").alias("n"), F.sum("t").alias("t"))
    # the rate among clean rows counts as at least two rows', so that chance finds weigh little
    ratio = F.log((F.col("t") / (size.t + 1.0)) / ((F.col("n") - F.col("t") + 2.0) / (clean + 1.0)))
    kept = found.where(F.col("t") >= 3).withColumn("w", ratio).where(F.col("w") > FLOORS[0])
    stems = kept.select("h", "w").collect()  # words of at most `sample` rows
    keys = np.array([r.h for r in stems], np.int64).view(np.uint64)
    order = np.argsort(keys)
    model = ToxicityModel(keys[order], np.array([r.w for r in stems])[order], np.zeros(len(PATTERNS) + 1))

    models = [model.above(f) for f in FLOORS]

    def sums(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in batches:
            raw, offsets = ts.buffers(batch.column(0))
            for i, j in ts.windows(offsets):
                x = np.hstack([m.clause_sums(raw[offsets[i] : offsets[j]], offsets[i : j + 1] - offsets[i]) for m in models])
                yield pa.RecordBatch.from_arrays([pa.array(x.tolist(), pa.list_(pa.float64())), batch.column(1).slice(i, j - i), batch.column(2).slice(i, j - i).cast(pa.int64())], names=["x", "y", "i"])

    rows = sorted((r.i, r.x, r.y) for r in some.where("_second").select("_text", "_y", "_id").mapInArrow(sums, "x array<double>, y int, i long").collect())
    x = np.log1p(np.array([r[1] for r in rows]).reshape(-1, len(FLOORS), len(PATTERNS)))
    y = np.array([r[2] for r in rows], float)
    best, least = None, np.inf
    for k, m in enumerate(models):
        m.weights = logistic.fit(x[:, k], y, ridge=0.1)
        loss = logistic.loss(x[:, k], y, m.weights)
        if best is None or loss < least - 1e-9:
            best, least = m, loss
    return best


def score(docs: DataFrame, model: ToxicityModel, text_col: str = "text", name: str = "toxicity") -> DataFrame:
    """The given rows with their score."""
    return with_column(room_for(docs, [name]), text_col, name, model.score)
