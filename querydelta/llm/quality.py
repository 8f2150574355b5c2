"""Document quality with hierarchical empirical Bayes over hosts and paths.

A document's own evidence is a logistic score of surface measures (shares of kinds of characters,
repetition, lengths), fitted on a bounded sample of labelled rows.  Grouped aggregates of these
scores over all documents give each host and each path below it a posterior rate of good documents:
a host's rate is shrunk toward the global rate, a path's toward its host's, the strength of both
priors being estimated by moments from the spread of scores inside and between groups.  Sparse sites
thus stay near their prior.  Scores are computed once for the groups and once for the verdict: that
costs less than a copy of all texts in the shared storage.  The verdict combines both on the log-odds
scale:

    logit(document) + site_weight * (logit(path posterior) - logit(global rate))

Cases: a null or empty text has all measures 0 and is scored like any other; a null host or path
part is a group of its own; ties at the threshold are kept; equal rows get equal scores; extra
columns are kept as they are, but one that bears the name of a result gets `_given` added to its own;
an empty table gives no rows.
"""

from __future__ import annotations

from collections.abc import Iterator

import numpy as np
import pyarrow as pa
from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F
from pyspark.sql import types as T

from querydelta.shipping import ship

from . import logistic
from . import textscan as ts
from .common import free_name, room_for, settled

#: Labelled rows used for fitting, at most; chosen by a hash of their id.
SAMPLE = 20_000
#: Groups of up to so many rows are broadcast when joined back; more are joined by a shuffle.
BROADCAST_ROWS = 200_000
#: Bounds of a prior's strength, in documents.
LEAST_STRENGTH, MOST_STRENGTH = 2.0, 1000.0
MEASURES = ("letters", "upper", "digits", "space", "lines", "marks", "stops", "bars", "word_length", "same_as_before", "distinct", "log_words", "vowel_free")
_CLASS = np.zeros(256, np.int64)  # 0 other
for _k, _bytes in enumerate((range(97, 123), range(65, 91), range(48, 58), (32,), (10, 13), b"#$%&*@^~<>{}[]\\/+=_!?", b".,;:'\"-()", b"|"), start=1):
    _CLASS[list(_bytes)] = _k
_CLASS[128:] = 1


def measures(raw: np.ndarray, offsets: np.ndarray) -> np.ndarray:
    """One row of MEASURES per text."""
    n = len(offsets) - 1
    size = np.maximum(np.diff(offsets), 1)[:, None]
    owner = np.repeat(np.arange(n) * 9, np.diff(offsets))
    shares = np.bincount(owner + _CLASS[raw], minlength=9 * n).reshape(n, 9) / size
    starts, ends = ts.plain_words(raw, offsets)
    h = ts.hashes(ts.lower_ascii(raw), starts, ends)
    first = np.searchsorted(starts, offsets)
    words = np.diff(first)
    run = np.append(0, np.cumsum(ends - starts))
    per = np.maximum(words, 1)
    doc = np.repeat(np.arange(n), words)
    same = np.zeros(len(h), bool)
    same[1:] = (h[1:] == h[:-1]) & (doc[1:] == doc[:-1])
    distinct = np.array([len(np.unique(h[a:b])) for a, b in zip(first[:-1].tolist(), first[1:].tolist())])
    lone = np.bincount(doc, weights=(ends - starts) == 1, minlength=n) if len(doc) else np.zeros(n)
    out = [shares[:, k] for k in range(1, 9)]
    out += [(run[first[1:]] - run[first[:-1]]) / per, np.bincount(doc, weights=same, minlength=n) / per if len(doc) else np.zeros(n), distinct / np.sqrt(per), np.log1p(words), lone / per]
    return np.stack(out, axis=1)


#: Columns that `classify` adds.
RESULTS = ("doc_score", "site_rate", "quality_score", "keep")


class QualityModel:
    """Logistic regression on measures cut into bins at the sample's quantiles."""

    def __init__(self, edges: list[np.ndarray], weights: np.ndarray):
        self.edges, self.weights = edges, weights

    @classmethod
    def fitted(cls, x: np.ndarray, y: np.ndarray, bins: int = 12) -> "QualityModel":
        edges = [np.unique(np.quantile(c, np.linspace(0, 1, bins + 1)[1:-1])) if len(c) else np.zeros(0) for c in x.T]
        model = cls(edges, np.zeros(0))
        model.weights = logistic.fit(model._coded(x), y, ridge=0.3)
        return model

    def _coded(self, x: np.ndarray) -> np.ndarray:
        return np.hstack([(np.searchsorted(e, c, "left")[:, None] == np.arange(len(e) + 1)).astype(float) for e, c in zip(self.edges, x.T)])

    def score(self, x: np.ndarray) -> np.ndarray:
        return logistic.sigmoid(self._coded(x) @ self.weights[:-1] + self.weights[-1])


def with_column(docs: DataFrame, text_col: str, name: str, values, kind: T.DataType = T.DoubleType()) -> DataFrame:
    """The same rows with a column computed by values(bytes, offsets) -> array, in bounded windows."""
    ship(docs.sparkSession)
    schema = T.StructType([*docs.schema.fields, T.StructField(name, kind)])
    at = docs.columns.index(text_col)

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in batches:
            raw, offsets = ts.buffers(batch.column(at))
            out = [values(raw[offsets[i] : offsets[j]], offsets[i : j + 1] - offsets[i]) for i, j in ts.windows(offsets)]
            if out:
                yield pa.RecordBatch.from_arrays([*batch.columns, pa.array(np.concatenate(out))], names=[*batch.schema.names, name])

    return docs.mapInArrow(run, schema)


def train(docs: DataFrame, labels: DataFrame, sample: int = SAMPLE, id_col: str = "doc_id", text_col: str = "text", label_col: str = "quality") -> QualityModel:
    """Fits on at most `sample` labelled rows; only their measures, not their texts, reach the driver."""
    ship(docs.sparkSession)
    given = labels.where(F.col(label_col).isNotNull()).select(F.col(id_col).alias("_id"), F.col(label_col).cast("int").alias("_y"))
    given = given.orderBy(F.xxhash64("_id"), "_id").limit(sample)
    some = docs.select(F.col(id_col).alias("_id"), F.col(text_col).alias("_text")).join(F.broadcast(given), "_id").select("_id", "_text", "_y")
    fields = T.StructType([T.StructField("m", T.ArrayType(T.DoubleType())), T.StructField("y", T.IntegerType()), T.StructField("i", T.LongType())])

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in batches:
            raw, offsets = ts.buffers(batch.column(1))
            for i, j in ts.windows(offsets):
                x = measures(raw[offsets[i] : offsets[j]], offsets[i : j + 1] - offsets[i])
                yield pa.RecordBatch.from_arrays([pa.array(x.tolist(), pa.list_(pa.float64())), batch.column(2).slice(i, j - i), batch.column(0).slice(i, j - i).cast(pa.int64())], names=["m", "y", "i"])

    rows = sorted((r.i, r.m, r.y) for r in some.mapInArrow(run, fields).collect())
    x = np.array([r[1] for r in rows]).reshape(-1, len(MEASURES))
    return QualityModel.fitted(x, np.array([r[2] for r in rows], float))


def document_scores(docs: DataFrame, model: QualityModel, text_col: str = "text", name: str = "doc_score") -> DataFrame:
    return with_column(docs, text_col, name, lambda raw, offsets: model.score(measures(raw, offsets)))


def _prior_strength(groups: DataFrame, rate: float) -> float:
    """Strength m of a Beta(m * rate, m * (1 - rate)) prior of the groups' rates.  groups: rows n, sum s
    and sum of squares q of scores; their variance between groups is what the groups' means spread
    beyond the variance inside them."""
    n, s, q = F.col("n"), F.col("s"), F.col("q")
    g = groups.agg(F.sum(n).alias("n"), F.sum(n * n).alias("n2"), F.count("*").alias("k"), F.sum(n * F.pow(s / n - F.lit(rate), 2)).alias("spread"), F.sum(F.greatest(q - s * s / n, F.lit(0.0))).alias("inside")).first()
    if not g.n or g.k < 2:
        return MOST_STRENGTH
    within = g.inside / max(1, g.n - g.k)
    between = max(1e-9, (g.spread - (g.k - 1) * within) / max(1e-9, g.n - g.n2 / g.n))
    return float(min(MOST_STRENGTH, max(LEAST_STRENGTH, rate * (1 - rate) / between - 1)))


def site_posteriors(scored: DataFrame, host: Column, path: Column, score: str = "doc_score") -> tuple[DataFrame, float]:
    """((_host, _path, posterior), global rate) from grouped aggregates."""
    sums = [F.count("*").alias("n"), F.sum(score).alias("s"), F.sum(F.col(score) * F.col(score)).alias("q")]
    groups = settled(scored.select(host.alias("_host"), path.alias("_path"), F.col(score)).groupBy("_host", "_path").agg(*sums))
    total = groups.agg(F.sum("n").alias("n"), F.sum("s").alias("s")).first()
    rate = min(1 - 1e-6, max(1e-6, (total.s or 0.0) / total.n)) if total.n else 0.5
    hosts = groups.groupBy("_host").agg(F.sum("n").alias("n"), F.sum("s").alias("s"), F.sum("q").alias("q"))
    m = _prior_strength(hosts, rate)
    hosts = hosts.select("_host", ((F.col("s") + m * rate) / (F.col("n") + m)).alias("host_rate"))
    k = _prior_strength(groups, rate)
    both = groups.join(hosts.withColumnRenamed("_host", "_h"), F.col("_host").eqNullSafe(F.col("_h")))
    return settled(both.select("_host", "_path", ((F.col("s") + k * F.col("host_rate")) / (F.col("n") + k)).alias("posterior"))), rate


def classify(docs: DataFrame, labels: DataFrame, host_col: str = "source", path_col: str = "lang", threshold: float = 0.5, site_weight: float = 1.0, model: QualityModel | None = None, id_col: str = "doc_id", text_col: str = "text") -> DataFrame:
    """The given rows with doc_score, site_rate, quality_score (0 to 1) and keep."""
    model = model or train(docs, labels, id_col=id_col, text_col=text_col)
    docs = room_for(docs, RESULTS)
    scored = document_scores(docs, model, text_col)
    narrow = document_scores(docs.select(F.col(host_col).alias("h"), F.col(path_col).alias("p"), F.col(text_col).alias("t")), model, "t")
    sites, rate = site_posteriors(narrow, F.col("h"), F.col("p"))
    host, path = free_name("_host", scored.columns), free_name("_path", scored.columns)
    sites = sites.select(F.col("_host").alias(host), F.col("_path").alias(path), F.col("posterior").alias("site_rate"))
    if sites.count() <= BROADCAST_ROWS:
        sites = F.broadcast(sites)
    logit = lambda c: F.log(c / (1 - c))
    joined = scored.join(sites, F.col(host_col).eqNullSafe(F.col(host)) & F.col(path_col).eqNullSafe(F.col(path)), "left").drop(host, path)
    p = F.least(F.greatest(F.col("doc_score"), F.lit(1e-9)), F.lit(1 - 1e-9))
    z = logit(p) + site_weight * (logit(F.col("site_rate")) - F.lit(float(np.log(rate / (1 - rate)))))
    joined = joined.withColumn("quality_score", 1 / (1 + F.exp(-z)))
    return joined.withColumn("keep", F.col("quality_score") >= threshold)
