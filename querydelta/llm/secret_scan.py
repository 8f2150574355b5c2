"""Secret scans over an incremental ledger of text versions.

Every text version is named by its content hash.  A ledger in the shared storage records which
(version, rule set) pairs were scanned and what was found; a run scans only the versions that the
ledger does not hold and joins the findings back to all rows that have the text.  The setting
LEDGER names the folder that later runs share; without it each run has a new, empty ledger.  The
whole path is DataFrame expressions: no Python runs on the executors.

Spans come from two arrays of the same pattern: the matches and what lies between them.  Their
lengths alternate, so running sums give every start and end, in code points, in one pass.

Rules (kind, order, what must be long enough) are stated in RULES; the method's own kind `pem`
marks private-key blocks on top of the base kinds.

Cases: a null or empty text has no findings; long texts are scanned whole; equal texts are scanned
once; extra columns are not read; an empty table gives no rows and an empty ledger.
"""

from __future__ import annotations

import hashlib
import uuid
from collections.abc import Callable

from pyspark.sql import Column, DataFrame, SparkSession
from pyspark.sql import functions as F

from .common import free_name, settled, shared_dir

#: Setting of the session that names the ledger's folder.
LEDGER = "spark.querydelta.secrets.ledger"
# fixed values: kinds in their order, patterns, the group whose length counts, its least length
RULES = (
    ("assign", r"""((?:[pP][aA][sS][sS][wW][oO][rR][dD]|[pP][aA][sS][sS][wW][dD]|[sS][eE][cC][rR][eE][tT]|[tT][oO][kK][eE][nN]|[aA][pP][iI]_?[kK][eE][yY]))["']?\x20*[:=]\x20*["']?([A-Za-z0-9+/_.=-]+)""", 2, 12),
    ("access", r"(AKIA[A-Z0-9]+)", 1, 18),
    ("hex", r"([0-9a-f]+)", 1, 16),
    ("pem", r"(?s)(-----BEGIN [A-Z ]*PRIVATE KEY-----.*?-----END [A-Z ]*PRIVATE KEY-----)", 1, 1),
)
BASE = ("assign", "access", "hex")
RULE_VERSION = hashlib.sha256(repr(RULES).encode()).hexdigest()[:16]
#: What must be in a text for a kind to match: a cheap test before the pattern.
_NEEDS = {"access": "AKIA", "pem": "PRIVATE KEY-----"}
#: Runs shorter than the least length never match; asking for them spares most of the work.
_LONG = {"hex": r"([0-9a-f]{16,})", "access": r"(AKIA[A-Z0-9]{14,})"}
#: Items of an array that are gathered at once.
CHUNK = 512
_SPANS = "array<struct<start:int,kind:int,stop:int>>"


def bound(value: Column, body: Callable[[Column], Column]) -> Column:
    """body(value), the value being computed once however often the body names it."""
    return F.element_at(F.transform(F.array(value), body), 1)


def running(items: Column, zero: Column, step: Callable[[Column, Column], Column], emit: Callable[[Column, Column], Column], kind: str) -> Column:
    """emit(state before it, item) of each item, the state going on by step(state, item).  Results of
    type `kind` are gathered by chunks, so that long arrays aren't copied once per item."""
    none = F.array().cast(f"array<{kind}>")

    def one(state: Column, x: Column) -> Column:
        return F.struct(step(state["s"], x).alias("s"), F.concat(state["out"], F.array(emit(state["s"], x))).alias("out"))

    def walk(part: Column, start: Column) -> Column:
        return F.aggregate(part, F.struct(start.alias("s"), none.alias("out")), one, lambda r: r["out"])

    def chunked(it: Column) -> Column:
        chunks = F.transform(F.sequence(F.lit(0), F.floor((F.size(it) - 1) / CHUNK).cast("int")), lambda c: F.slice(it, c * CHUNK + 1, F.lit(CHUNK)))
        starts = lambda cs: F.aggregate(cs, F.array(zero), lambda all_, c: F.concat(all_, F.array(F.aggregate(c, F.element_at(all_, -1), step))))
        return F.flatten(bound(chunks, lambda cs: F.zip_with(cs, F.slice(starts(cs), F.lit(1), F.size(cs)), walk)))

    return bound(items, lambda it: F.when(F.size(it) <= CHUNK, walk(it, zero)).otherwise(chunked(it)))


def _spans(text: Column, kind: int) -> Column:
    """Spans of one kind in order."""
    name, pattern, group, least = RULES[kind]
    pattern = _LONG.get(name, pattern)
    found = F.regexp_extract_all(text, F.lit(pattern), F.lit(0))
    value = F.regexp_extract_all(text, F.lit(pattern), F.lit(group)) if group > 1 else found
    gaps = F.split(text, pattern, -1)
    sizes = F.transform(F.arrays_zip(F.slice(gaps, F.lit(1), F.size(found)).alias("gap"), found.alias("found"), value.alias("value")), lambda x: F.struct(F.length(x["gap"]).alias("gap"), F.length(x["found"]).alias("found"), (F.length(x["value"]) >= least).alias("long")))

    def span(at: Column, x: Column) -> Column:
        begin = at + x["gap"]
        return F.struct(begin.alias("start"), F.lit(kind).alias("kind"), (begin + x["found"]).alias("stop"), x["long"].alias("long"))

    walked = running(sizes, F.lit(0), lambda at, x: at + x["gap"] + x["found"], span, "struct<start:int,kind:int,stop:int,long:boolean>")
    walked = F.transform(F.filter(walked, lambda x: x["long"]), lambda x: F.struct(x["start"].alias("start"), x["kind"].alias("kind"), x["stop"].alias("stop")))
    test = text.contains(_NEEDS[name]) if name in _NEEDS else text.rlike(r"[0-9a-f]{16}" if name == "hex" else r"[:=]")
    return F.when(test, walked).otherwise(F.array().cast(_SPANS))


def find_spans(text: Column) -> Column:
    """All spans of a text by start, then kind: array<struct<start, kind, stop>>."""
    text = F.coalesce(text, F.lit(""))
    return F.array_sort(F.concat(*(_spans(text, k) for k in range(len(RULES)))))


def blob_name(text: Column) -> Column:
    return F.sha2(F.coalesce(text, F.lit("")).cast("binary"), 256)


def ledger_folder(spark: SparkSession) -> str:
    return spark.conf.get(LEDGER, None) or f"{shared_dir(spark)}/secrets-{uuid.uuid4().hex}"


def _hits(named: DataFrame, ledger: str) -> DataFrame:
    """(blob, spans) of the versions among (.., blob, text) rows that have findings; what the ledger
    holds for this rule version is not scanned again and what is scanned is added to it."""
    past = read_ledger(named, ledger).where(F.col("rules") == RULE_VERSION).select("blob", "spans")
    # one text per version; a task keeps the first it meets, so copies are merged before the shuffle
    texts = named.groupBy("blob").agg(F.first("text").alias("text"))
    fresh = texts.join(past.select("blob"), "blob", "left_anti")
    fresh = settled(fresh.select("blob", find_spans(F.col("text")).alias("spans")))
    # runs at the same time may both have added a version
    held = past.where(F.size("spans") > 0).dropDuplicates(["blob"])
    # most versions have no finding: only those that have one are joined back
    hits = settled(fresh.where(F.size("spans") > 0).union(held))
    fresh.select("blob", F.lit(RULE_VERSION).alias("rules"), "spans").write.mode("append").parquet(ledger)
    return hits


def scan(docs: DataFrame, ledger: str | None = None, id_col: str = "doc_id", text_col: str = "text") -> DataFrame:
    """(id, blob, spans) of every row.  `ledger`: folder of the ledger, else `ledger_folder`."""
    named = docs.select(F.col(id_col).alias("_id"), blob_name(F.col(text_col)).alias("blob"), F.coalesce(text_col, F.lit("")).alias("text"))
    hits = _hits(named, ledger or ledger_folder(docs.sparkSession))
    out = named.select("_id", "blob").join(hits, "blob", "left")
    return out.select(F.col("_id").alias(id_col), "blob", F.coalesce("spans", F.array().cast(_SPANS)).alias("spans"))


def read_ledger(docs: DataFrame, ledger: str) -> DataFrame:
    """(blob, rules, spans) recorded so far; empty where there is no ledger yet."""
    spark = docs.sparkSession
    schema = f"blob string, rules string, spans {_SPANS}"
    path = spark._jvm.org.apache.hadoop.fs.Path(ledger)
    if not path.getFileSystem(spark._jsc.hadoopConfiguration()).exists(path):
        return spark.createDataFrame([], schema)
    return spark.read.schema(schema).parquet(ledger)


def span_text(spans: Column) -> Column:
    """kind:start:end joined by commas."""
    kinds = F.array(*(F.lit(k) for k, *_ in RULES))
    return F.array_join(F.transform(spans, lambda s: F.concat_ws(":", F.get(kinds, s["kind"]), s["start"].cast("string"), s["stop"].cast("string"))), ",")


def scan_digest(docs: DataFrame, id_col: str = "doc_id", text_col: str = "text", ledger: str | None = None) -> DataFrame:
    """Counts per base kind, a digest of the base spans and all spans."""
    found = scan(docs, ledger, id_col, text_col)
    base = F.filter("spans", lambda s: s["kind"] < len(BASE))
    counts = [F.expr(f"cast(size(filter(spans, s -> s.kind = {k})) as long)").alias(f"n_{name}") for k, name in enumerate(BASE)]
    return found.select(id_col, *counts, F.sha2(span_text(base).cast("binary"), 256).alias("base_sha256"), span_text(F.col("spans")).alias("spans"))


def redact(docs: DataFrame, mark: str = "[SECRET]", text_col: str = "text", ledger: str | None = None) -> DataFrame:
    """The same rows with every span replaced by `mark`; overlapping spans are replaced as one.  Spans
    are those of the ledger, joined back by the text's name."""
    text = F.coalesce(F.col(text_col), F.lit(""))
    blob, spans = free_name("_blob", docs.columns), free_name("_spans", docs.columns)

    def piece(at: Column, s: Column) -> Column:
        return F.when(s["start"] >= at, F.concat(F.substring(text, at + 1, s["start"] - at), F.lit(mark))).otherwise("")

    pieces = running(F.col(spans), F.lit(0), lambda at, s: F.greatest(s["stop"], at), piece, "string")
    tail = F.substring(text, F.array_max(F.transform(spans, lambda s: s["stop"])) + 1, F.lit(2147483647))
    whole = F.concat(F.array_join(pieces, ""), tail)
    named = docs.select(blob_name(F.col(text_col)).alias("blob"), text.alias("text"))
    hits = _hits(named, ledger or ledger_folder(docs.sparkSession)).select(F.col("blob").alias(blob), F.col("spans").alias(spans))
    with_spans = docs.withColumn(blob, blob_name(F.col(text_col))).join(hits, blob, "left")
    return with_spans.withColumn(text_col, F.when(F.col(spans).isNotNull(), whole).otherwise(F.col(text_col))).select(docs.columns)
