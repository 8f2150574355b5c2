"""A training-data pipeline of five operators, each stage working on what the one before kept.

Every stage is written as Parquet to the shared folder and read again as the next one's documents.
All but the last return the columns of documents; the last returns packed pieces.

Cases: a null or empty text is scored, kept or dropped like any other, links with nothing, holds no
secret and packs as its end token; null ids, sources and languages are values like others, and what has
no id is never dropped as a copy; equal rows share their fate up to the third stage, where a copy under
another id goes and rows under one id stay together; ties: a quality score at the threshold stays, a
toxicity score at it goes; columns beyond those of documents are left out by every stage, whatever
their names; an empty table gives empty stages.
"""

from __future__ import annotations

import uuid
from collections.abc import Callable

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from querydelta.llm import toxicity
from querydelta.llm.common import settled, shared_dir, table
from querydelta.llm.ngram_join import ngram_join
from querydelta.llm.packing import pack
from querydelta.llm.quality import classify
from querydelta.llm.secret_scan import redact

COLUMNS = ["doc_id", "text", "lang", "source", "n_chars"]
#: Ids of dropped copies are broadcast up to this number; more are joined by a shuffle.
BROADCAST_IDS = 300_000


def quality(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """Documents that the quality classifier keeps; it is fitted on the labelled ones among them."""
    return classify(docs.select(COLUMNS), table(spark, sf_dir, "labels")).where("keep").select(COLUMNS)


def toxic(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """Documents whose toxicity score is under one half."""
    model = toxicity.train(docs, table(spark, sf_dir, "labels"))
    return toxicity.score(docs.select(COLUMNS), model).where("toxicity < 0.5").select(COLUMNS)


def near_duplicates(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """Of each group of documents linked by similar n-gram sets, that with the smallest id."""
    groups = ngram_join(docs.select("doc_id", "text"))
    copies = settled(groups.where("doc_id <> component_id").select("doc_id").distinct())  # none without an id
    if copies.count() <= BROADCAST_IDS:
        copies = F.broadcast(copies)
    return docs.select(COLUMNS).join(copies, "doc_id", "left_anti").select(COLUMNS)


def secrets(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """All documents, with every secret found replaced by a mark."""
    clean = redact(docs.select(COLUMNS))
    return clean.withColumn("n_chars", F.length("text").cast("long")).select(COLUMNS)


def packing(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """Pieces of documents with their places in training sequences."""
    return pack(docs.select("doc_id", "text"))


STAGES: list[tuple[str, Callable[[SparkSession, DataFrame, str], DataFrame]]] = [
    ("quality classifier", quality),
    ("toxicity", toxic),
    ("n-gram Jaccard join", near_duplicates),
    ("secret scans", secrets),
    ("packing", packing),
]


def run(spark: SparkSession, sf_dir: str) -> DataFrame:
    """All stages over documents.  What a stage wrote goes once the next one has written its own."""
    docs = table(spark, sf_dir, "documents")
    folder = f"{shared_dir(spark)}/pipeline-{uuid.uuid4().hex}"
    for k, (_, stage) in enumerate(STAGES):
        stage(spark, docs, sf_dir).write.parquet(f"{folder}/{k}")
        docs = spark.read.parquet(f"{folder}/{k}")
        if k:
            path = spark._jvm.org.apache.hadoop.fs.Path(f"{folder}/{k - 1}")
            path.getFileSystem(spark._jsc.hadoopConfiguration()).delete(path, True)
    return docs


#: Tokenisation and fitted models can't be stated in SQL; the tests hold the stages against plain versions.
ORACLE_SQL: str | None = None
