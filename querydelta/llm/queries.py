"""One query per operator over its whole table, and SQL where SQL can express it."""

from __future__ import annotations

from collections.abc import Callable

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from . import media, toxicity
from .bpe_codec import encode_documents
from .common import table
from .ngram_join import ngram_join
from .oracles import ORACLES
from .packing import pack
from .quality import classify
from .secret_scan import scan_digest
from .token_counts import token_counts
from .vector_dedup import near_duplicates
from .warc import round_trip

__all__ = ["ORACLES", "QUERIES"]


def op1_ngram_join(spark: SparkSession, sf_dir: str) -> DataFrame:
    return ngram_join(table(spark, sf_dir, "documents"))


def op2_token_counts(spark: SparkSession, sf_dir: str) -> DataFrame:
    return token_counts(table(spark, sf_dir, "documents"))


def op3_vector_dedup(spark: SparkSession, sf_dir: str) -> DataFrame:
    return near_duplicates(table(spark, sf_dir, "embeddings"))


def op4_media_fingerprints(spark: SparkSession, sf_dir: str) -> DataFrame:
    prints = media.fingerprints(table(spark, sf_dir, "embeddings"), "vec_id", "embedding", played=True)
    found = media.align(prints).withColumnRenamed("id", "vec_id")
    return found.withColumn("ints_sha256", F.sha2(F.array_join("ints", ",").cast("binary"), 256)).drop("ints")


def op5_bpe_codec(spark: SparkSession, sf_dir: str) -> DataFrame:
    return encode_documents(table(spark, sf_dir, "documents"), digests=True)


def op6_toxicity(spark: SparkSession, sf_dir: str) -> DataFrame:
    docs = table(spark, sf_dir, "documents").select("doc_id", "text")
    scored = toxicity.score(docs, toxicity.train(docs, table(spark, sf_dir, "labels")), name="score")
    return scored.select("doc_id", toxicity.held_out().alias("held_out"), "score", (F.col("score") >= 0.5).cast("int").alias("predicted"))


def op7_packing(spark: SparkSession, sf_dir: str) -> DataFrame:
    return pack(table(spark, sf_dir, "documents"))


def op8_warc(spark: SparkSession, sf_dir: str) -> DataFrame:
    return round_trip(table(spark, sf_dir, "pages"))


def op9_secret_scan(spark: SparkSession, sf_dir: str) -> DataFrame:
    return scan_digest(table(spark, sf_dir, "documents"))


def op10_quality_classifier(spark: SparkSession, sf_dir: str) -> DataFrame:
    docs = table(spark, sf_dir, "documents").select("doc_id", "text", "source", "lang")
    return classify(docs, table(spark, sf_dir, "labels")).select("doc_id", "source", "lang", "doc_score", "site_rate", "quality_score", "keep")


QUERIES: dict[str, Callable[[SparkSession, str], DataFrame]] = {
    "op1_ngram_join": op1_ngram_join,
    "op2_token_counts": op2_token_counts,
    "op3_vector_dedup": op3_vector_dedup,
    "op4_media_fingerprints": op4_media_fingerprints,
    "op5_bpe_codec": op5_bpe_codec,
    "op6_toxicity": op6_toxicity,
    "op7_packing": op7_packing,
    "op8_warc": op8_warc,
    "op9_secret_scan": op9_secret_scan,
    "op10_quality_classifier": op10_quality_classifier,
}
