"""WARC archives written and read as Spark tables, with record boundaries verified by their chain.

Writing: one record per page; of equal payloads the page with the largest id is stored, the others
become revisit records that refer to it.  Records are lines of Spark's text writer whose separator is
the blank lines that end a record, so archives are plain .warc bytes in any store Spark writes to.

Reading: the version line is the separator of Spark's text reader, so files are split among tasks
anywhere.  What follows a version line is only a candidate: its header names the offset where the
next record should begin.  Runs of candidates that each point to the next one are contracted; over
what remains, pointer jumping from the start of each file finds the candidates that the chain really
reaches.  Version lines inside payloads are never reached; they are glued back into the record that
holds them.

Cases: a null payload is empty; a null or unprintable url is written as far as it is printable; a
null id is read back as null; equal rows give a record each; ids that tie as the largest are stored
once for each row; payloads that hold version lines, blank
lines or whole records come back unchanged; extra columns are not read; no rows give no archive.
"""

from __future__ import annotations

import uuid

from pyspark.sql import Column, DataFrame, SparkSession, Window
from pyspark.sql import functions as F

from .common import settled, shared_dir

# fixed values of the format
VERSION, BREAK = "WARC/1.1\r\n", "\r\n\r\n"
ALPHABET = "ABCDEFGHIJKLMNOPQRSTUVWXYZ234567"
PROFILE = "http://netpreserve.org/warc/1.1/revisit/identical-payload-digest"
#: Groups of equal payloads are broadcast up to this number; more are joined by a shuffle.
BROADCAST_GROUPS = 200_000


def base32(hex_digest: Column) -> Column:
    """Base32 of a 160-bit digest given in hexadecimal: 60, 60 and 40 bits, converted to base 32."""
    digits = [F.lpad(F.conv(F.substring(hex_digest, at, n), 16, 32), n * 4 // 5, "0") for at, n in ((1, 15), (16, 15), (31, 10))]
    return F.translate(F.concat(*digits), "0123456789ABCDEFGHIJKLMNOPQRSTUV", ALPHABET)


def payload_digest(payload: Column) -> Column:
    return base32(F.sha1(payload))


def write_archives(pages: DataFrame, path: str, min_revisit_bytes: int = 0, id_col: str = "page_id", url_col: str = "url", payload_col: str = "html", date: str = "2024-01-01T00:00:00Z") -> None:
    """Archives under `path`; payloads of fewer bytes than `min_revisit_bytes` are always stored."""
    body = F.coalesce(F.col(payload_col), F.lit(""))
    page = pages.select(F.col(id_col).cast("long").alias("id"), F.col(url_col).alias("url"), body.alias("body"))
    page = page.withColumn("size", F.octet_length("body").cast("long")).withColumn("digest", payload_digest(F.col("body").cast("binary")))
    groups = page.where(F.col("size") >= min_revisit_bytes).groupBy("digest", "size").agg(F.max("id").alias("keeper"), F.count("*").alias("c")).where("c > 1").drop("c")
    groups = settled(groups)
    if groups.count() <= BROADCAST_GROUPS:
        groups = F.broadcast(groups)
    page = page.join(groups, ["digest", "size"], "left")
    again = F.coalesce(F.col("keeper") != F.col("id"), F.col("keeper").isNotNull())
    again = F.when(F.col("keeper").isNull(), F.lit(False)).otherwise(again)
    name = lambda c: F.concat(F.lit("<urn:page:"), F.coalesce(c.cast("string"), F.lit("")), F.lit(">"))
    head = F.concat(F.lit("HTTP/1.1 200 OK\r\nContent-Type: text/html; charset=utf-8\r\nContent-Length: "), F.col("size").cast("string"), F.lit(BREAK))
    block = F.when(again, head).otherwise(F.concat(head, F.col("body")))
    uri = F.regexp_replace(F.coalesce("url", F.lit("urn:page:unknown")), r"[^\x21-\x7E]", "")
    lines = F.concat(
        F.lit(VERSION + "WARC-Type: "), F.when(again, "revisit").otherwise("response"),
        F.lit("\r\nWARC-Record-ID: "), name(F.col("id")), F.lit(f"\r\nWARC-Date: {date}\r\nWARC-Target-URI: "), uri,
        F.lit("\r\nWARC-Payload-Digest: sha1:"), F.col("digest"),
        F.when(again, F.concat(F.lit(f"\r\nWARC-Profile: {PROFILE}\r\nWARC-Refers-To: "), name(F.col("keeper")))).otherwise(F.lit("")),
        F.lit("\r\nContent-Type: application/http; msgtype=response\r\nContent-Length: "), F.octet_length("block").cast("string"), F.lit(BREAK), F.col("block"),
    )
    page.withColumn("block", block).select(lines.alias("value")).write.option("lineSep", BREAK).text(path)


def _field(head: Column, name: str, pattern: str) -> Column:
    found = F.regexp_extract(head, rf"(?im)^{name}:[ \t]*{pattern}", 1)
    return F.when(found != "", found)


def _described(value: Column) -> dict[str, Column]:
    """What a whole record says, version line excluded."""
    at = F.instr(value, BREAK)
    head = F.substring(value, F.lit(1), F.greatest(at - 1, F.lit(0)))
    rest = F.substring(value, at + 4, F.lit(2147483647))
    inner = F.instr(rest, BREAK)
    http = F.substring(rest, F.lit(1), F.greatest(inner - 1, F.lit(0)))
    size = _field(head, "Content-Length", r"(\d+)").cast("long")
    body = F.substring(rest.cast("binary"), (F.octet_length(http) + 5).cast("int"), (size - F.octet_length(http) - 4).cast("int"))
    kind = F.lower(_field(head, "WARC-Type", r"(\w+)"))
    stored = kind == "response"
    return {
        "page_id": _field(head, "WARC-Record-ID", r"<urn:page:(-?\d+)>").cast("long"),
        "record_type": kind,
        "payload_bytes": F.when(stored, F.octet_length(body).cast("long")).otherwise(_field(http, "Content-Length", r"(\d+)").cast("long")),
        "payload_digest": F.when(stored, payload_digest(body)).otherwise(_field(head, "WARC-Payload-Digest", r"sha1:([A-Z2-7]+)")),
        "refers_to": _field(head, "WARC-Refers-To", r"<urn:page:(-?\d+)>").cast("long"),
    }


def _raw(spark: SparkSession, path: str) -> DataFrame:
    """What stands between version lines, with its file, split and number; the same on every read."""
    return spark.read.option("lineSep", VERSION).text(path).select("value", F.col("_metadata.file_path").alias("file"), F.col("_metadata.file_block_start").alias("split"), F.monotonically_increasing_id().alias("row"))


def read_candidates(spark: SparkSession, path: str) -> DataFrame:
    """Per candidate record: file, row, start, succ (where its header puts the next one), what it
    says if it is whole, and its bytes if it isn't."""
    raw = _raw(spark, path)
    value = F.col("value")
    at = F.instr(value, BREAK)
    head = F.substring(value, F.lit(1), F.greatest(at - 1, F.lit(0)))
    raw = raw.withColumn("size", F.octet_length(value).cast("long"))
    told = F.when(at > 0, F.octet_length(head) + 4 + _field(head, "Content-Length", r"(\d+)").cast("long") + 4)
    raw = raw.withColumn("told", told)
    whole = F.coalesce(F.col("told") == F.col("size"), F.lit(False))
    columns = {k: F.when(whole, c) for k, c in _described(value).items()}
    rows = settled(raw.select("file", "split", "row", "size", "told", whole.alias("whole"), F.when(~whole, value).alias("value"), *(c.alias(k) for k, c in columns.items())))
    # offsets: sums inside a split, then over the splits of a file
    step = len(VERSION)
    splits = rows.groupBy("file", "split").agg(F.sum(F.col("size") + step).alias("n"))
    before = Window.partitionBy("file").orderBy("split").rowsBetween(Window.unboundedPreceding, -1)
    splits = settled(splits.select("file", "split", F.coalesce(F.sum("n").over(before), F.lit(0)).alias("base")))
    inside = Window.partitionBy("file", "split").orderBy("row").rowsBetween(Window.unboundedPreceding, -1)
    rows = rows.withColumn("start", F.coalesce(F.sum(F.col("size") + step).over(inside), F.lit(0)))
    rows = rows.join(splits, ["file", "split"]).withColumn("start", F.col("start") + F.col("base") - step).drop("base")
    # what stands before a file's first version line isn't a candidate
    return rows.where("start >= 0").withColumn("succ", F.col("start") + step + F.col("told")).drop("told", "split")


def read_archives(spark: SparkSession, path: str) -> DataFrame:
    """page_id, payload_bytes, payload_digest, record_type, refers_to of every record that the chain
    of each file reaches."""
    by_file = Window.partitionBy("file").orderBy("start")
    rows = read_candidates(spark, path)
    rows = rows.withColumn("cut", F.coalesce(F.col("succ") != F.lead("start").over(by_file), F.lit(True)).cast("int"))
    rows = rows.withColumn("run", F.sum("cut").over(by_file.rowsBetween(Window.unboundedPreceding, Window.currentRow)) - F.col("cut"))
    rows = settled(rows)
    ends = rows.where("cut = 1").select("file", "run", F.col("succ").alias("next"))
    # nodes: where a chain can enter a run; next: where it leaves the run's last record for
    heads = rows.where("start = 0").select("file", "start")
    entries = heads.union(ends.where("next is not null").select("file", F.col("next").alias("start"))).distinct()
    nodes = rows.select("file", "start", "run").join(entries, ["file", "start"]).join(ends, ["file", "run"]).select("file", "start", "run", "next")
    nodes = settled(nodes)
    jump = nodes.select("file", "start", "next")
    reached = settled(heads.select("file", "start"))
    count = reached.count()
    while True:  # twice as far each time
        hop = reached.join(jump.where("next is not null"), ["file", "start"]).select("file", F.col("next").alias("start"))
        reached = settled(reached.union(hop.join(nodes.select("file", "start"), ["file", "start"], "left_semi")).distinct())
        now = reached.count()
        if now == count:
            break
        count = now
        to = jump.select("file", F.col("start").alias("next"), F.col("next").alias("after"))
        jump = settled(jump.join(to, ["file", "next"]).select("file", "start", F.col("after").alias("next")))
    entered = nodes.join(reached, ["file", "start"], "left_semi").groupBy("file", "run").agg(F.min("start").alias("entry"))
    real = rows.join(settled(entered), ["file", "run"], "left").withColumn("real", F.coalesce(F.col("start") >= F.col("entry"), F.lit(False)))
    names = ["page_id", "payload_bytes", "payload_digest", "record_type", "refers_to"]
    plain = real.where("real and whole").select(names)
    # records with version lines in them: their fragments up to the next record, glued
    owner = F.last(F.when(F.col("real"), F.col("start")), ignorenulls=True).over(by_file.rowsBetween(Window.unboundedPreceding, Window.currentRow))
    parts = real.select("file", "row", "start", "size", "value", owner.alias("owner"))
    broken = real.where("real and not whole").select("file", F.col("start").alias("owner"), F.col("succ").alias("stop"))
    parts = settled(parts.join(settled(broken), ["file", "owner"]).where("start < stop"))
    # a fragment that looks like a whole record keeps no bytes in the narrow rows: read again, but
    # only such rows go on
    lost = settled(parts.where("value is null").select("row", "size"))
    if not lost.isEmpty():
        again = _raw(spark, path).select("row", F.col("value").alias("again"))
        again = again.join(lost, "row").where(F.octet_length("again") == F.col("size")).select("row", "again")
        parts = parts.join(again, "row", "left").withColumn("value", F.coalesce("value", "again"))
    glued = parts.groupBy("file", "owner").agg(F.array_join(F.transform(F.array_sort(F.collect_list(F.struct("start", "value"))), lambda x: x["value"]), VERSION).alias("value"))
    return plain.union(glued.select(*(c.alias(k) for k, c in _described(F.col("value")).items())).select(names))


def round_trip(pages: DataFrame, min_revisit_bytes: int = 0, path: str | None = None) -> DataFrame:
    """Archives of all pages in the shared folder, and what reading them back gives."""
    spark = pages.sparkSession
    path = path or f"{shared_dir(spark)}/warc-{uuid.uuid4().hex}"
    write_archives(pages, path, min_revisit_bytes)
    return read_archives(spark, path)
