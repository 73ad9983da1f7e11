"""Merkle fixity audit of web-archive records, and the archive files themselves.

Pages become WARC records. Records stand in files of `FILE_SLOTS` slots by their id; a file's slots are the leaves of a
hash tree with FANOUT children a node, so every node stands for an ordered range of offsets. A leaf is the SHA-256 of its
slot's records in the order of their digests, each with its length, and a node the SHA-256 of its children's places, hashes
and byte counts: where a child's range begins is bound by the byte counts before it, yet a length that changes leaves the
hashes of later nodes as they were. Above the files, ARCHIVE_LEVELS more levels of the same kind end in roots of
FANOUT ** ARCHIVE_LEVELS files each. Two replicas are compared from the roots down: only children of nodes whose hashes
differ are looked at, and only records of differing slots are compared one by one.

Defined cases: null html and url count as empty; a null id takes its place by a hash of url and html; several records of
one id share a slot, in the order of their digests; exact repeats are told apart by count, and a leaf holds each digest
once with its count, so that copies of one record don't make it long; an empty table gives no files; other columns are
ignored.
"""

from __future__ import annotations

from collections.abc import Iterator

import pandas as pd
from pyspark.sql import Column, DataFrame, SparkSession
from pyspark.sql import functions as F
from pyspark.sql import Window

from .common import materialise

FILE_SLOTS, FANOUT, LEVELS = 1024, 16, 3  # FANOUT ** LEVELS slots at most
ARCHIVE_LEVELS = 4  # 65,536 files, about 67 million records, a root
END = "\r\n\r\n"


def record(url: Column, html: Column) -> Column:
    """One WARC record as text, without the two line ends that close it."""
    return F.concat(
        F.lit("WARC/1.1\r\nWARC-Type: resource\r\nWARC-Target-URI: "), url, F.lit("\r\nWARC-Payload-Digest: sha256:"), F.sha2(html, 256),
        F.lit("\r\nContent-Type: text/html\r\nContent-Length: "), F.octet_length(html).cast("string"), F.lit(END), html,
    )


def records(pages: DataFrame) -> DataFrame:
    """(page_id, file, slot, record)."""
    plain = pages.select(F.col("page_id").cast("bigint").alias("page_id"), F.coalesce(F.col("url").cast("string"), F.lit("")).alias("url"), F.coalesce("html", F.lit("")).alias("html"))
    place = F.coalesce("page_id", F.pmod(F.xxhash64("url", "html"), F.lit(2**40)))
    return plain.select("page_id", F.floor(place / FILE_SLOTS).cast("bigint").alias("file"), F.pmod(place, F.lit(FILE_SLOTS)).cast("int").alias("slot"), record(F.col("url"), F.col("html")).alias("record"))


def digests(rows: DataFrame) -> DataFrame:
    """(page_id, file, slot, digest, length) of records; length has the closing line ends."""
    return rows.select("page_id", "file", "slot", F.sha2("record", 256).alias("digest"), (F.octet_length("record") + len(END)).cast("bigint").alias("length"))


def with_offsets(found: DataFrame) -> DataFrame:
    """digests with each record's offset in its file, in slot order."""
    before = Window.partitionBy("file").orderBy("slot", "digest").rowsBetween(Window.unboundedPreceding, -1)
    return found.withColumn("offset", F.coalesce(F.sum("length").over(before), F.lit(0).cast("bigint")))


def tree(found: DataFrame) -> list[DataFrame]:
    """Hash tables (file, node, hash, bytes) from the slots up to the roots; each is an aggregate of the one below.

    From the files' level on, node numbers a range of files and file is 0.
    """
    each = found.groupBy("file", "slot", "digest", "length").agg(F.count("*").alias("n"))
    held = F.array_sort(F.collect_list(F.struct("digest", "length", "n")))  # the records of one slot: one but for repeated ids
    told = F.array_join(F.transform(held, lambda r: F.concat_ws(":", r["digest"], r["length"].cast("string"), r["n"].cast("string"))), ",")
    leaves = each.groupBy("file", F.col("slot").cast("bigint").alias("node")).agg(F.sha2(told, 256).alias("hash"), F.sum(F.col("length") * F.col("n")).cast("bigint").alias("bytes"))
    level = materialise(leaves, "leaves")
    levels = [level]
    for i in range(LEVELS + ARCHIVE_LEVELS):
        if i == LEVELS:  # one node a file is left
            level = level.select(F.lit(0).cast("bigint").alias("file"), F.col("file").alias("node"), "hash", "bytes")
            levels.append(level)
        kids = F.array_sort(F.collect_list(F.struct("node", "hash", "bytes")))  # FANOUT at most
        joined = F.array_join(F.transform(kids, lambda k: F.concat_ws(":", k["node"].cast("string"), k["hash"], k["bytes"].cast("string"))), ",")
        level = materialise(level.groupBy("file", F.floor(F.col("node") / FANOUT).cast("bigint").alias("up")).agg(F.sha2(joined, 256).alias("hash"), F.sum("bytes").alias("bytes")).withColumnRenamed("up", "node"), "level")
        levels.append(level)
    return levels


def differing_slots(left: list[DataFrame], right: list[DataFrame]) -> DataFrame:
    """(file, slot) of slots that differ, by descent from the roots."""
    open_nodes = None
    for i, (a, b) in reversed(list(enumerate(zip(left, right, strict=True)))):
        if i == LEVELS:  # the same nodes under the files' own numbers
            open_nodes = open_nodes.select(F.col("n").alias("f"), F.lit(0).cast("bigint").alias("n"))
            continue
        if open_nodes is not None:
            kids = lambda t, o=open_nodes: t.join(o, (t["file"] == o["f"]) & (F.floor(t["node"] / FANOUT) == o["n"]), "left_semi")
            a, b = kids(a), kids(b)
        both = a.select("file", "node", F.col("hash").alias("l")).join(b.select("file", "node", F.col("hash").alias("r")), ["file", "node"], "full")
        open_nodes = materialise(both.where(~F.col("l").eqNullSafe(F.col("r"))).select(F.col("file").alias("f"), F.col("node").alias("n")), "open")
    return open_nodes.select(F.col("f").alias("file"), F.col("n").cast("int").alias("slot"))


def audit(primary: DataFrame, replica: DataFrame) -> DataFrame:
    """(page_id, file, slot, offset, length, digest, status) of every record of the primary, and of the replica's extra ones.

    status is same, changed (another record stands in its slot), missing, or extra (offset null).
    """
    own = materialise(with_offsets(digests(records(primary))), "own")
    other = materialise(digests(records(replica)), "other")
    slots = differing_slots(tree(own), tree(other))
    at = ["file", "slot", "digest"]
    mine = own.join(slots, ["file", "slot"], "left_semi").groupBy(at).agg(F.count("*").alias("n"))
    theirs = other.join(slots, ["file", "slot"], "left_semi").groupBy(at).agg(F.count("*").alias("m"))
    met = mine.join(theirs, at, "full").select(*at, F.coalesce("n", F.lit(0)).alias("n"), F.coalesce("m", F.lit(0)).alias("m"))
    odd = materialise(met.where("n <> m"), "odd")
    spare = odd.where("m > n").select("file", "slot").distinct().withColumn("spare", F.lit(True))
    short = odd.where("n > m").join(spare, ["file", "slot"], "left").select(*at, F.when(F.col("spare"), F.lit("changed")).otherwise(F.lit("missing")).alias("found"))
    told = own.join(short, at, "left").select("page_id", "file", "slot", "offset", "length", "digest", F.coalesce("found", F.lit("same")).alias("status"))
    surplus = odd.where("m > n and n = 0").join(odd.where("n > m").select("file", "slot").distinct(), ["file", "slot"], "left_anti")
    more = other.join(surplus, at, "left_semi").select("page_id", "file", "slot", F.lit(None).cast("bigint").alias("offset"), "length", "digest", F.lit("extra").alias("status"))
    return told.unionByName(more)


def write_files(pages: DataFrame, path: str) -> None:
    """Archive files by Spark's text writer, one folder for each file; records in slot order."""
    rows = records(pages).repartition("file").sortWithinPartitions("file", "slot", "record")
    rows.select("file", "record").write.mode("overwrite").option("lineSep", END).partitionBy("file").text(path)


def read_files(spark: SparkSession, path: str) -> DataFrame:
    """(url, html, payload_digest, offset) of every record below path, split by content length."""

    def run(batches: Iterator[pd.DataFrame]):
        for b in batches:
            for raw in b["content"]:
                rows, at = [], 0
                while at < len(raw):
                    end = raw.index(b"\r\n\r\n", at)
                    head = dict(x.split(": ", 1) for x in raw[at:end].decode().split("\r\n")[1:])
                    stop = end + 4 + int(head["Content-Length"])
                    rows.append((head["WARC-Target-URI"], raw[end + 4 : stop].decode(), head["WARC-Payload-Digest"].removeprefix("sha256:"), at))
                    at = stop + 4
                yield pd.DataFrame(rows, columns=["url", "html", "payload_digest", "offset"])

    files = spark.read.format("binaryFile").option("recursiveFileLookup", "true").option("pathGlobFilter", "*.txt").load(path).select("content")
    return files.mapInPandas(run, "url string, html string, payload_digest string, offset bigint")
