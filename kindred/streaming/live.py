"""Structured Streaming around the index: appends, sessions, deduplication, probes, late rows and live slot lists.

Every query here replays files with availableNow, so it ends; in production the same functions take an endless source.
"""

from __future__ import annotations

import uuid
from collections.abc import Callable

import pandas as pd
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from ..operators import minwise
from ..params import MinwiseParams
from ..sources import views as V

P = MinwiseParams()


def folder(spark: SparkSession) -> str:
    base = spark.conf.get("spark.checkpoint.dir", None) or spark.conf.get("spark.sql.warehouse.dir")
    return f"{base.rstrip('/')}/kindred-stream-{uuid.uuid4().hex}"


def stream_of(spark: SparkSession, path: str, schema, **options) -> DataFrame:
    return spark.readStream.schema(schema).options(**options).parquet(path)


def run(stream: DataFrame, mode: str = "append") -> DataFrame:
    """The stream's whole result as a table, written exactly once under a fresh checkpoint."""
    at = folder(stream.sparkSession)
    if mode == "append":
        q = stream.writeStream.format("parquet").option("path", f"{at}/out").option("checkpointLocation", f"{at}/cp").trigger(availableNow=True).start()
        q.awaitTermination()
        return stream.sparkSession.read.schema(stream.schema).parquet(f"{at}/out")

    def keep(batch: DataFrame, epoch: int) -> None:
        batch.write.mode("overwrite").parquet(f"{at}/out")

    q = stream.writeStream.outputMode(mode).foreachBatch(keep).option("checkpointLocation", f"{at}/cp").trigger(availableNow=True).start()
    q.awaitTermination()
    return stream.sparkSession.read.schema(stream.schema).parquet(f"{at}/out")


def events(spark: SparkSession, d: str, parts: int = 1, **options) -> DataFrame:
    """The events table as a stream with a timestamp of the session's zone; parts > 1 replays it as ordered files."""
    rows = V.table(spark, d, "events").withColumn("ts", F.col("ts").cast("timestamp"))
    at = f"{folder(spark)}/events"
    if parts == 1:
        rows.write.parquet(at)
    else:
        for i in range(parts):
            rows.where(F.pmod(F.col("event_id"), F.lit(parts)) == i).coalesce(1).write.mode("append").parquet(at)
    return stream_of(spark, at, rows.schema, **options)


def append_index(docs: DataFrame, path: str, p: MinwiseParams = P) -> Callable[[], None]:
    """Start appending each batch of a document stream to an index table; returns what waits for its end.

    A batch writes under its own number and a replayed batch overwrites it, so a restart repeats nothing.
    """

    def add(batch: DataFrame, epoch: int) -> None:
        minwise.build(V.records(batch, "doc_id", "text"), p).write.mode("overwrite").parquet(f"{path}/batch={epoch}")

    q = docs.writeStream.foreachBatch(add).option("checkpointLocation", f"{path}-cp").trigger(availableNow=True).start()
    return q.awaitTermination


def windows(stream: DataFrame, width: str, slide: str | None = None, late: str = "1 hour") -> DataFrame:
    w = F.window("ts", width, slide) if slide else F.window("ts", width)
    return stream.withWatermark("ts", late).groupBy(w, "event_type").agg(F.count("*").alias("n")).select(F.col("window.start").alias("start"), "event_type", "n")


def sessions(stream: DataFrame, gap: str = "30 minutes", late: str = "1 hour") -> DataFrame:
    s = stream.withWatermark("ts", late).groupBy(F.session_window("ts", gap).alias("s"), "user_id").agg(F.count("*").alias("n"))
    return s.select("user_id", F.col("s.start").alias("start"), F.col("s.end").alias("end"), "n")


def deduplicated(stream: DataFrame, key: str = "event_id", late: str = "1 hour") -> DataFrame:
    return stream.withWatermark("ts", late).dropDuplicatesWithinWatermark([key])


def probes(queries: DataFrame, index: DataFrame, p: MinwiseParams = P) -> DataFrame:
    """A stream of queries (q_id, keywords) against a stored index; one row for each table that agrees."""
    own = minwise.prepare(queries, p).select("q_id", F.posexplode(minwise.slots(F.col("sig"), p)).alias("tbl", "slot"))
    return own.join(index, ["tbl", "slot"]).select("q_id", "rec_id", "tbl")


def followed(stream: DataFrame, first: str = "view", then: str = "purchase", within: str = "10 minutes") -> DataFrame:
    """Pairs of events of one user where `then` comes within an interval of `first`, by a join of two streams."""
    a = stream.where(F.col("event_type") == first).select("user_id", F.col("event_id").alias("first_id"), F.col("ts").alias("first_ts")).withWatermark("first_ts", "1 hour")
    b = stream.where(F.col("event_type") == then).select(F.col("user_id").alias("u"), F.col("event_id").alias("then_id"), F.col("ts").alias("then_ts")).withWatermark("then_ts", "1 hour")
    return a.join(b, F.expr(f"user_id = u AND then_ts >= first_ts AND then_ts <= first_ts + INTERVAL {within}")).select("user_id", "first_id", "then_id")


def live_slots(changes: DataFrame) -> DataFrame:
    """(tbl, slot, n_members) after every change of a stream (tbl, slot, rec_id, op); op is '+' or '-'."""

    def step(key, batches, state):
        members = set(state.get[0]) if state.exists else set()
        for b in batches:
            for rec, op in zip(b["rec_id"], b["op"], strict=True):
                (members.add if op == "+" else members.discard)(int(rec))
        state.update((sorted(members),))
        yield pd.DataFrame({"tbl": [key[0]], "slot": [key[1]], "n_members": [len(members)]})

    return changes.groupBy("tbl", "slot").applyInPandasWithState(step, "tbl int, slot bigint, n_members int", "members array<bigint>", "update", "NoTimeout")
