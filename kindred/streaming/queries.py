"""Registered streaming and extension-surface queries, compared with their batch forms in SQL."""

from __future__ import annotations

import pandas as pd
import pyarrow as pa
from pyspark.sql import functions as F

from ..operators import minwise
from ..operators.kmi_queries import RECORDS, ASKED, index_sql
from ..params import MinwiseParams
from ..sources import views as V
from . import live

P = MinwiseParams()
Q: dict = {}
O: dict[str, str] = {}


def reg(name, sql=None):
    def wrap(fn):
        Q[name] = fn
        if sql:
            O[name] = sql
        return fn

    return wrap


@reg("stream_append_index", f"{index_sql()} SELECT tbl, slot, rec_id FROM idx")
def _(s, d):
    at, src = f"{live.folder(s)}/index", f"{live.folder(s)}/docs"
    docs = V.table(s, d, "documents")
    for i in range(3):
        docs.where(F.pmod(F.col("doc_id"), F.lit(3)) == i).write.mode("append").parquet(src)
    live.append_index(live.stream_of(s, src, docs.schema, maxFilesPerTrigger=2), at)()
    return s.read.parquet(at).select("tbl", "slot", "rec_id")


# Append mode gives a window once the watermark has passed it; complete mode gives all of them.
reg("stream_tumbling", "SELECT time_bucket(INTERVAL '1 day', ts) AS start, event_type, count(*) AS n FROM events GROUP BY 1, 2")(lambda s, d: live.run(live.windows(live.events(s, d), "1 day"), "complete"))
reg("stream_sliding", "SELECT b - k * INTERVAL '6 hours' AS start, event_type, count(*) AS n FROM (SELECT time_bucket(INTERVAL '6 hours', ts) AS b, event_type FROM events), range(4) t(k) GROUP BY 1, 2")(lambda s, d: live.run(live.windows(live.events(s, d), "1 day", "6 hours"), "complete"))
reg("stream_session", "WITH m AS (SELECT user_id, ts, CASE WHEN ts - lag(ts) OVER (PARTITION BY user_id ORDER BY ts) < INTERVAL '30 minutes' THEN 0 ELSE 1 END AS fresh FROM events), g AS (SELECT user_id, ts, sum(fresh) OVER (PARTITION BY user_id ORDER BY ts ROWS UNBOUNDED PRECEDING) AS n FROM m) SELECT user_id, min(ts) AS start, max(ts) + INTERVAL '30 minutes' AS \"end\", count(*) AS n FROM g GROUP BY user_id, g.n")(lambda s, d: live.run(live.sessions(live.events(s, d)), "complete"))


@reg("stream_dedup", "SELECT event_id, user_id FROM events")
def _(s, d):
    rows = V.table(s, d, "events").withColumn("ts", F.col("ts").cast("timestamp"))
    at = f"{live.folder(s)}/twice"
    rows.unionByName(rows.where("event_id % 3 = 0")).write.parquet(at)
    return live.run(live.deduplicated(live.stream_of(s, at, rows.schema))).select("event_id", "user_id")


@reg("stream_static_join", f"{index_sql()}, {ASKED} SELECT q_id, i.rec_id, i.tbl FROM q JOIN idx x ON x.rec_id = q_id JOIN idx i ON i.tbl = x.tbl AND i.slot = x.slot")
def _(s, d):
    rows = V.full_documents(s, d)
    at = f"{live.folder(s)}/queries"
    q = V.every_50th(rows)
    q.write.parquet(at)
    return live.run(live.probes(live.stream_of(s, at, q.schema), minwise.build(rows, P)))


reg("stream_stream_join", "SELECT v.user_id, v.event_id AS first_id, p.event_id AS then_id FROM events v JOIN events p ON v.user_id = p.user_id AND v.event_type = 'view' AND p.event_type = 'purchase' AND p.ts BETWEEN v.ts AND v.ts + INTERVAL '10 minutes'")(lambda s, d: live.run(live.followed(live.events(s, d))))


@reg("stream_late")
def _(s, d):
    """Events replayed out of order in files: rows behind the watermark are dropped, the rest is counted by day."""
    rows = V.table(s, d, "events").withColumn("ts", F.col("ts").cast("timestamp"))
    at = f"{live.folder(s)}/late"
    rows.where("event_id % 2 = 0").coalesce(1).write.mode("append").parquet(at)
    rows.where("event_id % 2 = 1").coalesce(1).write.mode("append").parquet(at)
    return live.run(live.windows(live.stream_of(s, at, rows.schema, maxFilesPerTrigger=1), "1 day", late="1 hour"))


@reg("stream_state_live_slots", f"{index_sql()} SELECT tbl, slot, CAST(count(*) AS INTEGER) AS n_members FROM idx GROUP BY tbl, slot")
def _(s, d):
    index = minwise.build(V.full_documents(s, d), P).withColumn("op", F.lit("+"))
    at = f"{live.folder(s)}/changes"
    index.write.parquet(at)
    got = live.live_slots(live.stream_of(s, at, index.schema))
    out = f"{live.folder(s)}/slots"
    keep = lambda b, e: b.write.mode("append").parquet(out)
    got.writeStream.outputMode("update").foreachBatch(keep).option("checkpointLocation", f"{out}-cp").trigger(availableNow=True).start().awaitTermination()
    return s.read.schema("tbl int, slot bigint, n_members int").parquet(out)


FOLDED = f"{index_sql()} SELECT rec_id, slot FROM idx WHERE tbl = 0"


def _sig(s, d):
    # The aggregate engine: Spark can't take a Python function out of an expression that has higher-order functions below.
    return minwise.signature(V.full_documents(s, d), P, "agg").select("rec_id", "sig")


@reg("udf_pandas", FOLDED)
def _(s, d):
    @F.pandas_udf("bigint")
    def fold(sig: pd.Series) -> pd.Series:
        return sig.map(lambda v: int(v[0] ^ v[1] ^ v[2] ^ v[3]) % 10_007)

    return _sig(s, d).select("rec_id", fold("sig").alias("slot"))


@reg("udf_arrow_fold", FOLDED)
def _(s, d):
    from pyspark.sql.functions import arrow_udf

    @arrow_udf("bigint")
    def fold(sig: pa.Array) -> pa.Array:
        return pa.array([(v[0] ^ v[1] ^ v[2] ^ v[3]) % 10_007 for v in sig.to_pylist()], pa.int64())

    return _sig(s, d).select("rec_id", fold("sig").alias("slot"))


@reg("udf_map_arrow", FOLDED)
def _(s, d):

    def fold(batches):
        for b in batches:
            yield pa.RecordBatch.from_arrays([b.column(0), pa.array([(v[0] ^ v[1] ^ v[2] ^ v[3]) % 10_007 for v in b.column(1).to_pylist()], pa.int64())], ["rec_id", "slot"])

    return _sig(s, d).mapInArrow(fold, "rec_id bigint, slot bigint")


@reg("udf_sql_registered", FOLDED)
def _(s, d):
    s.udf.register("kindred_fold", lambda v: (v[0] ^ v[1] ^ v[2] ^ v[3]) % 10_007, "bigint")
    _sig(s, d).createOrReplaceTempView("kindred_signatures")
    return s.sql("SELECT rec_id, kindred_fold(sig) AS slot FROM kindred_signatures")


@reg("udaf_signature_merge", f"{index_sql()} SELECT lang, CAST(grp * 4 + pos AS INTEGER) AS i, min(m) AS m FROM mins JOIN documents ON doc_id = rec_id GROUP BY 1, 2")
def _(s, d):
    rows = _sig(s, d).join(V.table(s, d, "documents").select(F.col("doc_id").alias("rec_id"), "lang"), "rec_id")
    return rows.select("lang", F.posexplode("sig").alias("i", "m")).groupBy("lang", "i").agg(F.min("m").alias("m"))


@reg("udtf_slots", f"{index_sql()} SELECT rec_id, tbl, slot FROM idx")
def _(s, d):
    family, n, w = minwise.family(P), P.groups, P.width

    @F.udtf(returnType="tbl int, slot bigint")
    class Slots:
        def eval(self, hashes: list[int]):
            for g in range(n):
                total = 0
                for a, b in family[g * w : g * w + w]:
                    total ^= min((a * x + b) % P.prime for x in hashes)
                yield g, total % P.slots

    s.udtf.register("kindred_slots", Slots)
    minwise.hashed(V.full_documents(s, d)).select("rec_id", "h").createOrReplaceTempView("kindred_hashed")
    return s.sql("SELECT rec_id, t.tbl, t.slot FROM kindred_hashed, LATERAL kindred_slots(h) t")
