"""Cost and accuracy measures over found(q_id, rec_id), candidates and truth(q_id, rec_id[, score]).

Ratios without a base (no target, nothing located) are null and left out of macro means.
"""

from __future__ import annotations

import time

from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from ..params import MinwiseParams, StableParams


def _flags(found: DataFrame, truth: DataFrame) -> DataFrame:
    a = found.select("q_id", "rec_id").distinct().withColumn("located", F.lit(1))
    b = truth.select("q_id", "rec_id").distinct().withColumn("target", F.lit(1))
    return a.join(b, ["q_id", "rec_id"], "full").na.fill(0, ["located", "target"])


def per_query(found: DataFrame, truth: DataFrame) -> DataFrame:
    """(q_id, n_targets, n_located, n_both)."""
    return _flags(found, truth).groupBy("q_id").agg(F.sum("target").alias("n_targets"), F.sum("located").alias("n_located"), F.sum(F.col("target") * F.col("located")).alias("n_both"))


def summary(found: DataFrame, truth: DataFrame) -> DataFrame:
    """One row: accuracy (pooled and per query), share of dissimilar records, effectiveness, and the counts behind them."""
    return summed(per_query(found, truth))


def summed(q: DataFrame, *by: str) -> DataFrame:
    """The summary of rows (*by, q_id, n_targets, n_located, n_both), for each of by."""
    ratio = lambda a, b: F.when(F.col(b) > 0, F.col(a) / F.col(b))
    total = lambda a: F.sum(a)
    pooled = lambda a, b: F.when(total(b) > 0, total(a) / total(b))
    return q.groupBy(*by).agg(
        total("n_targets").alias("n_targets"), total("n_located").alias("n_located"), total("n_both").alias("n_both"), F.round(pooled("n_both", "n_targets"), 6).alias("accuracy"),
        F.round(F.avg(ratio("n_both", "n_targets")), 6).alias("accuracy_per_query"), F.round(pooled("n_both", "n_located"), 6).alias("effectiveness"),
        F.round(1 - pooled("n_both", "n_located"), 6).alias("dissimilar"), F.sum((F.col("n_targets") == 0).cast("int")).cast("bigint").alias("queries_without_target"),
    )


def stage_counts(candidates: DataFrame, truth: DataFrame) -> DataFrame:
    """One row: pairs handed to refinement, similarities computed (one a pair), pairs it removes, targets no table gave."""
    f = _flags(candidates, truth)
    n = lambda cond: F.count_if(cond)
    located, target = F.col("located") == 1, F.col("target") == 1
    return f.agg(n(located).alias("candidates"), n(located).alias("similarity_calls"), n(located & ~target).alias("false_positives"), n(target & ~located).alias("false_negatives"))


def stage_counts_of(q: DataFrame) -> DataFrame:
    """stage_counts of rows (q_id, n_targets, n_located, n_both)."""
    total = lambda c: F.coalesce(F.sum(c), F.lit(0)).cast("bigint")
    return q.agg(total("n_located").alias("candidates"), total("n_located").alias("similarity_calls"), total(F.col("n_located") - F.col("n_both")).alias("false_positives"), total(F.col("n_targets") - F.col("n_both")).alias("false_negatives"))


def scope_by_band(found: DataFrame, scored: DataFrame) -> DataFrame:
    """(band, n, located, share) over scored pairs (q_id, rec_id, score), in bands of a tenth; 1 is a band of its own."""
    hits = found.select("q_id", "rec_id").distinct().withColumn("hit", F.lit(1))
    band = F.floor(F.col("score") * 10 + 1e-9).cast("int")
    return scored.join(hits, ["q_id", "rec_id"], "left").groupBy(band.alias("band")).agg(F.count("*").alias("n"), F.count("hit").alias("located"), F.round(F.count("hit") / F.count("*"), 6).alias("share"))


def vector_bytes(records: DataFrame) -> DataFrame:
    """Bytes of the records' own hashes, of sparse and of dense 0/1 vectors."""
    v = records.select(F.explode("keywords").alias("k")).agg(F.count_distinct("k").alias("vocabulary"))
    r = records.agg(F.count("*").alias("n"), F.sum(F.size("keywords")).alias("ones"))
    return r.join(F.broadcast(v), F.lit(True)).select("n", "vocabulary", (F.col("ones") * 4).alias("keyword_bytes"), (F.col("ones") * 8).alias("sparse_bytes"), (F.col("n") * F.col("vocabulary") * 4).alias("dense_bytes"))


def table_values(n_records: int, m: MinwiseParams, s: StableParams) -> dict[str, float]:
    """Stored table values of both schemes and their ratio."""
    return {"minwise_values": n_records * m.groups, "stable_values": n_records * s.groups, "ratio": s.groups / m.groups}


def hash_evaluations(m: MinwiseParams, s: StableParams) -> dict[str, float]:
    return {"minwise": m.groups * m.width, "stable": s.groups * s.width, "ratio": s.groups * s.width / (m.groups * m.width)}


def index_report(index: DataFrame) -> DataFrame:
    """(n_tables, n_values, value_bytes) of an index."""
    return index.agg(F.count_distinct("tbl").alias("n_tables"), F.count("*").alias("n_values"), (F.count("*") * 4).alias("value_bytes"))


def maintenance_rows(before: DataFrame, after: DataFrame) -> DataFrame:
    """(added, removed): rows by which two tables differ."""
    return after.exceptAll(before).agg(F.count("*").alias("added")).join(before.exceptAll(after).agg(F.count("*").alias("removed")), F.lit(True))


def sensitivity(pairs: DataFrame, r1: float, r2: float) -> DataFrame:
    """(p1, p2): collision rates of pairs (dist, collides) within r1 and beyond r2."""
    c = F.col("collides").cast("double")
    return pairs.agg(F.round(F.avg(F.when(F.col("dist") <= r1, c)), 6).alias("p1"), F.round(F.avg(F.when(F.col("dist") > r2, c)), 6).alias("p2"))


def collision_identity(pairs: DataFrame) -> DataFrame:
    """(band, n, mean_similarity, mean_collision) of pairs (similarity, collision)."""
    return pairs.groupBy(F.floor(F.col("similarity") * 10 + 1e-9).cast("int").alias("band")).agg(F.count("*").alias("n"), F.round(F.avg("similarity"), 6).alias("mean_similarity"), F.round(F.avg("collision"), 6).alias("mean_collision"))


def timed(make, repeats: int = 3) -> float:
    """Median seconds of writing the frame that make() gives to the no-op sink, after one warm-up."""
    took = []
    for i in range(repeats + 1):
        began = time.perf_counter()
        make().write.format("noop").mode("overwrite").save()
        if i:
            took.append(time.perf_counter() - began)
    return sorted(took)[len(took) // 2]
