"""Exact baselines: linear scan by radius, by similarity, or for k neighbours.

A linear scan compares every query with every point. Of points, a small query batch is broadcast, and of a larger one Spark
pairs every block of queries with every block of points; keyword sets are compared in blocks by matrix products. So no batch
is too large to be answered.
"""

from __future__ import annotations

import numpy as np
from pyspark.sql import DataFrame, Window
from pyspark.sql import functions as F

from ..functions.similarity import containment, euclidean, jaccard
from . import blocks

MOST_QUERIES = 20_000


def small_batch(queries: DataFrame) -> DataFrame:
    """queries, broadcast up to MOST_QUERIES rows; above that left to a product of blocks."""
    return F.broadcast(queries) if queries.count() <= MOST_QUERIES else queries


def linear(queries: DataFrame, points: DataFrame, radius: float | None = None, k: int | None = None) -> DataFrame:
    """(q_id, vec_id, dist) of points within radius, or of the k nearest by (dist, vec_id); a point isn't its own."""
    both = points.join(small_batch(queries.select("q_id", F.col("vec").alias("q_vec"))), F.col("vec_id") != F.col("q_id"))
    found = both.select("q_id", "vec_id", euclidean(F.col("q_vec"), F.col("vec")).alias("dist"))
    if radius is not None:
        found = found.where(F.col("dist") <= radius)
    return nearest(found, k) if k else found


def nearest(found: DataFrame, k: int) -> DataFrame:
    order = Window.partitionBy("q_id").orderBy("dist", "vec_id")
    return found.withColumn("n", F.row_number().over(order)).where(F.col("n") <= k).drop("n")


#: Of a measure: its value from (shared, q_size, size, q_len, len), and the least shared tokens of a pair that reaches tau.
MEASURES = {
    containment: (lambda k, qs, s, ql, n: k / qs, lambda tau: lambda a, b: tau * a.sizes[None, :]),
    jaccard: (lambda k, qs, s, ql, n: k / (ql + n - k), lambda tau: lambda a, b: tau / (1 + tau) * (a.lens[None, :] + b.lens[:, None])),
}


def linear_sets(queries: DataFrame, records: DataFrame, tau: float, measure=containment) -> DataFrame:
    """(q_id, rec_id, score) of records whose keyword set reaches tau; measure is containment or jaccard."""
    score, least = MEASURES[measure]
    return blocks.scan(queries, records, blocks.pairs(least(tau), score, lambda s: s >= tau, "score"), "q_id bigint, rec_id bigint, score double", MOST_QUERIES)


def linear_set_distance(queries: DataFrame, records: DataFrame, radius: float) -> DataFrame:
    score = lambda k, qs, s, ql, n: np.sqrt(qs + s - 2 * k)
    least = lambda a, b: (a.sizes[None, :] + b.sizes[:, None] - radius * radius) / 2
    return blocks.scan(queries, records, blocks.pairs(least, score, lambda s: s <= radius, "dist"), "q_id bigint, rec_id bigint, dist double", MOST_QUERIES)
