"""Classical exact indexes as one relational operator: cells with summaries, bounds on the summaries, then members.

A partitioner, fitted on a bounded sample, gives every point a cell. Cells are summarised by aggregates (boxes, centres
and radii, rings around pivots). A query keeps the cells whose lower bound is within its radius, reads their members by
an equi-join and checks them. All searches return exactly what a linear scan does.
"""

from __future__ import annotations

from collections.abc import Callable, Iterator

import numpy as np
import pandas as pd
from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

from ..functions.similarity import euclidean
from .exact import nearest, small_batch

SAMPLE = 4_096
EPS = 1e-9


def sample(points: DataFrame, n: int = SAMPLE) -> np.ndarray:
    """At most about n vectors, chosen by a hash of the id."""
    total = points.count()
    chosen = points if total <= n else points.where(F.pmod(F.xxhash64("vec_id"), F.lit(1_000_000)) < int(1_000_000 * n / total))
    rows = chosen.select("vec_id", "vec").toPandas().sort_values("vec_id")
    return np.array(rows["vec"].tolist(), float)


def assign(points: DataFrame, place: Callable[[np.ndarray], tuple[np.ndarray, np.ndarray]]) -> DataFrame:
    """points with cell and ring: what place gives for a block of vectors."""

    def run(batches: Iterator[pd.DataFrame]):
        for b in batches:
            cell, ring = place(np.array(b["vec"].tolist(), float).reshape(len(b), -1))
            b["cell"], b["ring"] = cell.astype(np.int64), ring.astype(float)
            yield b

    return points.select("vec_id", "vec").mapInPandas(run, "vec_id bigint, vec array<double>, cell bigint, ring double")


def kd_cells(data: np.ndarray, leaf: int = 64):
    """Median splits on the widest axis until a leaf's share of the sample is small."""
    splits: list = []

    def grow(rows: np.ndarray) -> int:
        at = len(splits)
        splits.append(None)
        if len(rows) <= leaf:
            splits[at] = (-1, 0.0, -1, -1)
            return at
        axis = int(np.ptp(rows, axis=0).argmax())
        cut = float(np.median(rows[:, axis]))
        low = rows[:, axis] <= cut
        if low.all() or not low.any():
            splits[at] = (-1, 0.0, -1, -1)
            return at
        a, b = grow(rows[low]), grow(rows[~low])
        splits[at] = (axis, cut, a, b)
        return at

    grow(data)

    def place(x: np.ndarray):
        cell = np.zeros(len(x), np.int64)
        for at, (axis, cut, a, b) in enumerate(splits):  # children follow parents
            if axis >= 0:
                here = cell == at
                cell[here] = np.where(x[here, axis] <= cut, a, b)
        return cell, np.zeros(len(x))

    return place


def tile_cells(data: np.ndarray, per_axis: int = 6, axes: int = 2):
    """Sort-tile packing on the first axes: equal shares of the sample on each."""
    bounds = [np.quantile(data[:, a], np.arange(1, per_axis) / per_axis) for a in range(min(axes, data.shape[1]))]

    def place(x: np.ndarray):
        cell = np.zeros(len(x), np.int64)
        for a, cuts in enumerate(bounds):
            cell = cell * per_axis + np.searchsorted(cuts, x[:, a])
        return cell, np.zeros(len(x))

    return place


def pivot_cells(data: np.ndarray, n: int = 32, rings: int = 1, seed: int = 5):
    """Nearest of n pivots (far apart in the sample); rings split a pivot's cell by distance quantiles."""
    rng = np.random.default_rng(seed)
    chosen = [int(rng.integers(len(data)))]
    gap = np.linalg.norm(data - data[chosen[0]], axis=1)
    while len(chosen) < min(n, len(data)):
        chosen.append(int(gap.argmax()))
        gap = np.minimum(gap, np.linalg.norm(data - data[chosen[-1]], axis=1))
    pivots = data[chosen]

    def dist(x: np.ndarray) -> np.ndarray:
        return np.sqrt(np.maximum(0, (x**2).sum(1)[:, None] + (pivots**2).sum(1) - 2 * x @ pivots.T))

    d = dist(data)
    home = d.argmin(1)
    cuts = [np.quantile(d[home == i, i], np.arange(1, rings) / rings) if rings > 1 and (home == i).any() else np.empty(0) for i in range(len(pivots))]

    def place(x: np.ndarray):
        d = np.sqrt(((x[:, None, :] - pivots[None]) ** 2).sum(2))
        home = d.argmin(1)
        ring = d[np.arange(len(x)), home]
        cell = home * rings + np.array([np.searchsorted(cuts[h], r) for h, r in zip(home, ring, strict=True)], np.int64)
        return cell, ring

    place.pivots, place.rings = pivots, rings
    return place


def summaries(placed: DataFrame) -> DataFrame:
    """(cell, lo, hi, centre, radius, ring_lo, ring_hi): box, sphere around the mean, and ring of each cell."""
    per = placed.select("cell", F.posexplode("vec").alias("i", "x")).groupBy("cell", "i").agg(F.min("x").alias("lo"), F.max("x").alias("hi"), F.avg("x").alias("c"))
    row = F.array_sort(F.collect_list(F.struct("i", "lo", "hi", "c")))
    boxes = per.groupBy("cell").agg(row.alias("r")).select("cell", F.col("r.lo").alias("lo"), F.col("r.hi").alias("hi"), F.col("r.c").alias("centre"))
    rings = placed.groupBy("cell").agg(F.min("ring").alias("ring_lo"), F.max("ring").alias("ring_hi"))
    reach = placed.join(F.broadcast(boxes.select("cell", "centre")), "cell").groupBy("cell").agg(F.max(euclidean(F.col("vec"), F.col("centre"))).alias("radius"))
    return boxes.join(reach, "cell").join(rings, "cell")


def box_bound(q: Column, lo: Column, hi: Column) -> Column:
    gap = F.zip_with(F.zip_with(lo, q, lambda a, x: F.greatest(a - x, F.lit(0.0))), F.zip_with(q, hi, lambda x, b: F.greatest(x - b, F.lit(0.0))), lambda a, b: F.greatest(a, b))
    return F.sqrt(F.aggregate(gap, F.lit(0.0), lambda s, g: s + g * g))


def sphere_bound(q: Column, centre: Column, radius: Column) -> Column:
    return F.greatest(euclidean(q, centre) - radius, F.lit(0.0))


def quantised(lo: Column, hi: Column, bits: int) -> tuple[Column, Column]:
    """A box rounded outward to a grid over [-1, 1]: its bound is never above the true one's."""
    steps = float(2**bits)
    return F.transform(lo, lambda x: F.floor((x + 1) / 2 * steps) / steps * 2 - 1), F.transform(hi, lambda x: F.ceil((x + 1) / 2 * steps) / steps * 2 - 1)


def bounded_search(queries: DataFrame, placed: DataFrame, cells: DataFrame, bound: Column, radius: float, row_filter: Column | None = None) -> DataFrame:
    """(q_id, vec_id, dist) within radius. queries are (q_id, q_vec[, ...]); bound and row_filter may use all columns.

    Queries meet the cells, of which there are few, not the points.
    """
    opened = small_batch(queries).join(cells, bound <= radius + EPS)
    rows = placed.join(opened, "cell")
    if row_filter is not None:
        rows = rows.where(row_filter)
    found = rows.where(F.col("vec_id") != F.col("q_id")).select("q_id", "vec_id", euclidean(F.col("q_vec"), F.col("vec")).alias("dist"))
    return found.where(F.col("dist") <= radius)


def _asked(queries: DataFrame) -> DataFrame:
    return queries.select("q_id", F.col("vec").cast("array<double>").alias("q_vec"))


def kd(queries: DataFrame, points: DataFrame, radius: float, leaf: int = 64) -> DataFrame:
    placed = assign(points, kd_cells(sample(points), leaf))
    return bounded_search(_asked(queries), placed, summaries(placed), box_bound(F.col("q_vec"), F.col("lo"), F.col("hi")), radius)


def box_minus_box(queries: DataFrame, points: DataFrame, radius: float, leaf: int = 128) -> DataFrame:
    """Balanced decomposition: each kd leaf is split into an inner box of its middle points and the shell around it."""
    inner, data = kd_cells(sample(points), leaf), sample(points)
    home, _ = inner(data)
    holes = {int(c): (np.quantile(data[home == c], 0.02, axis=0), np.quantile(data[home == c], 0.98, axis=0)) for c in np.unique(home)}

    def place(x: np.ndarray):
        cell, ring = inner(x)
        hole = np.array([c in holes and bool(((v >= holes[c][0]) & (v <= holes[c][1])).all()) for c, v in zip(cell.tolist(), x, strict=True)])
        return cell * 2 + hole, ring

    placed = assign(points, place)
    return bounded_search(_asked(queries), placed, summaries(placed), box_bound(F.col("q_vec"), F.col("lo"), F.col("hi")), radius)


def boxes(queries: DataFrame, points: DataFrame, radius: float, sphere: bool = False, quantise: int | None = None) -> DataFrame:
    """Packed boxes; sphere=True bounds by box and sphere together, quantise rounds boxes outward to so many bits."""
    placed = assign(points, tile_cells(sample(points)))
    lo, hi = quantised(F.col("lo"), F.col("hi"), quantise) if quantise else (F.col("lo"), F.col("hi"))
    bound = box_bound(F.col("q_vec"), lo, hi)
    if sphere:
        bound = F.greatest(bound, sphere_bound(F.col("q_vec"), F.col("centre"), F.col("radius")))
    return bounded_search(_asked(queries), placed, summaries(placed), bound, radius)


def spheres(queries: DataFrame, points: DataFrame, radius: float) -> DataFrame:
    placed = assign(points, pivot_cells(sample(points)))
    return bounded_search(_asked(queries), placed, summaries(placed), sphere_bound(F.col("q_vec"), F.col("centre"), F.col("radius")), radius)


def pivots(queries: DataFrame, points: DataFrame, radius: float, kind: str = "routing", n: int = 32) -> DataFrame:
    """Pivot indexes: routing (covering radius and triangle filter), vantage (rings around few pivots) or reference.

    The reference kind keeps a one-dimensional key, region and distance, and reads rings of keys by an equi-join on bins.
    """
    rings = 8 if kind == "vantage" else 1
    place = pivot_cells(sample(points), 4 if kind == "vantage" else n, rings)
    placed = assign(points, place)
    spark = points.sparkSession
    centres = spark.createDataFrame([(i, [float(v) for v in p]) for i, p in enumerate(place.pivots)], "pivot bigint, pivot_vec array<double>")
    if kind == "reference":
        width = radius / 4
        limits = placed.groupBy(F.col("cell").alias("pivot")).agg(F.max("ring").alias("far")).join(centres, "pivot")
        asked = small_batch(_asked(queries)).join(limits, F.lit(True)).withColumn("d", euclidean(F.col("q_vec"), F.col("pivot_vec"))).where(F.col("d") - radius <= F.col("far") + EPS)
        first, last = F.floor((F.col("d") - radius - EPS) / width), F.floor((F.least(F.col("d") + radius, F.col("far")) + EPS) / width)
        looked = asked.select("q_id", "q_vec", F.col("pivot").alias("cell"), F.explode(F.sequence(F.greatest(first, F.lit(0)), F.greatest(last, F.lit(0)))).alias("bin"))
        rows = placed.withColumn("bin", F.floor(F.col("ring") / width)).join(looked, ["cell", "bin"]).where(F.col("vec_id") != F.col("q_id"))
        return rows.select("q_id", "vec_id", euclidean(F.col("q_vec"), F.col("vec")).alias("dist")).where(F.col("dist") <= radius)
    cells = placed.groupBy("cell").agg(F.min("ring").alias("ring_lo"), F.max("ring").alias("ring_hi")).withColumn("pivot", F.floor(F.col("cell") / rings)).join(F.broadcast(centres), "pivot")
    d = euclidean(F.col("q_vec"), F.col("pivot_vec"))
    bound = F.greatest(d - F.col("ring_hi"), F.col("ring_lo") - d, F.lit(0.0))
    return bounded_search(_asked(queries), placed, cells, bound, radius, F.abs(d - F.col("ring")) <= radius + EPS)


def vector_approx(queries: DataFrame, points: DataFrame, radius: float, bits: int = 4) -> DataFrame:
    """Grid codes are scanned first; only points whose lower bound is within radius are read in full."""
    steps = 2**bits
    code = F.transform("vec", lambda x: F.least(F.greatest(F.floor((x.cast("double") + 1) / 2 * steps), F.lit(0)), F.lit(steps - 1)).cast("int"))
    coded = points.select("vec_id", code.alias("code"))
    lo = F.transform("code", lambda c: F.when(c == 0, F.lit(-1e9)).otherwise(c / steps * 2 - 1))
    hi = F.transform("code", lambda c: F.when(c == steps - 1, F.lit(1e9)).otherwise((c + 1) / steps * 2 - 1))
    asked = _asked(queries)
    near = coded.join(small_batch(asked), box_bound(F.col("q_vec"), lo, hi) <= radius + EPS).select("q_id", "vec_id").where("vec_id <> q_id")
    found = near.join(points.select("vec_id", F.col("vec").cast("array<double>").alias("vec")), "vec_id").join(F.broadcast(asked), "q_id")
    return found.select("q_id", "vec_id", euclidean(F.col("q_vec"), F.col("vec")).alias("dist")).where(F.col("dist") <= radius)


def knn(queries: DataFrame, points: DataFrame, k: int, leaf: int = 64) -> DataFrame:
    """k nearest by kd cells: a first radius comes from each query's best cells, then one bounded search."""
    placed = assign(points, kd_cells(sample(points), leaf))
    cells = summaries(placed)
    asked = _asked(queries)
    bound = box_bound(F.col("q_vec"), F.col("lo"), F.col("hi"))
    from pyspark.sql import Window

    order = Window.partitionBy("q_id").orderBy(bound, "cell")
    best = small_batch(asked).join(cells, F.lit(True)).withColumn("n", F.row_number().over(order)).where("n <= 3").select("q_id", "q_vec", "cell")
    first = placed.join(best, "cell").where("vec_id <> q_id").select("q_id", "vec_id", euclidean(F.col("q_vec"), F.col("vec")).alias("dist"))
    limit = nearest(first, k).groupBy("q_id").agg(F.max("dist").alias("limit"), F.count("*").alias("n")).select("q_id", F.when(F.col("n") >= k, F.col("limit")).alias("limit"))
    limited = asked.join(limit, "q_id", "left").withColumn("limit", F.coalesce("limit", F.lit(float("inf"))))
    opened = small_batch(limited).join(cells, bound <= F.col("limit") + EPS)
    rows = placed.join(opened, "cell").where("vec_id <> q_id").select("q_id", "vec_id", "limit", euclidean(F.col("q_vec"), F.col("vec")).alias("dist"))
    return nearest(rows.where(F.col("dist") <= F.col("limit") + EPS).drop("limit"), k)
