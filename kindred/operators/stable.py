"""p-stable hashing of 0/1 keyword vectors and of dense vectors: the earlier scheme the min-wise index is compared with.

Coefficients are never stored: each is drawn from linear hashes of the coordinate, one pair for a function, by the
Box-Muller rule, so any executor can make them again, and SQL too.
"""

from __future__ import annotations

import hashlib
from collections.abc import Iterator
from functools import lru_cache
from math import pi

import numpy as np
import pandas as pd
from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

from ..functions.similarity import euclidean, set_distance
from ..functions.tokens import keyword_hash
from ..params import PRIME, StableParams
from . import blocks, exact
from .minwise import BROADCAST_QUERIES


def vocabulary(records: DataFrame) -> DataFrame:
    """(keyword, dim) over all records, dim in keyword order from 0, numbered without a single sorted partition.

    Keywords are range partitioned; a first pass counts each range, the counts (one a range) become offsets.
    """
    words = records.select(F.explode("keywords").alias("keyword")).distinct()
    from pyspark.sql import Window

    # The first two hash digits would scatter order; ranges come from the first characters, which keep it.
    head = F.substring("keyword", 1, 2)
    sizes = words.groupBy(head.alias("head")).agg(F.count("*").alias("n"))
    before = Window.orderBy("head").rowsBetween(Window.unboundedPreceding, -1)  # one row for each pair of characters
    offsets = sizes.select("head", F.coalesce(F.sum("n").over(before), F.lit(0)).alias("offset"))
    inside = Window.partitionBy("head").orderBy("keyword")
    numbered = words.withColumn("head", head).withColumn("i", F.row_number().over(inside) - 1)
    return numbered.join(offsets, "head").select("keyword", (F.col("offset") + F.col("i")).cast("bigint").alias("dim"))


def binary_vectors(records: DataFrame, vocab: DataFrame) -> DataFrame:
    """(rec_id, dims): sorted coordinates that are 1."""
    each = records.select("rec_id", F.explode("keywords").alias("keyword")).join(vocab, "keyword")
    return each.groupBy("rec_id").agg(F.sort_array(F.collect_list("dim")).alias("dims"))


def as_dense(dims: Column, size: int) -> Column:
    return F.transform(F.sequence(F.lit(0), F.lit(size - 1)), lambda i: F.array_contains(dims, i.cast("bigint")).cast("double"))


def rebuild_report(before: DataFrame, after: DataFrame) -> DataFrame:
    """(n_records, n_changed): how many vectors another vocabulary makes different."""
    both = after.join(before.withColumnRenamed("dims", "old"), "rec_id", "left")
    return both.agg(F.count("*").alias("n_records"), F.sum((~F.col("dims").eqNullSafe(F.col("old"))).cast("int")).cast("bigint").alias("n_changed"))


@lru_cache(maxsize=8)
def family(seed: int, n: int) -> tuple[np.ndarray, np.ndarray]:
    """Of n functions: int64 (a, b, c, d) each, for two uniform draws of a coordinate, and the shift as a share of the cell."""
    draw = lambda i, x: int(hashlib.sha1(f"{seed}/{i}/{x}".encode()).hexdigest()[:15], 16)
    rows = [(1 + draw(i, "a") % (PRIME - 1), draw(i, "b") % PRIME, 1 + draw(i, "c") % (PRIME - 1), draw(i, "d") % PRIME) for i in range(n)]
    return np.array(rows, np.int64).reshape(-1, 4), np.array([draw(i, "s") % PRIME / PRIME for i in range(n)])


def gaussians(coordinates: np.ndarray, fam: np.ndarray) -> np.ndarray:
    """Normal draws, coordinates by functions: two linear hashes modulo a prime, by the Box-Muller rule."""
    x = coordinates[:, None]
    one = ((x * fam[:, 0] + fam[:, 1]) % PRIME + 1) / float(PRIME + 1)
    two = ((x * fam[:, 2] + fam[:, 3]) % PRIME + 1) / float(PRIME + 1)
    return np.sqrt(-2 * np.log(one)) * np.cos(2 * pi * two)


def n_functions(p: StableParams) -> tuple[int, int]:
    """(number of base groups, functions in each): pairs builds groups tables from half groups."""
    if p.combine == "independent":
        return p.groups, p.width
    u = 2
    while u * (u - 1) // 2 < p.groups:
        u += 1
    return u, -(-p.width // 2)


def signature(records: DataFrame, p: StableParams, coordinate: str = "keywords") -> DataFrame:
    """(rec_id, cells): floor((a.v + b) / w) of every function, in order; records are sparse sets of coordinates.

    Narrow: a record's cells come from its own coordinates, so nothing is exploded or shuffled.
    """
    groups, width = n_functions(p)
    n, scale = groups * width, (p.radius if p.scale_by_radius else 1.0)
    hashes = F.col("h") if "h" in records.columns else F.transform("keywords", lambda k: keyword_hash(k))
    own = F.col("dims") if coordinate == "dims" else hashes

    def run(batches: Iterator[pd.DataFrame]):
        fam, shift = family(p.seed, n)
        for b in batches:
            sizes = np.fromiter(map(len, b["own"]), np.int64, len(b))
            some = np.flatnonzero(sizes)
            cells = np.empty((len(b), n), np.int64)
            cells[:] = np.floor(shift)
            if len(some):
                # Each distinct coordinate of the batch is drawn once; functions go in blocks of bounded size.
                distinct, place = np.unique(np.concatenate([np.asarray(x, np.int64) for x in b["own"].iloc[some]]), return_inverse=True)
                starts, step = np.r_[0, np.cumsum(sizes[some])[:-1]], max(1, 4_000_000 // len(place))
                for i in range(0, n, step):
                    total = np.add.reduceat(gaussians(distinct, fam[i : i + step])[place], starts, axis=0)
                    cells[some, i : i + step] = np.floor((total / scale + shift[i : i + step] * p.w) / p.w)
            yield pd.DataFrame({"rec_id": b["rec_id"], "cells": list(cells)})

    return records.select("rec_id", own.alias("own")).mapInPandas(run, "rec_id bigint, cells array<bigint>")


def project_dense(points: DataFrame, p: StableParams, engine: str = "matmul") -> DataFrame:
    """(rec_id, cells array<bigint>) of dense vectors: a NumPy product of Arrow blocks, or a randomised Hadamard one."""
    groups, width = n_functions(p)
    n, scale = groups * width, (p.radius if p.scale_by_radius else 1.0)

    def run(batches: Iterator[pd.DataFrame]):
        rng = np.random.default_rng(p.seed)
        coeff, shift, signs = None, None, None
        for b in batches:
            x = np.array(b["vec"].tolist(), float).reshape(len(b), -1) / scale
            if coeff is None:
                d = x.shape[1]
                shift = rng.uniform(0, p.w, n)
                if engine == "matmul":
                    coeff = rng.standard_normal((d, n))
                else:
                    size = 1 << max(0, d - 1).bit_length()
                    signs = [(rng.choice((-1.0, 1.0), size), rng.permutation(size), rng.standard_normal(size)) for _ in range(-(-n // size))]
                    coeff = size
            if engine == "matmul":
                y = x @ coeff
            else:
                padded = np.zeros((len(b), coeff))
                padded[:, : x.shape[1]] = x
                parts = []
                for flip, order, gauss in signs:
                    z = _butterfly(padded * flip)[:, order] * gauss
                    parts.append(_butterfly(z) / coeff**0.5)
                y = np.concatenate(parts, 1)[:, :n]
            yield pd.DataFrame({"rec_id": b["rec_id"], "cells": list(np.floor((y + shift) / p.w).astype(np.int64))})

    return points.select("rec_id", "vec").mapInPandas(run, "rec_id bigint, cells array<bigint>")


def _butterfly(x: np.ndarray) -> np.ndarray:
    """Walsh-Hadamard transform of the rows."""
    x, h = x.copy(), 1
    while h < x.shape[1]:
        y = x.reshape(len(x), -1, 2, h)
        x = np.stack((y[:, :, 0] + y[:, :, 1], y[:, :, 0] - y[:, :, 1]), 2).reshape(len(x), -1)
        h *= 2
    return x


def fold_forms(seed: int, table: int, n: int) -> np.ndarray:
    return np.random.default_rng((seed, table)).integers(1, PRIME, (2, n))


def buckets(p: StableParams) -> list[list[int]]:
    """The functions of each table."""
    groups, width = n_functions(p)
    part = lambda g: list(range(g * width, (g + 1) * width))
    if p.combine == "independent":
        return [part(g) for g in range(groups)]
    return [part(i) + part(j) for i in range(groups) for j in range(i)][: p.groups]


def tables(signed: DataFrame, p: StableParams) -> DataFrame:
    """(tbl, slot, mark, rec_id) of signatures (rec_id, cells).

    A bucket is folded by two random linear forms modulo a prime: the first, modulo the slots too, is its slot, the other
    the mark that tells buckets of one slot apart.
    """

    def run(batches: Iterator[pd.DataFrame]):
        each = [(np.array(b), fold_forms(p.seed, t, len(b))) for t, b in enumerate(buckets(p))]
        for b in batches:
            if len(b):
                cells = np.array(b["cells"].tolist(), np.int64).reshape(len(b), -1) % PRIME
                folded = np.array([[(cells[:, own] * form % PRIME).sum(1) % PRIME for form in forms] for own, forms in each])
                yield pd.DataFrame({"rec_id": b["rec_id"], "slots": list(folded[:, 0].T % p.slots), "marks": list(folded[:, 1].T)})

    found = signed.select("rec_id", "cells").mapInPandas(run, "rec_id bigint, slots array<bigint>, marks array<bigint>")
    return found.select("rec_id", F.posexplode(F.arrays_zip("slots", "marks")).alias("tbl", "b")).select("tbl", F.col("b.slots").alias("slot"), F.col("b.marks").alias("mark"), "rec_id")


def build(records: DataFrame, p: StableParams, coordinate: str = "keywords") -> DataFrame:
    return tables(signature(records, p, coordinate), p)


def probe(query_tables: DataFrame, index: DataFrame) -> DataFrame:
    """(q_id, rec_id, votes): same slot and same mark; query_tables is an index of the queries under q_id."""
    hits = index.join(query_tables.withColumnRenamed("rec_id", "q_id"), ["tbl", "slot", "mark"])
    return hits.groupBy("q_id", "rec_id").agg(F.count("*").alias("votes"))


def search(queries: DataFrame, records: DataFrame, p: StableParams, refine: bool = True, index: DataFrame | None = None) -> DataFrame:
    """(q_id, rec_id, votes[, dist]) for keyword sets; queries are (q_id, keywords).

    coords='vocabulary' numbers all keywords first, as the scheme is described; 'hashed' needs no vocabulary, and may be
    given the index of the records.
    """
    asked = queries.withColumnRenamed("q_id", "rec_id")
    if p.coords == "vocabulary":
        vocab = vocabulary(records)
        index, own = build(binary_vectors(records, vocab), p, "dims"), build(binary_vectors(asked, vocab), p, "dims")
    else:
        index, own = build(records, p) if index is None else index, build(asked, p)
    found = probe(own, index)
    if not refine:
        return found
    asks, b = queries.select("q_id", F.col("keywords").alias("qk")), records.select("rec_id", "keywords")
    small = asks.count() <= BROADCAST_QUERIES
    both = found.join(b, "rec_id").join(F.broadcast(asks), "q_id") if small else found.join(asks, "q_id").join(b, "rec_id")
    return both.withColumn("dist", set_distance(F.col("qk"), F.col("keywords"))).where(F.col("dist") <= p.radius).drop("qk", "keywords")


def search_dense(queries: DataFrame, points: DataFrame, p: StableParams, engine: str = "matmul", index: DataFrame | None = None) -> DataFrame:
    """(q_id, rec_id, votes, dist) for dense vectors (q_id, vec) and (rec_id, vec), refined by the radius."""
    index = tables(project_dense(points, p, engine), p) if index is None else index
    found = probe(tables(project_dense(queries.withColumnRenamed("q_id", "rec_id"), p, engine), p), index)
    both = found.join(queries.withColumnRenamed("vec", "q_vec"), "q_id").join(points, "rec_id")
    return both.select("q_id", "rec_id", "votes", euclidean(F.col("q_vec"), F.col("vec")).alias("dist")).where(F.col("dist") <= p.radius)


def count_collisions(queries: DataFrame, points: DataFrame, p: StableParams, min_hits: int, widen: int = 0) -> DataFrame:
    """(q_id, rec_id, hits): candidates by the number of single functions that collide; widen halves the resolution."""
    cells = lambda df, key: project_dense(df, p).select(F.col("rec_id").alias(key), F.transform("cells", lambda c: F.floor(c / 2**widen)).alias("cells"))

    def make(asked, found):
        for b in found:
            hits = b.agreeing("cells")
            r, q = np.nonzero(hits >= max(1, min_hits))
            yield {"q_id": asked.ids[q], "rec_id": b.ids[r], "hits": hits[r, q].astype(np.int64)}

    own = cells(queries.withColumnRenamed("q_id", "rec_id"), "q_id")
    return blocks.scan(own, cells(points, "rec_id"), make, "q_id bigint, rec_id bigint, hits bigint", exact.MOST_QUERIES, tokens=False, extra=("cells",))
