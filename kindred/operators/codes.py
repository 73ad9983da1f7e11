"""Compact binary codes and staged pruning: spectral and kernelised codes, Hamming search, Bayesian pruning."""

from __future__ import annotations

from collections.abc import Callable, Iterator
from math import comb

import numpy as np
import pandas as pd
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from .trees import sample

BITS = 32


def _coded(points: DataFrame, bits_of: Callable[[np.ndarray], np.ndarray]) -> DataFrame:
    """(vec_id, code): a bigint whose bits are what bits_of gives."""

    def run(batches: Iterator[pd.DataFrame]):
        for b in batches:
            bits = bits_of(np.array(b["vec"].tolist(), float).reshape(len(b), -1)).astype(np.int64)
            yield pd.DataFrame({"vec_id": b["vec_id"], "code": (bits << np.arange(bits.shape[1])).sum(1)})

    return points.select("vec_id", "vec").mapInPandas(run, "vec_id bigint, code bigint")


def spectral(points: DataFrame, bits: int = BITS) -> DataFrame:
    """Signs of sinusoids along principal axes: thresholded eigenfunctions of a uniform box."""
    data = sample(points)
    mean = data.mean(0)
    _, _, axes = np.linalg.svd(data - mean, full_matrices=False)
    y = (data - mean) @ axes.T
    low, span = y.min(0), np.maximum(np.ptp(y, axis=0), 1e-9)
    modes = sorted(((k / span[a], a, k) for a in range(len(span)) for k in range(1, bits + 1)))[:bits]

    def bits_of(x: np.ndarray) -> np.ndarray:
        z = (x - mean) @ axes.T
        return np.stack([np.sin(np.pi / 2 + k * np.pi / span[a] * (z[:, a] - low[a])) > 0 for _, a, k in modes], 1)

    return _coded(points, bits_of)


def kernelised(points: DataFrame, bits: int = BITS, landmarks: int = 128, gamma: float = 1.0, seed: int = 9) -> DataFrame:
    """Random hyperplanes in the span of landmarks, known through a Gaussian kernel only."""
    data = sample(points)[:landmarks]
    k = np.exp(-gamma * ((data[:, None] - data[None]) ** 2).sum(2))
    n = len(data)
    centre = np.eye(n) - 1 / n
    kc = centre @ k @ centre
    values, vectors = np.linalg.eigh(kc)
    root = vectors @ np.diag(np.where(values > 1e-9, 1 / np.sqrt(np.maximum(values, 1e-9)), 0)) @ vectors.T
    rng = np.random.default_rng(seed)
    weights = np.stack([root @ (np.isin(np.arange(n), rng.permutation(n)[: max(1, n // 4)]).astype(float) - 0.25) for _ in range(bits)])
    mean_row = k.mean(0)

    def bits_of(x: np.ndarray) -> np.ndarray:
        kx = np.exp(-gamma * ((x[:, None] - data[None]) ** 2).sum(2))
        return (kx - mean_row) @ centre @ weights.T > 0

    return _coded(points, bits_of)


def hamming_search(queries: DataFrame, coded: DataFrame, radius: int, bits: int = BITS) -> DataFrame:
    """(q_id, vec_id, hamming) within radius. Codes are cut into radius + 1 bands, one of which must be equal."""
    bands = min(bits, radius + 1)
    edges = [round(i * bits / bands) for i in range(bands + 1)]
    cut = lambda c: F.array(*[F.shiftrightunsigned(c, a).bitwiseAND(F.lit((1 << (b - a)) - 1)) for a, b in zip(edges, edges[1:], strict=False)])
    left = queries.select("q_id", F.col("code").alias("q_code"), F.posexplode(cut(F.col("code"))).alias("band", "part"))
    right = coded.select("vec_id", "code", F.posexplode(cut(F.col("code"))).alias("band", "part"))
    pairs = right.join(left, ["band", "part"]).where("vec_id <> q_id").select("q_id", "vec_id", F.bit_count(F.col("code").bitwiseXOR(F.col("q_code"))).alias("hamming"))
    return pairs.where(F.col("hamming") <= radius).distinct()


def posterior_tail(matches: int, n: int, tau: float) -> float:
    """P(similarity >= tau | matches of n hash values agree) under a uniform prior: a Beta tail by its binomial sum."""
    total, k = n + 1, matches
    return float(sum(comb(total, i) * tau**i * (1 - tau) ** (total - i) for i in range(k + 1)))


def bayes_prune(pairs: DataFrame, tau: float, step: int = 16, eps: float = 0.03) -> DataFrame:
    """pairs (.., sig_a, sig_b) that stay likely: after every `step` minima, pairs with too small a posterior go.

    The least number of matches for each stage is worked out on the driver, so the stages are plain filters; the columns
    compared and estimate tell how far a pair got and the share of matches.
    """
    n = 80
    agree = F.zip_with("sig_a", "sig_b", lambda x, y: (x == y).cast("int"))
    rows = pairs.withColumn("agree", agree)
    for end in range(step, n + 1, step):
        least = next((m for m in range(end + 1) if posterior_tail(m, end, tau) >= eps), end + 1)
        so_far = F.aggregate(F.slice("agree", 1, end), F.lit(0), lambda s, x: s + x)
        rows = rows.where(so_far >= least)
    return rows.withColumn("estimate", F.aggregate("agree", F.lit(0), lambda s, x: s + x) / F.lit(float(n))).drop("agree")
