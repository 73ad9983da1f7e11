"""Similarities, distances and predicted hit rates, as Column expressions."""

from __future__ import annotations

from math import erf, exp, pi, sqrt

from pyspark.sql import Column
from pyspark.sql import functions as F

from ..params import MinwiseParams, StableParams


def jaccard(a: Column, b: Column) -> Column:
    union = F.size(F.array_union(a, b))
    return F.when(union > 0, F.size(F.array_intersect(a, b)) / union)


def containment(a: Column, b: Column) -> Column:
    """Share of a's keywords that b has; null for an empty a."""
    return F.when(F.size(a) > 0, F.size(F.array_intersect(a, b)) / F.size(a))


def set_distance(a: Column, b: Column) -> Column:
    """Euclidean distance of the 0/1 vectors of two keyword sets."""
    return F.sqrt((F.size(a) + F.size(b) - 2 * F.size(F.array_intersect(a, b))).cast("double"))


def euclidean(a: Column, b: Column) -> Column:
    return F.sqrt(F.aggregate(F.zip_with(a, b, lambda x, y: (x.cast("double") - y.cast("double")) * (x.cast("double") - y.cast("double"))), F.lit(0.0), lambda s, x: s + x))


def estimate_jaccard(a: Column, b: Column) -> Column:
    """Share of equal minima of two signatures."""
    same = F.aggregate(F.zip_with(a, b, lambda x, y: (x == y).cast("int")), F.lit(0), lambda s, x: s + x)
    return same / F.size(a)


def explicit_min(members: Column, order: Column) -> Column:
    """First element of a listed order that the set has."""
    return F.get(F.filter(order, lambda x: F.array_contains(members, x)), F.lit(0))


def minwise_curve(j: Column, p: MinwiseParams, reach: int = 0) -> Column:
    """Predicted chance that a record of similarity j is found in any of the tables."""
    chance = min(1.0, (2 * reach + 1) / p.slots) if p.slots else 0.0
    hit = F.pow(j, F.lit(p.width))
    return 1 - F.pow(1 - (hit + (1 - hit) * chance), F.lit(p.groups))


def chance_floor(p: MinwiseParams, reach: int) -> float:
    """Expected recall on records that share nothing with the query."""
    return 1 - (1 - min(1.0, (2 * reach + 1) / p.slots)) ** p.groups if p.slots else 0.0


def stable_collision(c: float, w: float) -> float:
    """Chance that two points at distance c share a cell of one Gaussian projection."""
    if c == 0:
        return 1.0
    t = w / c
    return erf(t / sqrt(2)) - 2 / (sqrt(2 * pi) * t) * (1 - exp(-t * t / 2))


def stable_curve(c: float, p: StableParams) -> float:
    hit = stable_collision(c / (p.radius if p.scale_by_radius else 1.0), p.w) ** p.width
    return 1 - (1 - hit) ** p.groups
