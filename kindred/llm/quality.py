"""Quality by regularised quadratic discriminant analysis over transformed document statistics.

Statistics come from whole texts: character classes, word and line shapes, repetition. Each is transformed to be nearer
to a normal shape and standardised. Every class has a mean and a covariance shrunk towards the pooled one and towards a
multiple of the identity; shrinkage is chosen by cross-validated log loss on the training rows. A score is the
difference of Mahalanobis log densities, through Cholesky factors made once, mapped to a probability by a logistic fit.

Training reads labelled rows that are not held out, at most about `most_rows` of them (a documented bound).

Defined cases: null text counts as empty and an empty text has all-zero statistics; without labels of both classes every
score is the base rate (0.5 without labels); repeated rows get equal scores; columns other than id and text are ignored.
"""

from __future__ import annotations

import re
from collections.abc import Iterator
from dataclasses import dataclass, field

import numpy as np
import pandas as pd
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from .common import bounded_sample, held_out, id_and_text

THRESHOLD = 0.7
_KIND = np.zeros(256, np.intp)  # 0 other signs, 1 lower, 2 upper, 3 digit, 4 space, 5 line end, 6 sentence or clause mark, 7 beyond ASCII
for _i in range(256):
    _c = chr(_i)
    _KIND[_i] = 7 if _i > 127 else 1 if "a" <= _c <= "z" else 2 if "A" <= _c <= "Z" else 3 if "0" <= _c <= "9" else 5 if _c == "\n" else 4 if _c.isspace() else 6 if _c in ".,;:!?'\"()-" else 0
_REPEAT = re.compile(r"(\S)\1\1")
NAMES = [
    "log_bytes", "upper", "digit", "other_sign", "mark", "beyond_ascii", "space", "word_length", "long_words", "short_words", "distinct_words", "top_word",
    "repeated_pairs", "repeated_lines", "line_length", "sentences", "doubled_signs", "byte_entropy", "ends_like_sentence", "exclaims",
]


def statistics(text: str) -> list[float]:
    raw = text.encode("utf-8", "replace")
    n = len(raw)
    if not n:
        return [0.0] * len(NAMES)
    counts = np.bincount(np.frombuffer(raw, np.uint8), minlength=256)
    kinds = np.bincount(_KIND, weights=counts, minlength=8) / n
    share = counts[counts > 0] / n
    words, lines = text.split(), [x for x in text.split("\n") if x]
    w = max(1, len(words))
    lengths = np.fromiter(map(len, words), np.int64, len(words)) if words else np.zeros(1, np.int64)
    tally: dict[str, int] = {}
    for x in words:
        tally[x] = tally.get(x, 0) + 1
    pairs = set(zip(words, words[1:], strict=False))
    logit = lambda p, m: float(np.log((p * m + 0.5) / ((1 - p) * m + 0.5)))
    root = lambda p: float(np.sqrt(p))
    return [
        float(np.log1p(n)), root(kinds[2]), root(kinds[3]), root(kinds[0]), root(kinds[6]), root(kinds[7]), root(kinds[4]), float(np.log1p(lengths.mean())),
        root((lengths > 12).mean()), root((lengths <= 3).mean()), logit(len(tally) / w, w), root(max(tally.values(), default=0) / w),
        root(1 - len(pairs) / max(1, len(words) - 1) if len(words) > 1 else 0.0), root(1 - len(set(lines)) / len(lines) if lines else 0.0),
        float(np.log1p(n / max(1, len(lines)))), root((raw.count(b". ") + raw.count(b".\n") + raw.endswith(b".")) / w), root(len(_REPEAT.findall(text)) / w),
        float(-(share * np.log(share)).sum()), 1.0 if text.rstrip()[-1:] in ".!?" else 0.0, root(raw.count(b"!") / w),
    ]


@dataclass
class Model:
    centre: np.ndarray
    scale: np.ndarray
    means: list[np.ndarray] = field(default_factory=list)
    factors: list[np.ndarray] = field(default_factory=list)
    log_dets: list[float] = field(default_factory=list)
    line: tuple[float, float] = (0.0, 0.0)
    base_rate: float = 0.5


def _discriminants(x: np.ndarray, y: np.ndarray, pooled_share: float, ridge: float):
    means = [x[y == c].mean(0) for c in (0, 1)]
    own = [np.cov(x[y == c].T, bias=True) + 1e-9 * np.eye(x.shape[1]) for c in (0, 1)]
    pooled = sum(s * (y == c).mean() for c, s in enumerate(own))
    factors, dets = [], []
    for s in own:
        mixed = (1 - pooled_share) * s + pooled_share * pooled
        mixed = (1 - ridge) * mixed + ridge * np.trace(mixed) / len(mixed) * np.eye(len(mixed))
        lower = np.linalg.cholesky(mixed)
        factors.append(np.linalg.inv(lower))
        dets.append(2 * float(np.log(np.diag(lower)).sum()))
    return means, factors, dets


def log_ratio(z: np.ndarray, means, factors, dets) -> np.ndarray:
    """Log density of class 1 less that of class 0, from cached inverse Cholesky factors."""
    parts = [-0.5 * (((z - m) @ f.T) ** 2).sum(1) - 0.5 * d for m, f, d in zip(means, factors, dets, strict=True)]
    return parts[1] - parts[0]


def _line(r: np.ndarray, y: np.ndarray) -> tuple[float, float]:
    """Slope and offset of a logistic fit on a squashed log ratio."""
    x, w = np.c_[np.arcsinh(r), np.ones(len(r))], np.zeros(2)
    for _ in range(60):
        p = 1 / (1 + np.exp(-np.clip(x @ w, -30, 30)))
        step = np.linalg.solve((x * (p * (1 - p) + 1e-9)[:, None]).T @ x + np.diag([1e-2, 1e-6]), x.T @ (y - p) - np.array([1e-2, 1e-6]) * w)
        w += step
        if np.abs(step).max() < 1e-8:
            break
    return float(w[0]), float(w[1])


def _probability(r: np.ndarray, line: tuple[float, float]) -> np.ndarray:
    return 1 / (1 + np.exp(-np.clip(line[0] * np.arcsinh(r) + line[1], -30, 30)))


def train(x: np.ndarray, y: np.ndarray, folds: int = 5) -> Model:
    if len(y) == 0 or len(set(y.tolist())) < 2:
        return Model(np.zeros(len(NAMES)), np.ones(len(NAMES)), base_rate=float(y.mean()) if len(y) else 0.5)
    centre, scale = x.mean(0), x.std(0) + 1e-6
    z, fold = (x - centre) / scale, np.arange(len(y)) % folds
    best = None
    for pooled_share in (0.05, 0.3, 0.7, 1.0):
        for ridge in (0.001, 0.02, 0.2):
            r = np.zeros(len(y))
            for f in range(folds):
                seen = fold != f
                if min((y[seen] == c).sum() for c in (0, 1)) < 2:
                    break
                r[~seen] = log_ratio(z[~seen], *_discriminants(z[seen], y[seen], pooled_share, ridge))
            line = _line(r, y)
            p = np.clip(_probability(r, line), 1e-9, 1 - 1e-9)
            loss = float(-(y * np.log(p) + (1 - y) * np.log(1 - p)).mean())
            if best is None or loss < best[0]:
                best = (loss, pooled_share, ridge, line)
    means, factors, dets = _discriminants(z, y, best[1], best[2])
    return Model(centre, scale, means, factors, dets, best[3], float(y.mean()))


def fit(docs: DataFrame, labels: DataFrame, label: str = "quality", most_rows: int = 12_000) -> Model:
    known = labels.where(~held_out(F.col("doc_id")) & F.col(label).isNotNull()).groupBy("doc_id").agg(F.max(F.col(label).cast("int")).alias("y"))
    chosen = bounded_sample(known, "doc_id", most_rows)

    def run(batches: Iterator[pd.DataFrame]):
        for b in batches:
            yield pd.DataFrame({"doc_id": b["doc_id"], "y": b["y"], "x": [statistics(t) for t in b["text"]]})

    # At most most_rows ids and statistics: a bounded broadcast, a bounded result. An id that stands in many rows gives one.
    rows = id_and_text(docs).join(F.broadcast(chosen), "doc_id").mapInPandas(run, "doc_id bigint, y int, x array<double>")
    rows = rows.groupBy("doc_id", "y").agg(F.min("x").alias("x")).toPandas()
    rows["k"] = rows["x"].map(tuple)
    rows = rows.sort_values(["doc_id", "k"])
    return train(np.array(rows["x"].tolist(), float).reshape(len(rows), len(NAMES)), rows["y"].to_numpy(float))


def score(docs: DataFrame, model: Model) -> DataFrame:
    """(doc_id, score) for every row; whole texts, one pass, no shuffle."""

    def run(batches: Iterator[pd.DataFrame]):
        for b in batches:
            if model.factors:
                x = np.array([statistics(t) for t in b["text"]], float).reshape(len(b), len(NAMES))
                p = _probability(log_ratio((x - model.centre) / model.scale, model.means, model.factors, model.log_dets), model.line)
            else:
                p = np.full(len(b), model.base_rate)
            yield pd.DataFrame({"doc_id": b["doc_id"].astype("Int64"), "score": p})

    return id_and_text(docs).mapInPandas(run, "doc_id bigint, score double")


def classify(docs: DataFrame, labels: DataFrame) -> DataFrame:
    found = score(docs, fit(docs, labels))
    return found.select("doc_id", held_out(F.col("doc_id")).alias("held_out"), "score", (F.col("score") >= THRESHOLD).cast("int").alias("predicted"))
