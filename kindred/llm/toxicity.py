"""Toxicity by compression distance: two zstandard dictionaries, one per class, compared window by window.

Training takes a bounded sample of labelled rows (`per_class`). Both dictionaries are trained by zstandard: the ordinary one
on windows of ordinary text, the toxic one on the residue of each toxic text, its stretches that ordinary text doesn't
explain (whole toxic windows teach it ordinary text again). The ordinary compressor has the ordinary
dictionary and blanks, the toxic one has the toxic dictionary in place of the blanks, so a window's gain (bytes saved) comes from
toxic content alone. Windows end between words. A window counts as a hit where its gain passes a threshold calibrated on
ordinary windows; a logistic fit turns a document's hits into a score.

Defined cases: null text counts as empty; an empty text has no window and gets the score of no hits; without labels of
both classes nothing can be told apart, every score is 0 and no row is dropped; repeated rows get equal scores; words longer than a
window are cut; columns other than id and text are ignored.
"""

from __future__ import annotations

import re
import zlib
from collections import Counter
from dataclasses import dataclass
from math import log

import numpy as np
import zstandard
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from .common import bounded_sample, held_out, id_and_text

WINDOW = 56
_WINDOWS = re.compile(rb"\S(?:.{0,%d}\S)?(?!\S)|\S{%d}" % (WINDOW - 2, WINDOW), re.S)
_WORDS = re.compile(r"[^\W_]+")
_OTHER = re.compile(r"[\W_]+")
#: Stands in both dictionaries and before every window: with it a block always pays, so that zstandard never falls back
#: to storing the window as it is, which would hide small gains.
LEAD = bytes(range(128, 192))
GRAM = 5
THRESHOLD = 0.3


@dataclass
class Model:
    ordinary: bytes
    toxic: bytes
    hit_gain: int
    weights: list[float]
    base_rate: float


def _words(text: str) -> set[str]:
    return set(_WORDS.findall(text.lower()))


def _grams(word: str) -> list[str]:
    padded = f" {word} "
    return [padded[i : i + GRAM] for i in range(max(1, len(padded) - GRAM + 1))]


def _starts(word: str) -> list[str]:
    """Longer beginnings of the word, for stems whose parts are common."""
    return [f" {word[:n]}" for n in (6, 7, 8, 9) if len(word) >= n]


def telling_stretches(toxic: list[str], ordinary: list[str], deviations: float = 6.0, lift: float = 8.0) -> Counter:
    """Runs of characters whose n-grams stand in toxic documents far more often than ordinary ones predict.

    An n-gram counts where its document count is `lift` times the prediction and exceeds it by `deviations` standard
    deviations of a count.
    """
    counts = []
    for texts in (toxic, ordinary):
        words: Counter = Counter()
        grams: Counter = Counter()
        for t in texts:
            found = _words(t)
            words.update(found)
            grams.update({g for w in found for g in (*_grams(w), *_starts(w))})
        counts.append((words, grams))
    (words, grams), (_, other) = counts
    share = len(toxic) / len(ordinary)
    marked = {g for g, n in grams.items() if n - share * other[g] >= deviations * (share * other[g] + 1) ** 0.5 and n >= lift * (share * other[g] + 0.5)}
    runs: Counter = Counter()
    for w, n in words.items():
        padded, found = f" {w} ", _grams(w)
        peak = max((grams[g] for g in found if g in marked), default=0)
        kept = [i for i, g in enumerate(found) if g in marked and 2.5 * grams[g] >= peak]
        begun = max((g for g in _starts(w) if g in marked), key=lambda g: (grams[g], len(g)), default="")
        if begun and not kept:
            runs[begun] += n
        for i in kept:  # a stem, without the endings it takes here and there
            if i - 1 not in kept:
                last = i
                while last + 1 in kept:
                    last += 1
                runs[padded[i : last + len(found[last])]] += n
    return runs


#: Stretches of fewer toxic texts are chance finds.
FEWEST = 6


def residues(texts: list[str], runs: Counter) -> list[bytes]:
    """Of each text, in order, the longest telling stretch that begins each word; texts without any are left out."""
    by_head: dict[str, list[str]] = {}
    for r, n in runs.items():
        if n >= FEWEST and r[0] == " " and len(r) >= GRAM:
            by_head.setdefault(r[:GRAM], []).append(r)
    kept = []
    for t in texts:
        padded = (f" {w} " for w in _WORDS.findall(t.lower()))
        found = [max(fits, key=len) for p in padded if (fits := [r for r in by_head.get(p[:GRAM], ()) if p.startswith(r)])]
        if found:
            kept.append("".join(found).encode())
    return kept


def _dictionary(samples: list[bytes], size: int, segment: int = 64) -> bytes:
    """A trained dictionary, or the samples themselves where there are too few to train on."""
    if sum(map(len, samples)) > 4 * size and len(samples) > 50:
        try:
            return zstandard.train_dictionary(size, samples, k=segment, d=6).as_bytes()
        except zstandard.ZstdError:
            pass
    return b"".join(dict.fromkeys(samples))[-size:]


def compressors(ordinary: bytes, toxic: bytes):
    params = zstandard.ZstdCompressionParameters(
        window_log=15, hash_log=13, chain_log=13, search_log=3, min_match=4, target_length=32, strategy=zstandard.STRATEGY_LAZY2,
        write_content_size=False, write_checksum=False, write_dict_id=False,
    )
    made = []
    for raw in (ordinary + bytes(len(toxic)), ordinary + toxic):
        content = zstandard.ZstdCompressionDict(raw + LEAD, dict_type=zstandard.DICT_TYPE_RAWCONTENT)
        content.precompute_compress(compression_params=params)
        made.append(zstandard.ZstdCompressor(dict_data=content, compression_params=params).compress)
    return made


def windows(text: str) -> list[bytes]:
    """The whole text, lower-cased, words apart by one space, in windows that end between words."""
    return [b" " + w + b" " for w in _WINDOWS.findall(_OTHER.sub(" ", text.lower()).encode())]


def gains(text: str, plain, toxic) -> list[int]:
    """Bytes that the toxic dictionary saves in each window of the text."""
    return [len(plain(LEAD + w)) - len(toxic(LEAD + w)) for w in windows(text)]


def features(found: list[int], hit_gain: int) -> list[float]:
    """How many windows reach the calibrated gain, one and two bytes more or one less, and their share."""
    counts = [sum(g >= hit_gain + more for g in found) for more in (-1, 0, 1, 2)]
    return [1.0, *[log(1 + n) for n in counts], log(1 + len(found)), log(1 + 1000 * counts[1] / max(1, len(found)))]


def _logistic(x: np.ndarray, y: np.ndarray, ridge: float = 1.0) -> np.ndarray:
    w = np.zeros(x.shape[1])
    penalty = ridge * np.eye(x.shape[1])
    penalty[0, 0] = 1e-6
    for _ in range(50):
        p = 1 / (1 + np.exp(-np.clip(x @ w, -30, 30)))
        step = np.linalg.solve((x * (p * (1 - p) + 1e-9)[:, None]).T @ x + penalty, x.T @ (y - p) - penalty @ w)
        w += step
        if np.abs(step).max() < 1e-8:
            break
    return w


def without_copies(texts: list[str]) -> list[str]:
    """Texts less the near copies of earlier ones, which would make one text's chance words look frequent."""
    seen: set[tuple[int, int]] = set()
    kept = []
    for t in texts:
        words = _WORDS.findall(t.lower())
        shingles = {zlib.crc32(" ".join(words[i : i + 3]).encode()) for i in range(max(1, len(words) - 2))}
        keys = {(s, min((x * m + 12345) % 4294967291 for x in shingles)) for s, m in enumerate((2654435761, 2246822519, 3266489917, 668265263))}
        if not keys & seen:
            kept.append(t)
        seen |= keys
    return kept


def train(toxic: list[str], ordinary: list[str], base_rate: float, toxic_bytes: int = 1024, ordinary_bytes: int = 4096) -> Model:
    if not toxic or not ordinary:
        return Model(b"", b"", 1, [], 0.0)
    toxic, ordinary = without_copies(toxic), without_copies(ordinary)
    # Short segments: a stretch is about a word long.
    toxic_dict = _dictionary(residues(toxic, telling_stretches(toxic, ordinary)), toxic_bytes, 32)
    plain = [w for t in ordinary for w in windows(t)]
    ordinary_dict = _dictionary(plain[:: max(1, len(plain) // 40_000)], ordinary_bytes)
    pair = compressors(ordinary_dict, toxic_dict)
    per_doc = [gains(t, *pair) for t in [*toxic, *ordinary]]
    level = sorted(g for found in per_doc[len(toxic) :] for g in found)
    hit_gain = max(2, level[min(len(level) - 1, int(0.999 * len(level)))] if level else 2)
    x = np.array([features(f, hit_gain) for f in per_doc])
    y = np.r_[np.ones(len(toxic)), np.zeros(len(ordinary))]
    w = _logistic(x, y)
    # The sample holds the classes in other shares than the corpus does.
    odds = log(max(base_rate, 1e-6) / max(1 - base_rate, 1e-6)) - log(len(toxic) / len(ordinary))
    w[0] += odds
    return Model(ordinary_dict, toxic_dict, hit_gain, [float(v) for v in w], base_rate)


def fit(docs: DataFrame, labels: DataFrame, label: str = "toxic", per_class: int = 1500) -> Model:
    """Learn from labelled rows that are not held out; at most about `per_class` rows of each class reach the driver."""
    known = labels.where(~held_out(F.col("doc_id")) & F.col(label).isNotNull()).groupBy("doc_id").agg(F.max(F.col(label).cast("int")).alias("y"))
    share = known.agg(F.avg("y")).first()[0]
    chosen = bounded_sample(known.where("y = 1"), "doc_id", per_class).unionByName(bounded_sample(known.where("y = 0"), "doc_id", per_class))
    # At most 2 * per_class ids: a bounded broadcast.
    # An id that stands in many rows gives one text, so the rows are as bounded as the ids.
    texts = id_and_text(docs).join(F.broadcast(chosen), "doc_id").groupBy("doc_id", "y").agg(F.min("text").alias("text"))
    by_class: dict[int, list[str]] = {0: [], 1: []}
    for r in sorted(texts.collect(), key=lambda r: (r["doc_id"], r["text"])):
        by_class[r["y"]].append(r["text"])
    return train(by_class[1], by_class[0], float(share or 0))


def score(docs: DataFrame, model: Model) -> DataFrame:
    """(doc_id, score) for every row; whole texts, one pass, no shuffle."""
    def scored(batches):
        m, pair = model, compressors(model.ordinary, model.toxic)
        for b in batches:
            if not m.weights:
                b["score"] = m.base_rate
            else:
                x = np.array([features(gains(t, *pair), m.hit_gain) for t in b["text"]]).reshape(len(b), -1)
                b["score"] = 1 / (1 + np.exp(-np.clip(x @ np.array(m.weights), -30, 30)))
            yield b[["doc_id", "score"]]

    return id_and_text(docs).mapInPandas(scored, "doc_id bigint, score double")


def classify(docs: DataFrame, labels: DataFrame, per_class: int = 1500) -> DataFrame:
    found = score(docs, fit(docs, labels, per_class=per_class))
    return found.select("doc_id", held_out(F.col("doc_id")).alias("held_out"), "score", (F.col("score") >= THRESHOLD).cast("int").alias("predicted"))


def drop_toxic(docs: DataFrame, labels: DataFrame, per_class: int = 1500, threshold: float = THRESHOLD) -> DataFrame:
    """docs without the rows whose score reaches the threshold; all columns kept, no shuffle."""
    model = fit(docs, labels, per_class=per_class)

    def kept(batches):
        m, pair = model, compressors(model.ordinary, model.toxic)
        for b in batches:
            if m.weights:
                x = np.array([features(gains(t or "", *pair), m.hit_gain) for t in b["text"]]).reshape(len(b), -1)
                b = b[1 / (1 + np.exp(-np.clip(x @ np.array(m.weights), -30, 30))) < threshold]
            yield b

    return docs.mapInPandas(kept, docs.schema)
