"""Personal data by bootstrapped contextual extraction.

One pass over whole texts finds the base kinds (email, ip, card, phone), seeds of a further kind (secret: values assigned
to telling names, access keys) and unlabelled candidates: tokens with several digits or an at sign. Every mention has two
patterns, its words to the left and its shape. Base spans and seeds start a bipartite graph of patterns and instances:
in each round a pattern's score for a kind is the share of its instances that are known to be of it, and an instance's
score grows with the scores of its patterns. Patterns that end above `confidence` with enough distinct instances label
the candidates they match. Base spans are never changed; all rounds are grouped aggregates over the graph's tables.

Defined cases: null text counts as empty; a text without finds has empty spans and the hash of the empty string; a
candidate matched for several kinds takes the best scored, then the first listed; overlaps with base spans and seeds are
no candidates; repeated rows give equal rows, each counting once for the graph; other columns are ignored.
"""

from __future__ import annotations

import hashlib
import re
from collections.abc import Iterator

import pandas as pd
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from .common import id_and_text, materialise

KINDS = ["email", "ip", "card", "phone", "secret"]
BASE = KINDS[:4]
_LOCAL = "ABCDEFGHIJKLMNOPQRSTUVWXYZabcdefghijklmnopqrstuvwxyz0123456789._%+-"
_DOMAIN = re.compile(r"[A-Za-z0-9-]+(?:\.[A-Za-z0-9-]+)+")
#: As the base patterns, but made to run in linear time: a match can only begin where its run of digits does.
_IP = re.compile(r"(?<![0-9])[0-9]++(?:\.[0-9]++){3}")
_CARD = re.compile(r"[0-9](?:[\x20-]?[0-9])++")
_PHONE = re.compile(r"\+[0-9][\x20().0-9-]+[0-9]")
_SEED = re.compile(r"\b(?:password|passwd|pwd|secret|api[_-]?key|access[_-]?key|auth[_-]?token|token)\s{0,3}[=:]\s{0,3}[\"']?([^\s\"',;]{6,})", re.I)
_KEY = re.compile(r"\b(?:AKIA|ASIA)[A-Z0-9]{16}\b")
_TOKEN = re.compile(r"[^\s\"'<>(){}\[\],;]+")
_DIGIT = re.compile(r"[0-9@]")


def _luhn(digits: str) -> bool:
    total = 0
    for i, c in enumerate(reversed(digits)):
        d = ord(c) - 48
        if i % 2:
            d = d * 2 - 9 * (d > 4)
        total += d
    return total % 10 == 0


def base_spans(text: str) -> list[tuple[int, int, str]]:
    """(start, end, kind) of the four base kinds in code points, by start, then kind as listed."""
    found, last, at = [], 0, text.find("@")
    while at >= 0:
        start = last + len(text[last:at].rstrip(_LOCAL))
        m = _DOMAIN.match(text, at + 1) if start < at else None
        if m:
            found.append((start, m.end(), "email"))
            last = m.end()
        elif start == at:
            last = at + 1
        else:
            last = max(last, at + 1)
        at = text.find("@", max(at + 1, last))
    for m in _IP.finditer(text):
        if all(len(p.lstrip("0")) <= 3 and int(p.lstrip("0") or 0) <= 255 for p in m[0].split(".")):
            found.append((m.start(), m.end(), "ip"))
    for m in _CARD.finditer(text):
        digits = m[0].replace(" ", "").replace("-", "")
        if 14 <= len(digits) <= 19 and _luhn(digits):
            found.append((m.start(), m.end(), "card"))
    for m in _PHONE.finditer(text):
        if 10 <= sum(c.isdigit() for c in m[0]) <= 15:
            found.append((m.start(), m.end(), "phone"))
    return sorted(found, key=lambda x: (x[0], KINDS.index(x[2])))


class Taken:
    """The characters of a text that spans cover: a look costs the length of the span, whatever the number of spans."""

    def __init__(self, size: int, spans: list[tuple[int, int, str]]):
        self.covered = bytearray(size)
        for s, e, _ in spans:
            self.add(s, e)

    def add(self, start: int, end: int) -> None:
        self.covered[start:end] = b"\1" * (end - start)

    def clear(self, start: int, end: int) -> bool:
        return self.covered.find(1, start, end) < 0


def shape(token: str) -> str:
    """Letters and digits by class, runs by length; hexadecimal tokens as one class."""
    if len(token) >= 8 and re.fullmatch(r"[0-9a-f]*[a-f][0-9a-f]*", token):
        return f"hex{len(token)}"
    kinds = re.sub(r"[A-Z0-9]{5,}(?=[^a-z]|$)", lambda m: "K" * len(m[0]) if any(c.isdigit() for c in m[0]) and any(c.isalpha() for c in m[0]) else m[0], token)
    return re.sub(r"(.)\1*", lambda m: m[1] + (str(len(m[0])) if len(m[0]) > 1 else ""), re.sub(r"[a-z]", "a", re.sub(r"[A-JL-Z]", "A", re.sub(r"[0-9]", "9", kinds))))


def left_words(text: str, start: int) -> str:
    """The label to the left on the line: a word and the sign that ends it (= : #), lower case; empty without one."""
    at = start - (start > 0 and text[start - 1] in "\"'")
    at -= at > 0 and text[at - 1].isspace()
    if at < 1 or text[at - 1] not in "=:#":
        return ""
    sign = text[at - 1]
    at -= 1
    at -= at > 0 and text[at - 1].isspace()
    end = at
    while at > 0 and text[at - 1].isalpha():
        at -= 1
    return f"{text[at:end].lower()} {sign}" if at < end else ""


def mentions(text: str) -> tuple[list, list]:
    """Base spans with their patterns, and seeds and candidates: (start, end, kind or None, instance, left, shape)."""
    if not _DIGIT.search(text) and not re.search(r"[=:]", text):
        return [], []
    base = base_spans(text)
    taken = Taken(len(text), base)
    more = []
    for pattern, group in ((_SEED, 1), (_KEY, 0)):
        for m in pattern.finditer(text):
            s, e = m.span(group)
            e = s + len(text[s:e].rstrip(".,:;!?"))
            if e - s >= 6 and re.search(r"[0-9]", text[s:e]) and taken.clear(s, e):
                more.append((s, e, "secret"))
                taken.add(s, e)
    for m in _PHONE.finditer(text):  # a run that holds more than a phone number: its beginnings
        if sum(c.isdigit() for c in m[0]) > 15:
            for cut in re.finditer(r"[0-9](?= |$)", m[0]):
                s, e = m.start(), m.start() + cut.end()
                if 10 <= sum(c.isdigit() for c in text[s:e]) <= 15 and taken.clear(s, e):
                    more.append((s, e, None))
    for m in _TOKEN.finditer(text) if _DIGIT.search(text) else ():
        token = m[0]
        if len(token) < 6 or not ("@" in token or sum(c in "0123456789" for c in token) >= 3):
            continue
        cut = max(token.rfind("="), token.rfind(":")) + 1
        s, e = m.start() + cut, m.start() + len(token.rstrip(".,:;!?"))
        value = text[s:e]
        if e - s < 6 or not taken.clear(s, e) or not any(c.isdigit() or c == "@" for c in value):
            continue
        # Numbers that fail the base kinds' own conditions aren't unseen identifiers.
        digits = re.sub(r"[-.]", "", value)
        if digits.isdigit() and ("." in value or not (14 <= len(digits) <= 19 and _luhn(digits))):
            continue
        more.append((s, e, None))
    told = lambda s, e, k: (s, e, k, hashlib.blake2b(text[s:e].encode("utf-8", "replace"), digest_size=8).hexdigest(), left_words(text, s), shape(text[s:e]))
    return [told(*x) for x in base], [told(*x) for x in sorted(more, key=lambda x: x[:2])]


_MENTION = "array<struct<start:int,end:int,kind:string,instance:string,left:string,shape:string>>"


def found_mentions(docs: DataFrame) -> DataFrame:
    """(row, doc_id, base, more) of every row; row numbers rows."""

    def run(batches: Iterator[pd.DataFrame]):
        for b in batches:
            both = [mentions(t) for t in b["text"]]
            name = lambda xs: [dict(zip(("start", "end", "kind", "instance", "left", "shape"), x, strict=True)) for x in xs]
            yield pd.DataFrame({"doc_id": b["doc_id"].astype("Int64"), "base": [name(x) for x, _ in both], "more": [name(x) for _, x in both]})

    rows = id_and_text(docs).mapInPandas(run, f"doc_id bigint, base {_MENTION}, more {_MENTION}")
    return materialise(rows.select(F.monotonically_increasing_id().alias("row"), "*"), "mentions")


def learned_patterns(found: DataFrame, rounds: int = 3, confidence: float = 0.6, least_instances: int = 4) -> DataFrame:
    """(pattern, kind, score) of confident patterns after the rounds."""
    each = found.select(F.explode(F.concat("base", "more")).alias("m")).select("m.kind", "m.instance", F.explode(F.array(F.concat(F.lit("left:"), "m.left"), F.concat(F.lit("shape:"), "m.shape"))).alias("pattern"))
    # Copies of a document would repeat an edge: one for each pattern and instance, whatever its count.
    edges = materialise(each.groupBy("pattern", "instance").agg(F.max("kind").alias("kind")).where("pattern <> 'left:'"), "edges")
    size = materialise(edges.groupBy("pattern").agg(F.count("*").alias("n")).where(F.col("n") >= least_instances), "size")
    seeds = edges.where("kind is not null").groupBy("instance", "kind").agg(F.lit(1.0).alias("score"))
    known = seeds
    for _ in range(rounds):
        share = edges.select("pattern", "instance").join(known, "instance").groupBy("pattern", "kind").agg(F.sum("score").alias("sum"))
        patterns = materialise(share.join(size, "pattern").select("pattern", "kind", (F.col("sum") / (F.col("n") + 1.0)).alias("score")), "patterns")
        # Noisy or over the patterns of an instance, only confident ones; seeds stay sure.
        sure = patterns.where(F.col("score") >= confidence / 2)
        grown = edges.select("pattern", "instance").join(sure, "pattern").groupBy("instance", "kind").agg((1 - F.exp(F.sum(F.log(1.0001 - F.col("score"))))).alias("score"))
        known = seeds.unionByName(grown).groupBy("instance", "kind").agg(F.max("score").alias("score"))
    return patterns.where(F.col("score") >= confidence)


def _joined(spans) -> F.Column:
    order = F.array(*map(F.lit, KINDS))
    placed = F.array_sort(F.transform(spans, lambda s: F.struct(s["start"].alias("start"), F.array_position(order, s["kind"]).alias("rank"), s["end"].alias("end"), s["kind"].alias("kind"))))
    return F.concat_ws(",", F.transform(placed, lambda s: F.concat_ws(":", s["kind"], s["start"].cast("string"), s["end"].cast("string"))))


def extract(docs: DataFrame, **options) -> DataFrame:
    """(doc_id, spans array<struct<start, end, kind>>, base array) of every row."""
    found = found_mentions(docs)
    patterns = learned_patterns(found, **options)
    rank = F.array_position(F.array(*map(F.lit, KINDS)), F.col("kind"))
    asked = found.select("row", F.explode("more").alias("m")).where("m.kind is null").select("row", "m.start", "m.end", F.explode(F.array(F.concat(F.lit("left:"), "m.left"), F.concat(F.lit("shape:"), "m.shape"))).alias("pattern"))
    told = asked.join(patterns, "pattern").groupBy("row", "start", "end").agg(F.max_by("kind", F.struct("score", -rank)).alias("kind"))
    new = told.groupBy("row").agg(F.collect_list(F.struct("start", "end", "kind")).alias("new"))
    span = lambda xs: F.transform(xs, lambda m: F.struct(m["start"].alias("start"), m["end"].alias("end"), m["kind"].alias("kind")))
    seeds = F.filter("more", lambda m: m["kind"].isNotNull())
    none = F.array().cast("array<struct<start:int,end:int,kind:string>>")
    return found.join(new, "row", "left").select("doc_id", F.concat(span(F.col("base")), span(seeds), F.coalesce("new", none)).alias("spans"), span(F.col("base")).alias("base"))


def report(docs: DataFrame) -> DataFrame:
    n = lambda kind: F.size(F.filter("base", lambda s: s["kind"] == kind)).cast("bigint").alias(f"n_{kind}")
    return extract(docs).select("doc_id", *[n(k) for k in BASE], F.sha2(_joined(F.col("base")), 256).alias("base_sha256"), _joined(F.col("spans")).alias("spans"))


def redact(docs: DataFrame, mark: str = "[{}]") -> DataFrame:
    """(doc_id, text) with the base spans and seeds of every row replaced by their kind."""

    def run(batches: Iterator[pd.DataFrame]):
        for b in batches:
            out = []
            for t in b["text"]:
                base, more = mentions(t)
                last, parts = 0, []
                for s, e, kind, *_ in sorted([*base, *[x for x in more if x[2]]], key=lambda x: (x[0], -x[1])):
                    if s >= last:
                        parts += [t[last:s], mark.format(kind)]
                        last = e
                out.append("".join([*parts, t[last:]]))
            yield pd.DataFrame({"doc_id": b["doc_id"].astype("Int64"), "text": out})

    return id_and_text(docs).mapInPandas(run, "doc_id bigint, text string")
