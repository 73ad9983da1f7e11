"""Best-fit packing of tokenised documents by a grouping genetic algorithm on islands with elite migration.

Documents are tokenised on the executors, closed with an end id and cut only where they exceed a sequence. Pieces are
dealt to shards of bounded size by a hash, so no task holds more than a shard whatever the corpus. In every shard several
islands evolve bins from different orders: a crossover injects whole well-filled bins of one parent into the other, bins
that hold an injected piece twice are dissolved, and their displaced pieces are placed again best fit. After each epoch
the elite of an island moves to the next one. The aim is fewer bins, then fuller ones, so that free space gathers in few
bins. Every epoch runs: one generation at the lower bound, the total length over the capacity, and above it as many
as place about `work` pieces. search_report() tells how many ran and what they gained.

Defined cases: null text counts as empty and gives one piece, the end id; repeated rows are packed as often as they
stand; a null id is carried as it is; an empty table gives an empty result; other columns are ignored.
"""

from __future__ import annotations

import json
import re
import zlib
from collections.abc import Iterator
from dataclasses import dataclass
from functools import cached_property
from random import Random

import numpy as np
import pandas as pd
import pyarrow as pa
import pyarrow.compute as pc
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from .common import id_and_text, materialise, per_process

CAPACITY, END_ID = 4096, 1
VOCABULARY = "word_bpe_49k.json"
#: The vocabulary writes a byte as one character: printable ones as themselves, the others from 256 on.
_SHOWN = [*range(33, 127), *range(161, 173), *range(174, 256)]
_BYTE_OF = {chr(b): b for b in _SHOWN} | {chr(256 + i): b for i, b in enumerate(sorted(set(range(256)) - set(_SHOWN)))}
_LETTERS, _NUMBERS = "a-zªµºß-öø-ÿ", "0-9²³¹¼½¾"
#: Texts of these characters are split here and their words looked up; others go through the tokenizer whole.
_PLAIN = re.compile(r"[\t\n\r\x20-\x7e\xa1-\xff]*")
_SPLIT = re.compile(rf"'s|'t|'re|'ve|'m|'ll|'d|[{_LETTERS}]+|[{_NUMBERS}]|[^\t\n\r {_LETTERS}{_NUMBERS}]+")
_WORD_END = b"\0"


class Encoder:
    """Ids of many texts as little-endian bytes, equal to the tokenizer's own.

    Plain texts are cut at white space; each distinct word of the batch is split by the vocabulary's own pattern and merged
    by rank, the end of a word being a byte that plain texts don't have. Other texts go through the tokenizer whole.
    """

    def __init__(self, vocabulary: str):
        import tiktoken

        with open(vocabulary, encoding="utf-8") as f:
            made = json.load(f)
        self.vocabulary = vocabulary
        names = {t["content"] for t in made["added_tokens"]}
        self.special = re.compile("|".join(map(re.escape, sorted(names))) or "(?!)")
        ranks = {}
        for token, i in made["model"]["vocab"].items():
            if token not in names:
                word = token.removesuffix("</w>")
                ranks[bytes(_BYTE_OF[c] for c in word) + _WORD_END * (word != token)] = i
        self.ranked = tiktoken.Encoding("words", pat_str=r"[^\x00]*\x00", mergeable_ranks=ranks, special_tokens={})
        self.ends = np.zeros(max(ranks.values()) + 1, np.int64)
        self.ends[[i for t, i in ranks.items() if len(t) > 1 and t.endswith(_WORD_END)]] = 1

    @cached_property
    def own(self):
        from tokenizers import Tokenizer

        return Tokenizer.from_file(self.vocabulary)

    def merged(self, words: list[str]) -> tuple[np.ndarray, np.ndarray]:
        """Ids of words between white space, one after another, and where each word begins and the last ends."""
        parts = [w if w.isalpha() else "\0".join(_SPLIT.findall(w)) for w in words]
        count = np.fromiter([p.count("\0") + 1 if p else 0 for p in parts], np.int64, len(parts))
        ids = np.array(self.ranked.encode_ordinary("\0".join(filter(None, parts)) + "\0") if count.any() else [], "<u4")
        ended = np.r_[0, np.flatnonzero(self.ends[ids]) + 1]
        return ids, ended[np.r_[0, np.cumsum(count)]]

    def encode(self, texts: list[str]) -> list[bytes]:
        out: list[bytes] = [b""] * len(texts)
        plain = []
        for i, t in enumerate(texts):
            if _PLAIN.fullmatch(t) and not self.special.search(t):
                plain.append(i)
            else:
                out[i] = np.array(self.own.encode(t, add_special_tokens=False).ids, "<u4").tobytes()
        split = pc.ascii_split_whitespace(pa.array([texts[i].lower() for i in plain], pa.large_string()))
        coded = split.flatten().dictionary_encode()
        flat, bounds = self.merged(coded.dictionary.to_pylist())
        starts, sizes = bounds[:-1], np.diff(bounds)
        each = coded.indices.to_numpy()
        lengths = sizes[each]
        ends = np.r_[0, np.cumsum(lengths)]
        raw = flat[np.repeat(starts[each] - ends[:-1], lengths) + np.arange(ends[-1])].tobytes()
        cuts = (4 * ends[split.offsets.to_numpy()]).tolist()
        for n, i in enumerate(plain):
            out[i] = raw[cuts[n] : cuts[n + 1]]
        return out


def encoder(vocabulary: str) -> Encoder:
    return per_process(f"encoder {vocabulary}", lambda: Encoder(vocabulary))


def pieces(docs: DataFrame, vocabulary: str | None = None, capacity: int = CAPACITY, end_id: int = END_ID) -> DataFrame:
    """(doc_id, piece, start, length, ids_crc32) of every document; the vocabulary is a path on the executors."""

    def run(batches: Iterator[pd.DataFrame]):
        path = vocabulary
        if path is None:
            from kindred import _tokenizer_assets

            path = _tokenizer_assets.path(VOCABULARY)
        words, end = encoder(path), np.array([end_id], "<u4").tobytes()
        for b in batches:
            rows = []
            for doc_id, ids in zip(b["doc_id"], words.encode(b["text"].tolist()), strict=True):
                ids += end
                for piece, at in enumerate(range(0, len(ids), 4 * capacity)):
                    part = ids[at : at + 4 * capacity]
                    rows.append((doc_id, piece, at // 4, len(part) // 4, zlib.crc32(part)))
            out = pd.DataFrame(rows, columns=["doc_id", "piece", "start", "length", "ids_crc32"])
            out["doc_id"] = out["doc_id"].astype("Int64")
            yield out

    return id_and_text(docs).mapInPandas(run, "doc_id bigint, piece int, start bigint, length bigint, ids_crc32 bigint")


class Bins:
    """Bins with best-fit placement: a bit mask tells which free spaces occur. A group is (free space, items)."""

    def __init__(self, lengths: list[int], capacity: int):
        self.lengths, self.capacity = lengths, capacity
        self.items: list[list[int]] = []
        self.free: list[int] = []
        self.by_free: dict[int, list[int]] = {}
        self.mask = 0

    def add(self, free: int, items: list[int]) -> None:
        self._file(len(self.items), free)
        self.items.append(list(items))
        self.free.append(free)

    def _file(self, b: int, free: int) -> None:
        if group := self.by_free.get(free):
            group.append(b)
        else:
            self.by_free[free] = [b]
            self.mask |= 1 << free

    def place(self, item: int) -> None:
        size = self.lengths[item]
        above = self.mask >> size
        if not above:
            self.add(self.capacity - size, [item])
            return
        free = size + (above & -above).bit_length() - 1
        group = self.by_free[free]
        b = group.pop()
        if not group:
            self.mask ^= 1 << free
        self.items[b].append(item)
        self.free[b] = free - size
        self._file(b, free - size)

    def groups(self) -> list[tuple[int, list[int]]]:
        return list(zip(self.free, self.items, strict=True))


def fitness(groups, capacity: int) -> tuple[int, int]:
    """Fewer bins first, then fuller ones: the sum of squared fills."""
    return (-len(groups), sum((capacity - free) ** 2 for free, _ in groups))


def best_fit(order, lengths: list[int], capacity: int):
    bins = Bins(lengths, capacity)
    for i in order:
        bins.place(i)
    return bins.groups()


def _without(groups, gone: set[int], displaced: list[int], lengths: list[int], capacity: int, injected=()):
    """Bins of the injected groups and of the groups not in `gone`; the displaced pieces are placed best fit, long ones first."""
    bins = Bins(lengths, capacity)
    for free, items in injected:
        bins.add(free, items)
    for n, (free, items) in enumerate(groups):
        if n not in gone:
            bins.add(free, items)
    displaced.sort(key=lambda i: (-lengths[i], i))
    for i in displaced:
        bins.place(i)
    return bins.groups()


def crossover(giver, taker, lengths: list[int], capacity: int, rng: Random, share: float = 0.25):
    """Inject some of the giver's fullest bins whole; bins of the taker that hold one of their pieces are dissolved."""
    full = sorted(giver, key=lambda g: g[0])[: max(1, len(giver) // 2)]
    injected = rng.sample(full, max(1, min(len(full), int(len(giver) * share))))
    taken = {i for _, g in injected for i in g}
    gone, displaced = set(), []
    for n, (_, g) in enumerate(taker):
        if not taken.isdisjoint(g):
            gone.add(n)
            displaced.extend(i for i in g if i not in taken)
    return _without(taker, gone, displaced, lengths, capacity, injected)


def mutate(groups, lengths: list[int], capacity: int, rng: Random):
    """Dissolve the emptiest bins and a few others, and place their pieces again."""
    n = max(1, len(groups) // 50)
    order = sorted(range(len(groups)), key=lambda b: -groups[b][0])
    gone = {*order[:n], *rng.sample(order, n)}
    return _without(groups, gone, [i for b in gone for i in groups[b][1]], lengths, capacity)


def started(lengths: list[int], capacity: int, island: int, rng: Random):
    """An island's first packing: long pieces first on island 0, ever more shuffled orders on the others."""
    noise = 0.15 * island
    key = {i: -size * (1 + noise * rng.uniform(-1, 1)) for i, size in enumerate(lengths)}
    return best_fit(sorted(key, key=key.__getitem__), lengths, capacity)


#: Generations of an island's epoch while it is above the lower bound: about WORK placed pieces, within these bounds.
WORK, LEAST_GENERATIONS, MOST_GENERATIONS = 200_000, 4, 400


@dataclass
class Evolved:
    groups: list
    generations: int = 0
    gains: int = 0


def evolve(lengths: list[int], capacity: int, seeds: list, rng: Random, generations: int, island: int = 0, population: int = 3) -> Evolved:
    """One island's epoch: one generation at least, and up to `generations` while the best is above the lower bound."""
    bound = -(-sum(lengths) // capacity)
    people = [(fitness(g, capacity), g) for g in seeds or [started(lengths, capacity, island, rng)]]
    out = Evolved(max(people, key=lambda p: p[0])[1])
    if len(lengths) < 3 or len(out.groups) < 2:
        return out
    if len(people) < 2:
        other = mutate(people[0][1], lengths, capacity, rng)
        people.append((fitness(other, capacity), other))
    best = max(p[0] for p in people)
    while out.generations < (min(1, generations) if -best[0] <= bound else generations):
        (_, a), (_, b) = rng.sample(people, 2)
        child = mutate(crossover(a, b, lengths, capacity, rng), lengths, capacity, rng)
        people.append((fitness(child, capacity), child))
        out.generations += 1
        if len(people) > population:
            people.remove(min(people, key=lambda p: p[0]))
        now = max(p[0] for p in people)
        out.gains += now > best
        best = now
    out.groups = max(people, key=lambda p: p[0])[1]
    return out


def _numbered(groups, n: int) -> list[int]:
    out = [0] * n
    for b, (_, g) in enumerate(groups):
        for i in g:
            out[i] = b
    return out


def _grouped(numbers: list[int], lengths: list[int], capacity: int):
    items: dict[int, list[int]] = {}
    free: dict[int, int] = {}
    for i, b in enumerate(numbers):
        items.setdefault(b, []).append(i)
        free[b] = free.get(b, capacity) - lengths[i]
    return [(free[b], g) for b, g in items.items()]


def evolved_shards(dealt: DataFrame, capacity: int, islands: int, epochs: int, work: int) -> DataFrame:
    """(shard, island, bins, bound, fuller, generations, gains, numbers) of each island after the last epoch."""
    lists = dealt.groupBy("shard").agg(F.sort_array(F.collect_list(F.col("length").cast("int")), asc=False).alias("lengths"))
    elite = lists.select("shard", "lengths", F.explode(F.sequence(F.lit(0), F.lit(islands - 1))).alias("island"), F.lit(None).cast("array<array<int>>").alias("seeds"))
    shards = dealt.agg(F.max("shard")).first()[0]

    def run(batches: Iterator[pd.DataFrame]):
        for b in batches:
            out = []
            for r in b.itertuples(index=False):
                lengths = [int(x) for x in r.lengths]
                seeds = [] if r.seeds is None else [_grouped([int(x) for x in s], lengths, capacity) for s in r.seeds]
                rng = Random(f"{r.shard}/{r.island}/{len(seeds)}")
                generations = min(MOST_GENERATIONS, max(LEAST_GENERATIONS, work // max(1, len(lengths)))) if work else 0
                found = evolve(lengths, capacity, seeds, rng, generations, int(r.island))
                fewer, fuller = fitness(found.groups, capacity)
                out.append((r.shard, r.island, -fewer, -(-sum(lengths) // capacity), float(fuller), found.generations, found.gains, _numbered(found.groups, len(lengths))))
            yield pd.DataFrame(out, columns=["shard", "island", "bins", "bound", "fuller", "generations", "gains", "numbers"])

    done = None
    for epoch in range(epochs):
        spread = elite.repartition(max(1, min(((shards or 0) + 1) * islands, 4000)), "shard", "island")
        done = materialise(spread.mapInPandas(run, "shard int, island int, bins int, bound int, fuller double, generations int, gains int, numbers array<int>"), "elite")
        if epoch + 1 < epochs:
            arrived = done.select("shard", F.pmod(F.col("island") + 1, F.lit(islands)).alias("island"), "numbers").unionByName(done.select("shard", "island", "numbers"))
            elite = arrived.groupBy("shard", "island").agg(F.collect_list("numbers").alias("seeds")).join(lists, "shard").select("shard", "lengths", "island", "seeds")
    return done


def dealt_pieces(found: DataFrame, shard_rows: int = 40_000) -> DataFrame:
    """found with a shard number; dealt by row, not by content: a group of equal pieces spreads over all shards."""
    shards = max(1, -(-found.count() // shard_rows))
    shard = F.pmod(F.xxhash64("doc_id", "piece", F.monotonically_increasing_id()), F.lit(shards)).cast("int").alias("shard")
    return materialise(found.select("*", shard), "dealt")


def search_report(found: DataFrame, capacity: int = CAPACITY, shard_rows: int = 40_000, islands: int = 3, epochs: int = 2, work: int = WORK) -> DataFrame:
    """(shard, best_fit, bins, bound, generations, gains): bins of plain best fit and of the search, and what its last epoch did."""
    dealt = dealt_pieces(found, shard_rows)
    plain = evolved_shards(dealt, capacity, 1, 1, 0).select("shard", F.col("bins").alias("best_fit"))
    own = evolved_shards(dealt, capacity, islands, epochs, work)
    told = own.groupBy("shard").agg(F.min("bins").alias("bins"), F.max("bound").alias("bound"), F.sum("generations").alias("generations"), F.sum("gains").alias("gains"))
    return plain.join(told, "shard")


def pack_pieces(found: DataFrame, capacity: int = CAPACITY, shard_rows: int = 40_000, islands: int = 3, epochs: int = 2, work: int = WORK) -> DataFrame:
    """The pieces with sequence_id and offset; found should be a table that is cheap to read twice."""
    dealt = dealt_pieces(found, shard_rows)
    done = evolved_shards(dealt, capacity, islands, epochs, work)
    best = done.groupBy("shard").agg(F.max_by("numbers", F.struct(-F.col("bins"), "fuller", "island")).alias("numbers"))

    def place(rows: pd.DataFrame, chosen: pd.DataFrame) -> pd.DataFrame:
        rows = rows.sort_values(["length", "doc_id", "piece", "ids_crc32"], ascending=[False, True, True, True], kind="stable").reset_index(drop=True)
        rows["sequence_id"] = int(rows["shard"].iloc[0]) * 2**32 + np.asarray(chosen["numbers"].iloc[0], dtype=np.int64) if len(chosen) else 0
        rows["offset"] = rows.groupby("sequence_id")["length"].cumsum() - rows["length"]
        return rows.drop(columns="shard")

    kinds = ", ".join(f"{c} {t}" for c, t in found.dtypes)
    return dealt.groupBy("shard").cogroup(best.groupBy("shard")).applyInPandas(place, f"{kinds}, sequence_id bigint, offset bigint")


def pack(docs: DataFrame, vocabulary: str | None = None, capacity: int = CAPACITY) -> DataFrame:
    return pack_pieces(materialise(pieces(docs, vocabulary, capacity), "pieces"), capacity)
