"""Pairs of similar keyword sets that share slots of a min-wise index, without a keyword array at each candidate pair.

A record carries its size and a bitmap of its keywords' hashes to its slots. A bit of one bitmap that the other lacks stands
for a keyword that the other lacks, so two bitmaps bound the common keywords from above: pairs that can't reach the threshold
are left out where they are made, and no other pair is. Large slots are cut into parts, and every two parts meet in a cell
of their own. What is left is compared exactly in one of the cells where it met, to which each set is sent once, however
many pairs it has there. Keywords are told apart there by 64-bit hashes.
"""

from __future__ import annotations

from collections.abc import Iterator

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from ..params import MinwiseParams
from . import minwise
from .blocks import _spread, tokens_of

#: Pairs that a task holds at a time.
PAIRS = 1 << 18


def bitmap(h: np.ndarray) -> bytes:
    """Two to four bits for each hash, 64 at least: their number is a power of two, the low digits of a hash name its bit."""
    bits = max(64, 1 << (2 * len(h) - 1).bit_length())
    out = np.zeros(bits, np.uint8)
    out[h & (bits - 1)] = 1
    return np.packbits(out, bitorder="little").tobytes()


def placed(records: DataFrame, p: MinwiseParams) -> DataFrame:
    """(rec_id, size, slots, bits) of the smallest id of each keyword set."""
    cls = F.sha1(F.array_join(F.array_sort("keywords"), "|")).alias("cls")
    rows = minwise.hashed(records).select("rec_id", cls, F.size("keywords").cast("bigint").alias("size"), "h")
    signed = minwise.signature(rows, p).select("rec_id", "cls", "size", minwise.slots(F.col("sig"), p).alias("slots"), "h")

    def run(batches: Iterator[pa.RecordBatch]):
        for b in batches:
            at, h = b.column("h").offsets.to_numpy(), b.column("h").values.to_numpy(zero_copy_only=False)
            bits = pa.array([bitmap(h[i:j]) for i, j in zip(at[:-1], at[1:], strict=True)], pa.binary())
            yield pa.RecordBatch.from_arrays([*(b.column(c) for c in ("rec_id", "cls", "size", "slots")), bits], ["rec_id", "cls", "size", "slots", "bits"])

    found = signed.mapInArrow(run, "rec_id bigint, cls string, size bigint, slots array<bigint>, bits binary")
    return found.groupBy("cls").agg(F.min(F.struct("rec_id", "size", "slots", "bits")).alias("r")).select("r.*")


def cells(rows: DataFrame, part: int) -> DataFrame:
    """(tbl, slot, lo, hi, second, rec_id, size, bits): a slot up to `part` members is one cell; of a larger one any two parts
    meet in one cell, and second tells its parts apart."""
    at = rows.select("rec_id", "size", "bits", F.posexplode("slots").alias("tbl", "slot"))
    large = at.groupBy("tbl", "slot").agg(F.count("*").alias("n")).where(F.col("n") > part)
    large = large.select("tbl", "slot", F.ceil(F.col("n") / part).cast("int").alias("parts"))
    own = F.coalesce(F.pmod(F.xxhash64("rec_id"), F.col("parts")), F.lit(0)).cast("int")
    other = F.explode(F.sequence(F.lit(0), F.coalesce("parts", F.lit(1)) - 1)).alias("other")
    dealt = at.join(F.broadcast(large), ["tbl", "slot"], "left").withColumn("own", own).select("*", other)
    lo, hi = F.least("own", "other"), F.greatest("own", "other")
    return dealt.select("tbl", "slot", lo.alias("lo"), hi.alias("hi"), (F.col("own") > F.col("other")).alias("second"), "rec_id", "size", "bits")


class Bits:
    """Bitmaps of rows at every number of bits that a pair may need: longer ones are folded."""

    def __init__(self, column: pa.Array):
        raw = [np.frombuffer(x, np.uint64) for x in column.to_pylist()]
        length = np.array([len(x) for x in raw], np.int64)
        self.length, self.at, self.rows = length, {}, {}
        longer, folded = np.zeros(0, np.int64), None
        n = int(length.max(initial=1))
        while n:
            mine = np.flatnonzero(length == n)
            own = np.array([raw[i] for i in mine], np.uint64).reshape(len(mine), n)
            folded = own if folded is None else np.concatenate([folded[:, :n] | folded[:, n:], own])
            longer = np.concatenate([longer, mine])
            place = np.zeros(len(raw), np.int64)
            place[longer] = np.arange(len(longer))
            self.at[n], self.rows[n] = place, folded
            n //= 2

    def shared(self, i: np.ndarray, j: np.ndarray, size: np.ndarray) -> np.ndarray:
        """At most so many keywords are common to rows i and j."""
        out = np.zeros(len(i), np.int64)
        words = np.minimum(self.length[i], self.length[j])
        for n in np.unique(words):
            of = np.flatnonzero(words == n)
            for k in range(0, len(of), step := max(1, (1 << 21) // int(n))):
                some = of[k : k + step]
                a, b = (self.rows[n][self.at[n][x[some]]] for x in (i, j))
                only = lambda x, y: np.bitwise_count(x & ~y).sum(1, dtype=np.int64)
                out[some] = np.minimum(size[i[some]] - only(a, b), size[j[some]] - only(b, a))
        return out


def _met(t: pa.Table, cut: np.ndarray, tau: float) -> Iterator[pa.RecordBatch]:
    """(a, b, home) of the pairs of each cell that may reach tau; cut are the cells' first rows."""
    n = t.num_rows
    home = t.column("home").to_numpy()
    ids, size, second, lo, hi = (t.column(c).to_numpy() for c in ("rec_id", "size", "second", "lo", "hi"))
    run = np.zeros(n, np.int64)
    run[cut[1:]] = 1
    run = np.cumsum(run)
    end = np.r_[cut[1:], n][run]
    ahead = end - np.bincount(run, second)[run].astype(np.int64)  # the first row of the second part
    cross = lo != hi
    low = np.where(cross, np.where(second, end, ahead), np.arange(n) + 1)
    total = np.r_[0, np.cumsum(end - low)]
    if not total[-1]:
        return
    some = np.flatnonzero(np.bincount(run)[run] > 1)
    place = np.zeros(n, np.int64)
    place[some] = np.arange(len(some))
    bits, begin = Bits(t.column("bits").combine_chunks().take(pa.array(some))), 0
    while begin < n:
        until = max(begin + 1, int(np.searchsorted(total, total[begin] + PAIRS, "right")) - 1)
        i, j = _spread(low[begin:until], end[begin:until])
        i += begin
        begin = until
        keep = (np.minimum(size[i], size[j]) >= tau * np.maximum(size[i], size[j]) - 1e-6) & (ids[i] != ids[j])
        i, j = i[keep], j[keep]
        keep = bits.shared(place[i], place[j], size[some]) >= tau / (1 + tau) * (size[i] + size[j]) - 1e-6
        a, b = ids[i[keep]], ids[j[keep]]
        if len(a):
            yield pa.RecordBatch.from_pydict({"a": pa.array(np.minimum(a, b)), "b": pa.array(np.maximum(a, b)), "home": pa.array(home[i[keep]])})


def candidates(rows: DataFrame, tau: float, part: int) -> DataFrame:
    """(a, b, votes, home), a < b, of pairs in common slots that may reach tau, with the number of those slots and a hash of
    one of their cells: the least one, so pairs that share most of their slots mostly have one home."""
    keys = ["tbl", "slot", "lo", "hi"]

    def run(batches: Iterator[pa.RecordBatch]):
        held = None
        for b in batches:
            t = pa.Table.from_batches([b])
            t = t if held is None else pa.concat_tables([held, t])
            values = [t.column(k).to_numpy() for k in keys]
            differ = np.any([v[1:] != v[:-1] for v in values], axis=0) if t.num_rows else np.zeros(0, bool)
            cut = np.r_[0, np.flatnonzero(differ) + 1]
            last = int(cut[-1])  # its cell may go on in the next batch
            if last:
                yield from _met(t.slice(0, last), cut[:-1], tau)
            held = t.slice(last).combine_chunks()
        if held is not None and held.num_rows:
            yield from _met(held, np.zeros(1, np.int64), tau)

    dealt = cells(rows, part).repartition(*keys).sortWithinPartitions(*keys, "second").withColumn("home", F.xxhash64(*keys))
    return dealt.mapInArrow(run, "a bigint, b bigint, home bigint").groupBy("a", "b").agg(F.count("*").alias("votes"), F.min("home").alias("home"))


def compared(found: DataFrame, records: DataFrame, tau: float) -> DataFrame:
    """(a, b, votes, sim) of the pairs of found whose similarity reaches tau."""
    members = found.select("home", F.explode(F.array("a", "b")).alias("rec_id")).distinct()
    own = records.select("rec_id", F.array_sort(tokens_of()).alias("tokens"))
    sets = members.join(own.join(members.select("rec_id").distinct(), "rec_id", "left_semi"), "rec_id")
    none = lambda c, t: F.lit(None).cast(t).alias(c)
    rows = sets.select("home", "rec_id", none("b", "bigint"), none("votes", "bigint"), "tokens").unionByName(found.select("home", F.col("a").alias("rec_id"), "b", "votes", none("tokens", "array<bigint>")))

    def run(batches: Iterator[pa.RecordBatch]):
        home, held = None, {}
        for batch in batches:
            out = []
            each = (batch.column(c).to_pylist() for c in ("home", "rec_id", "b", "votes"))
            tokens, at = batch.column("tokens").values.to_numpy(), batch.column("tokens").offsets.to_numpy()
            for i, (its, a, b, votes) in enumerate(zip(*each, strict=True)):
                if its != home:
                    home, held = its, {}
                if b is None:  # the sets of a home come before its pairs
                    held[a] = tokens[at[i] : at[i + 1]].copy()
                    continue
                shared = len(np.intersect1d(held[a], held[b], assume_unique=True))
                sim = shared / (len(held[a]) + len(held[b]) - shared)
                if sim >= tau:
                    out.append((a, b, votes, sim))
            if out:
                yield pa.RecordBatch.from_pydict({k: list(v) for k, v in zip(("a", "b", "votes", "sim"), zip(*out, strict=True), strict=True)})

    return rows.repartition("home").sortWithinPartitions("home", F.col("b").asc_nulls_first()).mapInArrow(run, "a bigint, b bigint, votes bigint, sim double")
