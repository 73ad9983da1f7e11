"""The keyword-hash min-wise index: permutations, buckets, slots, probing, expansion, refinement and upkeep.

All steps are relations: an index is (tbl, slot, rec_id), a query batch is joined with it once for all tables.
"""

from __future__ import annotations

import hashlib
import tempfile
from collections.abc import Iterator

import numpy as np
import pandas as pd
from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

from ..functions.similarity import containment
from ..functions.tokens import keyword_hash, seeded
from ..params import MinwiseParams

#: Query batches up to this many slot reads are broadcast; larger ones are shuffled to the index.
BROADCAST_READS = 200_000
#: Keywords of up to this many queries (8 bytes each) are broadcast for refinement; those of more are shuffled to the
#: candidates. Linear scans send as many at once.
BROADCAST_QUERIES = 20_000


def family(p: MinwiseParams) -> list[tuple[int, int]]:
    """(a, b) of every permutation, group by group; a is never 0, so no permutation is constant."""
    draw = lambda g, i, x: int(hashlib.sha1(f"{p.seed}/{g}/{i}/{x}".encode()).hexdigest()[:15], 16)
    return [(1 + draw(g, i, "a") % (p.prime - 1), draw(g, i, "b") % p.prime) for g in range(p.groups) for i in range(p.width)]


def hashed(records: DataFrame) -> DataFrame:
    """(rec_id, keywords, h): a bigint for each keyword; records that have h already stay as they are."""
    return records if "h" in records.columns else records.select("*", F.transform("keywords", lambda k: keyword_hash(k)).alias("h"))


def modulo(values: np.ndarray, prime: int) -> np.ndarray:
    """values % prime of int64 values from 0 to 2 ** 62, in place for the prime 2 ** 31 - 1: shifts take a part of the time."""
    if prime != 2**31 - 1:
        return values % prime
    for _ in range(2):
        high = values >> 31
        values &= prime
        values += high
    values[values >= prime] -= prime
    return values


def minima(h: np.ndarray, pairs: np.ndarray, p: MinwiseParams) -> np.ndarray:
    """The minimum of each permutation over the hashes of a set, or the hash that attains it."""
    best = np.full(len(pairs), p.prime, np.int64)
    arg = np.zeros(len(pairs), np.int64)
    for i in range(0, len(h), 4096):
        part = np.asarray(h[i : i + 4096], np.int64)
        values = modulo(part[:, None] * pairs[:, 0] + pairs[:, 1], p.prime)
        low = values.min(0)
        if p.element == "keyword":
            arg = np.where(low < best, part[values.argmin(0)], arg)
        best = np.minimum(best, low)
    return best if p.element == "value" else arg


def _literal(p: MinwiseParams) -> Column:
    return F.array(*[F.struct(F.lit(a).cast("bigint").alias("a"), F.lit(b).cast("bigint").alias("b")) for a, b in family(p)])


def signature(records: DataFrame, p: MinwiseParams, engine: str = "arrow", key: str = "rec_id") -> DataFrame:
    """records with sig: groups * width minima, flat, group by group.

    engine: arrow (narrow, NumPy blocks; fastest on whole texts), expr (narrow, in the JVM, for short records) or agg
    (explode and one aggregate, in the JVM, for long ones).
    element='keyword' gives the hash that attains each minimum instead of the minimum.
    """
    rows = hashed(records)
    if engine == "expr":
        pi = lambda q, x: (q["a"] * x + q["b"]) % p.prime
        if p.element == "value":
            one = lambda h, q: F.array_min(F.transform(h, lambda x: pi(q, x)))
        else:
            one = lambda h, q: F.array_min(F.transform(h, lambda x: F.struct(pi(q, x).alias("m"), x.alias("x"))))["x"]
        # h is bound once: inside the lambda Catalyst would put the hashing itself, once for every permutation.
        bound = F.transform(F.array("h"), lambda h: F.transform(_literal(p), lambda q: one(h, q)))
        return rows.select("*", F.get(bound, F.lit(0)).alias("sig"))
    if engine == "agg":
        each = rows.select(key, F.explode("h").alias("x"))
        value = lambda a, b: (F.col("x") * a + b) % p.prime
        least = [F.min(value(a, b)) if p.element == "value" else F.min(F.struct(value(a, b).alias("m"), F.col("x").alias("x")))["x"] for a, b in family(p)]
        return rows.join(each.groupBy(key).agg(F.array(*least).alias("sig")), key)
    if engine == "arrow":
        pairs = np.array(family(p), np.int64)

        def run(batches: Iterator[pd.DataFrame]):
            for b in batches:
                out = [minima(h, pairs, p) for h in b["h"]]
                b["sig"] = out
                yield b

        kinds = ", ".join(f"`{c}` {t}" for c, t in rows.dtypes)
        return rows.mapInPandas(run, f"{kinds}, sig array<bigint>")
    raise ValueError(engine)


def merge(a: Column, b: Column) -> Column:
    """Signature of the union of two sets from their signatures (element='value')."""
    return F.zip_with(a, b, lambda x, y: F.least(x, y))


def fold_bucket(elements: list[Column], p: MinwiseParams) -> Column:
    if p.fold == "exact":
        return F.xxhash64(*elements)
    total = elements[0]
    for e in elements[1:]:
        total = total.bitwiseXOR(e)
    return total % p.slots if p.slots else total


def slots(sig: Column, p: MinwiseParams) -> Column:
    """array<bigint>: the slot of each table."""
    return F.array(*[fold_bucket([F.get(sig, F.lit(g * p.width + i)) for i in range(p.width)], p) for g in range(p.groups)])


def build(records: DataFrame, p: MinwiseParams, engine: str = "arrow") -> DataFrame:
    """(tbl, slot, rec_id): groups rows a record, no shuffle."""
    return signature(hashed(records).select("rec_id", "h"), p, engine).select("rec_id", F.posexplode(slots(F.col("sig"), p)).alias("tbl", "slot")).select("tbl", "slot", "rec_id")


def save(index: DataFrame, path: str) -> None:
    """Hash tables as partitions, sorted by slot so that row groups can be skipped."""
    index.repartitionByRange("tbl", "slot").sortWithinPartitions("tbl", "slot").write.mode("overwrite").partitionBy("tbl").parquet(path)


def prepare(queries: DataFrame, p: MinwiseParams, engine: str = "arrow") -> DataFrame:
    """queries (q_id, keywords) with signatures."""
    return signature(queries, p, engine, key="q_id")


def reads(prepared: DataFrame, p: MinwiseParams, reach: int = 0) -> DataFrame:
    """(q_id, tbl, slot) to look up: the query's own slots, or all within reach, without wrapping round."""
    own = prepared.select("q_id", F.posexplode(slots(F.col("sig"), p)).alias("tbl", "slot"))
    if not reach:
        return own
    near = F.sequence(F.greatest(F.col("slot") - reach, F.lit(0)), F.least(F.col("slot") + reach, F.lit(p.slots - 1)))
    return own.select("q_id", "tbl", F.explode(near).alias("slot"))


def _side(df: DataFrame) -> DataFrame:
    return F.broadcast(df) if df.count() <= BROADCAST_READS else df


def probe(looked: DataFrame, index: DataFrame) -> DataFrame:
    """(q_id, rec_id, votes): records in the slots read, with the number of tables that gave them."""
    hits = index.join(_side(looked), ["tbl", "slot"])
    return hits.groupBy("q_id", "rec_id").agg(F.count_distinct("tbl").alias("votes"))


def probe_theta(prepared: DataFrame, index: DataFrame, p: MinwiseParams, reach: int) -> DataFrame:
    """The range condition as it stands; a reference for the equi-join form."""
    own = reads(prepared, p).withColumnsRenamed({"slot": "own", "tbl": "t"})
    hits = index.join(own, (F.col("tbl") == F.col("t")) & (F.abs(F.col("slot") - F.col("own")) <= reach))
    return hits.groupBy("q_id", "rec_id").agg(F.count_distinct("tbl").alias("votes"))


def drawn_bucket(q_sig: str, r_sig: str, at: Column | int, tbl: Column, copy: Column, p: MinwiseParams, pick: str, seed: int) -> Column:
    """The slot of a new bucket of a table, drawn from the width elements from `at` on of a query and of a record."""
    draw = lambda i: seeded(seed, F.col("q_id"), F.col("rec_id"), tbl, copy, i)
    if pick == "position":
        return fold_bucket([F.when(draw(i) % 2 == 0, F.get(q_sig, at + F.lit(i))).otherwise(F.get(r_sig, at + F.lit(i))) for i in range(p.width)], p)
    pool = [F.struct(draw(i).alias("d"), F.get(q_sig if i < p.width else r_sig, at + F.lit(i % p.width)).alias("e")) for i in range(2 * p.width)]
    # Bound once: each element of the bucket would draw again.
    drawn = F.transform(F.array(F.array_sort(F.array(*pool))), lambda x: fold_bucket([F.get(x, F.lit(i))["e"] for i in range(p.width)], p))
    return F.get(drawn, F.lit(0))


def recombined(prepared: DataFrame, found: DataFrame, signatures: DataFrame, p: MinwiseParams, mode: str, pick: str, seed: int = 7) -> DataFrame:
    """(q_id, tbl, slot): slots of new buckets drawn from those of a query and of a record it found.

    found is (q_id, rec_id) for mode='across' (the i-th bucket from the i-th pair, one a table) and (q_id, rec_id, tbl) for
    'within' (groups new buckets from the pair of the table that gave the hit, all read in that table).
    """
    both = found.join(prepared.select("q_id", F.col("sig").alias("q_sig")), "q_id").join(signatures.select("rec_id", F.col("sig").alias("r_sig")), "rec_id")
    copies = F.sequence(F.lit(0), F.lit(p.groups - 1))
    if mode == "across":
        each = both.select("q_id", "rec_id", "q_sig", "r_sig", F.explode(copies).alias("tbl")).withColumn("copy", F.lit(0))
    else:
        each = both.select("q_id", "rec_id", "q_sig", "r_sig", "tbl", F.explode(copies).alias("copy"))
    bucket = drawn_bucket("q_sig", "r_sig", F.col("tbl") * p.width, F.col("tbl"), F.col("copy"), p, pick, seed)
    return each.select("q_id", "tbl", bucket.alias("slot")).distinct()


def read_lists(prepared: DataFrame, signatures: DataFrame, p: MinwiseParams, mode: str, pick: str, seed: int = 7) -> DataFrame:
    """(q_id, tbl, slots): what expand() of one hop reads, a list of `groups` slots a row.

    tbl is the table of the whole list, or -1 where the i-th slot is of table i. Buckets meet with their own elements, and a
    list is a short row, so no signature is shuffled with a pair and no read is a row of its own.
    """
    part = lambda g: F.slice("sig", g * p.width + 1, p.width)
    with_slots = lambda df: df.select("*", slots(F.col("sig"), p).alias("own"))
    each = lambda df, key, el: with_slots(df).select(key, F.posexplode(F.array(*[F.struct(F.get("own", F.lit(g)).alias("slot"), part(g).alias("el")) for g in range(p.groups)])).alias("tbl", "b")).select(key, "tbl", "b.slot", F.col("b.el").alias(el))
    met = each(signatures, "rec_id", "r_el").join(_side(each(prepared, "q_id", "q_el")), ["tbl", "slot"])
    every = F.sequence(F.lit(0), F.lit(p.groups - 1))
    short = lambda c: F.transform(c, lambda x: x.cast("int"))
    if mode == "within":
        drawn = F.transform(every, lambda c: drawn_bucket("q_el", "r_el", F.lit(0), F.col("tbl"), c, p, pick, seed))
        fresh = met.select("q_id", "tbl", short(drawn).alias("slots"))
    else:
        pairs = met.select("q_id", "rec_id").distinct().join(signatures.select("rec_id", F.col("sig").alias("r_sig")), "rec_id")
        pairs = pairs.join(F.broadcast(prepared.select("q_id", F.col("sig").alias("q_sig"))), "q_id")
        drawn = F.transform(every, lambda t: drawn_bucket("q_sig", "r_sig", t * p.width, t, F.lit(0), p, pick, seed))
        fresh = pairs.select("q_id", F.lit(-1).alias("tbl"), short(drawn).alias("slots"))
    return fresh.unionByName(with_slots(prepared).select("q_id", F.lit(-1).alias("tbl"), short(F.col("own")).alias("slots")))


def _cut(df: DataFrame) -> DataFrame:
    """df without its lineage, in the shared folder; only a session of one machine (master local) may name none."""
    sc = df.sparkSession.sparkContext
    if sc.getCheckpointDir() is None:
        named = df.sparkSession.conf.get("spark.checkpoint.dir", None)
        if not named and not sc.master.startswith("local"):
            raise ValueError("spark.checkpoint.dir has to name a folder that driver and executors share")
        sc.setCheckpointDir(named or f"file://{tempfile.mkdtemp(prefix='kindred-')}")
    return df.checkpoint()


def expand(prepared: DataFrame, index: DataFrame, signatures: DataFrame, p: MinwiseParams, mode: str = "within", pick: str = "pool", hops: int = 1, reach: int = 0) -> DataFrame:
    """(q_id, rec_id, votes) after recombination; with hops > 1 new hits are recombined too."""
    looked = reads(prepared, p, reach)
    own = index.join(_side(looked), ["tbl", "slot"]).select("q_id", "rec_id", "tbl").distinct()
    frontier, found = own, own
    for _ in range(hops):
        base = frontier if mode == "within" else frontier.select("q_id", "rec_id").distinct()
        fresh = index.join(recombined(prepared, base, signatures, p, mode, pick), ["tbl", "slot"]).select("q_id", "rec_id", "tbl").distinct()
        frontier = fresh.join(found.select("q_id", "rec_id").distinct(), ["q_id", "rec_id"], "left_anti")
        found = found.unionByName(fresh).distinct()
        if hops > 1:
            found, frontier = _cut(found), _cut(frontier)
            if frontier.isEmpty():
                break
    return found.groupBy("q_id", "rec_id").agg(F.count_distinct("tbl").alias("votes"))


def refine(cands: DataFrame, queries: DataFrame, records: DataFrame, tau: float, measure=containment) -> DataFrame:
    """Candidates of at least tau, with sim; keyword arrays are fetched for candidates only.

    Keywords are compared by 64-bit hashes. Those of up to BROADCAST_QUERIES queries are broadcast, so that no row with a
    keyword array of a query is shuffled.
    """
    own = F.transform("keywords", lambda k: F.xxhash64(k))
    a = queries.select("q_id", own.alias("q_keywords"))
    b = records.select("rec_id", own.alias("keywords"))
    small = a.count() <= BROADCAST_QUERIES
    both = cands.join(b, "rec_id").join(F.broadcast(a), "q_id") if small else cands.join(a, "q_id").join(b, "rec_id")
    scored = both.withColumn("sim", measure(F.col("q_keywords"), F.col("keywords")))
    return scored.where(F.col("sim") >= tau).select("rec_id", "q_id", *[c for c in cands.columns if c not in ("rec_id", "q_id")], "sim")


def search(queries: DataFrame, records: DataFrame, p: MinwiseParams, reach: int = 0, expand_mode: str | None = None, pick: str = "pool", tau: float | None = None, engine: str = "arrow") -> DataFrame:
    """(q_id, rec_id, votes[, sim]) of similar records for a batch of queries."""
    prepared, signatures = prepare(queries, p, engine), signature(records, p, engine)
    index = signatures.select("rec_id", F.posexplode(slots(F.col("sig"), p)).alias("tbl", "slot")).select("tbl", "slot", "rec_id")
    if expand_mode:
        found = expand(prepared, index, signatures, p, expand_mode, pick, reach=reach)
    else:
        found = probe(reads(prepared, p, reach), index)
    return found if tau is None else refine(found, queries, records, tau)


def self_join(records: DataFrame, p: MinwiseParams, tau: float, least_votes: int = 1, part: int = 512) -> DataFrame:
    """(a, b, votes, sim) of pairs of different keyword sets that share slots and whose Jaccard similarity reaches tau.

    Equal sets are collapsed first, so a group of copies costs one row and no pairs; see classes_of() for membership. Slots
    above `part` members are cut, and keyword sets are sent only to the pairs that may reach tau.
    """
    from . import self_pairs

    found = _cut(self_pairs.candidates(_cut(self_pairs.placed(records, p)), tau, part).where(F.col("votes") >= least_votes))
    return self_pairs.compared(found, records, tau)


def classes_of(records: DataFrame) -> DataFrame:
    """(rec_id, cls): records of equal keyword sets have equal cls."""
    return records.select("rec_id", F.sha1(F.array_join(F.array_sort("keywords"), "|")).alias("cls"))


def append(index: DataFrame, new: DataFrame, p: MinwiseParams, engine: str = "arrow") -> DataFrame:
    """New records add their own rows; no other row changes."""
    return index.unionByName(build(new, p, engine))


def delete(index: DataFrame, ids: DataFrame) -> DataFrame:
    """Without the records of ids (rec_id)."""
    return index.join(ids.select("rec_id").distinct(), "rec_id", "left_anti").select("tbl", "slot", "rec_id")


def upsert(index: DataFrame, changed: DataFrame, p: MinwiseParams) -> DataFrame:
    return append(delete(index, changed.select("rec_id")), changed, p)


def load_stats(index: DataFrame) -> DataFrame:
    """Per table: slots in use, largest slot, rows, share of rows in slot 0."""
    per = index.groupBy("tbl", "slot").agg(F.count("*").alias("n"))
    return per.groupBy("tbl").agg(F.count("*").alias("used"), F.max("n").alias("largest"), F.sum("n").alias("n_rows"), F.round(F.sum(F.when(F.col("slot") == 0, F.col("n")).otherwise(0)) / F.sum("n"), 6).alias("zero_share"))
