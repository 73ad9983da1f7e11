"""Near-duplicate documents by an LSH forest over min-hash signatures, confirmed on whole shingle sets.

Steps, each a table:
1. One pass over the texts gives each document its set size, a hash of its set (equal sets form a class), a signature of
   TREES * DEPTH minima and a key for each tree. Tree t orders the classes by the signature rotated to begin at its own
   minima; its key is the prefix of the first DEPTH of them.
2. Classes that share a prefix in a tree form a region. A region above `block` members is cut by longer and longer
   prefixes, so each member goes down its tree to the first depth at which its region fits: depth follows the region, and
   only what is equal at the last depth is dealt to blocks, which all hold the region's first member. The rows of a region
   are read in signature order: longest-common-prefix neighbours are compared first, then what they leave apart, and a
   spanning star of each set of members above a loose estimate is kept, never all pairs. What the cuts of a region set
   apart then meets again: each member outside its region's largest group is compared with the whole region.
3. Connected groups of those stars hold all possible links. Sets are compared exactly inside a group, in blocks. For a
   group of several blocks the members are dealt to other blocks in further rounds; those that are then still outside the
   group's largest component are joined with the group by their rarest shingles, which is exact. So a hot
   group costs blocks, not all pairs, whether its members are alike or not.

Only counts reach the driver. A pair at similarity 0.8 is missed by all of 30 trees of depth 5 with chance 7e-6, whether
its regions are cut or not.

Defined cases: null text counts as empty; a text without words has no shingles, is linked with nothing and is kept; a
text with fewer words than a shingle has its whole sequence as one; repeated rows are equal sets; a null id is never the
smallest of a group that holds others, and a group of null ids only keeps one of its rows; of a repeated id only the rows
that stand for a group stay; other columns are ignored.
"""

from __future__ import annotations

from collections.abc import Iterator

import numpy as np
import pandas as pd
import xxhash
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from .common import id_and_text, materialise
from .components import connected_components

TREES, DEPTH = 30, 5
#: Prefix lengths of a tree below its first one; a region goes down to the first at which it fits a block.
DEPTHS = (6, 7, 8, 10, 12, 15, 19, 24)
#: Tables of up to this many keys (8 bytes each) are broadcast, larger ones are joined by a shuffle.
BROADCAST_KEYS = 1_000_000
_RNG = np.random.default_rng(20_011)
_FACTORS = _RNG.integers(1, 2**63, TREES * DEPTH, dtype=np.uint64) * np.uint64(2) + np.uint64(1)
_SHIFTS = _RNG.integers(0, 2**63, TREES * DEPTH, dtype=np.uint64)
_KEYED = _RNG.integers(1, 2**63, DEPTH, dtype=np.uint64) * np.uint64(2) + np.uint64(1)


def _mix(x: np.ndarray) -> np.ndarray:
    x = (x ^ (x >> np.uint64(30))) * np.uint64(0xBF58476D1CE4E5B9)
    x = (x ^ (x >> np.uint64(27))) * np.uint64(0x94D049BB133111EB)
    return x ^ (x >> np.uint64(31))


def shingle_set(text: str, words: int) -> np.ndarray:
    """Sorted distinct 64-bit hashes of all shingles of the whole text, A-Z lowered, words split at ASCII white space."""
    found = (text or "").encode("utf-8", "surrogatepass").lower().split()
    if not found:
        return np.empty(0, np.uint64)
    ids = np.fromiter(map(xxhash.xxh3_64_intdigest, found), np.uint64, len(found))
    width = min(words, len(ids))
    total = np.full(len(ids) - width + 1, width, np.uint64)
    for j in range(width):
        total = _mix(total * np.uint64(0x9E3779B97F4A7C15) + ids[j : len(ids) - width + 1 + j])
    return np.unique(total)


def signature(shingles: np.ndarray) -> np.ndarray:
    """The upper 32 bits of the minimum under each of the hash functions."""
    low = np.full(len(_FACTORS), np.iinfo(np.uint64).max, np.uint64)
    for i in range(0, len(shingles), 4096):
        low = np.minimum(low, (shingles[i : i + 4096, None] * _FACTORS + _SHIFTS).min(0))
    return low >> np.uint64(32)


def tree_keys(minima: np.ndarray) -> np.ndarray:
    return _mix((minima.reshape(TREES, DEPTH) * _KEYED).sum(1) + np.arange(TREES, dtype=np.uint64)).view(np.int64)


def signed(docs: DataFrame, words: int) -> DataFrame:
    """(doc_id, body, n_shingles, cls, keys, sig): body is a 64-bit hash of the text, cls of the set, null for an empty one; sig has a byte of each minimum."""

    def run(batches: Iterator[pd.DataFrame]):
        for b in batches:
            rows = []
            for doc_id, text, body in zip(b["doc_id"], b["text"], b["body"], strict=True):
                s = shingle_set(text, words)
                if len(s):
                    minima = signature(s)
                    cls = xxhash.xxh3_64_intdigest(s.tobytes()) - 2**63
                    rows.append((doc_id, body, len(s), cls, tree_keys(minima), (minima & np.uint64(0xFF)).astype(np.uint8).tobytes()))
                else:
                    rows.append((doc_id, body, 0, None, None, None))
            out = pd.DataFrame(rows, columns=["doc_id", "body", "n_shingles", "cls", "keys", "sig"])
            out["doc_id"], out["cls"] = out["doc_id"].astype("Int64"), pd.array([r[3] for r in rows], "Int64")
            yield out

    return id_and_text(docs).withColumn("body", F.xxhash64("text")).mapInPandas(run, "doc_id bigint, body bigint, n_shingles bigint, cls bigint, keys array<bigint>, sig binary")


def runs_of(batches: Iterator[pd.DataFrame], keys: list[str]) -> Iterator[pd.DataFrame]:
    """Consecutive rows with equal keys, from batches of a partition sorted by them; a run may cross batches."""
    held: list[pd.DataFrame] = []
    for b in batches:
        if not len(b):
            continue
        values = b[keys].to_numpy()
        cuts = np.flatnonzero((values[1:] != values[:-1]).any(1)) + 1
        edges = [0, *cuts.tolist(), len(b)]
        for i in range(len(edges) - 1):
            part = b.iloc[edges[i] : edges[i + 1]]
            if i == 0 and held and tuple(held[-1][keys].iloc[-1]) != tuple(values[0]):
                yield pd.concat(held) if len(held) > 1 else held[0]
                held = []
            held.append(part)
            if i < len(edges) - 2:
                yield pd.concat(held) if len(held) > 1 else held[0]
                held = []
    if held:
        yield pd.concat(held) if len(held) > 1 else held[0]


def _forest(linked, n: int) -> np.ndarray:
    """Component numbers of n nodes; linked(i, others) tells which of the others node i is linked with."""
    label, left = np.full(n, -1), np.arange(n)
    while len(left):
        root, queue, left = left[0], [left[0]], left[1:]
        label[root] = root
        while queue and len(left):
            hit = linked(queue.pop(), left)
            queue.extend(left[hit])
            label[left[hit]] = root
            left = left[~hit]
    return label


def _small(keys: DataFrame, most: int = BROADCAST_KEYS) -> DataFrame:
    return F.broadcast(keys) if keys.count() <= most else keys


def regions(signs: DataFrame, block: int) -> tuple[DataFrame, DataFrame | None, DataFrame]:
    """(region, cls, sig): the region of each class in each tree that has others at its prefix; sig is rotated.

    With them the whole regions above `block` members, (key, cls), or None, and (cls, sig) of all members.
    """
    places = signs.where("cls is not null").select("cls", F.posexplode("keys").alias("tree", "key"))
    shared = materialise(places.groupBy("key").agg(F.min("cls").alias("lo"), F.max("cls").alias("hi")).where("lo < hi").select("key"), "shared")
    members = materialise(places.join(_small(shared), "key").select("key", "tree", "cls").distinct(), "members")
    own = members.select("cls").distinct()
    sigs = materialise(signs.select("cls", "sig").join(own, "cls", "left_semi").dropDuplicates(["cls"]), "sigs")
    sizes = materialise(members.groupBy("key").agg(F.count("*").alias("n")), "sizes")
    start = F.col("tree") * DEPTH
    rotated = F.concat(F.expr(f"substring(sig, tree * {DEPTH} + 1)"), F.substring("sig", F.lit(1), start)).alias("sig")
    large = sizes.where(F.col("n") > block)
    if not large.limit(1).count():
        return members.join(sigs, "cls").select(F.col("key").alias("region"), "cls", rotated), None, sigs
    hot = members.join(_small(large), "key").select("key", "tree", "cls")
    calm = members.join(_small(large.select("key")), "key", "left_anti").select(F.col("key").alias("region"), "tree", "cls")
    prefix = [F.xxhash64("key", F.lit(d), F.substring("sig", DEPTH + 1, d - DEPTH)) for d in DEPTHS]
    ways = hot.join(sigs, "cls").select("key", "tree", "cls", rotated).select("key", "tree", "cls", F.posexplode(F.array(*prefix)).alias("level", "region"))
    counts = ways.groupBy("region").agg(F.count("*").alias("n"), F.min("cls").alias("first"))
    at = ways.join(counts, "region")
    fits = F.min(F.when(F.col("n") <= block, F.struct("level", "region")))
    chosen = at.groupBy("key", "tree", "cls").agg(fits.alias("fits"), F.max(F.struct("level", "region", "n", "first")).alias("last"))
    salted = F.xxhash64("last.region", F.pmod(F.xxhash64("cls"), F.ceil(F.col("last.n") / block)))
    deep = materialise(chosen.select("tree", "cls", F.coalesce("fits.region", salted).alias("region"), F.when(F.col("fits").isNull(), F.col("last.first")).alias("first")), "deep")
    firsts = deep.where("first is not null").select("region", "tree", F.col("first").alias("cls")).distinct()
    placed = calm.unionByName(deep.select("region", "tree", "cls")).unionByName(firsts).distinct()
    return placed.join(sigs, "cls").select("region", "cls", rotated), hot.select("key", "cls"), sigs


def across_cuts(hot: DataFrame, sigs: DataFrame, stars: DataFrame, least: int, block: int) -> DataFrame:
    """(a, b): labels of groups of stars that a link of two members of one whole region joins; hot is (key, cls).

    Every member outside its region's largest group meets all members of the region, in blocks of signatures.
    """
    labels = connected_components(stars)
    own = hot.join(labels.withColumnRenamed("node", "cls"), "cls", "left").select("key", "cls", F.coalesce("label", "cls").alias("label"))
    told = materialise(own, "told")
    groups = told.groupBy("key", "label").agg(F.count("*").alias("n"))
    split = groups.groupBy("key").agg(F.max_by("label", F.struct("n", "label")).alias("main"), F.sum("n").alias("n"), F.max("n").alias("most")).where("n > most")
    parts = lambda n: F.ceil(n / block).cast("int")
    cells = materialise(split.select("key", "main", parts(F.col("n")).alias("across"), parts(F.col("n") - F.col("most")).alias("down")), "cells")
    if not cells.limit(1).count():
        return stars.limit(0)
    rows = told.join(_small(cells, BROADCAST_KEYS // 4), "key").join(sigs, "cls")
    every = lambda n: F.explode(F.sequence(F.lit(0), F.col(n) - 1))
    at = lambda n: F.pmod(F.xxhash64("cls"), F.col(n)).cast("int")
    held = rows.select("key", at("across").alias("x"), every("down").alias("y"), F.lit(False).alias("asks"), "label", "sig")
    asked = rows.where("label <> main").select("key", every("across").alias("x"), at("down").alias("y"), F.lit(True).alias("asks"), "label", "sig")
    cell = ["key", "x", "y"]

    def run(batches: Iterator[pd.DataFrame]):
        for group in runs_of(batches, cell):
            asks, label = group["asks"].to_numpy(bool), group["label"].to_numpy()
            sig = np.frombuffer(b"".join(group["sig"]), np.uint8).reshape(len(group), -1)
            mine, found = np.flatnonzero(asks), []
            places = np.ascontiguousarray(sig[~asks].T)
            for i in range(0, len(mine), 256):
                same = np.zeros((len(mine[i : i + 256]), places.shape[1]), np.uint8)
                for p, row in enumerate(places):
                    same += (sig[mine[i : i + 256], p, None] == row).view(np.uint8)
                a, b = np.nonzero(same >= least)
                pairs = np.stack([label[mine[i : i + 256]][a], label[~asks][b]], 1)
                found.append(np.unique(pairs[pairs[:, 0] != pairs[:, 1]], axis=0))
            if found:
                yield pd.DataFrame(np.unique(np.concatenate(found), axis=0), columns=["a", "b"])

    dealt = held.unionByName(asked).repartition(*cell).sortWithinPartitions(*cell)
    return materialise(dealt.mapInPandas(run, "a bigint, b bigint").distinct(), "across")


def region_labels(sig: np.ndarray, least: int) -> np.ndarray:
    """Component numbers of a region's rows in signature order: a link is at least `least` equal minima."""
    if ((sig[1:] == sig[:-1]).sum(1) >= least).all():  # every longest-prefix neighbour is a link
        return np.zeros(len(sig), np.int64)
    return _forest(lambda i, others: (sig[others] == sig[i]).sum(1) >= least, len(sig))


def candidate_edges(signs: DataFrame, threshold: int, block: int) -> DataFrame:
    """(a, b) pairs of classes whose connected groups hold all links: about one pair for each class and few for each root."""
    share = threshold / 100
    least = int((share - 5 * (share * (1 - share) / (TREES * DEPTH)) ** 0.5) * TREES * DEPTH)
    placed, hot, sigs = regions(signs, block)
    rows = placed.repartition("region").sortWithinPartitions("region", "sig", "cls")

    def run(batches: Iterator[pd.DataFrame]):
        held, n_held = [], 0
        for group in runs_of(batches, ["region"]):
            n = len(group)
            if n < 2:
                continue
            label = region_labels(np.frombuffer(b"".join(group["sig"]), np.uint8).reshape(n, -1), least)
            cls = group["cls"].to_numpy()
            order = np.lexsort((cls, label))
            begins = np.flatnonzero(np.r_[True, np.diff(label[order]) != 0])
            sizes = np.diff(np.r_[begins, n])
            roots = np.repeat(cls[order][begins], sizes)
            many = np.repeat(sizes > 1, sizes)
            held.append((cls[order][many], roots[many]))
            n_held += n
            if n_held > 20_000:
                yield pd.DataFrame({"cls": np.concatenate([x for x, _ in held]), "root": np.concatenate([x for _, x in held])})
                held, n_held = [], 0
        if held:
            yield pd.DataFrame({"cls": np.concatenate([x for x, _ in held]), "root": np.concatenate([x for _, x in held])})

    found = rows.mapInPandas(run, "cls bigint, root bigint").groupBy("cls").agg(F.min("root").alias("low"), F.collect_set("root").alias("roots"))
    # A class and all its roots are one group: each points at the smallest root.
    stars = materialise(found.select(F.explode(F.array_union(F.array("cls"), "roots")).alias("a"), F.col("low").alias("b")), "stars")
    edges = stars.where("a <> b")
    return edges if hot is None else edges.unionByName(across_cuts(hot, sigs, edges, least, 4 * block))


def links(sets: list[np.ndarray], threshold: int) -> np.ndarray:
    """Which pairs reach the threshold, exactly: 100 * intersection >= threshold * union."""
    n, size = len(sets), np.array([len(s) for s in sets])
    if n <= 6:
        shared = np.diag(size)
        for i in range(n):
            for j in range(i):
                shared[i, j] = shared[j, i] = len(np.intersect1d(sets[i], sets[j], assume_unique=True))
    else:
        _, place = np.unique(np.concatenate(sets), return_inverse=True)
        owner, shared = np.repeat(np.arange(n), size), np.zeros((n, n))
        order = np.argsort(place, kind="stable")
        place, owner = place[order], owner[order]
        for low in range(0, int(place[-1]) + 1, 4096):
            i, j = np.searchsorted(place, (low, low + 4096))
            dense = np.zeros((n, 4096), np.float32)
            dense[owner[i:j], place[i:j] - low] = 1
            shared += dense @ dense.T
        shared = np.rint(shared).astype(np.int64)
    return 100 * shared >= threshold * (size[:, None] + size[None, :] - shared)


def _read_sets(docs: DataFrame, wanted: DataFrame, words: int, broadcast_rows: int = 400_000) -> DataFrame:
    """wanted (doc_id, body, cls, ...) with the shingle sets of those documents; each class has one document there."""
    side = F.broadcast(wanted) if wanted.count() <= broadcast_rows else wanted  # 48 bytes a row
    more = [c for c in wanted.columns if c not in ("doc_id", "body", "cls")]
    side = side.withColumnsRenamed({"doc_id": "id", "body": "its_body"})
    rows = id_and_text(docs).join(side, F.col("doc_id").eqNullSafe(F.col("id")) & (F.xxhash64("text") == F.col("its_body"))).select("text", "cls", *more)

    def run(batches: Iterator[pd.DataFrame]):
        for b in batches:
            found = [shingle_set(t, words) for t in b["text"]]
            own = [xxhash.xxh3_64_intdigest(s.tobytes()) - 2**63 == c for s, c in zip(found, b["cls"], strict=True)]
            b["shingles"] = [s.tobytes() for s in found]
            yield b[own].drop(columns=["text"])

    kinds = ", ".join(f"{c} {dict(wanted.dtypes)[c]}" for c in ["cls", *more])
    return rows.mapInPandas(run, f"{kinds}, shingles binary")


def _compared(rows: DataFrame, keys: list[str], threshold: int) -> DataFrame:
    """(keys..., cls, label, degree) per row: label is the smallest class of its component within the equal keys."""

    def run(batches: Iterator[pd.DataFrame]):
        for group in runs_of(batches, keys):
            group = group.drop_duplicates("cls")
            near = links([np.frombuffer(s, np.uint64) for s in group["shingles"]], threshold)
            label = _forest(lambda i, others, near=near: near[i, others], len(group))
            out = group[[*keys, "cls"]].copy()
            out["label"], out["degree"] = group["cls"].to_numpy()[label], near.sum(1)
            yield out

    kinds = ", ".join(f"{k} {dict(rows.dtypes)[k]}" for k in keys)
    dealt = rows.repartition(*keys).sortWithinPartitions(*keys, "cls")
    return dealt.mapInPandas(run, f"{kinds}, cls bigint, label bigint, degree bigint")


def _hot_links(sets: DataFrame, found: DataFrame, threshold: int, block: int, rounds: int = 8) -> DataFrame:
    """Edges that join the blocks of large groups, in addition to those of found.

    The members are dealt anew, to other blocks of the same size, as long as that brings at least a fifth of those outside
    their group's largest component into it. A member with many links is soon in; those left have few, and are joined
    exactly by their rarest shingles.
    """
    edge = lambda df: df.select(F.col("cls").alias("a"), F.col("label").alias("b"))
    dealt = found.groupBy("grp").agg(F.ceil(F.count("*") / (block * 3 // 4)).alias("dealt"))
    rows = materialise(sets.select("cls", "grp", "shingles").join(dealt, "grp"), "members")
    edges, before = edge(found), None
    for i in range(rounds):
        joined = connected_components(edges).select(F.col("node").alias("cls"), "label")
        mine = materialise(found.select("grp", "cls").join(joined, "cls"), "mine")
        main = mine.groupBy("grp", "label").agg(F.count("*").alias("n")).groupBy("grp").agg(F.max_by("label", F.struct("n", "label")).alias("main"))
        told = materialise(mine.join(main, "grp").select("grp", "cls", "label", (F.col("label") != F.col("main")).alias("outside")), "told")
        left = told.where("outside").count()
        edges = edge(told)
        if not left:
            return edges
        if before is not None and left > 0.8 * before:
            break
        before = left
        part = F.pmod(F.xxhash64("cls", F.lit(i)), F.col("dealt")).cast("bigint").alias("part")
        edges = materialise(edges.unionByName(edge(_compared(rows.select("cls", "grp", "shingles", part), ["grp", "part"], threshold))), "dealt")
    return edges.unionByName(rare_links(rows.select("cls", "shingles").join(told, "cls"), threshold))


def rare_links(sets: DataFrame, threshold: int) -> DataFrame:
    """(a, b): the labels of all members that are linked where one of them is outside; rows (cls, shingles, grp, label, outside).

    Two sets at the threshold share one of their rarest shingles: of the larger set among the first n - ceil(t * n) + 1 in
    order of frequency, of the smaller one among the first n - ceil(2 * t / (1 + t) * n) + 1.
    """
    asked = sets.join(sets.where("outside").select("grp").distinct(), "grp", "left_semi")

    def each(batches: Iterator[pd.DataFrame]):
        for b in batches:
            for grp, cls, shingles in zip(b["grp"], b["cls"], b["shingles"], strict=True):
                yield pd.DataFrame({"grp": grp, "cls": cls, "token": np.frombuffer(shingles, np.int64)})

    tokens = materialise(asked.select("grp", "cls", "shingles").mapInPandas(each, "grp bigint, cls bigint, token bigint"), "tokens")
    common = tokens.groupBy("grp", "token").agg(F.count("*").alias("df")).where("df > 1")
    size = F.octet_length("shingles").cast("bigint") / 8
    about = asked.select("grp", "cls", "label", "outside", size.cast("bigint").alias("n"))
    # Shingles of one member only stand first in its order, and link nothing.
    order = tokens.join(common, ["grp", "token"]).groupBy("grp", "cls").agg(F.sort_array(F.collect_list(F.struct("df", "token"))).alias("order"))
    probe = F.col("n") - F.ceil(F.col("n") * threshold / 100) + 1
    index = F.col("n") - F.ceil(F.col("n") * (2 * threshold) / (100 + threshold)) + 1
    rows = about.join(order, ["grp", "cls"]).withColumn("alone", F.col("n") - F.size("order"))
    posted = rows.select("grp", "cls", "label", "outside", "n", index.alias("index"), F.posexplode(F.slice("order", F.lit(1), F.greatest(F.lit(0), probe - F.col("alone")).cast("int"))).alias("pos", "t"), "alone")
    posted = materialise(posted.select("grp", F.col("t.token").alias("token"), "cls", "label", "outside", "n", (F.col("n") - F.col("pos") - F.col("alone")).alias("rest"), (F.col("pos") + F.col("alone") < F.col("index")).alias("indexed")), "posted")
    few = posted.where("indexed").select("grp", "token", *[F.col(c).alias(f"{c}_b") for c in ("cls", "label", "outside", "n", "rest")])
    met = posted.join(few, ["grp", "token"]).where("(outside or outside_b) and label <> label_b and (n_b < n or n_b = n and cls_b < cls)").where(F.col("n_b") * 100 >= F.col("n") * threshold)
    # From the first shared shingle on, both must have enough left for the overlap that the threshold asks for.
    met = met.where(F.least("rest", "rest_b") * (100 + threshold) >= (F.col("n") + F.col("n_b")) * threshold)
    pairs = materialise(met.select(F.col("cls").alias("a"), F.col("cls_b").alias("b"), F.col("label").alias("label_a"), "label_b").distinct(), "pairs")
    side = lambda name: sets.select(F.col("cls").alias(name), F.col("shingles").alias(f"set_{name}"))
    both = pairs.join(side("a"), "a").join(side("b"), "b").select("label_a", "label_b", "set_a", "set_b")

    def exact(batches: Iterator[pd.DataFrame]):
        for b in batches:
            x, y = ([np.frombuffer(s, np.uint64) for s in b[c]] for c in ("set_a", "set_b"))
            shared = [len(np.intersect1d(i, j, assume_unique=True)) for i, j in zip(x, y, strict=True)]
            hit = [100 * k >= threshold * (len(i) + len(j) - k) for i, j, k in zip(x, y, shared, strict=True)]
            yield b.loc[np.array(hit, bool), ["label_a", "label_b"]].drop_duplicates()

    return materialise(both.mapInPandas(exact, "label_a bigint, label_b bigint").distinct().toDF("a", "b"), "late")


def grouped(docs: DataFrame, words: int = 5, threshold: int = 80, block: int = 512) -> DataFrame:
    """(doc_id, body, n_shingles, grp, component_id) per row: grp names the component, null for a text without words."""
    signs = materialise(signed(docs, words), "signs")
    classes = materialise(signs.where("cls is not null").groupBy("cls").agg(F.min("doc_id").alias("first"), F.min_by("body", F.struct(F.col("doc_id").isNull(), "doc_id", "body")).alias("body")), "classes")
    groups = connected_components(candidate_edges(signs, threshold, block))
    sizes = groups.groupBy("label").agg(F.count("*").alias("n"))
    part = F.when(F.col("n") > block, F.pmod(F.xxhash64("node"), F.ceil(F.col("n") / (block * 3 // 4)))).otherwise(F.lit(0)).cast("bigint")
    placed = groups.join(sizes, "label").select(F.col("label").alias("grp"), part.alias("part"), (F.col("n") > block).alias("hot"), F.col("node").alias("cls"))
    wanted = materialise(placed.join(classes, "cls").select(F.col("first").alias("doc_id"), "body", "cls", "grp", "part", "hot"), "wanted")
    sets = _read_sets(docs, wanted, words)
    # A small group needs one comparison; sets of large ones are read again, so they are written.
    cool = materialise(_compared(sets.where("not hot"), ["grp", "part"], threshold).select("cls", "label"), "cool")
    if wanted.where("hot").limit(1).count():
        kept = materialise(_read_sets(docs, wanted.where("hot"), words).dropDuplicates(["cls"]), "sets")
        found = materialise(_compared(kept, ["grp", "part"], threshold), "found")
        hot = connected_components(_hot_links(kept, found, threshold, block)).select(F.col("node").alias("cls"), "label")
        cool = cool.unionByName(hot)
    linked = classes.join(cool, "cls").select("cls", "first", "label")
    lowest = linked.groupBy("label").agg(F.min("first").alias("component_id"))
    moved = linked.join(lowest, "label").select("cls", "label", "component_id")
    named = classes.join(moved, "cls", "left").select("cls", F.coalesce("label", "cls").alias("grp"), F.coalesce("component_id", "first").alias("component_id"))
    return signs.select("doc_id", "body", "n_shingles", "cls").join(named, "cls", "left").select("doc_id", "body", "n_shingles", "grp", F.when(F.col("cls").isNull(), F.col("doc_id")).otherwise(F.col("component_id")).alias("component_id"))


def components(docs: DataFrame, words: int = 5, threshold: int = 80, block: int = 512) -> DataFrame:
    """(doc_id, n_shingles, component_id) per row; threshold is a whole percentage of the union."""
    return grouped(docs, words, threshold, block).select("doc_id", "n_shingles", "component_id")


def near_duplicates(docs: DataFrame, words: int = 2, threshold: int = 80) -> DataFrame:
    found = components(docs, words, threshold)
    return found.select("doc_id", "n_shingles", "component_id", F.expr("component_id <=> doc_id").alias("kept"))


def drop_near_duplicates(docs: DataFrame, words: int = 5, threshold: int = 80) -> DataFrame:
    """docs with one row, that of the smallest id, of each group; all columns kept. Rows are told apart by id and text."""
    rows = materialise(grouped(docs, words, threshold).select("doc_id", "body", "grp"), "grouped")
    least = F.min(F.struct(F.col("doc_id").isNull().alias("last"), "doc_id", "body")).alias("least")
    # The groups' own row, counted, and each text without words.
    one = rows.where("grp is not null").groupBy("grp").agg(least).select("grp", "least.doc_id", "least.body")
    times = rows.where("grp is not null").groupBy("grp", "doc_id", "body").agg(F.count("*").alias("times")).withColumnsRenamed({"grp": "g", "doc_id": "i", "body": "b"})
    one = one.join(times, (F.col("grp") == F.col("g")) & F.col("doc_id").eqNullSafe(F.col("i")) & (F.col("body") == F.col("b"))).select("doc_id", "body", "times")
    kept = materialise(one.unionByName(rows.where("grp is null").select("doc_id", "body", F.lit(1).cast("bigint").alias("times")).distinct()), "kept")

    def of(chosen: DataFrame) -> DataFrame:
        c = chosen.select(F.col("doc_id").alias("kept_id"), F.col("body").alias("kept_body"))
        same = F.xxhash64(F.coalesce(docs["text"], F.lit(""))) == c["kept_body"]
        return docs.join(c, docs["doc_id"].cast("bigint").eqNullSafe(c["kept_id"]) & same, "left_semi").select(*docs.columns)

    if not kept.where("times > 1").limit(1).count():
        return of(kept)
    return of(kept.where("times = 1")).unionByName(of(kept.where("times > 1")).dropDuplicates(["doc_id", "text"]))
