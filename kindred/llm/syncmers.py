"""Document fingerprints from closed syncmers over word tokens.

A k-mer of tokens is kept when the smallest of its inner s-mers lies at its first or last place. Whether a k-mer is
kept depends on its own tokens only, so an edit elsewhere in the text can't move the anchors. Everything is a built-in
expression: no Python runs on executors.

Defined cases: null text counts as empty and has the empty fingerprint; a text with tokens but no anchor (shorter than
k tokens, for example) has one anchor made of all its tokens; two empty fingerprints have likeness 1, an empty and
another one 0; repeated rows are compared like any others, rows with equal id in the order of their text's hash; null
ids come before all others; columns besides id and text are ignored.
"""

from __future__ import annotations

from pyspark.sql import Column, DataFrame, Window
from pyspark.sql import functions as F

from .common import id_and_text, let

#: Runs longer than this (base64, scripts written without spaces) are cut into pieces of four characters.
LONG = 24
LOW = 0xFFFFFFFF


def tokens(text: Column) -> Column:
    """Tokens between spaces, line ends and tabs; a long run gives several."""
    pieces = F.split(F.translate(text, "\n\t\r", "   "), " ")
    cut = lambda t: F.when(F.length(t) > LONG, F.regexp_extract_all(t, F.lit("(?s).{1,4}"), F.lit(0))).otherwise(F.array(t))
    whole = let(pieces, lambda p: F.when(F.exists(p, lambda t: F.length(t) > LONG), F.flatten(F.transform(p, cut))).otherwise(p))
    return F.array_remove(whole, "")


def anchors(text: Column, k: int = 6, s: int = 1) -> Column:
    """array<bigint> in text order: the token's place, from 0, in the upper 32 bits and a 32-bit hash in the lower."""
    if not 1 <= s <= k - 2:
        raise ValueError("s must be at least 1 and at most k - 2")
    inner = k - s + 1

    def whole(h: Column) -> Column:
        one = F.aggregate(h, F.lit(0).cast("bigint"), lambda a, x: F.xxhash64(a, x)).bitwiseAND(F.lit(LOW))
        return F.when(F.size(h) > 0, F.array(one)).otherwise(F.array().cast("array<bigint>"))

    def chosen(h: Column, g: Column) -> Column:
        def at(i: Column) -> Column:
            edge = F.least(F.get(g, i), F.get(g, i + (inner - 1)))
            core = F.least(*[F.get(g, i + j) for j in range(1, inner - 1)]) if inner > 3 else F.get(g, i + 1)
            mer = F.xxhash64(*[F.get(h, i + j) for j in range(k)]).bitwiseAND(F.lit(LOW))
            return F.when(edge <= core, F.shiftleft(i.cast("bigint"), 32).bitwiseOR(mer))

        return F.filter(F.transform(F.sequence(F.lit(0), F.size(h) - k), at), lambda x: x.isNotNull())

    def smers(h: Column) -> Column:
        return h if s == 1 else F.transform(F.sequence(F.lit(0), F.size(h) - s), lambda i: F.xxhash64(*[F.get(h, i + j) for j in range(s)]))

    def of(h: Column) -> Column:
        some = chosen(h, h) if s == 1 else let(smers(h), lambda g: chosen(h, g))
        return F.when(F.size(h) < k, whole(h)).otherwise(let(some, lambda a: F.when(F.size(a) > 0, a).otherwise(whole(h))))

    return let(F.transform(tokens(text), lambda t: F.xxhash64(t)), of)


def hashes(found: Column) -> Column:
    """The distinct hashes of anchors, without their places."""
    return F.array_distinct(F.transform(found, lambda a: a.bitwiseAND(F.lit(LOW))))


def fingerprint(found: Column) -> Column:
    """Anchors as text, comma-joined: place * 2^32 + hash."""
    return F.concat_ws(",", found.cast("array<string>"))


def likeness(a: Column, b: Column) -> Column:
    """Twice the shared distinct anchors over all distinct anchors of both; a and b are distinct hash arrays."""
    both = F.size(a) + F.size(b)
    return F.when(both == 0, F.lit(1.0)).otherwise(2.0 * F.size(F.array_intersect(a, b)) / both)


def with_fingerprint(docs: DataFrame, k: int = 6, s: int = 1, key: str = "doc_id", text: str = "text") -> DataFrame:
    """(key, anchors, fingerprint) per row."""
    found = id_and_text(docs, key, text).select(key, anchors(F.col(text), k, s).alias("anchors"))
    return found.select(key, "anchors", fingerprint(F.col("anchors")).alias("fingerprint"))


def positional_matches(left: DataFrame, right: DataFrame, key: str = "doc_id") -> DataFrame:
    """Pairs (left_id, right_id, shift, votes): how many shared anchors agree on each shift of token positions.

    Both inputs come from with_fingerprint(); the join is on anchor hashes alone.
    """
    def side(df: DataFrame, name: str) -> DataFrame:
        each = df.select(F.col(key).alias(f"{name}_id"), F.explode("anchors").alias("anchor"))
        return each.select(f"{name}_id", F.col("anchor").bitwiseAND(F.lit(LOW)).alias("hash"), F.shiftright("anchor", 32).alias(f"{name}_pos"))

    a, b = side(left, "left"), side(right, "right")
    return a.join(b, "hash").groupBy("left_id", "right_id", (F.col("right_pos") - F.col("left_pos")).alias("shift")).agg(F.count("*").alias("votes"))


def _id_buckets(rows: DataFrame, key: str, rows_per_bucket: int, most: int):
    """A column that numbers quantile ranges of the key, in key order."""
    n = rows.count()
    wanted = max(1, min(most, n // rows_per_bucket))
    low = F.coalesce(F.col(key), F.lit(-(2**63)))
    if wanted == 1:
        return F.lit(0)
    shares = [i / wanted for i in range(1, wanted)]
    bounds = sorted(set(rows.agg(F.percentile_approx(key, shares, 10 * wanted)).first()[0]))
    step = max(1, int(len(bounds) ** 0.5))
    coarse, fine = bounds[step - 1 :: step], [bounds[i : i + step] for i in range(0, len(bounds), step)] + [[]]
    count_le = lambda array: F.size(F.filter(array, lambda b: b <= low))
    blocks = F.array(*[F.array(*map(F.lit, x)).cast("array<bigint>") for x in fine])
    return let(count_le(F.array(*map(F.lit, coarse)).cast("array<bigint>")), lambda c: c * step + count_le(F.get(blocks, c)))


def with_next(rows: DataFrame, carried: list[str], key: str = "doc_id", text: str = "text", rows_per_bucket: int = 512, most_buckets: int = 65_536) -> DataFrame:
    """Each row with the carried columns of the row that follows in key order, as next_...; the first follows the last.

    One shuffle by ranges of the key. Each range also gets a copy of the first row of the next range, so that no
    window spans the whole table; the driver holds one id for each range.
    """
    bucket = _id_buckets(rows.select(key), key, rows_per_bucket, most_buckets).cast("int").alias("bucket")
    firsts = rows.select(key, bucket).groupBy("bucket").agg(F.min(key).alias("first"), F.max(F.col(key).isNull()).alias("nulls")).collect()
    firsts = sorted((r["bucket"], None if r["nulls"] else r["first"]) for r in firsts)
    links = [(firsts[i - 1][0], firsts[i][1]) for i in range(len(firsts))]
    places = F.broadcast(rows.sparkSession.createDataFrame(links, "bucket int, first bigint"))
    body = rows.select(bucket, F.lit(False).alias("copy"), *rows.columns)
    copies = rows.join(places, F.col(key).eqNullSafe(F.col("first"))).select("bucket", F.lit(True).alias("copy"), *rows.columns)
    order = Window.partitionBy("bucket").orderBy("copy", F.col(key).asc_nulls_first(), F.xxhash64(text), text)
    after = F.lead(F.struct(*carried)).over(order)
    return body.unionByName(copies).withColumn("after", after).where(~F.col("copy")).select(*rows.columns, *[F.col(f"after.{c}").alias(f"next_{c}") for c in carried])


def edited_likeness(docs: DataFrame, k: int = 6, s: int = 1) -> DataFrame:
    """Fingerprints of every text and of its edited text (second half replaced by the start of the next document)."""
    half = F.floor(F.col("n_chars") / 2).cast("int")
    # Anchors are found behind the shuffle: moving them would cost more disk than finding those of the next text again.
    rows = with_next(id_and_text(docs), ["text"]).withColumn("n_chars", F.length("text").cast("bigint"))
    rows = rows.withColumn("edited", F.concat(F.substring(F.col("text"), F.lit(1), F.col("n_chars").cast("int") - half), F.substring(F.col("next_text"), F.lit(1), half)))
    rows = rows.select("doc_id", "n_chars", F.sha2("edited", 256).alias("edited_sha256"), anchors(F.col("text"), k, s).alias("own"), anchors(F.col("edited"), k, s).alias("after"), anchors(F.col("next_text"), k, s).alias("next_own"))
    sets = rows.select("*", hashes(F.col("own")).alias("a"), hashes(F.col("after")).alias("b"), hashes(F.col("next_own")).alias("c"))
    return sets.select(
        "doc_id", "n_chars", "edited_sha256", fingerprint(F.col("own")).alias("fingerprint"), fingerprint(F.col("after")).alias("edited_fingerprint"),
        likeness(F.col("a"), F.col("b")).alias("near_edited"), likeness(F.col("a"), F.col("c")).alias("near_next"),
    )
