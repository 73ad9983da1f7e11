"""Benchmark decontamination by template windows, in built-in expressions only.

Tokens are words, numbers and sentence ends. Numbers, names (capitalised words) and units behind a number become typed
placeholders, so a question whose numbers or names were exchanged gives the same template. The first word of an item's
sentence is hashed both as a name and as a plain word: it may be either. Windows of canonical tokens of documents and
benchmark items meet in a hash join; windows with more placeholders than words are hashed by their own lower-case tokens. For documents that share enough windows with an
item the slots are then checked: every value of the item must stand for one value in the document wherever it occurs.

A document is contaminated by an item when the windows that match, and whose slots are consistent, cover at least
`least_cover` of the item's windows.

Defined cases: null texts count as empty; items with fewer tokens than a window have one window of all their tokens; those
under `MIN_ITEM` tokens would meet by chance everywhere, so they match their own tokens only, and only where these are a
whole sentence or text; items without tokens match nothing; windows made of more placeholders than words are left out,
unless the item has no others, and then match the same values only; repeated rows of one id count as one document with all their windows; a null id is
reported as null; empty tables give empty results; other columns are ignored.
"""

from __future__ import annotations

from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

from .common import id_and_text, let, materialise

WINDOW, MIN_ITEM = 8, 5
LEAST_COVER = 0.4
NUMBER, NAME, UNIT = "<num>", "<name>", "<unit>"
STOP, STOP_SPACED = "¶", " ¶ "
#: Units of measure and money that may follow a number.
UNITS = "km m cm mm kg g mg lb lbs oz l ml s sec min h hr hrs mi ft in usd eur gbp dollars euros pounds cents percent hours minutes seconds days weeks months years meters metres miles kilometers kilograms grams liters litres degrees".split()
#: Above this many rows of hashes or ids (8 to 40 bytes each) a table is joined by a shuffle; below it is broadcast.
BROADCAST_WINDOWS = 500_000


def raw_tokens(text: Column) -> Column:
    """Tokens between white space, bare of other signs at their ends; a sentence end is a token of its own."""
    spaced = F.regexp_replace(text, r"[.!?](?=\s|$)", STOP_SPACED)
    return F.array_remove(F.split(F.regexp_replace(spaced, r"[^\p{L}\p{M}\p{N}.,¶]+|[.,](?![0-9])", " "), " "), "")


def canonical(raw: Column, initial: bool = True) -> Column:
    """Placeholders for numbers, names and units, lower case for the rest; as many tokens as raw.

    initial tells whether a capitalised word that begins a sentence is a name too.
    """

    number = lambda t: (t >= "0") & (t < ":")  # noqa: E731  by the first character

    def one(token: Column, i: Column) -> Column:
        before = F.when(i > 0, F.get(raw, i - 1))
        head = F.substring(token, 1, 1)
        name = head != F.lower(head)
        if not initial:
            name = name & (i > 0) & (before != STOP)
        unit = F.lower(token).isin(UNITS) & F.coalesce(number(before), F.lit(False))
        other = F.when(number(token), F.lit(NUMBER)).when(unit, F.lit(UNIT)).when(name, F.lit(NAME)).otherwise(F.lower(token))
        # Most tokens begin with a small letter and are no unit: they need no look at their neighbours.
        return F.when((token >= "a") & (token < "{") & ~token.isin(UNITS), F.lower(token)).otherwise(other)

    return F.transform(raw, one)


def _own(raw: Column, i: Column, window: int) -> Column:
    """The hash of a window's own tokens in lower case, for items and sentences under MIN_ITEM tokens."""
    return F.xxhash64(*[F.xxhash64(F.lower(F.get(raw, i + j))) for j in range(window)])


def _runs(each: Column, width: int, both) -> Column:
    """both() over every run of width neighbours of a bound array, put together from runs of half the width."""
    if width == 1:
        return each
    half = width // 2

    def joined(first: Column, second: Column, shift: int) -> Column:
        n = F.greatest(F.size(second) - shift, F.lit(0))
        return F.zip_with(F.slice(first, 1, n), F.slice(second, shift + 1, n), both)

    doubled = let(_runs(each, half, both), lambda r: joined(r, r, half))
    return joined(doubled, each, 2 * half) if width % 2 else doubled


def window_hashes(tokens: Column, raw: Column, window: int) -> Column:
    """array<bigint> of each window's hash; by its own tokens where placeholders outnumber words."""
    many = window // 2 + 1

    def hashed(each: Column) -> Column:
        return let(each, lambda h: _runs(h, window, lambda a, b: F.xxhash64(a, b)))

    def filled(flags: Column) -> Column:
        return let(flags, lambda f: _runs(f, window, lambda a, b: a + b))

    def close(at: Column) -> Column:
        n = F.greatest(F.size(at) - (many - 1), F.lit(0))
        return F.exists(F.zip_with(F.slice(at, 1, n), F.slice(at, many, n), lambda a, b: b - a), lambda gap: gap < window)

    slot = lambda t: t.startswith("<")  # noqa: E731  tokens have no other sign
    plain = hashed(F.transform(tokens, lambda t: F.xxhash64(t)))
    own = hashed(F.transform(raw, lambda t: F.xxhash64(F.lower(t))))
    count = filled(F.transform(tokens, lambda t: slot(t).cast("int")))
    mixed = F.transform(F.arrays_zip(plain.alias("plain"), own.alias("own"), count.alias("n")), lambda w: F.when(w["n"] < many, w["plain"]).otherwise(w["own"]))
    # Where placeholders never stand close enough together, no window has too many.
    places = F.array_compact(F.transform(tokens, lambda t, i: F.when(slot(t), i)))
    return F.when(let(places, close), mixed).otherwise(plain)


def sentence_hashes(raw: Column, width: int) -> Column:
    """array<struct<doc_pos, hash>> of the runs of width tokens that are a whole sentence or text, by their own tokens."""
    ends = lambda i: (i < 0) | (i >= F.size(raw)) | F.coalesce(F.get(raw, i) == STOP, F.lit(False))
    inner = lambda i: ~F.arrays_overlap(F.slice(raw, i + 1, width), F.array(F.lit(STOP)))
    places = F.when(F.size(raw) < width, F.array().cast("array<int>")).otherwise(F.sequence(F.lit(0), F.size(raw) - width))
    whole = F.filter(places, lambda i: ends(i - 1) & ends(i + width) & inner(i))
    return F.transform(whole, lambda i: F.struct(i.alias("doc_pos"), _own(raw, i, width).alias("hash")))


def _prepared(rows: DataFrame, key: str, text: str) -> DataFrame:
    return id_and_text(rows, key, text).select(F.col(key), let(raw_tokens(F.col(text)), lambda r: F.struct(r.alias("raw"), canonical(r).alias("canon"))).alias("t")).select(key, "t.raw", "t.canon")


def item_windows(benchmark: DataFrame, key: str = "item_id", text: str = "text", window: int = WINDOW) -> DataFrame:
    """(item_id, item_pos, hash, width, n_windows) of every item; short items have one narrower window.

    Items below MIN_ITEM tokens, less the sentence end that closes them, have the hash that sentence_hashes gives.
    """
    every = _prepared(benchmark, key, text)
    rows = every.where(F.size("raw") >= MIN_ITEM).withColumn("plain", canonical(F.col("raw"), False))
    few = every.where(F.size("raw") < MIN_ITEM).select(key, F.array_remove("raw", STOP).alias("raw"))
    tiny, out = None, None
    for n in range(1, MIN_ITEM):
        of = few.where(F.size("raw") == n).select(key, F.lit(0).alias("item_pos"), _own(F.col("raw"), F.lit(0), n).alias("hash"), F.lit(n).alias("width"), F.lit(1).cast("bigint").alias("n_windows"))
        tiny = of if tiny is None else tiny.unionByName(of)
    for n in range(MIN_ITEM, window + 1):
        of = rows.where(F.size("raw") >= window if n == window else F.size("raw") == n)
        both = F.arrays_zip(window_hashes(F.col("canon"), F.col("raw"), n).alias("named"), window_hashes(F.col("plain"), F.col("raw"), n).alias("worded"))
        each = of.select(key, "plain", F.posexplode(both).alias("item_pos", "w"))
        wordy = 2 * F.size(F.filter(F.slice("plain", F.col("item_pos") + 1, n), lambda t: t.startswith("<"))) <= n
        each = each.select(key, "item_pos", F.array("w.named", "w.worded").alias("hashes"), wordy.alias("wordy"), F.lit(n).alias("width"))
        out = each if out is None else out.unionByName(each)
    counts = out.groupBy(key).agg(F.count_if("wordy").alias("n_wordy"), F.count("*").alias("n_all"))
    kept = out.join(counts, key).where("wordy or n_wordy = 0")
    kept = kept.select(key, "item_pos", F.explode(F.array_distinct("hashes")).alias("hash"), "width", F.when(F.col("n_wordy") > 0, F.col("n_wordy")).otherwise(F.col("n_all")).alias("n_windows"))
    return kept.unionByName(tiny)


def matches(docs: DataFrame, benchmark: DataFrame, window: int = WINDOW, least_cover: float = LEAST_COVER) -> DataFrame:
    """(doc_id, item_id, covered, consistent, n_windows) for pairs that reach the cover before slots are checked."""
    items = materialise(item_windows(benchmark, window=window), "items")
    widths = sorted({r["width"] for r in items.select("width").distinct().collect()} | {window})
    small = items.count() <= BROADCAST_WINDOWS
    side = lambda df: F.broadcast(df) if small else df
    rows = _prepared(docs, "doc_id", "text")
    each = rows.select("doc_id", F.lit(window).alias("width"), F.posexplode(window_hashes(F.col("canon"), F.col("raw"), window)).alias("doc_pos", "hash"))

    def of_width(w: int) -> Column:
        if w < MIN_ITEM:
            return F.transform(sentence_hashes(F.col("raw"), w), lambda x: F.struct(F.lit(w).alias("width"), x["doc_pos"].alias("doc_pos"), x["hash"].alias("hash")))
        return F.transform(window_hashes(F.col("canon"), F.col("raw"), w), lambda h, i: F.struct(F.lit(w).alias("width"), i.alias("doc_pos"), h.alias("hash")))

    narrow = [of_width(w) for w in widths if w < window]
    if narrow:  # one more reading for all narrower windows together
        each = each.unionByName(rows.select("doc_id", F.explode(F.concat(*narrow)).alias("w")).select("doc_id", "w.width", "w.doc_pos", "w.hash"))
    met = each.join(side(items), ["hash", "width"]).select("doc_id", "item_id", "item_pos", "doc_pos", "n_windows", "width")
    met = materialise(met, "met")
    pairs = met.groupBy("doc_id", "item_id").agg(F.count_distinct("item_pos").alias("covered"), F.max("n_windows").alias("n_windows"))
    pairs = pairs.where(F.col("covered") >= least_cover * F.col("n_windows"))
    near = pairs.select(F.col("doc_id").alias("d"), F.col("item_id").alias("i"))
    close = materialise(met.join(near, F.col("doc_id").eqNullSafe(F.col("d")) & (F.col("item_id") == F.col("i")), "left_semi"), "close")
    # Raw tokens are read again, for the few documents and items that have a candidate.
    wanted = close.select(F.col("doc_id").alias("id")).distinct()
    bounded = F.broadcast(wanted) if wanted.count() <= BROADCAST_WINDOWS else wanted
    chosen = id_and_text(docs).join(bounded, F.col("doc_id").eqNullSafe(F.col("id")), "left_semi")
    doc_raw = _prepared(chosen, "doc_id", "text").select(F.col("doc_id").alias("id"), F.col("raw").alias("doc_raw"))
    item_raw = _prepared(benchmark, "item_id", "text").select("item_id", F.col("raw").alias("item_raw"), F.col("canon").alias("item_canon"), canonical(F.col("raw"), False).alias("item_plain"))
    names = F.transform(F.filter(F.arrays_zip("item_raw", "item_plain"), lambda x: x["item_plain"] == NAME), lambda x: F.lower(x["item_raw"]))
    item_raw = item_raw.withColumn("item_names", names)
    aligned = close.join(doc_raw, F.col("doc_id").eqNullSafe(F.col("id"))).join(item_raw, "item_id")

    def valued(i: Column) -> Column:
        # The first word of a sentence is bound to one value only if it is a name inside a sentence too.
        value = F.lower(F.get("item_raw", i))
        bound = F.get("item_plain", i).isin(NUMBER, NAME, UNIT) | F.array_contains("item_names", value)
        return F.when(bound, value).otherwise(F.concat(F.lit("¶"), i.cast("string")))

    slot = F.transform(
        F.sequence(F.lit(0), F.col("width") - 1),
        lambda j: F.when(F.get("item_canon", F.col("item_pos") + j).isin(NUMBER, NAME, UNIT), F.struct(valued(F.col("item_pos") + j).alias("value"), F.lower(F.get("doc_raw", F.col("doc_pos") + j)).alias("stands"))),
    )
    slots = aligned.select("doc_id", "item_id", "item_pos", "doc_pos", F.filter(slot, lambda x: x.isNotNull()).alias("slots"))
    # A window's offset tells which copy of the passage it belongs to; each copy may have values of its own.
    place = slots.withColumn("shift", F.col("doc_pos") - F.col("item_pos"))
    values = place.select("doc_id", "item_id", "shift", F.explode("slots").alias("slot")).groupBy("doc_id", "item_id", "shift", "slot.value").agg(F.count_distinct("slot.stands").alias("kinds"))
    bad = values.where("kinds > 1").select(F.col("doc_id").alias("d"), F.col("item_id").alias("i"), F.col("shift").alias("s")).distinct()
    clean = place.join(bad, F.col("doc_id").eqNullSafe(F.col("d")) & (F.col("item_id") == F.col("i")) & (F.col("shift") == F.col("s")), "left_anti")
    kept = clean.groupBy(F.col("doc_id").alias("d"), F.col("item_id").alias("i")).agg(F.count_distinct("item_pos").alias("consistent"))
    return pairs.join(kept, F.col("doc_id").eqNullSafe(F.col("d")) & (F.col("item_id") == F.col("i")), "left").select("doc_id", "item_id", "covered", F.coalesce("consistent", F.lit(0)).cast("bigint").alias("consistent"), "n_windows")


def contaminated(docs: DataFrame, benchmark: DataFrame, window: int = WINDOW, least_cover: float = LEAST_COVER) -> DataFrame:
    """(doc_id, item_ids, best_cover) of contaminated documents."""
    found = matches(docs, benchmark, window, least_cover).where(F.col("consistent") >= least_cover * F.col("n_windows"))
    return found.groupBy("doc_id").agg(F.sort_array(F.collect_set("item_id")).alias("item_ids"), F.max(F.col("consistent") / F.col("n_windows")).alias("best_cover"))


def report(docs: DataFrame, benchmark: DataFrame) -> DataFrame:
    """(doc_id, contaminated, item_ids, best_cover) of every row; no texts are moved."""
    found = contaminated(docs, benchmark).withColumnRenamed("doc_id", "id")
    rows = docs.select(F.col("doc_id").cast("bigint").alias("doc_id"))
    return rows.join(found, F.col("doc_id").eqNullSafe(F.col("id")), "left").select(
        "doc_id", F.col("item_ids").isNotNull().alias("contaminated"), F.coalesce(F.concat_ws(",", F.col("item_ids").cast("array<string>")), F.lit("")).alias("item_ids"), F.coalesce("best_cover", F.lit(0.0)).alias("best_cover")
    )


def drop_contaminated(docs: DataFrame, benchmark: DataFrame) -> DataFrame:
    """docs without contaminated rows; all columns stay."""
    found = materialise(contaminated(docs, benchmark).select(F.col("doc_id").alias("contaminated_id")), "contaminated")
    side = F.broadcast(found) if found.count() <= BROADCAST_WINDOWS else found
    return docs.join(side, F.col("doc_id").cast("bigint").eqNullSafe(F.col("contaminated_id")), "left_anti").select(*[docs[c] for c in docs.columns])
