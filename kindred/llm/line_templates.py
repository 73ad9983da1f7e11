"""Line deduplication by a log-template tree, in built-in expressions only.

The tree has fixed depth: a line goes to a leaf by its token count and its `leading` first tokens, where a token with a
digit counts as a field. A token's support is the number of lines of its leaf, counted by documents, with that token at
that place; documents are told apart by a 64-bit hash of their text, so copies of one text count once and stay whole. Each line has two templates. In the close one, tokens with a support of `min_docs` stay and others become
fields. In the wide one only the best supported share `constant` of the line's tokens stays, by rank and not by a fixed
count, so it is the same for ten lines and for a hundred thousand: a word of a field, however often it occurs, has less
support than the words around it. Every wide template holds whole close ones. A close template that stands in `min_docs`
documents recurs; a wide one must also have the share `joint` of the support of its weakest token, which tokens that meet
by chance do not reach. Lines of either are dropped everywhere but in the text of the smallest id.

Defined cases: null text counts as empty; empty lines and lines of fewer than `min_tokens` tokens are never dropped; a
document whose lines are all dropped stays, with empty text; rows of equal text are treated alike, whatever their ids; a
null id comes after all others; line ends are \\n only; an empty table gives an empty result; other columns are ignored.
"""

from __future__ import annotations

from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

from .common import id_and_text, let, materialise

FIELD = "<*>"
MIN_DOCS, MIN_TOKENS, LEADING = 3, 4, 3
CONSTANT, JOINT = 0.6, 0.02


#: A token with a digit, matched from its first character on.
_NUMBERED = r"(?<![^ \t\r\n])[^ \t\r\n0-9]*+[0-9][^ \t\r\n]*+"


def masked(text: Column) -> Column:
    """The text with tokens that hold a digit as fields and one space between the tokens of a line; line ends stay."""
    odd = [text.contains(x) for x in ("\t", "\r", "  ", " \n", "\n ")] + [text.startswith(" "), text.endswith(" ")]
    uneven = odd[0]
    for x in odd[1:]:
        uneven = uneven | x
    single = F.when(uneven, F.regexp_replace(F.regexp_replace(text, r"[ \t\r]+", " "), r"(?m)^ | $", "")).otherwise(text)
    return F.when(text.rlike("[0-9]"), F.regexp_replace(single, _NUMBERED, FIELD)).otherwise(single)


def _document(key: Column) -> Column:
    return F.coalesce(key, F.lit(2**63 - 1))


def body(text: Column) -> Column:
    """What tells documents apart."""
    return F.xxhash64(text)


def masked_lines(docs: DataFrame, key: str, text: str) -> DataFrame:
    """(document, body, line): one row for each distinct masked line of a row."""
    lines = F.array_distinct(F.split(masked(F.col(text)), "\n", -1))
    return id_and_text(docs, key, text).select(_document(F.col(key)).alias("document"), body(F.col(text)).alias("body"), F.explode(lines).alias("line")).where("line <> ''")


def _n_tokens(line: Column) -> Column:
    return F.octet_length(line) - F.octet_length(F.replace(line, F.lit(" "), F.lit(""))) + 1


#: Sets of hashes or ids of up to this many rows (8 bytes each) are broadcast; larger ones are joined by a shuffle.
BROADCAST_ROWS = 2_000_000


def _small(df: DataFrame) -> DataFrame:
    return F.broadcast(df) if df.count() <= BROADCAST_ROWS else df


def line_places(docs: DataFrame, key: str, text: str, min_tokens: int, leading: int) -> DataFrame:
    """(document, body, line_hash, leaf) of every line that may be dropped."""
    n = _n_tokens(F.col("line"))
    leaf = F.xxhash64(n, F.substring_index("line", " ", leading))
    return masked_lines(docs, key, text).where(n >= min_tokens).select("document", "body", F.xxhash64("line").alias("line_hash"), leaf.alias("leaf"))


def recurring_lines(docs: DataFrame, leaves: DataFrame, key: str = "doc_id", text: str = "text", min_docs: int = MIN_DOCS, min_tokens: int = MIN_TOKENS, constant: float = CONSTANT, joint: float = JOINT) -> DataFrame:
    """(line_hash, first): masked lines to drop, by 64-bit hash, with the only document (id, body) whose text keeps them.

    leaves is line_places() of the same docs, as a table.
    """
    per_doc = leaves.groupBy("leaf", "line_hash", "body").agg(F.min("document").alias("document"))
    lines = materialise(per_doc.groupBy("leaf", "line_hash").agg(F.count("*").alias("docs"), F.min(F.struct("document", "body")).alias("first")), "lines")
    # A leaf below min_docs can hold no recurring template.
    wide = lines.groupBy("leaf").agg(F.sum("docs").alias("in_leaf")).where(F.col("in_leaf") >= min_docs)
    open_lines = materialise(lines.join(wide, "leaf", "left_semi"), "open")
    # Each open line is read from one document that has it.
    holders = _small(open_lines.select(F.col("first.body").alias("holder")).distinct())
    held = docs.join(holders, body(F.coalesce(docs[text], F.lit(""))) == holders["holder"], "left_semi")
    wanted = _small(open_lines.select("line_hash"))
    texts = masked_lines(held, key, text).select(F.xxhash64("line").alias("line_hash"), "line").join(wanted, "line_hash", "left_semi").dropDuplicates(["line_hash"])
    named = materialise(open_lines.join(texts, "line_hash"), "named")
    places = named.select("leaf", "line_hash", "docs", "first", F.posexplode(F.split("line", " ")).alias("pos", "token"))
    firm = places.groupBy("leaf", "pos", "token").agg(F.sum("docs").alias("support")).where((F.col("support") >= min_docs) & (F.col("token") != FIELD))
    marked = places.join(firm, ["leaf", "pos", "token"], "left")
    lined = marked.groupBy("leaf", "line_hash").agg(
        F.first("docs").alias("docs"), F.first("first").alias("first"), F.count("support").alias("n_firm"), F.count("*").alias("n_tokens"),
        F.array_sort(F.collect_list(F.struct("pos", "token", "support"))).alias("at"),
    )
    lined = lined.where((F.col("n_firm") >= constant * F.col("n_tokens")) & (F.col("n_firm") >= min(min_tokens, 4)))
    ranks = F.sort_array(F.filter("at.support", lambda x: x.isNotNull()), asc=False)
    reach = F.get(ranks, F.greatest(F.ceil(constant * F.col("n_tokens")), F.lit(min(min_tokens, 4))).cast("int") - 1)
    lined = lined.withColumn("reach", reach)
    close = F.xxhash64(F.transform("at", lambda x: F.when(x["support"].isNotNull(), x["token"]).otherwise(FIELD)))
    wide = F.xxhash64(F.transform("at", lambda x: F.when(x["support"] >= F.col("reach"), x["token"]).otherwise(FIELD)))
    both = F.array(F.struct(close.alias("template"), F.lit(float(min_docs)).alias("least")), F.struct(wide.alias("template"), F.greatest(F.lit(float(min_docs)), joint * F.col("reach")).alias("least")))
    shaped = materialise(lined.select("leaf", "line_hash", "docs", "first", F.inline(F.array_distinct(both))), "shaped")
    # Lines of one template in one document count once: documents are counted again where a template has several lines.
    one = shaped.groupBy("leaf", "template").agg(F.count_distinct("line_hash").alias("n_lines"), F.max("docs").alias("most"), F.sum("docs").alias("total"), F.min("first").alias("first"), F.min("least").alias("least"))
    sure = one.where((F.col("n_lines") == 1) & (F.col("total") >= F.col("least")) | (F.col("most") >= F.col("least"))).select("leaf", "template", "first")
    open_ones = one.where((F.col("n_lines") > 1) & (F.col("most") < F.col("least")) & (F.col("total") >= F.col("least"))).select("leaf", "template", "first", "least")
    asked = shaped.join(open_ones, ["leaf", "template"], "left_semi").select("leaf", "line_hash", "template").distinct()
    counted = leaves.join(asked, ["leaf", "line_hash"]).groupBy("leaf", "template").agg(F.count_distinct("body").alias("docs"))
    found = sure.unionByName(open_ones.join(counted, ["leaf", "template"]).where(F.col("docs") >= F.col("least")).select("leaf", "template", "first"))
    # A wide template that recurs has the smaller first document of the two.
    return shaped.select("leaf", "template", "line_hash").join(found, ["leaf", "template"]).groupBy("line_hash").agg(F.min("first").alias("first"))


def line_decisions(docs: DataFrame, key: str = "doc_id", text: str = "text", min_tokens: int = MIN_TOKENS, leading: int = LEADING, **options) -> DataFrame:
    """(lost_from, dropped): the masked-line hashes to drop from each text that loses any; lost_from is its hash."""
    leaves = materialise(line_places(docs, key, text, min_tokens, leading), "leaves")
    found = materialise(recurring_lines(docs, leaves, key, text, min_tokens=min_tokens, **options), "recurring")
    lost = leaves.select("body", "line_hash").join(_small(found), "line_hash").where(F.col("body") != F.col("first.body"))
    return lost.groupBy(F.col("body").alias("lost_from")).agg(F.collect_set("line_hash").alias("dropped"))


def _kept(dropped: Column, text: Column) -> Column:
    """The text without the lines whose masked form is dropped; masking never moves a line end."""
    lines = F.split(text, "\n", -1)
    left = let(F.split(masked(text), "\n", -1), lambda m: F.array_join(F.filter(lines, lambda x, i: ~F.array_contains(dropped, F.xxhash64(F.get(m, i)))), "\n"))
    return F.when(dropped.isNull(), text).otherwise(left)


def drop_recurring_lines(docs: DataFrame, key: str = "doc_id", text: str = "text", **options) -> DataFrame:
    """docs with recurring lines taken out of the text; all rows and columns stay, n_chars (if there) is counted anew."""
    lost = line_decisions(docs, key, text, **options)
    rows = docs.join(lost, body(F.coalesce(docs[text], F.lit(""))) == lost["lost_from"], "left")
    clean = F.when(docs[text].isNull(), docs[text]).otherwise(_kept(lost["dropped"], docs[text]))
    out = rows.select(*[clean.alias(c) if c == text else docs[c] for c in docs.columns])
    return out.withColumn("n_chars", F.length(text).cast(dict(docs.dtypes)["n_chars"])) if "n_chars" in docs.columns else out


def line_report(docs: DataFrame, **options) -> DataFrame:
    """(doc_id, n_lines, n_dropped, n_chars, text_sha256) of every row after the drop."""
    rows = id_and_text(docs)
    lost = line_decisions(rows, **options)
    both = rows.join(lost, body(F.col("text")) == lost["lost_from"], "left").select("doc_id", "text", _kept(F.col("dropped"), F.col("text")).alias("clean"), F.col("dropped").isNotNull().alias("touched"))
    n = lambda c: (F.octet_length(c) - F.octet_length(F.replace(c, F.lit("\n"), F.lit(""))) + 1).cast("bigint")
    left = F.when(F.col("touched") & (F.col("clean") == ""), F.lit(0).cast("bigint")).otherwise(n("clean"))
    return both.select("doc_id", n("text").alias("n_lines"), (n("text") - left).alias("n_dropped"), F.length("clean").cast("bigint").alias("n_chars"), F.sha2("clean", 256).alias("text_sha256"))
