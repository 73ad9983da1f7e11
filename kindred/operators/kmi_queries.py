"""Registered queries of the min-wise index on the given tables, with their SQL."""

from __future__ import annotations

import numpy as np
from pyspark.sql import functions as F

from ..functions import similarity as S
from ..functions.tokens import keyword_hash
from ..params import MinwiseParams
from ..sources import views as V
from . import blocks, exact
from . import minwise as M

P = MinwiseParams()
WORD = "[\\p{L}\\p{N}]+"


def kw_sql(text: str) -> str:
    return f"list_distinct(regexp_extract_all(upper(replace({text}, 'ß', 'ss')), '{WORD}'))"


RECORDS = f"rec AS (SELECT doc_id AS rec_id, {kw_sql('text')} AS kw FROM documents WHERE text IS NOT NULL), r AS (SELECT rec_id, kw FROM rec WHERE len(kw) > 0)"
HASH = "list_transform(kw, lambda k: CAST('0x' || substr(sha1(k), 1, 8) AS BIGINT) & 2147483647)"


def fam_sql(p: MinwiseParams = P) -> str:
    draw = lambda x: f"CAST('0x' || substr(sha1('{p.seed}/' || grp || '/' || pos || '/{x}'), 1, 15) AS BIGINT)"
    return f"fam AS (SELECT grp, pos, 1 + {draw('a')} % {p.prime - 1} AS a, {draw('b')} % {p.prime} AS b FROM range({p.groups}) g(grp), range({p.width}) q(pos))"


#: The smallest prime of at least the number of records.
SLOTS = "n0 AS (SELECT greatest(2, count(*)) AS n FROM r), cand AS (SELECT n, unnest(range(n, n + 400)) AS c FROM n0), sl AS (SELECT min(c) AS t FROM cand WHERE NOT list_bool_or(list_transform(range(2, CAST(floor(sqrt(c)) AS BIGINT) + 1), lambda d: c % d = 0)) OR c < 4)"


def index_sql(p: MinwiseParams = P, records: str = RECORDS, sized: bool = False) -> str:
    mod = " % (SELECT t FROM sl)" if sized else f" % {p.slots}" if p.slots else ""
    records = f"{records}, {SLOTS}" if sized else records
    if p.element == "value":
        least = f"SELECT rec_id, grp, pos, min((a * x + b) % {p.prime}) AS m FROM k, fam GROUP BY ALL"
    else:
        least = f"SELECT rec_id, grp, pos, arg_min(x, (a * x + b) % {p.prime}) AS m FROM k, fam GROUP BY rec_id, grp, pos"
    return f"WITH RECURSIVE {records}, hashed AS (SELECT rec_id, kw, {HASH} AS h FROM r), {fam_sql(p)}, k AS (SELECT rec_id, unnest(h) AS x FROM hashed), mins AS ({least}), idx AS (SELECT rec_id, CAST(grp AS INTEGER) AS tbl, CAST(bit_xor(m){mod} AS BIGINT) AS slot FROM mins GROUP BY rec_id, grp)"


#: The query set: every record whose id is divisible by 50.
ASKED = "q AS (SELECT rec_id AS q_id, kw AS q_kw FROM r WHERE rec_id % 50 = 0)"
SHARED = "len(list_intersect(q_kw, kw))"
SIM = f"({SHARED} / len(q_kw))"


def probe_sql(reach: int = 0, p: MinwiseParams = P, sized: bool = False) -> str:
    return f"{index_sql(p, sized=sized)}, {ASKED}, qs AS (SELECT q_id, tbl, slot FROM q JOIN idx ON q_id = rec_id), hits AS (SELECT q_id, i.rec_id, count(DISTINCT i.tbl) AS votes FROM qs JOIN idx i ON qs.tbl = i.tbl AND abs(i.slot - qs.slot) <= {reach} GROUP BY 1, 2)"


def expand_sql(mode: str, pick: str, p: MinwiseParams = P) -> str:
    draw = "CAST('0x' || substr(sha1('7/' || q_id || '/' || rec_id || '/' || tbl || '/' || copy || '/' || i), 1, 15) AS BIGINT)"
    base = "SELECT DISTINCT q_id, rec_id FROM own" if mode == "across" else "SELECT q_id, rec_id, tbl FROM own"
    each = f"SELECT q_id, rec_id, CAST(t AS INTEGER) AS tbl, 0 AS copy FROM base, range({p.groups}) x(t)" if mode == "across" else f"SELECT q_id, rec_id, tbl, c AS copy FROM base, range({p.groups}) x(c)"
    if pick == "position":
        chosen = f"SELECT q_id, rec_id, tbl, copy, i, CASE WHEN {draw} % 2 = 0 THEN qm.m ELSE rm.m END AS e FROM each, range({p.width}) y(i), mins qm, mins rm WHERE qm.rec_id = q_id AND qm.grp = tbl AND qm.pos = i AND rm.rec_id = each.rec_id AND rm.grp = tbl AND rm.pos = i"
        chosen = chosen.replace("SELECT q_id, rec_id,", "SELECT q_id, each.rec_id,").replace("/' || rec_id ||", "/' || each.rec_id ||")
        new = "SELECT q_id, rec_id, tbl, copy, bit_xor(e) % {s} AS slot FROM chosen GROUP BY q_id, rec_id, tbl, copy"
    else:
        pool = f"SELECT q_id, each.rec_id, tbl, copy, i, {draw.replace('rec_id', 'each.rec_id')} AS d, m.m AS e FROM each, range({2 * p.width}) y(i), mins m WHERE m.rec_id = CASE WHEN i < {p.width} THEN q_id ELSE each.rec_id END AND m.grp = tbl AND m.pos = i % {p.width}"
        chosen = f"SELECT q_id, rec_id, tbl, copy, e FROM (SELECT *, row_number() OVER (PARTITION BY q_id, rec_id, tbl, copy ORDER BY d, e) AS n FROM ({pool})) WHERE n <= {p.width}"
        new = "SELECT q_id, rec_id, tbl, copy, bit_xor(e) % {s} AS slot FROM chosen GROUP BY q_id, rec_id, tbl, copy"
    return (
        f"{index_sql(p, sized=True)}, {ASKED}, qs AS (SELECT q_id, tbl, slot FROM q JOIN idx ON q_id = rec_id), own AS (SELECT DISTINCT q_id, i.rec_id, i.tbl FROM qs JOIN idx i ON qs.tbl = i.tbl AND qs.slot = i.slot), "
        f"base AS ({base}), each AS ({each}), chosen AS ({chosen}), fresh AS ({new.format(s='(SELECT t FROM sl)')}), "
        f"more AS (SELECT DISTINCT q_id, i.rec_id, i.tbl FROM (SELECT DISTINCT q_id, tbl, slot FROM fresh) f JOIN idx i ON f.tbl = i.tbl AND f.slot = i.slot) "
        "SELECT q_id, rec_id, count(DISTINCT tbl) AS votes FROM (SELECT * FROM own UNION SELECT * FROM more) GROUP BY 1, 2"
    )


Q: dict = {}
O: dict[str, str] = {}


def register(name: str, sql: str | None = None):
    def wrap(fn):
        Q[name] = fn
        if sql:
            O[name] = sql
        return fn

    return wrap


@register("kmi_keywords", f"WITH {RECORDS} SELECT rec_id, array_to_string(list_sort(kw), '|') AS keywords FROM r")
def _(spark, d):
    return V.full_documents(spark, d).select("rec_id", F.array_join(F.array_sort("keywords"), "|").alias("keywords"))


@register("kmi_fields", "SELECT c_custkey AS rec_id, array_to_string(list_sort(list_distinct([upper(trim(c_name)), upper(trim(c_mktsegment)), upper(trim(n_name))])), '|') AS keywords FROM customer JOIN nation ON c_nationkey = n_nationkey")
def _(spark, d):
    from ..functions.tokens import field_keywords

    rows = V.table(spark, d, "customer").join(V.table(spark, d, "nation"), F.col("c_nationkey") == F.col("n_nationkey"))
    return rows.select(F.col("c_custkey").alias("rec_id"), F.array_join(F.array_sort(field_keywords([F.col("c_name"), F.col("c_mktsegment"), F.col("n_name")], split=False)), "|").alias("keywords"))


@register("kmi_hash", f"WITH {RECORDS} SELECT DISTINCT k AS keyword, CAST('0x' || substr(sha1(k), 1, 8) AS BIGINT) & 2147483647 AS h31, CAST('0x' || substr(sha1(k), 1, 15) AS BIGINT) AS h60 FROM (SELECT unnest(kw) AS k FROM r)")
def _(spark, d):
    return V.full_documents(spark, d).select(F.explode("keywords").alias("keyword")).distinct().select("keyword", keyword_hash(F.col("keyword")).alias("h31"), keyword_hash(F.col("keyword"), 60).alias("h60"))


@register("kmi_family", f"WITH {RECORDS}, {fam_sql()}, x AS (SELECT DISTINCT unnest({HASH}) AS x FROM r) SELECT CAST(grp AS INTEGER) AS grp, CAST(pos AS INTEGER) AS pos, a, b, min((a * x + b) % {P.prime}) AS least FROM fam, x GROUP BY ALL")
def _(spark, d):
    """Every permutation with its minimum over the keywords of all documents: the merged signatures of the table."""
    pairs = M.family(P)
    sig = M.signature(V.full_documents(spark, d), P).select(F.posexplode("sig").alias("i", "m"))
    of = lambda k: F.get(F.array(*[F.lit(p[k]).cast("bigint") for p in pairs]), F.col("i"))
    return sig.groupBy("i").agg(F.min("m").alias("least")).select(F.floor(F.col("i") / P.width).cast("int").alias("grp"), (F.col("i") % P.width).alias("pos"), of(0).alias("a"), of(1).alias("b"), "least")


def _mins(spark, d, p, engine):
    sig = M.signature(V.full_documents(spark, d), p, engine)
    return sig.select("rec_id", F.posexplode("sig").alias("i", "m")).select("rec_id", F.floor(F.col("i") / p.width).cast("int").alias("grp"), (F.col("i") % p.width).alias("pos"), "m")


_MINS = "SELECT rec_id, CAST(grp AS INTEGER) AS grp, CAST(pos AS INTEGER) AS pos, m FROM mins"
KEYWORD = MinwiseParams(element="keyword")
for _engine in ("expr", "agg", "arrow"):
    Q["kmi_signature" + ("" if _engine == "expr" else f"_{_engine}")] = lambda spark, d, e=_engine: _mins(spark, d, P, e)
    O["kmi_signature" + ("" if _engine == "expr" else f"_{_engine}")] = f"{index_sql()} {_MINS}"
    Q["kmi_signature_keyword" + ("" if _engine == "expr" else f"_{_engine}")] = lambda spark, d, e=_engine: _mins(spark, d, KEYWORD, e)
    O["kmi_signature_keyword" + ("" if _engine == "expr" else f"_{_engine}")] = f"{index_sql(KEYWORD)} {_MINS}"

WHOLE = MinwiseParams(slots=None)
for _name, _p in (("kmi_slots", P), ("kmi_slots_keyword", KEYWORD), ("kmi_slots_whole", WHOLE)):
    Q[_name] = lambda spark, d, p=_p: M.build(V.full_documents(spark, d), p)
    O[_name] = f"{index_sql(_p)} SELECT tbl, slot, rec_id FROM idx"


def sized_build(spark, d):
    rows = V.full_documents(spark, d)
    return M.build(rows, P.sized(rows.count()))


Q["kmi_slots_sized"] = sized_build
O["kmi_slots_sized"] = f"{index_sql(sized=True)} SELECT tbl, slot, rec_id FROM idx"


@register("kmi_slots_exact_groups", f"{index_sql()}, b AS (SELECT rec_id, grp, list(m ORDER BY pos) AS bucket FROM mins GROUP BY rec_id, grp) SELECT CAST(grp AS INTEGER) AS tbl, n_records, count(*) AS n_buckets FROM (SELECT grp, bucket, count(*) AS n_records FROM b GROUP BY grp, bucket) GROUP BY 1, 2")
def _(spark, d):
    per = M.build(V.full_documents(spark, d), MinwiseParams(fold="exact")).groupBy("tbl", "slot").agg(F.count("*").alias("n_records"))
    return per.groupBy("tbl", "n_records").agg(F.count("*").alias("n_buckets"))


def search_documents(spark, d, p=P, **options):
    """Whole documents with as many slots as records, asked for every id divisible by 50."""
    rows = V.full_documents(spark, d)
    return M.search(V.every_50th(rows), rows, p.sized(rows.count()), **options)


for _r in (0, 8, 16):
    Q[f"kmi_probe_r{_r}"] = lambda spark, d, r=_r: search_documents(spark, d, reach=r)
    O[f"kmi_probe_r{_r}"] = f"{probe_sql(_r, sized=True)} SELECT * FROM hits"


@register("kmi_probe_theta", f"{probe_sql(8)} SELECT * FROM hits")
def _(spark, d):
    rows = V.full_documents(spark, d)
    return M.probe_theta(M.prepare(V.every_50th(rows), P), M.build(rows, P), P, 8)


for _mode in ("within", "across"):
    for _pick in ("pool", "position"):
        _n = f"kmi_expand_{_mode}" + ("" if _pick == "pool" else "_position")
        Q[_n] = lambda spark, d, m=_mode, k=_pick: search_documents(spark, d, expand_mode=m, pick=k)
        O[_n] = expand_sql(_mode, _pick)



@register("kmi_expand_hops")
def _(spark, d):
    """Two hops: what the first recombination found is recombined too."""
    rows = V.full_documents(spark, d)
    p = P.sized(rows.count())
    signatures = M.signature(rows, p)
    return M.expand(M.prepare(V.every_50th(rows), p), M.build(rows, p), signatures, p, "within", hops=2)


REFINED = f"{probe_sql(0, sized=True)} SELECT h.q_id, h.rec_id, votes, round({SIM}, 9) AS sim FROM hits h JOIN q USING (q_id) JOIN r USING (rec_id) WHERE {SIM} >= 0.5"


@register("kmi_refined", REFINED)
def kmi_refined(spark, d):
    return search_documents(spark, d, tau=0.5).withColumn("sim", F.round("sim", 9))


@register("kmi_self_join", f"{index_sql(sized=True)}, c AS (SELECT min(rec_id) AS rec_id FROM r GROUP BY list_sort(kw)), i AS (SELECT idx.* FROM idx JOIN c USING (rec_id)), pairs AS (SELECT x.rec_id AS a, y.rec_id AS b, count(*) AS votes FROM i x JOIN i y ON x.tbl = y.tbl AND x.slot = y.slot AND x.rec_id < y.rec_id GROUP BY 1, 2), s AS (SELECT a, b, votes, len(list_intersect(p.kw, t.kw)) / (len(p.kw) + len(t.kw) - len(list_intersect(p.kw, t.kw))) AS sim FROM pairs JOIN r p ON p.rec_id = a JOIN r t ON t.rec_id = b) SELECT a, b, votes, round(sim, 9) AS sim FROM s WHERE sim >= 0.5")
def _(spark, d):
    rows = V.full_documents(spark, d)
    return M.self_join(rows, P.sized(rows.count()), 0.5).withColumn("sim", F.round("sim", 9))


@register("kmi_insert_delete", f"{index_sql()} SELECT tbl, slot, rec_id FROM idx WHERE rec_id % 7 <> 3")
def _(spark, d):
    rows = V.full_documents(spark, d)
    index = M.build(rows.where("rec_id % 10 < 8"), P)
    return M.delete(M.append(index, rows.where("rec_id % 10 >= 8"), P), rows.where("rec_id % 7 = 3"))


@register("kmi_upsert", f"{index_sql()} SELECT tbl, slot, rec_id FROM idx")
def _(spark, d):
    rows = V.full_documents(spark, d)
    stale = rows.withColumn("keywords", F.when(F.col("rec_id") % 5 == 0, F.slice("keywords", 1, 1)).otherwise(F.col("keywords")))
    return M.upsert(M.build(stale, P), rows.where("rec_id % 5 = 0"), P)


@register("kmi_load", f"{index_sql()}, per AS (SELECT tbl, slot, count(*) AS n FROM idx GROUP BY 1, 2) SELECT tbl, count(*) AS used, max(n) AS largest, CAST(sum(n) AS BIGINT) AS n_rows, round(sum(CASE WHEN slot = 0 THEN n ELSE 0 END) / sum(n), 6) AS zero_share FROM per GROUP BY tbl")
def _(spark, d):
    return M.load_stats(M.build(V.full_documents(spark, d), P))


@register("kmi_wide_hash", f"WITH {RECORDS} SELECT rec_id, bit_xor(h) AS h FROM (SELECT rec_id, CAST('0x' || substr(sha1(k), 1, 15) AS BIGINT) AS h FROM (SELECT rec_id, unnest(kw) AS k FROM r)) GROUP BY rec_id")
def _(spark, d):
    return V.full_documents(spark, d).select("rec_id", F.explode("keywords").alias("k")).groupBy("rec_id").agg(F.bit_xor(keyword_hash(F.col("k"), 60)).alias("h"))


@register("minwise_jaccard_estimate", f"{index_sql()}, {ASKED}, est AS (SELECT q_id, y.rec_id, sum(CASE WHEN x.m = y.m THEN 1 ELSE 0 END) / 80.0 AS est FROM q JOIN mins x ON x.rec_id = q_id JOIN mins y ON x.grp = y.grp AND x.pos = y.pos GROUP BY 1, 2) SELECT est.q_id, est.rec_id, round(est, 9) AS estimate, round({SHARED} / (len(q_kw) + len(kw) - {SHARED}), 9) AS jaccard FROM est JOIN q USING (q_id) JOIN r USING (rec_id) WHERE {SHARED} > 0")
def _(spark, d):
    def make(asked, found):
        for b in found:
            r, q = np.nonzero(b.shared)  # the others have similarity 0
            k = b.shared[r, q].astype(np.float64)
            # Nine places, halves up: what is rounded is a fraction of two counts, never nearer to a half than doubles tell.
            jaccard = np.floor(k / (asked.lens[q] + b.lens[r] - k) * 1e9 + 0.5) / 1e9
            yield {"q_id": asked.ids[q], "rec_id": b.ids[r], "estimate": b.agreeing("sig")[r, q] / (P.groups * P.width), "jaccard": jaccard}

    return _estimates(spark, d, make, "q_id bigint, rec_id bigint, estimate double, jaccard double")


def _estimates(spark, d, make, schema):
    """blocks.scan with signatures, on whole documents."""
    rows = V.full_documents(spark, d)
    signed = lambda df, key: M.signature(df, P, key=key).drop("h")
    return blocks.scan(signed(V.every_50th(rows), "q_id"), signed(rows, "rec_id"), make, schema, exact.MOST_QUERIES, extra=("sig",))


def collision_bands(spark, d):
    """(band, n, mean_similarity, mean_collision) of the pairs of minwise_jaccard_estimate, summed where they are found."""

    def make(asked, found):
        n, sums = np.zeros(11, np.int64), np.zeros((2, 11))
        for b in found:
            r, q = np.nonzero(b.shared)
            k = b.shared[r, q].astype(np.float64)
            similarity, collision = k / (asked.lens[q] + b.lens[r] - k), b.agreeing("sig")[r, q] / (P.groups * P.width)
            band = np.floor(similarity * 10 + 1e-9).astype(np.int64)
            n += np.bincount(band, minlength=11)
            sums += [np.bincount(band, x, minlength=11) for x in (similarity, collision)]
        some = np.flatnonzero(n)
        yield {"band": some.astype(np.int32), "n": n[some], "similarity": sums[0, some], "collision": sums[1, some]}

    got = _estimates(spark, d, make, "band int, n bigint, similarity double, collision double")
    mean = lambda c: F.round(F.sum(c) / F.sum("n"), 6).alias(f"mean_{c}")
    return got.groupBy("band").agg(F.sum("n").alias("n"), mean("similarity"), mean("collision"))


@register("minwise_uniformity", f"{index_sql(KEYWORD)} SELECT rec_id, m AS h, count(*) AS n FROM mins GROUP BY rec_id, m")
def _(spark, d):
    rows = V.full_documents(spark, d)
    return M.signature(rows, KEYWORD).select("rec_id", F.explode("sig").alias("h")).groupBy("rec_id", "h").agg(F.count("*").alias("n"))


#: Every document with the one of the next id: x and y are their keywords.
NEXT = "p AS (SELECT a.rec_id, a.kw AS x, b.kw AS y, len(list_intersect(a.kw, b.kw)) AS k FROM r a JOIN r b ON b.rec_id = a.rec_id + 1)"


def next_pairs(spark, d):
    """(rec_id, x, y): keywords of every document and of the one of the next id."""
    rows = V.full_documents(spark, d)
    return rows.withColumnRenamed("keywords", "x").join(rows.select((F.col("rec_id") - 1).alias("rec_id"), F.col("keywords").alias("y")), "rec_id")


@register("minwise_curve", f"WITH {RECORDS}, {NEXT}, j AS (SELECT rec_id, k / (len(x) + len(y) - k) AS j FROM p) SELECT rec_id, CAST(r AS INTEGER) AS reach, round(1 - power(1 - (power(j, 4) + (1 - power(j, 4)) * (2 * r + 1) / 10007.0::DOUBLE), 20), 9) AS found FROM j, (VALUES (0), (8), (16)) v(r)")
def _(spark, d):
    """The predicted chance that a search for a document finds the one of the next id, by range."""
    j = next_pairs(spark, d).select("rec_id", S.jaccard(F.col("x"), F.col("y")).alias("j"))
    each = F.array(*[F.struct(F.lit(r).alias("reach"), F.round(S.minwise_curve(F.col("j"), P, r), 9).alias("found")) for r in (0, 8, 16)])
    return j.select("rec_id", F.inline(each))
