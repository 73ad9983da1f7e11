"""The experiments on the given tables: each returns a table of measures, one row for each setting."""

from __future__ import annotations

import time
from functools import reduce

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F
from pyspark.storagelevel import StorageLevel

from .functions import measures as X
from .functions import similarity as S
from .functions.tokens import field_keywords
from .operators import blocks, codes, exact, kmi_queries, minwise, stable, trees
from .operators.kmi_queries import ASKED, RECORDS, SHARED, SIM, WORD, index_sql, kw_sql, probe_sql
from .operators.search_queries import RADIUS, asked, points
from .params import MinwiseParams, StableParams
from .sources import views as V

P = MinwiseParams()
REACHES = (0, 8, 16)
Q: dict = {}
O: dict[str, str] = {}


def reg(name, sql=None):
    def wrap(fn):
        Q[name] = fn
        if sql:
            O[name] = sql
        return fn

    return wrap


def union(frames: list[DataFrame]) -> DataFrame:
    return reduce(DataFrame.unionByName, frames)


def lead(spark, d) -> tuple[DataFrame, DataFrame]:
    rows = V.full_documents(spark, d)
    return V.every_50th(rows), rows


def containment_truth(q, rows, tau=0.5):
    return exact.linear_sets(q, rows, tau).where("q_id <> rec_id")


def without_self(df):
    return df.where("q_id <> rec_id")


_TRUTH = f"truth AS (SELECT q_id, rec_id, {SIM} AS score FROM q, r WHERE q_id <> rec_id AND {SHARED} > 0)"
_SUM = (
    "f AS (SELECT coalesce(h.q_id, t.q_id) AS q_id, (h.rec_id IS NOT NULL)::INT AS located, (t.rec_id IS NOT NULL)::INT AS target FROM (SELECT q_id, rec_id FROM hits WHERE q_id <> rec_id) h FULL JOIN (SELECT q_id, rec_id FROM truth WHERE score >= 0.5) t ON h.q_id = t.q_id AND h.rec_id = t.rec_id), "
    "pq AS (SELECT q_id, CAST(sum(target) AS BIGINT) AS nt, CAST(sum(located) AS BIGINT) AS nl, CAST(sum(target * located) AS BIGINT) AS nb FROM f GROUP BY 1) "
    "SELECT CAST(sum(nt) AS BIGINT) AS n_targets, CAST(sum(nl) AS BIGINT) AS n_located, CAST(sum(nb) AS BIGINT) AS n_both, round(sum(nb) / sum(nt), 6) AS accuracy, round(avg(CASE WHEN nt > 0 THEN nb / nt END), 6) AS accuracy_per_query, round(sum(nb) / sum(nl), 6) AS effectiveness, round(1 - sum(nb) / sum(nl), 6) AS dissimilar, CAST(sum((nt = 0)::INT) AS BIGINT) AS queries_without_target FROM pq"
)


def measured(s, d, settings, extra=lambda rows: blocks.folds(rows, P)) -> DataFrame:
    """blocks.per_query on whole documents; extra adds the columns of buckets that settings name."""
    rows = V.full_documents(s, d)
    names = tuple(dict.fromkeys(x[0] for x in settings))
    return blocks.per_query(extra(V.every_50th(rows)), extra(rows), settings, 0.5, names, exact.MOST_QUERIES)


def banded(s, d, measures, reaches) -> DataFrame:
    rows = V.full_documents(s, d)
    settings = [("fold", P.groups, P.slots, r, False) for r in reaches]
    return blocks.bands(blocks.folds(V.every_50th(rows), P), blocks.folds(rows, P), settings, measures, 0.01, exact.MOST_QUERIES)


for _r in REACHES:
    Q[f"m_summary_r{_r}"] = lambda s, d, r=_r: X.summed(measured(s, d, [("fold", P.groups, P.slots, r, False)]))
    O[f"m_summary_r{_r}"] = f"{probe_sql(_r)}, {_TRUTH}, {_SUM}"
    Q[f"m_scope_bands_r{_r}"] = lambda s, d, r=_r: banded(s, d, ["containment"], [r]).select("band", "n", "located", "share")
    O[f"m_scope_bands_r{_r}"] = f"{probe_sql(_r)}, {_TRUTH} SELECT CAST(floor(score * 10 + 1e-9) AS INTEGER) AS band, count(*) AS n, count(h.rec_id) AS located, round(count(h.rec_id) / count(*), 6) AS share FROM truth t LEFT JOIN hits h ON h.q_id = t.q_id AND h.rec_id = t.rec_id WHERE score >= 0.01 GROUP BY 1"

reg("m_memory", f"WITH {RECORDS}, k AS (SELECT unnest(kw) AS k FROM r) SELECT (SELECT count(*) FROM r) AS n, count(DISTINCT k) AS vocabulary, count(*) * 4 AS keyword_bytes, count(*) * 8 AS sparse_bytes, (SELECT count(*) FROM r) * count(DISTINCT k) * 4 AS dense_bytes FROM k")(lambda s, d: X.vector_bytes(V.full_documents(s, d)))
reg("m_tables", f"{index_sql()} SELECT count(DISTINCT tbl) AS n_tables, count(*) AS n_values, count(*) * 4 AS value_bytes FROM idx")(lambda s, d: X.index_report(minwise.build(V.full_documents(s, d), P)))


@reg("m_table_values", f"WITH {RECORDS}, n AS (SELECT count(*) AS n FROM r) SELECT 'values' AS measure, n * 20.0::DOUBLE AS minwise, n * 2346.0::DOUBLE AS stable, round(2346 / 20.0::DOUBLE, 6) AS ratio FROM n UNION ALL SELECT 'evaluations', n * 80.0::DOUBLE, n * 161874.0::DOUBLE, round(161874 / 80.0::DOUBLE, 6) FROM n")
def _(s, d):
    """Stored values, and evaluations of hash functions, that the documents need in both schemes."""
    big = StableParams(groups=2346, width=69)
    v, e = X.table_values(1, P, big), X.hash_evaluations(P, big)
    each = [F.struct(F.lit(m).alias("measure"), *[(F.col("n") * float(x[f])).alias(c) for c, f in zip(("minwise", "stable"), fields, strict=True)], F.lit(round(x["ratio"], 6)).alias("ratio")) for m, x, fields in (("values", v, ("minwise_values", "stable_values")), ("evaluations", e, ("minwise", "stable")))]
    return V.full_documents(s, d).agg(F.count("keywords").alias("n")).select(F.inline(F.array(*each)))


@reg("m_chance_floor", f"WITH {RECORDS}, n AS (SELECT count(*) AS n, count(*) FILTER (WHERE rec_id % 50 = 0) AS asked FROM r) SELECT CAST(r AS INTEGER) AS reach, CAST(t AS INTEGER) AS slots, round(1 - power(1 - least(1.0, (2 * r + 1) / t), 20), 9) AS floor, round(round(1 - power(1 - least(1.0, (2 * r + 1) / t), 20), 9) * (n * asked), 3) AS pairs FROM n, (VALUES (0), (8), (16)) a(r), (VALUES (257), (1009), (10007), (1048576)) b(t)")
def _(s, d):
    """Expected recall on records that share nothing with the query, and the pairs it makes of the documents and their queries."""
    each = [(r, t, round(S.chance_floor(MinwiseParams(slots=t), r), 9)) for r in REACHES for t in (257, 1009, 10_007, 2**20)]
    n = V.full_documents(s, d).agg(F.count("keywords").alias("n"), F.count_if(F.col("rec_id") % 50 == 0).alias("asked"))
    rows = [F.struct(F.lit(r).alias("reach"), F.lit(t).alias("slots"), F.lit(f).alias("floor"), F.round(F.lit(f) * (F.col("n") * F.col("asked")), 3).alias("pairs")) for r, t, f in each]
    return n.select(F.inline(F.array(*rows)))


@reg("m_maintenance", f"{index_sql()} SELECT CAST(count(*) FILTER (WHERE rec_id % 10 = 9) AS BIGINT) AS added, CAST(0 AS BIGINT) AS removed FROM idx")
def _(s, d):
    rows = V.full_documents(s, d)
    old = minwise.build(rows.where("rec_id % 10 < 9"), P)
    return X.maintenance_rows(old, minwise.append(old, rows.where("rec_id % 10 = 9"), P))


@reg("m_sensitivity")
def _(s, d):
    p = points(s, d)
    cells = stable.project_dense(p.withColumnRenamed("vec_id", "rec_id"), StableParams(groups=64, width=1, w=1.0))
    q = asked(s, d)
    both = exact.linear(q, p, radius=2.0).join(cells.select(F.col("rec_id").alias("q_id"), F.col("cells").alias("a")), "q_id").join(cells.select(F.col("rec_id").alias("vec_id"), F.col("cells").alias("b")), "vec_id")
    return X.sensitivity(both.select("dist", F.explode(F.zip_with("a", "b", lambda x, y: x == y)).alias("collides")), 1.2, 1.5)


reg("m_collision_identity")(kmi_queries.collision_bands)

for _r in REACHES:
    Q[f"m_stage_counts_r{_r}"] = lambda s, d, r=_r: X.stage_counts_of(measured(s, d, [("fold", P.groups, P.slots, r, False)]))
    O[f"m_stage_counts_r{_r}"] = (
        f"{probe_sql(_r)}, {_TRUTH}, c AS (SELECT q_id, rec_id FROM hits WHERE q_id <> rec_id), t AS (SELECT q_id, rec_id FROM truth WHERE score >= 0.5), b AS (SELECT * FROM c INTERSECT SELECT * FROM t) "
        "SELECT (SELECT count(*) FROM c) AS candidates, (SELECT count(*) FROM c) AS similarity_calls, (SELECT count(*) FROM c) - (SELECT count(*) FROM b) AS false_positives, (SELECT count(*) FROM t) - (SELECT count(*) FROM b) AS false_negatives"
    )

@reg("w11_examples", f"WITH {RECORDS}, {kmi_queries.NEXT} SELECT rec_id, round(k / len(x), 6) AS containment, round(k / (len(x) + len(y) - k), 6) AS jaccard, round(sqrt(len(x) + len(y) - 2 * k), 6) AS distance FROM p")
def w11(s, d):
    """Containment, resemblance and distance of every document and the one of the next id."""
    return kmi_queries.next_pairs(s, d).select("rec_id", *[F.round(f(F.col("x"), F.col("y")), 6).alias(n) for n, f in (("containment", S.containment), ("jaccard", S.jaccard), ("distance", S.set_distance))])


def _times(s, runs: list[tuple[str, int, float, object]]) -> DataFrame:
    """(method, n_queries, build_seconds, seconds): the search alone is timed, over indexes built before."""
    return s.createDataFrame([(m, n, float(b), float(X.timed(f, 1))) for m, n, b, f in runs], "method string, n_queries int, build_seconds double, seconds double")


def _held(df: DataFrame, held: list[DataFrame]) -> tuple[DataFrame, float]:
    """df kept by the executors, and the seconds it took to make; a lost block is made again from its lineage."""
    began = time.perf_counter()
    df = df.persist(StorageLevel.MEMORY_AND_DISK)
    held.append(df)
    df.count()
    return df, time.perf_counter() - began


#: Batches of queries: every id divisible by 50, and parts of them.
BATCHES = (50, 200, 1000)


@reg("w01_time_exact_and_hashed")
def w01(s, d):
    """Time of linear scan, kd-tree and p-stable hashing on dense points, by batch of queries; the tree is fitted in its search."""
    held: list[DataFrame] = []
    p, _ = _held(points(s, d), held)
    dense = StableParams(groups=20, width=4, w=1.0, radius=RADIUS)
    rows = p.withColumnRenamed("vec_id", "rec_id")
    index, built = _held(stable.tables(stable.project_dense(rows, dense), dense), held)
    runs = []
    for every in BATCHES:
        q = p.where(F.col("vec_id") % every == 0).withColumnRenamed("vec_id", "q_id")
        n = q.count()
        runs += [("linear", n, 0.0, lambda q=q: exact.linear(q, p, radius=RADIUS)), ("kd", n, 0.0, lambda q=q: trees.kd(q, p, RADIUS)), ("stable", n, built, lambda q=q: stable.search_dense(q, rows, dense, index=index))]
    out = _times(s, runs)
    for df in held:
        df.unpersist()
    return out


@reg("w02_time_refined")
def w02(s, d):
    """Time with refinement, by batch of queries: min-wise index at three ranges and p-stable hashing on the same records."""
    held: list[DataFrame] = []
    parts = int(s.conf.get("spark.sql.shuffle.partitions"))
    # Records and indexes lie where their joins look for them; keywords are 64-bit hashes, h is what both schemes hash.
    rows, _ = _held(minwise.hashed(V.full_documents(s, d)).select("rec_id", F.transform("keywords", lambda k: F.xxhash64(k)).alias("keywords"), "h").repartition(parts, "rec_id"), held)
    p = P.sized(rows.count())
    psl = StableParams(groups=10, coords="hashed", slots=p.slots)
    index, built = _held(minwise.build(rows, p).repartition(parts, "tbl", "slot"), held)
    tables, built_psl = _held(stable.build(rows, psl).repartition(parts, "tbl", "slot", "mark"), held)
    runs = []
    for every in BATCHES:
        q, _ = _held(rows.where(F.col("rec_id") % every == 0).withColumnRenamed("rec_id", "q_id"), held)
        n = q.count()
        for r in REACHES:
            runs.append((f"minwise_r{r}", n, built, lambda q=q, r=r: minwise.refine(minwise.probe(minwise.reads(minwise.prepare(q, p), p, r), index), q, rows, 0.5)))
        runs.append(("stable", n, built_psl, lambda q=q: stable.search(q, rows, psl, index=tables)))
        runs.append(("linear", n, 0.0, lambda q=q: exact.linear_sets(q, rows, 0.5)))
    out = _times(s, runs)
    for df in held:
        df.unpersist()
    return out


@reg("w03_memory")
def w03(s, d):
    q, rows = lead(s, d)
    v = X.vector_bytes(rows).select(F.explode(F.create_map(*[x for c in ("keyword_bytes", "sparse_bytes", "dense_bytes") for x in (F.lit(c), F.col(c))])).alias("measure", "value"))
    t = rows.agg((F.count("*") * P.groups * 4).alias("minwise_tables"), (F.count("*") * 2346 * 4).alias("stable_tables"))
    return v.unionByName(t.select(F.explode(F.create_map(F.lit("minwise_tables"), F.col("minwise_tables"), F.lit("stable_tables"), F.col("stable_tables"))).alias("measure", "value")))


def _swept(s, d, named: list[dict], settings: list, extra=lambda rows: blocks.folds(rows, P)) -> DataFrame:
    """One row for each setting, with its names; all settings are measured in one reading."""
    columns = {k: F.get(F.array(*[F.lit(n[k]) for n in named]), F.col("setting")) for k in named[0]}
    measures = ("n_located", "accuracy", "effectiveness", "dissimilar")
    return X.summed(measured(s, d, settings, extra), "setting").select(*[c.alias(k) for k, c in columns.items()], *measures)


def _sweep_sql(settings: list[tuple[dict, str, bool]]) -> str:
    """Of each setting: its columns, the SQL of its hits, and whether hits are refined."""
    kept = "FROM (SELECT h.* FROM hits h JOIN truth t ON h.q_id = t.q_id AND h.rec_id = t.rec_id WHERE score >= 0.5)"
    one = "SELECT {named}, n_located, accuracy, effectiveness, dissimilar FROM ({hits}, {truth}, {summed})"
    return " UNION ALL ".join(
        one.format(named=", ".join(f"CAST({v} AS INTEGER) AS {k}" for k, v in named.items()), hits=hits, truth=_TRUTH, summed=_SUM.replace("FROM hits", kept) if refined else _SUM) for named, hits, refined in settings
    )


reg("w04_tables", _sweep_sql([({"groups": n}, probe_sql(0, MinwiseParams(groups=n)), False) for n in (1, 5, 10, 20, 40)]))(
    lambda s, d: _swept(s, d, [{"groups": n} for n in (1, 5, 10, 20, 40)], [("fold", n, P.slots, 0, False) for n in (1, 5, 10, 20, 40)], lambda rows: blocks.folds(rows, MinwiseParams(groups=40)))
)
reg("w05_accuracy", _sweep_sql([({"slots": t, "reach": r}, probe_sql(r, MinwiseParams(slots=t)), False) for t in (257, 10_007) for r in REACHES]))(
    lambda s, d: _swept(s, d, [{"slots": t, "reach": r} for t in (257, 10_007) for r in REACHES], [("fold", P.groups, t, r, False) for t in (257, 10_007) for r in REACHES])
)
reg("w08_effectiveness", _sweep_sql([({"reach": r, "refined": int(t)}, probe_sql(r), t) for r in REACHES for t in (False, True)]))(
    lambda s, d: _swept(s, d, [{"reach": r, "refined": int(t)} for r in REACHES for t in (False, True)], [("fold", P.groups, P.slots, r, t) for r in REACHES for t in (False, True)])
)
#: Variants of the index without recombination; a narrower bucket is the start of a wider one of the same table.
VARIANTS = {"default": P, "element=keyword": MinwiseParams(element="keyword"), "fold=exact": MinwiseParams(fold="exact"), "width=2": MinwiseParams(width=2), "width=8": MinwiseParams(width=8)}


def expanded(q, rows, p, modes) -> list[DataFrame]:
    """The summary of searches with one hop of recombination, for each (mode, pick); every record meets the slots read."""
    truth = containment_truth(q, rows).groupBy("rec_id").agg(F.collect_list("q_id").alias("targets"))
    signs = minwise._cut(minwise.signature(minwise.hashed(rows).select("rec_id", "h"), p).select("rec_id", "sig"))
    asks = minwise._cut(minwise.signature(minwise.hashed(q).select("q_id", "h"), p, key="q_id").select("q_id", "sig"))
    none = F.array().cast("array<bigint>")
    each = minwise._cut(signs.join(truth, "rec_id", "left").select("rec_id", minwise.slots(F.col("sig"), p).alias("fold"), F.coalesce("targets", none).alias("targets")))
    bits = [minwise._cut(blocks.read_bits(minwise.read_lists(asks, signs, p, m, k), p)) for m, k in modes]
    return [X.summed(blocks.per_query_of_bits(b, each, p)) for b in bits]


@reg("w12_ablations")
def w12(s, d):
    variants = {f"fold{i}": p for i, p in enumerate(VARIANTS.values())}
    settings = [(f, p.groups, None if p.fold == "exact" else p.slots, 0, False) for f, p in variants.items()]
    out = [_swept(s, d, [{"setting": v} for v in VARIANTS], settings, lambda rows: blocks.folds_of(rows, variants))]
    modes = [(m, k) for m in ("within", "across") for k in ("pool", "position")]
    for (m, k), one in zip(modes, expanded(*lead(s, d), P, modes), strict=True):
        out.append(one.select(F.lit(f"expand={m}/{k}").alias("setting"), "n_located", "accuracy", "effectiveness", "dissimilar"))
    return union(out)


@reg("w06_perturbation")
def w06(s, d):
    """Share of records found from a copy with j tenths of its keywords replaced, by range: every id divisible by 50."""
    rows = V.full_documents(s, d)
    each = rows.where("rec_id % 50 = 0").select("rec_id", "keywords", F.explode(F.sequence(F.lit(0), F.lit(9))).alias("j"))
    changed = F.transform("keywords", lambda k, i: F.when(i * 10 < F.col("j") * F.size("keywords"), F.concat(F.lit("FRESH"), F.col("rec_id"), F.lit("X"), F.col("j"), F.lit("X"), i)).otherwise(k))
    asks = each.select((F.col("rec_id") * 10 + F.col("j")).alias("q_id"), changed.alias("keywords"), "j", F.col("rec_id").alias("origin"))
    p = P.sized(rows.count())
    index = minwise.build(rows, p)
    out = []
    for r in REACHES:
        found = minwise.probe(minwise.reads(minwise.prepare(asks.select("q_id", "keywords"), p), p, r), index)
        hit = asks.join(found, (asks["q_id"] == found["q_id"]) & (F.col("origin") == F.col("rec_id")), "left")
        out.append(hit.groupBy(F.lit(r).alias("reach"), F.round(1 - F.col("j") / 10, 1).alias("similarity")).agg(F.round(F.avg(F.col("rec_id").isNotNull().cast("double")), 6).alias("found")))
    return union(out)


_BAND = "SELECT '{m}' AS measure, CAST({r} AS INTEGER) AS reach, CAST(floor(score * 10 + 1e-9) AS INTEGER) AS band, count(*) AS n, count(h.rec_id) AS located, round(count(h.rec_id) / count(*), 6) AS share FROM ({hits}, t AS (SELECT q_id, rec_id, {sim} AS score FROM q, r WHERE q_id <> rec_id) SELECT t.*, h.rec_id AS hit FROM t LEFT JOIN hits h ON h.q_id = t.q_id AND h.rec_id = t.rec_id WHERE score >= 0.01) GROUP BY ALL".replace("count(h.rec_id)", "count(hit)")
_JAC = f"({SHARED} / (len(q_kw) + len(kw) - {SHARED}))"


@reg("w07_bands", " UNION ALL ".join(_BAND.format(m=m, r=r, sim=sim, hits=probe_sql(r)) for m, sim in (("containment", SIM), ("jaccard", _JAC)) for r in REACHES))
def w07(s, d):
    """Share located by similarity band, for containment and for resemblance."""
    reach = F.get(F.array(*[F.lit(r) for r in REACHES]), F.col("setting"))
    return banded(s, d, ["containment", "jaccard"], REACHES).select("measure", reach.alias("reach"), "band", "n", "located", "share")


@reg("w09_stable_memory")
def w09(s, d):
    v = X.vector_bytes(V.full_documents(s, d))
    return v.select(F.explode(F.create_map(F.lit("vectors"), F.col("dense_bytes"), F.lit("tables"), F.col("n") * 2346 * 4, F.lit("families"), F.col("vocabulary") * 2346 * 69 * 4)).alias("object", "n_bytes"))


@reg("w10_adaptivity", f"WITH {RECORDS}, k AS (SELECT rec_id, unnest(kw) AS k FROM r), vo AS (SELECT k, row_number() OVER (ORDER BY k) AS i FROM (SELECT DISTINCT k FROM k WHERE rec_id % 10 < 9)), vn AS (SELECT k, row_number() OVER (ORDER BY k) AS i FROM (SELECT DISTINCT k FROM k)) SELECT 'minwise' AS scheme, CAST(20 * count(*) FILTER (WHERE rec_id % 10 = 9) AS BIGINT) AS added, CAST(0 AS BIGINT) AS changed FROM r UNION ALL SELECT 'stable', CAST(0 AS BIGINT), count(DISTINCT rec_id) FROM k JOIN vo USING (k) JOIN vn USING (k) WHERE rec_id % 10 < 9 AND vo.i <> vn.i")
def w10(s, d):
    """Rows written or changed when a tenth of the records is added: min-wise index against global vectors."""
    rows = V.full_documents(s, d)
    old = rows.where("rec_id % 10 < 9")
    kmi = X.maintenance_rows(minwise.build(old, P), minwise.append(minwise.build(old, P), rows.where("rec_id % 10 = 9"), P)).select(F.lit("minwise").alias("scheme"), "added", F.col("removed").alias("changed"))
    psl = stable.rebuild_report(stable.binary_vectors(old, stable.vocabulary(old)), stable.binary_vectors(old, stable.vocabulary(rows)))
    return kmi.unionByName(psl.select(F.lit("stable").alias("scheme"), F.lit(0).cast("bigint").alias("added"), F.col("n_changed").alias("changed")))


@reg("w13_near_duplicates")
def w13(s, d):
    """Near duplicates among whole documents: pairs of class representatives; see the membership query."""
    return minwise.self_join(V.full_documents(s, d), MinwiseParams(slots=None), 0.8, least_votes=2).withColumn("sim", F.round("sim", 6))


reg("w13_membership", "WITH rec AS (SELECT doc_id AS rec_id, list_distinct(regexp_extract_all(upper(replace(text, 'ß', 'ss')), '[\\p{L}\\p{N}]+')) AS kw FROM documents WHERE text IS NOT NULL) SELECT rec_id, sha1(array_to_string(list_sort(kw), '|')) AS cls FROM rec WHERE len(kw) > 0")(lambda s, d: minwise.classes_of(V.full_documents(s, d)))


@reg("w14_passages")
def w14(s, d):
    """Benchmark passages as queries against windows of document keywords."""
    items = V.records(V.table(s, d, "benchmark"), "item_id", "text").withColumnRenamed("rec_id", "q_id")
    tokens = F.regexp_extract_all(F.upper(F.replace(F.col("text"), F.lit("ß"), F.lit("ss"))), F.lit(r"[\p{L}\p{N}]+"), F.lit(0))
    docs = V.table(s, d, "documents").where("text is not null").select("doc_id", tokens.alias("t"))
    size, stride = 40, 20
    win = docs.select("doc_id", F.posexplode(F.transform(F.sequence(F.lit(0), F.greatest(F.floor((F.size("t") - 1) / stride).cast("int"), F.lit(0))), lambda i: F.array_distinct(F.slice(F.col("t"), i * stride + 1, size)))).alias("w", "keywords"))
    rows = win.where(F.size("keywords") > 0).select(F.struct("doc_id", "w").alias("rec_id"), "keywords")
    p = MinwiseParams(width=2)
    found = minwise.search(items, rows, p, tau=0.4)
    return found.groupBy("q_id", F.col("rec_id.doc_id").alias("doc_id")).agg(F.round(F.max("sim"), 6).alias("containment"))


def _found_sql(records: str) -> str:
    return f"{index_sql(records=records)}, {ASKED}, qs AS (SELECT q_id, tbl, slot FROM q JOIN idx ON q_id = rec_id), hits AS (SELECT q_id, i.rec_id, count(DISTINCT i.tbl) AS votes FROM qs JOIN idx i ON qs.tbl = i.tbl AND qs.slot = i.slot GROUP BY 1, 2) SELECT h.q_id, h.rec_id, votes, round({SIM}, 6) AS sim FROM hits h JOIN q USING (q_id) JOIN r USING (rec_id) WHERE {SIM} >= 0.5"


def _structured(name, view, records):
    def run(s, d):
        rows = view(s, d)
        return minwise.search(V.every_50th(rows), rows, P, tau=0.5).withColumn("sim", F.round("sim", 6))

    Q[name] = run
    O[name] = _found_sql(records)


def _fields_sql(key: str, fields: list[str], source: str) -> str:
    every = ", ".join(f"regexp_extract_all(upper(replace({f}, 'ß', 'ss')), '{WORD}')" for f in fields)
    return f"r AS (SELECT CAST({key} AS BIGINT) AS rec_id, list_distinct(flatten([{every}])) AS kw FROM {source})"


_structured("w15_customers", V.customers, _fields_sql("c_custkey", ["c_name", "c_mktsegment", "n_name", "r_name"], "customer JOIN nation ON c_nationkey = n_nationkey JOIN region ON n_regionkey = r_regionkey"))
_structured("w15_parts", V.parts, _fields_sql("p_partkey", ["p_name", "p_brand", "p_type", "CAST(p_size AS VARCHAR)"], "part"))
_structured("w15_suppliers", V.suppliers, _fields_sql("s_suppkey", ["s_name", "n_name", "r_name"], "supplier JOIN nation ON s_nationkey = n_nationkey JOIN region ON n_regionkey = r_regionkey"))
_structured("w15_orders", V.orders, _fields_sql("o_orderkey", ["o_orderstatus", "o_orderpriority", "strftime(o_orderdate, '%Y-%m-%d')", "'CUSTOMER' || o_custkey"], "orders"))
_structured("w17_conversations", V.conversations, f"rec AS (SELECT conv_id AS rec_id, {kw_sql('text')} AS kw FROM (SELECT conv_id, string_agg(text, ' ' ORDER BY turn, text) AS text FROM conversations GROUP BY 1)), r AS (SELECT rec_id, kw FROM rec WHERE len(kw) > 0)")


@reg("w16_sessions")
def w16(s, d):
    """Sessions of events as records."""
    e = V.table(s, d, "events").groupBy("user_id", F.session_window("ts", "1 day")).agg(F.array_sort(F.collect_set("event_type")).alias("types"), F.min("event_id").alias("rec_id"))
    rows = e.select("rec_id", field_keywords([F.array_join("types", " "), F.concat(F.lit("user"), F.col("user_id"))]).alias("keywords"))
    return minwise.search(V.every_50th(rows), rows, P, tau=0.5).groupBy("q_id").agg(F.count("*").alias("n"))


@reg("w18_labels")
def w18(s, d):
    """Do neighbours share the label: nearest vectors by label, found documents by quality."""
    p = V.table(s, d, "embeddings").select(F.col("vec_id").cast("bigint").alias("vec_id"), "label")
    near = exact.linear(asked(s, d), points(s, d), k=5).join(p, "vec_id").join(p.select(F.col("vec_id").alias("q_id"), F.col("label").alias("own")), "q_id")
    v = near.agg(F.lit("embeddings").alias("data"), F.count("*").alias("n"), F.round(F.avg((F.col("label") == F.col("own")).cast("double")), 6).alias("agree"))
    lab = V.table(s, d, "labels").select("doc_id", "quality")
    hits = without_self(minwise.search(*lead(s, d), P, tau=0.5)).join(lab.select(F.col("doc_id").alias("rec_id"), "quality"), "rec_id").join(lab.select(F.col("doc_id").alias("q_id"), F.col("quality").alias("own")), "q_id")
    return v.unionByName(hits.agg(F.lit("documents").alias("data"), F.count("*").alias("n"), F.round(F.avg((F.col("quality") == F.col("own")).cast("double")), 6).alias("agree")))


@reg("w19_baskets", _found_sql("r AS (SELECT l_orderkey AS rec_id, list_distinct(list('P' || l_partkey)) AS kw FROM lineitem GROUP BY 1)"))
def w19(s, d):
    li = V.table(s, d, "lineitem").groupBy(F.col("l_orderkey").alias("rec_id")).agg(F.collect_set(F.concat(F.lit("P"), F.col("l_partkey"))).alias("keywords"))
    return minwise.search(V.every_50th(li), li, P, tau=0.5).withColumn("sim", F.round("sim", 6))
