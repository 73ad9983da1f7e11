"""Registered queries of p-stable hashing, exact baselines, classical indexes and codes on the given tables."""

from __future__ import annotations

from pyspark.sql import functions as F

from ..functions import similarity as S
from ..params import MinwiseParams, StableParams
from ..sources import views as V
from . import codes, exact, minwise, stable, trees
from .kmi_queries import RECORDS, ASKED, SHARED, SIM

Q: dict = {}
O: dict[str, str] = {}
#: Unit vectors are never nearer than about 1: the radius keeps about 1% of the pairs.
RADIUS, K, TAU = 1.19, 5, 0.5
PSL = StableParams()


def points(spark, d):
    return V.table(spark, d, "embeddings").select(F.col("vec_id").cast("bigint").alias("vec_id"), F.col("embedding").cast("array<double>").alias("vec"))


def asked(spark, d):
    return V.every_50th(points(spark, d), "vec_id")


def _rounded(df, name="dist"):
    return df.withColumn(name, F.round(name, 6))


_E = "e AS (SELECT vec_id, CAST(embedding AS DOUBLE[]) AS v FROM embeddings), eq AS (SELECT vec_id AS q_id, v AS qv FROM e WHERE vec_id % 50 = 0), d AS (SELECT q_id, vec_id, list_distance(qv, v) AS dist FROM eq JOIN e ON q_id <> vec_id)"
WITHIN = f"WITH {_E} SELECT q_id, vec_id, round(dist, 6) AS dist FROM d WHERE dist <= {RADIUS}"
NEAREST = f"WITH {_E} SELECT q_id, vec_id, round(dist, 6) AS dist FROM (SELECT *, row_number() OVER (PARTITION BY q_id ORDER BY dist, vec_id) AS n FROM d) WHERE n <= {K}"
SEARCHES = {
    "exact_linear_radius": lambda q, p: exact.linear(q, p, radius=RADIUS),
    "kd_search": lambda q, p: trees.kd(q, p, RADIUS),
    "bdd_search": lambda q, p: trees.box_minus_box(q, p, RADIUS),
    "rtree_search": lambda q, p: trees.boxes(q, p, RADIUS),
    "srtree_search": lambda q, p: trees.boxes(q, p, RADIUS, sphere=True),
    "atree_search": lambda q, p: trees.boxes(q, p, RADIUS, quantise=6),
    "sstree_search": lambda q, p: trees.spheres(q, p, RADIUS),
    "mtree_search": lambda q, p: trees.pivots(q, p, RADIUS),
    "vptree_search": lambda q, p: trees.pivots(q, p, RADIUS, kind="vantage"),
    "refpoint_search": lambda q, p: trees.pivots(q, p, RADIUS, kind="reference"),
    "va_search": lambda q, p: trees.vector_approx(q, p, RADIUS),
}
for _name, _fn in SEARCHES.items():
    Q[_name] = lambda spark, d, f=_fn: _rounded(f(asked(spark, d), points(spark, d)))
    O[_name] = WITHIN
Q["exact_knn"] = lambda spark, d: _rounded(exact.linear(asked(spark, d), points(spark, d), k=K))
Q["kd_knn"] = lambda spark, d: _rounded(trees.knn(asked(spark, d), points(spark, d), K))
O["exact_knn"] = O["kd_knn"] = NEAREST

Q["exact_linear_containment"] = lambda spark, d: _rounded(exact.linear_sets(V.every_50th(V.full_documents(spark, d)), V.full_documents(spark, d), TAU), "score")
O["exact_linear_containment"] = f"WITH {RECORDS}, {ASKED} SELECT q_id, rec_id, round({SIM}, 6) AS score FROM q, r WHERE {SIM} >= {TAU}"
Q["exact_linear_jaccard"] = lambda spark, d: _rounded(exact.linear_sets(V.every_50th(V.full_documents(spark, d)), V.full_documents(spark, d), TAU, S.jaccard), "score")
_J = f"({SHARED} / (len(q_kw) + len(kw) - {SHARED}))"
O["exact_linear_jaccard"] = f"WITH {RECORDS}, {ASKED} SELECT q_id, rec_id, round({_J}, 6) AS score FROM q, r WHERE {_J} >= {TAU}"
Q["exact_linear_distance"] = lambda spark, d: _rounded(exact.linear_set_distance(V.every_50th(V.full_documents(spark, d)), V.full_documents(spark, d), 3.0))
_D = f"sqrt(CAST(len(q_kw) + len(kw) - 2 * {SHARED} AS DOUBLE))"
O["exact_linear_distance"] = f"WITH {RECORDS}, {ASKED} SELECT q_id, rec_id, round({_D}, 6) AS dist FROM q, r WHERE {_D} <= 3"

_VOC = "voc AS (SELECT k AS keyword, row_number() OVER (ORDER BY encode(k)) - 1 AS dim FROM (SELECT DISTINCT unnest(kw) AS k FROM r))"
Q["psl_vocab"] = lambda spark, d: stable.vocabulary(V.full_documents(spark, d))
O["psl_vocab"] = f"WITH {RECORDS}, {_VOC} SELECT keyword, dim FROM voc"


def _vectors(spark, d):
    rows = V.full_documents(spark, d)
    return stable.binary_vectors(rows, stable.vocabulary(rows)).select("rec_id", F.array_join(F.col("dims").cast("array<string>"), ",").alias("dims"))


Q["psl_vectors"] = _vectors
O["psl_vectors"] = f"WITH {RECORDS}, {_VOC} SELECT rec_id, string_agg(CAST(dim AS VARCHAR), ',' ORDER BY dim) AS dims FROM (SELECT rec_id, unnest(kw) AS keyword FROM r) JOIN voc USING (keyword) GROUP BY rec_id"


def _rebuild(spark, d):
    rows = V.full_documents(spark, d)
    old = rows.where("rec_id % 10 < 9")
    return stable.rebuild_report(stable.binary_vectors(old, stable.vocabulary(old)), stable.binary_vectors(old, stable.vocabulary(rows)))


Q["psl_rebuild"] = _rebuild
_OLD = "old AS (SELECT * FROM r WHERE rec_id % 10 < 9), v1 AS (SELECT k AS keyword, row_number() OVER (ORDER BY encode(k)) - 1 AS dim FROM (SELECT DISTINCT unnest(kw) AS k FROM old)), o AS (SELECT rec_id, unnest(kw) AS keyword FROM old)"
O["psl_rebuild"] = f"WITH {RECORDS}, {_VOC}, {_OLD} SELECT count(*) AS n_records, CAST(sum(CASE WHEN a.d <> b.d THEN 1 ELSE 0 END) AS BIGINT) AS n_changed FROM (SELECT rec_id, list(dim ORDER BY dim) AS d FROM o JOIN v1 USING (keyword) GROUP BY 1) a JOIN (SELECT rec_id, list(dim ORDER BY dim) AS d FROM o JOIN voc USING (keyword) GROUP BY 1) b USING (rec_id)"

HASHED = StableParams(coords="hashed")
PAIRS = StableParams(coords="hashed", combine="pairs")
SCALED = StableParams(coords="hashed", scale_by_radius=True, width=4)


def _psl(p, refine=True):
    def run(spark, d):
        rows = V.full_documents(spark, d)
        found = stable.search(V.every_50th(rows), rows, p, refine)
        return _rounded(found) if refine else found

    return run


Q["psl_slots"] = lambda spark, d: stable.build(V.full_documents(spark, d), HASHED)
Q["psl_probe"] = _psl(HASHED, refine=False)
Q["psl_refined"] = _psl(PSL)
Q["psl_refined_hashed"] = _psl(HASHED)
Q["psl_refined_pairs"] = _psl(PAIRS)
Q["psl_refined_scaled"] = _psl(SCALED)
DENSE = StableParams(groups=20, width=4, w=1.0, radius=RADIUS)
Q["psl_dense"] = lambda spark, d: _rounded(stable.search_dense(asked(spark, d), points(spark, d).withColumnRenamed("vec_id", "rec_id"), DENSE))
Q["hadamard_project"] = lambda spark, d: _rounded(stable.search_dense(asked(spark, d), points(spark, d).withColumnRenamed("vec_id", "rec_id"), DENSE, "hadamard"))
SINGLE = StableParams(groups=8, width=8, w=1.0)
Q["collision_count"] = lambda spark, d: stable.count_collisions(asked(spark, d), points(spark, d).withColumnRenamed("vec_id", "rec_id"), SINGLE, 32)
Q["collision_count_widened"] = lambda spark, d: stable.count_collisions(asked(spark, d), points(spark, d).withColumnRenamed("vec_id", "rec_id"), SINGLE, 48, widen=1)


def _hamming(make):
    def run(spark, d):
        coded = make(points(spark, d))
        q = V.every_50th(coded, "vec_id")
        return codes.hamming_search(q, coded, 6)

    return run


Q["spectral_codes"] = _hamming(codes.spectral)
Q["kernel_codes"] = _hamming(codes.kernelised)


def _pairs(spark, d):
    """Candidates of the min-wise index with both signatures."""
    p = MinwiseParams()
    sig = minwise.signature(V.full_documents(spark, d), p)
    q = sig.where("rec_id % 50 = 0").select(F.col("rec_id").alias("q_id"), F.col("sig"), F.col("keywords").alias("qk"))
    index = sig.select("rec_id", F.posexplode(minwise.slots(F.col("sig"), p)).alias("tbl", "slot"))
    cands = minwise.probe(minwise.reads(q, p), index).select("q_id", "rec_id")
    return cands.join(q.withColumnRenamed("sig", "sig_a"), "q_id").join(sig.select("rec_id", F.col("sig").alias("sig_b"), "keywords"), "rec_id")


Q["bayes_prune"] = lambda spark, d: codes.bayes_prune(_pairs(spark, d), TAU).select("q_id", "rec_id", F.round("estimate", 6).alias("estimate"))
Q["bayes_lite"] = lambda spark, d: codes.bayes_prune(_pairs(spark, d), TAU).select("q_id", "rec_id", F.round(S.jaccard(F.col("qk"), F.col("keywords")), 6).alias("sim")).where(F.col("sim") >= TAU)


def _ml(spark, d):
    """The library's random projections on the same points: approximate neighbours of the query set."""
    from pyspark.ml.feature import BucketedRandomProjectionLSH
    from pyspark.ml.functions import array_to_vector

    rows = points(spark, d).select("vec_id", array_to_vector("vec").alias("features"))
    model = BucketedRandomProjectionLSH(inputCol="features", outputCol="hashes", bucketLength=1.0, numHashTables=8, seed=3).fit(rows)
    q = rows.where("vec_id % 50 = 0")
    found = model.approxSimilarityJoin(q, rows, RADIUS, distCol="dist").where("datasetA.vec_id <> datasetB.vec_id")
    return found.select(F.col("datasetA.vec_id").alias("q_id"), F.col("datasetB.vec_id").alias("vec_id"), F.round("dist", 6).alias("dist"))


Q["psl_library"] = _ml


def stable_sql(p: StableParams) -> str:
    """(tbl, slot, mark, rec_id) of every record as table `places`: the families and forms stand in it as values."""
    n_groups, width = stable.n_functions(p)
    fam, shift = stable.family(p.seed, n_groups * width)
    fns = ", ".join(f"({i}, {a}, {b}, {c}, {e}, {float(s)!r})" for i, ((a, b, c, e), s) in enumerate(zip(fam.tolist(), shift.tolist(), strict=True)))
    forms = ", ".join(f"({t}, {fn}, {one}, {two})" for t, b in enumerate(stable.buckets(p)) for fn, one, two in zip(b, *stable.fold_forms(p.seed, t, len(b)).tolist(), strict=True))
    own = f"{_VOC}, coord AS (SELECT keyword AS k, dim AS x FROM voc)" if p.coords == "vocabulary" else "coord AS (SELECT k, CAST('0x' || substr(sha1(k), 1, 8) AS BIGINT) & 2147483647 AS x FROM (SELECT DISTINCT unnest(kw) AS k FROM r))"
    scale = p.radius if p.scale_by_radius else 1.0
    return (
        f"WITH {RECORDS}, {own}, fns(fn, a, b, c, e, shift) AS (VALUES {fns}), forms(tbl, fn, one, two) AS (VALUES {forms}), "
        "z AS (SELECT k, fn, sqrt(-2 * ln(((x * a + b) % 2147483647 + 1) / 2147483648.0::DOUBLE)) * cos(2 * pi() * (((x * c + e) % 2147483647 + 1) / 2147483648.0::DOUBLE)) AS z FROM coord, fns), "
        "total AS (SELECT rec_id, fn, sum(z) AS total FROM (SELECT rec_id, unnest(kw) AS k FROM r) JOIN z USING (k) GROUP BY 1, 2), "
        f"cells AS (SELECT rec_id, fn, CAST(floor((total / {scale}::DOUBLE + shift::DOUBLE * {p.w}) / {p.w}) AS BIGINT) AS cell FROM total JOIN fns USING (fn)), "
        "places AS (SELECT CAST(tbl AS INTEGER) AS tbl, CAST(sum(((cell % 2147483647 + 2147483647) % 2147483647 * one) % 2147483647) % 2147483647 AS BIGINT) % "
        f"{p.slots} AS slot, CAST(sum(((cell % 2147483647 + 2147483647) % 2147483647 * two) % 2147483647) % 2147483647 AS BIGINT) AS mark, rec_id FROM cells JOIN forms USING (fn) GROUP BY tbl, rec_id), "
        f"{ASKED}, near AS (SELECT o.rec_id AS q_id, i.rec_id, count(*) AS votes FROM places o JOIN places i ON o.tbl = i.tbl AND o.slot = i.slot AND o.mark = i.mark WHERE o.rec_id % 50 = 0 GROUP BY 1, 2)"
    )


O["psl_slots"] = f"{stable_sql(HASHED)} SELECT tbl, slot, mark, rec_id FROM places"
O["psl_probe"] = f"{stable_sql(HASHED)} SELECT q_id, rec_id, votes FROM near"
for _name, _p in (("psl_refined", PSL), ("psl_refined_hashed", HASHED), ("psl_refined_pairs", PAIRS), ("psl_refined_scaled", SCALED)):
    O[_name] = f"{stable_sql(_p)} SELECT q_id, near.rec_id, votes, round({_D}, 6) AS dist FROM near JOIN q USING (q_id) JOIN r ON r.rec_id = near.rec_id WHERE {_D} <= {_p.radius}"
