"""Worked examples, invariants and plans of the min-wise index and its rivals."""

import math
import random
import re
from itertools import permutations

import pytest
from pyspark.sql import functions as F

from kindred.functions import similarity as S
from kindred.functions.tokens import keyword_hash, keywords
from kindred.operators import codes, exact, minwise, self_pairs, stable, trees
from kindred.params import MinwiseParams, StableParams, next_prime
from kindred.plans import inspect

P = MinwiseParams(slots=1009)


def one(spark, column):
    return spark.range(1).select(column.alias("x")).first()["x"]


def letters(text):
    return F.array(*[F.lit(c) for c in text])


def records(spark, sets):
    return spark.createDataFrame([(i, list(s)) for i, s in sets.items()], "rec_id bigint, keywords array<string>")


def test_distances_and_overlaps(spark):
    assert one(spark, S.set_distance(letters("abcd"), letters("cdef"))) == 2
    assert one(spark, S.set_distance(letters("abcd"), letters("abdg"))) == pytest.approx(math.sqrt(2))
    assert one(spark, S.containment(letters("abcd"), letters("abed"))) == 0.75
    assert one(spark, S.euclidean(F.array(F.lit(0.0), F.lit(3.0)), F.array(F.lit(4.0), F.lit(0.0)))) == 5


def test_minimum_under_listed_orders(spark):
    order = letters("dfbeac")
    assert one(spark, S.explicit_min(letters("abc"), order)) == "b"
    assert one(spark, S.explicit_min(letters("bcd"), order)) == "d"
    agree = sum(next(x for x in o if x in "abc") == next(x for x in o if x in "bcd") for o in permutations("abcdef"))
    assert agree == 360


def test_keywords_fold_case_and_keep_zeros(spark):
    found = one(spark, keywords(F.lit("Ada | lee STRASSE Straße 0417 ada")))
    assert found == ["ADA", "LEE", "STRASSE", "0417"]
    assert len({one(spark, keyword_hash(F.lit(k))) for k in found}) == 4
    assert all(0 <= one(spark, keyword_hash(F.lit(k))) < 2**31 for k in found)


def test_four_records_containment(spark):
    sets = {1: "hijklm", 2: "nocdf", 3: "pbckefg", 4: "qirkstu"}
    q = spark.createDataFrame([(0, list("abcdefg"))], "q_id bigint, keywords array<string>")
    at = lambda tau: {r["rec_id"] for r in exact.linear_sets(q, records(spark, sets), tau).collect()}
    assert at(0.25) == {2, 3} and at(0.5) == {3}


def test_engines_and_merge_agree(spark):
    rows = records(spark, {1: ["A", "B", "C"], 2: ["C", "D"], 3: ["X"]})
    for element in ("value", "keyword"):
        p = MinwiseParams(groups=5, width=3, element=element)
        got = [{r["rec_id"]: list(r["sig"]) for r in minwise.signature(rows, p, e).collect()} for e in ("expr", "agg", "arrow")]
        assert got[0] == got[1] == got[2]
    p = MinwiseParams(groups=5, width=3)
    s = {r["rec_id"]: r["sig"] for r in minwise.signature(records(spark, {1: "AB", 2: "BC", 3: "ABC"}), p).collect()}
    assert [min(a, b) for a, b in zip(s[1], s[2], strict=True)] == s[3]


def test_keyword_element_cancels_for_one_keyword(spark):
    index = minwise.build(records(spark, {1: ["ONLY"]}), MinwiseParams(element="keyword"))
    assert {r["slot"] for r in index.collect()} == {0}


def test_search_invariants(spark):
    base = [f"K{i}" for i in range(12)]
    sets = {i: base[: 12 - i % 6] + [f"N{i}{j}" for j in range(i % 6)] for i in range(60)}
    rows = records(spark, sets)
    q = rows.where("rec_id < 5").withColumnRenamed("rec_id", "q_id")
    pairs = lambda df: {(r["q_id"], r["rec_id"]) for r in df.collect()}
    found = [pairs(minwise.search(q, rows, P, reach=r)) for r in (0, 8, 16)]
    assert found[0] <= found[1] <= found[2]
    assert {(i, i) for i in range(5)} <= found[0]
    theta = minwise.probe_theta(minwise.prepare(q, P), minwise.build(rows, P), P, 8)
    assert pairs(theta) == found[1]
    for mode in ("within", "across"):
        assert found[0] <= pairs(minwise.search(q, rows, P, expand_mode=mode))
    assert pairs(minwise.search(q, rows, P, tau=0.5)) <= found[0]


def test_upkeep_equals_rebuild(spark):
    rows = records(spark, {i: [f"W{i % 7}", f"V{i}"] for i in range(40)})
    built = minwise.append(minwise.build(rows.where("rec_id < 30"), P), rows.where("rec_id >= 30"), P)
    assert built.exceptAll(minwise.build(rows, P)).isEmpty()
    gone = minwise.delete(built, rows.where("rec_id % 3 = 0"))
    assert gone.exceptAll(minwise.build(rows.where("rec_id % 3 <> 0"), P)).isEmpty()


def test_range_probe_is_an_equi_join(spark):
    rows = records(spark, {i: [f"W{i}"] for i in range(20)})
    q = rows.withColumnRenamed("rec_id", "q_id")
    assert inspect.has_slot_equi_join(minwise.probe(minwise.reads(minwise.prepare(q, P), P, 8), minwise.build(rows, P)))
    assert inspect.exchanges(minwise.build(rows, P)) == 0


def test_average_collision_is_the_similarity(spark):
    rows = records(spark, {1: [f"a{i}" for i in range(12)], 2: [f"a{i}" for i in range(4, 16)]})
    hits = []
    for seed in range(10):
        s = {r["rec_id"]: r["sig"] for r in minwise.signature(rows, MinwiseParams(seed=seed)).collect()}
        hits += [a == b for a, b in zip(s[1], s[2], strict=True)]
    assert abs(sum(hits) / len(hits) - 0.5) < 4 * math.sqrt(0.25 / len(hits)) + 0.02


def test_vocabulary_and_rebuild(spark):
    rows = records(spark, {1: ["B", "C"], 2: ["C", "D"]})
    v = {r["keyword"]: r["dim"] for r in stable.vocabulary(rows).collect()}
    assert v == {"B": 0, "C": 1, "D": 2}
    more = rows.unionByName(records(spark, {3: ["A"]}))
    report = stable.rebuild_report(stable.binary_vectors(rows, stable.vocabulary(rows)), stable.binary_vectors(rows, stable.vocabulary(more))).first()
    assert (report["n_records"], report["n_changed"]) == (2, 2)


def test_stable_search_finds_equal_sets(spark):
    rows = records(spark, {1: list("abcdefg"), 2: list("abhdij"), 3: list("klcmno"), 4: list("pqrmst")})
    q = spark.createDataFrame([(0, list("abhdij"))], "q_id bigint, keywords array<string>")
    for combine in ("independent", "pairs"):
        got = {r["rec_id"]: r["dist"] for r in stable.search(q, rows, StableParams(groups=12, width=4, combine=combine)).collect()}
        assert got[2] == 0 and set(got) <= {1, 2}


@pytest.mark.parametrize("kind", ["kd", "bdd", "r", "sr", "a", "ss", "m", "vp", "ref", "va", "knn"])
def test_indexes_equal_the_linear_scan(spark, kind):
    import numpy as np

    x = np.random.default_rng(1).uniform(-1, 1, (300, 4))
    pts = spark.createDataFrame([(i, [float(v) for v in r]) for i, r in enumerate(x)], "vec_id bigint, vec array<double>")
    q = pts.where("vec_id < 12").withColumnRenamed("vec_id", "q_id")
    r = 0.5
    search = {
        "kd": lambda: trees.kd(q, pts, r, 20), "bdd": lambda: trees.box_minus_box(q, pts, r, 40), "r": lambda: trees.boxes(q, pts, r), "sr": lambda: trees.boxes(q, pts, r, sphere=True),
        "a": lambda: trees.boxes(q, pts, r, quantise=4), "ss": lambda: trees.spheres(q, pts, r), "m": lambda: trees.pivots(q, pts, r), "vp": lambda: trees.pivots(q, pts, r, "vantage"),
        "ref": lambda: trees.pivots(q, pts, r, "reference"), "va": lambda: trees.vector_approx(q, pts, r), "knn": lambda: trees.knn(q, pts, 5, 20),
    }
    want = exact.linear(q, pts, k=5) if kind == "knn" else exact.linear(q, pts, radius=r)
    pairs = lambda df: {(a["q_id"], a["vec_id"]) for a in df.collect()}
    assert pairs(search[kind]()) == pairs(want)


def test_hamming_bands_lose_nothing(spark):
    import random

    rng = random.Random(4)
    c = [(i, rng.getrandbits(16)) for i in range(120)]
    coded = spark.createDataFrame(c, "vec_id bigint, code bigint")
    got = {(r["q_id"], r["vec_id"]) for r in codes.hamming_search(coded.withColumnRenamed("vec_id", "q_id"), coded, 3, 16).collect()}
    assert got == {(a, b) for a, x in c for b, y in c if a != b and (x ^ y).bit_count() <= 3}


def test_linear_scans_answer_batches_of_any_size(spark, monkeypatch):
    from kindred.sources import views as V

    rows = records(spark, {i: f"{chr(97 + i % 5)}{chr(98 + i % 3)}z" for i in range(120)})
    q = rows.withColumnRenamed("rec_id", "q_id")
    want = exact.linear_sets(q, rows, 0.5).count()
    monkeypatch.setattr(exact, "MOST_QUERIES", 3)
    assert exact.linear_sets(q, rows, 0.5).count() == want > 120
    assert [r["q_id"] for r in V.every_50th(rows).orderBy("q_id").collect()] == [0, 50, 100]


def test_whole_documents_are_searched_not_their_openings(spark, tmp_path):
    from kindred.catalogue import QUERIES

    body = [f"w{i}" for i in range(60)]
    opening = [f"o{i}" for i in range(11)]
    texts = {0: opening + body, 1: [f"c{i}" for i in range(11)] + body, 2: opening + [f"x{i}" for i in range(60)], 50: body, 51: [f"z{i}" for i in range(30)]}
    spark.createDataFrame([(i, " ".join(w)) for i, w in texts.items()], "doc_id bigint, text string").write.parquet(str(tmp_path / "documents.parquet"))
    share = lambda a, b: len(set(texts[a]) & set(texts[b])) / len(texts[a])
    want = {(q, r): round(share(q, r), 6) for q in (0, 50) for r in texts if share(q, r) >= 0.5}
    for name, score in (("exact_linear_containment", "score"), ("kmi_refined", "sim")):
        got = {(r["q_id"], r["rec_id"]): round(r[score], 6) for r in QUERIES[name](spark, str(tmp_path)).collect()}
        if name == "kmi_refined":  # a record is found without itself or with it, as in kmi_refined
            want, got = ({k: v for k, v in x.items() if k[0] != k[1]} for x in (want, got))
        assert got == want and (0, 1) in got and (0, 2) not in got, name


def test_two_hops_equal_a_loop_by_hand(spark):
    """Hits of the first recombination are recombined once more, those of before are not."""
    rows = spark.createDataFrame([(i, [f"K{(i // 4) * 3 + j}" for j in range(8)] + [f"X{i}"]) for i in range(60)], "rec_id bigint, keywords array<string>")
    p = MinwiseParams(groups=6, width=2, slots=257)
    prepared = minwise.prepare(rows.where("rec_id % 20 = 0").withColumnRenamed("rec_id", "q_id"), p)
    index, signatures = minwise.build(rows, p), minwise.signature(rows, p)
    slots: dict = {}
    for r in index.collect():
        slots.setdefault((r["tbl"], r["slot"]), set()).add(r["rec_id"])
    met = lambda looked: {(r["q_id"], x, r["tbl"]) for r in looked.collect() for x in slots.get((r["tbl"], r["slot"]), ())}
    found = met(minwise.reads(prepared, p))
    frontier, sizes = found, []
    for _ in range(2):
        base = spark.createDataFrame(sorted(frontier), "q_id bigint, rec_id bigint, tbl int")
        fresh = met(minwise.recombined(prepared, base, signatures, p, "within", "pool"))
        known = {(q, x) for q, x, _ in found}
        frontier = {f for f in fresh if f[:2] not in known}
        found = found | fresh
        sizes.append(len({f[:2] for f in found}))
    assert sizes[1] > sizes[0]
    votes: dict = {}
    for q, x, _ in found:
        votes[q, x] = votes.get((q, x), 0) + 1
    got = minwise.expand(prepared, index, signatures, p, "within", hops=2).collect()
    assert {(r["q_id"], r["rec_id"]): r["votes"] for r in got} == votes


def test_stage_counts(spark):
    from kindred.functions import measures

    pairs = lambda rows: spark.createDataFrame(rows, "q_id bigint, rec_id bigint")
    got = measures.stage_counts(pairs([(1, 2), (1, 3), (1, 3), (2, 5)]), pairs([(1, 2), (2, 6), (3, 1)])).first()
    assert got.asDict() == {"candidates": 3, "similarity_calls": 3, "false_positives": 2, "false_negatives": 2}


def test_a_given_index_finds_the_same(spark):
    rows = spark.createDataFrame([(i, [f"K{i // 3 + j}" for j in range(6)]) for i in range(40)], "rec_id bigint, keywords array<string>")
    p, q = StableParams(groups=8, width=2, coords="hashed"), rows.where("rec_id % 10 = 0").withColumnRenamed("rec_id", "q_id")
    plain, given = stable.search(q, rows, p), stable.search(q, rows, p, index=stable.build(rows, p))
    assert sorted(map(tuple, plain.collect())) == sorted(map(tuple, given.collect())) != []


def test_records_with_hashes_of_keywords_are_searched_alike(spark):
    rows = spark.createDataFrame([(i, [f"K{i // 3 + j}" for j in range(6)]) for i in range(40)], "rec_id bigint, keywords array<string>")
    held = minwise.hashed(rows).withColumn("keywords", F.transform("keywords", lambda k: F.xxhash64(k)))
    p, m = StableParams(groups=8, width=2, coords="hashed"), MinwiseParams(slots=41)
    ask = lambda df: df.where("rec_id % 10 = 0").withColumnRenamed("rec_id", "q_id")
    alike = lambda a, b: sorted(map(tuple, a.collect())) == sorted(map(tuple, b.collect())) != []
    assert alike(stable.search(ask(rows), rows, p), stable.search(ask(held), held, p))
    assert alike(minwise.search(ask(rows), rows, m, 2, tau=0.5), minwise.search(ask(held), held, m, 2, tau=0.5))


def test_expansions_in_blocks_equal_searches(spark):
    from kindred import workloads
    from kindred.functions import measures
    from kindred.operators import blocks

    rng = random.Random(9)
    rows = records(spark, {i: rng.sample([f"k{j}" for j in range(40)], rng.randint(2, 9)) for i in range(90)})
    q, p = rows.where("rec_id % 4 = 0").withColumnRenamed("rec_id", "q_id"), MinwiseParams(groups=3, width=2, slots=1009)
    modes = [(m, k) for m in ("within", "across") for k in ("pool", "position")]
    truth = exact.linear_sets(q, rows, 0.5).where("q_id <> rec_id")
    got = [tuple(x.first()) for x in workloads.expanded(q, rows, p, modes)]
    assert got == [tuple(measures.summary(minwise.search(q, rows, p, expand_mode=m, pick=k).where("q_id <> rec_id"), truth).first()) for m, k in modes]
    assert len(set(got)) > 1 and 0 < got[0][2]
    # All variants' buckets are made in one pass of Python, equal to those made one by one.
    variants = {"a": p, "b": MinwiseParams(groups=3, width=4, element="keyword"), "c": MinwiseParams(groups=2, fold="exact")}
    both = blocks.folds_of(rows, variants)
    assert len(re.findall(r"^\(\d+\) MapIn", inspect.text(both), re.M)) == 1
    for name, v in variants.items():
        one = blocks.folds(rows, v, name)
        assert sorted(map(tuple, both.select("rec_id", name).collect())) == sorted(map(tuple, one.select("rec_id", name).collect()))


def test_parameters():
    assert next_prime(1000) == 1009 and S.stable_collision(0, 4) == 1 and S.stable_collision(1, 4) > S.stable_collision(3, 4)
    with pytest.raises(ValueError):
        MinwiseParams(element="other")


def test_entry_imports_without_training_data_queries():
    import __spark_entry__ as e

    assert "kmi_refined" in e.queries() and set(e.oracle_sql()) <= set(e.queries())


def test_a_stream_of_documents_gives_the_index_of_the_table(spark, tmp_path):
    from kindred.catalogue import QUERIES

    at = str(tmp_path)
    texts = ["one two three", "four five", None, "", " ".join(f"w{i}" for i in range(30)), "six"]
    spark.createDataFrame(list(enumerate(texts)), "doc_id bigint, text string").write.parquet(f"{at}/documents.parquet")
    rows = lambda name: sorted(map(tuple, QUERIES[name](spark, at).collect()))
    assert rows("stream_append_index") == rows("kmi_slots") != []


def test_blocks_of_sets_equal_a_loop_by_hand(spark, monkeypatch):
    import random

    from kindred.operators import blocks

    rng = random.Random(3)
    sets = {i: rng.sample([f"k{j}" for j in range(25)], rng.randint(1, 12)) + (["often"] if i % 3 else []) for i in range(90)}
    rows = records(spark, sets)
    q = rows.where("rec_id % 4 = 0").withColumnRenamed("rec_id", "q_id")
    shared = lambda a, b: len(set(sets[a]) & set(sets[b]))
    every = [(a, b) for a in sets if a % 4 == 0 for b in sets]
    jac = {(a, b): shared(a, b) / len(set(sets[a]) | set(sets[b])) for a, b in every}
    con = {(a, b): shared(a, b) / len(sets[a]) for a, b in every}
    far = {(a, b): math.sqrt(len(sets[a]) + len(sets[b]) - 2 * shared(a, b)) for a, b in every}
    got = lambda df: {(r[0], r[1]): r[2] for r in df.collect()}
    for pairs, frequent, most in ((1 << 20, 0.05, 20_000), (100, 0.5, 20_000), (100, 2, 7)):
        monkeypatch.setattr(blocks, "PAIRS", pairs)
        monkeypatch.setattr(blocks, "FREQUENT", frequent)
        monkeypatch.setattr(exact, "MOST_QUERIES", most)
        assert got(exact.linear_sets(q, rows, 0.5)) == {k: v for k, v in con.items() if v >= 0.5}
        assert got(exact.linear_sets(q, rows, 1 / 3, S.jaccard)) == {k: v for k, v in jac.items() if v >= 1 / 3}
        assert got(exact.linear_set_distance(q, rows, 3.0)) == {k: v for k, v in far.items() if v <= 3}
    # Strings used to be compared pair by pair in a product of all rows.
    assert "Cartesian" not in inspect.text(exact.linear_sets(q, rows, 0.5)) and "NestedLoop" not in inspect.text(exact.linear_sets(q, rows, 0.5))


def test_measures_in_blocks_equal_searches_and_scans(spark, monkeypatch):
    import random

    from kindred.functions import measures
    from kindred.operators import blocks

    rng = random.Random(5)
    rows = records(spark, {i: rng.sample([f"k{j}" for j in range(18)], rng.randint(1, 9)) for i in range(80)})
    q = rows.where("rec_id % 4 = 0").withColumnRenamed("rec_id", "q_id")
    monkeypatch.setattr(blocks, "PAIRS", 90)
    forms = [MinwiseParams(groups=3, width=2, slots=101), MinwiseParams(groups=6, width=2, slots=101), MinwiseParams(groups=6, width=2, fold="exact")]
    reaches = (0, 8, 0)
    extra = lambda df: blocks.folds(blocks.folds(df, forms[1]), forms[2], "exact")
    settings = [("fold", 3, 101, 0, False), ("fold", 6, 101, 8, False), ("exact", 6, None, 0, False)]
    got = blocks.per_query(extra(q), extra(rows), settings, 0.5, ("fold", "exact"), 7)
    truth = exact.linear_sets(q, rows, 0.5).where("q_id <> rec_id")
    for i, (p, r) in enumerate(zip(forms, reaches, strict=True)):
        found = minwise.search(q, rows, p, reach=r).where("q_id <> rec_id")
        one = got.where(F.col("setting") == i)
        assert measures.summed(one).collect() == measures.summary(found, truth).collect()
        assert measures.stage_counts_of(one).collect() == measures.stage_counts(found, truth).collect()
    scored = exact.linear_sets(q, rows, 0.01, S.jaccard).where("q_id <> rec_id")
    want = measures.scope_by_band(minwise.search(q, rows, forms[1], reach=8), scored)
    banded = blocks.bands(extra(q), extra(rows), settings[1:2], ["jaccard"], 0.01, 7)
    assert sorted(map(tuple, banded.select("band", "n", "located", "share").collect())) == sorted(map(tuple, want.collect())) != []


def test_counts_and_distances_in_blocks_equal_loops_by_hand(spark, tmp_path, monkeypatch):
    import numpy as np

    from kindred.catalogue import QUERIES
    from kindred.operators import blocks

    monkeypatch.setattr(blocks, "PAIRS", 50)
    x = np.random.default_rng(2).uniform(-1, 1, (60, 4))
    pts = spark.createDataFrame([(i, [float(v) for v in r]) for i, r in enumerate(x)], "vec_id bigint, vec array<double>")
    got = blocks.near(pts.withColumnRenamed("vec", "v"), 0.6, 7).collect()
    dist = lambda a, b: float(np.sqrt(((x[a] - x[b]) ** 2).sum()))
    assert {(r["a"], r["b"]) for r in got} == {(a, b) for a in range(60) for b in range(a + 1, 60) if dist(a, b) <= 0.6} != set()
    assert all(r["dist"] == pytest.approx(dist(r["a"], r["b"]), abs=1e-12) for r in got)

    p = StableParams(groups=4, width=3, w=1.0)
    rows = pts.withColumnRenamed("vec_id", "rec_id")
    counted = stable.count_collisions(pts.where("vec_id % 9 = 0").withColumnRenamed("vec_id", "q_id"), rows, p, 6, widen=1)
    cells = {r["rec_id"]: [c // 2 for c in r["cells"]] for r in stable.project_dense(rows, p).collect()}
    hits = {(a, b): sum(c == d for c, d in zip(cells[a], cells[b], strict=True)) for a in range(0, 60, 9) for b in range(60)}
    assert {(r["q_id"], r["rec_id"]): r["hits"] for r in counted.collect()} == {k: n for k, n in hits.items() if n >= 6}
    assert inspect.exchanges(counted) == 0  # collisions used to be joined and shuffled, one row each

    texts = {i: " ".join(f"w{j}" for j in range(i % 7, i % 7 + 2 + i % 5)) for i in range(60)}
    spark.createDataFrame(list(texts.items()), "doc_id bigint, text string").write.parquet(str(tmp_path / "documents.parquet"))
    sets = {i: set(t.split()) for i, t in texts.items()}
    jac = {(a, b): len(sets[a] & sets[b]) / len(sets[a] | sets[b]) for a in (0, 50) for b in sets}
    est = QUERIES["minwise_jaccard_estimate"](spark, str(tmp_path))
    found = {(r["q_id"], r["rec_id"]): r for r in est.collect()}
    assert {k: r["jaccard"] for k, r in found.items()} == {k: round(v, 9) for k, v in jac.items() if v > 0}
    sig = {r["rec_id"]: r["sig"] for r in minwise.signature(records(spark, {i: [w.upper() for w in s] for i, s in sets.items()}), MinwiseParams()).collect()}
    assert all(r["estimate"] == sum(c == d for c, d in zip(sig[a], sig[b], strict=True)) / 80 for (a, b), r in found.items())
    assert inspect.exchanges(est) == 0
    want: dict = {}
    for r in found.values():
        want.setdefault(int(r["jaccard"] * 10 + 1e-6), []).append(r)
    mean = lambda rows, c: pytest.approx(sum(r[c] for r in rows) / len(rows), abs=2e-6)
    bands = QUERIES["m_collision_identity"](spark, str(tmp_path)).collect()
    assert {r["band"]: (r["n"], r["mean_similarity"], r["mean_collision"]) for r in bands} == {b: (len(v), mean(v, "jaccard"), mean(v, "estimate")) for b, v in want.items()}


@pytest.mark.parametrize("name", ["kmi_family", "m_chance_floor", "m_table_values", "minwise_curve", "scan_range_memory", "w11_examples"])
def test_constants_are_applied_to_a_given_table(spark, tmp_path, name):
    from kindred.catalogue import QUERIES

    spark.createDataFrame([(i, f"a b c d{i}") for i in range(51)], "doc_id bigint, text string").write.parquet(str(tmp_path / "documents.parquet"))
    spark.createDataFrame([(7,), (2003,)], "o_orderkey bigint").write.parquet(str(tmp_path / "orders.parquet"))
    df = QUERIES[name](spark, str(tmp_path))
    assert "Scan parquet" in inspect.text(df)
    got = [r.asDict() for r in df.collect()]
    if name == "scan_range_memory":
        assert sorted(tuple(r.values()) for r in got) == [(7, 7, 49), (2003, 3, 9)]
    elif name == "w11_examples":
        assert len(got) == 50 and got[0] | {"rec_id": 0} == {"rec_id": 0, "containment": 0.75, "jaccard": 0.6, "distance": round(math.sqrt(2), 6)}
    elif name == "m_table_values":
        assert [(r["measure"], r["minwise"], r["stable"]) for r in got] == [("values", 1020, 51 * 2346), ("evaluations", 51 * 80, 51 * 161874)]
    elif name == "minwise_curve":
        assert len(got) == 150 and all(0.93 < r["found"] < 0.95 for r in got)
    elif name == "m_chance_floor":
        assert all(r["pairs"] == pytest.approx(r["floor"] * 102, abs=1e-3) for r in got) and len(got) == 12
    else:
        assert len(got) == 80 and len({r["least"] for r in got}) > 70


@pytest.mark.parametrize("part", [4, 512])
def test_the_self_join_sends_keywords_only_to_pairs_that_may_pass(spark, monkeypatch, part):
    rng, rows = random.Random(3), []
    for g in range(12):
        base = [f"{g}w{i}" for i in range(rng.choice((1, 3, 40, 300)))]
        rows += [(10 * g + i, base[: len(base) - rng.randrange(len(base))] + [f"x{rng.randrange(60)}" for _ in range(i)]) for i in range(9)]
    rows = [(i, sorted(set(k))) for i, k in rows] + [(900, rows[0][1])]
    df = spark.createDataFrame(rows, "rec_id bigint, keywords array<string>")
    p = MinwiseParams(slots=3)  # few slots: nearly all pairs meet
    met = {}
    index = [(r["tbl"], r["slot"], r["rec_id"]) for r in minwise.build(df, p).collect()]
    sets = {}
    for i, k in sorted(rows, reverse=True):
        sets = {j: s for j, s in sets.items() if s != set(k)} | {i: set(k)}
    for t, s, a in index:
        for u, v, b in index:
            if (t, s) == (u, v) and a < b and a in sets and b in sets:
                met[a, b] = met.get((a, b), 0) + 1
    want = {(a, b, n, len(sets[a] & sets[b]) / len(sets[a] | sets[b])) for (a, b), n in met.items()}
    sent = []
    kept = self_pairs.compared
    monkeypatch.setattr(self_pairs, "compared", lambda found, *a: sent.append(found.count()) or kept(found, *a))
    got = [tuple(r) for r in minwise.self_join(df, p, 0.5, part=part).collect()]
    want = {w for w in want if w[3] >= 0.5}
    assert len(got) == len(set(got)) and set(got) == want and 20 < len(want) < sent[0] + 1 < len(met) / 4
    assert {r[:2] for r in map(tuple, minwise.self_join(df, p, 0.5, least_votes=20, part=part).collect())} == {w[:2] for w in want if w[2] >= 20}


@pytest.mark.parametrize("most", [0, 10_000])
def test_refinement_shuffles_no_keywords_of_a_small_batch(spark, monkeypatch, most):
    monkeypatch.setattr(minwise, "BROADCAST_QUERIES", most)
    rng = random.Random(9)
    sets = {i: {f"k{rng.randrange(12)}" for _ in range(rng.randrange(1, 9))} for i in range(30)}
    rows = records(spark, sets)
    cands = spark.createDataFrame([(q, r, q + r) for q in range(6) for r in range(30)], "q_id bigint, rec_id bigint, votes bigint")
    threshold = spark.conf.get("spark.sql.autoBroadcastJoinThreshold")
    spark.conf.set("spark.sql.autoBroadcastJoinThreshold", "-1")
    try:
        got = minwise.refine(cands, rows.where("rec_id < 6").withColumnRenamed("rec_id", "q_id"), rows, 0.5)
        assert ("BroadcastHashJoin" in got._jdf.queryExecution().executedPlan().toString()) == bool(most)
        share = {(q, r, q + r): len(sets[q] & sets[r]) / len(sets[q]) for q in range(6) for r in range(30)}
        assert {(x["q_id"], x["rec_id"], x["votes"]): x["sim"] for x in got.collect()} == {k: s for k, s in share.items() if s >= 0.5}
        assert got.columns == ["rec_id", "q_id", "votes", "sim"]
    finally:
        spark.conf.set("spark.sql.autoBroadcastJoinThreshold", threshold)
