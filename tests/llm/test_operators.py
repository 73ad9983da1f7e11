"""The training-data operators on small tables: brute-force versions, round trips, held-out accuracy and odd inputs."""

import hashlib
import random
import re

import pytest
from pyspark.sql import functions as F

pytest.importorskip("kindred.llm")
from kindred.llm import components, decontamination, html_text, line_templates, lsh_forest, packing, private_data, quality, syncmers, toxicity, warc_fixity  # noqa: E402

DOCS = "doc_id bigint, text string, hash string, n_lines int"


def docs(spark, rows):
    return spark.createDataFrame([(i, t, "x", 1) for i, t in rows], DOCS)


def words(rng, n, v=400):
    return " ".join(f"w{rng.randrange(v)}" for _ in range(n))


ODD = [(1, None), (2, ""), (3, "   \n\t "), (None, "some text of a null id here now"), (4, "é" * 30_000), (5, "same words here again and more"), (5, "same words here again and more"), (6, "x")]


def test_syncmers(spark):
    rng = random.Random(1)
    rows = [(i * 3, words(rng, 80)) for i in range(30)] + [(1000, "one two"), (1001, "")]
    got = {r["doc_id"]: r for r in syncmers.edited_likeness(docs(spark, rows)).collect()}
    texts = [t for _, t in sorted(rows)]
    for n, (i, t) in enumerate(sorted(rows)):
        after = texts[(n + 1) % len(texts)]
        h = len(t) // 2
        assert got[i]["n_chars"] == len(t)
        assert got[i]["edited_sha256"] == hashlib.sha256((t[: len(t) - h] + after[:h]).encode()).hexdigest()
        if i < 90:
            assert got[i]["near_edited"] > 0.25 > got[i]["near_next"]
    same = syncmers.with_fingerprint(docs(spark, [(1, "a b c d e f g h"), (2, "a b c d e f g h")])).collect()
    assert same[0]["fingerprint"] == same[1]["fingerprint"] != ""
    fp = syncmers.with_fingerprint(docs(spark, [(1, words(rng, 60))]))
    shifts = syncmers.positional_matches(fp, fp).orderBy("votes", ascending=False).first()
    assert shifts["shift"] == 0


def test_ranges_of_ids_keep_the_order(spark):
    rows = [(random.Random(i).randrange(10**9), f"t{i}") for i in range(200)]
    rows = list({i: t for i, t in rows}.items())
    got = {r["doc_id"]: r["next_text"] for r in syncmers.with_next(docs(spark, rows).select("doc_id", "text"), ["text"], rows_per_bucket=7).collect()}
    order = sorted(rows)
    assert got == {i: order[(n + 1) % len(order)][1] for n, (i, _) in enumerate(order)}


@pytest.mark.parametrize("rows", [ODD, []])
def test_odd_tables(spark, rows):
    d = docs(spark, rows)
    labels = spark.createDataFrame([], "doc_id bigint, quality int, toxic int")
    bench = spark.createDataFrame([(1, "a passage of the benchmark with many words in it 12 km")], "item_id bigint, text string")
    n = len(rows)
    assert syncmers.edited_likeness(d).count() == n
    assert toxicity.classify(d, labels).count() == n
    assert quality.classify(d, labels).count() == n
    assert private_data.report(d).count() == n
    assert packing.pack(d).count() >= n
    assert decontamination.report(d, bench).count() == n
    assert line_templates.line_report(d).count() == n
    assert lsh_forest.near_duplicates(d, 2).count() == n
    assert line_templates.drop_recurring_lines(d).columns == d.columns
    assert lsh_forest.drop_near_duplicates(d).columns == d.columns
    pages = spark.createDataFrame([(1, None, None), (None, "u", "<p>x")], "page_id bigint, url string, html string") if n else spark.createDataFrame([], "page_id bigint, url string, html string")
    assert html_text.extract(pages).count() == warc_fixity.audit(pages, pages).count() == pages.count()


@pytest.mark.parametrize("block", [512, 12])
def test_forest_equals_brute_force(spark, block):
    rng = random.Random(3)
    base = [f"b{i}" for i in range(150)]
    rows = []
    for i in range(90):
        w = list(base)
        for _ in range(rng.randrange(18)):
            w[rng.randrange(150)] = f"x{rng.randrange(10**6)}"
        rows.append((i, " ".join(w)))
    rows += [(i, words(rng, 60, 10**6)) for i in range(90, 120)] + [(200, rows[5][1]), (201, "lonely"), (202, "LONELY"), (203, "")]
    sets = {i: set(lsh_forest.shingle_set(t, 2).tolist()) for i, t in rows}
    low = {i: i for i in sets}
    changed = True
    while changed:
        changed = False
        for a in sets:
            for b in sets:
                k = len(sets[a] & sets[b])
                if k and 100 * k >= 80 * (len(sets[a]) + len(sets[b]) - k) and low[a] > low[b]:
                    low[a], changed = low[b], True
    got = {r["doc_id"]: r["component_id"] for r in lsh_forest.components(docs(spark, rows), 2, 80, block).collect()}
    assert got == low


def test_a_template_without_links_sends_few_pairs_to_the_last_comparison(spark, monkeypatch):
    """A template group whose members stay below the threshold must not cost all pairs, and one link in it is found."""
    rng = random.Random(12)
    base = [f"b{i}" for i in range(200)]
    rows = []
    for i in range(240):
        w = list(base)
        for at in rng.sample(range(200), 17):
            w[at] = f"x{i}_{at}"
        rows.append((i, " ".join(w)))
    rows.append((500, rows[100][1] + " tail"))
    pairs = []
    kept = lsh_forest.materialise
    monkeypatch.setattr(lsh_forest, "materialise", lambda df, name: pairs.append(n.count()) or n if name == "pairs" and (n := kept(df, name)) is not None else kept(df, name))
    got = {r["doc_id"]: r["component_id"] for r in lsh_forest.components(docs(spark, rows), 2, 80, 24).collect()}
    sets = {i: set(lsh_forest.shingle_set(t, 2).tolist()) for i, t in rows}
    low = {i: i for i in sets}
    changed = True
    while changed:
        changed = False
        for a in sets:
            for b in sets:
                k = len(sets[a] & sets[b])
                if 100 * k >= 80 * (len(sets[a]) + len(sets[b]) - k) and low[a] > low[b]:
                    low[a], changed = low[b], True
    assert got == low and got[500] == 100
    assert sum(pairs) <= 4 * len(rows)


@pytest.mark.parametrize("most", [0, 500_000])
def test_components_cost_few_jobs_where_edges_are_few(spark, monkeypatch, most):
    rng = random.Random(5)
    edges = [(rng.randrange(-40, 40), rng.randrange(-40, 40)) for _ in range(45)] + [(100 + i, 101 + i) for i in range(30)] + [(7, 7), (900, 900)]
    label = {x: x for e in edges for x in e}
    while any(label[a] != label[b] for a, b in edges):
        for a, b in edges:
            label[a] = label[b] = min(label[a], label[b])
    monkeypatch.setattr(components, "ONE_TASK", most)
    tables: list[str] = []
    kept = components.materialise
    monkeypatch.setattr(components, "materialise", lambda df, name: tables.append(name) or kept(df, name))
    got = components.connected_components(spark.createDataFrame(edges, "x bigint, y bigint"), "x", "y").collect()
    assert {r["node"]: r["label"] for r in got} == label and len(got) == len(label)
    assert not most or tables == ["edges", "labels"]
    assert components.connected_components(spark.createDataFrame([], "a bigint, b bigint")).count() == 0


def test_pairs_that_the_cuts_of_a_region_part_are_linked(spark):
    """60 classes share one prefix; each differs from its partner right behind it, so every longer prefix parts them."""
    rng, rows = random.Random(31), []
    for i in range(30):
        one = [7] * lsh_forest.DEPTH + [rng.randrange(256) for _ in range(lsh_forest.TREES * lsh_forest.DEPTH - lsh_forest.DEPTH)]
        other = one[:5] + [(b + 1) % 256 if j < 40 else b for j, b in enumerate(one[5:])]
        rows += [(100 * i + k, [1, *[1_000_000 + 1_000 * i + 100 * k + t for t in range(1, lsh_forest.TREES)]], bytearray(sig)) for k, sig in ((0, one), (1, other))]
    signs = spark.createDataFrame(rows, "cls bigint, keys array<bigint>, sig binary")
    got = components.connected_components(lsh_forest.candidate_edges(signs, 80, 8)).collect()
    assert {(r["node"], r["label"]) for r in got} == {(100 * i + k, 100 * i) for i in range(30) for k in (0, 1)}


def test_null_and_repeated_ids_survive_the_near_duplicate_stage(spark):
    rng = random.Random(9)
    own = [words(rng, 60, 10**6) for _ in range(9)]
    near = own[6] + " tail"
    rows = [(None, own[0]), (None, own[1]), (None, own[2]), (None, own[2] + " more"), (None, ""), (None, ""), (4, own[3]), (None, own[3]), (5, own[4]), (5, own[5]), (6, own[6]), (6, near), (7, own[7]), (7, own[7]), (8, own[8])]
    got = sorted((r["doc_id"] or 0, r["text"]) for r in lsh_forest.drop_near_duplicates(docs(spark, rows), 5, 80).collect())
    third = [x for x in got if x[1].startswith(own[2])]
    sixth = [x for x in got if x[1].startswith(own[6])]
    assert len(third) == len(sixth) == 1
    rest = sorted(x for x in got if x not in third + sixth)
    assert rest == sorted([(0, own[0]), (0, own[1]), (0, ""), (0, ""), (4, own[3]), (5, own[4]), (5, own[5]), (7, own[7]), (8, own[8])])
    # Near copies of null ids only are linked.
    found = lsh_forest.grouped(docs(spark, rows[:4]), 5, 80).groupBy("grp").count().collect()
    assert sorted(r["count"] for r in found) == [1, 1, 2]


def test_line_templates(spark):
    rng = random.Random(5)
    rows = [(i, f"{words(rng, 9, 10**6)}\nserver {i} answered in {i * 3} ms today\n{words(rng, 9, 10**6)}") for i in range(6)]
    got = {r["doc_id"]: r["text"] for r in line_templates.drop_recurring_lines(docs(spark, rows)).collect()}
    assert got[0] == rows[0][1]
    assert all("answered" not in got[i] and got[i].count("\n") == 1 for i in range(1, 6))


@pytest.mark.parametrize("n", [10, 1_000, 100_000])
def test_a_template_with_word_fields_is_dropped_at_every_size(spark, n):
    names, towns = [f"{a}{b}" for a in "abcdefghij" for b in "klmnopqrstuvwxyzABCD"], [f"{a}{b}ton" for a in "abcdefghij" for b in "klmnopqrst"]
    lines = spark.range(n).select(
        F.col("id").alias("doc_id"),
        F.concat(F.lit("this story was written by "), F.get(F.array(*map(F.lit, names)), F.pmod(F.xxhash64("id"), F.lit(200)).cast("int")), F.lit(" for readers in "), F.get(F.array(*map(F.lit, towns)), F.pmod(F.xxhash64("id", F.lit(1)), F.lit(100)).cast("int"))).alias("text"),
    )
    got = line_templates.line_report(lines).agg(F.sum("n_dropped"), F.min(F.struct("doc_id", "n_dropped"))).first()
    # Rows of the first text keep the line; all others lose it.
    first = lines.where("doc_id = 0").first()["text"]
    assert got[0] == n - lines.where(F.col("text") == first).count() and got[1][1] == 0


def test_copies_of_a_text_stay_whole_in_the_line_stage(spark):
    rng = random.Random(4)
    text = "\n".join(words(rng, 9, 10**6) for _ in range(5))
    shared = "all rights reserved by the makers of this page"
    rows = [(i, text) for i in range(6)] + [(9 + i, f"{words(rng, 9, 10**6)}\n{shared}") for i in range(4)] + [(None, text), (30, None)]
    got = [(r["doc_id"], r["text"]) for r in line_templates.drop_recurring_lines(docs(spark, rows)).collect()]
    assert sum(t == text for _, t in got) == 7
    assert sorted(i for i, t in got if t and shared in t) == [9] and (30, None) in got


def test_decontamination_by_template(spark):
    item = "a train leaves the station at 8 and travels 120 km while Anna waits with Peter for the next train at 9 in the evening"
    other = item.replace("120", "250").replace("Anna", "Maria").replace("Peter", "Paul")
    rng = random.Random(2)
    rows = [(1, words(rng, 50) + " " + other + " " + words(rng, 20)), (2, words(rng, 100)), (3, "so " + item)]
    bench = spark.createDataFrame([(7, item)], "item_id bigint, text string")
    got = {r["doc_id"]: (r["contaminated"], r["item_ids"]) for r in decontamination.report(docs(spark, rows), bench).collect()}
    assert got == {1: (True, "7"), 2: (False, ""), 3: (True, "7")}


def test_decontamination_of_items_without_wordy_windows_and_of_leading_names(spark):
    series = "12 15 18 21 24 27 30 33 36 39 42 45"
    capitals = "THE QUICK BROWN FOX JUMPS OVER THE LAZY DOG NEAR THE RIVER"
    led = "Anna has seven red apples in her large old basket. Peter takes three of them home before noon today. Julia eats two of the others after lunch."
    other = led.replace("Anna", "Maria").replace("Peter", "Paul").replace("Julia", "Laura")
    rows = [(1, "so then " + series + " and more follows here"), (2, "so then " + capitals + " and more follows here"), (3, "so then, " + other), (4, "so then " + series.replace("1", "7").replace("3", "8")), (5, "so then " + led.lower())]
    bench = spark.createDataFrame([(1, series), (2, capitals), (3, led)], "item_id bigint, text string")
    got = {r["doc_id"]: r["item_ids"] for r in decontamination.report(docs(spark, rows), bench).collect()}
    assert got == {1: "1", 2: "2", 3: "3", 4: "", 5: "3"}


def test_decontamination_of_short_items(spark):
    bench = spark.createDataFrame([(1, "12 7 9 3 40 5 6 8 11"), (2, "Who is Anna?"), (3, "so it goes"), (4, ""), (5, "?"), (6, "Peter walks 12 km home."), (7, None)], "item_id bigint, text string")
    rows = [(1, "well then 12 7 9 3 40 5 6 8 11 and on"), (2, "He asks. Who is Anna? Nobody knows."), (3, "and so it goes on"), (4, "so it goes"), (5, "who is Anna of the tall house"), (6, ""), (7, "First. Maria walks 40 km home. Then more."), (8, "Who is Maria?"), (9, None)]
    got = {r["doc_id"]: r["item_ids"] for r in decontamination.report(docs(spark, rows), bench).collect()}
    assert got == {1: "1", 2: "2", 3: "", 4: "3", 5: "", 6: "", 7: "6", 8: "", 9: ""}


def test_window_hashes_meet_where_templates_are_equal(spark):
    """Brute force: two windows share a hash just where their canonical tokens (wordy) or own tokens (others) are equal."""
    rng = random.Random(14)
    pool = ["the", "a", "train", "goes", "km", "Anna", "Peter", "12", "7.5", "x²", "usd", "Then", "it"]
    texts = [" ".join(rng.choice(pool) + rng.choice(["", "", "", ".", ","]) for _ in range(rng.randrange(3, 40))) for _ in range(60)]
    frame = spark.createDataFrame(enumerate(texts), "doc_id bigint, text string")
    got = decontamination._prepared(frame, "doc_id", "text").select("raw", "canon", decontamination.window_hashes(F.col("canon"), F.col("raw"), 5).alias("h")).collect()
    told: dict = {}
    for r in got:
        canon, prev = [], None
        for t in r["raw"]:
            number = t[0].isascii() and t[0].isdigit()
            canon.append("<num>" if number else "<unit>" if t.lower() in decontamination.UNITS and prev and prev[0].isdigit() else "<name>" if t[0] != t[0].lower() else t.lower())
            prev = t
        assert canon == r["canon"]
        assert len(r["h"]) == max(0, len(canon) - 4)
        for i, h in enumerate(r["h"]):
            w = canon[i : i + 5]
            key = tuple(w) if 2 * sum(x.startswith("<") for x in w) <= 5 else tuple(x.lower() for x in r["raw"][i : i + 5])
            assert told.setdefault(key, h) == h
    assert len(set(told.values())) == len(told)


def test_packing_is_whole_and_gapless(spark):
    from kindred import _tokenizer_assets
    from tokenizers import Tokenizer

    rng = random.Random(8)
    rows = [(i, words(rng, rng.randrange(1, 900))) for i in range(120)]
    t = Tokenizer.from_file(_tokenizer_assets.path(packing.VOCABULARY))
    got = packing.pack(docs(spark, rows)).collect()
    per: dict = {}
    for r in got:
        per.setdefault(r["sequence_id"], []).append((r["offset"], r["length"]))
    for spans in per.values():
        at = 0
        for offset, length in sorted(spans):
            assert offset == at
            at += length
        assert at <= 4096
    assert {r["doc_id"]: 0 for r in got} == {i: 0 for i, _ in rows}
    assert sum(r["length"] for r in got) == sum(len(t.encode(x, add_special_tokens=False).ids) + 1 for _, x in rows)
    lengths = sorted((r["length"] for r in got), reverse=True)
    assert len(per) <= len(packing.best_fit(range(len(lengths)), lengths, 4096))
    encode = lambda x: packing.encoder(_tokenizer_assets.path(packing.VOCABULARY)).encode([x])[0]
    for x in ("it's we'll 'sam x²y½ ªº É Straße", "日本語 ΑΣ Σ ﬁ İI", "<|endoftext|> hi", "a\x0bb\x85c d", ""):
        import numpy as np

        assert encode(x) == np.array(t.encode(x, add_special_tokens=False).ids, "<u4").tobytes()


def test_encoder_equals_the_tokenizer_on_random_signs():
    import numpy as np
    from kindred import _tokenizer_assets

    rng = random.Random(1)
    signs = [chr(c) for c in [*range(32, 127), 9, 10, 13, *range(161, 256)]]
    texts = ["".join(rng.choice(signs) for _ in range(rng.randrange(60))) for _ in range(3000)] + ["", " "]
    e = packing.encoder(_tokenizer_assets.path(packing.VOCABULARY))
    assert e.encode(texts) == [np.array(e.own.encode(x, add_special_tokens=False).ids, "<u4").tobytes() for x in texts]
    assert e.encode([]) == []


def test_genetic_operators_keep_every_piece():
    rng = random.Random(1)
    lengths = [rng.randrange(1, 100) for _ in range(200)]
    a = packing.best_fit(range(200), lengths, 128)
    b = packing.best_fit(sorted(range(200), key=lambda i: -lengths[i]), lengths, 128)
    child = packing.mutate(packing.crossover(a, b, lengths, 128, rng), lengths, 128, rng)
    assert sorted(i for _, g in child for i in g) == list(range(200)) and all(free == 128 - sum(lengths[i] for i in g) >= 0 for free, g in child)


def test_evolution_beats_best_fit_where_that_misses_the_bound(spark):
    lengths = [51] * 18 + [27] * 18 + [26] * 18 + [23] * 36
    found = spark.createDataFrame([(i, 0, 0, n, 0) for i, n in enumerate(lengths)], "doc_id bigint, piece int, start bigint, length bigint, ids_crc32 bigint")
    told = packing.search_report(found, capacity=100).first()
    assert told["best_fit"] == 33 and told["bound"] == 27
    assert told["bins"] < told["best_fit"] and told["generations"] > 0 and told["gains"] >= 0
    packed = packing.pack_pieces(found, capacity=100)
    assert packed.select("sequence_id").distinct().count() == told["bins"]
    assert packed.groupBy("sequence_id").agg(F.sum("length").alias("n")).where("n > 100").count() == 0
    # At the bound the search still runs, and never makes more bins.
    even = spark.createDataFrame([(i, 0, 0, 25, 0) for i in range(400)], found.schema)
    told = packing.search_report(even, capacity=100).first()
    assert told["bins"] == told["best_fit"] == told["bound"] == 100 and told["generations"] > 0


def test_private_spans_equal_the_plain_patterns():
    plain = [("email", r"[A-Za-z0-9._%+-]+@[A-Za-z0-9-]+(\.[A-Za-z0-9-]+)+"), ("ip", r"[0-9]+(\.[0-9]+)(\.[0-9]+)(\.[0-9]+)"), ("card", r"[0-9]([\x20-]?[0-9])+"), ("phone", r"\+[0-9][\x20().0-9-]+[0-9]")]
    rng = random.Random(6)
    for _ in range(5000):
        t = "".join(rng.choice("aB1239.@-+ ()%\n0é") for _ in range(rng.randrange(40)))
        want = []
        for kind, p in plain:
            for m in re.finditer(p, t):
                d = re.sub("[^0-9]", "", m[0])
                ok = {"email": True, "ip": all(int(x) <= 255 for x in m[0].split(".")) if kind == "ip" else 0, "card": 14 <= len(d) <= 19 and private_data._luhn(d), "phone": 10 <= len(d) <= 15}[kind]
                if ok:
                    want.append((m.start(), m.end(), kind))
        assert private_data.base_spans(t) == sorted(want, key=lambda x: (x[0], private_data.KINDS.index(x[2])))


def test_bootstrap_finds_an_unseen_identifier(spark):
    rng = random.Random(3)
    phone = lambda: f"+1 ({rng.randrange(200, 999)}) 555-{rng.randrange(1000, 9999)}"
    rows = [(i, f"call {phone()} now") for i in range(12)] + [(50, f"both {phone()} 4111111111111111 end")]
    got = {r["doc_id"]: r for r in private_data.report(docs(spark, rows)).collect()}
    assert got[50]["n_phone"] == 0 and "phone:5:22" in got[50]["spans"]
    assert got[0]["n_phone"] == 1


def test_merkle_audit_locates_damage(spark):
    pages = spark.createDataFrame([(i, f"u{i}", f"<p>{i}") for i in range(3000)], "page_id bigint, url string, html string")
    bad = pages.where("page_id <> 70").selectExpr("page_id", "url", "if(page_id = 2500, 'x', html) AS html").unionByName(pages.where("page_id = 5").selectExpr("page_id + 9000", "url", "html").toDF("page_id", "url", "html"))
    got = {(r["page_id"], r["status"]) for r in warc_fixity.audit(pages, bad).where("status <> 'same'").collect()}
    assert got == {(70, "missing"), (2500, "changed"), (9005, "extra")}


def test_merkle_roots_bind_order_lengths_and_counts(spark):
    schema = "page_id bigint, url string, html string"
    rows = [(i, f"u{i}", f"<p>{i}") for i in range(0, 40_000, 37)] + [(None, "n", "x"), (None, None, None), (5, "a", "1"), (5, "a", "1"), (5, "b", "2")]
    first = warc_fixity.digests(warc_fixity.records(spark.createDataFrame(rows, schema)))
    again = warc_fixity.digests(warc_fixity.records(spark.createDataFrame(rows[::-1], schema)))
    a, b = warc_fixity.tree(first), warc_fixity.tree(again)
    for x, y in zip(a, b, strict=True):
        assert sorted(map(tuple, x.collect())) == sorted(map(tuple, y.collect()))
    # The leaves and the levels above them by hand.
    slots: dict = {}
    for r in first.collect():
        held = slots.setdefault((r["file"], r["slot"]), {})
        held[r["digest"], r["length"]] = held.get((r["digest"], r["length"]), 0) + 1
    level = {k: (hashlib.sha256(",".join(f"{d}:{n}:{c}" for (d, n), c in sorted(v.items())).encode()).hexdigest(), sum(n * c for (_, n), c in v.items())) for k, v in slots.items()}
    for i, got in enumerate(a):
        assert {(r["file"], r["node"]): (r["hash"], r["bytes"]) for r in got.collect()} == level
        if i == warc_fixity.LEVELS:
            level = {(0, f): v for (f, _), v in level.items()}
            continue
        up: dict = {}
        for (f, n), v in sorted(level.items()):
            up.setdefault((f, n // warc_fixity.FANOUT), []).append((n, *v))
        level = {k: (hashlib.sha256(",".join(f"{n}:{h}:{s}" for n, h, s in v).encode()).hexdigest(), sum(s for _, _, s in v)) for k, v in up.items()}
    # Two records that change places, one copy less, and a null id that is lost.
    swapped = [(i, *(("u37", "<p>37") if i == 74 else ("u74", "<p>74") if i == 37 else (u, h))) for i, u, h in rows]
    swapped.remove((5, "a", "1"))
    swapped.remove((None, "n", "x"))
    told = warc_fixity.audit(spark.createDataFrame(rows, schema), spark.createDataFrame(swapped, schema)).where("status <> 'same'").collect()
    assert {(r["page_id"], r["status"]) for r in told} == {(37, "changed"), (74, "changed"), (5, "missing"), (None, "missing")}


def test_warc_round_trip(spark, tmp_path):
    pages = spark.createDataFrame([(i, f"http://e/{i}", f"<p>é {i}\r\n\r\nx") for i in range(20)], "page_id bigint, url string, html string")
    warc_fixity.write_files(pages, str(tmp_path / "w"))
    got = {(r["url"], r["html"]) for r in warc_fixity.read_files(spark, str(tmp_path / "w")).collect()}
    assert got == {(f"http://e/{i}", f"<p>é {i}\r\n\r\nx") for i in range(20)}


def test_main_text():
    page = """<html><body><nav><a href=x>Home</a></nav><div class="wrap"><div class="post"><h1>Title &amp; more</h1><p>First paragraph with quite a few
      words.<p>Second <b>one</b> has words too.</div><div class="sidebar"><p>Recent posts</div></div><div id="comments"><p>A reader says a lot of things here.</div><footer>c</footer>"""
    assert html_text.main_text(page) == "Title & more\nFirst paragraph with quite a few words.\nSecond one has words too."
    assert html_text.main_text(None) == "" and html_text.main_text("plain only") == "plain only"


def test_main_text_keeps_what_only_looks_like_a_frame():
    p = "<p>{}, a paragraph of the article with quite a few words of its own.</p>"
    body = "<h2 id='related-work' class='related'>Related work</h2>" + p.format("One") + "<p id='notice-1' class='notice'>A notice of the article in words.</p>" + p.format("Two with <a href='/hidden-x'>a link</a> inside")
    want = "Related work\nOne, a paragraph of the article with quite a few words of its own.\nA notice of the article in words.\nTwo with a link inside, a paragraph of the article with quite a few words of its own."
    for attrs in ("style='overflow:hidden'", "class='overflow-hidden'", "class='post with-sidebar'", "id='social-impact'", "data-x='hidden'", "title='aria-hidden=true'", "aria-hidden='false'", "class='widget'"):
        page = f"<html><body><div {attrs}>{body}</div><div class='ad'><p>Buy this.</p></div></body></html>"
        assert html_text.main_text(page) == want, attrs
    for attrs in ("hidden", "hidden=''", "style='color:red; display: none'", "aria-hidden=true", "class='x sidebar'", "id=comments"):
        page = f"<html><body><div>{body}</div><div {attrs}><p>Something else that is said here.</p></div></body></html>"
        assert html_text.main_text(page) == want, attrs


def test_frame_words_inside_an_article_mark_only_frames():
    long = "A sentence of the article that has quite a few words in it and goes on. " * 3
    inside = f'<body><nav><a href=x>Home</a></nav><article><h1>Title</h1><p>{long}</p>%s<p>{long}</p></article></body>'
    text = " ".join(long.split())
    for kept in ('<div class="form">The form of the poem is old and strict in its rhyme</div>', '<div id="search">The search for the lost ship went on for years</div>', '<div class="related-work">Others have looked at this before us</div>'):
        assert html_text.main_text(inside % kept) == f"Title\n{text}\n{re.sub('<[^>]*>', '', kept)}\n{text}"
    for lost in ('<div class="form">Your name <input name=n></div>', '<div class="related"><a href=1>One more story</a> <a href=2>and another one</a></div>', '<div class="ad">Buy this now at once</div>', '<div class="comments"><p>A reader says many things here</p></div>', "<form>Mail <input></form>"):
        assert html_text.main_text(inside % lost) == f"Title\n{text}\n{text}"


def test_density_equals_its_formula_and_chooses_the_core():
    page = "<body><div><a href=1>one</a> <a href=2>two</a> <a href=3>three</a></div><section><p>" + "many words of plain text here " * 9 + "</p><p>" + "and some more of them to read " * 7 + "</p></section><div><span>x</span><span>y</span><span>z</span></div></body>"
    root = html_text.parse(page)
    html_text.weigh(root)
    import math

    def by_hand(n, top):
        """(characters, tags, link characters, link tags) of a subtree, counted anew for each node."""
        def count(x, linked):
            c = t = lc = lt = 0
            for k in x.kids:
                if isinstance(k, str):
                    size = len(re.sub(r"\s", "", k))
                    c, lc = c + size, lc + size * linked
                else:
                    a = count(k, linked or k.name == "a")
                    c, t, lc, lt = c + a[0], t + a[1] + 1, lc + a[2], lt + a[3] + (k.name == "a")
            return c, t, lc, lt

        c, t, lc, lt = count(n, n.name == "a")
        whole = count(top, False)
        if not c:
            return 0.0
        base = math.log(c / max(1, c - lc) * lc + whole[2] / whole[0] * c + math.e)
        return c / max(1, t) * max(0.0, math.log(max(1.0, c / max(1, lc) * max(1, t) / max(1, lt)))) / base

    stack, sums = [root], {}
    while stack:
        n = stack.pop()
        kids = [k for k in n.kids if not isinstance(k, str)]
        assert n.density == pytest.approx(by_hand(n, root))
        sums[id(n)] = sum(by_hand(k, root) for k in kids)
        assert n.sum == pytest.approx(sums[id(n)])
        stack += kids
    best, threshold = html_text.core(root)
    assert best.name == "section" and sums[id(best)] == max(sums.values())
    assert threshold == min(best.density, root.density)
    assert html_text.main_text(page) == " ".join(("many words of plain text here " * 9).split()) + "\n" + " ".join(("and some more of them to read " * 7).split())


def test_classifiers_on_held_out_rows(spark):
    sf = "/root/testdata/sf0.1"
    d, labels = spark.read.parquet(f"{sf}/documents.parquet"), spark.read.parquet(f"{sf}/labels.parquet")
    for found, label, bar in ((toxicity.classify(d, labels), "toxic", 0.85), (quality.classify(d, labels), "quality", 0.97)):
        rows = found.where("held_out").join(labels, "doc_id").select("score", label).collect()
        pos, neg = [r[0] for r in rows if r[1] == 1], [r[0] for r in rows if r[1] == 0]
        auc = sum((p > n) + 0.5 * (p == n) for p in pos for n in neg) / (len(pos) * len(neg))
        assert auc > bar, (label, auc)


def test_both_toxicity_dictionaries_are_trained_and_rare_insults_stay():
    rng = random.Random(21)
    # One insult in nine texts of ten, another in one of thirty: frequency of the first must not push the second out.
    toxic = [words(rng, 60) + (" blatherskite " if i % 10 else " ") + words(rng, 20) + (" nincompoop " if i % 30 == 0 else "") for i in range(600)]
    ordinary = [words(rng, 80) for _ in range(600)]
    runs = toxicity.telling_stretches(toxic, ordinary)
    residues = toxicity.residues(toxic, runs)
    for t, r in zip([t for t in toxic if "blatherskite" in t or "nincompoop" in t], residues, strict=False):
        for piece in r.decode().split():
            assert any(w.startswith(piece) for w in t.split())
    model = toxicity.train(toxic, ordinary, 0.5)
    assert b"blathers" in model.toxic and b"nincompo" in model.toxic and model.ordinary
    pair = toxicity.compressors(model.ordinary, model.toxic)
    assert max(toxicity.gains("w1 w2 nincompoop w3", *pair)) >= model.hit_gain > max(toxicity.gains("w1 w2 w5 w3", *pair))


def test_labels_of_one_class_and_ids_that_repeat(spark):
    rows = [(i, f"text number {i} of some words") for i in range(40)] + [(1, f"another text {i}") for i in range(50)]
    d = docs(spark, rows)
    one = spark.createDataFrame([(i, 1, 1) for i in range(40)], "doc_id bigint, quality int, toxic int")
    assert {(r["score"], r["predicted"]) for r in toxicity.classify(d, one).collect()} == {(0.0, 0)}
    assert toxicity.drop_toxic(d, one).count() == len(rows)
    both = spark.createDataFrame([(i, i % 2, i % 2) for i in range(40)], "doc_id bigint, quality int, toxic int")
    assert toxicity.classify(d, both).count() == quality.classify(d, both).count() == len(rows)


def test_pipeline_stages(spark):
    import corpus_pipeline as c

    sf = "/root/testdata/sf0.001"
    start = spark.read.parquet(f"{sf}/documents.parquet")
    labels, bench = spark.read.parquet(f"{sf}/labels.parquet"), spark.read.parquet(f"{sf}/benchmark.parquet")
    toxic = {r["doc_id"] for r in toxicity.classify(start, labels).where("predicted = 1").collect()}
    first = c.without_toxic(spark, start, sf)
    assert {r["doc_id"] for r in first.collect()} == {r["doc_id"] for r in start.collect()} - toxic
    leaked = {r["doc_id"] for r in decontamination.report(start, bench).where("contaminated").collect()}
    assert {r["doc_id"] for r in c.without_benchmark(spark, start, sf).collect()} == {r["doc_id"] for r in start.collect()} - leaked
    out = c.run(spark, sf)
    assert set(out.columns) >= {"doc_id", "sequence_id", "offset"}
    # The same by hand: near copies by comparing all pairs, tokens by the tokenizer itself.
    from kindred import _tokenizer_assets
    from tokenizers import Tokenizer

    left = {r["doc_id"]: r["text"] or "" for r in line_templates.drop_recurring_lines(start.where(~F.col("doc_id").isin(list(toxic)))).collect()}
    sets = {i: set(lsh_forest.shingle_set(t, 5).tolist()) for i, t in left.items()}
    low = {i: i for i in sets}
    changed = True
    while changed:
        changed = False
        for a in sets:
            for b in sets:
                k = len(sets[a] & sets[b])
                if k and 100 * k >= 80 * (len(sets[a]) + len(sets[b]) - k) and low[a] > low[b]:
                    low[a], changed = low[b], True
    one = [(i, left[i]) for i in left if low[i] == i]
    leaked = {r["doc_id"] for r in decontamination.report(docs(spark, one), bench).where("contaminated").collect()}
    tokenizer = Tokenizer.from_file(_tokenizer_assets.path(packing.VOCABULARY))
    want = {i: len(tokenizer.encode(t, add_special_tokens=False).ids) + 1 for i, t in one if i not in leaked}
    assert {r["doc_id"]: r["n"] for r in out.groupBy("doc_id").agg(F.sum("length").alias("n")).collect()} == want


def test_long_texts_take_linear_time():
    import time

    text = " ".join(f"user{i}@mail{i}.com id=ab{i}cd{i}9" for i in range(8000))
    began = time.process_time()
    base, more = private_data.mentions(text)
    assert len(base) == 8000 and time.process_time() - began < 20
    began = time.process_time()
    assert html_text.main_text("<div>" * 30_000 + "<p>some words are here</p>") == "some words are here" and time.process_time() - began < 20
