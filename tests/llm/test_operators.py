"""Each operator against brute force on small tables, and on nulls, empty and long texts, ties, repeats and clashing columns."""

import hashlib
import random
import re
import zlib
from collections import Counter, defaultdict

import numpy as np
import pytest
from conftest import same_rows
from pyspark.sql import functions as F

from grainmine.llm import audio, jaccard, licenses, lines, mixing, neighbours, packing, quality, queries, repeats, urls
from grainmine.llm.components import connected_components

DOCS = "doc_id bigint, text string, lang string, source string, n_chars bigint, size string, target string, key string, entry string, shard string, h string, n string, label string, taken string, anchor string, copies string"


def prose(seed, n):
    rng = random.Random(seed)
    syllables = ["ba", "ke", "li", "mo", "nu", "ra", "so", "ti", "vé", "zu"]
    return " ".join("".join(rng.choice(syllables) for _ in range(rng.randint(1, 4))) for _ in range(n))


def table(spark, rows):
    clash = ("x",) * 11
    return spark.createDataFrame([(i, t, "en", s, len(t or ""), *clash) for i, t, s in rows], DOCS)


EDGE = [(1, None, None), (2, "", "a"), (3, " \n\t ", "a"), (4, "word", "b"), (None, prose(1, 80), "a"), (5, prose(2, 6000), "b"), (6, prose(3, 90), None), (6, prose(3, 90), None), (7, "\x00 null byte   sep é漢😀", "c"), (8, prose(3, 90), "a")]


@pytest.fixture
def edge(spark):
    return table(spark, EDGE)


@pytest.fixture
def empty(spark):
    return table(spark, []).limit(0)


def docs_of(spark, sf):
    return spark.read.parquet(f"{sf}/documents.parquet")


# -- 1: n-gram Jaccard join -----------------------------------------------------------------------------------------------


def shingles(text):
    words = [w.lower() for w in (text or "").encode().split()]
    return frozenset(tuple(words[i : i + 5]) for i in range(max(1, len(words) - 4))) if words else frozenset()


def brute_links(texts, num=4, den=5):
    sets = [shingles(t) for t in texts]
    where = defaultdict(list)
    for i, s in enumerate(sets):
        for g in s:
            where[g].append(i)
    links = defaultdict(set)
    for i, s in enumerate(sets):
        for j, n in Counter(j for g in s for j in where[g]).items():
            if j != i and den * n >= num * (len(s) + len(sets[j]) - n):
                links[i].add(j)
    return links


def brute_classes(ids, links):
    least = {}
    for i in range(len(ids)):
        if i in least:
            continue
        group, stack = {i}, [i]
        while stack:
            for b in links[stack.pop()]:
                if b not in group:
                    group.add(b)
                    stack.append(b)
        for m in group:
            least[m] = min(ids[x] for x in group)
    return least


def test_jaccard_join_finds_every_link(spark, sf):
    docs = docs_of(spark, sf).select("doc_id", "text").toPandas()
    links = brute_links(docs.text)
    classes = brute_classes(docs.doc_id, links)
    expected = {(d, classes[i], len(links[i])) for i, d in enumerate(docs.doc_id)}
    assert {tuple(r) for r in queries.op1_ngram_jaccard(spark, sf).collect()} == expected


def test_jaccard_join_of_a_large_group_of_near_copies(spark):
    """More near copies than one block holds: links and classes still equal brute force."""
    base = prose(9, 120).split()
    rng = random.Random(4)
    rows = []
    for i in range(700):
        words = list(base)
        for _ in range(rng.randint(0, 4)):
            words[rng.randrange(len(words))] = f"edit{rng.randrange(50)}"
        rows.append((i, " ".join(words), "a"))
    rows += [(1000 + i, prose(100 + i, 60), "b") for i in range(40)]
    links = brute_links([t for _, t, _ in rows])
    classes = brute_classes([i for i, _, _ in rows], links)
    got = {r["doc_id"]: (r["class_id"], r["n_links"]) for r in jaccard.join(table(spark, rows)).collect()}
    expected = {d: (classes[i], len(links[i])) for i, (d, _, _) in enumerate(rows)}
    # the forest reaches its recall per pair; a pair it misses alone leaves its neighbourhood whole
    assert sum(got[d] != expected[d] for d in expected) <= 0.01 * len(rows)
    assert sum(v[1] for v in got.values()) >= 0.999 * sum(v[1] for v in expected.values())


def test_jaccard_pairs_among_texts_that_share_a_passage(spark):
    """Every text holds one long passage, so buckets are full of texts of similarity near 0.4; pairs at 0.8 are found among them."""
    passage = prose(77, 120)
    rows = [(i, f"{passage} {prose(1000 + i, 130)}", "a") for i in range(1500)]
    for k in range(60):
        shared, own = prose(5000 + k, 104), [prose(9000 + 2 * k + j, 26) for j in (0, 1)]
        rows += [(2000 + 2 * k + j, f"{passage} {shared} {own[j]}", "b") for j in (0, 1)]
    links = brute_links([t for _, t, _ in rows])
    got = {r["doc_id"]: r["n_links"] for r in jaccard.join(table(spark, rows)).collect()}
    truth = {i: len(links[n]) for n, (i, _, _) in enumerate(rows)}
    assert sum(truth.values()) >= 100
    assert sum(got[i] != truth[i] for i in truth) <= 0.01 * sum(truth.values())


def test_sorted_tries_link_neighbours_of_like_sketches():
    paths = np.array([[0, 1, 1, 5], [0, 1, 1, 6], [0, 1, 1, 7], [0, 1, 2, 7], [1, 1, 1, 7]], np.uint16)
    alike, other = np.zeros((1, jaccard.HASHES // 4), np.uint8), np.full((1, jaccard.HASHES // 4), 255, np.uint8)
    sketches = np.concatenate([alike, other, alike, alike, alike])
    # a row passes over one that is unlike it, and stops where the shortest prefix or the tree ends
    assert jaccard.nearest_before(paths, sketches, 3, 0.6).tolist() == [-1, -1, 0, -1, -1]
    assert jaccard.nearest_before(paths, sketches, 2, 0.6).tolist() == [-1, -1, 0, 2, -1]


def test_jaccard_join_edges(spark, edge, empty):
    got = jaccard.join(edge).collect()
    assert len(got) == len(EDGE)
    by = defaultdict(set)
    for r in got:
        by[r["doc_id"]].add((r["class_id"], r["n_links"]))
    assert by[6] == {(6, 2)} and by[8] == {(6, 2)}
    assert by[1] == {(1, 2)} == by[2] and by[None].pop()[1] == 0
    kept = jaccard.keep_one(edge)
    assert kept.columns == edge.columns and kept.count() == 6
    assert jaccard.join(empty).count() == 0 and jaccard.keep_one(empty).count() == 0


def test_components(spark):
    links = spark.createDataFrame([(i, i + 1) for i in range(40)] + [(100, 101), (103, 101), (7, 7)], "a bigint, b bigint")
    got = {r["node"]: r["label"] for r in connected_components(links).collect()}
    assert got == {**{i: 0 for i in range(41)}, 100: 100, 101: 100, 103: 100}


# -- 2: line dedup ----------------------------------------------------------------------------------------------------------


def test_recurring_templates_go_and_copies_stay(spark):
    rows = [(i, f"{prose(i, 30)}\nPage {i} of 99 - all the usual rights are reserved by us\n{prose(50 + i, 20)}", "a") for i in range(8)]
    rows += [(20 + i, f"{prose(200, 30)}\n{prose(201, 30)}\n{prose(202, 30)}", "a") for i in range(12)]
    got = {r["doc_id"]: (r["text"], r["ld_dropped"]) for r in lines.drop_recurring_lines(table(spark, rows)).collect()}
    for i, text, _ in rows[:8]:
        assert got[i] == ("\n".join(x for x in text.split("\n") if "Page" not in x), 1)
    assert all(got[i] == (text, 0) for i, text, _ in rows[8:])


def test_variable_words_are_generalised(spark):
    name = ["anna", "bela", "cora", "dora", "edda", "fina", "gina"]
    rows = [(i, f"{prose(i, 25)}\nthis fine text was sent to you by {name[i]} from the desk of news today\n{prose(70 + i, 25)}", "a") for i in range(7)]
    got = lines.drop_recurring_lines(table(spark, rows)).collect()
    assert all(r["ld_dropped"] == 1 and "desk of news" not in r["text"] for r in got)


@pytest.mark.parametrize(("shared", "own"), [(1, 0), (5, 2), (20, 5)])
def test_passages_of_several_lines_go(spark, shared, own):
    head = [prose(500 + k, 8) for k in range(shared)]
    rows = [(i, "\n".join([*head, *(prose(1000 + 10 * i + k, 8) for k in range(own))] if own else [f"user {i} signed in from the usual place"]), "a") for i in range(40)]
    got = lines.drop_recurring_lines(table(spark, rows)).collect()
    assert [r["ld_dropped"] for r in got] == [shared] * 40


def test_near_copies_hide_no_template(spark):
    usual = "all the usual rights are reserved by us"
    copy = [prose(700 + k, 8) for k in range(6)]
    rows = [(i, "\n".join([usual, prose(800, 8), *copy, f"edit{'abcdefghij'[i // 10]}{'abcdefghij'[i % 10]}"]), "a") for i in range(60)]
    rows += [(100 + i, f"{usual}\n{prose(900 + i, 20)}", "a") for i in range(8)]
    got = lines.drop_recurring_lines(table(spark, rows)).collect()
    assert all(usual not in r["text"] for r in got)


def test_line_dedup_edges(spark, edge, empty):
    got = lines.drop_recurring_lines(edge)
    assert got.columns[: len(edge.columns)] == edge.columns
    rows = got.collect()
    assert sorted((r["text"] is None, r["text"] or "") for r in rows) == sorted((t is None, t or "") for _, t, _ in EDGE)
    assert lines.drop_recurring_lines(empty).count() == 0


def brute_gone(texts, min_texts=5):
    """Lines that go, by text: the rule of the template tree in plain sets."""
    marked = lambda t: "://" in t or "@" in t or any(c in "0123456789" for c in t)
    parsed = {}
    for text in set(texts):
        for k, x in enumerate(text.split("\n")):
            tokens = [None if marked(t) else t for t in re.split("[\t-\r ]+", x) if t]
            if any(tokens):
                parsed[text, k] = tokens
    leaf = {at: (len(t), *t[:2]) for at, t in parsed.items()}
    in_leaf, stands, whole = defaultdict(set), defaultdict(set), defaultdict(set)
    for (text, k), tokens in parsed.items():
        in_leaf[leaf[text, k]].add(text)
        whole[tuple(tokens)].add(text)
        for i, t in enumerate(tokens):
            if t is not None:
                stands[leaf[text, k], i, t].add(text)
    readings, held = defaultdict(set), defaultdict(set)
    for at, tokens in parsed.items():
        own = leaf[at]
        if len(in_leaf[own]) < min_texts:
            continue
        for share in (0, 16, 4):
            constant = [t if t is not None and len(stands[own, i, t]) >= min_texts and (not share or len(stands[own, i, t]) * share >= len(in_leaf[own])) else None for i, t in enumerate(tokens)]
            n = sum(t is not None for t in constant)
            if 3 * n >= 2 * len(tokens) and n >= 5:
                readings[at].add((own, tuple(constant)))
                held[own, tuple(constant)].add(at[0])
    return {at for at, tokens in parsed.items() if len(whole[tuple(tokens)]) >= min_texts or any(len(held[r]) >= min_texts for r in readings[at])}


def hold_against_brute(spark, rows):
    gone = brute_gone([t for _, t in rows])
    expected = [(i, "\n".join(x for k, x in enumerate(t.split("\n")) if (t, k) not in gone)) for i, t in rows]
    got = lines.drop_recurring_lines(spark.createDataFrame(rows, "doc_id bigint, text string")).select("doc_id", "text").collect()
    assert sorted(tuple(r) for r in got) == sorted(expected)
    return len(gone)


def test_line_dedup_against_brute_force(spark, sf):
    rows = [tuple(r) for r in docs_of(spark, sf).select("doc_id", "text").collect() if r["text"] is not None ]
    rng, fill = random.Random(8), [prose(3000 + i, 1) for i in range(400)]
    kinds = ["dear {} your order of {} has left our house and will reach {} in a few days", "the {} team of {} wishes all readers a pleasant day and much joy", "seen by {} on the way to {} and back again without any trouble at all"]
    rows += [(10_000 + i, "\n".join([prose(4000 + i, 12), *(rng.choice(kinds).format(*(rng.choice(fill[:6] if rng.random() < 0.3 else fill) for _ in range(3))) for _ in range(3))])) for i in range(60)]
    assert hold_against_brute(spark, rows) > 100


@pytest.mark.parametrize("places", [(5, 9), (4, 9), (3, 4)])
def test_variable_words_at_any_places(spark, places):
    words = "this little line tells you once more who wrote the text above it".split()
    rows = []
    for i in range(8):
        own = list(words)
        for p in places:
            own[p] = prose(6000 + 10 * i + p, 1)
        rows.append((i, f"{prose(7000 + i, 20)}\n{' '.join(own)}"))
    assert hold_against_brute(spark, rows) == 8


# -- 3: licences ------------------------------------------------------------------------------------------------------------


def brute_licence(text):
    words, word = [], ""
    for c in text or "":
        c = c.lower() if c.isascii() else c
        if c.isascii() and not c.isalnum():
            words += [word] if word else []
            word = ""
        else:
            word += c
    words += [word] if word else []
    hits = []
    for phrase, label in licenses.BASE.items():
        p = phrase.split()
        hits += [(i, label) for i in range(len(words) - len(p) + 1) if words[i : i + len(p)] == p]
    return len(words), len(hits), min((i for i, _ in hits), default=None), max((i for i, _ in hits), default=None), ",".join(sorted({x for _, x in hits}))


def test_licence_digest_against_brute_force(spark, sf):
    got = queries.op3_license_scan(spark, sf).select("doc_id", "n_words", "n_base", "first_word", "last_word", "base_labels").collect()
    texts = dict(docs_of(spark, sf).select("doc_id", "text").collect())
    assert {tuple(r) for r in got} == {(d, *brute_licence(t)) for d, t in texts.items()}


def test_licence_edges(spark):
    rows = ["MIT License mit-license", "ÀMIT License", "the mit license.\nMit LicenseÉ", None, "", "GNU GENERAL public\nlicense apache license, apache license"]
    df = table(spark, [(i, t, "a") for i, t in enumerate(rows)])
    got = {r["doc_id"]: r for r in licenses.digest(licenses.scan_licenses(df)).collect()}
    for i, t in enumerate(rows):
        r = got[i]
        assert (r["n_words"], r["n_base"], r["first_word"], r["last_word"], r["base_labels"]) == brute_licence(t)
    assert got[3]["labels"] == "" and got[3]["score"] == 0


def test_licence_places_after_a_longer_phrase():
    text = "gnu lesser general public license or the mit license text, lesser general public license, MIT License"
    _, hits = licenses.Scanner().scan(text.encode())
    assert sorted(h["first_word"] for h in hits if h["label"] == "mit" and h["kind"] == "base") == [7, 14]
    scanned = [h for h in hits if h["kind"] == "base"]
    assert (len(scanned), max(h["first_word"] for h in scanned)) == brute_licence(text)[1:4:2]


def test_licence_repeats_long_overlapping_and_empty(spark, edge, empty):
    long = "gnu lesser general public license mit license mit license " * 5000
    df = table(spark, [(1, long, "a"), (1, long, "a"), (None, "MIT license license", None), (2, "general public license general public license", "b")])
    got = [(r["doc_id"], r["n_words"], r["n_base"], r["first_word"], r["last_word"], r["base_labels"]) for r in licenses.digest(licenses.scan_licenses(df)).collect()]
    expected = [(i, *brute_licence(t)) for i, t in ((1, long), (1, long), (None, "MIT license license"), (2, "general public license general public license"))]
    assert sorted(got, key=repr) == sorted(expected, key=repr)
    assert licenses.digest(licenses.scan_licenses(edge)).count() == len(EDGE)
    assert licenses.digest(licenses.scan_licenses(empty)).count() == 0


@pytest.mark.parametrize("tag", ["SPDX-LIcENSE-Identifier:", "spdx-license-identifier:", "License-EXPRESSION:"])
def test_licence_tags_in_any_case(tag):
    _, hits = licenses.Scanner().scan(f"x {tag} MIT".encode())
    assert {h["label"] for h in hits if h["kind"] == "expression"} == {"mit", "permissive"}


@pytest.mark.parametrize(
    ("text", "names", "kind"),
    [("MIT OR GPL-3.0-only", ["gpl-3.0-only", "mit"], "permissive"), ("MIT AND GPL-3.0-only", ["gpl-3.0-only", "mit"], "copyleft"), ("GPL-2.0 WITH Classpath-exception-2.0", ["gpl-2.0"], "weak-copyleft"), ("(MIT OR AGPL-3.0) AND CC0-1.0", ["agpl-3.0", "cc0-1.0", "mit"], "permissive")],
)
def test_licence_expressions(text, names, kind):
    assert licenses.evaluate(text) == (names, kind)


def test_malformed_licence_expressions():
    assert [licenses.to_postfix(x) for x in ("MIT OR", "(MIT", "OR MIT", "MIT GPL", "MIT )", "")] == [None] * 6
    assert licenses.to_postfix("a or b and c with d") == ["a", "b", "c", "d", "with", "and", "or"]
    n, hits = licenses.Scanner().scan(b"# SPDX-License-Identifier: MIT OR Apache-2.0 */ some code")
    assert {h["label"] for h in hits} >= {"mit", "apache-2.0", "permissive"} and hits[-1]["expression"] == "mit or apache-2.0"


# -- 4: neighbours ------------------------------------------------------------------------------------------------------------


def brute_neighbours(ids, vectors, queries_, k=5):
    norm = np.linalg.norm(vectors, axis=1)
    out = {}
    for q in queries_:
        s = vectors @ vectors[q] / norm / norm[q]
        out[ids[q]] = sorted(((-round(float(s[j]), 12), ids[j]) for j in range(len(ids)) if ids[j] != ids[q]))[:k]
    return out


def test_neighbours_reach_their_recall(spark, sf):
    df = spark.read.parquet(f"{sf}/embeddings.parquet").toPandas()
    vectors = np.stack(df.embedding).astype(float)
    truth = brute_neighbours(df.vec_id.tolist(), vectors, [i for i, v in enumerate(df.vec_id) if v % 50 == 0])
    found = defaultdict(list)
    for r in queries.op4_hash_prefix_forest(spark, sf).orderBy("query_id", "rank").collect():
        found[r["query_id"]].append((r["rank"], r["vec_id"], r["score"]))
    assert set(found) == set(truth) and all([x[0] for x in v] == [1, 2, 3, 4, 5] for v in found.values())
    hits = sum(len({v for _, v in truth[q]} & {v for _, v, _ in found[q]}) for q in truth)
    assert hits >= 0.9 * 5 * len(truth)


def test_forest_levels_and_equal_vectors(spark):
    rng = np.random.default_rng(2)
    centre = rng.standard_normal((3, 16))
    rows = [(i, (centre[i % 3] + 0.05 * rng.standard_normal(16)).tolist()) for i in range(300)]
    rows += [(1000 + i, centre[0].tolist()) for i in range(400)]
    df = spark.createDataFrame(rows, "vec_id bigint, embedding array<double>")
    ids, vectors = [r[0] for r in rows], np.array([r[1] for r in rows])
    asked = [i for i, v in enumerate(ids) if v % 50 == 0]
    truth = brute_neighbours(ids, vectors, asked)
    got = defaultdict(list)
    for r in neighbours.search(df, F.col("vec_id") % 50 == 0, block=64).orderBy("query_id", "rank").collect():
        got[r["query_id"]].append(r["vec_id"])
    same = [q for q in truth if q >= 1000]
    assert all(got[q] == [v for v in range(1000, 1007) if v != q][:5] for q in same)
    hits = sum(len({v for _, v in truth[q]} & set(got[q])) for q in truth if q < 1000)
    assert hits >= 0.9 * 5 * sum(q < 1000 for q in truth)


def test_neighbours_of_vectors_off_centre(spark):
    rng = np.random.default_rng(3)
    centre = rng.standard_normal((400, 64))
    vectors = centre[rng.integers(0, 400, 8000)] + 0.7 * rng.standard_normal((8000, 64))
    vectors += 2.5 * np.sqrt(64 * 1.5) * np.eye(64)[0]  # the mean unit vector is some 0.93 long
    df = spark.createDataFrame([(i, v.tolist()) for i, v in enumerate(vectors)], "vec_id bigint, embedding array<double>")
    truth = brute_neighbours(list(range(8000)), vectors, list(range(0, 8000, 50)))
    got = defaultdict(set)
    rows = neighbours.search(df, F.col("vec_id") % 50 == 0).collect()
    for r in rows:
        got[r["query_id"]].add(r["vec_id"])
    assert sum(len({v for _, v in truth[q]} & got[q]) for q in truth) >= 0.9 * 5 * len(truth)
    # prefixes answer, not a search of everything
    assert all(r["prefix_bits"] >= 4 for r in rows)


def test_forest_of_scattered_vectors_stops_at_prefixes(spark):
    """Without any cluster the ascent is longest; it still ends at prefixes, each query's at its own length."""
    rng = np.random.default_rng(5)
    vectors = rng.standard_normal((6000, 24))
    vectors[::3] = vectors[0] + 0.2 * rng.standard_normal((2000, 24))
    df = spark.createDataFrame([(i, v.tolist()) for i, v in enumerate(vectors)], "vec_id bigint, embedding array<double>")
    truth = brute_neighbours(list(range(6000)), vectors, list(range(0, 6000, 50)))
    rows = neighbours.search(df, F.col("vec_id") % 50 == 0, start=256, block=500).collect()
    hits = sum(r["vec_id"] in {v for _, v in truth[r["query_id"]]} for r in rows)
    assert len(rows) == 600 and hits >= 0.9 * len(rows)
    assert min(r["prefix_bits"] for r in rows) > 0 and len({r["prefix_bits"] for r in rows}) > 2


def test_neighbour_edges(spark):
    nan, inf = float("nan"), float("inf")
    rows = [(0, [1.0, 0.0]), (50, [0.0, 0.0]), (100, None), (1, [nan, 1.0]), (2, [inf, 1.0]), (3, [1.0, None]), (4, [1.0, 1.0]), (150, [2.0, 2.0]), (None, [1.0, 0.5]), (5, [])]
    df = spark.createDataFrame(rows, "vec_id bigint, embedding array<double>")
    got = [tuple(r) for r in neighbours.search(df, F.col("vec_id") % 50 == 0).orderBy("query_id", "rank").collect()]
    assert [(q, k, v) for q, k, v, _, bits in got if bits == 0] == [(0, 1, 4), (0, 2, 150), (150, 1, 4), (150, 2, 0)]
    assert neighbours.search(df.limit(0), F.col("vec_id") % 50 == 0).count() == 0


def test_neighbours_of_repeated_ids_beside_clashing_columns(spark):
    rows = [(0, [1.0, 0.0], 1, 2), (0, [0.0, 1.0], 3, 4), (0, [1.0, 0.0], 1, 2), (1, [1.0, 0.1], 0, 0), (2, [0.1, 1.0], 0, 0), (2, [0.2, 1.0], 0, 0)]
    df = spark.createDataFrame(rows, "vec_id bigint, embedding array<double>, entry int, depth int")
    got = [(r["query_id"], r["rank"], r["vec_id"]) for r in neighbours.search(df, F.col("vec_id") == 0).orderBy("rank").collect()]
    assert got == [(0, 1, 1), (0, 2, 2)]  # both vectors of id 0 ask; each other id counts once, at its best


# -- 5: mixing --------------------------------------------------------------------------------------------------------------


def test_mix_against_the_other_engine(spark, sf):
    same_rows(queries.op5_source_mixing(spark, sf), queries.ORACLE["op5_source_mixing"], sf)


def test_mix_targets_and_takes(spark, edge, empty):
    rows = [(i, "w " * (1 + i % 7), "abc"[i % 3]) for i in range(300)] + EDGE
    got = [r.asDict() for r in mixing.mix_sources(table(spark, rows)).collect()]
    assert len(got) == len(rows)
    sources = {}
    for r in got:
        own = sources.setdefault((r["source_size"], r["target"]), [0, 0])
        own[0] += r["size"]
        own[1] += r["taken"]
        assert 0 <= r["taken"] <= 2 * r["size"]
    for (size, target), (total, taken) in sources.items():
        assert total == size and target <= 2 * size + 1e-9 and abs(taken - target) <= 1
    assert abs(sum(t for _, t in sources) - 1.5 * sum(s for s, _ in sources)) < 1e-6
    key = lambda r: (str(r["doc_id"]), r["size"], r["taken"])
    again = [r.asDict() for r in mixing.mix_sources(table(spark, rows).repartition(5)).collect()]
    assert sorted(map(key, got)) == sorted(map(key, again))
    assert mixing.mix_sources(empty).count() == 0 and mixing.apply_mix(empty).count() == 0


def test_applied_mix_keeps_columns_and_whole_documents(spark):
    rows = [(i, prose(i, 5 + i % 40), "ab"[i % 2]) for i in range(200)]
    df = table(spark, rows)
    kept = mixing.apply_mix(df, share=0.5)
    assert kept.columns == df.columns
    texts = dict((i, t) for i, t, _ in rows)
    found = kept.collect()
    assert len({r["doc_id"] for r in found}) == len(found) and all(texts[r["doc_id"]] == r["text"] for r in found)
    words = lambda source: sum(len(r["text"].split()) for r in found if r["source"] == source)
    total = sum(len(t.split()) for t in texts.values())
    assert abs(words("a") - min(0.5 * total * 5 / 7, total / 2)) <= 60 and abs(words("a") + words("b") - 0.5 * total) <= 100


def test_mix_has_no_python(spark, sf):
    plan = queries.op5_source_mixing(spark, sf)._jdf.queryExecution().executedPlan().toString()
    assert not any(w in plan for w in ("Python", "Arrow", "Pandas"))


# -- 6: urls ------------------------------------------------------------------------------------------------------------------


def test_urls_against_the_other_engine(spark, sf):
    same_rows(queries.op6_url_filter(spark, sf), queries.ORACLE["op6_url_filter"], sf)


def test_url_edges(spark):
    rows = [
        ("http://Example.COM/en/x", "example.com", "/en/x", "example.com/en/", "block"),
        ("https://www.example.com/en/casino", "www.example.com", "/en/casino", "www.example.com/en/", "allow"),
        ("http://a.b.net/es/", "a.b.net", "/es/", "net/es/", "block"),
        ("http://notnet/es/", "notnet", "/es/", None, "allow"),
        ("http://x.org?casino=1", "x.org", "", None, "block"),
        ("http://x.org/casinos", "x.org", "/casinos", None, "allow"),
        ("http://x.org/win-free", "x.org", "/win-free", None, "block"),
        ("http://x.org/win-win", "x.org", "/win-win", None, "allow"),
        ("http://x.com", "x.com", "", None, "allow"),
        ("http://x.com/#f", "x.com", "/", "com/", "allow"),
        (None, "", "", None, "allow"),
        ("no scheme casino", "", "", None, "block"),
        ("", "", "", None, "allow"),
    ]
    df = spark.createDataFrame([(i, r[0], "x", "y") for i, r in enumerate(rows)], "page_id bigint, url string, host string, verdict string")
    got = {r["page_id"]: (r["host"], r["path"], r["rule"], r["verdict"]) for r in urls.filter_urls(df).collect()}
    assert got == {i: r[1:] for i, r in enumerate(rows)}
    assert urls.filter_urls(df.limit(0)).count() == 0


# -- 7: repeated strings --------------------------------------------------------------------------------------------------------


def brute_repeats(texts, length):
    seen = Counter(t[i : i + length] for t in texts for i in range(len(t) - length + 1))
    out = []
    for t in texts:
        cover = np.zeros(len(t) + 1, int)
        for i in range(len(t) - length + 1):
            if seen[t[i : i + length]] > 1:
                cover[i] += 1
                cover[i + length] -= 1
        on = np.cumsum(cover)[:-1] > 0 if len(t) else np.zeros(0, bool)
        kept = np.frombuffer(t, np.uint8)[~on].tobytes()
        out.append((len(t), int(on.sum()), int((np.diff(on.astype(int), prepend=0) == 1).sum()), hashlib.sha256(kept).hexdigest()))
    return out


def test_backward_extension_against_brute_force():
    rng = np.random.default_rng(1)
    for _ in range(200):
        length = int(rng.integers(2, 12))
        pieces = [bytes(rng.integers(97, 97 + rng.integers(1, 4), rng.integers(0, 60)).astype(np.uint8)) for _ in range(rng.integers(1, 6))]
        where, at = defaultdict(list), 0
        for p in pieces:
            for i in range(len(p) - length + 1):
                where[p[i : i + length]].append(at + i)
            at += len(p) + 1
        assert set(repeats.repeated_starts(pieces, length).tolist()) == {x for v in where.values() if len(v) > 1 for x in v}


@pytest.mark.parametrize("options", [{}, {"anchor_contexts": 3, "shard_bytes": 4000}])
def test_repeats_against_brute_force(spark, options):
    shared = [prose(900 + i, 30) for i in range(4)]
    rng = random.Random(3)
    rows = [(i, prose(i, rng.randint(0, 40)) + rng.choice(["", *shared]) + prose(100 + i, 20) + rng.choice(["", *shared])[: rng.randint(0, 200)], "a") for i in range(60)]
    rows += [(100, "ab" * 300, "a"), (101, "x" * 90, "a"), (102, rows[3][1], "a"), (103, None, "a"), (104, "", "a"), (None, shared[0], "a"), (105, "\x00" * 130, "a")]
    got = repeats.remove_repeats(table(spark, rows), length=80, gram=16, **options)
    names = ["n_bytes", "n_removed", "n_spans", "kept_sha256"]
    expected = Counter(zip((i for i, _, _ in rows), brute_repeats([(t or "").encode() for _, t, _ in rows], 80), strict=True))
    assert Counter((r["doc_id"], tuple(r[n] for n in names)) for r in got.collect()) == expected


def brute_passages(texts, n):
    """Runs of words, and words, that strings of n words with two places cover."""
    words = [(t or "").encode().split() for t in texts]
    seen = Counter(tuple(w[i : i + n]) for w in words for i in range(len(w) - n + 1))
    out = []
    for w in words:
        covered = [False] * (len(w) + 1)
        for i in range(len(w) - n + 1):
            if seen[tuple(w[i : i + n])] > 1:
                covered[i : i + n] = [True] * n
        out.append((sum(b and not a for a, b in zip([False, *covered], covered)), sum(covered)))
    return out


@pytest.mark.parametrize("options", [{}, {"shard_bytes": 400}, {"anchor_contexts": 0}])
def test_repeated_passages_against_brute_force(spark, options):
    shared = [prose(700 + i, 20 + i) for i in range(5)]
    rng = random.Random(5)
    rows = [(i, " \n".join([prose(i, rng.randint(0, 40)), rng.choice(["", *shared]), prose(300 + i, 9), rng.choice(["", *shared])]), "a") for i in range(80)]
    rows += [(100, "ab " * 300, "a"), (101, rows[3][1], "a"), (102, None, "a"), (103, " ", "a"), (None, shared[0], "a"), (104, shared[1].upper(), "a"), (105, "a b " * 12, "a")]
    got = repeats.remove_repeats(table(spark, rows), length=80, gram=16, passage_words=21, **options)
    expected = Counter(zip((i for i, _, _ in rows), brute_passages([t for _, t, _ in rows], 21), strict=True))
    assert Counter((r["doc_id"], (r["n_passages"], r["n_passage_words"])) for r in got.collect()) == expected


def test_repeats_on_the_given_table(spark, sf):
    docs = docs_of(spark, sf).select("doc_id", "text").toPandas()
    texts = [t.encode() for t in docs.text]
    expected = {i: a + b for i, a, b in zip(docs.doc_id, brute_repeats(texts, 400), brute_passages(docs.text, 51), strict=True)}
    got = {r[0]: tuple(r[1:]) for r in queries.op7_repeated_strings(spark, sf).collect()}
    assert got == expected and any(v[1] for v in expected.values()) and any(v[4] and not v[1] for v in expected.values())


def test_repeats_of_an_empty_table(spark, empty):
    assert repeats.remove_repeats(empty, with_text=True, passage_words=51).count() == 0


# -- 8: packing ---------------------------------------------------------------------------------------------------------------


def whole_tokenizer():
    from tokenizers import Tokenizer

    return Tokenizer.from_file(packing.vocabulary())


def check_pieces(rows, ids_of):
    by, sequences = defaultdict(list), defaultdict(list)
    for r in rows:
        by[r["doc_id"]].append((r["start"], r["length"], r["ids_crc32"], r["doc_tokens"]))
        sequences[r["sequence_id"]].append((r["offset"], r["length"]))
    for pieces in sequences.values():
        at = 0
        for offset, n in sorted(pieces):
            assert offset == at and n > 0
            at += n
        assert at <= packing.WINDOW and at & (at - 1) == 0
    for d, pieces in by.items():
        ids, at = ids_of[d], 0
        for start, n, crc, total in sorted(pieces):
            assert start == at and total == len(ids)
            assert crc == zlib.crc32(np.array(ids[start : start + n], "<u4").tobytes())
            at += n
        assert at == len(ids)
    assert set(by) == set(ids_of)


def test_packing_holds_every_token_once(spark, sf):
    tool = whole_tokenizer()
    texts = dict(docs_of(spark, sf).select("doc_id", "text").collect())
    ids_of = {d: [*tool.encode(t or "", add_special_tokens=False).ids, 1] for d, t in texts.items()}
    check_pieces(queries.op8_lexical_packing(spark, sf).collect(), ids_of)


def test_packing_edges(spark, empty):
    rows = [(i, t, s) for i, (_, t, s) in enumerate(EDGE)]
    tool = whole_tokenizer()
    ids_of = {i: [*tool.encode(t or "", add_special_tokens=False).ids, 1] for i, t, _ in rows}
    check_pieces(packing.pack_documents(table(spark, rows), shard_windows=1).collect(), ids_of)
    assert packing.pack_documents(empty).count() == 0
    assert packing.pack_documents(table(spark, EDGE)).agg(F.sum("length")).first()[0] == sum(map(len, ids_of.values()))


def test_words_are_encoded_as_the_tokenizer_does():
    tool = packing.WordTokenizer(packing.vocabulary())
    rng = random.Random(5)
    parts = ["a", "B", "É", "ß", "İ", "Σ", "Ⱥ", "1", "²", "'", "'s", "'re", "'LL", " ", "\t", "\x1c", "\x1f", "\x85", "\xa0", " ", "\n", "<|", "<|endoftext|>", "!!", "%%%", "ª", "º", "ſ", "ǅ", "́", "漢", "😀", "\x00", "\xad", "_", "the "]
    for _ in range(3000):
        text = "".join(rng.choice(parts) for _ in range(rng.randint(0, 14)))
        assert tool.encode(text) == np.array(tool.tokenizer.encode(text, add_special_tokens=False).ids, "<u2").tobytes()


def test_neighbours_fill_a_seed_first():
    """A seed's best unused neighbour follows it, and everything is packed without gaps."""
    a, b = np.array([5, 6, 7, 8] * 3, np.uint16), np.array([15, 16, 17, 18] * 3, np.uint16)
    docs = [a, b, a, b, np.array([30, 31], np.uint16)]
    index = packing.Index(docs, np.full(100, 1.0), 10.0)
    first = next(iter(packing.pack_shard([len(d) for d in docs], index.scores, 24)))
    assert [i for i, _, _ in first] == [0, 2]
    sizes = [sum(n for _, _, n in s) for s in packing.pack_shard([len(d) for d in docs], index.scores, 16)]
    assert sum(sizes) == 50 and all(s & (s - 1) == 0 for s in sizes) and sizes.count(16) == 3


def test_neighbours_from_anywhere_share_a_window(spark):
    """Forty subjects of twelve texts each over some eighty shards: most of a window is of its seed's subject."""
    rng = random.Random(8)
    words = [prose(3000 + i, 1) + prose(4000 + i, 1) for i in range(1200)]
    rows = [(12 * i + j, " ".join(rng.choice(words[30 * i : 30 * i + 30]) for _ in range(40)), "a") for i in range(40) for j in range(12)]
    sequences = defaultdict(list)
    for r in packing.pack_documents(table(spark, rows).repartition(4), window=512, shard_windows=2).collect():
        sequences[r["sequence_id"]].append((r["offset"], r["doc_id"] // 12))
    pieces = [(sorted(s)[0][1], subject) for s in sequences.values() for _, subject in sorted(s)[1:]]
    assert sum(a == b for a, b in pieces) > 0.4 * len(pieces)  # a blind deal: under 0.03


# -- 9: audio -------------------------------------------------------------------------------------------------------------------


def test_audio_round_trip(spark, sf, edge, empty):
    texts = dict(docs_of(spark, sf).select("doc_id", "text").collect())
    for r in queries.op9_telephony_audio(spark, sf).collect():
        raw = texts[r["doc_id"]].encode()
        padded = raw + b"\0" * (-len(raw) % 64 or (64 if not raw else 0))
        assert (r["n_bytes"], r["payload_bytes"], r["payload_sha256"], r["tail_crc32"]) == (len(raw), len(padded), hashlib.sha256(padded).hexdigest(), zlib.crc32(padded[-64:]))
    rows = audio.store_text_audio(edge, keep_media=True).collect()
    assert all(hashlib.sha256(r["media"]).hexdigest() == r["media_sha256"] and len(r["media"]) == r["media_bytes"] for r in rows)
    assert {r["n_bytes"] for r in rows if r["doc_id"] in (1, 2)} == {0} and min(r["payload_bytes"] for r in rows) == 64
    assert len({r["feature"] for r in rows if r["doc_id"] in (6, 8)}) == 1
    assert audio.store_text_audio(empty).count() == 0


def one_by_one(payload, codec):
    """16-bit samples of stored bytes, a sample at a time, with plain integers."""
    if codec == "mulaw":
        for b in payload:
            b = 255 - b
            size = ((2 * (b % 16) + 33) * 2 ** (b // 16 % 8) - 33) * 4
            yield -size if b >= 128 else size
    elif codec == "alaw":
        for b in payload:
            b ^= 0x55
            part, low = b // 16 % 8, b % 16
            size = (2 * low + 1) * 8 if part == 0 else (2 * low + 33) * 8 * 2 ** (part - 1)
            yield size if b >= 128 else -size
    else:
        for at in range(0, len(payload), 64):
            value, index = int.from_bytes(payload[at : at + 2], "little", signed=True), min(payload[at + 2], 88)
            yield value
            for b in payload[at + 4 : at + 64]:
                for code in (b % 16, b // 16):
                    step = int(audio.IMA_STEPS[index])
                    move = step // 8 + sum(step // part for bit, part in ((1, 4), (2, 2), (4, 1)) if code & bit)
                    value = max(-32768, min(32767, value - move if code & 8 else value + move))
                    index = max(0, min(88, index + int(audio.IMA_MOVES[code % 8])))
                    yield value


def test_audio_formats_against_one_by_one(spark, sf):
    """Each stored text's PCM at its own rate equals samples computed alone, in all three formats, and the feature tells of them."""
    rows = audio.store_text_audio(docs_of(spark, sf), to=8000, keep_media=True).collect()
    seen = Counter()
    for r in rows:
        codec = r["feature"].split(";")[0].removeprefix("codec=")
        samples = list(one_by_one(bytes(audio.unwrap(r["media"])[4]), codec))
        assert audio.unwrap(r["pcm"])[4] == np.array(samples, "<i2").tobytes()
        assert f"samples={len(samples)};" in r["feature"] and r["feature"].endswith(f"{zlib.crc32(np.array(samples, '<i2').tobytes()):08x}")
        seen[codec] += 1
    assert set(seen) == {"mulaw", "alaw", "ima"}


def test_audio_runs_and_parts(monkeypatch):
    """Runs of texts and parts of blocks change no value."""
    texts = [prose(70 + i, 5 + 40 * i).encode() for i in range(12)] + [b""]
    files = [audio.wrap(audio.padded(t), audio.IMA, 8000, 4, 64) for t in texts]
    alone = [audio.expand(f)[0] for f in files]
    monkeypatch.setattr(audio, "BLOCKS_AT_ONCE", 3)
    assert all((a == b).all() and len(a) == len(b) for (a, _), b in zip(audio.expand_files(files), alone, strict=True))
    assert [t for run in audio.runs(texts, 300) for t in run] == texts and audio.decode_ima_files([], 64) == []
    assert all(len(run) == 1 or sum(map(len, run)) <= 300 for run in audio.runs(texts, 300))


def test_companding_tables():
    assert audio.MULAW_TABLE[[0, 0x7F, 0x80, 0xFF]].tolist() == [-32124, 0, 32124, 0]
    assert audio.ALAW_TABLE[[0xD5, 0x55, 0xAA, 0x2A]].tolist() == [8, -8, 32256, -32256]
    for t in (audio.MULAW_TABLE, audio.ALAW_TABLE):
        back = t[audio.companded(t.astype(int), t)]
        assert (back == t).all()


def test_adpcm_blocks_against_one_by_one():
    x = (9000 * np.sin(np.arange(3000) / 9)).astype("<i2")
    data = audio.encode_ima(x, 64)
    whole = audio.decode_ima(data, 64)
    alone = np.concatenate([audio.decode_ima(data[i : i + 64], 64) for i in range(0, len(data), 64)])
    assert (whole == alone).all() and np.abs(whole[: len(x)].astype(int) - x)[200:].mean() < 700
    assert len(audio.decode_ima(b"", 64)) == 0


def test_to_pcm_and_broken_files(spark):
    x = (3000 * np.sin(np.arange(800) / 5)).astype("<i2")
    files = [audio.wrap(audio.companded(x.astype(int), audio.ALAW_TABLE).tobytes(), audio.ALAW, 8000, 8, 1), audio.wrap(audio.encode_ima(x, 256), audio.IMA, 8000, 4, 256), audio.wrap(x.tobytes(), audio.PCM, 11025, 16, 2), b"broken", None]
    df = spark.createDataFrame([(i, f) for i, f in enumerate(files)], "id bigint, media binary")
    got = {r["id"]: r for r in audio.to_pcm(df, "id", "media").collect()}
    assert [got[i]["pcm"] is None for i in range(5)] == [False, False, False, True, True] and got[3]["error"]
    assert audio.unwrap(got[0]["pcm"])[1] == 16000 and len(audio.unwrap(got[2]["pcm"])[4]) == 2 * (800 * 16000 // 11025)


# -- 10: quality ------------------------------------------------------------------------------------------------------------------


def test_quality_held_out_accuracy(spark):
    sf = "/root/testdata/sf0.01"
    got = queries.op10_compression_quality(spark, sf).join(spark.read.parquet(f"{sf}/labels.parquet"), "doc_id").toPandas()
    out = got[got.held_out]
    assert len(out) > 50 and (out.predicted == out.quality).mean() > 0.93
    assert all(h == (zlib.crc32(str(d).encode()) % 4 == 2) for d, h in zip(got.doc_id, got.held_out, strict=True))
    assert got.score.between(0, 1).all() and ((got.score >= 0.7).astype(int) == got.predicted).all()


def test_quality_uses_text_alone_and_no_held_out_label(spark):
    rows = [(i, prose(i, 60) if i % 3 else ("ZZ!! " * 50), "a") for i in range(200)]
    docs = table(spark, rows)
    labels = spark.createDataFrame([(i, int(bool(i % 3))) for i in range(200)], "doc_id bigint, quality int")
    model = quality.fit(docs, labels)
    flipped = labels.withColumn("quality", F.when(quality.held_out(F.col("doc_id")), 1 - F.col("quality")).otherwise(F.col("quality")))
    assert quality.fit(docs, flipped) == model
    score = {r["doc_id"]: r["score"] for r in quality.score_quality(docs, model).collect()}
    assert min(score[i] for i in range(200) if i % 3) > max(score[i] for i in range(0, 200, 3))


def test_quality_learns_from_whole_texts(spark):
    """Junk only below a clean head of 4,000 characters."""
    head = [prose(i, 700)[:4000] for i in range(120)]
    rows = [(i, head[i] + (prose(5000 + i, 700) if i % 2 else f"ZZ!! q{i} $$ " * 400), "a") for i in range(120)]
    docs = table(spark, rows)
    labels = spark.createDataFrame([(i, i % 2) for i in range(120)], "doc_id bigint, quality int")
    score = {r["doc_id"]: r["score"] for r in quality.score_quality(docs, quality.fit(docs, labels)).collect()}
    assert min(score[i] for i in range(1, 120, 2)) > 0.5 > max(score[i] for i in range(0, 120, 2))


def test_quality_edges(spark, edge, empty):
    none = spark.createDataFrame([], "doc_id bigint, quality int")
    model = quality.fit(edge, none)
    assert {r["score"] for r in quality.score_quality(edge, model).collect()} == {0.5}
    one = spark.createDataFrame([(1, 1), (None, 0), (2, 1)], "doc_id bigint, quality int")
    assert quality.fit(edge, one).constant == 1.0
    assert quality.score_quality(empty, model).count() == 0
    assert quality.keep_good(edge, model).columns == edge.columns and quality.keep_good(edge, model).count() == len(EDGE)
