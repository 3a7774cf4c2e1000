"""Near-duplicate join against brute force over all pairs."""

import random
from collections import Counter

import pytest

from routeweave.llm import graph, neardup


def plain_sets(rows):
    out = {}
    for doc_id, text in rows:
        w = (text or "").encode().lower().split()
        out[doc_id] = {tuple(w[i : i + 5]) for i in range(len(w) - 4)} if len(w) >= 5 else ({tuple(w)} if w else set())
    return out


def brute(rows):
    sets = plain_sets(rows)
    root = {k: k for k in sets}

    def find(x):
        while root[x] != x:
            x = root[x]
        return x

    where = {}
    for k in sorted(sets):
        shared = Counter(o for x in sets[k] for o in where.get(x, ()))
        for o, n in shared.items():
            if 100 * n >= 75 * (len(sets[k]) + len(sets[o]) - n):
                a, b = sorted((find(o), find(k)))
                root[b] = a
        for x in sets[k]:
            where.setdefault(x, []).append(k)
    return {k: (len(sets[k]), find(k)) for k in sets}


def ours(spark, rows):
    frame = spark.createDataFrame([(i, t, "x", "y") for i, t in rows], "doc_id long, text string, n string, sig string")
    return {r.doc_id: (r.n_shingles, r.component_id) for r in neardup.near_duplicates(frame).collect()}


def made(seed, sizes, copies, edits, vocabulary=400):
    rng = random.Random(seed)
    word = lambda: f"w{rng.randrange(vocabulary)}"
    rows, key = [], 0
    for n in sizes:
        base = [word() for _ in range(n)]
        for _ in range(copies):
            text = list(base)
            for _ in range(rng.randint(0, edits)):
                if rng.random() < 0.5 and text:
                    text[rng.randrange(len(text))] = word()
                else:
                    text = text[: rng.randint(max(0, len(text) - 2), len(text))] + [word()] * rng.randint(0, 1)
            rows.append((key, " ".join(text)))
            key += 1
    rng.shuffle(rows)
    return rows


@pytest.mark.parametrize("edge", [0, 3, 7, 10])
def test_all_boundaries_give_the_same_links(spark, monkeypatch, edge):
    monkeypatch.setattr(neardup, "boundary", lambda sizes: edge)
    rows = made(edge, [*range(1, 40), 60, 90], 6, 2)
    assert ours(spark, rows) == brute(rows)


@pytest.mark.parametrize("light_list", [2, 8, 1000])
def test_large_group_of_near_copies_over_many_blocks(spark, monkeypatch, light_list):
    monkeypatch.setattr(neardup, "BLOCK", 16)
    monkeypatch.setattr(neardup, "LIGHT_LIST", light_list)
    rows = made(5, [60], 300, 6) + [(1000 + i, t) for i, t in made(6, [30, 200], 40, 9)]
    assert ours(spark, rows) == brute(rows)


def test_edges(spark):
    rows = [(1, None), (2, ""), (3, " \t\n"), (4, "A b"), (5, "a B"), (6, "a b c d e"), (7, "a  b\tc d e"), (8, "x " * 30_000), (9, "x x x x x"), (10, "a b"), (11, "É b"), (12, "é b"), (-3, "a b")]
    got = ours(spark, rows)
    assert got == brute(rows) and got[5] == (1, -3) and got[1] == (0, 1) and got[12][1] == 12
    assert ours(spark, rows[:0]) == {}


def test_repeated_rows_and_null_ids(spark):
    frame = spark.createDataFrame([(1, "a b c d e f"), (1, "a b c d e f"), (None, "a b c d e f"), (None, "z"), (2, "a b c d e f")], "doc_id long, text string")
    rows = sorted((r.doc_id is None, r.doc_id or 0, r.n_shingles, r.component_id) for r in neardup.near_duplicates(frame).collect())
    assert rows == [(False, 1, 2, 1), (False, 1, 2, 1), (False, 2, 2, 1), (True, 0, 1, None), (True, 0, 2, 1)]
    assert neardup.keep_one(frame).count() == 4


def test_one_id_with_different_texts(spark):
    a, b = " ".join(f"a{i}" for i in range(40)), " ".join(f"b{i}" for i in range(60))
    frame = spark.createDataFrame([(0, a, "p"), (1, a, "q"), (1, b, "r"), (2, b + " c", "s"), (3, "x", "t")], "doc_id long, text string, source string")
    assert sorted((r.doc_id, r.n_shingles, r.component_id) for r in neardup.near_duplicates(frame).collect()) == [(0, 36, 0), (1, 36, 0), (1, 56, 0), (2, 57, 0), (3, 1, 3)]
    assert sorted(r.source for r in neardup.keep_one(frame).collect()) == ["p", "r", "t"]


@pytest.mark.parametrize("stretch", [40, 500_000])
def test_long_runs_are_shortened_before_the_shuffle(spark, monkeypatch, stretch):
    monkeypatch.setattr(neardup, "STRETCH", stretch)
    monkeypatch.setattr(neardup, "LIGHT_LIST", 4)
    rows = made(8, [4, 7, 9, 11, 60], 90, 2) + [(1000 + i, "s t u v w x y z") for i in range(60)]
    assert ours(spark, rows) == brute(rows)


def test_documents_table(spark):
    docs = spark.read.parquet("/root/testdata/sf0.01/documents.parquet")
    rows = [(r.doc_id, r.text) for r in docs.select("doc_id", "text").collect()]
    want = brute(rows)
    assert {r.doc_id: (r.n_shingles, r.component_id) for r in neardup.near_duplicates(docs).collect()} == want
    assert neardup.keep_one(docs).columns == docs.columns


def test_components_of_chains_stars_and_rings(spark):
    links = [(i, i + 1) for i in range(200)] + [(1000, 1000 + i) for i in range(300)] + [(2000 + i, 2000 + (i + 1) % 50) for i in range(50)] + [(5, 5)]
    got = {r.node: r.root for r in graph.components(spark.createDataFrame(links, "a long, b long")).collect()}
    assert got == {**{i: 0 for i in range(1, 201)}, **{1000 + i: 1000 for i in range(1, 300)}, **{2000 + i: 2000 for i in range(1, 50)}}


def test_large_clusters_are_sought_anew(spark, monkeypatch):
    """Sets that meet on frequent shingles only fall apart before their units are made; links stay those of brute force."""
    rng = random.Random(8)
    passage = [f"p{i}" for i in range(30)]
    rows = []
    for i in range(60):
        own = [f"w{i}x{j}" for j in range(4)]
        rows += [(2 * i, " ".join(own + passage[i % 12 : i % 12 + 14])), (2 * i + 1, " ".join(own + passage[i % 12 : i % 12 + 14 + rng.randint(0, 2)]))]
    seen = []
    monkeypatch.setattr(neardup, "LIGHT_LIST", 2)
    monkeypatch.setattr(neardup, "MANY", 8)
    monkeypatch.setattr(neardup, "FINER", (16, 64))
    monkeypatch.setattr(neardup, "first_units", lambda members, big, f=neardup.first_units: seen.append(members.groupBy("cluster").count().agg({"count": "max"}).first()[0]) or f(members, big))
    assert ours(spark, rows) == brute(rows)
    monkeypatch.setattr(neardup, "MANY", 1 << 40)
    assert ours(spark, rows) == brute(rows)
    assert seen[0] < seen[1]
