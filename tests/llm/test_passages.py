"""Substring dedup against brute force over all windows."""

import hashlib
import random
import zlib

import pytest

from routeweave.llm import passages


def brute(rows):
    words = {i: (t or "").encode().split() for i, t in rows}
    first, gone = {}, {i: set() for i in words}
    for i in sorted(words):
        for s in range(len(words[i]) - 19):
            w = tuple(words[i][s : s + 20])
            if w in first:
                gone[i].update(range(s, s + 20))
            else:
                first[w] = (i, s)
    return {i: (len(ws), len(gone[i]), hashlib.sha256(b" ".join(w for k, w in enumerate(ws) if k not in gone[i])).hexdigest()) for i, ws in words.items()}


def ours(spark, rows):
    frame = spark.createDataFrame([(i, t, 1) for i, t in rows], "doc_id long, text string, start int")
    return {r.doc_id: (r.n_words, r.n_removed, r.kept_sha256) for r in passages.digest(frame).collect()}


@pytest.mark.parametrize("stretch", [300, 3_000_000])
def test_random_shared_passages(spark, monkeypatch, stretch):
    monkeypatch.setattr(passages, "STRETCH_BYTES", stretch)
    rng = random.Random(stretch)
    fresh = lambda n: [f"é{rng.randrange(10**6)}" if rng.random() < 0.7 else "a" for _ in range(n)]
    pool = [fresh(n) for n in (19, 20, 21, 25, 40, 60, 120)]
    rows = []
    for i in range(150):
        text = []
        for _ in range(rng.randint(0, 5)):
            text += fresh(rng.randint(0, 30))
            p = pool[rng.randrange(len(pool))]
            lo = rng.randint(0, max(0, len(p) - 20))
            text += p[lo : lo + rng.randint(15, 80)]
        rows.append((i * 7 % 150 - 40, rng.choice([" ", "\n", " \t "]).join(text)))
    assert ours(spark, rows) == brute(rows)


def test_edges(spark):
    long = " ".join(f"w{i}" for i in range(60_000))
    rows = [(1, None), (2, ""), (3, " \n"), (4, "a " * 19), (5, "a " * 20), (6, "b " * 45), (7, long), (8, long), (9, "x y\x1c z " * 30), (10, "a b c d e"), (-1, "a " * 20)]
    assert ours(spark, rows) == brute(rows)
    assert ours(spark, rows[:0]) == {}


def test_repeated_rows_and_null_ids(spark):
    text = " ".join(f"w{i}" for i in range(30))
    frame = spark.createDataFrame([(1, text), (1, text), (None, text), (2, text)], "doc_id long, text string")
    assert sorted((r.doc_id or 0, r.n_removed) for r in passages.dedup(frame).collect()) == [(0, 0), (1, 0), (1, 0), (2, 30)]


def test_one_id_with_different_texts(spark):
    a, b = " ".join(f"a{i}" for i in range(60)), " ".join(f"b{i}" for i in range(60))
    frame = spark.createDataFrame([(1, a), (2, a), (2, b), (3, b + " z")], "doc_id long, text string")
    assert sorted((r.doc_id, r.n_removed, r.text[:2]) for r in passages.dedup(frame).collect()) == [(1, 0, "a0"), (2, 0, "b0"), (2, 60, ""), (3, 60, "z")]


@pytest.mark.parametrize("fan", [2, 3])
def test_many_copies_ask_a_few_each(spark, monkeypatch, fan):
    monkeypatch.setattr(passages, "FAN", fan)
    monkeypatch.setattr(passages, "STRETCH_BYTES", 100)
    p = " ".join(f"p{i}" for i in range(45))
    rows = [(i, f"u{i} " * (i % 3) + p[: 130 + i] + f" v{i}") for i in range(120)]
    assert ours(spark, rows) == brute(rows)
    spark.conf.set("spark.sql.execution.arrow.maxRecordsPerBatch", "7")
    try:
        assert ours(spark, rows) == brute(rows)
    finally:
        spark.conf.unset("spark.sql.execution.arrow.maxRecordsPerBatch")


def test_words_decide_not_hashes(spark, monkeypatch):
    """All words of one first letter get one hash, so that windows of different words look equal; the automaton still removes only passages that are there word for word."""
    import numpy as np

    monkeypatch.setattr(passages, "WORD_HASH", lambda w: zlib.crc32(w[:1]) * 0x9E3779B97F4A7C15 % 2**64)
    letters = [chr(97 + int(x)) for x in np.random.default_rng(2).integers(0, 26, 60)]
    one, two = (" ".join(f"{c}{k}" for c in letters) for k in (1, 2))
    rows = [(1, one), (2, two), (3, one + " x"), (4, "y " + one)]
    assert ours(spark, rows) == brute(rows)


def test_no_automaton_no_removal(spark, monkeypatch):
    rows = [(i, " ".join(f"w{k}" for k in range(30))) for i in range(4)]
    assert sum(x[1] for x in ours(spark, rows).values()) == 90
    monkeypatch.setattr(passages, "compiled", lambda found: None)
    assert sum(x[1] for x in ours(spark, rows).values()) == 0


def test_documents_table(spark):
    docs = spark.read.parquet("/root/testdata/sf0.01/documents.parquet")
    rows = [(r.doc_id, r.text) for r in docs.select("doc_id", "text").collect()]
    assert {r.doc_id: (r.n_words, r.n_removed, r.kept_sha256) for r in passages.digest(docs).collect()} == brute(rows)
