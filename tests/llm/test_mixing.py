"""Raking against a plain loop, sampling shares and edge cases."""

from collections import defaultdict

import pytest

from routeweave.llm import mixing

DOCS = "doc_id long, text string, lang string, source string, n_chars long, topic string, weight double"


@pytest.fixture(scope="module")
def docs(spark):
    rows = [(i, "w " * (1 + i % 17) + ("| " * 9 if i % 5 == 0 else ""), ["en", "fr", None][i % 3], "hot" if i % 4 else f"s{i % 7}", 3, "clash", 1.0) for i in range(4000)]
    return spark.createDataFrame(rows, DOCS)


def test_rake_equals_plain_loop_and_meets_targets(docs):
    rows = [r.asDict() for r in mixing.sampled(docs, targets={"lang": {"en": 0.6, "fr": 0.3}}).collect()]
    cells = defaultdict(float)
    for r in rows:
        cells[(r["source"], r["lang"], r["topic"])] += r["n_tokens"]
    total = sum(cells.values())
    target = []
    for k in range(3):
        sums = defaultdict(float)
        for c, t in cells.items():
            sums[c[k]] += t
        p = {"en": 0.6, "fr": 0.3, "": 0.1} if k == 1 else {v: t**mixing.TEMPER for v, t in sums.items()}
        target.append({v: x / sum(p.values()) for v, x in p.items()})
    x = {c: t / total for c, t in cells.items()}
    for _ in range(mixing.ROUNDS):
        for k in range(3):
            sums = defaultdict(float)
            for c, t in x.items():
                sums[c[k]] += t
            x = {c: t * target[k][c[k]] / sums[c[k]] for c, t in x.items()}
    weight = {c: x[c] * total / cells[c] for c in cells}
    for r in rows:
        c = (r["source"], r["lang"], r["topic"])
        assert r["weight"] == pytest.approx(weight[c], abs=2e-6)
        assert r["probability"] == pytest.approx(weight[c] / max(weight.values()), abs=2e-6)
    shares = defaultdict(float)
    for c, t in cells.items():
        shares[c[1]] += t * weight[c] / total
    assert shares["en"] == pytest.approx(0.6, abs=1e-3) and shares[""] == pytest.approx(0.1, abs=1e-3)


def test_draw_follows_probabilities_and_repeats(docs):
    rows = mixing.sampled(docs).collect()
    assert sum(r.kept for r in rows) == pytest.approx(sum(r.probability for r in rows), rel=0.06)
    kept = {r.doc_id for r in rows if r.kept}
    drawn = mixing.sample(docs)
    assert drawn.columns == docs.columns and {r.doc_id for r in drawn.collect()} == kept


def test_gaps_and_tolerance(docs):
    few = {(r.marginal, r.value): r for r in mixing.gaps(docs, rounds=4).collect()}
    assert all(abs(r.gap - abs(r.target - r.reached)) < 1e-12 for r in few.values())
    assert max(r.gap for r in mixing.gaps(docs, rounds=100, tolerance=1e-7).collect()) <= 1e-7
    assert {m for m, _ in few} == set(mixing.MARGINALS) and sum(r.reached for r in few.values()) == pytest.approx(3)


def test_clashing_names_stay(spark, docs):
    odd = docs.selectExpr("*", "doc_id AS probability", "'a' AS cell_source", "1 AS tokens", "2 AS draw", "3 AS row", "4 AS `a.b`")
    drawn = mixing.sample(odd)
    assert drawn.columns == odd.columns and {r.doc_id for r in drawn.collect()} == {r.doc_id for r in mixing.sample(docs).collect()}


def test_edges(spark, docs):
    odd = spark.createDataFrame([(None, None, None, None, None, None, None), (1, "", "en", "a", 0, None, None), (1, "", "en", "a", 0, None, None), (2, "x " * 90_000, "en", "a", 0, None, None)], DOCS)
    rows = mixing.sampled(odd).collect()
    assert len(rows) == 4 and {r.n_tokens for r in rows} == {0, 90_000} and {r.weight for r in rows} == {1.0}
    assert mixing.sampled(docs.limit(0)).count() == 0 and mixing.sample(docs.limit(0)).count() == 0


def test_native_plan(docs):
    plan = mixing.sampled(docs)._jdf.queryExecution().toString()
    assert not any(x in plan for x in ("Python", "Arrow", "Pandas"))
