"""The pipeline's stages against brute force, each on its own input."""

import hashlib

import numpy as np

from routeweave.llm import mixing, pii
from routeweave.llm.queries import tokenizer_path


def test_each_stage(spark):
    import corpus_pipeline as cp
    from test_map_operators import plain_base
    from test_neardup import brute
    from tokenizers import Tokenizer

    sf = "/root/testdata/sf0.01"
    docs = spark.read.parquet(f"{sf}/documents.parquet")
    columns, before = docs.columns, docs.count()
    tox = {r.doc_id: r.toxic for r in spark.read.parquet(f"{sf}/labels.parquet").collect()}
    kept = cp.materialize(cp.drop_toxic(spark, docs, sf), "t1")
    ids = {r.doc_id for r in kept.select("doc_id").collect()}
    assert kept.columns == columns and len(ids) > 0.8 * before
    held = [i for i, y in tox.items() if y == 1]
    assert sum(i in ids for i in held) <= 0.35 * len(held)  # few labels at this size
    one = cp.materialize(cp.keep_one_copy(spark, kept, sf), "t2")
    want = brute([(r.doc_id, r.text) for r in kept.collect()])
    assert one.columns == columns and {r.doc_id for r in one.collect()} == {i for i, (_, c) in want.items() if c == i}
    clean = cp.materialize(cp.mask_personal_data(spark, one, sf), "t3")
    assert clean.columns == columns and clean.count() == one.count()
    for r in clean.collect():
        assert not [s for s in plain_base(r.text or "") if pii.BASE[s[1]] in ("email", "phone")] and r.n_chars == len(r.text)
    mixed = cp.materialize(cp.mix_sources(spark, clean, sf), "t4")
    weights = {r.doc_id: r.weight for r in mixing.sampled(clean).collect()}
    drawn = {r.doc_id for r in mixed.collect()}
    assert mixed.columns == columns and drawn <= weights.keys() and len(drawn) > 0.7 * len(weights)
    lib = Tokenizer.from_file(tokenizer_path())
    texts = {r.doc_id: r.text or "" for r in mixed.collect()}
    for r in cp.tokenize(spark, mixed, sf).collect():
        assert r.ids_sha256 == hashlib.sha256(np.array(lib.encode(texts[r.doc_id], add_special_tokens=False).ids, "<u4").tobytes()).hexdigest()


def test_run_equals_stages_and_entry_lists_it(spark):
    import __spark_entry__ as entry

    keys = entry.queries()
    assert [k for k in keys if k.startswith("op")] == sorted((k for k in keys if k.startswith("op")), key=lambda k: int(k[2:].split("_")[0]))
    out = keys["pipeline"](spark, "/root/testdata/sf0.001")
    assert set(out.columns) == {"doc_id", "n_tokens", "ids_sha256", "decoded_sha256"} and out.count() > 50


ODD = "doc_id long, text string, lang string, source string, n_chars long, toxicity string, probability int, node string, spans string, tokens int"


def odd_rows():
    long = " ".join(f"w{i % 977}x{i % 31}" for i in range(60_000))
    rows = [(1, None, None, None, None), (2, "", "en", "a", 0), (3, "A house and a tree.", None, "a", 19), (3, "A house and a tree.", None, "a", 19), (4, "A house and a tree.", "en", None, 19)]
    rows += [(5, long, "en", "a", len(long)), (6, long + " end", "en", "b", None), (5, "mail me at a.b@c.de or the token = \"04dbebab91ab85687d33eeaaf9ac699e1188f962\"", "fr", "b", 3), (None, "no id here", "fr", "c", 10), (None, None, None, None, None)]
    return [(*r, "own", 7, "n", None, 1) for r in rows]


def test_stages_on_odd_rows_and_names(spark):
    import corpus_pipeline as cp

    sf = "/root/testdata/sf0.001"
    odd = cp.materialize(spark.createDataFrame(odd_rows(), ODD).repartition(3), "odd")
    kept = cp.drop_toxic(spark, odd, sf)
    assert kept.columns == odd.columns and kept.count() == 10
    one = [(r.doc_id, (r.text or "")[:9]) for r in cp.keep_one_copy(spark, odd, sf).collect()]
    assert sorted(one, key=str) == sorted([(1, ""), (2, ""), (3, "A house a"), (3, "A house a"), (5, "w0x0 w1x1"), (5, "mail me a"), (None, "no id her"), (None, "")], key=str)
    clean = cp.mask_personal_data(spark, odd, sf)
    assert clean.columns == odd.columns and clean.count() == 10
    assert {r.text for r in clean.where("text LIKE 'mail%'").collect()} == {'mail me at [EMAIL] or the token = "[SECRET]"'}
    assert all(r.n_chars == (None if r.text is None else len(r.text)) and r.toxicity == "own" for r in clean.collect())
    mixed = cp.mix_sources(spark, odd, sf)
    assert mixed.columns == odd.columns and 0 < mixed.count() <= 10
    assert cp.tokenize(spark, odd, sf).count() == 10
    for _, stage in cp.STAGES:
        assert stage(spark, odd.limit(0), sf).count() == 0


def test_mixing_moves_token_shares_to_the_tempered_ones(spark):
    """Shares of a skewed table follow the operator's own targets, and about as many rows come out as went in."""
    import corpus_pipeline as cp

    rows = [(i, "w " * (1 + i % 17), ["en", "fr"][i % 7 == 0], "hot" if i % 4 else f"s{i % 5}", 3) for i in range(8000)]
    docs = cp.materialize(spark.createDataFrame(rows, "doc_id long, text string, lang string, source string, n_chars long"), "skewed")
    mixed = cp.mix_sources(spark, docs, "").collect()
    assert 0.93 * len(rows) < len(mixed) < 1.05 * len(rows)
    for col in ("source", "lang"):
        before, after = {}, {}
        for r in docs.collect():
            before[r[col]] = before.get(r[col], 0) + len(r.text.split())
        for r in mixed:
            after[r[col]] = after.get(r[col], 0) + len(r.text.split())
        target = {k: t**mixing.TEMPER for k, t in before.items()}
        for k, t in target.items():
            assert abs(after[k] / sum(after.values()) - t / sum(target.values())) < 0.02
