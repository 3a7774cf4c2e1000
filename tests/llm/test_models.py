"""Language, html and toxicity: held-out accuracy, brute force and edge cases."""

import zlib

import numpy as np
import pytest

from routeweave.llm import html, language, toxicity
from routeweave.llm.queries import op5_language, op8_html, op10_toxicity

SF = "/root/testdata/sf0.01"


def test_automaton_knows_all_substrings():
    text = [1, 2, 1, 2, 3, 1, 1, 2, 2, 3]
    step = language.automaton(text)

    def holds(part):
        s = 0
        for c in part:
            s = step[s].get(c)
            if s is None:
                return False
        return True

    subs = {tuple(text[i:j]) for i in range(len(text)) for j in range(i + 1, len(text) + 1)}
    assert all(map(holds, subs))
    rng = np.random.default_rng(1)
    for _ in range(300):
        part = tuple(rng.integers(1, 5, rng.integers(1, 5)).tolist())
        assert holds(part) == (part in subs)


def test_phrases_equal_plain_greedy_parse():
    samples = {"aa": ["hello world the quick brown fox"], "bb": ["bonjour le monde et la rose"]}
    model = language.train(samples)
    own = {k: " ".join(map(language.letters_only, v)) for k, v in samples.items()}

    def plain(text, known):
        n = i = 0
        while i < len(text):
            j = i + 1
            while j <= len(text) and text[i:j] in known:
                j += 1
            i = max(i + 1, j - 1)
            n += 1
        return n

    texts = ["hello rose", "the monde zzz fox", "ж hello ж", "x" * 3000 + " world", "the quick brown fox" * 200]
    for text in texts:
        code = model.code(text)
        got = model.phrases([code])[0]
        shown = [" " if c == 0 else "\0" if c == 1 else text_char(model, c) for c in code]
        for k, lang in enumerate(model.langs):
            want = sum(plain("".join(shown[lo : lo + language.STRETCH]), own[lang]) for lo in range(0, len(code), language.STRETCH))
            assert got[k] == want, text


def text_char(model, c):
    return chr(int(np.flatnonzero(model.symbol == c)[0]))


def test_language_held_out(spark):
    lang = {r.doc_id: r.lang for r in spark.read.parquet(f"{SF}/documents.parquet").select("doc_id", "lang").collect()}
    rows = op5_language(spark, SF).collect()
    assert len(rows) == len(lang)
    held = [r for r in rows if r.held_out]
    assert all(r.held_out == (zlib.crc32(str(r.doc_id).encode()) % 4 == 2) and 0 <= r.score <= 1 for r in rows)
    assert np.mean([r.lang_pred == lang[r.doc_id] for r in held]) > 0.95


def test_language_repeated_rows(spark):
    learnt = [i for i in range(40) if zlib.crc32(b"%d" % i) % 4 != 2][:6]
    data = [(i, ("the house and the garden " if k % 2 else "la maison et le jardin ") * 30, "en" if k % 2 else "fr") for k, i in enumerate(learnt)] * 2
    docs = spark.createDataFrame([*data, (None, "la maison", "fr")], "doc_id long, text string, lang string")
    rows = [(r.doc_id, r.lang_pred) for r in language.digest(docs).collect()]
    assert sorted(rows, key=str) == sorted([(i, lang) for i, _, lang in data] + [(None, "fr")], key=str)


def test_language_edges(spark):
    data = [(1, None, "en", "x"), (2, "", "en", "x"), (3, "123 !! 😀", "en", "x"), (4, "the house and the garden " * 30, "en", "x"), (5, "la maison et le jardin " * 30, "fr", "x"), (6, "the house", None, "x"), (7, "la maison " * 50_000, None, "x")]
    docs = spark.createDataFrame(data, "doc_id long, text string, lang string, score string")
    rows = {r.doc_id: r.lang_pred for r in language.digest(docs).collect()}
    assert [rows[i] for i in (1, 2, 3)] == ["und"] * 3 and len(rows) == 7
    assert language.digest(docs.limit(0)).count() == 0


CASES = [
    (None, ""),
    ("", ""),
    ("<script>x", ""),
    ("<!-- x", ""),
    ("<article><h1>A b c</h1><p>One &amp; two\n three.</p><script>no</script><div class='ad'>Buy now</div><p>Last <b>bo</b>ld.</p></article><footer>&copy; x</footer>", "A b c One & two three. Last bold."),
]


def test_html_cases(spark):
    pages = spark.createDataFrame([(i, f"u{i}", h, "t", 9) for i, (h, _) in enumerate(CASES)], "page_id long, url string, html string, text string, n_chars int")
    got = {r.page_id: r for r in html.extract(pages).collect()}
    assert [got[i].text for i in range(len(CASES))] == [w for _, w in CASES]
    assert all(r.n_chars == len(r.text) for r in got.values())
    assert html.extract(pages.limit(0)).count() == 0


def test_html_held_out_layouts():
    model = html.default_model()
    right = total = 0
    for page in html.training_pages(120, seed=77):
        found = html.blocks(page)
        want = [int(b.text.startswith("¤")) for b in found]
        for b in found:
            b.text = b.text.removeprefix("¤").strip() or "."
        right += sum(np.array(model.label(found)) == want)
        total += len(want)
    assert right / total > 0.98


def test_html_viterbi_equals_enumeration():
    import itertools

    model = html.default_model()
    found = html.blocks("<nav><li><a>x</a></nav><h1>a title</h1><p>some text of it.</p><div class=ad>no</div><p>more text here</p><footer>f</footer>")
    score = lambda ys: sum(model.weights.get(f, (0, 0))[y] for y, fs in zip(ys, html.features(found)) for f in fs) + sum(model.step[a][b] for a, b in zip(ys, ys[1:]))
    assert model.label(found) == list(max(itertools.product((0, 1), repeat=len(found)), key=score))


def test_html_deep_and_broken_pages():
    for page in ("<div>" * 20000 + "x", "<p>" * 20000, "<script>" * 5000, '<a "' * 3000, "</div>" * 9000, "&#xZZ; &bogus; <" * 2000):
        html.blocks(page)


@pytest.mark.parametrize("part", ['<a "', '<a =">"', "<a x='>", "<x>a", "<x>a</y>", "<p class=a b>", "< ", "<!x", "</", '<i t="', "<textarea>"])
def test_html_work_is_linear(part):
    import time

    page = part * (1_000_000 // len(part))
    began = time.process_time()
    html.blocks(page)
    assert time.process_time() - began < 12  # quadratic work would take minutes


def test_html_quotes_count_in_values_only():
    texts = lambda page: [b.text for b in html.blocks(page)]
    assert texts('<p title="a>b">one</p><p ">two</p><p t=\'x>y\'>three</p>') == ["one", "two", "three"]
    assert texts('<p t="x>one</p><p>two</p>') == ["one", "two"] and texts("a <b and c") == ["a <b and c"]


def test_html_repeated_rows_and_long_page(spark):
    page = "<article>" + "<p>Some words stand in here, and more of them.</p>" * 20_000 + "</article><footer>x</footer>"
    rows = html.extract(spark.createDataFrame([(1, "u", page), (1, "u", page), (None, None, None)], "page_id long, url string, html string")).collect()
    assert [r.n_chars for r in rows] == [20_000 * 44 - 1 if r.page_id else 0 for r in rows] and len(rows) == 3


def test_html_pages_table(spark):
    rows = op8_html(spark, SF).collect()
    src = {r.page_id: r.html for r in spark.read.parquet(f"{SF}/pages.parquet").collect()}
    assert len(rows) == len(src) and all(r.text and "track(" not in r.text for r in rows)


@pytest.fixture(scope="module")
def toxic_docs(spark):
    rng = np.random.default_rng(4)
    clean = [" ".join(rng.choice(["house", "tree", "river", "walks", "green", "and", "the"], 30)) for _ in range(300)]
    toxic = [c + " you idiot scum " + c for c in clean[:150]]
    docs = spark.createDataFrame([(i, t, None, "x") for i, t in enumerate(clean + toxic)] + [(900, None, None, "x"), (901, "", None, "x"), (902, "a " * 60_000, None, "x")], "doc_id long, text string, lang string, score string")
    labels = spark.createDataFrame([(i, None, int(i >= 300)) for i in range(450)] + [(3, 1, 0), (None, 1, 1), (4, 1, None)], "doc_id long, quality int, toxic int")
    return docs, labels


def test_toxicity_fixture(toxic_docs):
    rows = toxicity.digest(*toxic_docs).collect()
    assert len(rows) == 453
    assert all(r.predicted == int(300 <= r.doc_id < 450) for r in rows if r.held_out and r.doc_id < 900)
    by = {r.doc_id: r for r in rows}
    assert by[900].score == by[901].score and by[902].predicted == 0
    assert toxicity.digest(toxic_docs[0].limit(0), toxic_docs[1]).count() == 0
    assert {r.score for r in toxicity.digest(toxic_docs[0], toxic_docs[1].limit(0)).collect()} == {0.0}


def test_toxicity_cut_at_the_class_mix_of_the_labels(spark, monkeypatch):
    """Half of the toxic rows read like a quarter of the clean ones: at 1:8 these stay under the cut, at the 2:3 of a sample capped by class they would not."""
    monkeypatch.setattr(toxicity, "PER_CLASS", 160)
    monkeypatch.setattr(toxicity, "CALIBRATE", 40, raising=False)
    rng = np.random.default_rng(6)
    plain = [" ".join(rng.choice(["house", "tree", "river", "walks", "green", "and", "the"], 30)) for _ in range(1800)]
    ends = ["idiot scum"] * 100 + ["rotten fool"] * 500 + ["old friend"] * 1200
    docs = spark.createDataFrame([(i, f"{t} you {e}") for i, (t, e) in enumerate(zip(plain, ends, strict=True))], "doc_id long, text string")
    labels = spark.createDataFrame([(i, int(i < 200)) for i in range(1800)], "doc_id long, toxic int")
    got = {r.doc_id: r.predicted for r in toxicity.digest(docs, labels).collect() if r.held_out}
    assert all(got[i] == (i < 100) for i in got)


def test_toxicity_equals_plain_convolution():
    rng = np.random.default_rng(3)
    words = [f"w{i}" for i in range(50)]
    texts = [" ".join(rng.choice(words, rng.integers(1, 40))) for _ in range(60)]
    model = toxicity.train(texts, np.array([i % 2 for i in range(60)], np.float32))
    for text, z in zip(texts, model.raw(texts, toxicity.Words(model))[0], strict=True):
        ids = [model.embed[r].sum(0) for r in toxicity.hashed(text.split())] + [np.zeros(toxicity.DIM)] * 2
        want, k = model.out[-1], 0
        for w, filt, bias in zip(toxicity.WIDTHS, model.filters, model.bias, strict=True):
            for f in range(toxicity.FILTERS):
                seen = [sum(ids[t + j] @ filt[j, :, f] for j in range(w)) for t in range(len(ids) - max(toxicity.WIDTHS) + 1)]
                want, k = want + max(max(seen) + bias[f], 0) * model.out[k], k + 1
        assert z == pytest.approx(want, abs=1e-4)


def test_toxicity_clashing_column_is_kept(toxic_docs):
    docs = toxic_docs[0].selectExpr("doc_id", "text", "'own' AS Toxicity")
    scored = toxicity.score(docs, None)
    assert scored.columns == ["doc_id", "text", "Toxicity", "toxicity_"] and {r.Toxicity for r in scored.limit(5).collect()} == {"own"}


def test_toxicity_held_out(spark):
    y = {r.doc_id: r.toxic for r in spark.read.parquet("/root/testdata/sf0.1/labels.parquet").collect()}
    rows = [r for r in op10_toxicity(spark, "/root/testdata/sf0.1").collect() if r.held_out and y.get(r.doc_id) is not None]
    hit = sum(r.predicted and y[r.doc_id] for r in rows)
    assert hit / sum(y[r.doc_id] for r in rows) > 0.9 and hit / max(1, sum(r.predicted for r in rows)) > 0.9
