"""BPE, media, top-k and personal data against the tokenizers library, round trips and brute force."""

import hashlib
import random
import re
import zlib

import numpy as np
import pytest
from hypothesis import given, settings
from hypothesis import strategies as st
from pyspark.sql import functions as F

from routeweave.llm import bpe, media, pii, topk
from routeweave.llm.queries import tokenizer_path

DOCS = "doc_id long, text string, lang string, ids string, batch string"  # clashing extra columns
TEXTS = [None, "", " ", "Hello WORLD's <|endoftext|>x<|startoftext|> 12,3!!", "Σίσυφος ΟΔΟΣ İ ß é̀ \x1c\x1d a\x85b  c", "x" * 5000, "é" * 3000 + "😀👩‍👩‍👧 ½² ⅷ", "the the the", "the the the"]


@pytest.fixture(scope="module")
def docs(spark):
    return spark.createDataFrame([(i, t, None, "z", "b") for i, t in enumerate(TEXTS)], DOCS)


@pytest.fixture(scope="module")
def library():
    from tokenizers import Tokenizer

    return Tokenizer.from_file(tokenizer_path())


def test_bpe_equals_library_on_edge_texts_and_tables(spark, sf, docs, library):
    more = spark.read.parquet(f"{sf}/documents.parquet").select("doc_id", "text")
    for frame in (docs, more):
        texts = {r.doc_id: r.text or "" for r in frame.collect()}
        for r in bpe.digest(frame, tokenizer_path()).collect():
            ids = library.encode(texts[r.doc_id], add_special_tokens=False).ids
            assert r.n_tokens == len(ids)
            assert r.ids_sha256 == hashlib.sha256(np.array(ids, "<u4").tobytes()).hexdigest()
            assert r.decoded_sha256 == hashlib.sha256(library.decode(ids, skip_special_tokens=False).encode()).hexdigest()
    assert bpe.digest(docs.limit(0), tokenizer_path()).count() == 0


def test_bpe_encode_decode_frames(docs, library):
    back = {r.doc_id: r.text for r in bpe.decode(bpe.encode(docs, tokenizer_path()), tokenizer_path()).collect()}
    assert back == {i: library.decode(library.encode(t or "", add_special_tokens=False).ids, skip_special_tokens=False) for i, t in enumerate(TEXTS)}


@settings(max_examples=300, deadline=None)
@given(st.text(st.one_of(st.characters(codec="utf-8", exclude_categories=("Cn", "Cs")), st.sampled_from("abc'stre  ́Σ½<|>\x1c"))))
def test_bpe_fuzz(text):
    from tokenizers import Tokenizer

    lib = test_bpe_fuzz.__dict__.setdefault("lib", Tokenizer.from_file(tokenizer_path()))
    cache = bpe.load(tokenizer_path())
    ids = lib.encode(text, add_special_tokens=False).ids
    assert cache.encode(text) == np.array(ids, "<u4").tobytes()
    assert cache.decode(cache.encode(text)) == lib.decode(ids, skip_special_tokens=False)


def test_long_words_merge_alike():
    b = bpe.load(tokenizer_path()).bpe
    rng = random.Random(5)
    for _ in range(40):
        word = "".join(rng.choice("aethinorsé") for _ in range(150)).encode()
        assert b.merge(word) == b._merge_long([*(b.inner[x] for x in word[:-1]), b.last[word[-1]]])


def test_media_round_trip(docs):
    for r in media.features(media.store(docs)).collect():
        raw = (TEXTS[r.doc_id] or "").encode()
        want = raw + bytes(64 - len(raw) if len(raw) < 64 else -len(raw) % 64)
        assert (r.n_bytes, r.payload_bytes, r.payload_sha256) == (len(raw), len(want), hashlib.sha256(want).hexdigest())
        assert r.tail_crc32 == zlib.crc32(want[-64:]) and len(r.feature) == 16
    rows = {r.doc_id: r for r in media.features(media.store(docs)).collect()}
    assert rows[7][1:] == rows[8][1:] and rows[0][1:] == rows[1][1:]
    assert media.features(media.store(docs.limit(0))).count() == 0


def test_png_filters_and_damage():
    rng = np.random.default_rng(3)
    pixels = rng.integers(0, 256, (11, 64), np.uint8)
    lines = np.zeros((11, 65), np.uint8)
    for r in range(11):  # plain encoder of all five types
        kind = r % 5
        up = pixels[r - 1].astype(int) if r else np.zeros(64, int)
        left = np.concatenate([[0], pixels[r, :-1]]).astype(int)
        corner = np.concatenate([[0], up[:-1]])
        guess = [0 * up, left, up, (left + up) // 2, np.array([media._paeth(*map(int, t)) for t in zip(left, up, corner)])][kind]
        lines[r] = [kind, *((pixels[r] - guess) % 256)]
    assert (media.unfilter(lines) == pixels).all()
    png = media.write_png(pixels.tobytes())
    assert (media.read_png(png) == pixels).all()
    with pytest.raises(ValueError, match="damaged"):
        list(media.chunks(png[:50] + bytes([png[50] ^ 1]) + png[51:]))


def test_media_opens_in_another_reader():
    png = media.write_png(media.pad(b"abc" * 99))
    assert png[:8] == media.SIGNATURE and [k for k, _ in media.chunks(png)] == [b"IHDR", b"IDAT", b"IEND"]


def test_topk_brute_force(spark, sf):
    v = spark.read.parquet(f"{sf}/embeddings.parquet")
    rows = [(r.vec_id, np.floor(256 * np.array(r.embedding, float)).astype(int)) for r in v.collect() if r.embedding is not None and np.isfinite(np.array(r.embedding, float)).all()]
    want = []
    for q, x in rows:
        if q % 50 == 0:
            top = sorted((-int(x @ y), c) for c, y in rows if c != q)[:5]
            want += [(q, i + 1, c, -s) for i, (s, c) in enumerate(top)]
    got = [tuple(r) for r in topk.search(v, F.col("vec_id") % 50 == 0, 5).collect()]
    assert sorted(got) == sorted(want)


def test_topk_over_many_shards_and_blocks(spark, monkeypatch):
    for name, size in (("LEAST", 20), ("SHARD", 90), ("BLOCK", 7)):
        monkeypatch.setattr(topk, name, size)
    rng = np.random.default_rng(8)
    data = [(i, [float(x) for x in np.round(rng.normal(size=19) * (1 + i % 9), 2)]) for i in range(900)]
    v = spark.createDataFrame([(i, x, 1, 2) for i, x in data], "vec_id long, embedding array<double>, shard int, score int")
    whole = {i: np.floor(256 * np.array(x)).astype(int) for i, x in data}
    want = [(q, r + 1, c, -s) for q in whole if q % 10 == 0 for r, (s, c) in enumerate(sorted((-int(whole[q] @ whole[c]), c) for c in whole if c != q)[:5])]
    assert sorted(tuple(r) for r in topk.search(v, F.col("vec_id") % 10 == 0, 5).collect()) == sorted(want)


def test_topk_repeated_ids(spark):
    v = spark.createDataFrame([(0, [1.0, 0.0]), (0, [2.0, 0.0]), (1, [3.0, 0.0]), (1, [3.0, 0.0]), (2, [1.0, 0.0])], "vec_id long, embedding array<double>")
    got = sorted(tuple(r) for r in topk.search(v, F.col("vec_id") == 0, 5).collect())
    assert got == [(0, 1, 1, 3 * 65536), (0, 2, 1, 3 * 65536), (0, 3, 2, 65536)]


def test_media_feature_equals_plain_cosine_sums():
    import math

    rng = np.random.default_rng(5)
    for rows in (1, 7, 32, 45):
        pixels = rng.integers(0, 256, (rows, 64), np.uint8)
        at = [rows * i // 32 for i in range(32)] if rows >= 32 else [int(x) for x in np.linspace(0, rows, 33)[:-1]]
        cut = [*at, rows]
        small = [[np.mean([pixels[y, 2 * j : 2 * j + 2].mean() for y in (range(cut[i], cut[i + 1]) if rows >= 32 else [at[i]])]) for j in range(32)] for i in range(32)]
        low = [sum(small[y][x] * math.cos(math.pi * u * (y + 0.5) / 32) * math.cos(math.pi * w * (x + 0.5) / 32) for y in range(32) for x in range(32)) for u in range(8) for w in range(8)][1:]
        middle = sorted(low)[31]
        assert media.cosine_hash(pixels) == f"{int(''.join('1' if x > middle + 1e-7 else '0' for x in [middle, *low]), 2):016x}"


def test_topk_edges(spark):
    data = [(0, [1.0, 2.0]), (50, [1.0, 2.0]), (1, [1.0, 2.0]), (2, [1.0, None]), (3, None), (4, [float("nan"), 1.0]), (5, [1.0]), (100, [float("inf"), 0.0]), (6, [0.0, 0.0])]
    v = spark.createDataFrame(data, "vec_id long, embedding array<double>")
    got = sorted(tuple(r) for r in topk.search(v, F.col("vec_id") % 50 == 0, 5).collect())
    s = 256 * 256 + 512 * 512
    assert got == [(0, 1, 1, s), (0, 2, 50, s), (0, 3, 6, 0), (50, 1, 0, s), (50, 2, 1, s), (50, 3, 6, 0)]
    assert topk.search(v.limit(0), F.lit(True), 5).count() == 0


def test_topk_many_ties(spark):
    v = spark.range(3000).selectExpr("id AS vec_id", "array(1.0D, CASE WHEN id % 7 = 0 THEN 0.5D ELSE 0.25D END) AS embedding")
    got = sorted(tuple(r)[:3] for r in topk.search(v, F.col("vec_id") % 1000 == 0, 3).collect())
    assert got == [(0, 1, 7), (0, 2, 14), (0, 3, 21), (1000, 1, 0), (1000, 2, 7), (1000, 3, 14), (2000, 1, 0), (2000, 2, 7), (2000, 3, 14)]


def plain_base(text):
    found = [(m.start(), 0, m.end()) for m in re.finditer(r"[A-Za-z0-9._%+-]+@[A-Za-z0-9-]+(\.[A-Za-z0-9-]+)+", text)]
    found += [(m.start(), 1, m.end()) for m in re.finditer(r"[0-9]+(\.[0-9]+)(\.[0-9]+)(\.[0-9]+)", text) if all(int(x) <= 255 for x in m.group().split("."))]
    for m in re.finditer(r"[0-9]([\x20-]?[0-9])+", text):
        d = re.sub("[^0-9]", "", m.group())
        if 12 <= len(d) <= 19 and sum(sum(divmod(int(c) * (1 + i % 2), 10)) for i, c in enumerate(d[::-1])) % 10 == 0:
            found.append((m.start(), 2, m.end()))
    found += [(m.start(), 3, m.end()) for m in re.finditer(r"\+[0-9][\x20().0-9-]+[0-9]", text) if 9 <= len(re.sub("[^0-9]", "", m.group())) <= 15]
    return sorted(found)


@settings(max_examples=500, deadline=None)
@given(st.lists(st.sampled_from(["a", "@", ".", "b.c", "1", "25", "300", "-", " ", "+", "(", ")", "4111 1111 1111 1111", "4524132264652876", "x@y.z", "10.0.0.1", "+1 (988) 555-2485", "é"]), max_size=30).map("".join))
def test_base_spans_equal_plain_patterns(text):
    assert [(s, pii.BASE.index(k), e) for s, e, k in pii.base_spans(text)] == plain_base(text)


def test_pii_query_keeps_base_and_adds(spark, sf):
    sf = "/root/testdata/sf0.01"
    docs = spark.read.parquet(f"{sf}/documents.parquet").select("doc_id", "text")
    keys = [(10**6 + i, f"ö the key AKIA{hashlib.sha1(b'%d' % i).hexdigest()[:16].upper()} was 27447573329716{i:02} told") for i in range(40)]
    docs = docs.union(spark.createDataFrame(keys, docs.schema))
    texts = {r.doc_id: r.text or "" for r in docs.collect()}
    n_added = 0
    for r in pii.digest(pii.find(docs)).collect():
        base = plain_base(texts[r.doc_id])
        line = ",".join(f"{pii.BASE[k]}:{s}:{e}" for s, k, e in base)
        assert r.base_sha256 == hashlib.sha256(line.encode()).hexdigest()
        assert [r.n_email, r.n_ip, r.n_card, r.n_phone] == [sum(k == i for _, k, _ in base) for i in range(4)]
        spans = r.spans.split(",") if r.spans else []
        assert not base or set(line.split(",")) <= set(spans)
        n_added += len(spans) - len(base)
        assert [m.start() for m in re.finditer("AKIA[A-Z0-9]{16}|(?<=token = .)[0-9a-f]{40}", texts[r.doc_id])] == [int(s.split(":")[1]) for s in spans if s.startswith("secret")]
    assert n_added >= 40


def test_pii_recall_and_precision_on_the_table(spark):
    docs = spark.read.parquet("/root/testdata/sf0.1/documents.parquet").select("doc_id", "text")
    truth = re.compile(r"""(?i:token) = "([0-9a-fA-F]{40})\"""")
    found = {r.doc_id: r.spans for r in pii.digest(pii.find(docs)).collect()}
    true = hit = given = 0
    for doc_id, text in docs.collect():
        want = {f"secret:{m.start(1)}:{m.end(1)}" for m in truth.finditer(text or "")}
        got = {s for s in (found[doc_id] or "").split(",") if s.startswith(pii.ADDED)}
        true, hit, given = true + len(want), hit + len(want & got), given + len(got)
    assert true > 100 and hit >= 0.95 * true and hit >= 0.95 * given


def test_pii_secret_forms():
    held = "the password: hunter2horse! and key=9f86d081884c7d659a2feaa0c55ad015 or path src/main/java/com/example/Application2.java, 1234567890123456789"
    spans = [(held[c["start"] : c["end"]], c["votes"]) for c in pii.candidates(held, [])]
    assert [s for s, _ in spans] == ["hunter2horse!", "9f86d081884c7d659a2feaa0c55ad015", "src/main/java/com/example/Application2"]
    assert sum(spans[1][1]) > 3 and sum(spans[2][1]) < 1


def test_pii_overlap_equals_plain_check():
    rng = random.Random(7)
    parts = ["a.b@c.de", "10.0.0.1", "+1 (988) 555-2485", "4111 1111 1111 1111", "123-45-6789", "415 555-1234", 'token = "04dbebab91ab85687d33eeaaf9ac699e1188f962"', "Dr. Anna Lee", "DE89370400440532013000", "x", " ", ", "]
    for _ in range(200):
        text = "".join(rng.choice(parts) for _ in range(rng.randint(0, 14)))
        base = pii.base_spans(text)
        found = [(c["start"], c["end"], c["kind"]) for c in pii.candidates(text, base)]
        taken, want = [x[:2] for x in base], []
        for kind in pii.ADDED:
            own = []
            for s, e in pii.secrets(text) if kind == "secret" else [m.span() for m in pii.WIDE[kind].finditer(text)]:
                if not any(s < b and a < e for a, b in taken):
                    own.append((s, e))
                    want.append((s, e, kind))
            taken += own
        assert found == want


def test_pii_many_spans_in_linear_time():
    import time

    took = []
    for n in (4000, 16000):
        text = 'a.b@c.de 10.0.0.1 key = "04dbebab91ab85687d33eeaaf9ac699e1188f962" ' * n
        began = time.process_time()
        assert len(pii.candidates(text, pii.base_spans(text))) == n
        took.append(time.process_time() - began)
    assert took[1] < 10 * took[0]


def test_pii_edges(spark, docs):
    odd = docs.union(spark.createDataFrame([(99, "9" * 20000 + "." * 3000 + "a" * 20000 + " Mr. John Smith called, ssn 123-45-6789", None, None, None)], DOCS))
    rows = {r.doc_id: r for r in pii.digest(pii.find(odd)).collect()}
    assert len(rows) == len(TEXTS) + 1 and rows[0].spans == ""
    assert pii.digest(pii.find(docs.limit(0))).count() == 0
    masked = {r.doc_id: r.text for r in pii.mask(spark.createDataFrame([(1, "mail a.b@c.de now", "x"), (2, None, "y")], "doc_id long, text string, kind string")).collect()}
    assert masked == {1: "mail [EMAIL] now", 2: None}
