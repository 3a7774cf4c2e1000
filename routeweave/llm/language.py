"""Language of a text by cross-parsing entropy.

For each language a suffix automaton of labelled text is built. A text is parsed greedily into the longest phrases that occur in that
language's text; the number of phrases times the bits of a pointer into the text, per character, estimates the cross entropy, and the smallest estimate wins.

The automata of all languages are one dense table of transitions (state, letter), so that many stretches of text are parsed in step with numpy gathers.
Texts are parsed whole, in stretches of STRETCH letters each of which starts a phrase of its own.

The automata are fitted on a bounded sample: at most SAMPLE_CHARS letters of SAMPLE_DOCS labelled documents for each language, by the order of a hash of
their ids. Defined results: a text that is null or has no letter is `und` with score 0; ties go to the first language by name; without labelled text all are `und`; repeated rows are
judged each for itself; extra columns are ignored; an empty table gives no rows.
"""

from __future__ import annotations

from collections import Counter
from dataclasses import dataclass

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame, Window
from pyspark.sql import functions as F

from routeweave.llm.common import fold_crc, map_arrow

SAMPLE_DOCS = 60
SAMPLE_CHARS = 32_000
ALPHABET = 160
STRETCH = 1024
LANES = 8192
NONE = "und"


def automaton(text: list[int]) -> list[dict[int, int]]:
    """Transitions of the suffix automaton of a sequence; state 0 is the root, never a target."""
    step, link, length, last = [{}], [-1], [0], 0
    for c in text:
        new = len(step)
        step.append({})
        link.append(0)
        length.append(length[last] + 1)
        p = last
        while p >= 0 and c not in step[p]:
            step[p][c] = new
            p = link[p]
        if p >= 0:
            q = step[p][c]
            if length[p] + 1 == length[q]:
                link[new] = q
            else:
                copy = len(step)
                step.append(dict(step[q]))
                link.append(link[q])
                length.append(length[p] + 1)
                while p >= 0 and step[p].get(c) == q:
                    step[p][c] = copy
                    p = link[p]
                link[q] = link[new] = copy
        last = new
    return step


def letters_only(text: str) -> str:
    """Lower case, everything but letters and marks as one space."""
    return " ".join("".join(c if c.isalpha() else " " for c in text.lower()).split())


@dataclass
class Model:
    langs: list[str]
    symbol: np.ndarray  # of each code point below 65536: 0 space, 1 unknown, else a letter
    table: np.ndarray  # [state * letters + symbol] -> state, 0 none
    roots: np.ndarray  # offset of each language's automaton
    bits: np.ndarray
    size: int

    @property
    def place(self) -> type:
        """Whole numbers that hold every place of the table."""
        return np.int32 if len(self.table) < 2**31 else np.int64

    def code(self, text: str) -> np.ndarray:
        points = np.frombuffer(text.lower().encode("utf-32-le"), np.uint32)
        s = self.symbol[np.minimum(points, 65535)]
        return s[(s != 0) | np.append(True, s[:-1] != 0)]  # runs of other characters count as one space

    def phrases(self, codes: list[np.ndarray]) -> np.ndarray:
        """Number of phrases of each text in each language."""
        total = np.zeros((len(codes), len(self.langs)), np.int64)
        parts = [(i, code[lo : lo + STRETCH]) for i, code in enumerate(codes) for lo in range(0, len(code), STRETCH)]
        parts.sort(key=lambda x: -len(x[1]))
        for at in range(0, len(parts), LANES):
            lanes = parts[at : at + LANES]
            sizes = np.array([len(x) for _, x in lanes])
            grid = np.zeros((sizes[0], len(lanes)), np.int32)
            for k, (_, code) in enumerate(lanes):
                grid[: len(code), k] = code
            alive = np.searchsorted(-sizes, -np.arange(sizes[0]), side="left")  # lanes longer than t
            counts = np.zeros((len(self.langs), len(lanes)), np.int32)
            for k, root in enumerate(self.roots):  # one automaton at a time stays in the processor's cache
                first = self.table[root * self.size : (root + 1) * self.size]
                state, count = np.zeros(len(lanes), self.place), counts[k]
                for t in range(sizes[0]):
                    n = alive[t]
                    c = grid[t, :n]
                    go = self.table[state[:n] * self.place(self.size) + c] if t else first[c]
                    new = go == 0
                    if t:
                        go[new] = first[c[new]]
                        count[:n] += new | (state[:n] == root)
                    else:
                        count += 1
                    go[go == 0] = root  # an unknown letter is a phrase by itself
                    state[:n] = go
            np.add.at(total, [i for i, _ in lanes], counts.T)
        return total

    def predict(self, texts: list[str | None]) -> tuple[list[str], np.ndarray]:
        codes = [self.code(t or "") for t in texts]
        usable = np.array([bool((c > 1).any()) or any(map(str.isalpha, t or "")) for c, t in zip(codes, texts, strict=True)], bool)
        sizes = np.array([max(len(c), 1) for c in codes], float)
        bits = self.phrases(codes) * self.bits[None] / sizes[:, None]
        best = bits.argmin(1) if len(texts) else np.zeros(0, int)
        gap = (bits - bits.min(1, keepdims=True)) * np.minimum(sizes, 64)[:, None]
        sure = 1 / np.exp2(-np.minimum(gap, 60)).sum(1)
        return [self.langs[b] if u else NONE for b, u in zip(best, usable, strict=True)], np.where(usable, sure, 0.0)


def train(samples: dict[str, list[str]]) -> Model | None:
    """samples: labelled texts by language."""
    clean = {k: " ".join(map(letters_only, samples[k]))[:SAMPLE_CHARS] for k in sorted(samples)}
    clean = {k: v for k, v in clean.items() if v.strip()}
    if not clean:
        return None
    seen = Counter("".join(clean.values()))
    del seen[" "]
    letters = [c for c, _ in sorted(seen.items(), key=lambda x: (-x[1], x[0])) if ord(c) < 65535][:ALPHABET]
    symbol = np.array([1 if chr(i).isalpha() else 0 for i in range(65536)], np.int32)
    symbol[65535] = 1
    for i, c in enumerate(letters):
        symbol[ord(c)] = i + 2
    size = len(letters) + 2
    tables, roots, at = [], [], 0
    for text in clean.values():
        step = automaton([0 if c == " " else int(symbol[ord(c)]) if ord(c) < 65535 else 1 for c in text])
        table = np.zeros((len(step) + 1) * size, np.int32)  # one spare row, so that no state has number 0
        for s, moves in enumerate(step):
            for c, to in moves.items():
                table[(s + 1) * size + c] = at + to + 1
        roots.append(at + 1)
        tables.append(table)
        at += len(step) + 1
    return Model(list(clean), symbol, np.concatenate(tables), np.array(roots, np.int32), np.array([np.log2(max(len(t), 2)) for t in clean.values()]), size)


def fit(docs: DataFrame, folds: int = 4, held_out: int = 2) -> Model | None:
    """Sample ids first, then fetch only their texts."""
    known = docs.where(F.col("lang").isNotNull() & F.col("doc_id").isNotNull() & (fold_crc() % folds != held_out)).select("doc_id", "lang", F.xxhash64(F.lit("sample"), "doc_id").alias("h"))
    ranked = known.withColumn("i", F.row_number().over(Window.partitionBy("lang").orderBy("h", "doc_id"))).where(F.col("i") <= SAMPLE_DOCS)
    ids = [(r["doc_id"], r["lang"], r["h"]) for r in ranked.select("doc_id", "lang", "h").collect()]  # SAMPLE_DOCS for each language
    spark = docs.sparkSession
    if not ids:
        return None
    picked = spark.createDataFrame(ids, "doc_id long, lang string, h long")
    rows = docs.select("doc_id", "lang", F.substring("text", 1, SAMPLE_CHARS).alias("text")).join(F.broadcast(picked), ["doc_id", "lang"]).collect()
    samples: dict[str, list[str]] = {}  # texts by language
    for _, lang, text in sorted({(r["h"], r["lang"], r["text"] or "") for r in rows}):
        own = samples.setdefault(lang, [])
        if text not in own:
            own.append(text)
    return train(cleaned(samples))


def cleaned(samples: dict[str, list[str]]) -> dict[str, list[str]]:
    """Labels can be wrong: each half of the sample is parsed with the other half's model, and texts that it gives to another language go, unless none would stay."""
    out: dict[str, list[str]] = {lang: [] for lang in samples}
    for half in (0, 1):
        model = train({lang: texts[1 - half :: 2] for lang, texts in samples.items()})
        for lang, texts in samples.items():
            own = texts[half::2]
            if model and lang in model.langs and own:
                own = [t for t, p in zip(own, model.predict(own)[0], strict=True) if p == lang]
            out[lang] += own
    return {lang: out[lang] or texts for lang, texts in samples.items()}


def predict(docs: DataFrame, model: Model | None) -> DataFrame:
    """doc_id, lang_pred, score of every whole text."""
    sent = docs.sparkSession.sparkContext.broadcast(model)

    def kernel(batch: pa.RecordBatch) -> pa.RecordBatch:
        texts = batch.column("text").to_pylist()
        langs, scores = sent.value.predict(texts) if sent.value else ([NONE] * len(texts), np.zeros(len(texts)))
        return pa.RecordBatch.from_arrays([batch.column("doc_id"), pa.array(langs, pa.string()), pa.array(np.round(scores, 6))], ["doc_id", "lang_pred", "score"])

    return map_arrow(docs.select("doc_id", "text"), kernel, "doc_id long, lang_pred string, score double")


def digest(docs: DataFrame) -> DataFrame:
    return predict(docs, fit(docs)).select("doc_id", (fold_crc() % 4 == 2).alias("held_out"), "lang_pred", "score")
