"""Toxicity scores by a convolutional text classifier in numpy.

Each word is embedded as the sum of hashed rows for the word and for its first four and five letters; filters of several widths run over
the words, the largest response of each filter over the whole text is kept (max pooling), and a logistic layer gives a logit. Because pooling keeps one place for each
filter, training sends gradients through those places only. Scores of whole texts use a table of each word's share in each filter, so a text costs a few gathers.

Thresholds are calibrated by language on labelled rows kept out of training; the language is guessed from the text by function words (LANGUAGE_WORDS), never read from a column. The
score is shifted so that the calibrated threshold of the guessed language is 0.7.

The classifier is fitted on a bounded sample: at most PER_CLASS documents of each label and of at most TRAIN_CHARS characters, taken by the order of a hash of their ids. One in HELD_BACK labelled documents (by another hash, at
every size) is kept out of training; all of these are scored on the executors, and the thresholds come from their counts by language, step of the logit and label, so at the class mix of the labels.
Where the training or the held-back share lacks a class, all labelled rows outside the fold serve for it. Scoring covers every whole text. Defined results: null and empty text score like a text of padding only; repeated ids in the labels count once (the largest label), repeated rows of
documents score each for itself; without any labelled row of both classes every score is 0; an empty table gives no rows; columns of the input stay, also one named like the score.
"""

from __future__ import annotations

import re
import zlib
from dataclasses import dataclass
from itertools import islice

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F
from pyspark.sql import types as T

from routeweave.llm.common import fold_crc, map_arrow, unused

BUCKETS = 1 << 16
DIM = 12
WIDTHS = (1, 2, 3)
FILTERS = 8
PER_CLASS = 1600
TRAIN_CHARS = 50_000
HELD_BACK = 5
STEPS = 64  # of the logit's histogram in a unit
EPOCHS = 8
CUT = 0.7
SLICE_WORDS = 150_000
CACHE_WORDS = 150_000

# Frequent function words by language, used only to choose the calibrated threshold.
LANGUAGE_WORDS = {
    "en": "the of and to in is that it was for with be on as at this by are or",
    "fr": "le la les des une et est dans pour que qui sur par avec du au ce ne",
    "de": "der die das und ist nicht ein eine zu den von mit sich auf für im dem auch",
    "es": "el los las una es por con para del se no al lo como más y su",
}
LANGS = (*LANGUAGE_WORDS, "other")
_LANG_OF = {w: i for i, words in enumerate(LANGUAGE_WORDS.values()) for w in words.split()}

_WORD = re.compile(r"[^\W\d_]+")


class Vocabulary(dict):
    """Numbers of the words of one slice of texts; 0 is padding."""

    def __missing__(self, word: str) -> int:
        self[word] = n = len(self) + 1
        return n


def tokens(texts: list[str], vocab: Vocabulary) -> tuple[np.ndarray, np.ndarray]:
    """Word numbers of all texts, each followed by padding, and where each text starts."""
    ids, starts = [], []
    pad = [0] * max(WIDTHS)
    number = vocab.__getitem__
    for text in texts:
        starts.append(len(ids))
        ids += map(number, _WORD.findall(text.lower()))
        ids += pad
    return np.array(ids, np.int64), np.array(starts, np.int64)


def hashed(words: list[str]) -> np.ndarray:
    """Rows of the embedding of each word; row 0 of the table stays zero for padding."""
    crc = zlib.crc32
    flat = [crc(part.encode()) for word in words for part in (word, "4" + word[:4], "5" + word[:5])]
    return 1 + np.array(flat, np.int64).reshape(-1, 3) % (BUCKETS - 1)


def guess_language(ids: np.ndarray, starts: np.ndarray, flags: np.ndarray) -> np.ndarray:
    """By function words: flags says which language's list holds a word."""
    counts = np.stack([np.add.reduceat(flags[:, k].take(ids), starts, dtype=np.int64) for k in range(flags.shape[1])], 1)
    return np.where(counts.max(1) > 0, counts.argmax(1), flags.shape[1])


@dataclass
class Model:
    embed: np.ndarray
    filters: list[np.ndarray]
    bias: list[np.ndarray]
    out: np.ndarray
    shift: np.ndarray

    def shares(self, rows: np.ndarray) -> np.ndarray:
        """What each word adds to each filter at each offset: one row for each (width, offset, filter)."""
        word = self.embed[rows].sum(1)
        return np.concatenate([(word @ filt[j]).T for filt in self.filters for j in range(len(filt))])

    def logits(self, ids: np.ndarray, starts: np.ndarray, shares: np.ndarray) -> np.ndarray:
        z, row, out = np.full(len(starts), self.out[-1], np.float32), 0, iter(self.out)
        ahead = [ids[j:] for j in range(max(WIDTHS))]
        ends = np.append(starts[1:], len(ids)) - max(WIDTHS) + 1  # the places after it would see the next text
        edges = np.stack([starts, ends], 1).ravel()
        for w, bias in zip(WIDTHS, self.bias, strict=True):
            for f in range(FILTERS):
                total = shares[row + f].take(ids)
                for j in range(1, w):
                    total[:-j] += shares[row + j * FILTERS + f].take(ahead[j])
                z += np.maximum(np.maximum.reduceat(total, edges)[::2] + bias[f], 0) * next(out)
            row += w * FILTERS
        return z

    def raw(self, texts: list[str], words: "Words") -> tuple[np.ndarray, np.ndarray]:
        """Logits before the shift and guessed languages."""
        ids, starts = tokens(texts, words.vocab)
        words.learn()
        return self.logits(ids, starts, words.shares), guess_language(ids, starts, words.flags)

    def scores(self, texts: list[str], words: "Words | None" = None) -> np.ndarray:
        if not texts:
            return np.zeros(0)
        z, lang = self.raw(texts, words or Words(self))
        z = z - self.shift[lang]
        return 1 / (1 + np.exp(-np.clip(z.astype(np.float64) + np.log(CUT / (1 - CUT)), -30, 30)))


class Words:
    """Words seen by a worker with their shares in the filters; emptied when full."""

    def __init__(self, model: Model):
        self.model = model
        self.clear()

    def clear(self) -> None:
        self.vocab, self.done = Vocabulary(), 0
        self.shares = np.zeros((sum(WIDTHS) * FILTERS, 1024), np.float32)
        self.flags = np.zeros((1024, len(LANGUAGE_WORDS)), np.int16)

    def learn(self) -> None:
        n = len(self.vocab) + 1
        if n > self.shares.shape[1]:
            room = max(n, 2 * self.shares.shape[1])
            self.shares = np.pad(self.shares, ((0, 0), (0, room - self.shares.shape[1])))
            self.flags = np.pad(self.flags, ((0, room - len(self.flags)), (0, 0)))
        if n > self.done + 1:
            fresh = list(islice(reversed(self.vocab), n - 1 - self.done))[::-1]
            self.shares[:, self.done + 1 : n] = self.model.shares(hashed(fresh))
            for word in _LANG_OF.keys() & set(fresh):
                self.flags[self.vocab[word], _LANG_OF[word]] = 1
            self.done = n - 1


def train(texts: list[str], labels: np.ndarray, seed: int = 7) -> Model:
    rng = np.random.default_rng(seed)
    embed = rng.normal(0, 0.1, (BUCKETS, DIM)).astype(np.float32)
    embed[0] = 0
    filters = [rng.normal(0, 0.5, (w, DIM, FILTERS)).astype(np.float32) for w in WIDTHS]
    bias = [np.zeros(FILTERS, np.float32) for _ in WIDTHS]
    out = np.append(rng.normal(0.3, 0.1, len(WIDTHS) * FILTERS), -1).astype(np.float32)
    vocab = Vocabulary()
    ids, starts = tokens(texts, vocab)
    rows = np.concatenate([np.zeros((1, 3), np.int64), hashed(list(vocab))])
    ends = np.append(starts[1:], len(ids)) - max(WIDTHS) + 1
    seen = np.zeros(len(vocab) + 1, np.int64)  # a word of one training text only can be learnt by heart, so its own row is left out
    for s, e in zip(starts, ends, strict=True):
        seen[np.unique(ids[s:e])] += 1
    rows[(seen < 3)[:, None] & (np.arange(3) == 0)] = 0
    state = [np.full(x.shape, 1e-6, np.float32) for x in (embed, *filters, *bias, out)]

    def step(x: np.ndarray, grad: np.ndarray, s: np.ndarray, rate: float, at=slice(None)) -> None:
        s[at] += grad * grad
        x[at] -= rate * grad / np.sqrt(s[at])

    for epoch in range(EPOCHS):
        rate = 0.08 if epoch < EPOCHS - 2 else 0.02
        order = rng.permutation(len(texts))
        for lo in range(0, len(order), 64):
            docs = order[lo : lo + 64]
            spans = [np.arange(starts[d], ends[d]) for d in docs]
            keep = rng.random(len(vocab) + 1) > 0.1  # words left out at random
            own, at = np.unique(np.concatenate([ids[s[0] : s[-1] + max(WIDTHS)] for s in spans]), return_inverse=True)
            vec = embed[rows[own]].sum(1) * keep[own][:, None]
            cuts = np.cumsum([0, *(len(s) + max(WIDTHS) - 1 for s in spans)])
            n_docs, pooled, picks = len(docs), [], []
            for w, filt, b in zip(WIDTHS, filters, bias, strict=True):
                total = (vec @ filt[0])[at]
                for j in range(1, w):
                    total[:-j] += (vec @ filt[j])[at[j:]]
                pick = np.stack([total[c : c + len(s)].argmax(0) + c for c, s in zip(cuts, spans, strict=False)])
                picks.append(pick)
                pooled.append(np.take_along_axis(total, pick, 0) + b)
            raw = np.concatenate(pooled, 1)
            act = np.maximum(raw, 0)
            p = 1 / (1 + np.exp(-np.clip(act @ out[:-1] + out[-1], -30, 30)))
            err = ((p - labels[docs]) / n_docs).astype(np.float32)
            back = err[:, None] * out[:-1] * (raw > 0)
            step(out, np.append(act.T @ err, err.sum()) + 1e-4 * out, state[-1], rate)
            grad_vec = np.zeros_like(vec)
            for k, (w, filt, b, pick) in enumerate(zip(WIDTHS, filters, bias, picks, strict=True)):
                g = back[:, k * FILTERS : (k + 1) * FILTERS]
                grad = np.empty_like(filt)
                for j in range(w):
                    words = at[pick + j]
                    grad[j] = np.einsum("nfd,nf->df", vec[words], g)
                    np.add.at(grad_vec, words.ravel(), (g[:, :, None] * filt[j].T[None]).reshape(-1, DIM))
                step(filt, grad + 1e-4 * filt, state[1 + k], rate)
                step(b, g.sum(0), state[1 + len(WIDTHS) + k], rate)
            grad_vec *= keep[own][:, None]
            hit = np.flatnonzero(np.abs(grad_vec).sum(1))
            used, back_to = np.unique(rows[own[hit]].ravel(), return_inverse=True)
            total = np.zeros((len(used), DIM), np.float32)
            np.add.at(total, back_to, np.repeat(grad_vec[hit], 3, 0))
            total[used == 0] = 0
            step(embed, total, state[0], rate, used)
    embed[0] = 0
    return Model(embed, filters, bias, out, np.zeros(len(LANGS)))


def best_cut(z: np.ndarray, toxic: np.ndarray, rows: np.ndarray) -> float:
    """Threshold of the best F1 over steps z with their toxic and all rows, in the middle of the gap it lies in."""
    z, at = np.unique(z, return_inverse=True)
    toxic, rows = np.bincount(at, toxic)[::-1], np.bincount(at, rows)[::-1]
    z, hits = z[::-1], np.cumsum(toxic)
    f1 = 2 * hits / (np.cumsum(rows) + max(hits[-1], 1))
    i = int(np.flatnonzero(f1 >= f1.max() - 1e-12)[0])
    return float((z[i] + (z[i + 1] if i + 1 < len(z) else z[i] - 2)) / 2)


def calibrate(model: Model, counts: np.ndarray) -> Model:
    """A threshold for each language with both classes among the counts (lang, step, y, n), drawn to the common one where rows are few."""
    lang, step, y, n = counts.T
    z, toxic = (step + 0.5) / STEPS, y * n
    if not 0 < toxic.sum() < n.sum():
        return model
    common = best_cut(z, toxic, n)
    model.shift[:] = common
    for k in range(len(LANGS)):
        own = lang == k
        if 0 < toxic[own].sum() < n[own].sum():
            weight = n[own].sum() / (n[own].sum() + 40)
            model.shift[k] = weight * best_cut(z[own], toxic[own], n[own]) + (1 - weight) * common
    return model


def sample(docs: DataFrame, known: DataFrame) -> list[tuple]:
    """y, h, doc_id, text: at most PER_CLASS labelled documents of each class by the order of a hash."""
    ranked = known.select("doc_id", "y", F.xxhash64(F.lit("sample"), "doc_id").alias("h"))
    chosen = [r for y in (0, 1) for r in ranked.where(F.col("y") == y).orderBy("h", "doc_id").limit(PER_CLASS).collect()]
    if len({r["y"] for r in chosen}) < 2:
        return []
    ids = docs.sparkSession.createDataFrame([(r["doc_id"], r["y"], r["h"]) for r in chosen], "doc_id long, y int, h long")
    rows = docs.where(F.coalesce(F.length("text"), F.lit(0)) <= TRAIN_CHARS).select("doc_id", "text").join(F.broadcast(ids), "doc_id").collect()  # bounded by the sample
    rows = sorted({(r["y"], r["h"], r["doc_id"], r["text"] or "") for r in rows})
    return rows if len({r[0] for r in rows}) == 2 else []


def histogram(docs: DataFrame, known: DataFrame, model: Model) -> np.ndarray:
    """lang, step, y, n: how many of the known documents (repeats count once) have a logit in each step; scored on the executors."""
    sent = docs.sparkSession.sparkContext.broadcast(model)
    seen = {}

    def kernel(batch: pa.RecordBatch) -> pa.RecordBatch:
        doc_id, text, y = batch.columns
        found = list(worked(sent.value, seen, [x or "" for x in text.to_pylist()], Model.raw))
        step = np.floor(np.clip(np.concatenate([z for z, _ in found]), -30, 30) * STEPS).astype(np.int32)
        return pa.RecordBatch.from_arrays([doc_id, y, pa.array(np.concatenate([k for _, k in found]).astype(np.int32)), pa.array(step)], ["doc_id", "y", "lang", "step"])

    rows = map_arrow(docs.select("doc_id", "text").join(known.select("doc_id", "y").hint("shuffle_hash"), "doc_id"), kernel, "doc_id long, y int, lang int, step int")
    counts = rows.distinct().groupBy("lang", "step", "y").count().collect()  # bounded by languages, steps and classes
    return np.array([tuple(r) for r in counts], np.int64).reshape(-1, 4)


def fit(docs: DataFrame, labels: DataFrame, label: str = "toxic", folds: int = 3, held_out: int = 1) -> Model | None:
    """Train on a bounded sample of the labelled rows outside the held-out fold, calibrate on all held-back ones."""
    fold, back = fold_crc() % folds != held_out, F.pmod(F.xxhash64(F.lit("calibrate"), "doc_id"), F.lit(HELD_BACK)) == 0
    known = labels.where(F.col("doc_id").isNotNull() & F.col(label).isin(0, 1) & fold).groupBy("doc_id").agg(F.max(label).cast("int").alias("y"))
    docs = docs.select(F.col("doc_id").cast("long"), "text").where(fold)
    learn = sample(docs, known.where(~back)) or sample(docs, known)
    if not learn:
        return None
    model = train([r[3] for r in learn], np.array([r[0] for r in learn], np.float32))
    counts = histogram(docs.where(back), known.where(back), model)
    if len(set(counts[:, 2])) < 2:
        counts = histogram(docs, known, model)
    return calibrate(model, counts)


def slices(texts: list[str]):
    """Neighbouring texts of about SLICE_WORDS words together, so memory does not depend on the batch."""
    lo, size = 0, 0
    for i, text in enumerate(texts):
        size += len(text) // 6
        if size > SLICE_WORDS:
            yield texts[lo : i + 1]
            lo, size = i + 1, 0
    if lo < len(texts):
        yield texts[lo:]


def worked(model: Model, seen: dict, texts: list[str], do):
    """do(model, texts, words) for each slice; seen keeps a worker's words between batches."""
    if seen.get("model") is not model:
        seen.update(model=model, words=Words(model))
    for part in slices(texts):
        yield do(model, part, seen["words"])
        if len(seen["words"].vocab) > CACHE_WORDS:
            seen["words"].clear()


def score(docs: DataFrame, model: Model | None) -> DataFrame:
    """All columns of every row and its score, in a column toxicity (with underscores behind it if the input has that)."""
    name = unused(docs.columns, "toxicity")
    sent = docs.sparkSession.sparkContext.broadcast(model)
    at, known = docs.columns.index("text"), {}

    def kernel(batch: pa.RecordBatch) -> pa.RecordBatch:
        texts = [x or "" for x in batch.column(at).to_pylist()]
        s = np.concatenate(list(worked(sent.value, known, texts, Model.scores))) if sent.value else np.zeros(len(texts))
        return pa.RecordBatch.from_arrays([*batch.columns, pa.array(np.round(s, 9))], [*batch.schema.names, name])

    return map_arrow(docs, kernel, T.StructType([*docs.schema.fields, T.StructField(name, T.DoubleType())]))


def digest(docs: DataFrame, labels: DataFrame) -> DataFrame:
    scored = score(docs.select("doc_id", "text"), fit(docs, labels)).drop("text")
    return scored.select("doc_id", (fold_crc() % 3 == 1).alias("held_out"), F.col("toxicity").alias("score"), (F.col("toxicity") >= CUT).cast("int").alias("predicted"))
