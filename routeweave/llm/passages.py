"""Substring dedup: words of passages that occur earlier in the corpus are removed.

A window is WINDOW consecutive words. Any window holds one anchor: the phrase of ANCHOR words with the smallest hash in it (the leftmost of equals), so equal windows
share their anchor.

1. Confirm: anchors of all documents are dealt by hash; those of more than one place recur. Runs of windows round recurring anchors are dealt by anchor, and each window that was seen before
   asks an earlier place of it for its text. Repeats inside a stretch of documents are settled before the shuffle, so a passage of very many documents reaches one task at most
   once for each stretch; and no place is asked by more than FAN others, later ones ask a later place.
2. Compile: the asked documents give the words of each confirmed passage (neighbouring windows together) to the documents that asked, and the passages that concern a
   stretch of documents become its shard, an Aho-Corasick automaton.
3. Stream: every whole text runs through the automaton of its stretch, which finds every occurrence of each passage, word for word. Words of an occurrence later than the place that the
   passage comes from go. Hashes only propose passages; what is removed is decided by the words that the automaton finds.

Defined results: null and empty texts have no words; a document without id takes no part and stays whole; a document is an id with its text, so rows that repeat both are one
document, neither is earlier, and texts of one id are told apart and ordered by a hash; an empty table gives no rows; extra columns are ignored.
"""

from __future__ import annotations

import hashlib
from collections.abc import Callable, Iterator

import ahocorasick
import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F
from xxhash import xxh3_64_intdigest

from routeweave.llm.common import freeing, map_arrow
from routeweave.llm.neardup import mix

WINDOW = 20
ANCHOR = 8
STRETCH_BYTES = 1_000_000
FAN = 1000
WORD_HASH = xxh3_64_intdigest

_SPAN = WINDOW - ANCHOR + 1
# Fixed value: an odd constant from which the multipliers of word places are drawn.
_ODD = 0x9E3779B97F4A7C15


_PLACE = mix(np.arange(1, WINDOW + 1, dtype=np.uint64) * np.uint64(_ODD)) | np.uint64(1)


def rolled(h: np.ndarray, k: int) -> np.ndarray:
    """Hash of each run of k words."""
    n = len(h) - k + 1
    if n <= 0:
        return np.zeros(0, np.uint64)
    total = np.full(n, k, np.uint64)
    for j in range(k):
        total += h[j : j + n] * _PLACE[j]
    return mix(total)


class Stretch:
    """Neighbouring documents as one run of words; windows across documents do not count."""

    def __init__(self, doc_ids: list[int], texts: list[bytes]):
        split = [t.split() for t in texts]
        self.words = [w for ws in split for w in ws]
        self.doc = np.repeat(np.arange(len(texts)), [len(ws) for ws in split])
        self.first = np.concatenate([[0], np.cumsum([len(ws) for ws in split])]).astype(np.int64)
        self.ids = np.array(doc_ids, np.int64)
        self.ver = np.array([version(t) for t in texts], np.int64)

    def hash(self, word_hash: Callable[[bytes], int]) -> "Stretch":
        """Windows and the place of each one's anchor."""
        self.h = np.fromiter(map(word_hash, self.words), np.uint64, len(self.words))
        n = len(self.words) - WINDOW + 1
        if n <= 0:
            self.windows = self.place = np.zeros(0, np.int64)
            self.a = np.zeros(0, np.uint64)
            return self
        self.windows = np.flatnonzero(self.doc[:n] == self.doc[WINDOW - 1 :])
        self.a = a = rolled(self.h, ANCHOR)
        low = a[:n].copy()
        at = np.zeros(n, np.int8)
        for j in range(1, _SPAN):
            less = a[j : j + n] < low
            low[less] = a[j : j + n][less]
            at[less] = j
        self.place = self.windows + at[self.windows]  # of each window's anchor
        return self


def version(text: bytes) -> int:
    """Tells texts of one id apart."""
    return xxh3_64_intdigest(text) >> 33


def stretches(doc_ids: list, texts: pa.Array, size: int) -> Iterator[tuple[list[int], Stretch]]:
    """(rows, stretch). Texts leave the Arrow batch one by one, so only a stretch of them is held in Python."""
    rows, raw, held = [], [], 0
    for i, t in enumerate(texts):
        b = t.as_buffer().to_pybytes() if doc_ids[i] is not None and t.is_valid else b""
        if not b:
            continue
        if held + len(b) > size and rows:
            yield rows, Stretch([doc_ids[r] for r in rows], raw)
            rows, raw, held = [], [], 0
        rows.append(i)
        raw.append(b)
        held += len(b)
    if rows:
        yield rows, Stretch([doc_ids[r] for r in rows], raw)


def longs(*columns: np.ndarray) -> list[pa.Array]:
    return [pa.array(c.view(np.int64) if c.dtype == np.uint64 else c.astype(np.int64)) for c in columns]


def batch_of(names: str, *columns: np.ndarray) -> pa.RecordBatch:
    return pa.RecordBatch.from_arrays(longs(*columns), names.split())


def changes(*columns: np.ndarray) -> np.ndarray:
    """Whether a row differs from the one before in any of the columns."""
    new = np.zeros(len(columns[0]), bool)
    new[:1] = True
    for c in columns:
        new[1:] |= c[1:] != c[:-1]
    return new


def recurring(docs: DataFrame) -> DataFrame:
    """doc_id, anchor: the anchors of more than one place, with each of their documents.

    A stretch sends one row for each of its anchors; other documents of it with the anchor are known to share it and need not meet the rest.
    """

    def kernel(batch: pa.RecordBatch) -> pa.RecordBatch:
        out = [(np.zeros(0, np.int64),) * 3]
        for _, s in stretches(batch.column("doc_id").to_pylist(), batch.column("text"), STRETCH_BYTES):
            at = np.unique(s.hash(WORD_HASH).place)
            if not len(at):
                continue
            a, ids = s.a[at].view(np.int64), s.ids[s.doc[at]]
            order = np.lexsort((ids, a))
            a, ids = a[order], ids[order]
            new = changes(a)
            many = np.bincount(np.cumsum(new) - 1)[np.cumsum(new) - 1] > 1
            sure = many & changes(a, ids)
            one = np.flatnonzero(new)[np.argsort(ids[new], kind="stable")]  # rows of one document stay together
            out.append((a[one], ids[one], many[one].astype(np.int64)))
            out.append((ids[sure], a[sure], np.full(sure.sum(), 2)))  # dealt by document
        return batch_of("key other many", *(np.concatenate(c) for c in zip(*out, strict=True)))

    def shared(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        last, given, marked = None, False, False  # the last row, whether it was given out, whether its anchor recurs in one stretch
        for batch in batches:
            a, d, many = (batch.column(c).to_numpy() for c in ("key", "other", "many"))
            if (many == 2).any():
                yield batch_of("doc_id anchor", a[many == 2], d[many == 2])
                a, d, many = (c[many < 2] for c in (a, d, many))
            if not len(a):
                continue
            if last is not None:
                a, d, many = np.append(last[0], a), np.append(last[1], d), np.append(last[2], many)
            same = a[1:] == a[:-1]
            keep = np.append(False, same) | np.append(same, False)
            keep &= many == 0  # the others are given out by their stretch
            if given:
                keep[0] = False
            given = bool(keep[-1]) or (len(keep) == 1 and given)
            last = (a[-1:], d[-1:], many[-1:])
            if keep.any():
                yield batch_of("doc_id anchor", d[keep], a[keep])

    rows = map_arrow(docs, kernel, "key long, other long, many long")
    return rows.repartition("key").sortWithinPartitions("key").mapInArrow(freeing(shared), "doc_id long, anchor long")


PLACE = "l_doc l_ver l_start"


def occurrences(docs: DataFrame) -> DataFrame:
    """to, doc_id, ver, start, n, keys, l_doc, l_ver, l_start: runs of windows with one recurring anchor.

    keys are the windows' hashes; without keys, all n windows have equal ones in their stretch that come before, from the place l_* on. to: the anchor's hash, or any number for runs without keys.
    """
    known = recurring(docs).groupBy("doc_id").agg(F.collect_list("anchor").alias("anchors"))

    def kernel(batch: pa.RecordBatch) -> pa.RecordBatch:
        out, keys = [(np.zeros(0, np.int64),) * 9], []
        anchors = batch.column("anchors")
        for rows, s in stretches(batch.column("doc_id").to_pylist(), batch.column("text"), STRETCH_BYTES):
            hashes = anchors.take(pa.array(rows, pa.int64())).flatten().to_numpy(zero_copy_only=False).astype(np.int64).view(np.uint64)
            if not len(hashes):
                continue
            on = np.isin(s.hash(WORD_HASH).a[s.place], hashes)
            w, place = s.windows[on], s.place[on]
            if not len(w):
                continue
            key, anchor = rolled(s.h, WINDOW)[w], s.a[place]
            ids, ver, start = s.ids[s.doc[w]], s.ver[s.doc[w]], w - s.first[s.doc[w]]
            order = np.lexsort((start, ver, ids, anchor, key))
            new = changes(key[order], anchor[order])
            lead = np.empty(len(w), np.int64)
            lead[order] = order[np.flatnonzero(new)[np.cumsum(new) - 1]]
            earlier = (ids != ids[lead]) | (ver != ver[lead]) | (start != start[lead])
            shift = np.where(earlier, w - w[lead], 0)
            cut = np.flatnonzero(changes(w - np.arange(len(w)), s.doc[w], place, earlier, shift, np.where(earlier, s.doc[w[lead]], 0)))
            n = np.diff(np.append(cut, len(w)))
            late = earlier[cut]
            to = np.where(late, mix(w[cut].astype(np.uint64)), anchor[cut])
            at = lead[cut]
            out.append((to.view(np.int64), ids[cut], ver[cut], start[cut], n, np.where(late, 0, n), *(np.where(late, c[at], 0) for c in (ids, ver, start))))
            keys.append(key[~earlier].view(np.int64))
        to, ids, ver, start, n, held, *place = (np.concatenate(c) for c in zip(*out, strict=True))
        lists = pa.ListArray.from_arrays(pa.array(np.append(0, np.cumsum(held)), pa.int32()), pa.array(np.concatenate([np.zeros(0, np.int64), *keys])))
        return pa.RecordBatch.from_arrays([*longs(to, ids, ver, start, n), lists, *longs(*place)], ["to", "doc_id", "ver", "start", "n", "keys", *PLACE.split()])

    with_known = docs.join(known.hint("shuffle_hash"), "doc_id", "left")
    return map_arrow(with_known, kernel, "to long, doc_id long, ver long, start long, n long, keys array<long>, l_doc long, l_ver long, l_start long")


REQUEST = "l_doc l_ver l_start n t_doc t_ver t_start"


def joined(*cols: np.ndarray) -> list[np.ndarray]:
    """Requests (as REQUEST) with neighbouring and overlapping ones of one target and shift as one."""
    l_doc, l_ver, l_start, n, t_doc, t_ver, t_start = cols
    order = np.lexsort((t_start, t_start - l_start, l_ver, l_doc, t_ver, t_doc))
    l_doc, l_ver, l_start, n, t_doc, t_ver, t_start = (c[order] for c in cols)
    if not len(n):
        return [l_doc, l_ver, l_start, n, t_doc, t_ver, t_start]
    new = changes(l_doc, l_ver, t_doc, t_ver, t_start - l_start)
    group = np.cumsum(new) - 1
    wide = int((t_start + n).max()) + 1
    reach = np.maximum.accumulate(group * wide + t_start + n) - group * wide  # furthest end so far in the group
    new[1:] |= t_start[1:] > reach[:-1]
    at = np.flatnonzero(new)
    end = reach[np.append(at[1:], len(n)) - 1]
    return [c[at] for c in (l_doc, l_ver, l_start)] + [end - t_start[at]] + [c[at] for c in (t_doc, t_ver, t_start)]


def requests(found: DataFrame) -> DataFrame:
    """REQUEST rows: n windows of a target document from t_start on are equal to those of an earlier place from l_start on."""

    def kernel(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        lead, seen = None, 0  # the place to ask of the window that reaches into the next batch, and how many it has had
        for batch in batches:
            early = batch.column("key").is_null().to_numpy(zero_copy_only=False)
            cols = {c: batch.column(c).to_numpy(zero_copy_only=False) for c in ("doc_id", "ver", "start", "n", *PLACE.split())}
            if early.any():
                yield batch_of(REQUEST, *joined(*(cols[c][early] for c in (*PLACE.split(), "n", "doc_id", "ver", "start"))))
            key, to = batch.column("key").drop_null().to_numpy(), batch.column("to").to_numpy()[~early]
            ids, ver, start = (cols[c][~early] for c in ("doc_id", "ver", "start"))
            if not len(key):
                continue
            before = np.zeros(len(key), np.int64)
            if lead is not None:
                key, to, ids, ver, start = (np.append(x, c) for x, c in zip(lead, (key, to, ids, ver, start), strict=True))
                before = np.zeros(len(key), np.int64)
                before[(key == key[0]) & (to == to[0])] = seen
            new = changes(key, to)
            first = np.flatnonzero(new)[np.cumsum(new) - 1]
            at = np.arange(len(key)) - first + before
            # each FAN-th place is the one to ask from there on; the first row here stands for the last such place
            ask = first + np.maximum(np.maximum(at - 1, 0) // FAN * FAN - before, 0)
            later = (ids != ids[ask]) | (ver != ver[ask]) | (start != start[ask])
            tail = int(first[-1])
            total = len(key) - tail + int(before[tail])  # rows of the last window so far
            leader = tail + max((total - 1) // FAN * FAN - int(before[tail]), 0)
            lead, seen = (key[leader], to[leader], ids[leader], ver[leader], start[leader]), total - 1
            yield batch_of(REQUEST, *joined(ids[ask][later], ver[ask][later], start[ask][later], np.ones(later.sum(), np.int64), ids[later], ver[later], start[later]))

    dealt = found.repartition("to").select("to", "doc_id", "ver", "start", "n", F.posexplode_outer("keys").alias("pos", "key"), *PLACE.split())
    rows = dealt.withColumn("start", F.col("start") + F.coalesce("pos", F.lit(0))).drop("pos")
    shape = ", ".join(f"{c} long" for c in REQUEST.split())
    return rows.sortWithinPartitions("to", "key", "doc_id", "ver", "start").mapInArrow(freeing(kernel), shape)


PASSAGE = "t_doc long, l_doc long, l_ver long, l_start long, passage string"


def passages(docs: DataFrame, asked: DataFrame) -> DataFrame:
    """PASSAGE rows: the words of each confirmed passage, from the document that holds it to one that asked."""
    fields = REQUEST.split()[1:]
    lists = asked.groupBy(F.col("l_doc").alias("doc_id")).agg(F.collect_list(F.struct(*fields)).alias("asked"))

    def kernel(batch: pa.RecordBatch) -> pa.RecordBatch:
        out, texts = [(np.zeros(0, np.int64),) * 4], []
        for doc_id, text, mine in zip(batch.column("doc_id").to_pylist(), batch.column("text"), batch.column("asked"), strict=True):
            raw = text.as_buffer().to_pybytes() if text.is_valid else b""
            rows = mine.values.flatten()
            l_ver, l_start, n, t_doc, t_ver, t_start = (c.to_numpy() for c in rows)
            own = l_ver == version(raw)
            if not own.any():
                continue
            words = raw.split()
            cols = joined(np.full(own.sum(), doc_id), *(c[own] for c in (l_ver, l_start, n, t_doc, t_ver, t_start)))
            _, l_ver, l_start, n, t_doc, *_ = cols
            same = np.unique(np.stack([t_doc, l_start, n]), axis=1)  # a passage that the target has twice
            t_doc, l_start, n = same
            out.append((t_doc, np.full(len(n), doc_id), np.full(len(n), l_ver[0]), l_start))
            made: dict[tuple[int, int], str] = {}
            for at, k in zip(l_start.tolist(), n.tolist(), strict=True):
                if (at, k) not in made:
                    made[at, k] = b" ".join(words[at : at + k + WINDOW - 1]).decode()
                texts.append(made[at, k])
        return pa.RecordBatch.from_arrays([*longs(*(np.concatenate(c) for c in zip(*out, strict=True))), pa.array(texts, pa.string())], ["t_doc", *PLACE.split(), "passage"])

    return map_arrow(docs.join(lists.hint("shuffle_hash"), "doc_id"), kernel, PASSAGE)


def compiled(found: pa.Array) -> tuple[ahocorasick.Automaton, np.ndarray] | None:
    """The automaton of a stretch's passages; (words, l_doc, l_ver, l_start) of each, of the earliest place where several give the same words."""
    at: dict[str, tuple[int, int, int]] = {}
    for doc, ver, start, text in zip(*(c.to_pylist() for c in found.flatten()), strict=True):
        if text not in at or (doc, ver, start) < at[text]:
            at[text] = (doc, ver, start)
    if not at:
        return None
    automaton = ahocorasick.Automaton(ahocorasick.STORE_INTS)
    for i, text in enumerate(at):
        automaton.add_word(f" {text} ", i)
    automaton.make_automaton()
    return automaton, np.array([(text.count(" ") + 1, *place) for text, place in at.items()], np.int64)


def covered(s: Stretch, shard: tuple[ahocorasick.Automaton, np.ndarray] | None) -> np.ndarray:
    """Which words of a stretch lie in an occurrence of a passage later than the place that the passage comes from."""
    edge = np.zeros(len(s.words) + 1, np.int64)
    if shard is None or not s.words:
        return edge[:-1] > 0
    automaton, known = shard
    # each document between blanks and ended by a line break, so that no passage reaches over it
    text = "".join(f" {' '.join(w.decode() for w in s.words[lo:hi])} \n" for lo, hi in zip(s.first, s.first[1:], strict=False) if hi > lo)
    sizes = np.fromiter((len(w.decode()) for w in s.words), np.int64, len(s.words))
    last = np.append(s.doc[1:] != s.doc[:-1], True)
    ends = 1 + np.cumsum(sizes + 1 + 2 * last) - 1 - 2 * last  # of the blank behind each word
    hits = np.array(list(automaton.iter(text)), np.int64).reshape(-1, 2)
    word = np.searchsorted(ends, hits[:, 0])
    n, l_doc, l_ver, l_start = known[hits[:, 1]].T
    begin = word - n + 1
    doc = s.doc[begin]
    ids, ver, start = s.ids[doc], s.ver[doc], begin - s.first[doc]
    later = (ids > l_doc) | (ids == l_doc) & ((ver > l_ver) | (ver == l_ver) & (start > l_start))
    np.add.at(edge, begin[later], 1)
    np.subtract.at(edge, word[later] + 1, 1)
    return np.cumsum(edge[:-1]) > 0


def dedup(docs: DataFrame) -> DataFrame:
    """doc_id, n_words, n_removed, text (the kept words) of every row."""
    return _apply(docs, bytes.decode, "text")


def digest(docs: DataFrame) -> DataFrame:
    """doc_id, n_words, n_removed, kept_sha256 of every row."""
    return _apply(docs, lambda kept: hashlib.sha256(kept).hexdigest(), "kept_sha256")


def _apply(docs: DataFrame, made, last: str) -> DataFrame:
    docs = docs.select("doc_id", "text")
    own = docs.where("doc_id IS NOT NULL")  # one exchange of the texts serves all three joins
    confirmed = passages(own, requests(occurrences(own)))
    lists = confirmed.groupBy(F.col("t_doc").alias("doc_id")).agg(F.collect_list(F.struct(*PLACE.split(), "passage")).alias("found"))

    def kernel(batch: pa.RecordBatch) -> pa.RecordBatch:
        ids, text, found = batch.column("doc_id"), batch.column("text"), batch.column("found")
        n, removed, rest = [0] * batch.num_rows, [0] * batch.num_rows, [b""] * batch.num_rows
        for i, known in enumerate(ids.is_valid().to_pylist()):
            if not known and text[i].is_valid:
                kept = text[i].as_buffer().to_pybytes().split()
                n[i], rest[i] = len(kept), b" ".join(kept)
        for rows, s in stretches(ids.to_pylist(), text, STRETCH_BYTES):
            gone = covered(s, compiled(found.take(pa.array(rows, pa.int64())).flatten())).tolist()
            for r, lo, hi in zip(rows, s.first.tolist(), s.first[1:].tolist(), strict=False):
                kept = [w for w, g in zip(s.words[lo:hi], gone[lo:hi], strict=True) if not g]
                n[r], removed[r], rest[r] = hi - lo, hi - lo - len(kept), b" ".join(kept)
        return pa.RecordBatch.from_arrays([ids, pa.array(n, pa.int64()), pa.array(removed, pa.int64()), pa.array(map(made, rest), pa.string())], ["doc_id", "n_words", "n_removed", last])

    with_found = own.join(lists.hint("shuffle_hash"), "doc_id", "left")
    without = docs.where("doc_id IS NULL").withColumn("found", F.lit(None).cast(with_found.schema["found"].dataType))
    shape = f"doc_id long, n_words long, n_removed long, {last} string"
    return map_arrow(with_found, kernel, shape).unionByName(map_arrow(without, kernel, shape))
