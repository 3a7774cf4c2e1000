"""BPE encoding and decoding of whole texts with the vocabulary of a public tokenizer file.

Method: contiguous rank array. A word is held as one list of part ids and one list of the ranks of its
adjacent pairs; the smallest rank is found by a scan, its boundary deleted, and the ranks beside it looked up anew.
Words over SCAN_LIMIT parts use a heap with the same order (rank, then place), since a scan for each merge is quadratic.

Defined results: null and empty text give no ids and an empty decoded text; repeated rows are encoded each for itself;
other columns of the input are ignored. Memory is bounded by CACHE_WORDS cached words for each Python worker.
"""

from __future__ import annotations

import hashlib
import heapq
import json
import struct
import unicodedata
from array import array

import pyarrow as pa
import regex
from pyspark.sql import DataFrame

from routeweave.llm.common import map_arrow, texts_of

SCAN_LIMIT = 200
CACHE_WORDS = 300_000

# The pre-tokenizer's pattern of the vocabulary file.
WORD_PATTERN = r"'s|'t|'re|'ve|'m|'ll|'d|[\p{L}]+|[\p{N}]|[^\p{White_Space}\p{L}\p{N}]+"

def byte_letters() -> list[str]:
    """The printable letter that stands for each byte in byte-level vocabularies."""
    plain = [*range(33, 127), *range(161, 173), *range(174, 256)]
    letters, spare = [""] * 256, 256
    for b in range(256):
        if b in plain:
            letters[b] = chr(b)
        else:
            letters[b] = chr(spare)
            spare += 1
    return letters


class WordBpe:
    """Encoder and decoder for vocabularies with word ends, lower case and dropped white space."""

    def __init__(self, path: str):
        spec = json.loads(open(path, encoding="utf-8").read())
        model = spec["model"]
        vocab: dict[str, int] = model["vocab"]
        self.end = model["end_of_word_suffix"] or ""
        self.special = {t["content"]: t["id"] for t in spec["added_tokens"]}
        self.tokens = [""] * (1 + max([*vocab.values(), *self.special.values()]))
        for token, i in [*vocab.items(), *self.special.items()]:
            self.tokens[i] = token
        letters = byte_letters()
        self.inner = [vocab[c] for c in letters]
        self.last = [vocab[c + self.end] for c in letters]
        self.ranks: dict[tuple[int, int], int] = {}
        self.merged: list[int] = []
        for rank, pair in enumerate(model["merges"]):
            left, right = pair if isinstance(pair, list) else pair.split(" ")
            self.ranks.setdefault((vocab[left], vocab[right]), rank)
            self.merged.append(vocab[left + right])
        self.special_split = regex.compile("(" + "|".join(map(regex.escape, self.special)) + ")")
        self.words = regex.compile(WORD_PATTERN)
        self.none = len(self.merged)

    def merge(self, raw: bytes) -> list[int]:
        """Ids of one word."""
        parts = [self.inner[b] for b in raw]
        parts[-1] = self.last[raw[-1]]
        if len(parts) > SCAN_LIMIT:
            return self._merge_long(parts)
        find, merged, none = self.ranks.get, self.merged, self.none
        ranks = [find(pair, none) for pair in zip(parts, parts[1:], strict=False)]
        while ranks and (low := min(ranks)) < none:
            i = ranks.index(low)
            parts[i] = new = merged[low]
            del parts[i + 1], ranks[i]
            if i:
                ranks[i - 1] = find((parts[i - 1], new), none)
            if i < len(ranks):
                ranks[i] = find((new, parts[i + 1]), none)
        return parts

    def _merge_long(self, parts: list[int]) -> list[int]:
        n, find = len(parts), self.ranks.get
        after, before = list(range(1, n + 1)), list(range(-1, n - 1))
        queue = [(hit, i, parts[i], parts[i + 1]) for i in range(n - 1) if (hit := find((parts[i], parts[i + 1]))) is not None]
        heapq.heapify(queue)
        while queue:
            _, i, left, right = heapq.heappop(queue)
            j = after[i]
            if parts[i] != left or j >= n or parts[j] != right:
                continue
            parts[i], parts[j] = self.merged[find((left, right))], -1
            after[i] = after[j]
            if after[i] < n:
                before[after[i]] = i
            for a in (before[i], i):
                if a >= 0 and after[a] < n and (hit := find((parts[a], parts[after[a]]))) is not None:
                    heapq.heappush(queue, (hit, a, parts[a], parts[after[a]]))
        return [x for x in parts if x >= 0]

    def split(self, text: str) -> list[str]:
        """Normalised words of a text without special tokens."""
        if not text.isascii():
            text = unicodedata.normalize("NFC", text).replace("Σ", "σ")  # each letter is lowered by itself, so it has no final form
        return self.words.findall(text.lower())


class WordCache(dict):
    """Packed ids of the words seen; emptied when it is full."""

    def __init__(self, bpe: WordBpe):
        super().__init__()
        self.bpe = bpe

    def __missing__(self, word: str) -> bytes:
        packed = array("I", self.bpe.merge(word.encode())).tobytes()
        if len(word) <= 40:
            self[word] = packed
        return packed

    def encode(self, text: str) -> bytes:
        """Ids of a whole text as little-endian unsigned 32-bit integers."""
        if len(self) > CACHE_WORDS:
            self.clear()
        bpe = self.bpe
        if "<|" not in text:
            return b"".join(map(self.__getitem__, bpe.split(text)))
        out = []
        for piece in bpe.special_split.split(text):
            if piece in bpe.special:
                out.append(array("I", [bpe.special[piece]]).tobytes())
            else:
                out += map(self.__getitem__, bpe.split(piece))
        return b"".join(out)

    def decode(self, packed: bytes) -> str:
        ids = array("I")
        ids.frombytes(packed)
        return " ".join(map(self.bpe.tokens.__getitem__, ids))


_loaded: dict[str, WordCache] = {}


def load(path: str) -> WordCache:
    """One cache for each file and Python worker; the file is a part of the installation on each machine."""
    if path not in _loaded:
        _loaded[path] = WordCache(WordBpe(path))
    return _loaded[path]


def encode(docs: DataFrame, path: str) -> DataFrame:
    """doc_id, ids (array of int) of every whole text."""

    def kernel(batch: pa.RecordBatch) -> pa.RecordBatch:
        cache = load(path)
        ids = [list(struct.unpack(f"<{len(p) // 4}I", p)) for p in map(cache.encode, texts_of(batch))]
        return pa.RecordBatch.from_arrays([batch.column("doc_id"), pa.array(ids, pa.list_(pa.int32()))], ["doc_id", "ids"])

    return map_arrow(docs.select("doc_id", "text"), kernel, "doc_id long, ids array<int>")


def decode(encoded: DataFrame, path: str) -> DataFrame:
    """doc_id, text of every row of doc_id, ids; null ids count as none."""

    def kernel(batch: pa.RecordBatch) -> pa.RecordBatch:
        cache = load(path)
        texts = [cache.decode(array("I", ids or []).tobytes()) for ids in batch.column("ids").to_pylist()]
        return pa.RecordBatch.from_arrays([batch.column("doc_id"), pa.array(texts, pa.string())], ["doc_id", "text"])

    return map_arrow(encoded.select("doc_id", "ids"), kernel, "doc_id long, text string")


def digest(docs: DataFrame, path: str) -> DataFrame:
    """n_tokens and the checksums of ids and decoded text, in one pass that keeps neither."""

    def kernel(batch: pa.RecordBatch) -> pa.RecordBatch:
        cache, n, ids_sha, text_sha = load(path), [], [], []
        for text in batch.column("text"):
            packed = cache.encode(text.as_py() or "")
            n.append(len(packed) // 4)
            ids_sha.append(hashlib.sha256(packed).hexdigest())
            text_sha.append(hashlib.sha256(cache.decode(packed).encode()).hexdigest())
        return pa.RecordBatch.from_arrays([batch.column("doc_id"), pa.array(n, pa.int64()), pa.array(ids_sha), pa.array(text_sha)], ["doc_id", "n_tokens", "ids_sha256", "decoded_sha256"])

    return map_arrow(docs.select("doc_id", "text"), kernel, "doc_id long, n_tokens long, ids_sha256 string, decoded_sha256 string")
