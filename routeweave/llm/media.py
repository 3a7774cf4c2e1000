"""Media columns: PNG images in binary columns, written and read with zlib and numpy.

A payload is stored as 8-bit grey samples, SIDE samples a row; each row is filtered by the difference to the row above
where that lowers the sum of absolute residues, else left as it is. Reading walks the chunks, tests each checksum, inflates and undoes
all five filter types. The feature is a hash of the low-frequency cosine coefficients of the picture shrunk to GRID x GRID.

Defined results: null and empty text give one padded row of zero bytes; equal texts give equal values; a damaged
stream raises ValueError naming the chunk. Memory is a small multiple of the largest single text.
"""

from __future__ import annotations

import hashlib
import struct
import zlib

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame

from routeweave.llm.common import map_arrow

SIDE = 64
GRID = 32
LOW = 8
LEVEL = 1

# The file signature.
SIGNATURE = bytes([137, 80, 78, 71, 13, 10, 26, 10])


def pad(data: bytes) -> bytes:
    """Zero bytes up to a positive multiple of SIDE."""
    return data + bytes(SIDE - len(data) if len(data) < SIDE else -len(data) % SIDE)


def _chunk(kind: bytes, body: bytes) -> bytes:
    return struct.pack(">I", len(body)) + kind + body + struct.pack(">I", zlib.crc32(body, zlib.crc32(kind)))


def write_png(payload: bytes, width: int = SIDE) -> bytes:
    rows = np.frombuffer(payload, np.uint8).reshape(-1, width)
    up = rows.copy()
    up[1:] -= rows[:-1]
    cost = lambda x: np.abs(x.view(np.int8).astype(np.int16)).sum(1)
    use = cost(up) < cost(rows)
    lines = np.empty((len(rows), width + 1), np.uint8)
    lines[:, 0] = np.where(use, 2, 0)
    lines[:, 1:] = np.where(use[:, None], up, rows)
    head = struct.pack(">IIBBBBB", width, len(rows), 8, 0, 0, 0, 0)
    return SIGNATURE + _chunk(b"IHDR", head) + _chunk(b"IDAT", zlib.compress(lines, LEVEL)) + _chunk(b"IEND", b"")


def chunks(png: bytes):
    """(kind, body) of each chunk, checksums tested."""
    if png[:8] != SIGNATURE:
        raise ValueError("not a PNG signature")
    at = 8
    while at < len(png):
        if at + 12 > len(png):
            raise ValueError("cut off chunk")
        (n,) = struct.unpack_from(">I", png, at)
        kind, body = png[at + 4 : at + 8], png[at + 8 : at + 8 + n]
        if len(body) < n or struct.unpack_from(">I", png, at + 8 + n)[0] != zlib.crc32(body, zlib.crc32(kind)):
            raise ValueError(f"damaged chunk {kind!r}")
        yield kind, body
        at += 12 + n


def _paeth(a: int, b: int, c: int) -> int:
    p = a + b - c
    da, db, dc = abs(p - a), abs(p - b), abs(p - c)
    return a if da <= db and da <= dc else b if db <= dc else c


def unfilter(lines: np.ndarray) -> np.ndarray:
    """Samples of one byte a pixel; runs of rows of one kind are undone together where the kind allows it."""
    kinds, out = lines[:, 0], lines[:, 1:].copy()
    if kinds.max(initial=0) > 4:
        raise ValueError("unknown filter type")
    edges = [0, *(np.flatnonzero(np.diff(kinds)) + 1), len(kinds)]
    for lo, hi in zip(edges, edges[1:], strict=False):
        kind = kinds[lo] if hi > lo else 0
        if kind == 1:
            np.cumsum(out[lo:hi], axis=1, dtype=np.uint8, out=out[lo:hi])
        elif kind == 2:
            if lo:
                out[lo] += out[lo - 1]
            np.cumsum(out[lo:hi], axis=0, dtype=np.uint8, out=out[lo:hi])
        elif kind > 2:
            for r in range(lo, hi):
                above = out[r - 1].tolist() if r else [0] * out.shape[1]
                row, left, corner = out[r].tolist(), 0, 0
                for i, x in enumerate(row):
                    left = (x + ((left + above[i]) // 2 if kind == 3 else _paeth(left, above[i], corner))) & 255
                    row[i], corner = left, above[i]
                out[r] = row
    return out


def read_png(png: bytes) -> np.ndarray:
    """Grey samples, rows by width."""
    size, data = None, []
    for kind, body in chunks(png):
        if kind == b"IHDR":
            width, height, depth, colour, *rest = struct.unpack(">IIBBBBB", body)
            if (depth, colour, *rest) != (8, 0, 0, 0, 0):
                raise ValueError("only 8-bit grey pictures without interlacing")
            size = (height, width)
        elif kind == b"IDAT":
            data.append(body)
    if size is None:
        raise ValueError("no IHDR chunk")
    raw = zlib.decompress(b"".join(data))
    if len(raw) != size[0] * (size[1] + 1):
        raise ValueError("wrong number of samples")
    return unfilter(np.frombuffer(raw, np.uint8).reshape(size[0], size[1] + 1))


def _cosines(n: int, k: int) -> np.ndarray:
    return np.cos(np.pi * np.outer(np.arange(k), np.arange(n) + 0.5) / n)


_BASIS = _cosines(GRID, LOW)


def cosine_hash(pixels: np.ndarray) -> str:
    """16 hex digits: which of the LOW x LOW lowest coefficients of the shrunk picture are over their median."""
    height, width = pixels.shape
    rows = np.linspace(0, height, GRID + 1).astype(np.int64)[:-1]
    cols = np.linspace(0, width, GRID + 1).astype(np.int64)[:-1]
    if height >= GRID:
        tall = np.add.reduceat(pixels, rows, axis=0, dtype=np.int64) / np.diff([*rows, height])[:, None]
    else:
        tall = pixels[rows].astype(np.float64)
    small = np.add.reduceat(tall, cols, axis=1) / np.diff([*cols, width])[None] if width >= GRID else tall[:, cols]
    low = np.round(_BASIS @ small @ _BASIS.T, 6).ravel()
    bits = low[1:] > np.median(low[1:])
    return f"{int.from_bytes(np.packbits(np.concatenate([[False], bits])).tobytes(), 'big'):016x}"


def store(docs: DataFrame) -> DataFrame:
    """doc_id, n_bytes, media (PNG) of every whole text."""

    def kernel(batch: pa.RecordBatch) -> pa.RecordBatch:
        raw = [(x.as_py() or "").encode() for x in batch.column("text")]
        return pa.RecordBatch.from_arrays([batch.column("doc_id"), pa.array(map(len, raw), pa.int64()), pa.array([write_png(pad(x)) for x in raw], pa.binary())], ["doc_id", "n_bytes", "media"])

    return map_arrow(docs.select("doc_id", "text"), kernel, "doc_id long, n_bytes long, media binary")


def features(stored: DataFrame) -> DataFrame:
    """Checksums and features from the stored bytes alone."""

    def kernel(batch: pa.RecordBatch) -> pa.RecordBatch:
        rows = []
        for doc_id, n, media in zip(batch.column("doc_id").to_pylist(), batch.column("n_bytes").to_pylist(), batch.column("media"), strict=True):
            png = media.as_py()
            pixels = read_png(png)
            payload = pixels.tobytes()
            rows.append((doc_id, n, len(payload), hashlib.sha256(payload).hexdigest(), zlib.crc32(payload[-SIDE:]), len(png), hashlib.sha256(png).hexdigest(), cosine_hash(pixels)))
        names = ["doc_id", "n_bytes", "payload_bytes", "payload_sha256", "tail_crc32", "media_bytes", "media_sha256", "feature"]
        kinds = [pa.int64(), pa.int64(), pa.int64(), pa.string(), pa.int64(), pa.int64(), pa.string(), pa.string()]
        return pa.RecordBatch.from_arrays([pa.array(c, k) for c, k in zip(zip(*rows, strict=True), kinds, strict=True)], names)

    return map_arrow(stored.select("doc_id", "n_bytes", "media"), kernel, "doc_id long, n_bytes long, payload_bytes long, payload_sha256 string, tail_crc32 long, media_bytes long, media_sha256 string, feature string")
