"""Near-duplicate join on word shingles: a size-aware heavy-light set similarity join.

A document's set holds 64-bit hashes of its distinct shingles of SHINGLE words. Equal sets count once. Of the rest,

* light sets (at most `edge` shingles) enumerate all subsets of the fixed sizes that a partner of each possible size must share with them. Two sets that meet in a subset of the size they need
  are linked for certain, and a star from the smallest set of a subset keeps all links between them, so no pair is enumerated;
* heavy sets put the rarest part of their shingles on inverted lists: with prefixes of n - ceil(t n) + l shingles, partners share at least l lists, where l (spare()) grows with the
  size. On lists of at most LIGHT_LIST sets, pairs are counted and those with enough common lists are candidates; longer lists join all their sets as a star, without pairs.

Subsets and lists are dealt together, as rows of (key, set), and each is scanned where it lands. Runs of one key are shortened to their first set before the shuffle where they
are long already, so a key that a third of all sets holds sends few rows of each stretch of documents.

Candidates fall into clusters; each set travels to its cluster once, where one set is counted against all others at a time and pairs that are already connected are skipped. A cluster of
more than BLOCK sets is settled in two rounds: first each block within itself and against the cluster's first block, then only sets that are not connected with the cluster's main group against all
blocks. The work is linear in a cluster of copies, and grows with (sets outside the main group) x (all sets) in any other; clusters of over MANY sets are therefore sought anew among
themselves before, by their own rarity and with pairs counted on longer lists (finer()).

The boundary `edge` is the size with the lowest summed cost (subset rows against list entries) for the sizes seen. Rarity comes from a table of SKETCH counters
filled from all documents; it is of fixed size, and any order gives the same links, so its collisions only cost time.

Results keep the connection of all links: documents are joined to the smallest id they reach.

Defined results: null, empty and blank texts have the empty set and are linked with nothing; fewer than SHINGLE words make one shingle; rows that repeat an id are linked through it,
whatever their texts (each row's set counts); a row without id makes no links, but belongs with rows of its very set; an empty table gives no rows; extra columns are ignored.
"""

from __future__ import annotations

import math
import zlib
from collections.abc import Iterator
from itertools import combinations

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F
from pyspark.sql import types as T
from xxhash import xxh3_64_intdigest

from routeweave.llm.common import discard, freeing, map_arrow, materialize
from routeweave.llm.graph import components

SHINGLE = 5
PERCENT = 75
SKETCH = 1 << 20
SLICES = 64
BLOCK = 512
LIGHT_LIST = 32
MANY = 4 * BLOCK  # sets of a cluster whose candidates are sought again among themselves
FINER = (128, 512)  # longest lists whose pairs are counted then, by round
BROADCAST_IDS = 300_000
MOST_LIGHT = 10
LIST_COST = 4  # of a list entry (sort, pairs, unit of work), in subset rows
STRETCH = 500_000  # keys that are looked through together before the shuffle
CERTAIN = -(1 << 62)  # in the place of a size: the row is a link that is certain
SIZE_BITS = 31  # of a subset's key: the subset's size; 0 marks an inverted list

# Odd multipliers of the word hashes of a shingle, by place.
PLACES = np.array([0x9E3779B97F4A7C15, 0xC2B2AE3D27D4EB4F, 0x165667B19E3779F9, 0xD6E8FEB86659FD93, 0xA0761D6478BD642F], np.uint64)


def words(text: str | None) -> list[bytes]:
    """ASCII letters lowered, cut at ASCII white space."""
    return (text or "").encode().lower().split()


def mix(x: np.ndarray) -> np.ndarray:
    """Finalising steps of a 64-bit hash."""
    x = (x ^ (x >> np.uint64(30))) * np.uint64(0xBF58476D1CE4E5B9)
    x = (x ^ (x >> np.uint64(27))) * np.uint64(0x94D049BB133111EB)
    return x ^ (x >> np.uint64(31))


def shingles(text: str | None) -> np.ndarray:
    """Sorted distinct hashes of a text's shingles."""
    found = words(text)
    if not found:
        return np.zeros(0, np.uint64)
    h = np.fromiter(map(xxh3_64_intdigest, found), np.uint64, len(found))
    k = min(SHINGLE, len(h))
    n = len(h) - k + 1
    total = np.full(n, k, np.uint64)
    for j in range(k):
        total += h[j : j + n] * PLACES[j]
    return np.unique(mix(total))


def needed(n: int, m: int) -> int:
    """Smallest intersection of sets of n and m that makes 100 * intersection >= PERCENT * union."""
    return -(-PERCENT * (n + m) // (100 + PERCENT))


def spare(n: int) -> int:
    """Shingles that partners must share within their prefixes."""
    return 1 + n // 16


def prefix(n: int) -> int:
    """Rarest shingles of which a partner shares spare() of the smaller size at least."""
    return min(n, n - -(-PERCENT * n // 100) + spare(n))


def partners(n: int) -> range:
    """Sizes that can be linked with n."""
    return range(-(-PERCENT * n // 100), 100 * n // PERCENT + 1)


def subset_sizes(n: int, edge: int) -> set[int]:
    """Subset sizes that a set of n enumerates so as to meet every partner of which one of the two is light."""
    return {needed(n, m) for m in partners(n) if min(n, m) <= edge and m > 0}


def boundary(sizes: dict[int, int]) -> int:
    """Light sets are those up to this size."""

    def cost(edge: int) -> float:
        return sum(c * (sum(math.comb(n, k) for k in subset_sizes(n, edge)) + (LIST_COST * prefix(n) if n > edge else 0)) for n, c in sizes.items() if n <= 2 * MOST_LIGHT)

    return min(range(MOST_LIGHT + 1), key=lambda e: (cost(e), e))


def counters(docs: DataFrame) -> tuple[np.ndarray, dict[int, int]]:
    """The table of shingle counters (fixed size) and how many sets there are of each small size."""
    width = SKETCH // SLICES

    def count(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        table, small, any_rows = np.zeros(SKETCH, np.int64), np.zeros(2 * MOST_LIGHT + 1, np.int64), False
        for batch in batches:
            waiting, held, any_rows = [np.zeros(0, np.uint64)], 0, any_rows or batch.num_rows > 0
            for x in batch.column("text"):
                s = shingles(x.as_py())
                if 0 < len(s) < len(small):
                    small[len(s)] += 1
                waiting.append(s)
                held += len(s)
                if held > 500_000:
                    table += np.bincount(counter_of(np.concatenate(waiting)), minlength=SKETCH)
                    waiting, held = [np.zeros(0, np.uint64)], 0
            table += np.bincount(counter_of(np.concatenate(waiting)), minlength=SKETCH)
        if any_rows:
            parts = [table[i * width : (i + 1) * width] for i in range(SLICES)] + [small]
            yield slices_batch(dict(enumerate(parts)))

    def add(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        total: dict[int, np.ndarray] = {}
        for batch in batches:
            for i, raw in zip(batch.column("slice").to_pylist(), batch.column("counts"), strict=True):
                x = unpacked(raw.as_py()).astype(np.int64)
                total[i] = total[i] + x if i in total else x
        if total:
            yield slices_batch(total)

    shape = "slice int, counts binary"
    rows = docs.select("text").mapInArrow(freeing(count), shape).repartition("slice").mapInArrow(freeing(add), shape).collect()
    table, sizes = np.zeros(SKETCH, np.int32), {}
    for r in rows:
        x = unpacked(r["counts"])
        if r["slice"] < SLICES:
            table[r["slice"] * width : (r["slice"] + 1) * width] = np.minimum(x, 2**31 - 1)
        else:
            sizes = {n: int(c) for n, c in enumerate(x) if c}
    return table, sizes


def counter_of(s: np.ndarray) -> np.ndarray:
    return (s >> np.uint64(64 - SKETCH.bit_length() + 1)).astype(np.int64)


def slices_batch(parts: dict[int, np.ndarray]) -> pa.RecordBatch:
    """Counts stop at the largest 32-bit number: they only order shingles."""
    raw = [zlib.compress(np.minimum(x, 2**32 - 1).astype("<u4").tobytes(), 1) for x in parts.values()]
    return pa.RecordBatch.from_arrays([pa.array(parts, pa.int32()), pa.array(raw, pa.binary())], ["slice", "counts"])


def unpacked(raw: bytes) -> np.ndarray:
    return np.frombuffer(zlib.decompress(raw), "<u4")


def ordered(s: np.ndarray, table: np.ndarray) -> np.ndarray:
    """Rarest first; ties by hash."""
    return s[np.lexsort((s, table[counter_of(s)]))]


def signed(x: np.ndarray) -> np.ndarray:
    return x.view(np.int64)


def digest_sets(docs: DataFrame, table: np.ndarray, edge: int) -> DataFrame:
    """doc_id, n, node (first half of the set's hash, the set's number), more (second half), rare (its rarest shingles if heavy), subsets (hashes of its subsets, if one of a pair can be light)."""
    sent = docs.sparkSession.sparkContext.broadcast(table)

    def kernel(batch: pa.RecordBatch) -> pa.RecordBatch:
        n, node, more, rare, subsets = [], [], [], [], []
        for x, known in zip(batch.column("text"), batch.column("doc_id").is_valid().to_pylist(), strict=True):
            s = shingles(x.as_py())
            n.append(len(s))
            one, two = signature(s)
            node.append(one)
            more.append(two)
            rare.append(signed(ordered(s, sent.value)[: prefix(len(s))]) if len(s) > edge and known else None)
            own = []
            for k in sorted(subset_sizes(len(s), edge)) if 0 < len(s) <= edge * 100 // PERCENT and known else ():
                own += [((xxh3_64_intdigest(np.array(c, np.uint64).tobytes(), k) - (1 << 63)) & ~SIZE_BITS) | k for c in combinations(s.tolist(), k)]
            subsets.append(own or None)
        longs = pa.list_(pa.int64())
        columns = [batch.column("doc_id"), pa.array(n, pa.int64()), pa.array(node, pa.int64()), pa.array(more, pa.int64()), pa.array(rare, longs), pa.array(subsets, longs)]
        return pa.RecordBatch.from_arrays(columns, ["doc_id", "n", "node", "more", "rare", "subsets"])

    return map_arrow(docs.select("doc_id", "text"), kernel, "doc_id long, n long, node long, more long, rare array<long>, subsets array<long>")


def signature(s: np.ndarray) -> tuple[int | None, int | None]:
    """Two 64-bit hashes of a set, none of the empty one."""
    raw = s.tobytes()
    return (xxh3_64_intdigest(raw) - (1 << 63), xxh3_64_intdigest(raw, 1) - (1 << 63)) if len(s) else (None, None)


def runs_of(key: np.ndarray) -> np.ndarray:
    """Number of the run of equal neighbours that each place is in."""
    return np.cumsum(np.append(False, key[1:] != key[:-1]))


def shorten(key: np.ndarray, node: np.ndarray, n: np.ndarray, most: int) -> tuple[list[np.ndarray], list[np.ndarray]]:
    """((key, node, n) that are left, (hub, node, need) of the sets taken out) of rows sorted by key, size and node.

    Of a subset all sets go that are linked with its smallest one; of a list of over `most` sets all but the first, which is marked by a negative size. Rows that repeat a key's set go as well.
    """
    fresh = np.append(True, (key[1:] != key[:-1]) | (node[1:] != node[:-1]) | (n[1:] < 0))
    key, node, n = key[fresh], node[fresh], n[fresh]
    run = runs_of(key)
    begin = np.flatnonzero(np.append(True, run[1:] != run[:-1]))
    lead = begin[run]
    k, here = key & SIZE_BITS, np.arange(len(key))
    size, hub = np.abs(n), np.abs(n)[lead]
    linked = (k > 0) & (-(-PERCENT * (size + hub) // (100 + PERCENT)) <= k)
    many = np.bincount(run)
    long = (k == 0) & ((many > most) | (np.minimum.reduceat(n, begin) < 0))[run]
    out = (linked | long) & (here != lead)
    links = [node[lead[out]], node[out], np.where(k[out] > 0, -1, 0)]
    n = np.where(long, -size, n)
    keep = ~out
    links = [x[links[0] != links[1]] for x in links]
    return [key[keep], node[keep], n[keep]], links


def dealt(sets: DataFrame, most: int) -> DataFrame:
    """key, node, n: one row for each subset or list of a set; n = 0 (of a long list) or CERTAIN marks a link (key, node) that is found already."""

    def deal(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in batches:
            for column, mark in (("rare", 0), ("subsets", None)):
                lists = batch.column(column)
                sizes = lists.value_lengths().fill_null(0).to_numpy(zero_copy_only=False)
                values = lists.flatten().to_numpy()
                node, n = batch.column("node").fill_null(0).to_numpy(), batch.column("n").to_numpy()
                ends = np.cumsum(sizes)
                cuts = np.unique(np.searchsorted(ends, np.arange(0, len(values) + STRETCH, STRETCH), side="left"))
                for lo, hi in zip(cuts, [*cuts[1:], len(sizes)], strict=True):
                    part = values[(ends[lo - 1] if lo else 0) : (ends[hi - 1] if hi else 0)]
                    if not len(part):
                        continue
                    key = part & ~SIZE_BITS if mark == 0 else part
                    cols = [key, np.repeat(node[lo:hi], sizes[lo:hi]), np.repeat(n[lo:hi], sizes[lo:hi])]
                    order = np.lexsort((cols[1], cols[2], cols[0]))
                    left, links = shorten(*(c[order] for c in cols), most)
                    beside = np.argsort(left[1], kind="stable")  # rows of one set side by side take less room
                    # a link travels under its own set, so that no hub gathers rows
                    rows = [(*(c[beside] for c in left),), (links[1], links[0], np.where(links[2] < 0, CERTAIN, 0))]
                    yield pa.RecordBatch.from_arrays([pa.array(np.concatenate(c)) for c in zip(*rows, strict=True)], ["key", "node", "n"])

    return sets.where("rare IS NOT NULL OR subsets IS NOT NULL").select("node", "n", "rare", "subsets").mapInArrow(freeing(deal), "key long, node long, n long")


def short_pairs(key: np.ndarray, node: np.ndarray, n: np.ndarray, most: int) -> tuple[list[np.ndarray], ...]:
    """(a, b, need) of all pairs of fitting sizes on short lists; need: common lists that make the pair a candidate."""
    a, b, need = [], [], []
    on = np.flatnonzero((key & SIZE_BITS) == 0)
    key, node, n = key[on], node[on], n[on]
    for d in range(1, min(most, len(key))):
        at = np.flatnonzero(key[d:] == key[:-d])
        if not len(at):
            break
        at = at[(100 * n[at] >= PERCENT * n[at + d]) & (node[at] != node[at + d])]
        a.append(np.minimum(node[at], node[at + d]))
        b.append(np.maximum(node[at], node[at + d]))
        need.append(1 + n[at] // 16)
    return a, b, need


def met(rows: DataFrame, most: int) -> DataFrame:
    """a, b, need: what meets on subsets (need -1: a link), long lists (of over `most` sets; 0) and short lists."""

    def scan(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        held = [np.zeros(0, np.int64)] * 3  # the last key's sets: a short list, or the hub of a long one or of a subset with the sets that do not reach it

        def links(rows: list[np.ndarray], pairs: bool) -> tuple[list[np.ndarray], pa.RecordBatch]:
            left, (a, b, need) = shorten(*rows, most)
            a, b, need = [a], [b], [need]
            if pairs:
                more = short_pairs(*(x[left[2] > 0] for x in left), most)
                a, b, need = a + more[0], b + more[1], need + more[2]
            return left, pa.RecordBatch.from_arrays([pa.array(np.concatenate(a)), pa.array(np.concatenate(b)), pa.array(np.concatenate(need).astype(np.int32))], ["a", "b", "need"])

        for batch in batches:
            key, node, n = (batch.column(c).to_numpy() for c in ("key", "node", "n"))
            done = (n == 0) | (n == CERTAIN)
            if done.any():
                yield pa.RecordBatch.from_arrays([pa.array(node[done]), pa.array(key[done]), pa.array(np.where(n[done] < 0, -1, 0).astype(np.int32))], ["a", "b", "need"])
            cols = [np.append(h, c[~done]) for h, c in zip(held, (key, node, n), strict=True)]
            if not len(cols[0]):
                continue
            last = np.searchsorted(cols[0], cols[0][-1])
            if last:
                yield links([c[:last] for c in cols], True)[1]
            held, out = links([c[last:] for c in cols], False)
            if held[0][0] & SIZE_BITS:  # sets that the smallest one does not reach are too large for this subset
                held = [c[:1] for c in held]
            if out.num_rows:
                yield out
        if len(held[0]):
            yield links(held, True)[1]

    order = ("key", F.abs("n"), "node")
    found = rows.repartition("key").sortWithinPartitions(*order).mapInArrow(freeing(scan), "a long, b long, need int")
    return found.groupBy("a", "b").agg(F.count("*").alias("c"), F.min("need").alias("need")).where("c >= need").select("a", "b", "need")


def blocks_of(count, place: str = "node"):
    """Number of blocks of `count` sets, and a set's block."""
    n = F.ceil(count / F.lit(BLOCK)).cast("int")
    return n, F.pmod(F.xxhash64(place), F.greatest(n, F.lit(1))).cast("int")


def first_units(members: DataFrame, big: DataFrame) -> DataFrame:
    """node, cluster, block, p, q, known: each block within itself and against the first one; linear in a cluster's size."""
    n, block = blocks_of(F.coalesce("count", F.lit(1)))
    placed = members.join(big, "cluster", "left").select("node", "cluster", n.alias("blocks"), block.alias("block"))
    others = F.when(F.col("block") == 0, F.sequence(F.lit(0), F.col("blocks") - 1)).otherwise(F.array_distinct(F.array(F.lit(0), F.col("block"))))
    paired = placed.withColumn("other", F.explode(others))
    return paired.select("node", "cluster", "block", F.least("block", "other").alias("p"), F.greatest("block", "other").alias("q"), F.col("node").alias("known"))


def rest_units(members: DataFrame, big: DataFrame, links: DataFrame) -> DataFrame:
    """The same of big clusters, for the pairs that can still be unconnected: sets outside the cluster's main group against all; known: the group that a set is in."""
    own = members.join(big.select("cluster"), "cluster", "left_semi")
    groups = components(links.join(own.select("node"), F.col("a") == F.col("node"), "left_semi"), "groups")
    grouped = materialize(own.join(groups, "node", "left").select("node", "cluster", F.coalesce("root", "node").alias("known")), "grouped")
    sizes = grouped.groupBy("cluster", "known").agg(F.count("*").alias("c"))
    main = sizes.groupBy("cluster").agg(F.max(F.struct("c", "known")).alias("m"), F.sum("c").alias("all")).where("m.c < all")
    main = materialize(main.select("cluster", F.col("m.known").alias("main"), F.col("m.c").alias("inside"), (F.col("all") - F.col("m.c")).alias("outside")), "main")
    outer, outer_block = blocks_of(F.col("outside"))
    inner, inner_block = blocks_of(F.col("inside"))
    placed = grouped.join(main, "cluster").withColumn("out", F.col("known") != F.col("main")).select("node", "cluster", "known", "out", outer.alias("outer"), F.when(F.col("out"), outer_block).otherwise(outer + inner_block).alias("block"), (outer + inner).alias("blocks"))
    paired = placed.withColumn("other", F.explode(F.sequence(F.lit(0), F.when(F.col("out"), F.col("blocks")).otherwise(F.col("outer")) - 1)))
    return paired.select("node", "cluster", "block", F.least("block", "other").alias("p"), F.greatest("block", "other").alias("q"), "known")


def link_unit(docs: np.ndarray, side: np.ndarray, known: np.ndarray, sets: list[np.ndarray], across: bool) -> list[tuple[int, int]]:
    """Links of one unit: across its two blocks, or within the block if they are one. Sets of one known group are connected already."""
    size = np.array([len(x) for x in sets])
    order = np.lexsort((docs, size))
    docs, side, known, size, sets = docs[order], side[order], known[order], size[order], [sets[i] for i in order]
    values = np.concatenate(sets)
    ids, starts = None, np.concatenate([[0], np.cumsum(size)])
    group, out = np.unique(known, return_inverse=True)[1], []
    for i in range(len(docs)):
        hi = np.searchsorted(size, 100 * size[i] // PERCENT, side="right")
        other = np.arange(i + 1, hi)
        ok = (group[other] != group[i]) & (docs[other] != docs[i])
        if across:
            ok &= side[other] != side[i]
        if not ok.any():
            continue
        if ids is None:
            ids = np.unique(values, return_inverse=True)[1]
            seen = np.zeros(ids.max() + 1, np.int32)
        own = ids[starts[i] : starts[i + 1]]
        seen[own] = 1
        common = np.add.reduceat(seen[ids[starts[i + 1] : starts[hi]]], starts[i + 1 : hi] - starts[i + 1])
        seen[own] = 0
        for j in other[ok & (100 * common >= PERCENT * (size[i] + size[other] - common))]:
            if group[j] != group[i]:
                out.append((int(docs[i]), int(docs[j])))
                group[group == group[j]] = group[i]
    return out


def link_units(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
    """Rows sorted by unit; the last unit of a batch waits for the next."""

    def links(t: pa.Table, cuts: np.ndarray) -> pa.RecordBatch:
        docs, side, known = t["node"].to_numpy(), t["block"].to_numpy(), t["known"].to_numpy()
        p, q = t["p"].to_numpy(), t["q"].to_numpy()
        s = t["s"].combine_chunks()
        values, at = s.values.to_numpy(), s.offsets.to_numpy()
        found = [x for lo, hi in zip(cuts, cuts[1:]) for x in link_unit(docs[lo:hi], side[lo:hi], known[lo:hi], [values[at[i] : at[i + 1]] for i in range(lo, hi)], p[lo] != q[lo])]
        a, b = zip(*found, strict=True) if found else ((), ())
        return pa.RecordBatch.from_arrays([pa.array(a, pa.int64()), pa.array(b, pa.int64())], ["a", "b"])

    waiting = None
    for batch in batches:
        t = pa.Table.from_batches([batch])
        if not len(t):
            continue
        t = pa.concat_tables([waiting, t]).combine_chunks() if waiting is not None else t
        key = np.stack([t[c].to_numpy().astype(np.int64) for c in ("cluster", "p", "q")])
        cuts = np.flatnonzero((key[:, 1:] != key[:, :-1]).any(0)) + 1
        if len(cuts):
            yield links(t.slice(0, cuts[-1]).combine_chunks(), np.append(0, cuts))
            t = t.slice(cuts[-1])
        waiting = t
    if waiting is not None:
        yield links(waiting.combine_chunks(), np.array([0, len(waiting)]))


def verified(docs: DataFrame, first: DataFrame, u: DataFrame) -> DataFrame:
    """a, b: the links within the units of work. first: node, rep. Units travel to the texts, so that the sets are dealt once, to their units."""
    parts = "cluster", "block", "p", "q", "known"
    tasks = u.groupBy("node").agg(F.collect_list(F.struct(*parts)).alias("tasks"))
    wanted = materialize(first.where("rep IS NOT NULL").join(tasks, "node").select(F.col("rep").alias("doc_id"), "node", "tasks"), "wanted")
    if wanted.count() <= BROADCAST_IDS:  # else both sides are dealt by id
        wanted = F.broadcast(wanted)

    def send(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in batches:
            held, at = [], []

            def rows() -> pa.RecordBatch:
                lists = batch.column("tasks").take(pa.array(at, pa.int64()))
                times = np.repeat(np.arange(len(at)), lists.value_lengths().to_numpy())
                own = lists.flatten()
                found = pa.array(held, pa.list_(pa.int64())).take(pa.array(times))
                return pa.RecordBatch.from_arrays([batch.column("node").take(pa.array(np.array(at, np.int64)[times])), *own.flatten(), found], ["node", *parts, "s"])

            size = 0
            for i, (text, node) in enumerate(zip(batch.column("text"), batch.column("node").to_pylist(), strict=True)):
                s = shingles(text.as_py())
                if signature(s)[0] != node:  # an id can have other texts as well
                    continue
                held.append(signed(s))
                at.append(i)
                size += len(s) * len(batch.column("tasks")[i])
                if size > STRETCH:
                    yield rows()
                    held, at, size = [], [], 0
            if at:
                yield rows()

    full = docs.join(wanted, "doc_id").select("node", "text", "tasks").mapInArrow(freeing(send), "node long, cluster long, block int, p int, q int, known long, s array<long>")
    key = ("cluster", "p", "q")
    return full.repartition(*key).sortWithinPartitions(*key).mapInArrow(freeing(link_units), "a long, b long")


def members_of(clusters: DataFrame) -> DataFrame:
    """node, cluster, of clusters given as node, root."""
    c = clusters.select("node", F.col("root").alias("cluster"))
    return c.unionByName(c.select(F.col("cluster").alias("node"), "cluster").distinct())


def finer(docs: DataFrame, first: DataFrame, clusters: DataFrame, candidates: DataFrame) -> tuple[DataFrame, DataFrame, DataFrame | None]:
    """(clusters, candidates, links found on the way) once clusters of over MANY sets are sought anew.

    Rarity among a cluster's own sets tells more of their shingles apart than that among all documents, and longer lists are worth their pairs there. Both keep chance meetings on frequent shingles from
    tying clusters whose units would grow with the square of their sets. What any pair of the sets needs is found again, so the new candidates replace the cluster's old ones.
    """
    links, before = None, None
    for most in FINER:
        members = members_of(clusters)
        large = members.groupBy("cluster").agg(F.count("*").alias("count")).where(F.col("count") > MANY)
        own = materialize(members.join(large, "cluster").select("node"), "large")
        count = own.count()
        if not count or (before is not None and 10 * count > 9 * before):  # real copies stay together
            discard(own)
            break
        before = count
        ids = materialize(first.where("rep IS NOT NULL").join(own, "node").select(F.col("rep").alias("doc_id")).distinct(), "large-ids")
        some = docs.join(F.broadcast(ids) if count <= BROADCAST_IDS else ids, "doc_id", "left_semi")
        table, sizes = counters(some)
        sets = materialize(digest_sets(some, table, boundary(sizes)), "large-sets")
        pairs = materialize(met(dealt(sets, most), most), "large-pairs")
        sure = pairs.where("need < 0").select("a", "b")
        links = sure if links is None else links.unionByName(sure)
        rest = candidates.join(own.withColumnRenamed("node", "a"), "a", "left_anti").select("a", "b", "need")
        candidates = materialize(rest.unionByName(pairs.where("need >= 0")), "candidates")
        discard(sets, own, ids)
        clusters = components(candidates, "clusters")
    return clusters, candidates, links


def heavy_links(docs: DataFrame, first: DataFrame, candidates: DataFrame) -> DataFrame:
    """a, b: links between candidates, enough of them to connect all that are linked."""
    clusters, _, sure = finer(docs, first, components(candidates, "clusters"), candidates)
    members = members_of(clusters)
    big = materialize(members.groupBy("cluster").agg(F.count("*").alias("count")).where(F.col("count") > BLOCK), "big")
    u = materialize(first_units(members, big), "units")
    links = materialize(verified(docs, first, u), "links")
    discard(u)
    if sure is not None:
        links = links.unionByName(sure)
    if big.isEmpty():
        return links
    u = materialize(rest_units(members, big, links), "units")
    more = links.unionByName(materialize(verified(docs, first, u), "links"))
    discard(u)
    return more


def by_id(slim: DataFrame) -> DataFrame:
    """a, b: sets of one id."""
    ends = slim.where("node IS NOT NULL AND doc_id IS NOT NULL").groupBy("doc_id").agg(F.min("node").alias("a"), F.max("node").alias("b")).where("a < b").select("doc_id", "a")
    ends = materialize(ends, "repeated")
    return slim.join(ends, "doc_id").where("node > a").select("a", F.col("node").alias("b"))


def classes(docs: DataFrame, name: str, joined_by_id: bool) -> tuple[DataFrame, DataFrame]:
    """(doc_id, n, node, more of every row; node, more, class of every set)."""
    docs = docs.select("doc_id", "text")
    table, sizes = counters(docs)
    sets = materialize(digest_sets(docs, table, boundary(sizes)), name)
    slim = materialize(sets.select("doc_id", "n", "node", "more"), name + "-rows")
    first = materialize(slim.where("node IS NOT NULL").groupBy("node", "more").agg(F.min("doc_id").alias("rep")), name + "-reps")
    pairs = materialize(met(dealt(sets, LIGHT_LIST), LIGHT_LIST), name + "-pairs")
    discard(sets)
    links = pairs.where("need < 0").select("a", "b").unionByName(heavy_links(docs, first, pairs.where("need >= 0")))
    if joined_by_id:
        links = links.unionByName(by_id(slim))
    joined = components(links, name + "-components")
    return slim, first.join(joined, "node", "left").select("node", "more", "rep", F.coalesce("root", "node").alias("class"))


def near_duplicates(docs: DataFrame, name: str = "neardup") -> DataFrame:
    """doc_id, n_shingles, component_id of every row."""
    slim, rooted = classes(docs, name, True)
    lowest = rooted.groupBy("class").agg(F.min("rep").alias("component_id"))
    found = materialize(rooted.join(lowest, "class").select("node", "more", "component_id"), name + "-found")
    return slim.join(found, ["node", "more"], "left").select("doc_id", F.col("n").alias("n_shingles"), F.coalesce("component_id", "doc_id").alias("component_id"))


def keep_one(docs: DataFrame, name: str = "neardup-keep") -> DataFrame:
    """The documents of which each group of linked texts keeps one, that of the smallest id (of its texts the one with the smallest hash); columns stay.

    A document is an id with its set, so of an id with two texts each is judged for itself and rows that repeat both stay or go together. Rows without id and without words stay.
    """
    slim, rooted = classes(docs, name, False)
    one = rooted.where("rep IS NOT NULL").groupBy("class").agg(F.min(F.struct("rep", "node", "more")).alias("one"))
    kept = rooted.join(one, "class").select("node", "more", (F.struct("rep", "node", "more") == F.col("one")).alias("kept"), F.col("one.rep").alias("only"))
    own = slim.where("doc_id IS NOT NULL AND node IS NOT NULL")
    away = own.join(kept, ["node", "more"]).where("NOT kept OR doc_id <> only").select("doc_id", "node").distinct()
    away = materialize(away, name + "-away")
    several = materialize(own.select("doc_id", "node").distinct().groupBy("doc_id").agg(F.count("*").alias("c")).where("c > 1").select("doc_id"), name + "-several")
    if several.isEmpty():
        return docs.join(away.select("doc_id"), "doc_id", "left_anti").select(*docs.columns)
    at, mark = docs.columns.index("text"), f"node-{name}"

    def kernel(batch: pa.RecordBatch) -> pa.RecordBatch:
        return batch.append_column(mark, pa.array([signature(shingles(x.as_py()))[0] for x in batch.column(at)], pa.int64()))

    marked = map_arrow(docs, kernel, T.StructType([*docs.schema.fields, T.StructField(mark, T.LongType())]))
    away = away.select(F.col("doc_id").alias("away-id"), F.col("node").alias("away-node"))
    return marked.join(away, (F.col("doc_id") == F.col("away-id")) & (F.col(f"`{mark}`") == F.col("away-node")), "left_anti").select(*(F.col(f"`{c}`") for c in docs.columns))
