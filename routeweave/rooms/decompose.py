"""Rooms: regions of a raster's free cells, their exits, and the raster's search over exits only."""

from __future__ import annotations

import pandas as pd
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from routeweave.search.kernel import adjacency, sweep

LABELS = "geo_id long, x int, y int, room int"


def _label(free: set[tuple[int, int]], max_width: int | None, max_height: int | None) -> dict[tuple[int, int], int]:
    """Scan by rows; each new room takes a run to the right and follows it down while the run shrinks or keeps its width."""
    room_of: dict[tuple[int, int], int] = {}
    rooms = 0
    for y, x in sorted((y, x) for x, y in free):
        if (x, y) in room_of:
            continue
        open_at = lambda i, j: (i, j) in free and (i, j) not in room_of
        lo = hi = x
        while open_at(hi + 1, y) and (max_width is None or hi - lo + 1 < max_width):
            hi += 1
        row, shrunk = y, False
        while True:
            for i in range(lo, hi + 1):
                room_of[i, row] = rooms
            row += 1
            if max_height is not None and row - y >= max_height:
                break
            run = [i for i in range(lo, hi + 1) if open_at(i, row)]
            if not run:
                break
            a = b = run[0]
            while b + 1 <= hi and open_at(b + 1, row):
                b += 1
            grows = shrunk and (open_at(a - 1, row) or open_at(b + 1, row))
            if grows:
                break
            shrunk = shrunk or (b - a) < (hi - lo)
            lo, hi = a, b
        rooms += 1
    return room_of


def _merge(room_of: dict, ratio: float, max_width: int | None, max_height: int | None) -> dict:
    """Join the two rooms that share the largest part of the smaller one's perimeter, mutual best first, while the part is ratio or more."""
    while True:
        border: dict[tuple[int, int], int] = {}
        around: dict[int, int] = {}
        box: dict[int, list[int]] = {}
        for (x, y), r in room_of.items():
            b = box.setdefault(r, [x, x, y, y])
            box[r] = [min(b[0], x), max(b[1], x), min(b[2], y), max(b[3], y)]
            for n in ((x + 1, y), (x - 1, y), (x, y + 1), (x, y - 1)):
                s = room_of.get(n)
                if s != r:
                    around[r] = around.get(r, 0) + 1
                    if s is not None and r < s:
                        border[r, s] = border.get((r, s), 0) + 1

        def fits(p: int, q: int) -> bool:
            a, b = box[p], box[q]
            return (max_width is None or max(a[1], b[1]) - min(a[0], b[0]) < max_width) and (max_height is None or max(a[3], b[3]) - min(a[2], b[2]) < max_height)

        best = max(((n / min(around[p], around[q]), -p, -q) for (p, q), n in border.items() if fits(p, q)), default=None)
        if best is None or best[0] < ratio:
            return room_of
        p, q = -best[1], -best[2]
        room_of = {cell: p if r == q else r for cell, r in room_of.items()}


def decompose(cells: DataFrame, max_width: int | None = None, max_height: int | None = None, merge_ratio: float | None = None) -> DataFrame:
    """geo_id, x, y, room for the free cells; one grouped map for each raster."""

    def run(pdf: pd.DataFrame) -> pd.DataFrame:
        free = set(zip(pdf["x"].tolist(), pdf["y"].tolist(), strict=True))
        rooms = _label(free, max_width, max_height)
        if merge_ratio is not None:
            rooms = _merge(rooms, merge_ratio, max_width, max_height)
        number = {r: i for i, r in enumerate(sorted(set(rooms.values())))}
        return pd.DataFrame([(pdf["geo_id"].iat[0], x, y, number[r]) for (x, y), r in sorted(rooms.items())], columns=["geo_id", "x", "y", "room"])

    return cells.where("free").select("geo_id", "x", "y").groupBy("geo_id").applyInPandas(run, LABELS)


def roomed(labelled: DataFrame, links: DataFrame) -> DataFrame:
    """geo_id, src, dst, cost, src_room, dst_room of all steps between labelled cells. labelled: geo_id, node_id, room."""
    a = labelled.select("geo_id", F.col("node_id").alias("src"), F.col("room").alias("src_room"))
    b = labelled.select("geo_id", F.col("node_id").alias("dst"), F.col("room").alias("dst_room"))
    return links.join(a, ["geo_id", "src"]).join(b, ["geo_id", "dst"])


def crossings(labelled: DataFrame, links: DataFrame) -> DataFrame:
    """Steps that leave a room."""
    return roomed(labelled, links).where("src_room <> dst_room")


def _middles(cross: list[tuple[int, int]], near: set[tuple[int, int]]) -> set[tuple[int, int]]:
    """Crossings of one ordered pair of rooms: the middle one of each run; neighbours in a run have equal or neighbouring cells on both sides."""
    touch = lambda u, v: u == v or (u, v) in near or (v, u) in near
    left, kept = set(cross), set()
    while left:
        run, todo = [], [left.pop()]
        while todo:
            s, d = todo.pop()
            run.append((s, d))
            more = {c for c in left if touch(s, c[0]) and touch(d, c[1])}
            left -= more
            todo += more
        kept.add(sorted(run)[(len(run) - 1) // 2])
    return kept


def _undominated(cross: dict[tuple[int, int], int], graph: dict) -> set[tuple[int, int]]:
    """Crossings of one ordered pair of rooms without those that another one that stays replaces at no higher cost, inside the two rooms."""
    inside = {n: {m: c for m, (c, _) in sweep(graph, n)[0].items()} for n in {n for c in cross for n in c}}
    kept = dict(cross)
    for (s, d), cost in sorted(cross.items(), key=lambda x: (-x[1], x[0])):
        if any((s, d) != (p, q) and p in inside[s] and d in inside[q] and inside[s][p] + c + inside[q][d] <= cost for (p, q), c in kept.items()):
            del kept[s, d]
    return set(kept)


def exits(steps: DataFrame, keep: str = "all") -> DataFrame:
    """Crossings among the roomed steps that stay: all; without those that others replace (`dominated`, exact); or the middle one of each run (`run_middle`: fewer exits, costs can rise)."""
    if keep not in ("all", "dominated", "run_middle"):
        raise ValueError(f"no such mode of exits: {keep}")
    cross = steps.where("src_room <> dst_room")
    if keep == "all":
        return cross

    def run(pdf: pd.DataFrame) -> pd.DataFrame:
        inner = pdf[pdf["src_room"] == pdf["dst_room"]]
        near = set(zip(pdf["src"].tolist(), pdf["dst"].tolist(), strict=True))
        graph = adjacency(inner["src"].tolist(), inner["dst"].tolist(), inner["cost"].tolist())
        out = []
        for _, c in pdf[pdf["src_room"] != pdf["dst_room"]].groupby(["src_room", "dst_room"]):
            ends = list(zip(c["src"].tolist(), c["dst"].tolist(), strict=True))
            stay = _middles(ends, near) if keep == "run_middle" else _undominated(dict(zip(ends, c["cost"].tolist(), strict=True)), graph)
            out.append(c[[e in stay for e in ends]])
        return pd.concat(out) if out else pdf.head(0)

    return steps.groupBy("geo_id").applyInPandas(run, steps.schema)
