"""Maps of other kinds as networks: rasters, vector drawings, plain edges; and names as nodes."""

from __future__ import annotations

import numpy as np
import pandas as pd
from pyspark.sql import Column, DataFrame, Window
from pyspark.sql import functions as F

from routeweave.common import euclid_cost

STRAIGHT, DIAGONAL = 10, 14
SPAN = 4096  # points of a drawing whose nearest ones a task looks for
ROWS, COLUMNS = 256, 8192  # of a table of distances held at once


def raster_to_links(cells: DataFrame, neighbourhood: int = 8) -> DataFrame:
    """Steps between free neighbouring cells; a step costs its length times the resistance of the entered cell."""
    moves = [(dx, dy) for dx in (-1, 0, 1) for dy in (-1, 0, 1) if (dx or dy) and (neighbourhood == 8 or not dx or not dy)]
    step = F.explode(F.array(*(F.struct(F.lit(dx).alias("dx"), F.lit(dy).alias("dy"), F.lit(DIAGONAL if dx and dy else STRAIGHT).alias("w")) for dx, dy in moves)))
    free = cells.where("free")
    out = free.select("geo_id", F.col("node_id").alias("src"), "x", "y", step.alias("m")).select("geo_id", "src", (F.col("x") + F.col("m.dx")).alias("x"), (F.col("y") + F.col("m.dy")).alias("y"), F.col("m.w").alias("w"))
    into = free.select("geo_id", "x", "y", F.col("node_id").alias("dst"), "resistance")
    return out.join(into, ["geo_id", "x", "y"]).select("geo_id", "src", "dst", (F.col("w") * F.col("resistance")).cast("long").alias("cost"))


def network_to_links(edges: DataFrame, criterion: str) -> DataFrame:
    """One cost out of a map of costs by criterion; edges without it go."""
    return edges.select("geo_id", "src", "dst", F.try_element_at("costs", F.lit(criterion)).alias("cost")).where("cost IS NOT NULL")


def nearest_places(own: np.ndarray, node: np.ndarray, x: np.ndarray, y: np.ndarray, k: int) -> tuple[np.ndarray, np.ndarray]:
    """(place of a point, place of one of its k nearest by (squared distance, id)) for the places `own` of points sorted by x, the point's own id left out.

    A stripe of the sorted points around each block bounds how far its k-th nearest can be; only points within that reach along x are compared.
    """
    out = []
    for lo in range(0, len(own), ROWS):
        mine = own[lo : lo + ROWS]

        def reduced(best: tuple[np.ndarray, ...], a: int, b: int, mine=mine) -> tuple[np.ndarray, ...]:
            """row, d2, id, place of the k nearest so far, with the points from place a to b."""
            d2 = (x[mine, None] - x[None, a:b]) ** 2 + (y[mine, None] - y[None, a:b]) ** 2
            other = node[mine, None] != node[None, a:b]
            d2[~other] = np.iinfo(np.int64).max
            if b - a > k:
                other &= d2 <= np.partition(d2, k - 1, axis=1)[:, k - 1 : k]
            r, c = np.nonzero(other)
            row, dist, at = np.append(best[0], r), np.append(best[1], d2[r, c]), np.append(best[3], c + a)
            order = np.lexsort((node[at], dist, row))
            row, dist, at = row[order], dist[order], at[order]
            rank = np.arange(len(row)) - np.searchsorted(row, row)
            return row[rank < k], dist[rank < k], node[at[rank < k]], at[rank < k]

        none = (np.zeros(0, np.int64),) * 4
        first = reduced(none, max(0, mine[0] - k), min(len(x), mine[0] + ROWS + k))
        full = np.bincount(first[0], minlength=len(mine)) >= k
        a, b = 0, len(x)
        if full.all():
            reach = int(np.sqrt(float(first[1].max()))) + 1
            a, b = np.searchsorted(x, x[mine[0]] - reach, "left"), np.searchsorted(x, x[mine[-1]] + reach, "right")
        best = none
        for c in range(a, b, COLUMNS):
            best = reduced(best, c, min(b, c + COLUMNS))
        out.append((mine[best[0]], best[3]))
    return tuple(np.concatenate(c) if out else np.zeros(0, np.int64) for c in (zip(*out, strict=True) if out else ((), ())))


def k_nearest(points: DataFrame, by: str, k: int) -> DataFrame:
    """by, p, q, d2: each point with the k nearest of its drawing. A drawing's points travel once for each SPAN of them, no pairs do; points without a place are compared by id, after all others."""
    spans = points.groupBy(by).agg(F.ceil(F.count("*") / F.lit(SPAN)).cast("int").alias("spans"))
    dealt = points.select(by, "node_id", "x", "y").join(spans, by).withColumn("span", F.explode(F.sequence(F.lit(0), F.col("spans") - 1)))
    kind = dict(points.dtypes)[by]

    def run(key: tuple, g: pd.DataFrame) -> pd.DataFrame:
        missing = (g["x"].isna() | g["y"].isna()).to_numpy()
        lost = np.sort(g["node_id"].to_numpy()[missing])
        g = g[~missing].astype({"x": "int64", "y": "int64"}).sort_values(["x", "node_id"])
        node, x, y = (g[c].to_numpy() for c in ("node_id", "x", "y"))
        n, part = g["spans"].iat[0] if len(g) else 1, key[1]
        own = np.arange(len(g) * part // n, len(g) * (part + 1) // n)
        i, j = nearest_places(own, node, x, y, k)
        rows = [pd.DataFrame({"p": node[i], "px": x[i], "py": y[i], "q": node[j], "qx": x[j], "qy": y[j]})]
        if len(lost):
            few = np.append(lost[: k + 1], [])
            rows += [pd.DataFrame({"p": node[own].repeat(len(few)), "px": x[own].repeat(len(few)), "py": y[own].repeat(len(few)), "q": np.tile(few, len(own)), "qx": None, "qy": None})]
            if not part:
                at = {**{m: (None, None) for m in lost.tolist()}, **dict(zip(node.tolist(), zip(x.tolist(), y.tolist(), strict=True), strict=True))}
                low = sorted(at)[: k + 1]
                rows += [pd.DataFrame([(m, None, None, q, *at[q]) for m in lost.tolist() for q in low], columns=["p", "px", "py", "q", "qx", "qy"])]
        out = pd.concat([r for r in rows if len(r)] or rows).astype({"p": "int64", "q": "int64", "px": "Int64", "py": "Int64", "qx": "Int64", "qy": "Int64"})
        out.insert(0, by, key[0])
        return out

    found = dealt.groupBy(by, "span").applyInPandas(run, f"`{by}` {kind}, p long, px long, py long, q long, qx long, qy long")
    at = lambda c: F.struct(F.col(c).alias("node_id"), F.col(f"{c}x").alias("x"), F.col(f"{c}y").alias("y")).alias(c)
    d2 = (F.col("p.x") - F.col("q.x")) * (F.col("p.x") - F.col("q.x")) + (F.col("p.y") - F.col("q.y")) * (F.col("p.y") - F.col("q.y"))
    return found.where("p <> q").select(by, at("p"), at("q")).withColumn("d2", d2)


def near_pairs(points: DataFrame, by: str, max_len: int) -> DataFrame:
    """by, p, q, d2: ordered pairs of points of one drawing that are at most max_len apart.

    Only points of the neighbouring grid squares of that size are compared, so work follows density instead of the square of a drawing's points.
    """
    p = points.select(by, F.struct("node_id", "x", "y").alias("p"))
    q = points.select(by, F.struct("node_id", "x", "y").alias("q"))
    square = lambda c: (F.floor(F.col(f"{c}.x") / max_len), F.floor(F.col(f"{c}.y") / max_len))
    near = [F.struct(F.lit(dx).alias("dx"), F.lit(dy).alias("dy")) for dx in (-1, 0, 1) for dy in (-1, 0, 1)]
    gx, gy = square("p")
    p = p.withColumn("m", F.explode(F.array(*near))).select(by, "p", (gx + F.col("m.dx")).alias("gx"), (gy + F.col("m.dy")).alias("gy"))
    gx, gy = square("q")
    pairs = p.join(q.withColumn("gx", gx).withColumn("gy", gy), [by, "gx", "gy"]).drop("gx", "gy")
    d2 = (F.col("p.x") - F.col("q.x")) * (F.col("p.x") - F.col("q.x")) + (F.col("p.y") - F.col("q.y")) * (F.col("p.y") - F.col("q.y"))
    pairs = pairs.where("p.node_id <> q.node_id").withColumn("d2", d2)
    return pairs.where(F.col("d2") <= max_len * max_len)


def nearest_of(pairs: DataFrame, by: str, k: int, geo: Column) -> DataFrame:
    """Links of each point to the k nearest of its pairs by (distance, id), both directions."""
    best = Window.partitionBy("p.node_id").orderBy(F.asc_nulls_last("d2"), "q.node_id")
    kept = pairs.withColumn("r", F.row_number().over(best)).where(F.col("r") <= k).select(by, "p", "q")
    both = kept.unionByName(kept.select(by, F.col("q").alias("p"), F.col("p").alias("q"))).distinct()
    return both.select(geo.alias("geo_id"), F.col("p.node_id").alias("src"), F.col("q.node_id").alias("dst"), euclid_cost(F.col("p.x"), F.col("p.y"), F.col("q.x"), F.col("q.y")).alias("cost"))


def nearest_links(points: DataFrame, by: str, k: int, geo: Column, max_len: int | None = None) -> DataFrame:
    """Links to the k nearest points of the same drawing by (distance, id), both directions."""
    return nearest_of(near_pairs(points, by, max_len) if max_len else k_nearest(points, by, k), by, k, geo)


def walls(shapes: DataFrame, by: str) -> DataFrame:
    """by, s, e: the edges of lines (open) and polygons (closed). shapes: by, kind (`line` or `polygon`), ring (array of x, y)."""
    n = F.size("ring")
    i = F.explode(F.sequence(F.lit(0), F.when(F.col("kind") == "polygon", n).otherwise(n - 1) - 1))
    edges = shapes.where(n >= 2).select(by, "ring", i.alias("i"))
    return edges.select(by, F.col("ring")[F.col("i")].alias("s"), F.col("ring")[F.pmod(F.col("i") + 1, n)].alias("e"))


def side(a: str, b: str, c: str) -> Column:
    """On which side of the line from a to b point c lies: -1, 0 or 1."""
    x, y = (lambda p: F.col(f"{p}.x")), (lambda p: F.col(f"{p}.y"))
    return F.signum((x(b) - x(a)) * (y(c) - y(a)) - (y(b) - y(a)) * (x(c) - x(a)))


def visible_links(points: DataFrame, shapes: DataFrame, by: str, k: int, geo: Column, max_len: int) -> DataFrame:
    """Links to the k nearest visible points of the same drawing, both directions: no wall crosses the straight line between the two, and its middle is in no polygon.

    A line that only touches a wall or runs along it is free, so corners see each other along their walls. Pairs and shapes meet by drawing and grid square of the pair's middle: with sides of
    max_len a pair reaches at most into the neighbouring squares, so each shape is dealt to the squares its box touches and the ones around.
    """
    mid = lambda c: (F.col(f"p.{c}") + F.col(f"q.{c}")) / 2
    at = lambda c: F.floor(c / max_len).cast("long")

    def dealt(rows: DataFrame, x: tuple[Column, Column], y: tuple[Column, Column], around: int) -> DataFrame:
        rows = rows.withColumn("gx", F.explode(F.sequence(at(x[0]) - around, at(x[1]) + around)))
        return rows.withColumn("gy", F.explode(F.sequence(at(y[0]) - around, at(y[1]) + around)))

    w = walls(shapes, by)
    box = lambda c: (F.least(f"s.{c}", f"e.{c}"), F.greatest(f"s.{c}", f"e.{c}"))
    w = dealt(w, box("x"), box("y"), 1)
    ends = lambda c: (F.array_min(F.transform("ring", lambda r: r[c])), F.array_max(F.transform("ring", lambda r: r[c])))
    solid = dealt(shapes.where("kind = 'polygon'").select(by, "ring"), ends("x"), ends("y"), 0)
    pairs = near_pairs(points, by, max_len).withColumn("gx", at(mid("x"))).withColumn("gy", at(mid("y")))
    crossed = (side("p", "q", "s") * side("p", "q", "e") < 0) & (side("s", "e", "p") * side("s", "e", "q") < 0)
    here = lambda a, b: (a[by] == b[by]) & (a["gx"] == b["gx"]) & (a["gy"] == b["gy"])
    free = pairs.join(w, here(pairs, w) & crossed, "left_anti")
    free = free.join(solid, here(free, solid) & inside(F.col("ring"), mid("x"), mid("y")) & ~on_ring(F.col("ring"), mid("x"), mid("y")), "left_anti")
    return nearest_of(free, by, k, geo)


def resolve(names: DataFrame, nodes: DataFrame) -> DataFrame:
    """name -> node_id: trimmed, case-blind; the lowest node id of equal names."""
    key = lambda c: F.lower(F.trim(F.col(c)))
    book = nodes.where("name IS NOT NULL").groupBy(key("name").alias("key")).agg(F.min("node_id").alias("node_id"))
    return names.withColumn("key", key("name")).join(book, "key", "left").drop("key")


def inside(ring: Column, x: Column, y: Column) -> Column:
    """Whether a point is inside a polygon (array of x, y): the number of edges to its right is odd."""
    n = F.size(ring)
    crossings = F.aggregate(
        F.sequence(F.lit(1), n),
        F.lit(0),
        lambda acc, i: acc
        + F.when(
            (F.element_at(ring, i)["y"] > y) != (F.element_at(ring, F.pmod(i, n) + 1)["y"] > y),
            F.when(
                x
                < (F.element_at(ring, F.pmod(i, n) + 1)["x"] - F.element_at(ring, i)["x"]) * (y - F.element_at(ring, i)["y"]) / (F.element_at(ring, F.pmod(i, n) + 1)["y"] - F.element_at(ring, i)["y"])
                + F.element_at(ring, i)["x"],
                1,
            ).otherwise(0),
        ).otherwise(0),
    )
    return F.pmod(crossings, F.lit(2)) == 1


def on_ring(ring: Column, x: Column, y: Column) -> Column:
    """Whether a point is on an edge of a polygon."""
    n = F.size(ring)

    def on(i: Column) -> Column:
        a, b = F.element_at(ring, i), F.element_at(ring, F.pmod(i, n) + 1)
        straight = (b["x"] - a["x"]) * (y - a["y"]) == (b["y"] - a["y"]) * (x - a["x"])
        return straight & x.between(F.least(a["x"], b["x"]), F.greatest(a["x"], b["x"])) & y.between(F.least(a["y"], b["y"]), F.greatest(a["y"], b["y"]))

    return F.exists(F.sequence(F.lit(1), n), on)
