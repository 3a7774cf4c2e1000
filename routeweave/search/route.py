"""Engines that answer batches of requests: hierarchical kernel on slices, frame search by relaxation rounds, flat searches."""

from __future__ import annotations

from itertools import count
from time import perf_counter_ns

import numpy as np
import pandas as pd
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from routeweave.common import discard, materialize
from routeweave.overlay.network import Overlay
from routeweave.overlay.sweep import PRESENCE
from routeweave.plans.rules import Pruning, block, bounds, by_key, jump_requests, jump_steps, piece, pieces, steps_of
from routeweave.search.kernel import adjacency, astar, cheapest, compact, costs_from, numbered, settle, step_of

FOUND = "qid long, status string, cost long, hops long, visited long, accesses long, hits long, lookups long, steps array<long>, asked array<long>, micros long"


def _rows(answers: list[tuple[int, dict]]) -> pd.DataFrame:
    cols = ["cost", "hops", "visited", "accesses", "hits", "lookups", "steps", "asked", "micros"]
    out = pd.DataFrame([(q, "ok" if r["cost"] is not None else "no_path", *(r[c] for c in cols)) for q, r in answers], columns=["qid", "status", *cols])
    return out.astype({"cost": "Int64", "hops": "Int64"})


NO_CACHE = {"accesses": 0, "hits": 0, "lookups": 0, "asked": []}


def by_keys(links: list | dict, names: np.ndarray, bits: int, qid: list[int], s: list[int], t: list[int]) -> list[tuple[int, dict]]:
    """Answers of requests between places: one search for all with the same start."""
    of, answers = {}, []
    for i, u, v in zip(qid, s, t, strict=True):
        of.setdefault(u, []).append((i, v))
    for u, own in of.items():
        found = cheapest(links, u, {v for _, v in own}, bits)
        answers += [(i, NO_CACHE | found[v] | {"steps": names[found[v]["steps"]].tolist()}) for i, v in own]
    return answers


def timed(search, *args, **options) -> dict:
    """A search's answer with the microseconds it took."""
    began = perf_counter_ns()
    found = search(*args, **options)
    return found | {"micros": (perf_counter_ns() - began) // 1000}


def route(o: Overlay, requests: DataFrame, rules: Pruning = Pruning(), selection: DataFrame | None = None, links: DataFrame | None = None) -> DataFrame:
    """Cross-map and same-map requests by heap search on the slice of their two maps; a group for each block of pairs of maps, so that a map's links do not travel with every pair."""
    pairs = requests.select(F.col("src_geo").alias("a"), F.col("dst_geo").alias("b")).distinct()
    e = pieces(o, pairs, rules, links)
    dealt = lambda rows: rows.withColumn("block", block("a", "b"))
    if rules.jump and selection is not None:
        asks = jump_requests(o, pairs, selection)
        e = e.unionByName(piece(dealt(jump_steps(o, asks)), "jump", a="a", b="b", src="src", dst="dst", cost="cost")).unionByName(piece(dealt(asks), "ask", a="a", b="b", src="src", dst="lookups", cost="accesses"))
    if rules.bound:
        e = e.unionByName(piece(dealt(bounds(o, pairs)), "bound", a="a", b="b", src="src", dst="src", cost="cost"))
    asked = requests.select("qid", F.col("src_geo").alias("a"), F.col("dst_geo").alias("b"), (F.col("src_geo") * PRESENCE + F.col("src")).alias("s"), (F.col("dst_geo") * PRESENCE + F.col("dst")).alias("t"))
    jumping, passing, informed = rules.jump, rules.passing, rules.jump or rules.bound

    def plain(q: pd.DataFrame, e: pd.DataFrame) -> pd.DataFrame:
        names = np.unique(np.concatenate([c.to_numpy(np.int64) for c in (e["src"], e["dst"], q["s"], q["t"])]))
        bits, place = len(names).bit_length(), lambda c: np.searchsorted(names, c.to_numpy(np.int64))
        src, dst = place(e["src"]), place(e["dst"])
        graph_of, answers = steps_of(e.assign(src=src, dst=dst, step=pd.Series(step_of(e["cost"].tolist(), (dst - src).tolist(), bits), e.index, object)), passing), []
        for pair, own in q.assign(s=place(q["s"]), t=place(q["t"])).groupby(["a", "b"]):
            graph, ends = graph_of(*map(int, pair)), (own["s"].tolist(), own["t"].tolist())
            for u in (*ends[0], *ends[1]):
                graph.setdefault(u, ())
            answers += by_keys(graph, names, bits, own["qid"].tolist(), *ends)
        return _rows(answers)

    def run(key: tuple, q: pd.DataFrame, e: pd.DataFrame) -> pd.DataFrame:
        return informed_search(q, e) if informed else plain(q, e)

    def informed_search(q: pd.DataFrame, e: pd.DataFrame) -> pd.DataFrame:
        graph_of, answers = steps_of(e, passing), []
        of = {kind: by_key(e, kind, ["a", "b"], ["src", "dst", "cost"]) for kind in ("jump", "ask", "bound")}
        for pair, own in q.groupby(["a", "b"]):
            a, b = map(int, pair)
            part = lambda kind, a=a, b=b: of[kind].get((a, b), ())
            graph, jumps = graph_of(a, b), adjacency(*(list(c) for c in zip(*part("jump"), strict=True))) if part("jump") else {}
            asks = {u: (n, m) for u, n, m in part("ask")}
            left = {u: c for u, _, c in part("bound")}
            first = a if a != b else None
            out = min((c for u, c in left.items() if u // PRESENCE == first), default=0)  # a node of the first map leaves it by one of its gates

            def h(u: int, left=left, out=out, first=first) -> int:
                return left.get(u, out if u // PRESENCE == first else 0)

            answers += [(i, timed(astar, graph, [s], {t}, h if left else None, jumps=jumps if jumping else None, asks=asks)) for i, s, t in zip(own["qid"].tolist(), own["s"].tolist(), own["t"].tolist(), strict=True)]
        return _rows(answers)

    return dealt(asked).groupBy("block").cogroup(e.groupBy("block")).applyInPandas(run, FOUND)


def with_graph(requests: DataFrame, by: str, graph: DataFrame, parts: int | None):
    """Requests in `parts` groups (as many as there are cores, if not given) by a column, each with the whole graph.

    A group's number is one that its hash sends to a partition of its own, so that no task searches for two groups while a core has none.
    """
    spark = requests.sparkSession
    parts = parts or spark.sparkContext.defaultParallelism
    numbers = spark.range(64 * parts).groupBy(F.pmod(F.hash("id"), F.lit(parts)).alias("to")).agg(F.min("id").alias("id")).collect()
    numbers = F.array(*(F.lit(r["id"]).cast("long") for r in numbers))  # of the type whose hashes were taken
    q = requests.withColumn("part", F.element_at(numbers, (F.pmod(F.xxhash64(by), F.size(numbers)) + 1).cast("int")))
    g = graph.withColumn("part", F.explode(numbers))
    return q.repartition(parts, "part").groupBy("part").cogroup(g.repartition(parts, "part").groupBy("part"))


def flat_search(flat: DataFrame, requests: DataFrame, coords: DataFrame | None = None, parts: int | None = None) -> DataFrame:
    """Searches on one integrated graph. coords (node_id, x, y) give A* a straight-line bound; without it the search is Dijkstra's.

    The whole graph goes to each of `parts` groups: the baseline's way, kept for comparison. The bound is used between nodes of one frame only, else it is zero.
    """
    g = flat.select("src", "dst", "cost")
    q = requests.select("qid", "src", "dst")
    at = coords.select("node_id", "x", "y", "frame").dropDuplicates(["node_id"]) if coords is not None else None
    if at is not None:
        q = q.join(at.select(F.col("node_id").alias("dst"), F.col("x").alias("tx"), F.col("y").alias("ty"), F.col("frame").alias("tf")), "dst", "left")
        g = g.join(at.select(F.col("node_id").alias("dst"), "x", "y", "frame"), "dst", "left")

    def run(key: tuple, q: pd.DataFrame, e: pd.DataFrame) -> pd.DataFrame:
        if not len(q):
            return _rows([])
        if "x" not in e:
            names, links = compact(e["src"], e["dst"], e["cost"], [*q["src"], *q["dst"]])
            return _rows(by_keys(links, names, len(links).bit_length(), q["qid"].tolist(), *(np.searchsorted(names, q[c]).tolist() for c in ("src", "dst"))))
        graph = adjacency(e["src"].tolist(), e["dst"].tolist(), e["cost"].tolist())
        place = {n: (x, y, f) for n, x, y, f in zip(e["dst"].tolist(), e["x"].tolist(), e["y"].tolist(), e["frame"].tolist(), strict=True)}
        answers = []
        for row in q.itertuples(index=False):
            h = None
            if place and row.tx == row.tx:
                def h(u, tx=row.tx, ty=row.ty, tf=row.tf):
                    x, y, f = place.get(u, (0, 0, None))
                    return int(((x - tx) ** 2 + (y - ty) ** 2) ** 0.5) if f == tf and f is not None else 0
            answers.append((row.qid, timed(astar, graph, [row.src], {row.dst}, h)))
        return _rows(answers)

    return with_graph(q, "qid", g, parts).applyInPandas(run, FOUND)


def flat_costs(flat: DataFrame, requests: DataFrame, parts: int | None = None) -> DataFrame:
    """qid, cost (null without a path): best costs on one integrated graph. One search for all requests with the same target, against the links, or with the same source if those are fewer.

    The whole graph goes to each of `parts` groups, as in flat_search().
    """
    ends = requests.agg(F.count_distinct("src"), F.count_distinct("dst")).first()
    root, far = ("dst", "src") if ends[1] <= ends[0] else ("src", "dst")
    q = requests.select("qid", F.col(root).alias("root"), F.col(far).alias("far"))
    g = flat.select(F.col(root).alias("src"), F.col(far).alias("dst"), "cost")

    def run(key: tuple, q: pd.DataFrame, e: pd.DataFrame) -> pd.DataFrame:
        at, links = numbered(e["src"].tolist(), e["dst"].tolist(), e["cost"].tolist()) if len(q) else ({}, [])
        rows = []
        for root, own in q.groupby("root"):
            far = own["far"].tolist()
            best = costs_from(links, at[root], {at[u] for u in far if u in at}) if root in at else {}
            rows += [(i, 0 if u == root else best.get(at.get(u))) for i, u in zip(own["qid"].tolist(), far, strict=True)]
        return pd.DataFrame(rows, columns=["qid", "cost"]).astype({"cost": "Int64"})

    return with_graph(q, "root", g, parts).applyInPandas(run, "qid long, cost long")


def relax(starts: DataFrame, edges: DataFrame, keys: list[str], targets: DataFrame | None = None, every: int = 2) -> DataFrame:
    """keys, node, cost, hops: best costs by rounds of joins (set-oriented search, also the exact check).

    starts: keys, node, cost. edges: keys that they share with starts (possibly none), src, dst, cost. Rows that cannot beat the best cost at a target (keys, node) go.
    Rounds end when no row is fresh, however long the paths are; costs below zero would never end and are refused.
    A round names the state three times, so the plan triples with each round between two cuts: `every` stays small.
    """
    if edges.where("cost < 0").limit(1).count():
        raise ValueError("relaxation needs costs of zero or more")
    shared = [k for k in keys if k in edges.columns]
    best = starts.select(*keys, "node", F.struct(F.col("cost"), F.lit(0).cast("long").alias("hops")).alias("b"), F.lit(True).alias("fresh"))
    written = None
    for i in count():
        if i % every == every - 1:
            before, written = written, materialize(best, "relax")
            best = written
            if before is not None:
                discard(before)
            if not best.where("fresh").limit(1).count():
                break
        front = best.where("fresh")
        if targets is not None:
            limit = best.join(targets, [*keys, "node"], "left_semi").groupBy(*keys).agg(F.min("b").alias("limit"))
            front = front.join(limit, keys, "left").where("limit IS NULL OR b < limit").drop("limit")
        moved = front.join(edges.withColumnRenamed("cost", "w"), [front["node"] == edges["src"], *(front[k] == edges[k] for k in shared)]).select(*(front[k] for k in keys), F.col("dst").alias("node"), F.struct((F.col("b.cost") + F.col("w")).alias("cost"), (F.col("b.hops") + 1).alias("hops")).alias("b"), F.lit(1).alias("new"))
        both = best.select(*keys, "node", "b", F.lit(0).alias("new")).unionByName(moved)
        low = both.groupBy(*keys, "node").agg(F.min(F.struct("b", "new")).alias("m"))
        best = low.select(*keys, "node", F.col("m.b").alias("b"), (F.col("m.new") == 1).alias("fresh"))
    return best.select(*keys, "node", F.col("b.cost").alias("cost"), F.col("b.hops").alias("hops"))


def relax_maps(starts: DataFrame, inside: DataFrame, between: DataFrame, keys: list[str], targets: DataFrame | None = None) -> DataFrame:
    """keys, node, cost: best costs by rounds that each settle whole maps with a heap, so there are as many as best paths have changes of maps, not links.

    starts: keys, node, cost. inside: geo_id, src, dst, cost of the links of each map, one group; a node can be in several maps. between: src, dst, cost of the links that join maps.
    Rows over the best cost at a target (keys, node) go no further. Each round's tables go when the next one is there.
    """
    if inside.where("cost < 0").limit(1).count() or between.where("cost < 0").limit(1).count():
        raise ValueError("searches need costs of zero or more")
    ends = inside.select("geo_id", F.col("src").alias("node")).unionByName(inside.select("geo_id", F.col("dst").alias("node"))).distinct()
    member = materialize(ends, "member")
    shared = member.groupBy("node").agg(F.count("*").alias("c")).where("c > 1").select("node", F.lit(True).alias("shared"))
    kinds = dict(starts.dtypes)
    shape = ", ".join(f"`{k}` {kinds[k]}" for k in keys) + ", node long, cost long"

    def run(key: tuple, known: pd.DataFrame, e: pd.DataFrame) -> pd.DataFrame:
        graph, rows = adjacency(e["src"].tolist(), e["dst"].tolist(), e["cost"].tolist()), []
        for own, g in known.groupby(keys) if len(known) else ():
            if g["fresh"].any():
                rows += [(*own, u, c) for u, c in settle(graph, dict(zip(g["node"].tolist(), g["cost"].tolist(), strict=True)), g.loc[g["fresh"], "node"].tolist()).items()]
        return pd.DataFrame(rows, columns=[*keys, "node", "cost"])

    best = materialize(starts.groupBy(*keys, "node").agg(F.min("cost").alias("cost")).withColumn("fresh", F.lit(True)), "relax")
    while not best.where("fresh").isEmpty():
        known = best
        if targets is not None:
            limit = best.join(targets, [*keys, "node"], "left_semi").groupBy(*keys).agg(F.min("cost").alias("limit"))
            known = best.join(limit, keys, "left").withColumn("fresh", F.col("fresh") & (F.col("limit").isNull() | (F.col("cost") < F.col("limit")))).drop("limit")
        placed = known.join(member, "node")
        active = placed.where("fresh").select("geo_id").distinct()
        settled = placed.join(active, "geo_id", "left_semi").groupBy("geo_id").cogroup(inside.join(active, "geo_id", "left_semi").groupBy("geo_id")).applyInPandas(run, shape)
        settled = materialize(settled, "settled")  # rows that improve on the known ones
        front = known.where("fresh").select(*keys, "node", "cost").unionByName(settled).alias("f")
        moved = front.join(between.withColumnRenamed("cost", "w").alias("e"), F.col("f.node") == F.col("e.src")).select(*(F.col(f"f.{k}") for k in keys), F.col("e.dst").alias("node"), (F.col("f.cost") + F.col("w")).alias("cost"))
        mark = lambda df, again: df.select(*keys, "node", F.struct("cost", F.lit(again).alias("again")).alias("b"))
        # what a map has settled is news only to the other maps of a shared node
        rows = mark(best, 0).unionByName(mark(settled, 1)).unionByName(mark(moved, 2))
        low = rows.groupBy(*keys, "node").agg(F.min("b").alias("b")).join(shared, "node", "left")
        after = low.select(*keys, "node", F.col("b.cost").alias("cost"), ((F.col("b.again") == 2) | ((F.col("b.again") == 1) & F.coalesce("shared", F.lit(False)))).alias("fresh"))
        before, best = best, materialize(after, "relax")
        discard(before, settled)
    discard(member)
    return best.drop("fresh")
