"""Experiments: methods, optimisations, cache strategies and sizes, rules, growth. Each gives one row for each setting with its measures."""

from __future__ import annotations

import time

from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from routeweave.baselines import methods
from routeweave.cache import tables as cache
from routeweave.common import materialize
from routeweave.model.campus import GrownCampus
from routeweave.overlay.network import Overlay
from routeweave.overlay.sweep import PRESENCE
from routeweave.plans.rules import NONE, Pruning, jump_requests
from routeweave.rooms.overlay import room_links
from routeweave.search.route import flat_costs, flat_search, route

MEASURES = "method string, queries long, visited long, accesses long, hits long, lookups long, hit_rate double, exact double, kernel_ms_per_query double, ms_per_query double"


def exact_costs(o: Overlay, requests: DataFrame) -> DataFrame:
    return o._kept(f"exact-{requests.count()}-{requests.agg(F.sum('src')).first()[0]}", lambda: flat_costs(o.campus.flat_links(), requests).withColumnRenamed("cost", "best"))


def measured(o: Overlay, name: str, requests: DataFrame, found, exact: Overlay | None = None) -> tuple:
    """Run a method and compare with the exact costs (on another overlay's campus, if given: one with the same best costs). kernel_ms_per_query is time within searches, ms_per_query that of the whole batch with its jobs."""
    began = time.time()
    counts, answers = ("visited", "accesses", "hits", "lookups", "micros"), found()
    rows = materialize(answers.select(*(c for c in ("qid", "cost", *counts) if c in answers.columns)), "measured")  # without the steps of routes
    ms = (time.time() - began) * 1000
    for col in counts:
        if col not in rows.columns:
            rows = rows.withColumn(col, F.lit(0).cast("long"))
    r = rows.join(exact_costs(exact or o, requests), "qid").agg(F.count("*"), F.sum("visited"), F.sum("accesses"), F.sum("hits"), F.sum("lookups"), F.avg(F.col("cost").eqNullSafe(F.col("best")).cast("double")), F.sum("micros")).first()
    n, visited, accesses, hits, lookups, right, micros = r
    return name, n, visited or 0, accesses or 0, hits or 0, lookups or 0, (hits / accesses if accesses else None), right, (micros or 0) / 1000 / max(n, 1), ms / max(n, 1)


def frame(o: Overlay, rows: list[tuple]) -> DataFrame:
    return o.campus.spark.createDataFrame(rows, MEASURES)


def coords(o: Overlay) -> DataFrame:
    """Nodes of the town frame; links there cost more than the straight line, so the line is a consistent bound within one town."""
    return o.campus.nodes().where("kind = 'town'").select("node_id", "x", "y", F.col("geo_id").alias("frame"))


def methods_table(o: Overlay, q: DataFrame) -> DataFrame:
    """X2, V3: flat searches, gate pairs, the hierarchy with and without rules; speedup (wall time), kernel_speedup (time within searches) and fewer_visited are flat A* over the method."""
    rows = [
        measured(o, "flat_astar", q, lambda: flat_search(o.campus.flat_links(), q, coords(o))),
        measured(o, "flat_dijkstra", q, lambda: flat_search(o.campus.flat_links(), q)),
        measured(o, "gate_pairs", q, lambda: methods.gate_pairs(o, q)),
        measured(o, "gate_pairs_searched", q, lambda: methods.gate_pairs(o, q, per_gate=False, segments="search")),
        measured(o, "overlay_without_rules", q, lambda: route(o, q, NONE)),
        measured(o, "hierarchy", q, lambda: route(o, q, Pruning())),
        measured(o, "hierarchy_bounded", q, lambda: route(o, q, Pruning(bound=True))),
    ]
    visited, kernel, ms = rows[0][2], *rows[0][-2:]
    return frame(o, rows).withColumn("speedup", F.lit(ms) / F.col("ms_per_query")).withColumn("kernel_speedup", F.lit(kernel) / F.nullif(F.col("kernel_ms_per_query"), F.lit(0.0))).withColumn("fewer_visited", F.lit(visited) / F.col("visited"))


def optimisations(o: Overlay, q: DataFrame) -> DataFrame:
    """X3: none, next-map pruning, rooms, both."""
    rooms = room_links(o, q)
    return frame(o, [
        measured(o, "none", q, lambda: route(o, q, Pruning())),
        measured(o, "next_map", q, lambda: route(o, q, Pruning(next_map=True))),
        measured(o, "rooms", q, lambda: route(o, q, Pruning(), links=rooms)),
        measured(o, "rooms_and_next_map", q, lambda: route(o, q, Pruning(next_map=True), links=rooms)),
    ])


def trained(o: Overlay, train: DataFrame) -> DataFrame:
    return o._kept("trained", lambda: cache.demand(o, train, route(o, train, Pruning(next_map=True))))


def selections(o: Overlay, train: DataFrame, share: float) -> dict[str, DataFrame]:
    budget = int(cache.full_bytes(o) * share)
    uses = trained(o, train)
    return {
        "random": cache.select_random(o, budget),
        "mfu": cache.select_mfu(o, budget, uses),
        "utility": cache.select_static(o, budget),
        "utility_history": cache.select_static(o, budget, cache.benefit_history(o, uses)),
    }


def cache_sizes(o: Overlay, q: DataFrame, train: DataFrame, shares=(0.0, 0.1, 0.3, 1.0)) -> DataFrame:
    """X4-X8: strategies by cache size; blocks are those of distinct (gate, block) read for hits."""
    rows = []
    for share in shares:
        ends = share in (0.0, 1.0)  # no cache and the full cache are alike for all strategies
        for name, sel in ({"any": cache.select_static(o, int(cache.full_bytes(o) * share))} if ends else selections(o, train, share)).items():
            sel = materialize(sel.select("src", "dst_geo"), "selected")
            rows.append(measured(o, f"{name}@{share}", q, lambda s=sel: route(o, q, Pruning(next_map=True, jump=True), s)))
    return frame(o, rows)


def blocks_read(o: Overlay, q: DataFrame, train: DataFrame, share: float = 0.3) -> DataFrame:
    """X8, V6: pairs, entries and blocks that each strategy stores, and what the requests read of it: reads counts a block for each request that jumps through it (every gate's and map's rows
    lie side by side), blocks_read different ones."""
    out, maps = None, q.select(F.col("src_geo").alias("a"), F.col("dst_geo").alias("b")).distinct()
    for name, sel in selections(o, train, share).items():
        sel = materialize(sel.select("src", "dst_geo"), "selected")
        stored = materialize(cache.jump_cache(o, sel), "stored")
        jumped = route(o, q, Pruning(next_map=True, jump=True), sel).select("qid", F.explode("asked").alias("src")).join(q.select("qid", F.col("src_geo").alias("a"), F.col("dst_geo").alias("b")), "qid")
        asked = jumped.join(jump_requests(o, maps, sel), ["a", "b", "src"]).select("qid", "src", "dst_geo")
        touched = asked.join(stored.select("src", "dst_geo", "block_no").distinct(), ["src", "dst_geo"]).select("qid", "src", "block_no").distinct()
        read = touched.agg(F.count("*").alias("reads"), F.count_distinct("src", "block_no").alias("blocks_read"))
        one = stored.agg(F.count_distinct("src", "dst_geo").alias("pairs"), F.count("*").alias("entries"), F.count_distinct("src", "block_no").alias("blocks")).crossJoin(read).withColumn("strategy", F.lit(name))  # one row each
        out = one if out is None else out.unionByName(one)
    return out


def rule_ablation(o: Overlay, q: DataFrame) -> DataFrame:
    """X11: rules singly and together, with the share of exact answers; as_described loses routes."""
    settings = {
        "none": NONE,
        "child": Pruning("safe", False, False),
        "lca": Pruning("off", True, False),
        "passing": Pruning("off", False, True),
        "all": Pruning(),
        "all_as_described": Pruning("as_described"),
        "all_next_map": Pruning(next_map=True),
    }
    return frame(o, [measured(o, k, q, lambda r=r: route(o, q, r)) for k, r in settings.items()])


def selection_quality(o: Overlay, share: float = 0.2) -> DataFrame:
    """X12: value of static, density, skip and incremental selections, and selections on sampled efforts."""
    budget, rows = int(cache.full_bytes(o) * share), []
    tries = {
        "static": lambda: cache.select_static(o, budget),
        "density": lambda: cache.select_static(o, budget, rank_by="density"),
        "incremental": lambda: cache.select_incremental(o, budget, batch=64),
        "sampled_1": lambda: cache.select_static(o, budget, cache.benefit(o, cache.effort_sampled(o, 1))),
        "sampled_3": lambda: cache.select_static(o, budget, cache.benefit(o, cache.effort_sampled(o, 3))),
    }
    for name, make in tries.items():
        began = time.time()
        sel = materialize(make().select("src", "dst_geo"), "quality")
        took = time.time() - began
        r = cache.objective(o, sel).first()
        rows.append((name, int(r["value"] or 0), int(r["bytes"] or 0), int(r["pairs"]), took))
    return o.campus.spark.createDataFrame(rows, "selection string, value long, bytes long, pairs long, seconds double")


def effort_error(o: Overlay) -> DataFrame:
    """V12: per_side, mean absolute error and rank correlation of sampled efforts."""
    out, exact = None, cache.effort_exact(o)
    for n in (1, 2, 4):
        j = exact.join(cache.effort_sampled(o, n).select("src", "dst", F.col("effort").alias("guess")), ["src", "dst"])
        one = j.agg(F.avg(F.abs(F.col("effort") - F.col("guess"))).alias("mae"), F.corr("effort", "guess").alias("corr")).withColumn("per_side", F.lit(n))
        out = one if out is None else out.unionByName(one)
    return out


def gate_counts(o: Overlay, q: DataFrame) -> DataFrame:
    """X10: how the two local legs grow with the gates of the end maps: one search a side against one for each gate."""
    n = o.gates().groupBy("geo_id").agg(F.count("*").alias("gates"))
    one, many = methods.local_leg(o, q, "src"), methods.local_leg(o, q, "src", True)
    a = one.groupBy("qid").agg(F.max("visited").alias("one_search"))
    b = many.groupBy("qid").agg(F.sum("visited").alias("per_gate"))
    return q.join(n, q["src_geo"] == n["geo_id"]).join(a, "qid").join(b, "qid").groupBy("gates").agg(F.count("*").alias("queries"), F.sum("one_search").alias("one_search"), F.sum("per_gate").alias("per_gate"))


def clones(o: Overlay, times: int = 3) -> DataFrame:
    """X9: copies, nodes and links when the rasters are cloned with id offsets."""
    k = o.campus.spark.range(1, times + 1).withColumnRenamed("id", "copy")
    cells = o.campus.cells().where("free").withColumn("node_id", o.campus.cell_id())
    many = cells.join(F.broadcast(k)).withColumn("geo_id", F.col("geo_id") + F.col("copy") * 1_000_000).withColumn("node_id", F.col("node_id") + F.col("copy") * 10_000_000_000)
    from routeweave.model.adapters import raster_to_links

    links = raster_to_links(many).groupBy(F.floor(F.col("geo_id") / 1_000_000).alias("copy")).agg(F.count("*").alias("links"), F.sum("cost").alias("cost"))
    return many.groupBy("copy").agg(F.count("*").alias("nodes")).join(links, "copy")


def growth(o: Overlay, q: DataFrame, sizes=(1, 2, 4, 8)) -> DataFrame:
    """X16: flat search and hierarchy on outdoor networks of one to eight times the size, held against the best costs of the campus itself, which growth must keep."""
    rows = []
    for n in sizes:
        big = Overlay(GrownCampus(o.campus.spark, o.campus.sf_dir, n))
        big.shortcuts()  # built ahead of the requests, as for the other methods
        rows.append(measured(big, f"flat_dijkstra_x{n}", q, lambda b=big: flat_search(b.campus.flat_links(), q), o))
        rows.append(measured(big, f"hierarchy_x{n}", q, lambda b=big: route(b, q, Pruning()), o))
    return frame(o, rows)


def log_requests(o: Overlay, events: DataFrame) -> DataFrame:
    """X15: all events with a k as requests: user's cell to the gate with number k."""
    from pyspark.sql import Window

    nodes = o.campus.nodes().where("kind = 'cell'").select("node_id", "geo_id", (F.row_number().over(Window.orderBy("node_id")) - 1).alias("i"))
    gates = o.gates().where("geo_id < 1000").select(F.col("gate_id"), "geo_id", (F.row_number().over(Window.orderBy("geo_id", "gate_id")) - 1).alias("i"))
    m, g = nodes.count(), gates.count()
    e = events.select(F.col("event_id").alias("qid"), F.pmod(F.col("user_id"), F.lit(m)).alias("si"), F.pmod(F.get_json_object("props", "$.k").cast("long"), F.lit(g)).alias("di"))
    s = nodes.select(F.col("i").alias("si"), F.col("node_id").alias("src"), F.col("geo_id").alias("src_geo"))
    d = gates.select(F.col("i").alias("di"), F.col("gate_id").alias("dst"), F.col("geo_id").alias("dst_geo"))
    return e.join(s, "si").join(d, "di").select("qid", "src", "dst", "src_geo", "dst_geo")


def structure(o: Overlay) -> DataFrame:
    """V9: sizes of the structures."""
    spark = o.campus.spark
    rooms = room_links(o, o.campus.requests(1))
    counts = {"maps": o.maps(), "nodes": o.campus.nodes(), "links": o.campus.links(), "portals": o.campus.portals(), "gates": o.gates(), "shortcuts": o.shortcuts(), "jump_rows": o.all_pairs(), "next_map_rows": o.next_maps(), "room_links": rooms}
    return spark.createDataFrame([(k, v.count()) for k, v in counts.items()], "structure string, n long")
