"""Queries of the engine: model, overlay, searches, rules, rooms, caches, baselines, experiments."""

from __future__ import annotations

from collections.abc import Callable

from pyspark.sql import DataFrame, SparkSession, Window
from pyspark.sql import functions as F

from routeweave.baselines import methods
from routeweave.cache import tables as cache
from routeweave.common import materialize, pseudo, table
from routeweave.measure import experiments as x
from routeweave.model import adapters, hierarchy
from routeweave.model.campus import GrownCampus
from routeweave.oracles import N_REQUESTS
from routeweave.overlay import sweep as sw
from routeweave.overlay.network import Overlay, overlay
from routeweave.plans import rules
from routeweave.plans.rules import NONE, Pruning
from routeweave.rooms.decompose import crossings
from routeweave.rooms.overlay import labelled, room_links
from routeweave.search.route import flat_search, relax_maps, route

QUERIES: dict[str, Callable[[SparkSession, str], DataFrame]] = {}
SHARE = 0.2  # of the full cache, for queries of one size


def key(f: Callable[[Overlay], DataFrame]) -> Callable[[Overlay], DataFrame]:
    QUERIES[f.__name__] = lambda spark, sf_dir: f(overlay(spark, sf_dir))
    return f


def requests(o: Overlay, n: int = N_REQUESTS, seed: int = 17) -> DataFrame:
    return o.campus.requests(n, seed)


def workload(o: Overlay, seed: int = 17) -> DataFrame:
    """Requests of the queries without SQL (FIXTURES F2): 200, from the 150,000 orders of sf0.1 on 5,000. The others keep the N_REQUESTS that their SQL names."""
    orders = table(o.campus.spark, o.campus.sf_dir, "orders").count()
    return requests(o, 200 if orders < 150_000 else 5000, seed)


def budget(o: Overlay) -> int:
    return int(cache.full_bytes(o) * SHARE)


def gate(col: str):
    return (F.col(col) - F.floor(F.col(col) / sw.PRESENCE) * sw.PRESENCE).cast("long")


def unpacked(df: DataFrame, *cols: str) -> DataFrame:
    return df.select(cache.geo("src").alias("src_geo"), gate("src").alias("src_gate"), cache.geo("dst").alias("dst_geo"), gate("dst").alias("dst_gate"), *cols)


# --- model
@key
def maps(o):
    return o.maps().drop("black_box")


@key
def closure(o):
    return o.closure()


@key
def lca_pairs(o):
    g = o.maps().select("geo_id")
    pairs = g.select(F.col("geo_id").alias("a")).join(F.broadcast(g.select(F.col("geo_id").alias("b"))), F.col("a") < F.col("b"))
    return hierarchy.lca(pairs, o.closure())


@key
def cells_coarse(o):
    return o.campus.cells()


@key
def cells_fine(o):
    return o.campus.cells(fine=True)


@key
def raster_links(o):
    return o.campus.raster_links()


@key
def raster_links_straight(o):
    return adapters.raster_to_links(o.campus.cells().withColumn("node_id", o.campus.cell_id()), neighbourhood=4)


def criterion_links(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Edges between nations with a map of costs; by the criterion `time` only those that have one are links."""
    n = F.col("n_nationkey").cast("long")
    costs = F.map_filter(F.create_map(F.lit("distance"), 10 + n * 7 % 13, F.lit("time"), F.when(n % 3 == 0, 20 + n)), lambda _, v: v.isNotNull())
    edges = table(spark, sf_dir, "nation").select((F.col("n_regionkey") + 1).cast("long").alias("geo_id"), n.alias("src"), ((n + 5) % 25).alias("dst"), costs.alias("costs"))
    return adapters.network_to_links(edges, "time")


QUERIES["criterion_links"] = criterion_links


@key
def network_links(o):
    return o.campus.nation_links().unionByName(o.campus.region_links())


@key
def vector_links(o):
    return o.campus.patch_links()


@key
def visible_links(o):
    return o.campus.visible_links()


@key
def named_nodes(o):
    n = table(o.campus.spark, o.campus.sf_dir, "nation").select(F.col("n_nationkey").cast("long").alias("k"), F.col("n_name").alias("name"))
    return adapters.resolve(n, o.campus.nodes()).select("k", "node_id")


@key
def hierarchy_violations(o):
    return hierarchy.violations(o.campus.portals(), o.maps()).select("src_gate", "dst_gate")


@key
def map_graph(o):
    return hierarchy.map_graph(o.campus.portals())


# --- overlay
@key
def portals(o):
    return o.campus.portals()


@key
def gates(o):
    return o.gates()


@key
def outer_gates(o):
    return o.gates().where("is_outer").select("gate_id", "geo_id")


@key
def twins(o):
    return o.campus.portals().where("cost = 0").select(F.least("src_geo", "dst_geo").alias("a"), F.greatest("src_geo", "dst_geo").alias("b"), F.col("src_gate").alias("gate_id")).distinct()


@key
def local_gate_costs(o):
    return o.limited()


@key
def shortcuts(o):
    return o.shortcuts().select("geo_id", gate("src").alias("src_gate"), gate("dst").alias("dst_gate"), "cost")


@key
def self_contained_gaps(o):
    """Shortcuts whose cost differs from the cost through the whole overlay; expected to be empty."""
    a, b = o.shortcuts().select("src", "dst", "cost"), o.all_pairs().select("src", "dst", F.col("cost").alias("whole"))
    return a.join(b, ["src", "dst"], "left").where("NOT (cost <=> whole)").select("src", "dst")


@key
def reduced_overlay(o):
    return sw.reduce_overlay(o.shortcuts().select("geo_id", "src", "dst", "cost"))


@key
def merged_twins(o):
    return sw.merge_twins(o.gates(), o.campus.portals())


@key
def merged_overlay(o):
    return sw.merged_overlay(o.edges(), sw.merge_twins(o.gates(), o.campus.portals()))


@key
def gate_to_map(o):
    return o.gate_to_map()


# --- searches
QUERIES["requests"] = lambda spark, sf_dir: requests(overlay(spark, sf_dir))


@key
def route_costs(o):
    return route(o, requests(o), Pruning(next_map=True)).select("qid", "status", "cost")


@key
def route_costs_with_jumps(o):
    return route(o, requests(o), Pruning(next_map=True, jump=True), cache.select_static(o, budget(o)).select("src", "dst_geo")).select("qid", "status", "cost")


@key
def route_costs_bounded(o):
    return route(o, requests(o), Pruning(next_map=True, bound=True)).select("qid", "status", "cost")


@key
def route_steps(o):
    r = route(o, workload(o), Pruning()).where("status = 'ok'")
    return r.select("qid", F.posexplode("steps").alias("seq", "at")).select("qid", "seq", gate("at").alias("node_id"), cache.geo("at").alias("geo_id"))


@key
def same_map_routes(o):
    nodes = o.campus.nodes()
    place = nodes.select("node_id", "geo_id", (F.row_number().over(Window.partitionBy("geo_id").orderBy("node_id")) - 1).alias("j"))
    k = nodes.groupBy("geo_id").agg(F.count("*").alias("k"))
    pick = lambda side: F.concat(F.lit(f"{side}:"), F.col("geo_id").cast("string"))
    q = k.select("geo_id", pseudo(pick("s"), F.col("k")).alias("sj"), pseudo(pick("d"), F.col("k")).alias("dj"))
    q = q.join(place.select("geo_id", F.col("j").alias("sj"), F.col("node_id").alias("src")), ["geo_id", "sj"]).join(place.select("geo_id", F.col("j").alias("dj"), F.col("node_id").alias("dst")), ["geo_id", "dj"])
    q = materialize(q.select(F.col("geo_id").alias("qid"), "src", "dst", F.col("geo_id").alias("src_geo"), F.col("geo_id").alias("dst_geo")), "same")
    return route(o, q, Pruning()).select("qid", "cost")


@key
def no_path_requests(o):
    return route(o, requests(o), Pruning()).where("status = 'no_path'").select("qid")


@key
def heuristic_violations(o):
    """Links of a town that cost less than the straight line saves: where there are none, the line is a consistent bound."""
    at = x.coords(o)
    l = o.campus.nation_links().join(at.select(F.col("node_id").alias("src"), F.col("x").alias("x1"), F.col("y").alias("y1")), "src").join(at.select(F.col("node_id").alias("dst"), F.col("x").alias("x2"), F.col("y").alias("y2")), "dst")
    return l.where("cost < sqrt(double((x1 - x2) * (x1 - x2) + (y1 - y2) * (y1 - y2)))").select("src", "dst")


def inside(o: Overlay) -> DataFrame:
    return o.campus.links().select("geo_id", "src", "dst", "cost")


def between(o: Overlay) -> DataFrame:
    """Links that join maps; twins are one node and need none."""
    return o.campus.portals().where("src_gate <> dst_gate").select(F.col("src_gate").alias("src"), F.col("dst_gate").alias("dst"), "cost")


def from_sources(o: Overlay, sources: DataFrame) -> DataFrame:
    """s, node, cost by rounds over maps."""
    return relax_maps(sources.select("s", F.col("s").alias("node"), F.lit(0).cast("long").alias("cost")), inside(o), between(o), ["s"]).select("s", "node", "cost")


@key
def flat_costs_from_20(o):
    n = o.campus.nodes().select("node_id").distinct().orderBy(F.md5(F.concat(F.lit("20:"), F.col("node_id").cast("string")))).limit(20)
    return from_sources(o, n.select(F.col("node_id").alias("s")))


@key
def nearest_exit(o):
    """Every free cell's cost to the nearest exit: one search backwards from all exits at once."""
    starts = o.campus.exits().select("node_id").distinct().select(F.lit(0).alias("k"), F.col("node_id").alias("node"), F.lit(0).cast("long").alias("cost"))
    back = lambda e: e.withColumns({"src": F.col("dst"), "dst": F.col("src")})
    cells = o.campus.nodes().where("kind = 'cell'").select("node_id")
    return relax_maps(starts, back(inside(o)), back(between(o)), ["k"]).select(F.col("node").alias("node_id"), "cost").join(cells, "node_id", "left_semi")


@key
def one_to_many(o):
    first = o.campus.nodes().where("kind = 'cell'").agg(F.min("node_id").alias("s"))
    return from_sources(o, first).where("node BETWEEN 300000000 AND 300000999").select(F.col("node").alias("dst"), "cost")


# --- rules
@key
def allowed_steps(o):
    pairs = requests(o).select(F.col("src_geo").alias("a"), F.col("dst_geo").alias("b")).distinct()
    return rules.allowed_steps(o, rules.slice_maps(o, pairs), Pruning())


@key
def must_pass(o):
    pairs = requests(o).select(F.col("src_geo").alias("a"), F.col("dst_geo").alias("b")).distinct()
    return hierarchy.must_pass(pairs, o.maps(), o.closure(), o.comps())


QUERIES["visited_by_rule"] = lambda s, d: x.rule_ablation(overlay(s, d), workload(overlay(s, d))).select("method", "queries", "visited")


@key
def lossy_rule_errors(o):
    r = route(o, workload(o), Pruning("as_described"))
    return r.join(x.exact_costs(o, workload(o)), "qid").where("NOT (cost <=> best)").select("qid", "cost", "best")


# --- rooms
@key
def room_labels(o):
    return labelled(o)


@key
def room_labels_bounded_merged(o):
    return labelled(o, max_width=6, max_height=5, merge_ratio=0.4)


@key
def room_exits(o):
    return crossings(labelled(o), o.campus.raster_links())


@key
def room_overlay_costs(o):
    return room_links(o, workload(o))


@key
def room_route_costs(o):
    return route(o, requests(o), Pruning(), links=room_links(o, requests(o))).select("qid", "status", "cost")


@key
def room_run_middle_ratio(o):
    """How much routes grow when only the middle exit of each run stays."""
    r = route(o, workload(o), Pruning(), links=room_links(o, workload(o), "run_middle"))
    return r.join(x.exact_costs(o, workload(o)), "qid").where("best > 0").agg(F.count("*").alias("queries"), F.count("cost").alias("found"), F.avg(F.col("cost") / F.col("best")).alias("mean_ratio"), F.max(F.col("cost") / F.col("best")).alias("max_ratio"))


# --- caches and their selection
@key
def next_maps(o):
    return o.next_maps()


@key
def jump_cache_full(o):
    return unpacked(o.all_pairs().where(gate("src") != gate("dst")), "cost")


@key
def jump_cache_partial(o):
    return cache.jump_cache(o, cache.select_static(o, budget(o)))


@key
def jump_block_index(o):
    rows = cache.jump_cache(o)
    return rows.groupBy("src", "block_no").agg(F.min("dst_geo").alias("lo_geo"), F.max("dst_geo").alias("hi_geo"), F.count("*").alias("rows"))


@key
def expanded_jumps(o):
    return cache.jump_hops(o, cache.select_static(o, budget(o)))


@key
def effort_exact_rank(o):
    return cache.effort_exact(o)


@key
def effort_sampled(o):
    return cache.effort_sampled(o)


@key
def reach(o):
    return cache.reach(o)


@key
def reach_any_end(o):
    return cache.reach_any_end(o)


@key
def benefit(o):
    return cache.benefit(o)


@key
def pair_benefit(o):
    return cache.pair_benefit(o, cache.benefit(o))


@key
def select_static(o):
    return cache.select_static(o, budget(o))


@key
def select_density_skip(o):
    return cache.select_static(o, budget(o), rank_by="density", overflow="skip")


@key
def select_incremental(o):
    return cache.select_incremental(o, budget(o), batch=64)


@key
def event_demand(o):
    return cache.event_demand(o, table(o.campus.spark, o.campus.sf_dir, "events"))


QUERIES["demand"] = lambda s, d: unpacked(cache.event_demand(overlay(s, d), table(s, d, "events")), "uses")


@key
def benefit_history(o):
    return cache.benefit_history(o, cache.event_demand(o, table(o.campus.spark, o.campus.sf_dir, "events")))


@key
def select_random(o):
    return cache.select_random(o, budget(o))


@key
def select_mfu(o):
    return cache.select_mfu(o, budget(o), cache.event_demand(o, table(o.campus.spark, o.campus.sf_dir, "events")))


@key
def objective_values(o):
    return cache.objective(o, cache.select_static(o, budget(o)))


# --- baselines
@key
def flat_astar(o):
    return flat_search(o.campus.flat_links(), requests(o), x.coords(o)).select("qid", "status", "cost")


@key
def flat_dijkstra(o):
    return flat_search(o.campus.flat_links(), requests(o)).select("qid", "status", "cost")


@key
def flat_rounds(o):
    q = requests(o)
    starts = q.select("qid", F.col("src").alias("node"), F.lit(0).cast("long").alias("cost"))
    goals = q.select("qid", F.col("dst").alias("node"))
    found = relax_maps(starts, inside(o), between(o), ["qid"], goals).join(goals, ["qid", "node"], "left_semi").select("qid", "cost")
    return q.select("qid").join(found, "qid", "left").select("qid", F.when(F.col("cost").isNull(), "no_path").otherwise("ok").alias("status"), "cost")


@key
def gate_pairs_routes(o):
    return methods.gate_pairs(o, requests(o)).select("qid", "status", "cost")


@key
def gate_pairs_searched(o):
    return methods.gate_pairs(o, requests(o), per_gate=False, segments="search").select("qid", "status", "cost")


def flat_organisation_routes(spark: SparkSession, sf_dir: str) -> DataFrame:
    """All maps under the root: no chain to climb, one cluster with every portal."""
    o = overlay(spark, sf_dir, "flat")
    return route(o, requests(o), Pruning()).select("qid", "status", "cost")


QUERIES["flat_organisation_routes"] = flat_organisation_routes


@key
def grown_routes(o):
    """Costs stay as they are when the outdoor network has four times its links."""
    big = Overlay(GrownCampus(o.campus.spark, o.campus.sf_dir, 4))
    return route(big, requests(o), Pruning()).select("qid", "status", "cost")


@key
def black_box_routes(o):
    """End maps that only tell costs of pairs: a search for each gate on both sides, the overlay between."""
    return methods.gate_pairs(o, requests(o), per_gate=True).select("qid", "status", "cost")


@key
def point_gate_table(o):
    return methods.point_gates(o).groupBy("geo_id").agg(F.count("*").alias("rows"))


@key
def fragment_gates(o):
    part = o.closure().join(o.maps().where("level = 1").select(F.col("geo_id").alias("ancestor_id")), "ancestor_id").select("geo_id", F.col("ancestor_id").alias("part"))
    return methods.fragments(o.campus.flat_links(), o.campus.nodes().join(part, "geo_id").select("node_id", "part"))


# --- experiments
for _name, _f in {
    "x2_methods": lambda o: x.methods_table(o, workload(o)),
    "x3_optimisations": lambda o: x.optimisations(o, workload(o)),
    "x4_cache_sizes": lambda o: x.cache_sizes(o, workload(o), workload(o, 23), tuple(i / 10 for i in range(11))),
    "x8_blocks": lambda o: x.blocks_read(o, workload(o), workload(o, 23)),
    "x9_clones": x.clones,
    "x10_gate_counts": lambda o: x.gate_counts(o, workload(o)),
    "x11_rules": lambda o: x.rule_ablation(o, workload(o)),
    "x12_selection": x.selection_quality,
    "x12_effort_error": x.effort_error,
    "x13_evacuation": lambda o: nearest_exit(o).groupBy(F.floor((F.col("node_id") - 100_000_000) / 1000).alias("f")).agg(F.count("*").alias("cells"), F.max("cost").alias("worst"), F.avg("cost").alias("mean")),
    "x14_responders": one_to_many,
    "x15_log": lambda o: x.frame(o, [x.measured(o, "log", q := materialize(x.log_requests(o, table(o.campus.spark, o.campus.sf_dir, "events")), "log"), lambda: route(o, q, Pruning(next_map=True)))]),
    "x16_growth": lambda o: x.growth(o, workload(o)),
    "structure_sizes": x.structure,
}.items():
    QUERIES[_name] = lambda spark, sf_dir, f=_f: f(overlay(spark, sf_dir))
