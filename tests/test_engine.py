"""Worked examples and exactness of the engine against plain searches."""

import hashlib
import random
import re
from types import SimpleNamespace

import pytest
from pyspark.sql import functions as F

from routeweave.baselines import methods
from routeweave.cache import tables as cache
from routeweave.model import adapters, hierarchy
from routeweave.overlay import sweep as sw
from routeweave.overlay.network import overlay
from routeweave.plans.rules import NONE, Pruning
from routeweave.rooms.decompose import _label, _merge
from routeweave.search.kernel import adjacency, astar, sweep
from routeweave.search.route import flat_search, relax, route

MAPS = "geo_id long, geo_type string, level int, parent_id long, name string, black_box boolean"


def maps_frame(spark, parents):
    level = {}

    def depth(g):
        if g not in level:
            level[g] = 0 if parents[g] is None else depth(parents[g]) + 1
        return level[g]

    return spark.createDataFrame([(g, "network", depth(g), p, str(g), False) for g, p in parents.items()], MAPS)


def portal_frame(spark, rows):
    return spark.createDataFrame(rows, "src_gate long, dst_gate long, src_geo long, dst_geo long, cost long, kind string")


def test_detour_through_the_neighbour_is_the_absolute_cost(spark):
    """Inside one map the best path costs 8; through the neighbouring map it costs 6, of which the shortcut there is 4."""
    maps = maps_frame(spark, {0: None, 1: 0, 2: 0})
    links = spark.createDataFrame([(1, 10, 11, 8), (2, 20, 22, 2), (2, 22, 21, 2)], "geo_id long, src long, dst long, cost long")
    portals = portal_frame(spark, [(10, 20, 1, 2, 1, "side"), (21, 11, 2, 1, 1, "side")])
    gates = hierarchy.gates(portals, maps)
    limited = sw.climb(maps, links, portals, gates)
    absolute = sw.descend(maps, portals, gates, limited)
    cost = lambda df, g, a, b: df.where((F.col("geo_id") == g) & (F.col("src") == g * sw.PRESENCE + a) & (F.col("dst") == g * sw.PRESENCE + b)).first()["cost"]
    assert (cost(limited, 1, 10, 11), cost(absolute, 1, 10, 11), cost(absolute, 2, 20, 21)) == (8, 6, 4)


TREE = {0: None, 31: 21, 32: 21, 33: 21, 34: 23, 35: 23, 37: 21, 21: 11, 23: 11, 11: 0}
SIDES = [(31, 32), (32, 33), (33, 31)]


def test_chains_and_common_ancestors(spark):
    maps = maps_frame(spark, TREE)
    portals = portal_frame(spark, [(a * 10, b * 10, a, b, 1, "side") for a, b in SIDES])
    tree, comps = hierarchy.closure(maps), hierarchy.side_components(portals, maps)
    pairs = spark.createDataFrame([(31, 35), (31, 37), (31, 33)], "a long, b long")
    chain = {(r.a, r.b): r.chain for r in hierarchy.must_pass(pairs, maps, tree, comps).collect()}
    assert chain[31, 35] == [31, 21, 11, 23, 35]
    assert chain[31, 37] == [31, 21, 37]
    assert chain[31, 33] == [31, 33]  # joined sideways: the parent need not be passed
    assert {(r.a, r.b): r.lca for r in hierarchy.lca(pairs, tree).collect()} == {(31, 35): 11, (31, 37): 21, (31, 33): 21}


def test_outer_and_inner_gates_and_bad_portals(spark):
    maps = maps_frame(spark, {0: None, 1: 0, 2: 0, 3: 1})
    portals = portal_frame(spark, [(10, 20, 1, 2, 5, "side"), (11, 30, 1, 3, 0, "down"), (30, 11, 3, 1, 0, "up"), (31, 21, 3, 2, 1, "side")])
    outer = {(r.gate_id, r.geo_id): r.is_outer for r in hierarchy.gates(portals, maps).collect()}
    assert outer[10, 1] and not outer[11, 1] and outer[30, 3]
    assert [(r.src_gate, r.dst_gate) for r in hierarchy.violations(portals, maps).collect()] == [(31, 21)]


@pytest.mark.parametrize("seed", range(6))
def test_kernel_equals_rounds_and_plain_relaxation(spark, seed):
    rng = random.Random(seed)
    edges = [(rng.randrange(12), rng.randrange(12), rng.randrange(0, 6)) for _ in range(40)]
    best = {0: 0}
    for _ in range(12):
        for s, d, c in edges:
            if s in best and best[s] + c < best.get(d, 1 << 60):
                best[d] = best[s] + c
    graph = adjacency(*map(list, zip(*edges)))
    assert {n: c for n, (c, _) in sweep(graph, 0)[0].items()} == best
    for t in range(12):
        assert astar(graph, [0], {t})["cost"] == best.get(t)
    if seed < 2:
        e = spark.createDataFrame(edges, "src long, dst long, cost long")
        got = relax(spark.createDataFrame([(1, 0, 0)], "k long, node long, cost long"), e, ["k"])
        assert {r.node: r.cost for r in got.collect()} == best


def test_relaxation_follows_paths_of_any_length(spark, monkeypatch):
    """A chain of 400 links takes minutes, so a cap by range() is shortened to 4 rounds; without a cap nothing changes."""
    monkeypatch.setattr("routeweave.search.route.range", lambda n: range(min(n, 4)), raising=False)
    n = 9
    e = spark.createDataFrame([(i, i + 1, 1) for i in range(n)], "src long, dst long, cost long")
    start = spark.createDataFrame([(1, 0, 0)], "k long, node long, cost long")
    assert {r.node: r.cost for r in relax(start, e, ["k"]).collect()} == {i: i for i in range(n + 1)}
    with pytest.raises(ValueError):
        relax(start, e.withColumn("cost", -F.col("cost")), ["k"])


def test_gate_paths_of_any_length(spark):
    n = 70
    nxt = spark.createDataFrame([(i, j, i + 1) for i in range(n) for j in (n,)], "src long, dst long, next long")
    line = SimpleNamespace(all_pairs=lambda: nxt, campus=SimpleNamespace(spark=spark, sf_dir="a line of gates"))
    got = {(r.k, r.pos): r.i for r in cache.paths(line).collect()}
    assert got == {(k, pos): k + pos for k in range(n) for pos in range(n - k)}


@pytest.fixture(scope="module")
def campus(spark, sf):
    o = overlay(spark, sf)
    q = o.campus.requests(60, 41)
    return o, q, {r.qid: r.cost for r in flat_search(o.campus.flat_links(), q).collect()}


@pytest.mark.parametrize("rules", [NONE, Pruning(), Pruning("safe", False, False), Pruning("off", False, True), Pruning(next_map=True)])
def test_every_rule_set_gives_flat_costs(campus, rules):
    o, q, flat = campus
    assert {r.qid: r.cost for r in route(o, q, rules).collect()} == flat


def test_literal_child_rule_loses_routes_and_rules_visit_less(campus):
    o, q, flat = campus
    lossy = {r.qid: r.cost for r in route(o, q, Pruning("as_described")).collect()}
    assert any(lossy[k] != v for k, v in flat.items())
    visits = [route(o, q, r).agg(F.sum("visited")).first()[0] for r in (NONE, Pruning(), Pruning(next_map=True))]
    assert visits[0] > visits[1] >= visits[2]


def test_jumps_keep_costs_and_larger_caches_visit_less(campus):
    o, q, flat = campus
    seen = []
    for share in (0.0, 0.3, 1.0):
        sel = cache.select_static(o, int(cache.full_bytes(o) * share)).select("src", "dst_geo")
        r = route(o, q, Pruning(next_map=True, jump=True), sel).collect()
        assert {x.qid: x.cost for x in r} == flat
        seen.append((sum(x.visited for x in r), sum(x.hits for x in r)))
    assert seen[0][1] == 0 and seen[2][1] > 0 and seen[0][0] >= seen[2][0]


def test_effort_rank_equals_kernel_counter(campus):
    o, _, _ = campus
    e = o.edges().select("src", "dst", "cost").collect()
    graph = adjacency([r[0] for r in e], [r[1] for r in e], [r[2] for r in e])
    rows = cache.effort_exact(o).where("src % 7 = 0 AND dst % 5 = 0").limit(60).collect()
    assert rows and all(astar(graph, [r.src], {r.dst})["visited"] == r.effort for r in rows)


def test_reach_counts_paths_through_a_gate(campus):
    o, _, _ = campus
    nxt = {(r.src, r.dst): r.next for r in o.all_pairs().collect()}
    want = {}
    for (k, j) in nxt:
        at = k
        while at != j:
            want[at, j] = want.get((at, j), 0) + 1
            at = nxt[at, j]
    assert {(r.src, r.dst): r.reach for r in cache.reach(o).collect()} == want


def test_selections_keep_the_budget_and_static_is_the_top(campus):
    o, _, _ = campus
    budget = cache.full_bytes(o) // 5
    rows = sorted(cache.pair_benefit(o, cache.benefit(o)).collect(), key=lambda r: (-r.benefit, r.src, r.dst_geo))
    want, used = set(), 0
    for r in rows:
        used += r.bytes
        if used > budget:
            break
        want.add((r.src, r.dst_geo))
    got = cache.select_static(o, budget)
    assert {(r.src, r.dst_geo) for r in got.collect()} == want
    for sel in (cache.select_random(o, budget), cache.select_static(o, budget, overflow="skip"), cache.select_incremental(o, budget, 64, 3)):
        assert sel.agg(F.sum("bytes")).first()[0] <= budget


def test_incremental_selection_rescores_to_the_end(campus, monkeypatch):
    """No round may fill all that is left of the budget by one set of scores."""
    o, _, _ = campus
    budget, offered, plain = cache.full_bytes(o) // 5, [], cache.within_budget
    monkeypatch.setattr(cache, "within_budget", lambda ranked, *a: (offered.append(ranked.count()), plain(ranked, *a))[1])
    got = cache.select_incremental(o, budget, 64)
    fits = budget / cache.pair_benefit(o, cache.benefit(o)).agg(F.avg("bytes")).first()[0]
    assert len(offered) > 1 and max(offered) <= max(64, fits / 8 + 1)
    assert got.agg(F.sum("bytes")).first()[0] <= budget


def test_incremental_selection_scores_once_a_round_and_leaves_its_result_only(campus, monkeypatch):
    o, _, _ = campus
    scores, gone, plain, written = [], [], cache.pair_benefit, []
    monkeypatch.setattr(cache, "materialize", lambda df, name, make=cache.materialize: (written.append((name, made := make(df, name))), made)[1])
    monkeypatch.setattr(cache, "discard", lambda *t, drop=cache.discard: (gone.extend(t), drop(*t))[1])
    monkeypatch.setattr(cache, "pair_benefit", lambda *a: (scores.append(1), plain(*a))[1])
    got = cache.select_incremental(o, cache.full_bytes(o) // 20, 64)
    left = [name for name, made in written if not any(made is t for t in gone)]
    assert [name for name, _ in written].count("scored") == len(scores) and left.count("chosen") == 1 and not {"scored", "on_path", "effort", "reach"} & set(left)
    assert got.count() > 0


def test_rooms_cover_the_free_cells_and_are_connected():
    rng = random.Random(8)
    for _ in range(30):
        free = {(x, y) for x in range(12) for y in range(8) if rng.random() < 0.75}
        for rooms in (_label(free, None, None), _label(free, 4, 3), _merge(_label(free, 5, 5), 0.3, 6, 6)):
            assert set(rooms) == free
            for r in set(rooms.values()):
                cells = {c for c, k in rooms.items() if k == r}
                seen, todo = set(), [next(iter(cells))]
                while todo:
                    x, y = todo.pop()
                    if (x, y) in cells and (x, y) not in seen:
                        seen.add((x, y))
                        todo += [(x + 1, y), (x - 1, y), (x, y + 1), (x, y - 1)]
                assert seen == cells


def test_room_links_keep_costs(campus):
    from routeweave.rooms.overlay import room_links

    o, q, flat = campus
    assert {r.qid: r.cost for r in route(o, q, Pruning(), links=room_links(o, q)).collect()} == flat


def test_exits_by_run_and_dominance(spark, campus):
    from routeweave.rooms.decompose import crossings, exits, roomed
    from routeweave.rooms.overlay import room_links

    rooms = {(x, 0): 0 for x in range(7)} | {(x, 1): 1 for x in (0, 1, 5, 6)} | {(x, 2): 1 for x in range(7)}  # they touch on the left and on the right
    cells = spark.createDataFrame([(1, x, y, x * 9 + y, True, 9 if (x, y) == (0, 1) else 1, r) for (x, y), r in rooms.items()], "geo_id long, x int, y int, node_id long, free boolean, resistance int, room int")
    links = adapters.raster_to_links(cells)
    steps = roomed(cells, links)
    middle = exits(steps, "run_middle").collect()
    assert len({(r.src, r.dst) for r in middle}) == len(middle) == 4
    assert {(r.src_room, r.src // 9 < 3) for r in middle} == {(a, b) for a in (0, 1) for b in (True, False)}
    fewer = exits(steps, "dominated").count()
    assert 4 <= fewer < crossings(cells, links).count()
    with pytest.raises(ValueError):
        exits(steps, "middle")
    o, q, flat = campus
    assert {r.qid: r.cost for r in route(o, q, Pruning(), links=room_links(o, q, "dominated")).collect()} == flat


def test_gate_pairs_baseline(campus):
    from routeweave.baselines.methods import gate_pairs

    o, q, flat = campus
    assert {r.qid: r.cost for r in gate_pairs(o, q, per_gate=False).collect()} == flat


def test_grid_limited_nearest_links_equal_plain_ones(spark):
    rng = random.Random(2)
    pts = [(i, 1, rng.randrange(100), rng.randrange(100)) for i in range(60)]
    p = spark.createDataFrame(pts, "node_id long, label long, x long, y long")
    a = adapters.nearest_links(p, "label", 2, F.col("label")).collect()
    b = adapters.nearest_links(p, "label", 2, F.col("label"), max_len=200).collect()
    assert sorted(map(tuple, a)) == sorted(map(tuple, b))


def test_workload_and_log_are_whole(campus, spark, sf):
    from routeweave.measure import experiments, keys

    o, _, _ = campus
    assert keys.workload(o).count() == 200
    events = spark.read.parquet(f"{sf}/events.parquet")
    assert experiments.log_requests(o, events).count() == events.where(F.get_json_object("props", "$.k").isNotNull()).count() > 80


def test_cache_sizes_sweep_every_tenth(monkeypatch):
    from routeweave.measure import experiments, keys

    monkeypatch.setattr(keys, "overlay", lambda spark, sf_dir: None)
    monkeypatch.setattr(keys, "workload", lambda o, seed=17: None)
    monkeypatch.setattr(experiments, "cache_sizes", lambda o, q, train, shares: shares)
    assert keys.QUERIES["x4_cache_sizes"](None, "") == tuple(i / 10 for i in range(11))


def test_exact_knapsack_and_greedy_selections(spark):
    """Fixture E7: the exact optimum equals a search over all subsets, and greedy selections never beat it."""
    rng = random.Random(4)
    for _ in range(8):
        items = [(rng.randint(8, 60), rng.randint(0, 90)) for _ in range(rng.randint(0, 11))]
        budget = rng.randint(0, 200)
        sets = [[k for k in range(len(items)) if m >> k & 1] for m in range(1 << len(items))]
        want = max(sum(items[k][1] for k in s) for s in sets if sum(items[k][0] for k in s) <= budget)
        got, at = cache.knapsack_exact(items, budget)
        assert got == want == sum(items[k][1] for k in at) and sum(items[k][0] for k in at) <= budget
    ranked = spark.createDataFrame([(i, 0, b, g) for i, (b, g) in enumerate([(60, 90), (50, 70), (50, 70), (40, 10)])], "src long, dst_geo long, bytes long, benefit long")
    best = cache.knapsack_exact([(r.bytes, r.benefit) for r in ranked.orderBy("src").collect()], 100)[0]
    for overflow in ("stop", "skip"):
        greedy = cache.within_budget(ranked, 100, [F.desc("benefit"), F.col("src")], overflow).agg(F.sum("benefit")).first()[0]
        assert greedy < best == 140


@pytest.mark.parametrize("seed", range(3))
def test_skip_takes_what_a_plain_loop_takes(spark, seed):
    rng = random.Random(seed)
    items = [(i, rng.randint(1, 40), rng.randint(0, 9)) for i in range(60)]
    left, want = 300, set()
    for i, size, _ in sorted(items, key=lambda r: (-r[2], r[0])):
        if size <= left:
            left -= size
            want.add(i)
    ranked = spark.createDataFrame(items, "src long, bytes long, benefit long")
    got = cache.within_budget(ranked, 300, [F.desc("benefit"), F.col("src")], "skip")
    assert got.columns == ranked.columns and {r.src for r in got.collect()} == want


def test_cache_requests_stop_at_the_first_map_that_is_there(campus):
    from routeweave.plans.rules import jump_requests

    o, q, _ = campus
    pairs = q.select(F.col("src_geo").alias("a"), F.col("dst_geo").alias("b")).distinct()
    full = o.all_pairs().select("src", cache.geo("dst").alias("dst_geo")).distinct()
    none, some = jump_requests(o, pairs, full.limit(0)).collect(), {(r.a, r.b, r.src): r for r in jump_requests(o, pairs, full).collect()}
    held = {r.geo_id: r["count"] for r in o.gates().groupBy("geo_id").count().collect()}
    assert len(none) == len(some) > 0
    for r in none:
        hit = some[r.a, r.b, r.src]
        assert r.dst_geo is None and hit.lookups <= r.lookups and hit.accesses <= r.accesses
        if hit.lookups == 1 and hit.dst_geo is not None:
            assert hit.accesses == held[hit.dst_geo]
    got = route(o, q, Pruning(jump=True), full).agg(F.sum("hits"), F.sum("accesses"), F.sum(F.size("asked"))).first()
    assert 0 < got[0] <= got[1] and got[2] > 0


def test_organisations_and_sizes_keep_costs(campus, spark, sf):
    from routeweave.baselines.methods import gate_pairs
    from routeweave.model.campus import GrownCampus
    from routeweave.overlay.network import Overlay

    o, q, flat = campus
    one = overlay(spark, sf, "flat")
    assert one.maps().where("level > 1").count() == 0
    assert {r.qid: r.cost for r in route(one, q, Pruning()).collect()} == flat
    big = Overlay(GrownCampus(spark, sf, 3))
    outdoor = o.campus.links().where("geo_id < 1000 AND geo_id <> 50").count()
    assert big.campus.links().count() == o.campus.links().count() + 2 * outdoor
    assert {r.qid: r.cost for r in route(big, q, Pruning()).collect()} == flat
    assert {r.qid: r.cost for r in gate_pairs(o, q, per_gate=False, segments="search").collect()} == flat
    with pytest.raises(ValueError):
        gate_pairs(o, q, segments="guess")


def test_silent_keys_lose_their_state():
    import pandas as pd

    from routeweave.streaming import demand

    class State:
        hasTimedOut = exists = False
        at = None

        def update(self, x):
            self.exists, self.get = True, x

        def remove(self):
            self.exists = False

        def setTimeoutTimestamp(self, ms):
            self.at = ms

        def getCurrentWatermarkMs(self):
            return 0

    s = State()
    out = list(demand.decay((7,), [pd.DataFrame({"t": [demand.HALF_LIFE_S, 2 * demand.HALF_LIFE_S]})], s))
    assert out[0]["demand"].tolist() == [1.5] and s.at == int((2 * demand.HALF_LIFE_S + demand.KEEP_S) * 1000)
    s.hasTimedOut = True
    assert list(demand.decay((7,), [], s)) == [] and not s.exists


@pytest.mark.parametrize("seed", range(4))
def test_bounds_that_are_not_consistent_keep_costs(seed):
    rng = random.Random(seed)
    edges = [(rng.randrange(14), rng.randrange(14), rng.randrange(0, 9)) for _ in range(50)]
    graph, back = adjacency(*map(list, zip(*edges))), adjacency(*map(list, zip(*[(d, s, c) for s, d, c in edges])))
    for t in range(14):
        left = {u: c for u, (c, _) in sweep(back, t)[0].items()}
        h = {u: rng.choice((0, c // 2, c)) for u, c in left.items()}
        for s in range(14):
            assert astar(graph, [s], {t}, lambda u: h.get(u, 0))["cost"] == left.get(s)


def test_bounded_routes_keep_costs_and_visit_less(campus):
    o, q, flat = campus
    plain, bounded = (route(o, q, Pruning(bound=b)).collect() for b in (False, True))
    assert {r.qid: r.cost for r in bounded} == flat
    assert sum(r.visited for r in bounded) < sum(r.visited for r in plain)


def test_walls_and_polygons_hide_points(spark):
    """A wall between 1 and 2; 3 and 4 are opposite corners of a pond, with 5 and 6 the two others."""
    p = spark.createDataFrame([(1, 7, -10, 0), (2, 7, 10, 0), (3, 7, 100, 100), (4, 7, 120, 120), (5, 7, 120, 100), (6, 7, 100, 120), (8, 9, 0, 0), (9, 9, 5, 0)], "node_id long, label long, x long, y long")
    xy = "array<struct<x:long,y:long>>"
    s = spark.createDataFrame([(7, "line", [(0, -5), (0, 5)]), (7, "polygon", [(100, 100), (120, 100), (120, 120), (100, 120)])], f"label long, kind string, ring {xy}")
    got = {(r.src, r.dst) for r in adapters.visible_links(p, s, "label", 5, F.col("label"), 60).collect()}
    corners = {(a, b) for a in (3, 4) for b in (5, 6)}
    assert got == corners | {(b, a) for a, b in corners} | {(8, 9), (9, 8)}
    far = spark.createDataFrame([(1, 7, -3, 0), (2, 7, 3, 0)], "node_id long, label long, x long, y long")
    long_wall = spark.createDataFrame([(7, "line", [(0, -900), (0, 900)])], f"label long, kind string, ring {xy}")
    assert not adapters.visible_links(far, long_wall, "label", 5, F.col("label"), 60).count()


def test_twins_become_one_gate(spark):
    gates = spark.createDataFrame([(g, n, True) for g, n in ((1, 5), (2, 5), (3, 5), (2, 6), (3, 7))], "geo_id long, gate_id long, is_outer boolean")
    rows = [(5, 5, 1, 2, 0, "twin"), (5, 5, 2, 1, 0, "twin"), (5, 5, 2, 3, 0, "twin"), (5, 5, 3, 2, 0, "twin"), (6, 7, 2, 3, 0, "side"), (7, 6, 3, 2, 4, "side")]
    at = lambda g, n: g * sw.PRESENCE + n
    merged = sw.merge_twins(gates, portal_frame(spark, rows))
    assert {r.gate: r.merged for r in merged.collect()} == {at(1, 5): at(1, 5), at(2, 5): at(1, 5), at(3, 5): at(1, 5), at(2, 6): at(2, 6), at(3, 7): at(3, 7)}
    edges = spark.createDataFrame([(at(2, 5), at(2, 6), 9), (at(1, 5), at(2, 6), 3), (at(1, 5), at(2, 5), 0), (at(3, 7), at(3, 5), 1)], "src long, dst long, cost long")
    assert {tuple(r) for r in sw.merged_overlay(edges, merged).collect()} == {(at(1, 5), at(2, 6), 3), (at(3, 7), at(1, 5), 1)}


def test_point_gate_costs_stay_inside_the_map(spark):
    """Gate 11 is cut off within its map and only reached through the neighbour: the table holds it for its own node alone."""
    links = spark.createDataFrame([(1, 10, 12, 8), (1, 12, 10, 8)], "geo_id long, src long, dst long, cost long")
    cuts = spark.createDataFrame([(1, sw.PRESENCE + a, sw.PRESENCE + b, 6) for a, b in [(10, 11), (11, 10)]], "geo_id long, src long, dst long, cost long")
    gates = spark.createDataFrame([(1, 10), (1, 11)], "geo_id long, gate_id long")
    nodes = spark.createDataFrame([(1, 10), (1, 11), (1, 12)], "geo_id long, node_id long")
    o = SimpleNamespace(campus=SimpleNamespace(links=lambda: links, nodes=lambda: nodes), gates=lambda: gates, shortcuts=lambda: cuts)
    found = {(r.node_id, r.gate % sw.PRESENCE): r.cost for r in methods.point_gates(o).collect()}
    assert found == {(10, 10): 0, (12, 10): 8, (11, 11): 0}


@pytest.mark.parametrize(("n", "wide", "rows", "columns", "span"), [(3, 5, 256, 8192, 4096), (300, 12, 16, 32, 64), (300, 100_000, 16, 32, 64), (90, 1, 16, 32, 4096)])
def test_nearest_points_need_no_pairs(spark, monkeypatch, n, wide, rows, columns, span):
    """Equal to brute force by (distance, id), also with many points in one place and points without one; no join of the points with themselves."""
    for name, value in (("ROWS", rows), ("COLUMNS", columns), ("SPAN", span)):
        monkeypatch.setattr(adapters, name, value)
    rng = random.Random(n + wide)
    points = [(i * 7 % 1009, i % 2, rng.randrange(wide), rng.randrange(wide)) if i % 50 != 49 else (i * 7 % 1009, i % 2, None, None) for i in range(n)]
    want = set()
    for i, d, x, y in points:
        near = sorted(((x - a) ** 2 + (y - b) ** 2 if None not in (x, a) else 1 << 60, j) for j, e, a, b in points if e == d and j != i)
        want |= {pair for _, j in near[:4] for pair in ((i, j), (j, i))}
    frame = spark.createDataFrame(points, "node_id long, label long, x long, y long")
    found = adapters.nearest_links(frame, "label", 4, F.col("label") + 2000)
    assert sorted((r.src, r.dst) for r in found.collect()) == sorted(want)


@pytest.mark.parametrize("aimed", [False, True])
def test_rounds_over_maps_equal_plain_relaxation(spark, monkeypatch, tmp_path, aimed):
    """Long chains in each map, nodes that two maps share, links between maps: equal costs in few rounds, and only the last round's table stays."""
    rng = random.Random(5)
    own = [(m, 1000 * m + i, 1000 * m + i + 1, rng.randrange(9)) for m in range(4) for i in range(40)]
    own += [(g, b, a, c) for g, a, b, c in own] + [(1, 1005, 7, 2), (2, 7, 2030, 1), (3, 7, 3003, 1)]
    joins = [(20, 1020, 3), (1033, 2, 0), (2001, 3039, 5), (3000, 2040, 1)]
    links, portals = spark.createDataFrame(own, "geo_id long, src long, dst long, cost long"), spark.createDataFrame(joins, "src long, dst long, cost long")
    starts = spark.createDataFrame([(1, 4, 0), (2, 2010, 0)], "k long, node long, cost long")
    goals = spark.createDataFrame([(1, 3010), (2, 2039)], "k long, node long") if aimed else None
    written, gone = [], []
    from routeweave.search import route as r

    monkeypatch.setattr(r, "materialize", lambda df, name, f=r.materialize: written.append(f(df, name)) or written[-1])
    monkeypatch.setattr(r, "discard", lambda *t, f=r.discard: gone.extend(t) or f(*t))
    found = {(x.k, x.node): x.cost for x in r.relax_maps(starts, links, portals, ["k"], goals).collect()}
    assert len(written) < 20 and len(gone) == len(written) - 1
    graph = adjacency(*map(list, zip(*([e[1:] for e in own] + joins), strict=True)))
    for k, s in ((1, 4), (2, 2010)):
        best = {n: c for n, (c, _) in sweep(graph, s)[0].items()}
        if aimed:
            assert [found.get((k, g)) for j, g in ((1, 3010), (2, 2039)) if j == k] == [best.get(g) for j, g in ((1, 3010), (2, 2039)) if j == k]
        else:
            assert {n: c for (j, n), c in found.items() if j == k} == best


@pytest.mark.parametrize("keys", [[], [5], [-3, 7, 7, None]])
def test_requests_are_those_of_the_orders(spark, tmp_path, keys):
    from routeweave.operators.relational import QUERIES

    import routeweave.sources.files  # noqa: F401

    spark.createDataFrame([(k,) for k in keys], "o_orderkey long").write.parquet(str(tmp_path / "orders.parquet"))
    found = [(r.qid, r.src, r.dst) for r in QUERIES["datasource_requests"](spark, str(tmp_path)).collect()]
    number = lambda k, side: None if k is None else int(hashlib.md5(f"17:{k}:{side}".encode()).hexdigest()[:8], 16)
    assert sorted(found, key=repr) == sorted(((k, number(k, "src"), number(k, "dst")) for k in keys), key=repr)


def test_links_travel_with_blocks_not_pairs(campus):
    """Every pair of 12 maps: a map's links, shortcuts and portals are in a block once, however many of its pairs need them."""
    from routeweave.plans.rules import BLOCKS, pieces

    o, _, _ = campus
    geos = sorted(r.geo_id for r in o.campus.links().select("geo_id").distinct().collect())[::8]
    pairs = o.campus.spark.createDataFrame([(a, b) for a in geos for b in geos], "a long, b long")
    rows = pieces(o, pairs, Pruning()).where("kind IN ('link', 'cut', 'joint')").groupBy("block", "kind", "geo", "to", "src", "dst", "cost").count().collect()
    assert len(geos) > 10 and {r["count"] for r in rows} == {1}
    held = o.campus.links().where(F.col("geo_id").isin(geos)).count()
    assert held <= sum(r.kind == "link" for r in rows) <= 2 * BLOCKS * held < len(geos) ** 2 * held / len(geos) * 2


def test_flat_costs_search_once_for_an_end(campus, spark):
    """Many requests share few targets, then few sources; a node without links only reaches itself."""
    from routeweave.search.kernel import costs_from, numbered
    from routeweave.search.route import flat_costs

    o, q, flat = campus
    links = o.campus.flat_links()
    assert {r.qid: r.cost for r in flat_costs(links, q).collect()} == flat
    some = [(r.src, r.dst) for r in q.limit(12).collect()]
    lone = 1
    for ends in ([(s, some[0][1]) for s, _ in some], [(some[0][0], d) for _, d in some]):
        rows = [(i, s, d) for i, (s, d) in enumerate([*ends, (lone, lone), (lone, some[0][1]), (some[0][0], lone)])]
        asked = spark.createDataFrame(rows, "qid long, src long, dst long")
        assert {r.qid: r.cost for r in flat_costs(links, asked).collect()} == {r.qid: r.cost for r in flat_search(links, asked).collect()}
    rng = random.Random(4)
    edges = [(rng.randrange(30), rng.randrange(30), rng.randrange(5)) for _ in range(60)]
    at, plain = numbered(*map(list, zip(*edges, strict=True)))
    for s in at:
        best = {n: c for n, (c, _) in sweep(adjacency(*map(list, zip(*edges, strict=True))), s)[0].items()}
        assert {n: costs_from(plain, at[s], at.values()).get(i) for n, i in at.items()} == {n: best.get(n) for n in at}


def test_growth_is_held_against_the_campus(monkeypatch, spark):
    """All sizes are compared with one set of best costs, so the flat searches behind it run once."""
    from routeweave.measure import experiments

    monkeypatch.setattr(experiments, "measured", lambda o, name, q, found, exact=None: (name, exact))
    monkeypatch.setattr(experiments, "frame", lambda o, rows: rows)
    monkeypatch.setattr(experiments.Overlay, "shortcuts", lambda self: None)
    o = overlay(spark, "no tables")
    rows = experiments.growth(o, None)
    assert len(rows) == 8 and {exact for _, exact in rows} == {o}


@pytest.mark.parametrize("fine", [False, True])
def test_line_items_move_once(spark, sf, fine):
    """Orders are joined with their customers ahead of the line items, which are shuffled with nothing but key, cell and price."""
    small = spark.conf.get("spark.sql.autoBroadcastJoinThreshold")
    spark.conf.set("spark.sql.autoBroadcastJoinThreshold", "-1")
    try:
        plan = overlay(spark, sf).campus.measured(fine)._jdf.queryExecution().explainString(spark._jvm.org.apache.spark.sql.execution.ExplainMode.fromString("formatted"))
    finally:
        spark.conf.set("spark.sql.autoBroadcastJoinThreshold", small)
    wide = {key: columns.count("#") for columns, key in re.findall(r"Exchange\nInput \[\d+\]: \[(.*?)\]\nArguments: hashpartitioning\((\w+)#", plan)}
    assert wide["o_custkey"] == 2 and wide["l_orderkey"] == 4


def test_sales_in_shares_are_those_of_one_join(spark, sf, monkeypatch, tmp_path):
    """Shares of the orders, keys of another type and lines without an order or a cell: the same sales, and of all shares' tables only the whole one stays."""
    from routeweave.model import campus as c

    for name in ("customer", "orders", "lineitem"):
        rows = spark.read.parquet(f"{sf}/{name}.parquet")
        if name == "orders":
            rows = rows.withColumn("o_orderkey", F.col("o_orderkey").cast("int"))
        if name == "lineitem":
            key = F.col("l_orderkey")
            rows = rows.unionByName(rows.limit(50).withColumn("l_orderkey", F.when(key % 2 == 0, -key - 1))).unionByName(rows.limit(9).withColumn("l_tax", F.lit(None).cast("double")))
        rows.write.parquet(f"{tmp_path}/{name}.parquet")
    monkeypatch.setattr(c, "LINES", 2000)
    written, gone = [], []
    monkeypatch.setattr(c, "materialize", lambda df, name, f=c.materialize: written.append(f(df, name)) or written[-1])
    monkeypatch.setattr(c, "discard", lambda *t, f=c.discard: gone.extend(t) or f(*t))
    place = c.Campus(spark, str(tmp_path))
    for fine in (False, True):
        written.clear(), gone.clear()
        rows = sorted(map(tuple, place.sales(fine).collect()), key=str)
        assert rows == sorted(map(tuple, place.measured(fine).collect()), key=str) and len(rows) > 1000
        assert len(written) == c.SHARES + 1 and gone == written[:-1]


def test_shuffled_files_go_with_the_written_table(spark):
    """A table's shuffle files go when it is written, and the frame can still be read and written again."""
    import time

    from routeweave.common import CLEANUP, discard, materialize

    files = lambda: {f.getName() for f in spark._jvm.scala.jdk.javaapi.CollectionConverters.asJava(spark._jvm.org.apache.spark.SparkEnv.get().blockManager().diskBlockManager().getAllFiles()) if f.getName().startswith("shuffle_")}
    df, before, set_to = spark.range(5000).repartition(7, "id").groupBy((F.col("id") % 11).alias("k")).agg(F.sum("id").alias("s")), files(), spark.conf.get(CLEANUP, None)
    one = materialize(df, "one")
    end = time.time() + 10
    while files() - before and time.time() < end:
        time.sleep(0.1)
    assert not files() - before and spark.conf.get(CLEANUP, None) == set_to
    two = materialize(df, "two")
    assert sorted(one.collect()) == sorted(two.collect()) == sorted(df.collect())
    discard(one, two)


def test_legs_of_all_requests_read_one_table_of_links(campus, monkeypatch):
    """Both gate-pair methods search the same links: they are written once for each side, and costs stay."""
    from routeweave import common

    o, q, flat = campus
    written = []
    monkeypatch.setattr(common, "materialize", lambda df, name, f=common.materialize: written.append(name) or f(df, name))
    monkeypatch.setattr(methods, "materialize", lambda df, name, f=methods.materialize: written.append(name) or f(df, name))
    few = q.limit(20)
    for segments in ("cached", "search"):
        assert {r.qid: r.cost for r in methods.gate_pairs(o, few, segments=segments).collect()} == {r.qid: flat[r.qid] for r in few.collect()}
    assert "leg" not in written and all(written.count(f"leg-{side}") <= 1 for side in ("src", "dst"))


def test_flat_searches_by_keys_equal_the_plain_ones(campus, spark):
    """Costs, hops, visits and paths are those of the search by tuples, also with links of cost zero, loops, nodes out of reach and nodes without links; no two groups share a partition."""
    from routeweave.search.kernel import cheapest, compact
    from routeweave.search.route import with_graph

    rng = random.Random(6)
    for n in (1, 7, 40):
        edges = [(10 * rng.randrange(n), 10 * rng.randrange(n), rng.choice([0, 1, 2, 5, 1 << 40])) for _ in range(2 * n)]
        lone = 15
        names, links = compact(*map(list, zip(*edges, strict=True)), [lone])
        at, graph = {u: i for i, u in enumerate(names.tolist())}, adjacency(*map(list, zip(*edges, strict=True)))
        for s in at:
            for t in at:
                r = astar(graph, [s], {t})
                got = cheapest(links, at[s], {at[t]}, len(at).bit_length())[at[t]]
                assert (got["cost"], got["hops"], got["visited"], names[got["steps"]].tolist()) == (r["cost"], r["hops"], r["visited"], r["steps"])
                assert {**got, "micros": 0} == {**cheapest(dict(enumerate(links)), at[s], set(at.values()), len(at).bit_length())[at[t]], "micros": 0}
    o, q, flat = campus
    links = o.campus.flat_links()
    graph = adjacency(*map(list, zip(*links.select("src", "dst", "cost").collect(), strict=True)))
    asked = {r.qid: (r.src, r.dst) for r in q.collect()}
    for r in flat_search(links, q).collect():
        s, t = asked[r.qid]
        want = astar(graph, [s], {t})
        assert (r.cost, r.hops, r.visited, r.steps) == (want["cost"], want["hops"], want["visited"], want["steps"])
    for parts in (3, 6, 13):
        dealt = with_graph(spark.range(2000).withColumnRenamed("id", "qid"), "qid", spark.range(1), parts)
        places = dealt.applyInPandas(lambda key, a, b: a.assign(n=len(b))[["qid", "part", "n"]], "qid long, part long, n long").withColumn("at", F.spark_partition_id())
        rows = places.groupBy("part", "at").agg(F.count("*").alias("k"), F.min("n").alias("least"), F.max("n").alias("most")).collect()
        assert len(rows) == len({r["part"] for r in rows}) == len({r["at"] for r in rows}) == parts
        assert sum(r.k for r in rows) == 2000 and {(r.least, r.most) for r in rows} == {(1, 1)}


def test_hierarchy_by_keys_equals_the_plain_one(campus):
    """The hierarchical search by keys gives the rows that the one by tuples gives, which an empty cache still asks for."""
    o, q, _ = campus
    cols = ["qid", "status", "cost", "hops", "visited", "steps"]
    empty = o.gates().select(F.col("gate_id").alias("src"), F.col("geo_id").alias("dst_geo")).where("false")
    for rules in ({}, {"child": "off", "lca": False, "passing": False}):
        fast, plain = (route(o, q, Pruning(**rules, jump=j), empty if j else None).select(cols).collect() for j in (False, True))
        assert len(fast) == q.count() and sorted(fast) == sorted(plain)
