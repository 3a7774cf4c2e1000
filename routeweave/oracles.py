"""SQL of the campus and of the engine's results, for DuckDB on the star tables. Written apart from the engine: one flat graph and recursion."""

from __future__ import annotations

from routeweave.model.campus import POND, SIGHT

_SEG = "list_position(['AUTOMOBILE', 'BUILDING', 'FURNITURE', 'HOUSEHOLD', 'MACHINERY'], c_mktsegment)"

# name -> (names it needs, definition)
PARTS: dict[str, tuple[tuple[str, ...], str]] = {
    "floors": ((), f"SELECT nation, seg, 5 * nation + seg AS f, row_number() OVER (PARTITION BY nation ORDER BY seg) AS pos FROM (SELECT DISTINCT c_nationkey::BIGINT AS nation, ({_SEG} - 1)::BIGINT AS seg FROM customer WHERE {_SEG} > 0)"),
    "maps": (("floors",), """SELECT 0::BIGINT AS geo_id, 'root' AS geo_type, 0 AS level, NULL::BIGINT AS parent_id, 'root' AS name
        UNION ALL SELECT r_regionkey + 1, 'network', 1, 0, r_name FROM region UNION ALL SELECT 50, 'network', 1, 0, 'park'
        UNION ALL SELECT n_nationkey + 100, 'network', 2, n_regionkey + 1, n_name FROM nation
        UNION ALL SELECT DISTINCT label + 2000, 'vector', 2, 50, 'patch' || label FROM embeddings WHERE label IS NOT NULL
        UNION ALL SELECT f + 1000, 'raster', 3, nation + 100, 'floor' || f FROM floors"""),
    "closure": (("maps",), "SELECT geo_id, geo_id AS ancestor_id, 0 AS distance FROM maps UNION ALL SELECT c.geo_id, m.parent_id, distance + 1 FROM closure c JOIN maps m ON m.geo_id = c.ancestor_id WHERE m.parent_id IS NOT NULL"),
    "cells": (("floors",), f"""SELECT (1000 + f)::BIGINT AS geo_id, x, y, n, row_number() OVER (PARTITION BY f ORDER BY v DESC, x, y) > 24 AS free, (1 + n % 4)::INT AS resistance, 100000000 + 1000 * f + 9 * x + y AS node_id FROM (
        SELECT f, x, y, coalesce(n, 0) AS n, coalesce(v, 0) AS v FROM floors, range(11) a(x), range(9) b(y) LEFT JOIN (
          SELECT 5 * c_nationkey + {_SEG} - 1 AS f2, round(100 * l_discount)::INT AS x2, round(100 * l_tax)::INT AS y2, count(*) AS n, sum(round(100 * l_extendedprice)::BIGINT)::BIGINT AS v
          FROM lineitem JOIN orders ON l_orderkey = o_orderkey JOIN customer ON o_custkey = c_custkey GROUP BY ALL) ON f = f2 AND x = x2 AND y = y2)"""),
    "fine": (("floors",), f"""SELECT (1000 + f)::BIGINT AS geo_id, x, y, n, row_number() OVER (PARTITION BY f ORDER BY v DESC, x, y) > 137 AS free, (1 + n % 4)::INT AS resistance FROM (
        SELECT f, x, y, coalesce(n, 0) AS n, coalesce(v, 0) AS v FROM floors, range(1, 51) a(x), range(11) b(y) LEFT JOIN (
          SELECT 5 * c_nationkey + {_SEG} - 1 AS f2, l_quantity::INT AS x2, round(100 * l_discount)::INT AS y2, count(*) AS n, sum(round(100 * l_extendedprice)::BIGINT)::BIGINT AS v
          FROM lineitem JOIN orders ON l_orderkey = o_orderkey JOIN customer ON o_custkey = c_custkey GROUP BY ALL) ON f = f2 AND x = x2 AND y = y2)"""),
    "town": ((), """SELECT (300000000 + n_nationkey)::BIGINT AS node_id, n_nationkey::BIGINT AS nation, (191 * n_nationkey % 1000)::BIGINT AS x, (83 * n_nationkey % 1000)::BIGINT AS y, n_name AS name, 0 AS rank FROM nation
        UNION ALL SELECT 200000000 + s_suppkey, s_nationkey, 37 * s_suppkey % 1000, ((round(100 * s_acctbal)::BIGINT % 1000) + 1000) % 1000, s_name, row_number() OVER (PARTITION BY s_nationkey ORDER BY s_suppkey) FROM supplier"""),
    "exits": (("town",), "SELECT t.*, n_regionkey::BIGINT AS region FROM town t JOIN nation ON nation = n_nationkey WHERE rank <= 2"),
    "points": ((), "SELECT vec_id + 500000000 AS node_id, label::BIGINT AS label, round(10000 * embedding[1]::DOUBLE)::BIGINT AS x, round(10000 * embedding[2]::DOUBLE)::BIGINT AS y, vec_id::VARCHAR AS name FROM embeddings WHERE label IS NOT NULL"),
    "nodes": (("cells", "town", "exits", "points"), """SELECT node_id, geo_id, 'cell' AS kind, x::BIGINT AS x, y::BIGINT AS y, NULL::VARCHAR AS name FROM cells WHERE free
        UNION ALL SELECT node_id, nation + 100, 'town', x, y, name FROM town UNION ALL SELECT node_id, region + 1, 'exit', x, y, name FROM exits
        UNION ALL SELECT node_id, label + 2000, 'point', x, y, name FROM points UNION ALL SELECT DISTINCT label + 510000000, 50, 'park', label, 0, 'park' || label FROM points"""),
    "raster_links": (("cells",), "SELECT a.geo_id, a.node_id AS src, b.node_id AS dst, ((CASE WHEN a.x <> b.x AND a.y <> b.y THEN 14 ELSE 10 END) * b.resistance)::BIGINT AS cost FROM cells a JOIN cells b ON a.geo_id = b.geo_id AND abs(a.x - b.x) <= 1 AND abs(a.y - b.y) <= 1 AND a.node_id <> b.node_id WHERE a.free AND b.free"),
    "ring": (("town",), """SELECT nation, a, b FROM (SELECT nation, node_id AS a, coalesce(lead(node_id) OVER (PARTITION BY nation ORDER BY rank), first(node_id) OVER (PARTITION BY nation ORDER BY rank)) AS b FROM town) WHERE a <> b"""),
    "nation_links": (("ring", "town"), "SELECT DISTINCT s.nation + 100 AS geo_id, s.node_id AS src, d.node_id AS dst, (1 + ceil(sqrt(((s.x - d.x) * (s.x - d.x) + (s.y - d.y) * (s.y - d.y))::DOUBLE)))::BIGINT AS cost FROM (SELECT a, b FROM ring UNION SELECT b, a FROM ring) JOIN town s ON s.node_id = a JOIN town d ON d.node_id = b"),
    "region_links": (("exits",), "SELECT s.region + 1 AS geo_id, s.node_id AS src, d.node_id AS dst, (1 + ceil(sqrt(((s.x - d.x) * (s.x - d.x) + (s.y - d.y) * (s.y - d.y))::DOUBLE)))::BIGINT AS cost FROM exits s JOIN exits d ON s.region = d.region AND abs(s.nation - d.nation) = 5"),
    "vector_links": (("points",), """SELECT DISTINCT s.label + 2000 AS geo_id, s.node_id AS src, d.node_id AS dst, (1 + ceil(sqrt(((s.x - d.x) * (s.x - d.x) + (s.y - d.y) * (s.y - d.y))::DOUBLE)))::BIGINT AS cost FROM (
          SELECT a, b FROM near UNION SELECT b, a FROM near) JOIN points s ON s.node_id = a JOIN points d ON d.node_id = b"""),
    "near": (("points",), "SELECT a, b FROM (SELECT p.node_id AS a, q.node_id AS b, row_number() OVER (PARTITION BY p.node_id ORDER BY (p.x - q.x) * (p.x - q.x) + (p.y - q.y) * (p.y - q.y), q.node_id) AS r FROM points p JOIN points q ON p.label = q.label AND p.node_id <> q.node_id) WHERE r <= 4"),
    "park_links": (("points",), "SELECT DISTINCT 50::BIGINT AS geo_id, src, dst, 100::BIGINT AS cost FROM (SELECT a AS src, b AS dst FROM park UNION SELECT b, a FROM park) WHERE src <> dst"),
    "park": (("points",), "SELECT n AS a, coalesce(lead(n) OVER (ORDER BY n), first(n) OVER (ORDER BY n)) AS b FROM (SELECT DISTINCT label + 510000000 AS n FROM points)"),
    "links": (("raster_links", "nation_links", "region_links", "vector_links", "park_links"), "SELECT * FROM raster_links UNION ALL SELECT * FROM nation_links UNION ALL SELECT * FROM region_links UNION ALL SELECT * FROM vector_links UNION ALL SELECT * FROM park_links"),
    "stair": (("floors", "cells"), "SELECT f, nation, pos, min(node_id) AS low, max(node_id) AS high FROM floors JOIN cells ON geo_id = f + 1000 WHERE free GROUP BY ALL"),
    "portals": (("stair", "exits", "points"), """
        SELECT a AS src_gate, b AS dst_gate, (1000 + fa)::BIGINT AS src_geo, (1000 + fb)::BIGINT AS dst_geo, c::BIGINT AS cost, 'side' AS kind FROM (
          SELECT s.low AS a, t.low AS b, s.f AS fa, t.f AS fb, 150 AS c FROM stair s JOIN stair t ON s.nation = t.nation AND t.pos = s.pos + 1 UNION ALL SELECT s.high, t.high, s.f, t.f, 150 FROM stair s JOIN stair t ON s.nation = t.nation AND t.pos = s.pos + 1
          UNION ALL SELECT t.low, s.low, t.f, s.f, 100 FROM stair s JOIN stair t ON s.nation = t.nation AND t.pos = s.pos + 1 UNION ALL SELECT t.high, s.high, t.f, s.f, 100 FROM stair s JOIN stair t ON s.nation = t.nation AND t.pos = s.pos + 1)
        UNION ALL SELECT d, 300000000 + nation, f + 1000, nation + 100, 20, 'up' FROM (SELECT f, nation, low AS d FROM stair WHERE pos = 1 UNION ALL SELECT f, nation, high FROM stair WHERE pos IN (1, 3))
        UNION ALL SELECT 300000000 + nation, d, nation + 100, f + 1000, 20, 'down' FROM (SELECT f, nation, low AS d FROM stair WHERE pos = 1 UNION ALL SELECT f, nation, high FROM stair WHERE pos IN (1, 3))
        UNION ALL SELECT node_id, node_id, nation + 100, region + 1, 0, 'twin' FROM exits UNION ALL SELECT node_id, node_id, region + 1, nation + 100, 0, 'twin' FROM exits
        UNION ALL SELECT p.node_id, q.node_id, p.region + 1, q.region + 1, 300, 'side' FROM exits p JOIN exits q ON q.nation = (p.nation + 1) % 5 WHERE p.rank = 0 AND q.rank = 0 AND p.nation < 5
        UNION ALL SELECT q.node_id, p.node_id, q.region + 1, p.region + 1, 350, 'side' FROM exits p JOIN exits q ON q.nation = (p.nation + 1) % 5 WHERE p.rank = 0 AND q.rank = 0 AND p.nation < 5
        UNION ALL SELECT min(node_id), label + 510000000, label + 2000, 50, 10, 'up' FROM points GROUP BY label UNION ALL SELECT label + 510000000, min(node_id), 50, label + 2000, 10, 'down' FROM points GROUP BY label
        UNION ALL SELECT 510000000, node_id, 50, region + 1, 500, 'side' FROM exits WHERE rank = 0 AND nation = 0 UNION ALL SELECT node_id, 510000000, region + 1, 50, 500, 'side' FROM exits WHERE rank = 0 AND nation = 0"""),
    "gates": (("portals", "maps"), "SELECT gate_id, geo_id, bool_or(parent IS DISTINCT FROM geo_id) AS is_outer FROM (SELECT src_gate AS gate_id, src_geo AS geo_id, parent_id AS parent FROM portals JOIN maps ON maps.geo_id = dst_geo UNION ALL SELECT dst_gate, dst_geo, parent_id FROM portals JOIN maps ON maps.geo_id = src_geo) GROUP BY 1, 2"),
    "flat": (("links", "portals"), "SELECT src, dst, min(cost) AS cost FROM (SELECT src, dst, cost FROM links UNION ALL SELECT src_gate, dst_gate, cost FROM portals WHERE src_gate <> dst_gate) GROUP BY 1, 2"),
    "geos": (("nodes",), "SELECT geo_id, count(*) AS k, row_number() OVER (ORDER BY geo_id) - 1 AS i, count(*) OVER () AS m FROM nodes GROUP BY geo_id"),
    "placed": (("nodes",), "SELECT node_id, geo_id, row_number() OVER (PARTITION BY geo_id ORDER BY node_id) - 1 AS j FROM nodes"),
}


def rnd(key: str, n: str) -> str:
    return f"(('0x' || substr(md5({key}), 1, 8))::BIGINT % ({n}))"


def requests(n: int, seed: int = 17) -> None:
    PARTS["requests"] = (
        ("geos", "placed"),
        f"""SELECT qid, s.node_id AS src, d.node_id AS dst, s.geo_id AS src_geo, d.geo_id AS dst_geo FROM (
          SELECT qid, si, di, a.geo_id AS sg, b.geo_id AS dg, {rnd(f"'{seed}:' || qid || ':sn'", "a.k")} AS sj, {rnd(f"'{seed}:' || qid || ':dn'", "b.k")} AS dj FROM (
            SELECT qid, si, (si + 1 + {rnd(f"'{seed}:' || qid || ':dg'", "m - 1")}) % m AS di FROM (SELECT q.range AS qid, {rnd(f"'{seed}:' || q.range || ':sg'", "m")} AS si, m FROM range({n}) q, (SELECT max(m) AS m FROM geos))
          ) JOIN geos a ON a.i = si JOIN geos b ON b.i = di
        ) JOIN placed s ON s.geo_id = sg AND s.j = sj JOIN placed d ON d.geo_id = dg AND d.j = dj""",
    )


def best_from(sources: str, name: str = "best", edges: str = "flat", also: str = "true") -> str:
    """Definition of name(s, node, cost) from a query of sources (column s) over edges l, which also have to meet a condition."""
    return f"""{name}(s, node, cost) USING KEY (s, node) AS (
      SELECT s, s, 0::BIGINT FROM ({sources})
      UNION
      SELECT b.s, l.dst, min(b.cost + l.cost) FROM {name} b JOIN {edges} l ON l.src = b.node AND {also} LEFT JOIN recurring.{name} r ON r.s = b.s AND r.node = l.dst WHERE r.cost IS NULL OR b.cost + l.cost < r.cost GROUP BY 1, 2)"""


def needs(name: str, seen: list[str]) -> list[str]:
    for d in PARTS[name][0]:
        needs(d, seen)
    if name == "vector_links":
        needs("near", seen)
    if name == "park_links":
        needs("park", seen)
    if name not in seen:
        seen.append(name)
    return seen


def sql(query: str, *parts: str, extra: str = "") -> str:
    seen: list[str] = []
    for p in parts:
        needs(p, seen)
    defs = [f"{p} AS {'' if p == 'closure' else 'MATERIALIZED '}({PARTS[p][1]})" for p in seen]
    if extra:
        defs.append(extra)
    return "WITH RECURSIVE " + ",\n".join(defs) + "\n" + query


N_REQUESTS = 80
requests(N_REQUESTS)

_ROUTE = sql("SELECT qid, CASE WHEN cost IS NULL THEN 'no_path' ELSE 'ok' END AS status, cost FROM requests LEFT JOIN best ON best.s = requests.src AND best.node = requests.dst", "requests", "flat", extra=best_from("SELECT DISTINCT src AS s FROM requests"))
_GATE_COSTS = sql("SELECT g.geo_id, g.gate_id AS src_gate, h.gate_id AS dst_gate, best.cost FROM gates g JOIN gates h ON g.geo_id = h.geo_id AND g.gate_id <> h.gate_id JOIN best ON best.s = g.gate_id AND best.node = h.gate_id", "gates", "flat", extra=best_from("SELECT DISTINCT gate_id AS s FROM gates"))

ORACLES: dict[str, str] = {
    "maps": sql("SELECT geo_id, geo_type, level, parent_id, name FROM maps", "maps"),
    "closure": sql("SELECT geo_id, ancestor_id, distance FROM closure", "closure"),
    "lca_pairs": sql("SELECT a, b, lca FROM (SELECT x.geo_id AS a, y.geo_id AS b, x.ancestor_id AS lca, row_number() OVER (PARTITION BY x.geo_id, y.geo_id ORDER BY x.distance) AS r FROM closure x JOIN closure y USING (ancestor_id) WHERE x.geo_id < y.geo_id) WHERE r = 1", "closure"),
    "cells_coarse": sql("SELECT geo_id, x::INT AS x, y::INT AS y, n, free, resistance FROM cells", "cells"),
    "cells_fine": sql("SELECT geo_id, x::INT AS x, y::INT AS y, n, free, resistance FROM fine", "fine"),
    "raster_links": sql("SELECT * FROM raster_links", "raster_links"),
    "raster_links_straight": sql("SELECT a.geo_id, a.node_id AS src, b.node_id AS dst, (10 * b.resistance)::BIGINT AS cost FROM cells a JOIN cells b ON a.geo_id = b.geo_id AND abs(a.x - b.x) + abs(a.y - b.y) = 1 WHERE a.free AND b.free", "cells"),
    "criterion_links": "SELECT (n_regionkey + 1)::BIGINT AS geo_id, n_nationkey::BIGINT AS src, ((n_nationkey + 5) % 25)::BIGINT AS dst, (20 + n_nationkey)::BIGINT AS cost FROM nation WHERE n_nationkey % 3 = 0",
    "network_links": sql("SELECT * FROM nation_links UNION ALL SELECT * FROM region_links", "nation_links", "region_links"),
    "vector_links": sql("SELECT * FROM vector_links", "vector_links"),
    "named_nodes": sql("SELECT n_nationkey::BIGINT AS k, min(node_id) AS node_id FROM nation LEFT JOIN nodes ON lower(trim(name)) = lower(trim(n_name)) GROUP BY 1", "nodes"),
    "hierarchy_violations": sql("SELECT src_gate, dst_gate FROM portals JOIN maps a ON a.geo_id = src_geo JOIN maps b ON b.geo_id = dst_geo WHERE NOT (coalesce(a.parent_id = b.parent_id, false) OR coalesce(a.parent_id = dst_geo, false) OR coalesce(b.parent_id = src_geo, false))", "portals", "maps"),
    "map_graph": sql("SELECT least(src_geo, dst_geo) AS a, greatest(src_geo, dst_geo) AS b, count(*) AS n, count(DISTINCT src_geo) = 2 AS two_way FROM portals GROUP BY 1, 2", "portals"),
    "portals": sql("SELECT * FROM portals", "portals"),
    "gates": sql("SELECT * FROM gates", "gates"),
    "outer_gates": sql("SELECT gate_id, geo_id FROM gates WHERE is_outer", "gates"),
    "twins": sql("SELECT DISTINCT least(src_geo, dst_geo) AS a, greatest(src_geo, dst_geo) AS b, src_gate AS gate_id FROM portals WHERE cost = 0", "portals"),
    "shortcuts": _GATE_COSTS,
    "requests": sql("SELECT * FROM requests", "requests"),
    "route_costs": _ROUTE,
    "heuristic_violations": sql("SELECT src, dst FROM nation_links JOIN town s ON s.node_id = src JOIN town d ON d.node_id = dst WHERE cost < sqrt(((s.x - d.x) * (s.x - d.x) + (s.y - d.y) * (s.y - d.y))::DOUBLE)", "nation_links", "town"),
    "x9_clones": sql("SELECT copy, any_value(nodes) AS nodes, count(*) AS links, sum(cost)::BIGINT AS cost FROM raster_links, (SELECT range AS copy FROM range(1, 4)), (SELECT count(*) AS nodes FROM cells WHERE free) GROUP BY copy", "raster_links"),
    "flat_costs_from_20": sql("SELECT s, node, cost FROM best", "flat", "nodes", extra=best_from("SELECT node_id AS s FROM (SELECT DISTINCT node_id FROM nodes) ORDER BY md5('20:' || node_id) LIMIT 20")),
    "no_path_requests": sql("SELECT qid FROM requests LEFT JOIN best ON best.s = requests.src AND best.node = requests.dst WHERE cost IS NULL", "requests", "flat", extra=best_from("SELECT DISTINCT src AS s FROM requests")),
    "jump_cache_full": sql("SELECT g.geo_id AS src_geo, g.gate_id AS src_gate, h.geo_id AS dst_geo, h.gate_id AS dst_gate, best.cost FROM gates g JOIN gates h ON g.gate_id <> h.gate_id JOIN best ON best.s = g.gate_id AND best.node = h.gate_id", "gates", "flat", extra=best_from("SELECT DISTINCT gate_id AS s FROM gates")),
    "demand": sql("""SELECT src_geo, src_gate, dst_geo, dst_gate, count(*) AS uses FROM (
        SELECT a.geo_id AS src_geo, a.gate_id AS src_gate, b.geo_id AS dst_geo, b.gate_id AS dst_gate FROM events JOIN g a ON a.i = user_id % a.n JOIN g b ON b.i = json_extract_string(props, '$.k')::BIGINT % b.n WHERE a.i <> b.i) GROUP BY ALL""", "gates", extra="g AS (SELECT gate_id, geo_id, row_number() OVER (ORDER BY geo_id, gate_id) - 1 AS i, count(*) OVER () AS n FROM gates)"),
}
PARTS["flat_back"] = (("flat",), "SELECT dst AS src, src AS dst, cost FROM flat")
ORACLES["nearest_exit"] = sql("SELECT c.node_id, min(best.cost) AS cost FROM cells c JOIN best ON best.node = c.node_id WHERE c.free GROUP BY 1", "cells", "exits", "flat_back", extra=best_from("SELECT node_id AS s FROM exits").replace("JOIN flat l", "JOIN flat_back l"))
ORACLES["x13_evacuation"] = f"SELECT (node_id - 100000000) // 1000 AS f, count(*) AS cells, max(cost) AS worst, avg(cost) AS mean FROM ({ORACLES['nearest_exit']}) GROUP BY 1"
ORACLES["one_to_many"] = sql("SELECT node AS dst, cost FROM best WHERE node BETWEEN 300000000 AND 300000999", "flat", "cells", extra=best_from("SELECT min(node_id) AS s FROM cells WHERE free"))
ORACLES["x14_responders"] = ORACLES["one_to_many"]
for _name in ("flat_astar", "flat_dijkstra", "flat_rounds", "gate_pairs_routes", "room_route_costs", "route_costs_with_jumps", "black_box_routes", "gate_pairs_searched", "route_costs_bounded", "flat_organisation_routes", "grown_routes"):
    ORACLES[_name] = _ROUTE
ORACLES["same_map_routes"] = sql(f"SELECT geo_id AS qid, cost FROM same LEFT JOIN best ON best.s = same.src AND best.node = same.dst", "geos", "placed", "flat", extra=f"same AS MATERIALIZED (SELECT g.geo_id, a.node_id AS src, b.node_id AS dst FROM (SELECT geo_id, {rnd("'s:' || geo_id", "k")} AS sj, {rnd("'d:' || geo_id", "k")} AS dj FROM geos) g JOIN placed a ON a.geo_id = g.geo_id AND a.j = sj JOIN placed b ON b.geo_id = g.geo_id AND b.j = dj), " + best_from("SELECT DISTINCT src AS s FROM same"))

# Overlay paths, caches and utility. A presence is geo_id * 10^9 + node; weights hold cost * 10^6 + hops, so that the least weight is the least (cost, hops).
_P = "1000000000"
_W = "1000000"
SHARE = 0.2  # of the full cache, as in the queries

_FROM_GATES = best_from("SELECT DISTINCT gate_id AS s FROM gates")
_CUTS = "cuts AS MATERIALIZED (SELECT g.geo_id, g.gate_id AS a, h.gate_id AS b, best.cost FROM gates g JOIN gates h ON g.geo_id = h.geo_id AND g.gate_id <> h.gate_id JOIN best ON best.s = g.gate_id AND best.node = h.gate_id)"
_OVERLAY = [
    _FROM_GATES,
    _CUTS,
    f"joint AS MATERIALIZED (SELECT src_geo, dst_geo, src_geo * {_P} + src_gate AS src, dst_geo * {_P} + dst_gate AS dst, cost * {_W} + 1 AS cost FROM portals)",
    f"ov AS MATERIALIZED (SELECT geo_id * {_P} + a AS src, geo_id * {_P} + b AS dst, cost * {_W} + 1 AS cost FROM cuts UNION ALL SELECT src, dst, cost FROM joint)",
    best_from(f"SELECT geo_id * {_P} + gate_id AS s FROM gates", "walk", "ov"),
    "hop AS MATERIALIZED (SELECT s AS src, node AS dst, cost AS w FROM walk)",
    f"ap AS MATERIALIZED (SELECT src, dst, w // {_W} AS cost, w % {_W} AS hops FROM hop WHERE src <> dst)",
    f"size AS (SELECT floor(sum(16 + 8 * hops)::DOUBLE * {SHARE}::DOUBLE)::BIGINT AS budget FROM ap)",
]
_PATHS = [
    *_OVERLAY,
    "nxt AS MATERIALIZED (SELECT h.src, h.dst, min(ov.dst) AS next FROM hop h JOIN ov ON ov.src = h.src JOIN hop r ON r.src = ov.dst AND r.dst = h.dst WHERE h.src <> h.dst AND ov.cost + r.w = h.w GROUP BY 1, 2)",
    "path AS (SELECT src AS k, dst AS j, src AS i, 0 AS pos FROM nxt UNION ALL SELECT k, j, next, pos + 1 FROM path JOIN nxt ON nxt.src = i AND nxt.dst = j WHERE next <> j)",
    "effort AS MATERIALIZED (SELECT src, dst, row_number() OVER (PARTITION BY src ORDER BY cost, hops, dst) + 1 AS effort FROM ap)",
    "reach AS MATERIALIZED (SELECT i AS src, j AS dst, count(*) AS reach FROM path GROUP BY 1, 2)",
    "benefit AS MATERIALIZED (SELECT src, dst, reach * effort AS benefit FROM reach JOIN effort USING (src, dst))",
    f"pair AS MATERIALIZED (SELECT src, dst // {_P} AS dst_geo, sum(benefit)::BIGINT AS benefit, sum(16 + 8 * hops)::BIGINT AS bytes FROM benefit JOIN ap USING (src, dst) GROUP BY 1, 2)",
]


def _chosen(order: str, rows: str = "pair") -> str:
    return f"chosen AS MATERIALIZED (SELECT * FROM (SELECT *, (sum(bytes) OVER (ORDER BY {order}, src, dst_geo ROWS UNBOUNDED PRECEDING))::BIGINT AS used FROM {rows}) WHERE used <= (SELECT budget FROM size))"


_STATIC = [*_PATHS, _chosen("benefit DESC")]
_USES = [
    "g AS (SELECT gate_id, geo_id, row_number() OVER (ORDER BY geo_id, gate_id) - 1 AS i, count(*) OVER () AS n FROM gates)",
    f"""uses AS MATERIALIZED (SELECT src, dst, count(*) AS uses FROM (SELECT a.geo_id * {_P} + a.gate_id AS src, b.geo_id * {_P} + b.gate_id AS dst FROM events
      JOIN g a ON a.i = user_id % a.n JOIN g b ON b.i = json_extract_string(props, '$.k')::BIGINT % b.n WHERE a.i <> b.i) GROUP BY ALL)""",
]
_SAMPLE = [
    *_PATHS,
    f"pick AS (SELECT gate FROM (SELECT gate, row_number() OVER (PARTITION BY gate // {_P} ORDER BY md5('3:' || gate), gate) AS r FROM (SELECT DISTINCT src AS gate FROM ap)) WHERE r <= 2)",
    "own AS MATERIALIZED (SELECT * FROM effort WHERE src IN (SELECT gate FROM pick) AND dst IN (SELECT gate FROM pick))",
    f"mean AS (SELECT src // {_P} AS sg, dst // {_P} AS dg, floor(sum(effort)::DOUBLE / count(*))::BIGINT AS e FROM own GROUP BY 1, 2)",
]
_BLOCKS = f"blocks AS (SELECT src, dst, dst // {_P} AS dst_geo, cost, hops, (row_number() OVER (PARTITION BY src ORDER BY dst) - 1) // 64 AS block_no FROM kept)"


def _whole(query: str, defs: list[str], *more: str) -> str:
    return sql(query, "gates", "flat", "portals", "maps", extra=",\n".join([*defs, *more]))


ORACLES |= {
    "self_contained_gaps": _whole(f"SELECT geo_id * {_P} + a AS src, geo_id * {_P} + b AS dst FROM cuts LEFT JOIN hop ON hop.src = geo_id * {_P} + a AND hop.dst = geo_id * {_P} + b WHERE hop.w // {_W} IS DISTINCT FROM cuts.cost", _OVERLAY),
    "event_demand": _whole("SELECT src, dst, uses FROM uses", _USES),
    "effort_exact_rank": _whole("SELECT src, dst, effort FROM effort", _PATHS),
    "effort_sampled": _whole(f"SELECT ap.src, ap.dst, coalesce(own.effort, e, (SELECT floor(sum(effort)::DOUBLE / count(*))::BIGINT FROM own)) AS effort, (own.effort IS NULL AND e IS NULL)::INT AS fallback FROM ap LEFT JOIN own USING (src, dst) LEFT JOIN mean ON sg = ap.src // {_P} AND dg = ap.dst // {_P}", _SAMPLE),
    "reach": _whole("SELECT src, dst, reach FROM reach", _PATHS),
    "reach_any_end": _whole("SELECT a.i AS src, b.i AS dst, count(*) AS reach FROM ends a JOIN ends b USING (k, j) WHERE a.pos < b.pos GROUP BY 1, 2", _PATHS, "ends AS MATERIALIZED (SELECT k, j, i, pos FROM path UNION ALL SELECT src, dst, dst, 1048576 FROM nxt)"),
    "benefit": _whole("SELECT src, dst, benefit FROM benefit", _PATHS),
    "pair_benefit": _whole("SELECT src, dst_geo, benefit, bytes FROM pair", _PATHS),
    "benefit_history": _whole("SELECT src, dst, (w * (effort - 1))::BIGINT AS benefit FROM effort JOIN (SELECT i AS src, j AS dst, sum(1 + coalesce(uses, 0)) AS w FROM path LEFT JOIN uses ON uses.src = k AND uses.dst = j GROUP BY 1, 2) USING (src, dst)", _PATHS, *_USES),
    "select_static": _whole("SELECT * FROM chosen", _STATIC),
    "select_random": _whole("SELECT * FROM chosen", _PATHS, _chosen("md5('5:' || src || ':' || dst_geo)")),
    "select_mfu": _whole("SELECT * FROM chosen", _PATHS, *_USES, f"asked AS (SELECT pair.*, coalesce(u, 0)::BIGINT AS uses FROM pair LEFT JOIN (SELECT src, dst // {_P} AS dst_geo, sum(uses) AS u FROM uses GROUP BY 1, 2) USING (src, dst_geo))", _chosen("uses DESC", "asked")),
    "objective_values": _whole("SELECT sum(benefit)::BIGINT AS value, sum(bytes)::BIGINT AS bytes, count(*) AS pairs FROM chosen", _STATIC),
    "jump_cache_partial": _whole("SELECT * FROM blocks", _STATIC, f"kept AS (SELECT ap.* FROM ap SEMI JOIN chosen c ON c.src = ap.src AND c.dst_geo = ap.dst // {_P})", _BLOCKS),
    "jump_block_index": _whole("SELECT src, block_no, min(dst_geo) AS lo_geo, max(dst_geo) AS hi_geo, count(*) AS rows FROM blocks GROUP BY 1, 2", _OVERLAY, "kept AS (SELECT * FROM ap)", _BLOCKS),
    "expanded_jumps": _whole(
        "SELECT k AS src, j AS dst, list(i ORDER BY pos) AS hops FROM (SELECT *, min(CASE WHEN hit OR i = j THEN pos END) OVER (PARTITION BY k, j) AS stop FROM held) WHERE pos <= stop GROUP BY 1, 2",
        _STATIC,
        f"held AS (SELECT e.k, e.j, e.i, e.pos, h.src IS NOT NULL AS hit FROM (SELECT k, j, i, pos FROM path WHERE pos > 0 UNION ALL SELECT src, dst, dst, 1048576 FROM nxt) e JOIN chosen c ON c.src = e.k AND c.dst_geo = e.j // {_P} LEFT JOIN chosen h ON h.src = e.i AND h.dst_geo = e.j // {_P})",
    ),
    "next_maps": _whole(f"SELECT DISTINCT src_geo, h.dst // {_P} AS dst_geo, dst_geo AS next_geo FROM joint JOIN hop h ON h.src = joint.src JOIN hop r ON r.src = joint.dst AND r.dst = h.dst WHERE h.src <> h.dst AND joint.cost + r.w = h.w", _OVERLAY),
    "reduced_overlay": _whole(
        f"SELECT c.geo_id, c.geo_id * {_P} + c.a AS src, c.geo_id * {_P} + c.b AS dst, c.cost FROM cuts c WHERE NOT EXISTS (SELECT 1 FROM cuts x JOIN cuts y ON y.geo_id = x.geo_id AND y.a = x.b WHERE x.geo_id = c.geo_id AND x.a = c.a AND y.b = c.b AND x.cost > 0 AND y.cost > 0 AND x.cost + y.cost <= c.cost)",
        [_FROM_GATES, _CUTS],
    ),
    "local_gate_costs": sql(
        f"SELECT g.geo_id, g.geo_id * {_P} + g.gate_id AS src, walk.node AS dst, cost // {_W} AS cost, cost % {_W} AS hops FROM gates g JOIN walk ON walk.s = g.geo_id * {_P} + g.gate_id JOIN gates h ON h.geo_id = g.geo_id AND walk.node = h.geo_id * {_P} + h.gate_id WHERE g.gate_id <> h.gate_id",
        "gates", "links", "closure",
        extra=f"""both_ends AS (SELECT geo_id AS sg, geo_id AS dg, geo_id * {_P} + src AS src, geo_id * {_P} + dst AS dst, cost FROM links UNION ALL SELECT src_geo, dst_geo, src_geo * {_P} + src_gate, dst_geo * {_P} + dst_gate, cost FROM portals),
        below AS MATERIALIZED (SELECT a.ancestor_id AS top, src, dst, cost * {_W} + 1 AS cost FROM both_ends JOIN closure a ON a.geo_id = sg JOIN closure b ON b.geo_id = dg AND b.ancestor_id = a.ancestor_id WHERE a.ancestor_id <> 0),
        """ + best_from(f"SELECT geo_id * {_P} + gate_id AS s FROM gates", "walk", "below", f"l.top = b.s // {_P}"),
    ),
    "fragment_gates": sql(
        "SELECT part, count(*) AS nodes, count(*) FILTER (WHERE node_id IN (SELECT src FROM cut UNION SELECT dst FROM cut)) AS gates FROM home GROUP BY 1",
        "nodes", "flat", "closure",
        extra="home AS MATERIALIZED (SELECT node_id, min(ancestor_id) AS part FROM nodes JOIN closure USING (geo_id) JOIN maps m ON m.geo_id = ancestor_id AND m.level = 1 GROUP BY 1), cut AS MATERIALIZED (SELECT src, dst FROM flat JOIN home a ON a.node_id = src JOIN home b ON b.node_id = dst WHERE a.part <> b.part)",
    ),
}

_TWINS = [
    f"zero AS MATERIALIZED (SELECT src_geo * {_P} + src_gate AS src, dst_geo * {_P} + dst_gate AS dst FROM portals WHERE cost = 0)",
    "same AS MATERIALIZED (SELECT src, dst FROM zero INTERSECT SELECT dst, src FROM zero)",
    f"meets AS (SELECT geo_id * {_P} + gate_id AS gate, geo_id * {_P} + gate_id AS other FROM gates UNION SELECT gate, dst FROM meets JOIN same ON src = other)",
    "twin AS MATERIALIZED (SELECT gate, min(other) AS merged FROM meets GROUP BY 1)",
]
ORACLES |= {
    "merged_twins": _whole("SELECT gate, merged FROM twin", _TWINS),
    "merged_overlay": _whole(f"SELECT a.merged AS src, b.merged AS dst, min(cost) // {_W} AS cost FROM ov JOIN twin a ON a.gate = src JOIN twin b ON b.gate = dst WHERE a.merged <> b.merged GROUP BY 1, 2", _OVERLAY[:4], *_TWINS),
    "gate_to_map": _whole(f"SELECT src, dst // {_P} AS dst_geo, min(w) // {_W} AS cost FROM hop GROUP BY 1, 2", _OVERLAY),
    "visible_links": sql(
        f"""SELECT DISTINCT s.label + 2000 AS geo_id, s.node_id AS src, d.node_id AS dst, (1 + ceil(sqrt(((s.x - d.x) * (s.x - d.x) + (s.y - d.y) * (s.y - d.y))::DOUBLE)))::BIGINT AS cost
          FROM (SELECT a, b FROM seen WHERE r <= 4 UNION SELECT b, a FROM seen WHERE r <= 4) JOIN points s ON s.node_id = a JOIN points d ON d.node_id = b""",
        "points",
        extra=f"""wall AS MATERIALIZED (
          SELECT label, arg_min(x, node_id) AS x1, arg_min(y, node_id) AS y1, arg_max(x, node_id) AS x2, arg_max(y, node_id) AS y2 FROM points GROUP BY 1
          UNION ALL SELECT label, {POND} * x1, {POND} * y1, {POND} * x2, {POND} * y2 FROM (SELECT DISTINCT label FROM points), (VALUES (-1, -1, 1, -1), (1, -1, 1, 1), (1, 1, -1, 1), (-1, 1, -1, -1)) v(x1, y1, x2, y2)
        ), reach2 AS MATERIALIZED (SELECT p.label, p.node_id AS a, q.node_id AS b, p.x AS px, p.y AS py, q.x AS qx, q.y AS qy FROM points p JOIN points q ON p.label = q.label AND p.node_id <> q.node_id
          WHERE (p.x - q.x) * (p.x - q.x) + (p.y - q.y) * (p.y - q.y) <= {SIGHT} * {SIGHT}),
        cut AS MATERIALIZED (SELECT DISTINCT a, b FROM reach2 t JOIN wall w ON w.label = t.label
          WHERE sign((qx - px) * (y1 - py) - (qy - py) * (x1 - px)) * sign((qx - px) * (y2 - py) - (qy - py) * (x2 - px)) < 0 AND sign((x2 - x1) * (py - y1) - (y2 - y1) * (px - x1)) * sign((x2 - x1) * (qy - y1) - (y2 - y1) * (qx - x1)) < 0),
        seen AS MATERIALIZED (SELECT a, b, row_number() OVER (PARTITION BY a ORDER BY (px - qx) * (px - qx) + (py - qy) * (py - qy), b) AS r FROM reach2 ANTI JOIN cut USING (a, b)
          WHERE NOT (abs(px + qx) < 2 * {POND} AND abs(py + qy) < 2 * {POND}))""",
    ),
}

ORACLES["point_gate_table"] = sql(
    "SELECT geo_id, count(*) AS rows FROM back JOIN nodes USING (geo_id, node_id) GROUP BY 1",
    "gates", "links", "nodes",
    extra="back(geo_id, gate, node_id) AS (SELECT geo_id, gate_id, gate_id FROM gates UNION SELECT b.geo_id, gate, l.src FROM back b JOIN links l ON l.geo_id = b.geo_id AND l.dst = b.node_id)",
)

# Rules: chains of maps, common maps, and sideways joined siblings, for the pairs of maps that the requests name.
_TREE = [
    "near_side AS (SELECT src_geo AS a, dst_geo AS b FROM portals WHERE kind = 'side' UNION SELECT dst_geo, src_geo FROM portals WHERE kind = 'side')",
    "joined AS (SELECT geo_id AS g, geo_id AS other FROM maps UNION SELECT g, b FROM joined JOIN near_side ON a = other)",
    "comp AS MATERIALIZED (SELECT g, min(other) AS comp FROM joined GROUP BY 1)",
    "asked AS MATERIALIZED (SELECT a, b, ancestor_id AS lca, level AS top, parent_id AS above FROM (SELECT r.src_geo AS a, r.dst_geo AS b, x.ancestor_id, row_number() OVER (PARTITION BY r.src_geo, r.dst_geo ORDER BY x.distance) AS n FROM (SELECT DISTINCT src_geo, dst_geo FROM requests) r JOIN closure x ON x.geo_id = r.src_geo JOIN closure y ON y.geo_id = r.dst_geo AND y.ancestor_id = x.ancestor_id) JOIN maps ON maps.geo_id = ancestor_id WHERE n = 1)",
    "chain AS MATERIALIZED (SELECT DISTINCT a, b, lca, top, above, m.geo_id AS g, m.level FROM asked JOIN closure c ON c.geo_id IN (a, b) JOIN maps m ON m.geo_id = c.ancestor_id WHERE m.level >= top AND m.geo_id <> 0)",
    "slice AS MATERIALIZED (SELECT a, b, lca, above, g FROM chain UNION SELECT a, b, lca, above, d.g FROM chain JOIN comp c ON c.g = chain.g JOIN comp d ON d.comp = c.comp WHERE level > top)",
]
ORACLES |= {
    "allowed_steps": sql(
        """SELECT s.a, s.b, s.g AS src_geo, d.g AS dst_geo FROM slice s JOIN slice d ON d.a = s.a AND d.b = s.b JOIN (SELECT DISTINCT src_geo, dst_geo FROM portals) p ON p.src_geo = s.g AND p.dst_geo = d.g JOIN maps m ON m.geo_id = d.g
          WHERE (m.parent_id IS DISTINCT FROM s.g OR EXISTS (SELECT 1 FROM closure c WHERE c.geo_id = s.b AND c.ancestor_id = d.g)
            OR EXISTS (SELECT 1 FROM closure c JOIN maps k ON k.geo_id = c.ancestor_id JOIN comp x ON x.g = k.geo_id JOIN comp y ON y.comp = x.comp WHERE c.geo_id = s.b AND k.parent_id = s.g AND y.g = d.g))
          AND NOT (s.g = s.lca AND s.lca <> 0 AND d.g = s.above)""",
        "requests", "portals", "closure", extra=",\n".join(_TREE),
    ),
    "must_pass": sql(
        """SELECT a, b, list(g ORDER BY part, place) AS chain FROM (
          SELECT a, b, c.ancestor_id AS g, 1 AS part, -level AS place FROM asked JOIN closure c ON c.geo_id = a JOIN maps m ON m.geo_id = c.ancestor_id WHERE level > top
          UNION ALL SELECT a, b, c.ancestor_id, 3, level FROM asked JOIN closure c ON c.geo_id = b JOIN maps m ON m.geo_id = c.ancestor_id WHERE level > top
          UNION ALL SELECT a, b, lca, 2, 0 FROM asked WHERE lca <> 0 AND NOT EXISTS (
            SELECT 1 FROM closure x JOIN maps m ON m.geo_id = x.ancestor_id AND m.parent_id = lca JOIN comp cx ON cx.g = m.geo_id JOIN comp cy ON cy.comp = cx.comp JOIN maps n ON n.geo_id = cy.g AND n.parent_id = lca JOIN closure y ON y.ancestor_id = n.geo_id WHERE x.geo_id = a AND y.geo_id = b)) GROUP BY 1, 2""",
        "requests", "portals", "closure", extra=",\n".join(_TREE),
    ),
}
