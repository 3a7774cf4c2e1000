"""Declared schemas of the engine's tables."""

MAPS = "geo_id long, geo_type string, level int, parent_id long, name string, black_box boolean"
CLOSURE = "geo_id long, ancestor_id long, distance int"
NODES = "node_id long, geo_id long, kind string, x long, y long, name string"
CELLS = "geo_id long, x int, y int, n long, free boolean, resistance int"
LINKS = "geo_id long, src long, dst long, cost long"
PORTALS = "src_gate long, dst_gate long, src_geo long, dst_geo long, cost long, kind string"
GATES = "gate_id long, geo_id long, is_outer boolean"
SHORTCUTS = "geo_id long, src_gate long, dst_gate long, cost long, hops int"
REQUESTS = "qid long, src long, dst long, src_geo long, dst_geo long"
ROUTES = "qid long, status string, cost long, hops int, visited long, settled long, accesses long, hits long, lookups long, steps array<long>"
