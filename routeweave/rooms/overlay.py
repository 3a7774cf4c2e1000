"""Rooms as one more level: rasters searched over room exits, gates and the requests' own points."""

from __future__ import annotations

import pandas as pd
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from routeweave.common import materialize
from routeweave.overlay.network import Overlay
from routeweave.rooms.decompose import decompose, exits, roomed
from routeweave.search.kernel import adjacency, sweep

LINKS = "geo_id long, src long, dst long, cost long"


def labelled(o: Overlay, **options) -> DataFrame:
    """geo_id, node_id, room."""
    rooms = decompose(o.campus.cells(), **options)
    return o._kept("rooms" + "".join(f"-{k}-{v}".replace(".", "_") for k, v in sorted(options.items())), lambda: rooms.withColumn("node_id", o.campus.cell_id()).select("geo_id", "node_id", "room"))


def room_links(o: Overlay, requests: DataFrame, keep: str = "all", **options) -> DataFrame:
    """Links of all maps, rasters replaced: steps between rooms, and within each room the best costs between its exits, gates and requested points."""
    rooms, links = labelled(o, **options), o.campus.links()
    raster = links.join(rooms.select("geo_id").distinct(), "geo_id", "left_semi")
    cross = materialize(exits(roomed(rooms, raster), keep), "crossings")
    wanted = cross.select("geo_id", F.col("src").alias("node_id")).unionByName(cross.select("geo_id", F.col("dst").alias("node_id"))).unionByName(o.gates().select("geo_id", F.col("gate_id").alias("node_id")))
    wanted = wanted.unionByName(requests.select(F.col("src_geo").alias("geo_id"), F.col("src").alias("node_id"))).unionByName(requests.select(F.col("dst_geo").alias("geo_id"), F.col("dst").alias("node_id"))).distinct()
    ends = materialize(wanted.join(rooms, ["geo_id", "node_id"]).select("geo_id", "room", "node_id"), "room_ends")
    a = rooms.select("geo_id", F.col("node_id").alias("src"), "room")
    b = rooms.select("geo_id", F.col("node_id").alias("dst"), F.col("room").alias("room2"))
    inner = materialize(raster.join(a, ["geo_id", "src"]).join(b, ["geo_id", "dst"]).where("room = room2").select("geo_id", "room", "src", "dst", "cost"), "room_inner")

    def run(key: tuple, e: pd.DataFrame, l: pd.DataFrame) -> pd.DataFrame:
        graph = adjacency(l["src"].tolist(), l["dst"].tolist(), l["cost"].tolist())
        nodes, rows = e["node_id"].tolist(), []
        for s in nodes:
            best, _, _ = sweep(graph, s, nodes)
            rows += [(key[0], s, d, best[d][0]) for d in nodes if d != s and d in best]
        return pd.DataFrame(rows, columns=["geo_id", "src", "dst", "cost"])

    within = ends.groupBy("geo_id", "room").cogroup(inner.groupBy("geo_id", "room")).applyInPandas(run, LINKS)
    rest = links.join(rooms.select("geo_id").distinct(), "geo_id", "left_anti")
    return materialize(rest.unionByName(cross.select("geo_id", "src", "dst", "cost")).unionByName(within), "room_links")
