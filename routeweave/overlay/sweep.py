"""Absolute gate-to-gate costs of every map (self-containment) in two sweeps over the tree, each a few grouped maps.

The climb computes what a map and its subtree alone can offer between its gates; the descent lets each cluster (a parent's gates with absolute costs and its children with theirs) correct the
children. A presence id stands for a gate in one map: geo_id * PRESENCE + node.
"""

from __future__ import annotations

import pandas as pd
from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

from routeweave.common import materialize
from routeweave.search.kernel import adjacency, sweep

PRESENCE = 1_000_000_000
COSTS = "geo_id long, src long, dst long, cost long, hops long"


def presence(geo: str | Column, node: str | Column) -> Column:
    col = lambda c: F.col(c) if isinstance(c, str) else c
    return (col(geo) * PRESENCE + col(node)).cast("long")


def joints(portals: DataFrame) -> DataFrame:
    """Portals as edges between presences, with the two maps."""
    return portals.select("src_geo", "dst_geo", presence("src_geo", "src_gate").alias("src"), presence("dst_geo", "dst_gate").alias("dst"), "cost", F.lit(1).cast("long").alias("hops"))


def gate_costs(edges: DataFrame, ends: DataFrame) -> DataFrame:
    """geo_id, src, dst, cost, hops between the gates of each out map, over the edges of each cluster (one grouped map)."""

    def run(key: tuple, g: pd.DataFrame, e: pd.DataFrame) -> pd.DataFrame:
        graph, rows = adjacency(e["src"].tolist(), e["dst"].tolist(), e["cost"].tolist(), e["hops"].tolist()), []
        for geo, own in g.groupby("geo_id"):
            gates = sorted(set(own["gate"].tolist()))
            for s in gates:
                best, _, _ = sweep(graph, s, gates)
                rows += [(geo, s, d, *best[d]) for d in gates if d != s and d in best]
        return pd.DataFrame(rows, columns=["geo_id", "src", "dst", "cost", "hops"])

    edges, ends = materialize(edges, "edges"), materialize(ends, "ends")  # the two sides have maps in common
    return ends.groupBy("cluster").cogroup(edges.groupBy("cluster")).applyInPandas(run, COSTS)


def climb(maps: DataFrame, links: DataFrame, portals: DataFrame, gates: DataFrame) -> DataFrame:
    """Costs within each map's subtree, deepest level first."""
    levels = sorted((r["level"] for r in maps.select("level").distinct().where("level > 0").collect()), reverse=True)
    j = joints(portals)
    parent = maps.select(F.col("geo_id").alias("child"), "parent_id")
    done: DataFrame | None = None
    for level in levels:
        own = maps.where(F.col("level") == level).select("geo_id")
        edges = links.join(own, "geo_id").select(F.col("geo_id").alias("cluster"), presence("geo_id", "src").alias("src"), presence("geo_id", "dst").alias("dst"), "cost", F.lit(1).cast("long").alias("hops"))
        if done is not None:
            inner = done.join(parent, F.col("geo_id") == F.col("child")).join(own.withColumnRenamed("geo_id", "parent_id"), "parent_id").select(F.col("parent_id").alias("cluster"), "src", "dst", "cost", "hops")
            edges = edges.unionByName(inner).unionByName(within(j, parent, own))
        costs = materialize(gate_costs(edges, gates.join(own, "geo_id").select(F.col("geo_id").alias("cluster"), "geo_id", presence("geo_id", "gate_id").alias("gate"))), f"climb{level}")
        done = costs if done is None else done.unionByName(costs)
    return done


def within(j: DataFrame, parent: DataFrame, own: DataFrame, with_parent: bool = True) -> DataFrame:
    """Joints inside the cluster of each of the maps: between two children, and between the map and a child."""
    a = parent.select(F.col("child").alias("src_geo"), F.col("parent_id").alias("pa"))
    b = parent.select(F.col("child").alias("dst_geo"), F.col("parent_id").alias("pb"))
    x = j.join(a, "src_geo").join(b, "dst_geo")
    rule = F.when(F.col("pa") == F.col("pb"), F.col("pa"))
    if with_parent:
        rule = F.coalesce(rule, F.when(F.col("pa") == F.col("dst_geo"), F.col("pa")), F.when(F.col("pb") == F.col("src_geo"), F.col("pb")))
    return x.withColumn("cluster", rule).join(own.select(F.col("geo_id").alias("cluster")), "cluster").select("cluster", "src", "dst", "cost", "hops")


def descend(maps: DataFrame, portals: DataFrame, gates: DataFrame, limited: DataFrame) -> DataFrame:
    """Absolute costs, level by level from the root."""
    levels = sorted(r["level"] for r in maps.select("level").distinct().where("level > 0").collect())
    j, parent = joints(portals), maps.select(F.col("geo_id").alias("child"), "parent_id")
    done: DataFrame | None = None
    for level in levels:
        children = maps.where(F.col("level") == level).select("geo_id", F.col("parent_id").alias("cluster"))
        own = children.select(F.col("cluster").alias("geo_id")).distinct()
        edges = limited.join(children, "geo_id").select("cluster", "src", "dst", "cost", "hops").unionByName(within(j, parent, own, level > 1))
        if done is not None:
            edges = edges.unionByName(done.join(own, "geo_id").select(F.col("geo_id").alias("cluster"), "src", "dst", "cost", "hops"))
        ends = gates.join(children, "geo_id").select("cluster", "geo_id", presence("geo_id", "gate_id").alias("gate"))
        costs = materialize(gate_costs(edges, ends), f"descend{level}")
        done = costs if done is None else done.unionByName(costs)
    return done


def reduce_overlay(shortcuts: DataFrame) -> DataFrame:
    """Shortcuts that no other gate of the map lies on: a direct edge stays unless it costs as much as two others with a middle gate."""
    a = shortcuts.select("geo_id", "src", F.col("dst").alias("mid"), F.col("cost").alias("c1"))
    b = shortcuts.select("geo_id", F.col("src").alias("mid"), "dst", F.col("cost").alias("c2"))
    through = a.join(b, ["geo_id", "mid"]).where("src <> dst AND c1 > 0 AND c2 > 0").groupBy("geo_id", "src", "dst").agg(F.min(F.col("c1") + F.col("c2")).alias("c"))
    return shortcuts.join(through, ["geo_id", "src", "dst"], "left").where("c IS NULL OR cost < c").drop("c")


def merge_twins(gates: DataFrame, portals: DataFrame) -> DataFrame:
    """gate (presence), merged: one id, the lowest, for all presences that portals of cost zero in both directions join; rounds of joins until no id falls."""
    j = joints(portals).where("cost = 0").select("src", "dst")
    j = materialize(j.join(j.select(F.col("dst").alias("src"), F.col("src").alias("dst")), ["src", "dst"], "left_semi"), "twins")
    at = gates.select(presence("geo_id", "gate_id").alias("gate")).withColumn("merged", F.col("gate"))
    while True:
        low = j.join(at, j["dst"] == at["gate"]).groupBy("src").agg(F.min("merged").alias("low"))
        at = materialize(at.join(low, F.col("gate") == F.col("src"), "left").select("gate", F.least("merged", "low").alias("merged"), (F.col("low") < F.col("merged")).alias("fell")), "merged")
        if at.where("fell").isEmpty():
            return at.select("gate", "merged")
        at = at.select("gate", "merged")


def merged_overlay(edges: DataFrame, merged: DataFrame) -> DataFrame:
    """src, dst, cost of the overlay with twins as one node: links between twins go, and of parallel links the cheapest stays."""
    one, two = (merged.select(F.col("gate").alias(c), F.col("merged").alias(f"m_{c}")) for c in ("src", "dst"))
    return edges.select("src", "dst", "cost").join(one, "src").join(two, "dst").where("m_src <> m_dst").groupBy(F.col("m_src").alias("src"), F.col("m_dst").alias("dst")).agg(F.min("cost").alias("cost"))
