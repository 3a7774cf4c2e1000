"""The tree of maps: closure, lowest common ancestors, gates, validity, chains of maps a route must pass."""

from __future__ import annotations

from pyspark.sql import DataFrame
from pyspark.sql import functions as F

MAX_LEVELS = 16


def closure(maps: DataFrame) -> DataFrame:
    """geo_id, ancestor_id, distance; each map is its own ancestor at distance 0."""
    maps.select("geo_id", "parent_id").createOrReplaceTempView("routeweave_maps")
    return maps.sparkSession.sql(
        """WITH RECURSIVE up AS (
             SELECT geo_id, geo_id AS ancestor_id, 0 AS distance FROM routeweave_maps
             UNION ALL
             SELECT up.geo_id, m.parent_id, up.distance + 1 FROM up JOIN routeweave_maps m ON m.geo_id = up.ancestor_id WHERE m.parent_id IS NOT NULL
           ) SELECT geo_id, ancestor_id, distance FROM up"""
    )


def lca(pairs: DataFrame, tree: DataFrame) -> DataFrame:
    """a, b, lca: the common ancestor with the least distance."""
    x = tree.select(F.col("geo_id").alias("a"), "ancestor_id", "distance")
    y = tree.select(F.col("geo_id").alias("b"), "ancestor_id", F.col("distance").alias("d2"))
    return pairs.join(x, "a").join(y, ["b", "ancestor_id"]).groupBy("a", "b").agg(F.min_by("ancestor_id", "distance").alias("lca"))


def gates(portals: DataFrame, maps: DataFrame) -> DataFrame:
    """gate_id, geo_id, is_outer: a gate is outer if it leads to a map that is no child of its own."""
    parent = maps.select(F.col("geo_id").alias("dst_geo"), "parent_id")
    ends = portals.select("src_gate", "src_geo", "dst_geo").unionByName(portals.select(F.col("dst_gate").alias("src_gate"), F.col("dst_geo").alias("src_geo"), F.col("src_geo").alias("dst_geo")))
    return ends.join(parent, "dst_geo").groupBy(F.col("src_gate").alias("gate_id"), F.col("src_geo").alias("geo_id")).agg(F.bool_or(~F.col("parent_id").eqNullSafe(F.col("src_geo"))).alias("is_outer"))


def violations(portals: DataFrame, maps: DataFrame) -> DataFrame:
    """Portals between maps that are neither parent and child nor siblings."""
    a = maps.select(F.col("geo_id").alias("src_geo"), F.col("parent_id").alias("pa"))
    b = maps.select(F.col("geo_id").alias("dst_geo"), F.col("parent_id").alias("pb"))
    return portals.join(a, "src_geo").join(b, "dst_geo").where("NOT (coalesce(pa = pb, false) OR coalesce(pa = dst_geo, false) OR coalesce(pb = src_geo, false))").drop("pa", "pb")


def map_graph(portals: DataFrame) -> DataFrame:
    """a, b, n, two_way: which maps touch, by how many portals, and whether both ways."""
    p = portals.groupBy(F.least("src_geo", "dst_geo").alias("a"), F.greatest("src_geo", "dst_geo").alias("b")).agg(F.count("*").alias("n"), (F.count_distinct("src_geo") == 2).alias("two_way"))
    return p


def side_components(portals: DataFrame, maps: DataFrame) -> DataFrame:
    """geo_id, comp: siblings joined by side portals share the smallest id (both directions count)."""
    from routeweave.common import materialize

    e = portals.where("kind = 'side'").select(F.col("src_geo").alias("a"), F.col("dst_geo").alias("b"))
    e = e.unionByName(e.select(F.col("b").alias("a"), F.col("a").alias("b"))).distinct()
    lab = maps.select("geo_id", F.col("geo_id").alias("comp"))
    while True:
        near = e.join(lab, F.col("b") == F.col("geo_id")).groupBy("a").agg(F.min("comp").alias("m"))
        nxt = materialize(lab.join(near, F.col("geo_id") == F.col("a"), "left").select("geo_id", F.least("comp", F.coalesce("m", "comp")).alias("comp"), (F.coalesce("m", "comp") < F.col("comp")).alias("moved")), "side")
        lab = nxt.select("geo_id", "comp")
        if not nxt.where("moved").limit(1).count():
            return lab


def must_pass(pairs: DataFrame, maps: DataFrame, tree: DataFrame, comps: DataFrame) -> DataFrame:
    """a, b, chain: maps that every route from a to b passes, in order, without the root.

    The ancestors of a below the common one; the common one itself unless its two children on the way are joined by side portals; the ancestors of b down to b.
    """
    common = lca(pairs, tree).join(maps.select(F.col("geo_id").alias("lca"), F.col("level").alias("lca_level")), "lca")
    up = lambda side: common.join(tree.select(F.col("geo_id").alias(side), "ancestor_id"), side).join(maps.select(F.col("geo_id").alias("ancestor_id"), "level"), "ancestor_id").where("level > lca_level").groupBy("a", "b").agg(F.array_sort(F.collect_list(F.struct("level", F.col("ancestor_id").alias("g")))).alias(f"down_{side}"))
    c = common.join(up("a"), ["a", "b"], "left").join(up("b"), ["a", "b"], "left")
    c = c.withColumn("ha", F.try_element_at("down_a", F.lit(1))["g"]).withColumn("hb", F.try_element_at("down_b", F.lit(1))["g"])
    c = c.join(comps.select(F.col("geo_id").alias("ha"), F.col("comp").alias("ca")), "ha", "left").join(comps.select(F.col("geo_id").alias("hb"), F.col("comp").alias("cb")), "hb", "left")
    ids = lambda side: F.coalesce(F.transform(f"down_{side}", lambda s: s["g"]), F.array().cast("array<long>"))
    through = (F.col("lca") != 0) & ~F.coalesce(F.col("ca") == F.col("cb"), F.lit(False))
    return c.select("a", "b", F.concat(F.reverse(ids("a")), F.when(through, F.array("lca")).otherwise(F.array().cast("array<long>")), ids("b")).alias("chain"))
