"""The overlay of a campus: gates, shortcuts, all gate-to-gate costs, next-map tables."""

from __future__ import annotations

from dataclasses import dataclass

import pandas as pd
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from routeweave.common import kept
from routeweave.model import hierarchy
from routeweave.model.campus import Campus, FlatCampus
from routeweave.overlay import sweep as sw
from routeweave.search.kernel import adjacency, sweep

MOST_EDGES = 2_000_000  # of an overlay that is sent to every worker for complete tables; larger ones only get per-cluster tables


@dataclass(frozen=True)
class Overlay:
    campus: Campus

    def _kept(self, name: str, build) -> DataFrame:
        return kept(self.campus.spark, self.campus.sf_dir, self.campus.prefix + name, build)

    def maps(self) -> DataFrame:
        return self._kept("maps", self.campus.maps)

    def closure(self) -> DataFrame:
        return self._kept("closure", lambda: hierarchy.closure(self.maps()))

    def comps(self) -> DataFrame:
        return self._kept("comps", lambda: hierarchy.side_components(self.campus.portals(), self.maps()))

    def gates(self) -> DataFrame:
        return self._kept("gates", lambda: hierarchy.gates(self.campus.portals(), self.maps()))

    def limited(self) -> DataFrame:
        return self._kept("limited", lambda: sw.climb(self.maps(), self.campus.links(), self.campus.portals(), self.gates()))

    def shortcuts(self) -> DataFrame:
        """geo_id, src, dst (presences), cost, hops: absolute best costs."""
        return self._kept("shortcuts", lambda: sw.descend(self.maps(), self.campus.portals(), self.gates(), self.limited()))

    def edges(self) -> DataFrame:
        """src, dst, cost of the overlay: shortcuts and portals; each is one hop."""
        j = sw.joints(self.campus.portals())
        return self._kept("overlay_edges", lambda: self.shortcuts().select("src", "dst", "cost", F.col("geo_id").alias("src_geo"), F.col("geo_id").alias("dst_geo")).unionByName(j.select("src", "dst", "cost", "src_geo", "dst_geo")))

    def all_pairs(self) -> DataFrame:
        """src, dst, cost, hops, next: best overlay paths between all gates, ties by hops, then the lower next gate. Searches run backwards, one for each target."""

        def build():
            e = self.edges()
            if e.limit(MOST_EDGES + 1).count() > MOST_EDGES:
                raise ValueError("overlay too large for a complete table; select gate-map pairs within a budget instead")
            rows = e.select("src", "dst", "cost").collect()  # size checked above
            sent = self.campus.spark.sparkContext.broadcast(([r[1] for r in rows], [r[0] for r in rows], [r[2] for r in rows]))

            def run(batches):
                back = adjacency(*sent.value)
                for b in batches:
                    out = []
                    for t in b["gate"].tolist():
                        best, pred, _ = sweep(back, t)
                        out += [(s, t, c, h, pred[s]) for s, (c, h) in best.items() if s != t]
                    yield pd.DataFrame(out, columns=["src", "dst", "cost", "hops", "next"])

            g = self.gates().select(sw.presence("geo_id", "gate_id").alias("gate"))
            return g.repartition(16).mapInPandas(run, "src long, dst long, cost long, hops long, next long")

        return self._kept("all_pairs", build)

    def gate_to_map(self) -> DataFrame:
        """src, dst_geo, cost: the cheapest way from a gate to any gate of a map (0 to its own), the bound of informed searches; gates times maps, not gates times gates."""

        def build():
            own = self.gates().select(sw.presence("geo_id", "gate_id").alias("src"), F.col("geo_id").alias("dst_geo"), F.lit(0).cast("long").alias("cost"))
            rows = self.all_pairs().select("src", F.floor(F.col("dst") / sw.PRESENCE).cast("long").alias("dst_geo"), "cost")
            return rows.unionByName(own).groupBy("src", "dst_geo").agg(F.min("cost").alias("cost"))

        return self._kept("gate_to_map", build)

    def next_maps(self) -> DataFrame:
        """src_geo, dst_geo, next_geo: maps that come next on some best (cost, hops) path from a gate of the first map to a gate of the second."""

        def build():
            ap = self.all_pairs().select("src", "dst", "cost", "hops")
            geo = lambda c: F.floor(F.col(c) / sw.PRESENCE).cast("long")
            zero = self.gates().select(sw.presence("geo_id", "gate_id").alias("src")).select("src", F.col("src").alias("dst"), F.lit(0).cast("long").alias("cost"), F.lit(0).cast("long").alias("hops"))
            rest = ap.unionByName(zero).select(F.col("src").alias("y"), "dst", F.col("cost").alias("c2"), F.col("hops").alias("h2"))
            j = sw.joints(self.campus.portals()).select("src", F.col("dst").alias("y"), F.col("cost").alias("w"), "src_geo", F.col("dst_geo").alias("next_geo"))
            return j.join(rest, "y").join(ap, ["src", "dst"]).where("w + c2 = cost AND 1 + h2 = hops").select("src_geo", geo("dst").alias("dst_geo"), "next_geo").distinct()

        return self._kept("next_maps", build)


def overlay(spark, sf_dir: str, hierarchy: str = "tree") -> Overlay:
    """hierarchy: `tree`, or `flat` for all maps under the root."""
    return Overlay({"tree": Campus, "flat": FlatCampus}[hierarchy](spark, sf_dir))
