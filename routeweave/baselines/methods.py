"""Baselines: gate pairs, materialised point-to-gate costs, black-box maps, fragments of one large graph."""

from __future__ import annotations

from time import perf_counter_ns

import pandas as pd
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from routeweave.common import materialize
from routeweave.overlay.network import Overlay
from routeweave.overlay.sweep import PRESENCE
from routeweave.search.kernel import adjacency, astar, sweep
from routeweave.search.route import timed

LEG = "qid long, gate long, cost long, visited long, micros long"
MIDDLE = "qid long, cost long, pairs long, visited long, micros long"


def local_leg(o: Overlay, requests: DataFrame, side: str, per_gate: bool = False, inside: bool = False) -> DataFrame:
    """qid, gate (presence), cost, visited from the source to its map's gates, or from the gates to the target (reversed links).

    Shortcuts let a leg leave the map where that is cheaper or the only way; `inside` keeps it on the map's own links.
    micros stands in the first row of a search, so that it can be summed up. One search a request for a map that shows its links; per_gate runs one search for each gate, as a black-box map that only tells costs of pairs needs.
    """
    own, geo = ("src", "src_geo") if side == "src" else ("dst", "dst_geo")

    def build() -> DataFrame:
        links = o.campus.links().select("geo_id", "src", "dst", "cost")
        e = links if side == "src" else links.select("geo_id", F.col("dst").alias("src"), F.col("src").alias("dst"), "cost")
        if not inside:
            cuts = o.shortcuts().select("geo_id", (F.col("src") - F.col("geo_id") * PRESENCE).alias("src"), (F.col("dst") - F.col("geo_id") * PRESENCE).alias("dst"), "cost")
            e = e.unionByName(cuts if side == "src" else cuts.select("geo_id", F.col("dst").alias("src"), F.col("src").alias("dst"), "cost"))
        g = o.gates().select("geo_id", F.col("gate_id").alias("dst"), F.lit(-1).cast("long").alias("cost"), F.lit(0).cast("long").alias("src"))
        return e.unionByName(g.select("geo_id", "src", "dst", "cost"))

    e = materialize(build(), "leg") if inside else o._kept(f"leg-{side}", build)  # the same for all requests
    q = materialize(requests.select("qid", F.col(geo).alias("geo_id"), F.col(own).alias("node")), "leg_q")

    def run(key: tuple, q: pd.DataFrame, e: pd.DataFrame) -> pd.DataFrame:
        gates = e.loc[e["cost"] < 0, "dst"].tolist()
        e = e[e["cost"] >= 0]
        graph, rows = adjacency(e["src"].tolist(), e["dst"].tolist(), e["cost"].tolist()), []
        for i, s in zip(q["qid"].tolist(), q["node"].tolist(), strict=True):
            if per_gate:
                for t in gates:
                    r = timed(astar, graph, [s], {t})
                    if r["cost"] is not None:
                        rows.append((i, key[0] * PRESENCE + t, r["cost"], r["visited"], r["micros"]))
            else:
                began = perf_counter_ns()
                best, _, n = sweep(graph, s, gates)
                took = (perf_counter_ns() - began) // 1000
                found = [t for t in gates if t in best]
                rows += [(i, key[0] * PRESENCE + t, best[t][0], n, 0 if k else took) for k, t in enumerate(found)]
        return pd.DataFrame(rows, columns=["qid", "gate", "cost", "visited", "micros"])

    return q.groupBy("geo_id").cogroup(e.groupBy("geo_id")).applyInPandas(run, LEG)


def searched_pairs(o: Overlay, a: DataFrame, b: DataFrame, parts: int = 8) -> DataFrame:
    """qid, cost, pairs, visited, micros: the least sum of two legs and a search of its own on the overlay for each pair of their gates.

    The overlay goes to each of `parts` groups, as in the flat searches: the baseline's way, kept for comparison. A request's legs are as many as its two maps have gates.
    """
    ends = lambda df, name: df.groupBy("qid").agg(F.array_sort(F.collect_list(F.struct("gate", "cost"))).alias(name))
    q = materialize(ends(a, "sa").join(ends(b, "sb"), "qid").withColumn("part", F.pmod(F.xxhash64("qid"), F.lit(parts)).cast("int")), "pairs_q")
    e = o.edges().select("src", "dst", "cost").withColumn("part", F.explode(F.sequence(F.lit(0), F.lit(parts - 1))))

    def run(key: tuple, q: pd.DataFrame, e: pd.DataFrame) -> pd.DataFrame:
        graph, rows = adjacency(e["src"].tolist(), e["dst"].tolist(), e["cost"].tolist()), []
        for i, sa, sb in zip(q["qid"].tolist(), q["sa"], q["sb"], strict=True):
            best, pairs, visited, micros = None, 0, 0, 0
            for s in sa:
                for t in sb:
                    r = timed(astar, graph, [s["gate"]], {t["gate"]})
                    pairs, visited, micros = pairs + 1, visited + r["visited"], micros + r["micros"]
                    if r["cost"] is not None:
                        whole = s["cost"] + r["cost"] + t["cost"]
                        best = whole if best is None else min(best, whole)
            rows.append((i, best, pairs, visited, micros))
        return pd.DataFrame(rows, columns=["qid", "cost", "pairs", "visited", "micros"]).astype({"cost": "Int64"})

    return q.groupBy("part").cogroup(e.groupBy("part")).applyInPandas(run, MIDDLE)


def gate_pairs(o: Overlay, requests: DataFrame, per_gate: bool = True, segments: str = "cached") -> DataFrame:
    """qid, status, cost, pairs, visited, micros: source to its gates, all pairs of gates, gates to the target, and the minimum. The middle is `cached` (the finished table of all pairs) or `search`ed."""
    if segments not in ("cached", "search"):
        raise ValueError("segments is 'cached' or 'search'")
    a, b = materialize(local_leg(o, requests, "src", per_gate), "leg_a"), materialize(local_leg(o, requests, "dst", per_gate), "leg_b")
    if segments == "search":
        best = searched_pairs(o, a, b).withColumnsRenamed({"visited": "mid_visited", "micros": "mid_micros"})
    else:
        ap = o.all_pairs().select("src", "dst", "cost", "hops")
        ties = o.gates().select((F.col("geo_id") * PRESENCE + F.col("gate_id")).alias("src")).select("src", F.col("src").alias("dst"), F.lit(0).cast("long").alias("cost"), F.lit(0).cast("long").alias("hops"))
        mid = ap.unionByName(ties)
        j = a.select("qid", F.col("gate").alias("src"), F.col("cost").alias("c1")).join(b.select("qid", F.col("gate").alias("dst"), F.col("cost").alias("c2")), "qid").join(mid, ["src", "dst"])
        best = j.groupBy("qid").agg(F.min(F.col("c1") + F.col("cost") + F.col("c2")).alias("cost"), F.count("*").alias("pairs")).withColumn("mid_visited", F.lit(0)).withColumn("mid_micros", F.lit(0))
    seen = a.unionByName(b).groupBy("qid").agg((F.sum("visited") if per_gate else F.sum_distinct("visited")).alias("visited"), F.sum("micros").alias("micros"))
    whole = lambda c: (F.coalesce(c, F.lit(0)) + F.coalesce(f"mid_{c}", F.lit(0))).cast("long").alias(c)
    return requests.select("qid").join(best, "qid", "left").join(seen, "qid", "left").select("qid", F.when(F.col("cost").isNull(), "no_path").otherwise("ok").alias("status"), "cost", F.coalesce("pairs", F.lit(0)).alias("pairs"), whole("visited"), whole("micros"))


def point_gates(o: Overlay) -> DataFrame:
    """geo_id, node_id, gate, cost from every point to every gate that it reaches on its map's own links: the complete table, for its size."""
    q = o.campus.nodes().select(F.monotonically_increasing_id().alias("qid"), F.col("node_id").alias("src"), F.col("geo_id").alias("src_geo"))
    q = materialize(q, "points")
    return local_leg(o, q, "src", inside=True).join(q, "qid").select(F.col("src_geo").alias("geo_id"), F.col("src").alias("node_id"), "gate", "cost")


def fragments(flat: DataFrame, nodes: DataFrame) -> DataFrame:
    """part, gates, inner: one large graph cut along the maps' top level; nodes with a link to another part become its gates."""
    part = nodes.groupBy("node_id").agg(F.min("part").alias("part"))
    e = flat.join(part.select(F.col("node_id").alias("src"), F.col("part").alias("ps")), "src").join(part.select(F.col("node_id").alias("dst"), F.col("part").alias("pd")), "dst")
    cut = e.where("ps <> pd")
    gates = cut.select(F.col("ps").alias("part"), F.col("src").alias("node_id")).unionByName(cut.select(F.col("pd").alias("part"), F.col("dst").alias("node_id"))).distinct().groupBy("part").agg(F.count("*").alias("gates"))
    return part.groupBy("part").agg(F.count("*").alias("nodes")).join(gates, "part", "left").select("part", "nodes", F.coalesce("gates", F.lit(0)).alias("gates"))
