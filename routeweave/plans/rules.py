"""Route plans: which maps, edges and jumps a request between two maps may use, compiled to joins.

Rules (each switchable): child - do not enter a child map without the target, unless it is joined sideways to the child that leads there (`safe`) or at all (`as_described`, loses
routes); lca - do not climb above the lowest common ancestor; passing - from an outer gate of a map without the target go to outer gates, siblings or the parent only; next_map - cross only
into maps that come next on some best path; jump - replace a gate's steps by cached costs to the gates of a map that must be passed.
"""

from __future__ import annotations

from collections.abc import Callable
from dataclasses import dataclass
from functools import cache

import pandas as pd
from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

from routeweave.common import materialize
from routeweave.model import hierarchy
from routeweave.overlay.network import Overlay
from routeweave.overlay.sweep import PRESENCE, joints, presence

BLOCKS = 6  # of first and of second maps
PIECE = ["a", "b", "geo", "to", "src", "dst", "cost", "free"]


@dataclass(frozen=True)
class Pruning:
    child: str = "safe"  # 'safe', 'as_described' or 'off'
    lca: bool = True
    passing: bool = True
    next_map: bool = False
    jump: bool = False
    bound: bool = False  # inform the search: the cheapest way from each gate to the target's map


NONE = Pruning("off", False, False)


def slice_maps(o: Overlay, pairs: DataFrame) -> DataFrame:
    """a, b, lca, geo_id: the two chains of maps up to the common one and what is joined sideways to them."""
    t = o.closure()
    common = hierarchy.lca(pairs, t)
    own = lambda side: common.join(t.select(F.col("geo_id").alias(side), F.col("ancestor_id").alias("geo_id")), side)
    depth = o.maps().select("geo_id", "level", "parent_id")
    top = o.maps().select(F.col("geo_id").alias("lca"), F.col("level").alias("top"))
    chain = own("a").unionByName(own("b")).distinct().join(depth, "geo_id").join(top, "lca").where("level >= top AND geo_id <> 0")
    c = o.comps()
    side = chain.where("level > top").join(c, "geo_id").select("a", "b", "lca", "comp").distinct().join(c.withColumnRenamed("geo_id", "g"), "comp").select("a", "b", "lca", F.col("g").alias("geo_id"))
    return chain.select("a", "b", "lca", "geo_id").unionByName(side).distinct()


def all_maps(o: Overlay, pairs: DataFrame) -> DataFrame:
    """Without rules every map stays in the slice."""
    return hierarchy.lca(pairs, o.closure()).join(F.broadcast(o.maps().where("geo_id <> 0").select("geo_id"))).select("a", "b", "lca", "geo_id")


def allowed_steps(o: Overlay, slices: DataFrame, rules: Pruning) -> DataFrame:
    """a, b, src_geo, dst_geo: portals that a request from map a to map b may cross."""
    tree = o.closure()
    touch = o.campus.portals().select("src_geo", "dst_geo").distinct()
    s = slices.select("a", "b", "lca", F.col("geo_id").alias("src_geo")).join(touch, "src_geo").join(slices.select("a", "b", F.col("geo_id").alias("dst_geo")), ["a", "b", "dst_geo"])
    m = o.maps()
    s = s.join(m.select(F.col("geo_id").alias("dst_geo"), F.col("parent_id").alias("dst_parent")), "dst_geo").join(m.select(F.col("geo_id").alias("lca"), F.col("parent_id").alias("above")), "lca", "left")
    up = tree.select(F.col("geo_id").alias("b"), "ancestor_id")
    s = s.join(up.select("b", F.col("ancestor_id").alias("dst_geo"), F.lit(True).alias("dst_holds")), ["b", "dst_geo"], "left").join(up.select("b", F.col("ancestor_id").alias("src_geo"), F.lit(True).alias("src_holds")), ["b", "src_geo"], "left")
    # the component of the child of src_geo that leads to the target
    lead = up.join(m.select(F.col("geo_id").alias("ancestor_id"), F.col("parent_id").alias("src_geo")), "ancestor_id").join(o.comps().select(F.col("geo_id").alias("ancestor_id"), F.col("comp").alias("lead_comp")), "ancestor_id").select("b", "src_geo", "lead_comp")
    s = s.join(lead, ["b", "src_geo"], "left").join(o.comps().select(F.col("geo_id").alias("dst_geo"), F.col("comp").alias("own_comp")), "dst_geo")
    holds = F.coalesce(F.col("dst_holds"), F.lit(False))
    into_child = F.coalesce(F.col("dst_parent") == F.col("src_geo"), F.lit(False))
    keep = F.lit(True)
    if rules.child == "safe":
        keep = keep & (~into_child | holds | F.coalesce(F.col("own_comp") == F.col("lead_comp"), F.lit(False)))
    elif rules.child == "as_described":
        keep = keep & (~into_child | holds)
    if rules.lca:
        keep = keep & ~F.coalesce((F.col("src_geo") == F.col("lca")) & (F.col("dst_geo") == F.col("above")) & (F.col("lca") != 0), F.lit(False))
    s = s.where(keep)
    if rules.next_map:
        n = o.next_maps().select("src_geo", F.col("dst_geo").alias("b"), F.col("next_geo").alias("dst_geo"))
        s = s.join(n, ["src_geo", "b", "dst_geo"], "left_semi")
    return s.select("a", "b", "src_geo", "dst_geo")


def block(a: str, b: str) -> Column:
    """The block of a pair of maps: one of BLOCKS groups of first maps with one of second maps."""
    return F.pmod(F.xxhash64(a), F.lit(BLOCKS)) * BLOCKS + F.pmod(F.xxhash64(b), F.lit(BLOCKS))


def piece(rows: DataFrame, kind: str, **given: str | Column) -> DataFrame:
    """Rows of one kind in the form PIECE; what is not given is 0."""
    col = lambda c: F.col(c) if isinstance(c, str) else c
    return rows.select("block", F.lit(kind).alias("kind"), *(col(given.get(c, F.lit(0))).cast("long").alias(c) for c in PIECE))


def pieces(o: Overlay, pairs: DataFrame, rules: Pruning, links: DataFrame | None = None) -> DataFrame:
    """block, kind and PIECE: the steps that requests from map a to map b may take, in parts that steps_of() puts together.

    A map's links (`link`), shortcuts (`cut`) and portals (`joint`) go once to each block that has a pair with them, not to each pair; `map` and `cross` name the maps and crossings of a pair.
    free: a step that does not pass through a map without the target; in a `map` whether it holds the target.
    """
    pruned = rules.child != "off" or rules.lca
    slices = slice_maps(o, pairs) if pruned else all_maps(o, pairs)
    slices = materialize(slices.withColumn("block", block("a", "b")), "slices")  # read by four joins
    up = o.closure().select(F.col("geo_id").alias("b"), F.col("ancestor_id").alias("geo_id"), F.lit(True).alias("holds"))
    outer = o.gates().where("is_outer").select(presence("geo_id", "gate_id").alias("gate"))
    here = slices.join(up, ["b", "geo_id"], "left").withColumn("holds", F.coalesce("holds", F.lit(False)))
    cut = o.shortcuts().select("geo_id", "src", "dst", "cost").join(outer.select(F.col("gate").alias("src"), F.lit(True).alias("src_outer")), "src", "left").join(outer.select(F.col("gate").alias("dst"), F.lit(True).alias("dst_outer")), "dst", "left")
    cut = slices.select("block", "geo_id").distinct().join(cut, "geo_id")
    local = (links or o.campus.links()).select("geo_id", presence("geo_id", "src").alias("src"), presence("geo_id", "dst").alias("dst"), "cost").join(outer.select(F.col("gate").alias("src"), F.lit(True).alias("src_outer")), "src", "left")
    local = slices.where("geo_id = a OR geo_id = b").select("block", "geo_id").distinct().join(local, "geo_id")
    cross = allowed_steps(o, slices, rules).withColumn("block", block("a", "b"))
    joint = cross.select("block", "src_geo", "dst_geo").distinct().join(joints(o.campus.portals()).select("src_geo", "dst_geo", "src", "dst", "cost"), ["src_geo", "dst_geo"])
    parts = [
        piece(here, "map", a="a", b="b", geo="geo_id", free="holds"),
        piece(cross, "cross", a="a", b="b", geo="src_geo", to="dst_geo"),
        piece(cut, "cut", geo="geo_id", src="src", dst="dst", cost="cost", free=F.col("src_outer").isNull() | F.col("dst_outer").isNotNull()),
        piece(local, "link", geo="geo_id", src="src", dst="dst", cost="cost", free=F.col("src_outer").isNull()),
        piece(joint, "joint", geo="src_geo", to="dst_geo", src="src", dst="dst", cost="cost"),
    ]
    out = parts[0]
    for p in parts[1:]:
        out = out.unionByName(p)
    return out


def by_key(rows: pd.DataFrame, kind: str, keys: list[str], cols: list[str]) -> dict[tuple, list[tuple]]:
    """The columns of a kind's rows by the values of its keys."""
    rows, out = rows[rows["kind"] == kind], {}
    for k, v in zip(zip(*(rows[c].tolist() for c in keys), strict=True), zip(*(rows[c].tolist() for c in cols), strict=True), strict=True):
        out.setdefault(k, []).append(v)
    return out


def steps_of(rows: pd.DataFrame, passing: bool) -> Callable[[int, int], dict[int, list]]:
    """A function of a pair of maps (a, b) that puts its graph together from a block's pieces; what several pairs have in common is built once.

    A step is (target, cost, 1), or what a column `step` holds, with the places of its ends in src and dst. All nodes of the graph are keys, also those that nothing leaves.
    """
    if "step" not in rows:
        rows = rows.assign(step=pd.Series([(d, c, 1) for d, c in zip(rows["dst"].tolist(), rows["cost"].tolist(), strict=True)], rows.index, object))
    maps, crossings = by_key(rows, "map", ["a", "b"], ["geo", "free"]), by_key(rows, "cross", ["a", "b"], ["geo", "to"])
    cuts, joint = by_key(rows, "cut", ["geo"], ["src", "dst", "step", "free"]), by_key(rows, "joint", ["geo", "to"], ["src", "dst", "step"])
    links = dict(list(rows[rows["kind"] == "link"].groupby("geo")))

    @cache
    def local(geo: int, whole: bool) -> dict[int, list]:
        own = links.get(geo, rows[:0])
        own, out = own if whole else own[own["free"] == 1], {}
        for s, step in zip(own["src"].tolist(), own["step"].tolist(), strict=True):
            out.setdefault(s, []).append(step)
        return out | {d: [] for d in own["dst"].tolist() if d not in out}

    def graph(a: int, b: int) -> dict[int, list]:
        out, more = {}, {}
        for geo, holds in maps.get((a, b), ()):
            if geo in (a, b):
                out |= local(geo, bool(holds) or not passing)
            for s, d, step, free in cuts.get((geo,), ()):
                if free or holds or not passing:
                    more.setdefault(s, []).append(step)
                    more.setdefault(d, [])
        for way in crossings.get((a, b), ()):
            for s, d, step in joint.get(way, ()):
                more.setdefault(s, []).append(step)
                more.setdefault(d, [])
        for u, steps in more.items():
            out[u] = out.get(u, []) + steps
        return out

    return graph


def bounds(o: Overlay, pairs: DataFrame) -> DataFrame:
    """a, b, src, cost: what is left at least from each gate of a slice to map b."""
    gates = o.gates().select("geo_id", presence("geo_id", "gate_id").alias("src"))
    return slice_maps(o, pairs.where("a <> b")).select("a", "b", "geo_id").join(gates, "geo_id").join(o.gate_to_map().withColumnRenamed("dst_geo", "b"), ["src", "b"]).select("a", "b", "src", "cost")


def jump_requests(o: Overlay, pairs: DataFrame, selection: DataFrame) -> DataFrame:
    """a, b, src, dst_geo, lookups, accesses: what each gate of a slice asks the cache for: its must-pass maps from the one closest to the target on, up to the first that is selected (dst_geo, else null).

    selection: src, dst_geo. lookups counts the maps asked, accesses their gates. A destination-side map can be jumped to from outside its subtree; a source-side map from inside it.
    """
    tree = o.closure()
    chain = hierarchy.must_pass(pairs, o.maps(), tree, o.comps()).select("a", "b", F.posexplode("chain").alias("pos", "dst_geo"))
    slices = slice_maps(o, pairs).select("a", "b", F.col("geo_id").alias("x_geo"))
    inside = tree.select(F.col("geo_id").alias("x_geo"), F.col("ancestor_id").alias("dst_geo"), F.lit(True).alias("x_in"))
    holds = tree.select(F.col("geo_id").alias("b"), F.col("ancestor_id").alias("dst_geo"), F.lit(True).alias("t_in"))
    starts = tree.select(F.col("geo_id").alias("a"), F.col("ancestor_id").alias("dst_geo"), F.lit(True).alias("s_in"))
    x = slices.join(chain, ["a", "b"]).join(inside, ["x_geo", "dst_geo"], "left").join(holds, ["b", "dst_geo"], "left").join(starts, ["a", "dst_geo"], "left")
    ok = F.when(F.col("s_in") & F.col("t_in").isNull(), F.col("x_in") & (F.col("x_geo") != F.col("dst_geo"))).when(F.col("t_in") & F.col("s_in").isNull(), F.col("x_in").isNull())
    x = x.where(F.coalesce(ok, F.lit(False)))
    held = o.gates().groupBy(F.col("geo_id").alias("dst_geo")).agg(F.count("*").alias("n"))
    gates = o.gates().select(F.col("geo_id").alias("x_geo"), presence("geo_id", "gate_id").alias("src"))
    may = x.join(held, "dst_geo").join(gates, "x_geo").join(selection.select("src", "dst_geo", F.lit(True).alias("there")), ["src", "dst_geo"], "left")
    asked = may.groupBy("a", "b", "src").agg(F.array_sort(F.collect_list(F.struct((-F.col("pos")).alias("order"), "dst_geo", "n", F.coalesce("there", F.lit(False)).alias("there")))).alias("m"))  # as many as the tree has levels, twice
    hit = F.array_position(F.transform("m", lambda s: s["there"]), F.lit(True)).cast("int")
    asked = asked.withColumn("hit", hit).withColumn("upto", F.when(F.col("hit") > 0, F.col("hit")).otherwise(F.size("m")))
    gates_asked = F.aggregate(F.slice("m", F.lit(1), F.col("upto")), F.lit(0).cast("long"), lambda t, s: t + s["n"])
    return materialize(asked.select("a", "b", "src", F.when(F.col("hit") > 0, F.col("m")[F.col("hit") - 1]["dst_geo"]).alias("dst_geo"), F.col("upto").cast("long").alias("lookups"), gates_asked.alias("accesses")), "asks")


def jump_steps(o: Overlay, asks: DataFrame) -> DataFrame:
    """a, b, src, dst, cost: cached steps of the gates that found a map in the cache."""
    rows = o.all_pairs().select("src", "dst", "cost", F.floor(F.col("dst") / PRESENCE).cast("long").alias("dst_geo"))
    return asks.join(rows, ["src", "dst_geo"]).select("a", "b", "src", "dst", "cost")
