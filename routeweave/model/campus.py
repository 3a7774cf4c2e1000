"""The trade campus: a hierarchy of maps built from the star tables (FIXTURES.md F1)."""

from __future__ import annotations

from dataclasses import dataclass
from functools import reduce

from pyspark.sql import DataFrame, SparkSession, Window
from pyspark.sql import functions as F

from routeweave.common import discard, euclid_cost, kept, materialize, pseudo, table
from routeweave.model import adapters

SEGMENTS = ("AUTOMOBILE", "BUILDING", "FURNITURE", "HOUSEHOLD", "MACHINERY")
OBSTACLES = 24
POND = 400  # half a side
SIGHT = 1500  # longest link of a drawing with walls
LINES, SHARES = 5_000_000, 4  # line items from which sales are joined in shares, and the most shares: each reads all of both tables


@dataclass(frozen=True)
class Campus:
    spark: SparkSession
    sf_dir: str

    prefix = ""  # of the names of tables that differ between organisations of one campus

    def _kept(self, name: str, build) -> DataFrame:
        return kept(self.spark, self.sf_dir, name, build)

    def _table(self, name: str) -> DataFrame:
        return table(self.spark, self.sf_dir, name)

    # --- maps -------------------------------------------------------------------------------------------------
    def floors(self) -> DataFrame:
        """f, nation, seg, pos (place among the nation's existing floors)."""
        seg = F.array_position(F.array(*map(F.lit, SEGMENTS)), F.col("c_mktsegment")).cast("long") - 1
        c = self._table("customer").select(F.col("c_nationkey").cast("long").alias("nation"), seg.alias("seg")).where("seg >= 0").distinct()
        order = Window.partitionBy("nation").orderBy("f")
        return c.withColumn("f", 5 * F.col("nation") + F.col("seg")).withColumn("pos", F.row_number().over(order))

    def labels(self) -> DataFrame:
        return self._table("embeddings").where("label IS NOT NULL").select(F.col("label").cast("long").alias("label")).distinct()

    def maps(self) -> DataFrame:
        def rows(df, geo, kind, level, parent, name):
            return df.select(geo.cast("long").alias("geo_id"), F.lit(kind).alias("geo_type"), F.lit(level).alias("level"), parent.cast("long").alias("parent_id"), name.alias("name"), F.lit(False).alias("black_box"))

        one, n = self.spark.range(1), self._table("nation")
        return (
            rows(one, F.lit(0), "root", 0, F.lit(None), F.lit("root"))
            .unionByName(rows(self._table("region"), F.col("r_regionkey") + 1, "network", 1, F.lit(0), F.col("r_name")))
            .unionByName(rows(one, F.lit(50), "network", 1, F.lit(0), F.lit("park")))
            .unionByName(rows(n, F.col("n_nationkey") + 100, "network", 2, F.col("n_regionkey") + 1, F.col("n_name")))
            .unionByName(rows(self.labels(), F.col("label") + 2000, "vector", 2, F.lit(50), F.concat(F.lit("patch"), F.col("label").cast("string"))))
            .unionByName(rows(self.floors(), F.lit(1000) + F.col("f"), "raster", 3, F.col("nation") + 100, F.concat(F.lit("floor"), F.col("f").cast("string"))))
        )

    # --- rasters ----------------------------------------------------------------------------------------------
    def measured(self, fine: bool = False, share: int = 0, shares: int = 1) -> DataFrame:
        """f, x, y, n, v from the sales of each floor, or from one share of the orders. Orders get their floor first, so that line items move once, with nothing but their cell and price."""
        own = lambda name, key: self._table(name).where(F.pmod(F.xxhash64(F.col(key).cast("long")), F.lit(shares)) == share) if shares > 1 else self._table(name)
        seg = F.array_position(F.array(*map(F.lit, SEGMENTS)), F.col("c_mktsegment")).cast("long") - 1
        floor = self._table("customer").select("c_custkey", (5 * F.col("c_nationkey") + seg).alias("f"))
        orders = own("orders", "o_orderkey").select("o_orderkey", "o_custkey").join(floor, F.col("o_custkey") == F.col("c_custkey")).select("o_orderkey", "f")
        x, y = (F.col("l_quantity"), F.round(100 * F.col("l_discount"))) if fine else (F.round(100 * F.col("l_discount")), F.round(100 * F.col("l_tax")))
        lines = own("lineitem", "l_orderkey").select("l_orderkey", x.cast("int").alias("x"), y.cast("int").alias("y"), F.round(100 * F.col("l_extendedprice")).cast("long").alias("v"))
        return lines.join(orders, F.col("l_orderkey") == F.col("o_orderkey")).groupBy("f", "x", "y").agg(F.count("*").alias("n"), F.sum("v").alias("v"))

    def sales(self, fine: bool = False) -> DataFrame:
        """measured(), one share of the orders after the other: what the joins of a share shuffle is gone when the next one begins."""
        shares = min(SHARES, 1 + self._table("lineitem").count() // LINES)
        if shares == 1:
            return self.measured(fine)
        parts = [materialize(self.measured(fine, i, shares), "sales") for i in range(shares)]
        rows = reduce(DataFrame.unionByName, parts)
        whole = materialize(rows.groupBy("f", "x", "y").agg(F.sum("n").alias("n"), F.sum("v").alias("v")), "sales")
        discard(*parts)
        return whole

    def cells(self, fine: bool = False) -> DataFrame:
        def build():
            xs, ys, blocked = ((1, 50), (0, 10), 137) if fine else ((0, 10), (0, 8), OBSTACLES)
            grid = self.floors().select("f").select("f", F.explode(F.sequence(*map(F.lit, xs))).alias("x")).select("f", "x", F.explode(F.sequence(*map(F.lit, ys))).alias("y"))
            full = grid.join(self.sales(fine), ["f", "x", "y"], "left").fillna(0, ["n", "v"])
            rank = F.row_number().over(Window.partitionBy("f").orderBy(F.desc("v"), "x", "y"))
            return full.select((F.lit(1000) + F.col("f")).alias("geo_id"), "x", "y", "n", (rank > blocked).alias("free"), (F.lit(1) + F.pmod("n", F.lit(4))).cast("int").alias("resistance"))

        return self._kept("cells_fine" if fine else "cells", build)

    def cell_id(self):
        return F.lit(100_000_000) + 1000 * (F.col("geo_id") - 1000) + 9 * F.col("x") + F.col("y")

    # --- nodes ------------------------------------------------------------------------------------------------
    def town_nodes(self) -> DataFrame:
        """node_id, nation, x, y, name, rank (0 for the nation node, then its suppliers by key)."""
        n = self._table("nation").select((F.col("n_nationkey") + 300_000_000).cast("long").alias("node_id"), F.col("n_nationkey").cast("long").alias("nation"), F.pmod(191 * F.col("n_nationkey"), F.lit(1000)).cast("long").alias("x"), F.pmod(83 * F.col("n_nationkey"), F.lit(1000)).cast("long").alias("y"), F.col("n_name").alias("name"), F.lit(0).alias("rank"))
        key = F.col("s_suppkey")
        s = self._table("supplier").select((key + 200_000_000).cast("long").alias("node_id"), F.col("s_nationkey").cast("long").alias("nation"), F.pmod(37 * key, F.lit(1000)).cast("long").alias("x"), F.pmod(F.round(100 * F.col("s_acctbal")).cast("long"), F.lit(1000)).cast("long").alias("y"), F.col("s_name").alias("name"), F.row_number().over(Window.partitionBy("s_nationkey").orderBy("s_suppkey")).alias("rank"))
        return n.unionByName(s)

    def exits(self) -> DataFrame:
        n = self._table("nation").select(F.col("n_nationkey").cast("long").alias("nation"), F.col("n_regionkey").cast("long").alias("region"))
        return self.town_nodes().where("rank <= 2").join(n, "nation")

    def patch_nodes(self) -> DataFrame:
        e = self._table("embeddings").where("label IS NOT NULL")
        at = lambda i: F.round(10000 * F.element_at("embedding", i).cast("double")).cast("long")
        return e.select((F.col("vec_id") + 500_000_000).alias("node_id"), F.col("label").cast("long").alias("label"), at(1).alias("x"), at(2).alias("y"), F.col("vec_id").cast("string").alias("name"))

    def nodes(self) -> DataFrame:
        def build():
            cols = ["node_id", "geo_id", "kind", "x", "y", "name"]
            cells = self.cells().where("free").select(self.cell_id().alias("node_id"), "geo_id", F.lit("cell").alias("kind"), F.col("x").cast("long"), F.col("y").cast("long"), F.lit(None).cast("string").alias("name"))
            town = self.town_nodes().select("node_id", (F.col("nation") + 100).alias("geo_id"), F.lit("town").alias("kind"), "x", "y", "name")
            exits = self.exits().select("node_id", (F.col("region") + 1).alias("geo_id"), F.lit("exit").alias("kind"), "x", "y", "name")
            patch = self.patch_nodes().select("node_id", (F.col("label") + 2000).alias("geo_id"), F.lit("point").alias("kind"), "x", "y", "name")
            park = self.labels().select((F.col("label") + 510_000_000).alias("node_id"), F.lit(50).cast("long").alias("geo_id"), F.lit("park").alias("kind"), F.col("label").alias("x"), F.lit(0).cast("long").alias("y"), F.concat(F.lit("park"), F.col("label").cast("string")).alias("name"))
            return cells.unionByName(town).unionByName(exits).unionByName(patch).unionByName(park).select(cols)

        return self._kept("nodes", build)

    # --- links ------------------------------------------------------------------------------------------------
    def raster_links(self, fine: bool = False) -> DataFrame:
        return adapters.raster_to_links(self.cells(fine).withColumn("node_id", self.cell_id()))

    @staticmethod
    def ring(points: DataFrame, by: str, order: str) -> DataFrame:
        """Neighbours in a closed ring, both directions: by, src, dst and their places."""
        w = Window.partitionBy(by).orderBy(order)
        whole = w.rowsBetween(Window.unboundedPreceding, Window.unboundedFollowing)
        p = F.struct("node_id", "x", "y")
        nxt = points.select(by, p.alias("p"), F.coalesce(F.lead(p).over(w), F.first(p).over(whole)).alias("q")).where("p.node_id <> q.node_id")
        return nxt.select(by, "p", "q").unionByName(nxt.select(by, F.col("q").alias("p"), F.col("p").alias("q"))).distinct()

    @staticmethod
    def priced(pairs: DataFrame, geo) -> DataFrame:
        cost = euclid_cost(F.col("p.x"), F.col("p.y"), F.col("q.x"), F.col("q.y"))
        return pairs.select(geo.alias("geo_id"), F.col("p.node_id").alias("src"), F.col("q.node_id").alias("dst"), cost.alias("cost"))

    def nation_links(self) -> DataFrame:
        return self.priced(self.ring(self.town_nodes(), "nation", "rank"), F.col("nation") + 100)

    def region_links(self) -> DataFrame:
        e = self.exits().select("region", "nation", F.struct("node_id", "x", "y").alias("p"))
        f = e.select("region", F.col("nation").alias("other"), F.col("p").alias("q"))
        return self.priced(e.join(f, "region").where("abs(nation - other) = 5"), F.col("region") + 1)

    def patch_links(self) -> DataFrame:
        return adapters.nearest_links(self.patch_nodes(), "label", 4, F.col("label") + 2000)

    def patch_shapes(self) -> DataFrame:
        """label, kind, ring: in each drawing a wall from its first point to its last, and a square pond around the origin."""
        xy = F.struct("x", "y")
        wall = self.patch_nodes().groupBy("label").agg(F.array(F.min_by(xy, "node_id"), F.max_by(xy, "node_id")).alias("ring")).select("label", F.lit("line").alias("kind"), "ring")
        corner = lambda x, y: F.struct(F.lit(x * POND).cast("long").alias("x"), F.lit(y * POND).cast("long").alias("y"))
        pond = self.labels().select("label", F.lit("polygon").alias("kind"), F.array(corner(-1, -1), corner(1, -1), corner(1, 1), corner(-1, 1)).alias("ring"))
        return wall.unionByName(pond)

    def visible_links(self) -> DataFrame:
        return adapters.visible_links(self.patch_nodes(), self.patch_shapes(), "label", 4, F.col("label") + 2000, SIGHT)

    def park_links(self) -> DataFrame:
        ring = self.ring(self.labels().select(F.lit(1).alias("one"), (F.col("label") + 510_000_000).alias("node_id"), F.lit(0).alias("x"), F.lit(0).alias("y"), "label"), "one", "label")
        return ring.select(F.lit(50).cast("long").alias("geo_id"), F.col("p.node_id").alias("src"), F.col("q.node_id").alias("dst"), F.lit(100).cast("long").alias("cost"))

    def links(self) -> DataFrame:
        def build():
            parts = [self.raster_links(), self.nation_links(), self.region_links(), self.patch_links(), self.park_links()]
            out = parts[0]
            for p in parts[1:]:
                out = out.unionByName(p)
            return out

        return self._kept("links", build)

    # --- joints -----------------------------------------------------------------------------------------------
    def stair_cells(self) -> DataFrame:
        """f, nation, pos, low, high: the lowest and highest free cell of each floor."""
        ends = self.cells().where("free").groupBy("geo_id").agg(F.min(self.cell_id()).alias("low"), F.max(self.cell_id()).alias("high"))
        return self.floors().join(ends, F.col("geo_id") == F.col("f") + 1000).select("f", "nation", "pos", "low", "high")

    def portals(self) -> DataFrame:
        def build():
            s = self.stair_cells()
            up = s.select("nation", "pos", F.col("f").alias("f0"), F.array("low", "high").alias("a"))
            nxt = s.select("nation", (F.col("pos") - 1).alias("pos"), F.col("f").alias("f1"), F.array("low", "high").alias("b"))
            steps = up.join(nxt, ["nation", "pos"]).select("f0", "f1", F.explode(F.arrays_zip("a", "b")).alias("ab"))
            part = lambda df, a, b, ga, gb, cost, kind: df.select(a.alias("src_gate"), b.alias("dst_gate"), ga.cast("long").alias("src_geo"), gb.cast("long").alias("dst_geo"), F.lit(cost).cast("long").alias("cost"), F.lit(kind).alias("kind"))
            a, b, g0, g1 = F.col("ab.a"), F.col("ab.b"), F.col("f0") + 1000, F.col("f1") + 1000
            stairs = part(steps, a, b, g0, g1, 150, "side").unionByName(part(steps, b, a, g1, g0, 100, "side"))
            doors = s.where("pos IN (1, 3)").select("f", "nation", F.explode(F.when(F.col("pos") == 1, F.array("low", "high")).otherwise(F.array("high"))).alias("cell"))
            town = F.col("nation") + 300_000_000
            door = part(doors, F.col("cell"), town, F.col("f") + 1000, F.col("nation") + 100, 20, "up").unionByName(part(doors, town, F.col("cell"), F.col("nation") + 100, F.col("f") + 1000, 20, "down"))
            e = self.exits()
            twin = part(e, F.col("node_id"), F.col("node_id"), F.col("nation") + 100, F.col("region") + 1, 0, "twin").unionByName(part(e, F.col("node_id"), F.col("node_id"), F.col("region") + 1, F.col("nation") + 100, 0, "twin"))
            r = e.where("rank = 0 AND nation < 5").select("nation", "region")
            r2 = r.select(F.pmod(F.col("nation") - 1, F.lit(5)).alias("nation"), F.col("nation").alias("n2"), F.col("region").alias("r2"))
            rr = r.join(r2, "nation")
            x, y, gx, gy = F.col("nation") + 300_000_000, F.col("n2") + 300_000_000, F.col("region") + 1, F.col("r2") + 1
            regions = part(rr, x, y, gx, gy, 300, "side").unionByName(part(rr, y, x, gy, gx, 350, "side"))
            low = self.patch_nodes().groupBy("label").agg(F.min("node_id").alias("cell"))
            pn = F.col("label") + 510_000_000
            patch = part(low, F.col("cell"), pn, F.col("label") + 2000, F.lit(50), 10, "up").unionByName(part(low, pn, F.col("cell"), F.lit(50), F.col("label") + 2000, 10, "down"))
            first = e.where("rank = 0 AND nation = 0").select("node_id", "region").join(self.labels().where("label = 0"))
            park = part(first, F.lit(510_000_000).cast("long"), F.col("node_id"), F.lit(50), F.col("region") + 1, 500, "side").unionByName(part(first, F.col("node_id"), F.lit(510_000_000).cast("long"), F.col("region") + 1, F.lit(50), 500, "side"))
            return stairs.unionByName(door).unionByName(twin).unionByName(regions).unionByName(patch).unionByName(park)

        return self._kept("portals", build)

    def flat_links(self) -> DataFrame:
        """All maps as one graph: src, dst, cost (twins are one node, so their joints vanish)."""
        p = self.portals().where("src_gate <> dst_gate").select(F.col("src_gate").alias("src"), F.col("dst_gate").alias("dst"), "cost")
        return self._kept("flat_links", lambda: self.links().select("src", "dst", "cost").unionByName(p).groupBy("src", "dst").agg(F.min("cost").alias("cost")))

    # --- requests ---------------------------------------------------------------------------------------------
    def requests(self, n: int, seed: int = 17) -> DataFrame:
        """Uniform over maps, then over nodes; the two maps differ."""

        def build():
            nodes = self.nodes()
            geos = nodes.groupBy("geo_id").agg(F.count("*").alias("k"))
            g = geos.withColumn("i", F.row_number().over(Window.orderBy("geo_id")) - 1)
            m = g.count()
            place = nodes.withColumn("j", F.row_number().over(Window.partitionBy("geo_id").orderBy("node_id")) - 1)
            key = lambda what: F.concat_ws(":", F.lit(str(seed)), F.col("qid").cast("string"), F.lit(what))
            q = self.spark.range(n).withColumnRenamed("id", "qid").withColumn("si", pseudo(key("sg"), m)).withColumn("di", F.pmod(F.col("si") + 1 + pseudo(key("dg"), m - 1), F.lit(m)))
            for side in ("s", "d"):
                gg = g.select(F.col("i").alias(f"{side}i"), F.col("geo_id").alias(f"{side}_geo"), F.col("k").alias(f"{side}k"))
                q = q.join(F.broadcast(gg), f"{side}i").withColumn(f"{side}j", pseudo(key(f"{side}n"), F.col(f"{side}k")))
                q = q.join(place.select(F.col("geo_id").alias(f"{side}_geo"), F.col("j").alias(f"{side}j"), F.col("node_id").alias(f"{side}_node")), [f"{side}_geo", f"{side}j"])
            return q.select("qid", F.col("s_node").alias("src"), F.col("d_node").alias("dst"), F.col("s_geo").alias("src_geo"), F.col("d_geo").alias("dst_geo"))

        return self._kept(f"requests-{n}-{seed}", build)


class FlatCampus(Campus):
    """The same maps without a tree: each is a child of the root, and every portal joins siblings."""

    prefix = "flat-"

    def maps(self) -> DataFrame:
        inner = F.col("geo_id") != 0
        return super().maps().withColumn("level", inner.cast("int")).withColumn("parent_id", F.when(inner, F.lit(0).cast("long")))

    def portals(self) -> DataFrame:
        return super().portals().withColumn("kind", F.lit("side"))


@dataclass(frozen=True)
class GrownCampus(Campus):
    """The campus with an outdoor network `times` as large: each link of towns and regions becomes a chain of that many links of the same cost in all.

    Gates, portals and best costs stay, so methods can be compared by size alone. Ids hold 100,000 links a map and 10 pieces a link.
    """

    times: int = 1

    @property
    def prefix(self) -> str:
        return f"grown{self.times}-"

    def _kept(self, name: str, build) -> DataFrame:
        return super()._kept(self.prefix + name if name in ("links", "flat_links") else name, build)

    def links(self) -> DataFrame:
        if not 1 <= self.times <= 10:
            raise ValueError("times is 1 to 10")

        def build():
            plain = Campus(self.spark, self.sf_dir).links()
            outdoor = plain.where("geo_id < 1000 AND geo_id <> 50")
            first = F.lit(700_000_000) + F.col("geo_id") * 1_000_000 + 10 * F.row_number().over(Window.partitionBy("geo_id").orderBy("src", "dst", "cost"))
            piece, k = F.col("piece"), F.lit(self.times)
            at = lambda n: F.when(n == 0, F.col("src")).when(n == k, F.col("dst")).otherwise(F.col("first") + n)
            cost = F.floor(F.col("cost") * (piece + 1) / k) - F.floor(F.col("cost") * piece / k)
            chain = outdoor.withColumn("first", first).withColumn("piece", F.explode(F.sequence(F.lit(0), k - 1)))
            return plain.where("NOT (geo_id < 1000 AND geo_id <> 50)").unionByName(chain.select("geo_id", at(piece).cast("long").alias("src"), at(piece + 1).cast("long").alias("dst"), cost.cast("long").alias("cost")))

        return self._kept("links", build)
