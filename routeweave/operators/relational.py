"""Relational operators around the engine, each as a query on the star tables with the SQL that must give the same rows."""

from __future__ import annotations

from collections.abc import Callable

from pyspark.sql import DataFrame, SparkSession, Window
from pyspark.sql import functions as F

from routeweave.common import pseudo, table

QUERIES: dict[str, Callable[[SparkSession, str], DataFrame]] = {}
SQL: dict[str, str] = {}

MOST_BROADCAST = 100_000  # rows of a side that may be sent to every worker


class Tables:
    def __init__(self, spark: SparkSession, sf_dir: str):
        self.spark, self.sf_dir = spark, sf_dir

    def __getattr__(self, name: str) -> DataFrame:
        return table(self.spark, self.sf_dir, name)


def small(df: DataFrame) -> DataFrame:
    """A broadcast hint only for a side of checked size; a larger one is left to the planner."""
    return F.broadcast(df) if df.limit(MOST_BROADCAST + 1).count() <= MOST_BROADCAST else df


def op(name: str, sql: str | None = None):
    def add(f: Callable[[Tables], DataFrame]):
        QUERIES[name] = lambda spark, sf_dir: f(Tables(spark, sf_dir))
        if sql:
            SQL[name] = sql
        return f

    return add


c = F.col
R2 = lambda x: F.round(x, 2)

# --- scans, projections, filters ------------------------------------------------------------------------------------
op("scan_pruned", "SELECT l_orderkey, l_quantity FROM lineitem")(lambda t: t.lineitem.select("l_orderkey", "l_quantity"))
op("scan_filter_pushdown", "SELECT o_orderkey, o_totalprice FROM orders WHERE o_totalprice > 150000 AND o_orderstatus = 'F'")(lambda t: t.orders.where((c("o_totalprice") > 150000) & (c("o_orderstatus") == "F")).select("o_orderkey", "o_totalprice"))
op("proj_struct_flatten", "SELECT s_suppkey AS k, s_name AS n, s_nationkey + 100 AS g FROM supplier")(lambda t: t.supplier.select(F.struct(c("s_suppkey").alias("k"), c("s_name").alias("n"), (c("s_nationkey") + 100).alias("g")).alias("s")).select("s.*"))
op("proj_case_cast", "SELECT p_partkey, CASE WHEN p_size < 10 THEN 'small' WHEN p_size < 30 THEN 'medium' ELSE 'large' END AS class, CAST(floor(p_retailprice) AS BIGINT) AS whole FROM part")(lambda t: t.part.select("p_partkey", F.when(c("p_size") < 10, "small").when(c("p_size") < 30, "medium").otherwise("large").alias("class"), F.floor("p_retailprice").alias("whole")))
op("filter_predicates", "SELECT p_partkey FROM part WHERE p_size IN (1, 5, 9) OR (p_size BETWEEN 20 AND 25 AND p_name LIKE '%a%')")(lambda t: t.part.where(c("p_size").isin(1, 5, 9) | (c("p_size").between(20, 25) & c("p_name").like("%a%"))).select("p_partkey"))
op("filter_null_safe", "SELECT o_orderkey FROM orders WHERE nullif(o_orderstatus, 'F') IS NOT DISTINCT FROM NULL")(lambda t: t.orders.where(F.nullif(c("o_orderstatus"), F.lit("F")).eqNullSafe(F.lit(None))).select("o_orderkey"))
SPOT = "(37 * s_suppkey % 1000)::BIGINT AS x, (((CAST(round(100 * s_acctbal) AS BIGINT) % 1000) + 1000) % 1000)::BIGINT AS y"


def spots(t: Tables) -> DataFrame:
    return t.supplier.select("s_suppkey", F.pmod(37 * c("s_suppkey"), F.lit(1000)).cast("long").alias("x"), F.pmod(F.round(100 * c("s_acctbal")).cast("long"), F.lit(1000)).alias("y"))


op("filter_box", f"SELECT * FROM (SELECT s_suppkey, {SPOT} FROM supplier) WHERE x BETWEEN 100 AND 600 AND y BETWEEN 200 AND 800")(lambda t: spots(t).where("x BETWEEN 100 AND 600 AND y BETWEEN 200 AND 800"))
op("filter_radius", f"SELECT * FROM (SELECT s_suppkey, {SPOT} FROM supplier) WHERE (x - 500) * (x - 500) + (y - 500) * (y - 500) <= 90000")(lambda t: spots(t).where("(x - 500) * (x - 500) + (y - 500) * (y - 500) <= 90000"))


@op("filter_in_polygon", f"SELECT * FROM (SELECT s_suppkey, {SPOT} FROM supplier) WHERE (((y < 100.5) <> (y < 900.5)) AND x < 800.5) AND NOT (((y < 100.5) <> (y < 900.5)) AND x < 100.5)")
def _(t):
    from routeweave.model.adapters import inside

    ring = F.array(*(F.struct(F.lit(x).alias("x"), F.lit(y).alias("y")) for x, y in ((100.5, 100.5), (800.5, 100.5), (800.5, 900.5), (100.5, 900.5))))
    return spots(t).where(inside(ring, c("x").cast("double"), c("y").cast("double")))


# --- joins ------------------------------------------------------------------------------------------------------------
op("join_broadcast", "SELECT c_custkey, n_name FROM customer JOIN nation ON c_nationkey = n_nationkey")(lambda t: t.customer.join(small(t.nation), c("c_nationkey") == c("n_nationkey")).select("c_custkey", "n_name"))
_OL = "SELECT o_orderkey, count(*) AS n, CAST(sum(l_quantity) AS BIGINT) AS q FROM orders JOIN lineitem ON o_orderkey = l_orderkey GROUP BY 1"
_ol = lambda j: j.groupBy("o_orderkey").agg(F.count("*").alias("n"), F.sum("l_quantity").cast("long").alias("q"))
op("join_shuffle_hash", _OL)(lambda t: _ol(t.lineitem.join(t.orders.hint("shuffle_hash"), c("o_orderkey") == c("l_orderkey"))))
op("join_sort_merge", _OL)(lambda t: _ol(t.lineitem.join(t.orders.hint("merge"), c("o_orderkey") == c("l_orderkey"))))
op("join_nested_loop", "SELECT a.r_regionkey AS a, b.r_regionkey AS b FROM region a JOIN region b ON a.r_name < b.r_name")(lambda t: t.region.select(c("r_regionkey").alias("a"), c("r_name").alias("na")).join(small(t.region.select(c("r_regionkey").alias("b"), c("r_name").alias("nb"))), c("na") < c("nb")).select("a", "b"))
op("join_cross_pairs", "SELECT r_regionkey, n_nationkey FROM region, nation")(lambda t: t.region.crossJoin(small(t.nation)).select("r_regionkey", "n_nationkey"))


@op("join_range_grid", f"WITH s AS (SELECT s_suppkey, {SPOT} FROM supplier) SELECT a.s_suppkey AS a, b.s_suppkey AS b FROM s a JOIN s b ON a.s_suppkey < b.s_suppkey AND abs(a.x - b.x) <= 50 AND abs(a.y - b.y) <= 50 AND (a.x - b.x) * (a.x - b.x) + (a.y - b.y) * (a.y - b.y) <= 2500")
def _(t):
    s = spots(t)
    near = F.explode(F.array(*(F.struct(F.lit(i).alias("i"), F.lit(j).alias("j")) for i in (-1, 0, 1) for j in (-1, 0, 1))))
    a = s.select(c("s_suppkey").alias("a"), "x", "y", near.alias("m")).select("a", "x", "y", (F.floor(c("x") / 50) + c("m.i")).alias("gx"), (F.floor(c("y") / 50) + c("m.j")).alias("gy"))
    b = s.select(c("s_suppkey").alias("b"), c("x").alias("x2"), c("y").alias("y2"), F.floor(c("x") / 50).alias("gx"), F.floor(c("y") / 50).alias("gy"))
    return a.join(b, ["gx", "gy"]).where("a < b AND (x - x2) * (x - x2) + (y - y2) * (y - y2) <= 2500").select("a", "b")


@op("join_asof", "SELECT o_orderkey, max_by(event_id, (ts, event_id)) AS event_id FROM orders LEFT JOIN events ON user_id = o_custkey AND ts <= o_orderdate GROUP BY 1")
def _(t):
    """The last event of the customer at or before the order: one union and one window, no pairs."""
    e = t.events.select(c("user_id").alias("k"), "ts", F.lit(0).alias("side"), "event_id", F.lit(None).cast("long").alias("o_orderkey"))
    o = t.orders.select(c("o_custkey").alias("k"), c("o_orderdate").cast(dict(t.events.dtypes)["ts"]).alias("ts"), F.lit(1).alias("side"), F.lit(None).cast("long").alias("event_id"), "o_orderkey")
    w = Window.partitionBy("k").orderBy("ts", "side", F.asc_nulls_last("event_id"))
    return e.unionByName(o).withColumn("event_id", F.last("event_id", ignorenulls=True).over(w)).where("side = 1").select("o_orderkey", "event_id")


op("join_interval", "SELECT a.event_id AS a, b.event_id AS b FROM events a JOIN events b ON a.user_id = b.user_id AND a.event_type = 'click' AND b.event_type = 'purchase' AND b.ts > a.ts AND b.ts <= a.ts + INTERVAL 1 HOUR")(lambda t: t.events.where("event_type = 'click'").select("user_id", c("event_id").alias("a"), c("ts").alias("ta")).join(t.events.where("event_type = 'purchase'").select("user_id", c("event_id").alias("b"), c("ts").alias("tb")), "user_id").where("tb > ta AND tb <= ta + INTERVAL 1 HOUR").select("a", "b"))
op("join_semi", "SELECT c_custkey FROM customer WHERE EXISTS (SELECT 1 FROM orders WHERE o_custkey = c_custkey)")(lambda t: t.customer.join(t.orders, c("c_custkey") == c("o_custkey"), "left_semi").select("c_custkey"))
op("join_anti", "SELECT c_custkey FROM customer WHERE NOT EXISTS (SELECT 1 FROM orders WHERE o_custkey = c_custkey)")(lambda t: t.customer.join(t.orders, c("c_custkey") == c("o_custkey"), "left_anti").select("c_custkey"))
_SN = "SELECT n_nationkey, s_suppkey FROM nation {} JOIN (SELECT * FROM supplier WHERE s_acctbal > 5000) ON n_nationkey = s_nationkey"
for _kind in ("left", "right", "full"):
    op(f"join_{_kind}", _SN.format(_kind))(lambda t, k=_kind: t.nation.join(t.supplier.where("s_acctbal > 5000"), c("n_nationkey") == c("s_nationkey"), k).select("n_nationkey", "s_suppkey"))
op("join_lateral_neighbours", "SELECT n_nationkey, n_nationkey + d AS other FROM nation, (VALUES (-1), (1), (5)) v(d)")(lambda t: t.nation.select("n_nationkey", F.explode(F.array(F.lit(-1), F.lit(1), F.lit(5))).alias("d")).select("n_nationkey", (c("n_nationkey") + c("d")).alias("other")))
op("join_middle_self", "SELECT a.n_nationkey AS a, b.n_nationkey AS b, count(*) AS n FROM nation a JOIN nation m ON a.n_regionkey = m.n_regionkey JOIN nation b ON m.n_regionkey = b.n_regionkey WHERE a.n_nationkey < m.n_nationkey AND m.n_nationkey < b.n_nationkey GROUP BY 1, 2")(lambda t: t.nation.select("n_regionkey", c("n_nationkey").alias("a")).join(t.nation.select("n_regionkey", c("n_nationkey").alias("m")), "n_regionkey").join(t.nation.select("n_regionkey", c("n_nationkey").alias("b")), "n_regionkey").where("a < m AND m < b").groupBy("a", "b").agg(F.count("*").alias("n")))


@op("join_salted", "SELECT n_name, count(*) AS n FROM customer JOIN nation ON c_nationkey = n_nationkey GROUP BY 1")
def _(t):
    """The large side's rows of a key are dealt to 8 salts, the small side is repeated for each."""
    big = t.customer.withColumn("salt", F.pmod(F.xxhash64("c_custkey"), F.lit(8)))
    side = t.nation.withColumn("salt", F.explode(F.sequence(F.lit(0).cast("long"), F.lit(7).cast("long"))))
    return big.join(side.hint("merge"), [c("c_nationkey") == c("n_nationkey"), big["salt"] == side["salt"]]).groupBy("n_name").agg(F.count("*").alias("n"))


# --- aggregations -----------------------------------------------------------------------------------------------------
op("agg_hash", "SELECT l_returnflag, l_linestatus, count(*) AS n, CAST(sum(l_quantity) AS BIGINT) AS q, min(l_extendedprice) AS lo, max(l_extendedprice) AS hi FROM lineitem GROUP BY 1, 2")(lambda t: t.lineitem.groupBy("l_returnflag", "l_linestatus").agg(F.count("*").alias("n"), F.sum("l_quantity").cast("long").alias("q"), F.min("l_extendedprice").alias("lo"), F.max("l_extendedprice").alias("hi")))
op("agg_min_struct", "SELECT c_nationkey, min_by(c_custkey, (c_acctbal, c_custkey)) AS poorest FROM customer GROUP BY 1")(lambda t: t.customer.groupBy("c_nationkey").agg(F.min(F.struct("c_acctbal", "c_custkey")).alias("m")).select("c_nationkey", c("m.c_custkey").alias("poorest")))
op("agg_distinct_exact", "SELECT o_orderpriority, count(DISTINCT o_custkey) AS n FROM orders GROUP BY 1")(lambda t: t.orders.groupBy("o_orderpriority").agg(F.count_distinct("o_custkey").alias("n")))
op("agg_distinct_sketch")(lambda t: t.lineitem.groupBy("l_returnflag").agg(F.hll_sketch_agg("l_partkey").alias("s")).groupBy().agg(F.hll_sketch_estimate(F.hll_union_agg("s")).alias("n")))
op("agg_percentile", "SELECT event_type, round(quantile_cont(value, 0.5), 4) AS p50, round(quantile_cont(value, 0.9), 4) AS p90 FROM events GROUP BY 1")(lambda t: t.events.groupBy("event_type").agg(F.round(F.percentile("value", 0.5), 4).alias("p50"), F.round(F.percentile("value", 0.9), 4).alias("p90")))
_FLOOR = "FROM customer JOIN nation ON c_nationkey = n_nationkey JOIN region ON n_regionkey = r_regionkey"


def placed(t: Tables) -> DataFrame:
    return t.customer.join(t.nation, c("c_nationkey") == c("n_nationkey")).join(t.region, c("n_regionkey") == c("r_regionkey"))


op("agg_rollup", f"SELECT r_name, n_name, grouping_id(r_name, n_name)::BIGINT AS g, count(*) AS n {_FLOOR} GROUP BY ROLLUP (r_name, n_name)")(lambda t: placed(t).rollup("r_name", "n_name").agg(F.grouping_id().cast("long").alias("g"), F.count("*").alias("n")))
op("agg_cube", f"SELECT r_name, c_mktsegment, grouping_id(r_name, c_mktsegment)::BIGINT AS g, count(*) AS n {_FLOOR} GROUP BY CUBE (r_name, c_mktsegment)")(lambda t: placed(t).cube("r_name", "c_mktsegment").agg(F.grouping_id().cast("long").alias("g"), F.count("*").alias("n")))


@op("agg_grouping_sets", "SELECT p_brand, p_size, count(*) AS n FROM part GROUP BY GROUPING SETS ((p_brand), (p_size), ())")
def _(t):
    t.part.createOrReplaceTempView("routeweave_part")
    return t.spark.sql("SELECT p_brand, p_size, count(*) AS n FROM routeweave_part GROUP BY GROUPING SETS ((p_brand), (p_size), ())")


op("agg_pivot", "SELECT o_orderpriority, count(*) FILTER (o_orderstatus = 'F') AS f, count(*) FILTER (o_orderstatus = 'O') AS o FROM orders WHERE o_orderstatus IN ('F', 'O') GROUP BY 1")(lambda t: t.orders.groupBy("o_orderpriority").pivot("o_orderstatus", ["F", "O"]).agg(F.count(F.lit(1))).select("o_orderpriority", F.coalesce("F", F.lit(0)).alias("f"), F.coalesce("O", F.lit(0)).alias("o")).where("f + o > 0"))
op("agg_unpivot", "SELECT p_partkey, name, value FROM (SELECT p_partkey, p_size::DOUBLE AS size, p_retailprice AS price FROM part) UNPIVOT (value FOR name IN (size, price))")(lambda t: t.part.select("p_partkey", c("p_size").cast("double").alias("size"), c("p_retailprice").alias("price")).unpivot("p_partkey", ["size", "price"], "name", "value"))
op("agg_filtered", "SELECT user_id, count(*) FILTER (event_type = 'click') AS clicks, count(*) FILTER (value > 50) AS big FROM events GROUP BY 1")(lambda t: t.events.groupBy("user_id").agg(F.count_if(c("event_type") == "click").alias("clicks"), F.count_if(c("value") > 50).alias("big")))
op("agg_bool", "SELECT l_suppkey, bool_or(l_discount > 0.09) AS any_high, bool_and(l_quantity > 1) AS all_many FROM lineitem GROUP BY 1")(lambda t: t.lineitem.groupBy("l_suppkey").agg(F.bool_or(c("l_discount") > 0.09).alias("any_high"), F.bool_and(c("l_quantity") > 1).alias("all_many")))
op("agg_topk_frequent", "SELECT l_partkey, count(*) AS n FROM lineitem GROUP BY 1 ORDER BY n DESC, l_partkey LIMIT 20")(lambda t: t.lineitem.groupBy("l_partkey").agg(F.count("*").alias("n")).orderBy(F.desc("n"), "l_partkey").limit(20))
op("agg_ordered_list", "SELECT conv_id, string_agg(role, '>' ORDER BY turn, role) AS roles FROM conversations GROUP BY 1")(lambda t: t.conversations.groupBy("conv_id").agg(F.array_join(F.transform(F.array_sort(F.collect_list(F.struct("turn", "role"))), lambda s: s["role"]), ">").alias("roles")))

# --- windows ----------------------------------------------------------------------------------------------------------
def _by():
    return Window.partitionBy("c_nationkey").orderBy(F.desc("c_acctbal"), "c_custkey")


_BY = "OVER (PARTITION BY c_nationkey ORDER BY c_acctbal DESC, c_custkey)"
op("win_row_number", f"SELECT c_custkey, row_number() {_BY} AS r FROM customer")(lambda t: t.customer.select("c_custkey", F.row_number().over(_by()).alias("r")))
op("win_rank_dense", "SELECT p_partkey, rank() OVER (PARTITION BY p_brand ORDER BY p_size) AS r, dense_rank() OVER (PARTITION BY p_brand ORDER BY p_size) AS d FROM part")(lambda t: t.part.select("p_partkey", F.rank().over(Window.partitionBy("p_brand").orderBy("p_size")).alias("r"), F.dense_rank().over(Window.partitionBy("p_brand").orderBy("p_size")).alias("d")))
op("win_percent_rank", f"SELECT c_custkey, round(percent_rank() {_BY}, 6) AS r, round(cume_dist() {_BY}, 6) AS d FROM customer")(lambda t: t.customer.select("c_custkey", F.round(F.percent_rank().over(_by()), 6).alias("r"), F.round(F.cume_dist().over(_by()), 6).alias("d")))
op("win_ntile", f"SELECT c_custkey, ntile(4) {_BY} AS q FROM customer")(lambda t: t.customer.select("c_custkey", F.ntile(4).over(_by()).alias("q")))
op("win_lag_lead", f"SELECT c_custkey, lag(c_custkey) {_BY} AS prev, lead(c_custkey, 2, 0) {_BY} AS next2 FROM customer")(lambda t: t.customer.select("c_custkey", F.lag("c_custkey").over(_by()).alias("prev"), F.lead("c_custkey", 2, 0).over(_by()).alias("next2")))
op("win_first_last", f"SELECT c_custkey, first_value(c_custkey) {_BY} AS f, last_value(c_custkey) OVER (PARTITION BY c_nationkey ORDER BY c_acctbal DESC, c_custkey ROWS BETWEEN UNBOUNDED PRECEDING AND UNBOUNDED FOLLOWING) AS l FROM customer")(lambda t: t.customer.select("c_custkey", F.first("c_custkey").over(_by()).alias("f"), F.last("c_custkey").over(_by().rowsBetween(Window.unboundedPreceding, Window.unboundedFollowing)).alias("l")))
op("win_nth_value", f"SELECT c_custkey, nth_value(c_custkey, 3) {_BY} AS third FROM customer")(lambda t: t.customer.select("c_custkey", F.nth_value("c_custkey", 3).over(_by()).alias("third")))
op("win_rows_prefix_sum", "SELECT l_orderkey, l_linenumber, CAST(sum(l_quantity) OVER (PARTITION BY l_orderkey ORDER BY l_linenumber) AS BIGINT) AS q FROM lineitem")(lambda t: t.lineitem.select("l_orderkey", "l_linenumber", F.sum("l_quantity").over(Window.partitionBy("l_orderkey").orderBy("l_linenumber")).cast("long").alias("q")))
op("win_range_numeric", "SELECT p_partkey, count(*) OVER (PARTITION BY p_brand ORDER BY p_size RANGE BETWEEN 3 PRECEDING AND 3 FOLLOWING) AS n FROM part")(lambda t: t.part.select("p_partkey", F.count("*").over(Window.partitionBy("p_brand").orderBy("p_size").rangeBetween(-3, 3)).alias("n")))


@op("win_range_interval", "SELECT event_id, count(*) OVER (PARTITION BY user_id ORDER BY ts RANGE BETWEEN INTERVAL 7 DAY PRECEDING AND CURRENT ROW) AS n FROM events")
def _(t):
    t.events.createOrReplaceTempView("routeweave_events")
    return t.spark.sql("SELECT event_id, count(*) OVER (PARTITION BY user_id ORDER BY ts RANGE BETWEEN INTERVAL 7 DAYS PRECEDING AND CURRENT ROW) AS n FROM routeweave_events")


@op("win_gaps_islands", "SELECT l_suppkey, min(d) AS first_day, max(d) AS last_day, count(*) AS days FROM (SELECT l_suppkey, d, d - CAST(row_number() OVER (PARTITION BY l_suppkey ORDER BY d) AS INTEGER) AS island FROM (SELECT DISTINCT l_suppkey, CAST(l_shipdate AS DATE) AS d FROM lineitem)) GROUP BY l_suppkey, island")
def _(t):
    days = t.lineitem.select("l_suppkey", F.to_date("l_shipdate").alias("d")).distinct()
    island = F.date_sub("d", F.row_number().over(Window.partitionBy("l_suppkey").orderBy("d")))
    return days.withColumn("island", island).groupBy("l_suppkey", "island").agg(F.min("d").alias("first_day"), F.max("d").alias("last_day"), F.count("*").alias("days")).drop("island")


# --- order, limits, sets, recursion, subqueries, samples ---------------------------------------------------------------
op("sort_nulls", "SELECT k, row_number() OVER (ORDER BY k NULLS LAST, o_orderkey DESC) AS r FROM (SELECT nullif(o_custkey % 7, 0) AS k, o_orderkey FROM orders WHERE o_orderkey < 500)")(lambda t: t.orders.where("o_orderkey < 500").select(F.nullif(c("o_custkey") % 7, F.lit(0)).alias("k"), "o_orderkey").select("k", F.row_number().over(Window.orderBy(F.asc_nulls_last("k"), F.desc("o_orderkey"))).alias("r")))
op("topk_global", "SELECT o_orderkey, o_totalprice FROM orders ORDER BY o_totalprice DESC, o_orderkey LIMIT 25")(lambda t: t.orders.orderBy(F.desc("o_totalprice"), "o_orderkey").limit(25).select("o_orderkey", "o_totalprice"))
op("topk_per_group", f"SELECT c_nationkey, c_custkey FROM (SELECT *, row_number() {_BY} AS r FROM customer) WHERE r <= 3")(lambda t: t.customer.withColumn("r", F.row_number().over(_by())).where("r <= 3").select("c_nationkey", "c_custkey"))
op("limit_offset", "SELECT p_partkey FROM part ORDER BY p_retailprice DESC, p_partkey LIMIT 10 OFFSET 15")(lambda t: t.part.orderBy(F.desc("p_retailprice"), "p_partkey").offset(15).limit(10).select("p_partkey"))
_NK = "SELECT c_nationkey AS k FROM customer", "SELECT s_nationkey AS k FROM supplier"
_nk = lambda t: (t.customer.select(c("c_nationkey").alias("k")), t.supplier.select(c("s_nationkey").alias("k")))
for _name, _word, _do in (
    ("set_union_all", "UNION ALL", lambda a, b: a.unionByName(b)),
    ("set_union_distinct", "UNION", lambda a, b: a.unionByName(b).distinct()),
    ("set_intersect", "INTERSECT", lambda a, b: a.intersect(b)),
    ("set_intersect_all", "INTERSECT ALL", lambda a, b: a.intersectAll(b)),
    ("set_except", "EXCEPT", lambda a, b: a.where("k <> 3").subtract(b.where("k > 9"))),
    ("set_except_all", "EXCEPT ALL", lambda a, b: a.exceptAll(b)),
):
    op(_name, f"{_NK[0]}{' WHERE c_nationkey <> 3' if _name == 'set_except' else ''} {_word} {_NK[1]}{' WHERE s_nationkey > 9' if _name == 'set_except' else ''}")(lambda t, f=_do: f(*_nk(t)))


@op("recursive_closure", "WITH RECURSIVE m AS (SELECT 0 AS id, CAST(NULL AS BIGINT) AS parent UNION ALL SELECT r_regionkey + 1, 0 FROM region UNION ALL SELECT n_nationkey + 100, n_regionkey + 1 FROM nation), up AS (SELECT id, id AS anc, 0 AS d FROM m UNION ALL SELECT up.id, m.parent, d + 1 FROM up JOIN m ON m.id = up.anc WHERE m.parent IS NOT NULL) SELECT CAST(id AS BIGINT) AS id, CAST(anc AS BIGINT) AS anc, d FROM up")
def _(t):
    from routeweave.model.hierarchy import closure

    one = t.spark.range(1).select(F.lit(0).cast("long").alias("geo_id"), F.lit(None).cast("long").alias("parent_id"))
    maps = one.unionByName(t.region.select((c("r_regionkey") + 1).cast("long").alias("geo_id"), F.lit(0).cast("long").alias("parent_id"))).unionByName(t.nation.select((c("n_nationkey") + 100).cast("long").alias("geo_id"), (c("n_regionkey") + 1).cast("long").alias("parent_id")))
    return closure(maps).select(c("geo_id").alias("id"), c("ancestor_id").alias("anc"), c("distance").alias("d"))


def _sql(name: str, query: str, *views: str, oracle: str | None = None) -> None:
    def run(t: Tables) -> DataFrame:
        q = query
        for v in views:
            getattr(t, v).createOrReplaceTempView(f"routeweave_{v}")
            q = q.replace(f"@{v}", f"routeweave_{v}")
        return t.spark.sql(q)

    plain = oracle or query
    for v in views:
        plain = plain.replace(f"@{v}", v)
    op(name, plain)(run)


_sql("subquery_exists", "SELECT s_suppkey FROM @supplier s WHERE EXISTS (SELECT 1 FROM @lineitem l WHERE l.l_suppkey = s.s_suppkey AND l.l_quantity > 49)", "supplier", "lineitem")
_sql("subquery_scalar", "SELECT c_custkey FROM @customer WHERE c_acctbal > (SELECT avg(c_acctbal) + 3000 FROM @customer)", "customer")
_sql("subquery_in", "SELECT o_orderkey FROM @orders WHERE o_custkey IN (SELECT c_custkey FROM @customer WHERE c_mktsegment = 'BUILDING')", "orders", "customer")
op("sample_md5", "SELECT c_custkey FROM customer ORDER BY md5('9:' || c_custkey), c_custkey LIMIT 30")(lambda t: t.customer.orderBy(F.md5(F.concat(F.lit("9:"), c("c_custkey").cast("string"))), "c_custkey").limit(30).select("c_custkey"))
op("sample_stratified", "SELECT c_custkey FROM customer WHERE ('0x' || substr(md5('4:' || c_custkey), 1, 8))::BIGINT % 100 < CASE c_mktsegment WHEN 'BUILDING' THEN 50 ELSE 10 END")(lambda t: t.customer.where(pseudo(F.concat(F.lit("4:"), c("c_custkey").cast("string")), 100) < F.when(c("c_mktsegment") == "BUILDING", 50).otherwise(10)).select("c_custkey"))

# --- functions --------------------------------------------------------------------------------------------------------
op("fn_string", "SELECT p_partkey, upper(p_name) AS u, length(p_name) AS n, substr(p_name, 2, 3) AS s, split_part(p_name, ' ', 1) AS w, concat_ws('-', p_brand, p_type) AS j, levenshtein(p_name, p_type) AS d, trim(p_name) AS t FROM part")(lambda t: t.part.select("p_partkey", F.upper("p_name").alias("u"), F.length("p_name").cast("long").alias("n"), F.substring("p_name", 2, 3).alias("s"), F.split_part("p_name", F.lit(" "), F.lit(1)).alias("w"), F.concat_ws("-", "p_brand", "p_type").alias("j"), F.levenshtein("p_name", "p_type").cast("long").alias("d"), F.trim("p_name").alias("t")))
op("fn_regexp_links", "SELECT page_id, unnest(regexp_extract_all(html, 'href=\"([^\"]*)\"', 1)) AS href FROM pages")(lambda t: t.pages.select("page_id", F.explode(F.regexp_extract_all("html", F.lit('href="([^"]*)"'), 1)).alias("href")))
op("fn_date", "SELECT o_orderkey, CAST(date_trunc('month', o_orderdate) AS DATE) AS m, datediff('day', CAST('1992-01-01' AS DATE), CAST(o_orderdate AS DATE)) AS d, year(o_orderdate) AS y, dayofweek(o_orderdate) + 1 AS w, last_day(CAST(o_orderdate AS DATE)) AS e FROM orders")(lambda t: t.orders.select("o_orderkey", F.to_date(F.date_trunc("month", "o_orderdate")).alias("m"), F.datediff(F.to_date("o_orderdate"), F.lit("1992-01-01").cast("date")).cast("long").alias("d"), F.year("o_orderdate").cast("long").alias("y"), F.dayofweek("o_orderdate").cast("long").alias("w"), F.last_day("o_orderdate").alias("e")))
op("fn_interval", "SELECT event_id, ts + INTERVAL 90 MINUTE AS later, CAST(floor(epoch(ts) / 3600) AS BIGINT) AS hour_no FROM events")(lambda t: t.events.select("event_id", (c("ts") + F.expr("INTERVAL 90 MINUTES")).alias("later"), F.floor(F.unix_timestamp(c("ts").cast("timestamp")) / 3600).alias("hour_no")))
op("fn_math", "SELECT s_suppkey, CAST(ceil(sqrt(s_suppkey)) AS BIGINT) AS r, abs(s_acctbal) AS a, greatest(s_nationkey, 7) AS g, CAST(floor(s_acctbal / 100) AS BIGINT) AS q, CASE WHEN s_nationkey = 0 THEN NULL ELSE CAST(floor(1000 * (s_acctbal / s_nationkey)) AS BIGINT) END AS d FROM supplier")(lambda t: t.supplier.select("s_suppkey", F.ceil(F.sqrt("s_suppkey")).alias("r"), F.abs("s_acctbal").alias("a"), F.greatest("s_nationkey", F.lit(7)).alias("g"), F.floor(c("s_acctbal") / 100).alias("q"), F.floor(1000 * F.try_divide("s_acctbal", "s_nationkey")).alias("d")))
op("fn_array", "SELECT vec_id, len(embedding) AS n, CAST(round(1000 * embedding[1]) AS BIGINT) AS first, list_contains(list_transform(embedding, lambda x: x > 0), true) AS pos FROM embeddings")(lambda t: t.embeddings.select("vec_id", F.size("embedding").cast("long").alias("n"), F.round(1000 * F.element_at("embedding", 1)).cast("long").alias("first"), F.exists("embedding", lambda x: x > 0).alias("pos")))
op("fn_array_higher_order", "SELECT vec_id, len(list_filter(embedding, lambda x: x > 0)) AS n, list_sum(list_transform(embedding, lambda x: CAST(floor(100 * CAST(x AS DOUBLE)) AS BIGINT)))::BIGINT AS s FROM embeddings")(lambda t: t.embeddings.select("vec_id", F.size(F.filter("embedding", lambda x: x > 0)).cast("long").alias("n"), F.aggregate(F.transform("embedding", lambda x: F.floor(100 * x.cast("double"))), F.lit(0).cast("long"), lambda a, x: a + x).alias("s")))
op("fn_map", "SELECT s_suppkey, s_nationkey * 10 AS time, 5 AS toll, 2 AS n FROM supplier")(lambda t: t.supplier.select("s_suppkey", F.map_from_arrays(F.array(F.lit("time"), F.lit("toll")), F.array(c("s_nationkey") * 10, F.lit(5))).alias("m")).select("s_suppkey", c("m")["time"].alias("time"), F.try_element_at("m", F.lit("toll")).alias("toll"), F.size(F.map_keys("m")).alias("n")))
op("fn_json_props", "SELECT event_id, CAST(json_extract_string(props, '$.k') AS BIGINT) AS k FROM events")(lambda t: t.events.select("event_id", F.from_json("props", "k long")["k"].alias("k")))
op("fn_hash_block", "SELECT c_custkey, ('0x' || substr(md5('b:' || c_custkey), 1, 8))::BIGINT % 64 AS block FROM customer")(lambda t: t.customer.select("c_custkey", pseudo(F.concat(F.lit("b:"), c("c_custkey").cast("string")), 64).alias("block")))
