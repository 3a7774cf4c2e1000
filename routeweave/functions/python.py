"""Functions in Python where columns cannot say it: pandas UDF, grouped aggregate, table function, grouped and cogrouped maps."""

from __future__ import annotations

import pandas as pd
from pyspark.sql import functions as F
from pyspark.sql import types as T
from pyspark.sql.functions import pandas_udf, udtf

from routeweave.operators.relational import Tables, op, spots
from routeweave.search.kernel import adjacency, sweep


@pandas_udf(T.BooleanType())
def in_triangle(x: pd.Series, y: pd.Series) -> pd.Series:
    """Inside the triangle (0, 0), (1000, 0), (0, 1000)."""
    return (x >= 0) & (y >= 0) & (x + y < 1000)


@pandas_udf(T.LongType())
def checksum(v: pd.Series) -> int:
    """Sum of squares modulo a prime: the same for any order of rows."""
    return int(sum(int(x) * int(x) % 1_000_003 for x in v) % 1_000_003)


@udtf(returnType=T.StructType([T.StructField("seq", T.IntegerType()), T.StructField("step", T.LongType())]))
class Unroll:
    """The numbers of a comma-joined list, one a row."""

    def eval(self, steps: str):
        for i, s in enumerate(steps.split(",") if steps else []):
            yield i, int(s)


@op("udf_polygon", "SELECT s_suppkey, x + y < 1000 AS inside FROM (SELECT s_suppkey, (37 * s_suppkey % 1000)::BIGINT AS x, (((CAST(round(100 * s_acctbal) AS BIGINT) % 1000) + 1000) % 1000)::BIGINT AS y FROM supplier)")
def _(t: Tables):
    return spots(t).select("s_suppkey", in_triangle("x", "y").alias("inside"))


@op("udaf_route_checksum", "SELECT l_orderkey, CAST(sum(l_partkey * l_partkey % 1000003) % 1000003 AS BIGINT) AS c FROM lineitem GROUP BY 1")
def _(t: Tables):
    return t.lineitem.groupBy("l_orderkey").agg(checksum("l_partkey").alias("c"))


@op("udtf_route_steps", "SELECT l_orderkey, (row_number() OVER (PARTITION BY l_orderkey ORDER BY l_linenumber, l_partkey) - 1)::INT AS seq, l_partkey AS step FROM lineitem")
def _(t: Tables):
    parts = t.lineitem.groupBy("l_orderkey").agg(F.array_join(F.transform(F.array_sort(F.collect_list(F.struct("l_linenumber", "l_partkey"))), lambda s: s["l_partkey"].cast("string")), ",").alias("steps"))
    parts.createOrReplaceTempView("routeweave_steps")
    t.spark.udtf.register("routeweave_unroll", Unroll)
    return t.spark.sql("SELECT l_orderkey, u.seq, u.step FROM routeweave_steps, LATERAL routeweave_unroll(steps) u")


_HOPS = "SELECT n_regionkey, n_nationkey, row_number() OVER (PARTITION BY n_regionkey ORDER BY n_nationkey) - 1 AS hops FROM nation"


def _chain(rows: list[int]) -> dict:
    return adjacency(rows[:-1], rows[1:], [1] * (len(rows) - 1)) if rows else {}


@op("group_map_kernel", _HOPS)
def _(t: Tables):
    def run(g: pd.DataFrame) -> pd.DataFrame:
        rows = sorted(g["n_nationkey"].tolist())
        best, _, _ = sweep(_chain(rows), rows[0])
        return pd.DataFrame([(g["n_regionkey"].iat[0], n, best[n][1]) for n in rows], columns=["n_regionkey", "n_nationkey", "hops"])

    return t.nation.select("n_regionkey", "n_nationkey").groupBy("n_regionkey").applyInPandas(run, "n_regionkey int, n_nationkey int, hops long")


@op("cogroup_kernel", "SELECT r_regionkey, r_name, count(n_nationkey) AS n FROM region LEFT JOIN nation ON n_regionkey = r_regionkey GROUP BY 1, 2")
def _(t: Tables):
    def run(r: pd.DataFrame, n: pd.DataFrame) -> pd.DataFrame:
        return pd.DataFrame({"r_regionkey": r["k"], "r_name": r["r_name"], "n": len(n)})

    a, b = t.region.select(F.col("r_regionkey").alias("k"), "r_name"), t.nation.select(F.col("n_regionkey").alias("k"), "n_nationkey")
    return a.groupBy("k").cogroup(b.groupBy("k")).applyInPandas(run, "r_regionkey int, r_name string, n long")
