"""Sources and sinks: CSV and JSON exports, bucketed and partitioned tables, a data source of generated requests."""

from __future__ import annotations

import hashlib
import uuid

from pyspark.sql import functions as F
from pyspark.sql.datasource import DataSource, DataSourceReader, InputPartition

from routeweave.common import scratch_dir
from routeweave.operators.relational import Tables, op


PART_ROWS = 200_000  # request numbers of a partition


class RequestRange(InputPartition):
    def __init__(self, lo: int, hi: int):
        self.lo, self.hi = lo, hi


class RequestReader(DataSourceReader):
    def __init__(self, options: dict):
        self.first, self.n, self.parts, self.seed = int(options.get("first", 0)), int(options.get("n", 5000)), int(options.get("parts", 8)), options.get("seed", "17")

    def partitions(self):
        step, end = max(1, -(-self.n // self.parts)), self.first + self.n
        return [RequestRange(lo, min(lo + step, end)) for lo in range(self.first, end, step)] or [RequestRange(0, 0)]

    def read(self, part: RequestRange):
        for q in range(part.lo, part.hi):
            yield q, *(int(hashlib.md5(f"{self.seed}:{q}:{side}".encode()).hexdigest()[:8], 16) for side in ("src", "dst"))


class RequestSource(DataSource):
    """Repeatable random numbers for the two ends of each request, in ranges of the request number."""

    @classmethod
    def name(cls) -> str:
        return "routeweave_requests"

    def schema(self) -> str:
        return "qid long, src long, dst long"

    def reader(self, schema) -> RequestReader:
        return RequestReader(self.options)


@op("datasource_requests", "SELECT o_orderkey AS qid, ('0x' || substr(md5('17:' || o_orderkey || ':src'), 1, 8))::BIGINT AS src, ('0x' || substr(md5('17:' || o_orderkey || ':dst'), 1, 8))::BIGINT AS dst FROM orders")
def _(t: Tables):
    """A request for each order, numbered by its key."""
    t.spark.dataSource.register(RequestSource)
    orders = t.orders.select(F.col("o_orderkey").cast("long").alias("qid"))
    first, last = orders.agg(F.min("qid"), F.max("qid")).first()
    n = 0 if first is None else last - first + 1
    drawn = t.spark.read.format("routeweave_requests").option("first", first or 0).option("n", n).option("parts", max(8, n // PART_ROWS)).load()
    return orders.join(drawn, "qid", "left")


def _place(t: Tables, name: str) -> str:
    return f"{scratch_dir(t.spark)}/{name}-{uuid.uuid4().hex}"


@op("csv_roundtrip", "SELECT n_nationkey, n_name, n_regionkey FROM nation")
def _(t: Tables):
    path = _place(t, "csv")
    t.nation.select("n_nationkey", "n_name", "n_regionkey").write.option("header", True).csv(path)
    return t.spark.read.schema("n_nationkey int, n_name string, n_regionkey int").option("header", True).csv(path)


@op("json_roundtrip", "SELECT event_id, user_id, props FROM events")
def _(t: Tables):
    path = _place(t, "json")
    t.events.select("event_id", "user_id", "props").write.json(path)
    return t.spark.read.schema("event_id long, user_id long, props string").json(path)


@op("text_scan", "SELECT count(*) AS n FROM region")
def _(t: Tables):
    path = _place(t, "text")
    t.region.select("r_name").write.text(path)
    return t.spark.read.text(path).agg(F.count("*").alias("n"))


@op("bucketed_cache_scan", "SELECT l_suppkey, count(*) AS n FROM lineitem JOIN supplier ON s_suppkey = l_suppkey GROUP BY 1")
def _(t: Tables):
    """Both sides bucketed by the key: the join needs no shuffle."""
    names = [f"routeweave_{x}_{uuid.uuid4().hex[:8]}" for x in ("lines", "supp")]
    t.lineitem.select("l_suppkey").write.bucketBy(8, "l_suppkey").sortBy("l_suppkey").option("path", _place(t, "bucket")).saveAsTable(names[0])
    t.supplier.select("s_suppkey").write.bucketBy(8, "s_suppkey").sortBy("s_suppkey").option("path", _place(t, "bucket")).saveAsTable(names[1])
    a, b = t.spark.table(names[0]), t.spark.table(names[1])
    return a.join(b, F.col("l_suppkey") == F.col("s_suppkey")).groupBy("l_suppkey").agg(F.count("*").alias("n"))


@op("partition_pruned_scan", "SELECT c_custkey FROM customer WHERE c_mktsegment = 'BUILDING'")
def _(t: Tables):
    path = _place(t, "parts")
    t.customer.select("c_custkey", "c_mktsegment").write.partitionBy("c_mktsegment").parquet(path)
    return t.spark.read.schema("c_custkey long, c_mktsegment string").parquet(path).where("c_mktsegment = 'BUILDING'").select("c_custkey")
