"""Streams over the event log: windows of demand, sessions, deduplication, joins, decayed state, late rows and live costs."""

from __future__ import annotations

import math
from collections.abc import Callable

import pandas as pd
from pyspark.sql import DataFrame, SparkSession, Window
from pyspark.sql import functions as F
from pyspark.sql.streaming.state import GroupState, GroupStateTimeout

from routeweave.common import scratch_dir, table

QUERIES: dict[str, Callable[[SparkSession, str], DataFrame]] = {}
SQL: dict[str, str] = {}
EVENTS = "event_id long, ts timestamp_ntz, user_id long, event_type string, value double, props string"


def events(spark: SparkSession, sf_dir: str) -> DataFrame:
    """The event files of a folder as a stream, event time with time zone."""
    kind = dict(table(spark, sf_dir, "events").dtypes)["ts"]
    raw = spark.readStream.schema(EVENTS.replace("timestamp_ntz", kind)).option("pathGlobFilter", "events.parquet").parquet(sf_dir)
    return raw.withColumn("ts", F.col("ts").cast("timestamp"))


def drained(stream: DataFrame, mode: str) -> DataFrame:
    """Run over all that is there and give the sink's table: complete results replace each other, appended ones add up. Restarts go on from the checkpoint."""
    import uuid

    spark = stream.sparkSession
    path = f"{scratch_dir(spark)}/sink-{uuid.uuid4().hex}"
    how = "append" if mode == "append" else "overwrite"
    q = stream.writeStream.outputMode(mode).option("checkpointLocation", path + "-log").trigger(availableNow=True).foreachBatch(lambda df, i: df.write.mode(how).parquet(path)).start()
    q.awaitTermination()
    return spark.read.schema(stream.schema).parquet(path)


def stream(name: str, sql: str | None = None):
    def add(f):
        QUERIES[name] = f
        if sql:
            SQL[name] = sql
        return f

    return add


_day = lambda c: F.date_format(c, "yyyy-MM-dd HH:mm:ss")


@stream("stream_tumbling", "SELECT strftime(date_trunc('day', ts), '%Y-%m-%d %H:%M:%S') AS start, event_type, count(*) AS n FROM events GROUP BY ALL")
def tumbling(spark, sf_dir):
    e = events(spark, sf_dir).withWatermark("ts", "1 day")
    return drained(e.groupBy(F.window("ts", "1 day").alias("w"), "event_type").agg(F.count("*").alias("n")).select(_day("w.start").alias("start"), "event_type", "n"), "complete")


@stream("stream_sliding", "SELECT strftime(d, '%Y-%m-%d %H:%M:%S') AS start, count(*) AS n FROM (SELECT unnest(range(date_trunc('day', ts) - INTERVAL 6 DAY, date_trunc('day', ts) + INTERVAL 1 DAY, INTERVAL 1 DAY)) AS d FROM events) GROUP BY 1")
def sliding(spark, sf_dir):
    e = events(spark, sf_dir).withWatermark("ts", "1 day")
    return drained(e.groupBy(F.window("ts", "7 days", "1 day").alias("w")).agg(F.count("*").alias("n")).select(_day("w.start").alias("start"), "n"), "complete")


@stream("stream_session", "SELECT user_id, strftime(min(ts), '%Y-%m-%d %H:%M:%S') AS start, count(*) AS n FROM (SELECT *, sum(new) OVER (PARTITION BY user_id ORDER BY ts, event_id) AS s FROM (SELECT *, CASE WHEN ts - lag(ts) OVER (PARTITION BY user_id ORDER BY ts, event_id) < INTERVAL 6 HOUR THEN 0 ELSE 1 END AS new FROM events)) GROUP BY user_id, s")
def sessions(spark, sf_dir):
    e = events(spark, sf_dir).withWatermark("ts", "1 day")
    return drained(e.groupBy(F.session_window("ts", "6 hours").alias("w"), "user_id").agg(F.count("*").alias("n")).select("user_id", _day("w.start").alias("start"), "n"), "complete")


@stream("stream_dedupe", "SELECT DISTINCT event_id, user_id FROM events")
def dedupe(spark, sf_dir):
    return drained(events(spark, sf_dir).withWatermark("ts", "1 day").dropDuplicatesWithinWatermark(["event_id"]).select("event_id", "user_id"), "append")


@stream("stream_enrich", "SELECT event_id, c_nationkey FROM events JOIN customer ON c_custkey = user_id")
def enrich(spark, sf_dir):
    c = table(spark, sf_dir, "customer").select("c_custkey", "c_nationkey")
    return drained(events(spark, sf_dir).join(c, F.col("user_id") == F.col("c_custkey")).select("event_id", "c_nationkey"), "append")


@stream("stream_interval_join", "SELECT a.event_id AS a, b.event_id AS b FROM events a JOIN events b ON a.user_id = b.user_id AND a.event_type = 'click' AND b.event_type = 'purchase' AND b.ts > a.ts AND b.ts <= a.ts + INTERVAL 1 HOUR")
def interval_join(spark, sf_dir):
    a = events(spark, sf_dir).where("event_type = 'click'").select(F.col("event_id").alias("a"), F.col("user_id").alias("ua"), F.col("ts").alias("ta")).withWatermark("ta", "2 hours")
    b = events(spark, sf_dir).where("event_type = 'purchase'").select(F.col("event_id").alias("b"), F.col("user_id").alias("ub"), F.col("ts").alias("tb")).withWatermark("tb", "2 hours")
    return drained(a.join(b, F.expr("ua = ub AND tb > ta AND tb <= ta + INTERVAL 1 HOUR")).select("a", "b"), "append")


def halves(spark: SparkSession, sf_dir: str) -> str:
    """The events as two files in turn, the later half first, so that the second one comes late."""
    import time
    import uuid

    e = table(spark, sf_dir, "events")
    mid = e.agg(F.percentile_approx(F.col("ts").cast("timestamp").cast("double"), 0.5)).first()[0]
    path = f"{scratch_dir(spark)}/halves-{uuid.uuid4().hex}"
    for late in (False, True):
        side = F.col("ts").cast("timestamp").cast("double") < F.lit(mid)
        e.where(side if late else ~side).coalesce(1).write.mode("append").parquet(path)
        time.sleep(0.05)
    return path


@stream("stream_late_rows")
def late_rows(spark, sf_dir):
    """handling, n: events that pass a stateful step with a watermark of one day (late ones are dropped) and with one of a hundred years."""
    path, kind, out = halves(spark, sf_dir), dict(table(spark, sf_dir, "events").dtypes)["ts"], None
    for name, delay in (("dropped", "1 day"), ("kept", "36500 days")):
        e = spark.readStream.schema(EVENTS.replace("timestamp_ntz", kind)).option("maxFilesPerTrigger", 1).parquet(path).withColumn("ts", F.col("ts").cast("timestamp"))
        counts = drained(e.withWatermark("ts", delay).dropDuplicatesWithinWatermark(["event_id"]).select(F.lit(name).alias("handling"), F.lit(1).cast("long").alias("n")), "append")
        one = counts.groupBy("handling").agg(F.sum("n").alias("n"))
        out = one if out is None else out.unionByName(one)
    return out


HALF_LIFE_S = 7 * 86_400.0
KEEP_S = 30 * HALF_LIFE_S  # a key silent for so long has a demand under a billionth of what it was; its state goes


def decay(key: tuple, batches, state: GroupState):
    """Demand of a key that halves each week, with the time of its last event. The state of a key that stays silent for KEEP_S of event time is removed."""
    if state.hasTimedOut:
        state.remove()
        return
    weight, last = state.get if state.exists else (0.0, 0.0)
    times = sorted(t for b in batches for t in b["t"].tolist())
    for t in times:
        weight = weight * math.pow(0.5, max(0.0, t - last) / HALF_LIFE_S) + 1.0 if last else 1.0
        last = max(last, t)
    state.update((weight, last))
    state.setTimeoutTimestamp(max(int((last + KEEP_S) * 1000), state.getCurrentWatermarkMs() + 1))
    yield pd.DataFrame({"user_id": [key[0]], "demand": [weight]})


@stream("stream_decayed_state")
def decayed_state(spark, sf_dir):
    e = events(spark, sf_dir).withWatermark("ts", "1 day").select("user_id", "ts", F.col("ts").cast("double").alias("t"))
    s = e.groupBy("user_id").applyInPandasWithState(decay, "user_id long, demand double", "w double, t double", "append", GroupStateTimeout.EventTimeTimeout)
    return drained(s.withColumn("demand", F.round("demand", 6)), "append")


@stream("stream_live_costs")
def live_costs(spark, sf_dir):
    """src, dst: jump entries whose best path runs through a gate that purchases of the stream made dearer."""
    import uuid

    from routeweave.cache.tables import paths
    from routeweave.overlay.network import overlay
    from routeweave.overlay.sweep import PRESENCE

    o = overlay(spark, sf_dir)
    gates = o.gates().select((F.col("geo_id") * PRESENCE + F.col("gate_id")).alias("i")).withColumn("no", F.row_number().over(Window.orderBy("i")) - 1)
    on, out = paths(o), f"{scratch_dir(spark)}/stale-{uuid.uuid4().hex}"
    k = F.pmod(F.get_json_object("props", "$.k").cast("long"), F.lit(gates.count()))

    def apply(df: DataFrame, i: int) -> None:
        changed = df.where("event_type = 'purchase' AND value > 95").select(k.alias("no")).distinct().join(gates, "no").select("i")
        on.join(changed, "i", "left_semi").select(F.col("k").alias("src"), F.col("j").alias("dst")).distinct().write.mode("append").parquet(out)

    events(spark, sf_dir).writeStream.option("checkpointLocation", out + "-log").trigger(availableNow=True).foreachBatch(apply).start().awaitTermination()
    return spark.read.schema("src long, dst long").parquet(out).distinct()
