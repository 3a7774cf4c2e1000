"""Gate-to-map cost caches: complete and partial jump tables, layout, and the utility that decides what to keep.

benefit(i, j) = reach x effort: how many gates' best paths to j run through i, times the gates visited to find the path from i to j without a cache.
"""

from __future__ import annotations

import uuid
from itertools import count

from pyspark.sql import DataFrame, Window
from pyspark.sql import functions as F

from routeweave.common import discard, kept, materialize, pseudo, scratch_dir
from routeweave.overlay.network import Overlay
from routeweave.overlay.sweep import PRESENCE

ENTRY_BYTES = 16  # cost and key; each stored hop takes 8 more


def geo(col: str):
    return F.floor(F.col(col) / PRESENCE).cast("long")


def effort_exact(o: Overlay, sources: DataFrame | None = None) -> DataFrame:
    """src, dst, effort (of the sources only, if given): gates settled by an uninformed search from src until dst, dst included: the rank of dst by (cost, hops, gate), plus one for src."""
    w = Window.partitionBy("src").orderBy("cost", "hops", "dst")
    pairs = o.all_pairs() if sources is None else o.all_pairs().join(sources, "src", "left_semi")
    return pairs.select("src", "dst", (F.row_number().over(w) + 1).cast("long").alias("effort"))


def effort_sampled(o: Overlay, per_side: int = 2, seed: int = 3) -> DataFrame:
    """src, dst, effort, fallback: sampled pairs of gates for each ordered pair of maps; others get the mean of their maps, else of all samples (fallback 1)."""
    order = F.md5(F.concat_ws(":", F.lit(str(seed)), F.col("gate").cast("string")))
    gates = o.all_pairs().select(F.col("src").alias("gate")).distinct()
    pick = gates.withColumn("g", geo("gate")).withColumn("r", F.row_number().over(Window.partitionBy("g").orderBy(order, "gate"))).where(F.col("r") <= per_side).select("gate")
    s = effort_exact(o, pick.withColumnRenamed("gate", "src")).join(pick.withColumnRenamed("gate", "dst"), "dst", "left_semi").select("src", "dst", F.col("effort").alias("own"), geo("src").alias("sg"), geo("dst").alias("dg"))
    mean = s.groupBy("sg", "dg").agg(F.sum("own").alias("t"), F.count("*").alias("c"))
    whole = s.agg(F.sum("own").alias("tt"), F.count("*").alias("cc"))
    pairs = o.all_pairs().select("src", "dst", geo("src").alias("sg"), geo("dst").alias("dg"))
    j = pairs.join(s.select("src", "dst", "own"), ["src", "dst"], "left").join(mean, ["sg", "dg"], "left").join(F.broadcast(whole))
    est = F.coalesce(F.col("own"), F.floor(F.col("t") / F.col("c")), F.floor(F.col("tt") / F.col("cc"))).cast("long")
    return j.select("src", "dst", est.alias("effort"), F.when(F.col("own").isNull() & F.col("t").isNull(), 1).otherwise(0).alias("fallback"))


def paths(o: Overlay) -> DataFrame:
    """k, j, i, pos: gate i is at place pos (0 for k) of the best path from k to j (without j), by following the next gates."""

    def build():
        nxt = o.all_pairs().select("src", "dst", "next")
        walk = nxt.select(F.col("src").alias("k"), F.col("dst").alias("j"), F.array("src").alias("path"), F.col("next").alias("at"))
        for r in count():
            on = walk.where("at <> j").join(nxt.select(F.col("src").alias("at"), F.col("dst").alias("j"), F.col("next").alias("n2")), ["at", "j"])
            moved = on.select("k", "j", F.concat("path", F.array("at")).alias("path"), F.col("n2").alias("at"))
            walk = materialize(walk.where("at = j").unionByName(moved), "paths") if r % 3 == 2 else walk.where("at = j").unionByName(moved)
            if r % 3 == 2 and not walk.where("at <> j").limit(1).count():
                break
        return walk.select("k", "j", F.posexplode("path").alias("pos", "i"))

    return kept(o.campus.spark, o.campus.sf_dir, getattr(o.campus, "prefix", "") + "paths", build)


def reach(o: Overlay) -> DataFrame:
    """src, dst, reach: size of src's subtree in the best-path tree into dst."""
    return paths(o).groupBy(F.col("i").alias("src"), F.col("j").alias("dst")).agg(F.count("*").alias("reach"))


def reach_any_end(o: Overlay) -> DataFrame:
    """src, dst, reach: best paths to any target that contain the stretch from src to dst (the naive form)."""
    p = paths(o)
    ends = o.all_pairs().select(F.col("src").alias("k"), F.col("dst").alias("j"))
    whole = p.select("k", "j", "i", "pos").unionByName(ends.select("k", "j", F.col("j").alias("i"), F.lit(1 << 20).alias("pos")))
    return whole.join(whole.select("k", "j", F.col("i").alias("b"), F.col("pos").alias("pb")), ["k", "j"]).where("pos < pb").groupBy(F.col("i").alias("src"), F.col("b").alias("dst")).agg(F.count("*").alias("reach"))


def benefit(o: Overlay, effort: DataFrame | None = None, uses: DataFrame | None = None) -> DataFrame:
    """src, dst, benefit; uses (src, dst, uses) weighs pairs, 1 where a pair is not named."""
    b = reach(o).join(effort if effort is not None else effort_exact(o), ["src", "dst"]).select("src", "dst", (F.col("reach") * F.col("effort")).alias("benefit"))
    if uses is None:
        return b
    return b.join(uses, ["src", "dst"], "left").select("src", "dst", (F.col("benefit") * F.coalesce("uses", F.lit(1))).alias("benefit"))


def benefit_history(o: Overlay, demand: DataFrame, base_weight: int = 1) -> DataFrame:
    """src, dst, benefit: over all gates whose path to dst runs through src, (base weight + their demand) x (effort - 1)."""
    weight = paths(o).join(demand.select(F.col("src").alias("k"), F.col("dst").alias("j"), "uses"), ["k", "j"], "left").groupBy(F.col("i").alias("src"), F.col("j").alias("dst")).agg(F.sum(F.lit(base_weight) + F.coalesce("uses", F.lit(0))).alias("w"))
    return weight.join(effort_exact(o), ["src", "dst"]).select("src", "dst", (F.col("w") * F.greatest(F.col("effort") - 1, F.lit(0))).alias("benefit"))


def pair_benefit(o: Overlay, b: DataFrame) -> DataFrame:
    """src, dst_geo, benefit, bytes of each gate-map pair: a gate with all gates of a map it reaches."""
    size = o.all_pairs().select("src", "dst", (F.lit(ENTRY_BYTES) + 8 * F.col("hops")).alias("bytes"))
    return b.join(size, ["src", "dst"]).groupBy("src", geo("dst").alias("dst_geo")).agg(F.sum("benefit").cast("long").alias("benefit"), F.sum("bytes").cast("long").alias("bytes"))


def within_budget(ranked: DataFrame, budget: int, order: list, overflow: str = "stop") -> DataFrame:
    """The first rows in order whose bytes fit; `skip` also takes later rows that still fit after one that does not.

    A round of `skip` takes all rows up to the first that does not fit and goes on with the later ones that are small enough for what is left. Rows of that size or more
    are then out, so there are no more rounds than different sizes.
    """
    if overflow != "skip":
        return running(ranked, order).where(F.col("used") <= budget)
    path, rest, left = f"{scratch_dir(ranked.sparkSession)}/fitting-{uuid.uuid4().hex}", ranked, budget
    while True:
        rows = materialize(running(rest, order), "running")
        taken = rows.where(F.col("used") <= left)
        taken.select(*ranked.columns).write.mode("append").parquet(path)
        spent = taken.agg(F.sum("bytes")).first()[0] or 0
        rest = rows.where((F.col("used") > left) & (F.col("bytes") <= left - spent)).select(*ranked.columns)
        left -= spent
        if not rest.limit(1).count():
            return ranked.sparkSession.read.schema(ranked.schema).parquet(path)


def running(ranked: DataFrame, order: list) -> DataFrame:
    """The rows with `used`, the bytes up to each in the order. The sum has two levels: sums of ranges of the order are added up first, so no task holds all rows."""
    spread = materialize(ranked.repartitionByRange(16, *order).sortWithinPartitions(*order).withColumn("part", F.spark_partition_id()), "ranked")
    sums = spread.groupBy("part").agg(F.sum("bytes").alias("t"))
    before = sums.withColumn("before", F.coalesce(F.sum("t").over(Window.orderBy("part").rowsBetween(Window.unboundedPreceding, -1)), F.lit(0))).select("part", "before")  # one row a range
    w = Window.partitionBy("part").orderBy(*order).rowsBetween(Window.unboundedPreceding, 0)
    return spread.join(F.broadcast(before), "part").withColumn("used", F.col("before") + F.sum("bytes").over(w)).drop("part", "before")


def knapsack_exact(items: list[tuple[int, int]], budget: int) -> tuple[int, tuple[int, ...]]:
    """(benefit, places) of the best set of (bytes, benefit) items within the budget: the 0-1 optimum that greedy selections are held against, for tiny cases.

    Keeps the sums of sets that no other set beats in both bytes and benefit.
    """
    best: list[tuple[int, int, tuple[int, ...]]] = [(0, 0, ())]  # by bytes, with rising benefit
    for i, (size, gain) in enumerate(items):
        more = sorted(best + [(b + size, g + gain, (*at, i)) for b, g, at in best if b + size <= budget], key=lambda x: (x[0], -x[1], x[2]))
        best = []
        for x in more:
            if not best or x[1] > best[-1][1]:
                best.append(x)
    return best[-1][1:]


def full_bytes(o: Overlay) -> int:
    return o.all_pairs().agg(F.sum(F.lit(ENTRY_BYTES) + 8 * F.col("hops"))).first()[0] or 0


def select_static(o: Overlay, budget: int, b: DataFrame | None = None, rank_by: str = "benefit", overflow: str = "stop") -> DataFrame:
    p = pair_benefit(o, b if b is not None else benefit(o))
    key = F.desc("benefit") if rank_by == "benefit" else F.desc(F.col("benefit") / F.col("bytes"))
    return within_budget(p, budget, [key, F.col("src"), F.col("dst_geo")], overflow)


def select_random(o: Overlay, budget: int, seed: int = 5) -> DataFrame:
    p = pair_benefit(o, benefit(o)).withColumn("h", F.md5(F.concat_ws(":", F.lit(str(seed)), F.col("src").cast("string"), F.col("dst_geo").cast("string"))))
    return within_budget(p, budget, [F.col("h"), F.col("src"), F.col("dst_geo")]).drop("h")


def select_mfu(o: Overlay, budget: int, demand: DataFrame) -> DataFrame:
    uses = demand.groupBy("src", geo("dst").alias("dst_geo")).agg(F.sum("uses").alias("uses"))
    p = pair_benefit(o, benefit(o)).join(uses, ["src", "dst_geo"], "left").withColumn("uses", F.coalesce("uses", F.lit(0)))
    return within_budget(p, budget, [F.desc("uses"), F.col("src"), F.col("dst_geo")])


def select_incremental(o: Overlay, budget: int, batch: int = 8, clip: bool = True) -> DataFrame:
    """Greedy with re-scoring: after each batch, the effort of (i, j) falls by that of the farthest gate on its path whose pair with j is cached.

    batch = 1 is the exact greedy; larger batches trade a little value for rounds. A round takes an eighth of the pairs that still fit
    at their mean size, `batch` at least, so its scores are fresh; rounds end when the next pair does not fit.
    """
    eff = materialize(effort_exact(o), "effort")
    on_path = materialize(paths(o).select(F.col("k").alias("src"), F.col("j").alias("dst"), "i", "pos"), "on_path")
    r = materialize(reach(o), "reach")
    chosen = o.campus.spark.createDataFrame([], "src long, dst_geo long, bytes long")
    spent = 0
    while True:
        cut = on_path.join(chosen.select(F.col("src").alias("i"), F.col("dst_geo").alias("g")), "i").where(F.col("g") == geo("dst")).groupBy("src", "dst").agg(F.max_by("i", "pos").alias("k"))
        less = cut.join(eff.select(F.col("src").alias("k"), "dst", F.col("effort").alias("saved")), ["k", "dst"]).select("src", "dst", "saved")
        residual = F.col("effort") - F.coalesce("saved", F.lit(0))
        score = eff.join(less, ["src", "dst"], "left").join(r, ["src", "dst"]).select("src", "dst", (F.col("reach") * (F.greatest(residual, F.lit(0)) if clip else residual)).alias("benefit"))
        p = materialize(pair_benefit(o, score).join(chosen.select("src", "dst_geo"), ["src", "dst_geo"], "left_anti"), "scored")  # read three times
        mean = p.agg(F.avg("bytes")).first()[0]
        if mean is None:
            discard(p)
            break
        order = [F.desc("benefit"), F.col("src"), F.col("dst_geo")]
        size = max(batch, int((budget - spent) / mean / 8)) if batch > 1 else 1
        top = within_budget(p.orderBy(*order).limit(size), budget - spent, order)
        before, chosen = chosen, materialize(chosen.unionByName(top.select("src", "dst_geo", "bytes")), "chosen")
        discard(p, *([before] if spent else []))
        now = chosen.agg(F.sum("bytes")).first()[0] or 0
        if now == spent:
            break
        spent = now
    discard(eff, on_path, r)
    return chosen


def objective(o: Overlay, selection: DataFrame) -> DataFrame:
    """value, bytes, pairs of a selection under plain benefits."""
    return pair_benefit(o, benefit(o)).join(selection.select("src", "dst_geo"), ["src", "dst_geo"], "left_semi").agg(F.sum("benefit").alias("value"), F.sum("bytes").alias("bytes"), F.count("*").alias("pairs"))


def demand(o: Overlay, requests: DataFrame, found: DataFrame) -> DataFrame:
    """src, dst, uses: each gate visited by a request asks for all gates of its target map's top must-pass map (here the target map itself)."""
    seen = found.where("status = 'ok'").select("qid", F.explode("steps").alias("src")).join(requests.select("qid", "dst_geo"), "qid")
    rows = o.all_pairs().select("src", "dst", geo("dst").alias("dst_geo"))
    return seen.join(rows, ["src", "dst_geo"]).groupBy("src", "dst").agg(F.count("*").alias("uses"))


def event_demand(o: Overlay, events: DataFrame) -> DataFrame:
    """src, dst, uses from an event log: user u and key k stand for the gates with those numbers, modulo their count."""
    g = o.gates().select((F.col("geo_id") * PRESENCE + F.col("gate_id")).alias("gate")).withColumn("i", F.row_number().over(Window.orderBy("gate")) - 1)
    n = g.count()
    e = events.select(F.pmod(F.col("user_id"), F.lit(n)).alias("si"), F.pmod(F.get_json_object("props", "$.k").cast("long"), F.lit(n)).alias("di")).where("di IS NOT NULL AND si IS NOT NULL")
    return e.join(F.broadcast(g.select(F.col("i").alias("si"), F.col("gate").alias("src"))), "si").join(F.broadcast(g.select(F.col("i").alias("di"), F.col("gate").alias("dst"))), "di").where("src <> dst").groupBy("src", "dst").agg(F.count("*").alias("uses"))


def jump_cache(o: Overlay, selection: DataFrame | None = None, block_rows: int = 64) -> DataFrame:
    """src, dst, dst_geo, cost, hops, block_no: rows of the selected pairs (all without a selection), in row-major blocks clustered by target map."""
    rows = o.all_pairs().select("src", "dst", geo("dst").alias("dst_geo"), "cost", "hops")
    if selection is not None:
        rows = rows.join(selection.select("src", "dst_geo"), ["src", "dst_geo"], "left_semi")
    place = F.row_number().over(Window.partitionBy("src").orderBy("dst_geo", "dst")) - 1
    return rows.withColumn("block_no", F.floor(place / block_rows).cast("long"))


def jump_hops(o: Overlay, selection: DataFrame) -> DataFrame:
    """src, dst, hops: what a partial cache stores for a selected pair: the gates up to the first one whose pair with dst is selected too, or dst."""
    p = paths(o).where("pos > 0").select(F.col("k").alias("src"), F.col("j").alias("dst"), "i", "pos").unionByName(o.all_pairs().select("src", "dst", F.col("dst").alias("i"), F.lit(1 << 20).alias("pos")))
    sel = selection.select("src", "dst_geo")
    p = p.withColumn("dst_geo", geo("dst")).join(sel, ["src", "dst_geo"], "left_semi")
    p = p.join(sel.select(F.col("src").alias("i"), "dst_geo", F.lit(1).alias("hit")), ["i", "dst_geo"], "left")
    stop = p.where("hit = 1 OR i = dst").groupBy("src", "dst").agg(F.min("pos").alias("stop"))
    return p.join(stop, ["src", "dst"]).where("pos <= stop").groupBy("src", "dst").agg(F.transform(F.array_sort(F.collect_list(F.struct("pos", "i"))), lambda s: s["i"]).alias("hops"))


def write_cache(rows: DataFrame, name: str, buckets: int = 8) -> DataFrame:
    """Bucketed by source gate, sorted by (source, target map, target): a request reads one bucket's neighbouring rows."""
    rows.write.mode("overwrite").bucketBy(buckets, "src").sortBy("src", "dst_geo", "dst").saveAsTable(name)
    return rows.sparkSession.table(name)
