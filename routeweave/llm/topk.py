"""Exact top-k search by inner product: columnar branch and bound.

Vectors become whole numbers, floor(scale * x). Candidates are held dimension by dimension; products are summed block of dimensions by
block, and after each block only candidates stay whose sum so far plus the largest product that the remaining mass (norms of
the dimensions to come) allows can still reach the query's k-th best score. The first block is one matrix product for all queries of a task.

Queries and candidates meet in a grid of candidate shards and query blocks, so no task holds more than SHARD candidates
and BLOCK queries and nothing is broadcast; there are about SPREAD shards for each core where the table allows shards of LEAST candidates. The cells of the first shard come first: each query's
k-th best score among its candidates travels with the query and is the bound from which the other cells start. Each cell gives its best k for each query, and the best k of those are kept.

Defined results: vectors that are null or hold null or non-finite components take no part; only vectors as long as the query are its
candidates; ties go to the smaller id; a repeated id counts as separate candidates except for the query's own id, and asks once, with the smallest of its vectors; extra columns are ignored;
an empty table gives no rows.
"""

from __future__ import annotations

import numpy as np
import pandas as pd
from pyspark.sql import Column, DataFrame, Window
from pyspark.sql import functions as F

from routeweave.llm.common import materialize

SHARD = 65_536
BLOCK = 16_384
LEAST = 4_096
SPREAD = 2
DIMS = 16


def quantized(vectors: DataFrame, scale: int, id_col: str = "vec_id", vec_col: str = "embedding") -> DataFrame:
    """vec_id, v (array of long) of the usable vectors."""
    x = F.col(vec_col)
    whole = F.coalesce(F.forall(x, lambda c: c.isNotNull() & ~F.isnan(c) & (F.abs(c) != F.lit(float("inf")))), F.lit(False))
    return vectors.where(whole & F.col(id_col).isNotNull()).select(F.col(id_col).alias("vec_id"), F.transform(x, lambda c: F.floor(F.lit(scale) * c.cast("double"))).alias("v"))


def matrix(column: pd.Series) -> np.ndarray:
    return np.stack(column.to_numpy()).astype(np.float64)


def best(q_ids: np.ndarray, q: np.ndarray, c_ids: np.ndarray, c: np.ndarray, k: int, floors: np.ndarray) -> list[tuple[int, int, int]]:
    """(query id, candidate id, score): each query's k best of these candidates, but for those under its floor."""
    order = np.argsort(-(np.square(c).mean(0) * np.square(q).mean(0)), kind="stable")
    q, c = q[:, order], np.ascontiguousarray(c[:, order].T)  # dimension by candidate
    n_dim = len(order)
    cuts = [*range(0, n_dim, DIMS), n_dim]
    rest_c = [np.sqrt(np.square(c[cut:]).sum(0)) for cut in cuts[1:]]
    rest_q = [np.sqrt(np.square(q[:, cut:]).sum(1)) for cut in cuts[1:]]
    exact = float(np.abs(q).max(initial=0)) * float(np.abs(c).max(initial=0)) * max(n_dim, 1) < 2.0**52
    whole = None if exact else (q.astype(np.int64), c.astype(np.int64))
    found = []
    step = max(1, 8_000_000 // max(len(c_ids), 1))
    for lo in range(0, len(q_ids), step):
        first = q[lo : lo + step, : cuts[1]] @ c[: cuts[1]] if n_dim else np.zeros((len(q_ids[lo : lo + step]), len(c_ids)))
        for i, part in enumerate(first, lo):
            live = np.flatnonzero(c_ids != q_ids[i])
            part = part[live]
            if not len(live):
                continue
            if whole is not None:  # products too large for whole numbers in doubles: no bounds, 64-bit sums
                part = whole[0][i] @ whole[1][:, live]
            else:
                # a full score of the k most promising candidates is a floor for the k-th best
                near = live[np.argpartition(-part, k - 1)[:k]] if len(live) > k else live
                floor = max(floors[i], np.sort(q[i] @ c[:, near])[-k] if len(near) >= k else -np.inf)
                for b in range(1, len(cuts) - 1):
                    stay = part + rest_q[b - 1][i] * rest_c[b - 1][live] * (1 + 1e-9) + 1e-6 >= floor
                    live, part = live[stay], part[stay]
                    part = part + q[i, cuts[b] : cuts[b + 1]] @ c[cuts[b] : cuts[b + 1]][:, live]
                    if len(part) > k:
                        done = part - rest_q[b][i] * rest_c[b][live] * (1 + 1e-9) - 1e-6
                        floor = max(floor, np.partition(done, -k)[-k])
            top = np.lexsort((c_ids[live], -part))[:k]
            found += [(int(q_ids[i]), int(c_ids[live[t]]), int(part[t])) for t in top]
    return found


def search(vectors: DataFrame, is_query: Column, k: int, scale: int = 256, id_col: str = "vec_id", vec_col: str = "embedding") -> DataFrame:
    """query_id, rank, vec_id, score for every row for which is_query holds, against all other rows."""
    v = quantized(vectors, scale, id_col, vec_col)
    asked = v.where(is_query).groupBy("vec_id").agg(F.min("v").alias("v"))
    n, m = v.count(), asked.count()  # sizes of the grid
    cores = v.sparkSession.sparkContext.defaultParallelism
    shards, blocks = max(1, -(-n // SHARD), min(SPREAD * cores, n // LEAST)), max(1, -(-m // BLOCK))
    place = lambda col, parts: F.pmod(F.xxhash64(col), F.lit(parts)).cast("int")
    dim = F.size("v").alias("dim")
    left = v.select("vec_id", "v", dim, place("vec_id", shards).alias("shard"), F.explode(F.sequence(F.lit(0), F.lit(blocks - 1))).alias("block"))
    right = asked.select("vec_id", "v", dim, place("vec_id", blocks).alias("block"))

    def cell(c: pd.DataFrame, q: pd.DataFrame) -> pd.DataFrame:
        rows = best(q["q_vec_id"].to_numpy(), matrix(q["q_v"]), c["vec_id"].to_numpy(), matrix(c["v"]), k, q["q_floor"].to_numpy()) if len(c) and len(q) else []
        return pd.DataFrame(rows, columns=["query_id", "vec_id", "score"])

    def cells(c: DataFrame, q: DataFrame) -> DataFrame:
        keys = ["shard", "block", "dim"]
        q = q.select(*(F.col(x).alias(f"q_{x}") for x in q.columns))
        return c.groupBy(*keys).cogroup(q.groupBy(*(f"q_{x}" for x in keys))).applyInPandas(cell, "query_id long, vec_id long, score long")

    near = cells(left.where("shard = 0"), right.select("*", F.lit(0).alias("shard"), F.lit(float("-inf")).alias("floor")))
    if shards > 1:
        near = materialize(near, "topk-first")
        floors = near.groupBy("query_id").agg(F.min("score").cast("double").alias("floor"), F.count("*").alias("n")).where(F.col("n") >= k).select(F.col("query_id").alias("vec_id"), "floor")
        others = right.join(floors, "vec_id", "left").withColumn("floor", F.coalesce("floor", F.lit(float("-inf"))))
        near = near.unionByName(cells(left.where("shard > 0"), others.withColumn("shard", F.explode(F.sequence(F.lit(1), F.lit(shards - 1))))))
    best_first = Window.partitionBy("query_id").orderBy(F.desc("score"), "vec_id")
    return near.withColumn("rank", F.row_number().over(best_first).cast("int")).where(F.col("rank") <= k).select("query_id", "rank", "vec_id", "score")
