"""Connected components of links held in a DataFrame: local contraction, then rounds of hooking to the smallest neighbour."""

from __future__ import annotations

from collections.abc import Iterator

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from routeweave.llm.common import discard, freeing, materialize

MAX_ROUNDS = 60
CHUNK = 500_000


def contract(links: DataFrame) -> DataFrame:
    """links(v, u) -> v, u: the same connection with at most one row for each node in a stretch of CHUNK links of a partition."""

    def spanning(pairs: list[np.ndarray]) -> pa.RecordBatch:
        both = np.concatenate(pairs, 1)
        nodes, ids = np.unique(both, return_inverse=True)  # sorted, so the smaller number is the smaller node
        up = list(range(len(nodes)))
        for a, b in ids.reshape(both.shape).T.tolist():
            while up[a] != a:
                up[a] = a = up[up[a]]
            while up[b] != b:
                up[b] = b = up[up[b]]
            if a < b:
                up[b] = a
            else:
                up[a] = b
        for x in range(len(up)):  # roots are smaller than their nodes
            up[x] = up[up[x]]
        top = nodes[up] if up else nodes
        hit = top != nodes
        return pa.RecordBatch.from_arrays([pa.array(nodes[hit], pa.int64()), pa.array(top[hit], pa.int64())], ["v", "u"])

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        held: list[np.ndarray] = []
        for batch in batches:
            held.append(np.stack([batch.column("v").to_numpy(), batch.column("u").to_numpy()]))
            if sum(x.shape[1] for x in held) > CHUNK:
                yield spanning(held)
                held = []
        if held:
            yield spanning(held)

    return links.mapInArrow(freeing(run), "v long, u long")


def unsettled(e: DataFrame) -> bool:
    """Whether some node has two edges, or an edge to a node that has one itself."""
    ends = e.select(F.col("v").alias("x"), F.lit(1).alias("down"), F.lit(0).alias("top")).unionByName(e.select(F.col("u").alias("x"), F.lit(0).alias("down"), F.lit(1).alias("top")))
    return not ends.groupBy("x").agg(F.sum("down").alias("down"), F.max("top").alias("top")).where("down > 1 OR (down = 1 AND top = 1)").isEmpty()


def components(links: DataFrame, name: str = "components") -> DataFrame:
    """links(a, b) -> node, root: the smallest node that each linked node reaches.

    Links are contracted within partitions first. Then two steps alternate on edges kept as (node, smaller neighbour): link every larger neighbour to a node's smallest
    one, then every smaller one. The smallest neighbours come from aggregations whose map sides combine; they are written before the join, so that both sides of it are plain exchanges
    and a node with very many links is split over tasks by the adaptive skew join. The number of rounds grows with the logarithm of the longest chain. Each round's tables lie in
    the shared folder and go when the next one is there.
    """
    e = materialize(contract(links.select(F.col("a").alias("v"), F.col("b").alias("u"))), name)
    for _ in range(MAX_ROUNDS):
        if not unsettled(e):
            return e.select(F.col("v").alias("node"), F.col("u").alias("root"))
        both = e.select(F.col("u").alias("x"), F.col("v").alias("y")).unionByName(e.select(F.col("v").alias("x"), F.col("u").alias("y")))
        low = materialize(both.groupBy("x").agg(F.min("y").alias("m")).select("x", F.least("x", "m").alias("m")), name)
        large = materialize(contract_free(both.where("y > x").join(low, "x").select(F.col("y").alias("v"), F.col("m").alias("u"))), name)
        discard(e, low)
        low = materialize(large.groupBy("v").agg(F.min("u").alias("m")), name)
        small = large.join(low, "v")
        e = materialize(contract(small.select("v", F.col("m").alias("u")).unionByName(small.where("u <> m").select(F.col("u").alias("v"), F.col("m").alias("u")))), name)
        discard(large, low)
    raise RuntimeError("components did not settle")


def contract_free(edges: DataFrame) -> DataFrame:
    """Distinct edges without loops."""
    return edges.where("u < v").distinct()
