"""Connected components of a link table by alternating star contraction."""

from __future__ import annotations

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from .workspace import removed, written


#: Links that one task may hold (16 bytes each).
FEW_LINKS = 1_000_000


def _joined(batches):
    """Components of all links of a task, by union with the smaller root."""
    parts = [np.column_stack([b.column(0).to_numpy(), b.column(1).to_numpy()]) for b in batches if b.num_rows]
    if not parts:
        return
    nodes, flat = np.unique(np.concatenate(parts), return_inverse=True)
    root = list(range(len(nodes)))

    def find(x: int) -> int:
        while root[x] != x:
            root[x] = x = root[root[x]]
        return x

    for x, y in flat.reshape(-1, 2).tolist():
        x, y = find(x), find(y)
        root[max(x, y)] = min(x, y)
    comp = nodes[[find(x) for x in range(len(nodes))]]
    yield pa.RecordBatch.from_arrays([pa.array(nodes), pa.array(comp)], names=["node", "comp"])


def connected(links: DataFrame, a: str = "a", b: str = "b", few: int = FEW_LINKS) -> DataFrame:
    """(node, comp) for each node of ``links``; comp is the smallest node reachable.

    Up to ``few`` links are joined in one task; more of them in rounds over the cluster.

    Each round hooks every node to the smallest neighbour on both sides of its links and keeps one
    link per (node, smaller node).  Only aggregates and joins on a node are used, which split or
    pre-aggregate when one node holds a large share of the links; each round is a written table, so
    lost executors cost no more than their part of it.  No links: an empty table.
    """
    spark = links.sparkSession
    edges = links.select(F.greatest(a, b).alias("u"), F.least(a, b).alias("v")).where("u > v").distinct()
    edges, at = written(edges, "edges")
    if edges.count() <= few:
        return written(edges.coalesce(1).mapInArrow(_joined, "node long, comp long"), "labels")[0]
    seal = _seal(edges)
    while seal[0]:
        both = edges.unionAll(edges.select(F.col("v").alias("u"), F.col("u").alias("v")))
        # large star: larger neighbours hook to the smallest of the neighbourhood
        least = both.groupBy("u").agg(F.least(F.min("v"), F.col("u")).alias("m"))
        large = both.where("v > u").join(least, "u").select(F.col("v").alias("u"), F.col("m").alias("v"))
        # small star: smaller neighbours and the node itself hook to the smallest one
        low = large.groupBy("u").agg(F.min("v").alias("m"))
        small = large.join(low, "u").select(F.col("v").alias("u"), F.col("m").alias("v")).unionAll(low.select("u", F.col("m").alias("v")))
        fresh, fresh_at = written(small.where("u > v").distinct(), "edges")
        removed(spark, at)
        edges, at = fresh, fresh_at
        before, seal = seal, _seal(edges)
        if seal == before:
            break
    return edges.select(F.col("u").alias("node"), F.col("v").alias("comp")).unionAll(edges.select(F.col("v").alias("node"), F.col("v").alias("comp")).distinct())


def _seal(edges: DataFrame) -> tuple:
    """Row count and an order-free digest; equal seals mean that a round changed nothing."""
    return tuple(edges.agg(F.count("*"), F.bit_xor(F.xxhash64("u", "v"))).first())
