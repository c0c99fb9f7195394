"""Connected components of an edge table, by alternating star contraction.

A table of at most ONE_TASK_EDGES edges, counted first, is done by one task in bounded memory. Beyond that every round is two aggregations and two joins on thin integer rows. No node's neighbours are gathered in a list and
nothing but two counters reaches the driver, so hubs and long chains only cost rounds, never memory.
"""

from __future__ import annotations

import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from noisyrank.plans.scratch import Stored


#: Edges, of 16 bytes each, that one task may take on.
ONE_TASK_EDGES = 500_000


def _union_find(batches):
    root: dict[int, int] = {}
    for batch in batches:
        for a, b in zip(batch.column(0).to_pylist(), batch.column(1).to_pylist(), strict=True):
            a, b = root.setdefault(a, a), root.setdefault(b, b)
            while root[a] != a:
                root[a] = a = root[root[a]]
            while root[b] != b:
                root[b] = b = root[root[b]]
            root[max(a, b)] = min(a, b)
    nodes = sorted(root)  # a node's parent is smaller, so its root is known when it is reached
    for n in nodes:
        root[n] = root[root[n]]
    yield pa.RecordBatch.from_arrays([pa.array(nodes, pa.int64()), pa.array([root[n] for n in nodes], pa.int64())], names=["node", "root"])


def _large_star(edges: DataFrame) -> DataFrame:
    """Link each node's larger neighbours to the smallest node in its neighbourhood."""
    both = edges.select(F.col("hi").alias("node"), F.col("lo").alias("peer")).unionByName(edges.select(F.col("lo").alias("node"), F.col("hi").alias("peer")))
    least = both.groupBy("node").agg(F.least(F.col("node"), F.min("peer")).alias("least"))
    return both.where("peer > node").join(least, "node").select(F.col("peer").alias("hi"), F.col("least").alias("lo")).distinct()


def _small_star(edges: DataFrame) -> DataFrame:
    """Link each node's smaller neighbours, and the node, to the smallest of them."""
    least = edges.groupBy("hi").agg(F.min("lo").alias("least"))
    moved = edges.join(least, "hi").where("lo <> least").select(F.col("lo").alias("hi"), F.col("least").alias("lo"))
    return moved.unionByName(least.select("hi", F.col("least").alias("lo"))).distinct()


def connected_components(edges: DataFrame, src: str = "src", dst: str = "dst", max_rounds: int = 60, one_task_edges: int = ONE_TASK_EDGES) -> DataFrame:
    """(node, root) for each node that has an edge; root is the smallest node of its component.

    Self-loops and repeated edges are ignored, rows with a null end take no part, and an empty table gives an empty
    result. Nodes without an edge are their own roots and don't appear.
    """
    a, b = F.col(src), F.col(dst)
    now = Stored(edges.where(a.isNotNull() & b.isNotNull() & (a != b)).select(F.greatest(a, b).alias("hi"), F.least(a, b).alias("lo")).distinct(), "components")
    if now.df.count() <= one_task_edges:
        ends = now.df.select(F.col("hi").cast("long"), F.col("lo").cast("long"))
        return Stored(ends.coalesce(1).mapInArrow(_union_find, "node long, root long"), "components").df
    mark = None
    for _ in range(max_rounds):
        then = Stored(_small_star(_large_star(now.df)), "components")
        now.drop()
        now = then
        seen = now.df.agg(F.count("*"), F.coalesce(F.bit_xor(F.xxhash64("hi", "lo")), F.lit(0))).first()
        if tuple(seen) == mark or seen[0] == 0:
            break
        mark = tuple(seen)
    else:
        raise RuntimeError(f"components did not settle in {max_rounds} rounds")
    return now.df.select(F.col("hi").alias("node"), F.col("lo").alias("root")).unionByName(now.df.select(F.col("lo").alias("node"), F.col("lo").alias("root")).distinct())
