"""Connected components of an edge table, without a driver-side graph.

Alternating star contraction: each round points neighbourhoods at their
smallest member, so the number of rounds grows with the logarithm of a
component's diameter.  A round is two aggregations that combine on the map
side; hubs with any number of neighbours are never collected into a list.
"""

from __future__ import annotations

from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from widetrees.llm.common import cut_lineage


def _large_star(edges: DataFrame) -> DataFrame:
    """Point every larger neighbour of a node at the smallest of its closed neighbourhood."""
    both = edges.union(edges.select(F.col("v").alias("u"), F.col("u").alias("v")))
    low = both.groupBy("u").agg(F.least(F.col("u"), F.min("v")).alias("m"))
    return both.join(low, "u").where("v > u").select(F.col("v").alias("u"), F.col("m").alias("v")).where("u <> v").distinct()


def _small_star(edges: DataFrame) -> DataFrame:
    """Point a node and its smaller neighbours at the smallest of them."""
    down = edges.select(F.greatest("u", "v").alias("u"), F.least("u", "v").alias("v"))
    low = down.groupBy("u").agg(F.min("v").alias("m"))
    moved = down.join(low, "u")
    return moved.select(F.col("v").alias("u"), F.col("m").alias("v")).union(low.select("u", F.col("m").alias("v"))).where("u <> v").distinct()


def components(edges: DataFrame, max_rounds: int = 60) -> DataFrame:
    """``edges`` (u, v long) to (node, root): root is the smallest reachable node.

    Only nodes with an edge to another node appear.  An edge table without
    rows gives none.  Self loops and repeated edges are ignored.
    """
    now = cut_lineage(edges.select(F.greatest("u", "v").alias("u"), F.least("u", "v").alias("v")).where("u <> v").distinct())
    state = None
    for _ in range(max_rounds):
        now = cut_lineage(_small_star(_large_star(now)))
        # Every node points at one smaller node, and no pointed-at node points on: all stars.
        n, sums = now.agg(F.count(F.lit(1)), F.sum(F.xxhash64("u", "v") % 1000003)).first()
        if (n, sums) == state:
            return now.select(F.col("u").alias("node"), F.col("v").alias("root"))
        state = (n, sums)
    raise RuntimeError(f"components did not settle in {max_rounds} rounds")
