"""Merging local histograms: gather on one reducer, binomial-tree all-reduce, partitioned servers.

All take local histograms with a ``worker`` column, any number of rows per
worker and cell, and give the same merged histogram; they differ in what they
move.
"""

from __future__ import annotations

import math

from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from widetrees.operators.histogram import summed
from widetrees.operators.splitfind import place


def mapreduce(local: DataFrame) -> DataFrame:
    """Everything to one partition, summed there."""
    return summed(local.repartition(1), "node", "f", "b")


def rounds(workers: int) -> int:
    """Halvings until one worker is left."""
    return max(1, math.ceil(math.log2(max(2, workers))))


def allreduce(local: DataFrame, workers: int) -> DataFrame:
    """A binomial tree: in each round every odd worker's cells meet those of the worker before it.

    Tasks are dealt to the ``workers`` first (task t is one of worker t mod W's),
    so one worker is left after the last round whatever the number of tasks.
    """
    now = local.select(F.pmod(F.col("worker"), F.lit(workers)).alias("worker"), "node", "f", "b", "g", "h", "n")
    for _ in range(rounds(workers)):
        now = summed(now.withColumn("worker", F.floor(F.col("worker") / 2).cast("int")), "worker", "node", "f", "b")
    return now.select("node", "f", "b", "g", "h", "n")


def partitioned(local: DataFrame, features: int, servers: int, strategy: str = "range_spread") -> DataFrame:
    """Summed on the servers."""
    return place(local, features, servers, strategy).select("node", "f", "b", "g", "h", "n")


def merge(local: DataFrame, scheme: str, workers: int, servers: int, features: int) -> DataFrame:
    if scheme == "mapreduce":
        return mapreduce(local)
    if scheme == "allreduce":
        return allreduce(local, workers)
    if scheme == "partitioned":
        return partitioned(local, features, servers)
    return summed(local, "node", "f", "b")


def moved_figures(local: DataFrame, scheme: str, workers: int, servers: int, features: int, pull: str = "sparse") -> DataFrame:
    """(scheme, pull, pushed, pulled): counted figures of one round, two per cell sent and six per record.

    Pushed counts the cells of every local histogram and hop.  Pulled counts what
    comes back to the leader: with sparse pull a record from each server that
    holds cells of a node, with dense pull the merged cells; with the other
    schemes, which search where they merge, a record per node.
    """
    local = local.withColumn("worker", F.pmod(F.col("worker"), F.lit(workers)))
    if scheme == "allreduce":
        now, hops = local.select("worker", "node", "f", "b").distinct(), None
        for _ in range(rounds(workers)):
            # Odd workers of a round send all they hold.
            sent = now.where("worker % 2 = 1").agg(F.count(F.lit(1)).alias("c"))
            hops = sent if hops is None else hops.unionAll(sent)
            now = now.withColumn("worker", F.floor(F.col("worker") / 2).cast("int")).distinct()
        pushed = hops.agg((2 * F.sum("c")).alias("pushed"))
    else:
        pushed = local.agg((2 * F.count(F.lit(1))).alias("pushed"))
    if scheme != "partitioned":
        pulled = local.agg((6 * F.countDistinct("node")).alias("pulled"))
    elif pull == "sparse":
        pulled = place(local, features, servers).agg((6 * F.countDistinct("server", "node")).alias("pulled"))
    else:
        pulled = local.agg((2 * F.countDistinct("node", "f", "b")).alias("pulled"))
    return pushed.join(pulled).select(F.lit(scheme).alias("scheme"), F.lit(pull).alias("pull"), "pushed", "pulled")
