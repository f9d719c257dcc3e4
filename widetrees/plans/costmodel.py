"""Analytic cost of one round of node splitting, by aggregation scheme.

W workers, P servers, H figures in a node's histogram, R figures in a split
result, B bandwidth in figures per second.
"""

from __future__ import annotations

import math

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

SCHEMES = ("mapreduce", "allreduce", "partitioned")
#: Figures in one split record of the reference setting (fixed value).
SPLIT_FIGURES = 6


def hist_figures(features: int, bins: int) -> int:
    """Two statistics per bucket and feature."""
    return 2 * bins * features


def pull_figures(servers: int, split_figures: int = SPLIT_FIGURES) -> int:
    return split_figures * servers


def comm_cost(scheme: str, w: float, p: float, h: float, r: float, b: float = 1.0) -> tuple[float, float, float]:
    """(transmissions, figures moved, time)."""
    if scheme == "mapreduce":
        moved = w * (h + r)
        return 2.0, moved, moved / b
    if scheme == "allreduce":
        moved = (h + r) * math.log2(w)
        return 2 * math.log2(w), moved, moved / b
    if scheme == "partitioned":
        moved = w * (h + p * r)
        return 2.0, moved, moved / (p * b)
    raise ValueError(f"unknown scheme {scheme!r}")


def cost_table(grid: DataFrame) -> DataFrame:
    """``grid`` (w, p, h, r, b) times the three schemes, as columns of the same plan."""
    lg, moved = F.log2("w"), F.col("h") + F.col("r")
    scheme = F.explode(F.array(*map(F.lit, SCHEMES))).alias("scheme")
    x = grid.select("*", scheme)
    by = lambda mr, ar, ps: F.when(F.col("scheme") == "mapreduce", mr).when(F.col("scheme") == "allreduce", ar).otherwise(ps)
    x = x.withColumn("transmissions", by(F.lit(2.0), 2 * lg, F.lit(2.0))).withColumn("steps", by(F.lit(2.0), 2 * F.ceil(lg).cast("double"), F.lit(2.0)))
    x = x.withColumn("figures", by(F.col("w") * moved, moved * lg, F.col("w") * (F.col("h") + F.col("p") * F.col("r"))))
    return x.withColumn("time_figures", F.when(F.col("scheme") == "partitioned", F.col("figures") / (F.col("p") * F.col("b"))).otherwise(F.col("figures") / F.col("b")))


def grid(spark: SparkSession, workers=(2, 8, 50), servers=(1, 5, 10, 20), features=(47_000, 330_000), bins: int = 100) -> DataFrame:
    rows = [(float(w), float(p), float(hist_figures(m, bins)), float(SPLIT_FIGURES), 1.0) for w in workers for p in servers for m in features]
    return spark.createDataFrame(rows, "w double, p double, h double, r double, b double")


def grid_of(workers: DataFrame, servers: DataFrame, features: DataFrame, bins: int = 100) -> DataFrame:
    """The grid of :func:`grid` over tables (w), (p) and (m)."""
    x = workers.crossJoin(F.broadcast(servers)).crossJoin(F.broadcast(features))
    return x.select(F.col("w").cast("double").alias("w"), F.col("p").cast("double").alias("p"), hist_figures(F.col("m"), bins).cast("double").alias("h"), F.lit(float(SPLIT_FIGURES)).alias("r"), F.lit(1.0).alias("b"))


def crossover_servers(w: float) -> float:
    """Servers beyond which partitioning beats the tree: W / log2 W."""
    return w / math.log2(w)


def server_sweep(t5: float = 1.39, t10: float = 1.0) -> tuple[float, float]:
    """(a, b) of time = a + b / P through the figures for 5 and 10 servers."""
    b = (t5 - t10) / (1 / 5 - 1 / 10)
    return t10 - b / 10, b
