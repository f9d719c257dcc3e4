"""Placement of vector indices on servers (shuffle partitions), and the stored parameters."""

from __future__ import annotations

import math

from pyspark.sql import Column, DataFrame, SparkSession
from pyspark.sql import functions as F

from widetrees.functions.columns import md5_long

STRATEGIES = ("hash", "range", "range_hash", "range_spread")


def default_part_size(dim: int, servers: int, align: int = 1) -> int:
    """Indices per range: the dimension over the servers, in whole multiples of ``align``."""
    return max(align, math.ceil(math.ceil(dim / servers) / align) * align)


def coprime(servers: int) -> int:
    """A multiplier that permutes 0..servers-1."""
    return next(a for a in range(max(2, int(servers * 0.618)), 2 * servers + 2) if math.gcd(a, servers) == 1)


def assign_server(idx: Column, dim: int, servers: int, strategy: str = "range_hash", part_size: int | None = None, align: int = 1) -> Column:
    """Server of an index.

    hash: each index on its own; range: consecutive stretches; range_hash:
    stretches dealt by a hash; range_spread: stretches dealt by a permutation,
    which never leaves a server empty when there are as many stretches.
    """
    size = part_size or default_part_size(dim, servers, align)
    block = F.floor(idx / size)
    if strategy == "hash":
        return F.pmod(md5_long(F.floor(idx / align).cast("string")), F.lit(servers)).cast("int")
    if strategy == "range":
        return F.least(block, F.lit(servers - 1)).cast("int")
    if strategy == "range_hash":
        return F.pmod(md5_long(block.cast("string")), F.lit(servers)).cast("int")
    if strategy == "range_spread":
        return F.pmod(block * coprime(servers) + 1, F.lit(servers)).cast("int")
    raise ValueError(f"unknown strategy {strategy!r}")


def parameter_layout(spark: SparkSession, features: int, bins: int, depth: int, trees: int, servers: int, sketch_size: int = 1) -> DataFrame:
    """(param, n_rows, dim, partitions, part_size, figures) of the five stored parameters."""
    nodes = 2**depth - 1
    rows = [
        ("quantile_sketches", 1, features * sketch_size, servers, default_part_size(features * sketch_size, servers, sketch_size)),
        ("sampled_features", 1, features, servers, default_part_size(features, servers)),
        ("gradient_histograms", nodes, 2 * bins * features, servers, default_part_size(2 * bins * features, servers, 2 * bins)),
        ("split_features", 1, trees * nodes, servers, default_part_size(trees * nodes, servers)),
        ("split_values", 1, trees * nodes, servers, default_part_size(trees * nodes, servers)),
    ]
    df = spark.createDataFrame(rows, "param string, n_rows long, dim long, partitions int, part_size long")
    return df.withColumn("figures", F.col("n_rows") * F.col("dim"))


def balance(assigned: DataFrame, servers: int, weight: str = "w") -> DataFrame:
    """Largest over mean load, servers without load counted: columns max_load, mean_load, ratio."""
    load = assigned.groupBy("server").agg(F.sum(weight).alias("load"))
    return load.agg(F.max("load").alias("max_load"), (F.sum("load") / servers).alias("mean_load")).withColumn("ratio", F.col("max_load") / F.col("mean_load"))


def fan_out(assigned: DataFrame, width: int) -> DataFrame:
    """Servers touched by each stretch of ``width`` consecutive indices: (query, n_servers)."""
    return assigned.groupBy(F.floor(F.col("idx") / width).alias("query")).agg(F.countDistinct("server").alias("n_servers"))
