"""The given tables and the formats around them."""

from __future__ import annotations

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

TABLES = ("region", "nation", "customer", "supplier", "part", "orders", "lineitem", "events", "documents", "embeddings", "pages", "benchmark", "labels", "conversations")


def load(spark: SparkSession, sf_dir: str, name: str) -> DataFrame:
    return spark.read.parquet(f"{sf_dir}/{name}.parquet")


def to_sparse_text(rows: DataFrame) -> DataFrame:
    """(row_id, label, feats) as lines ``row_id label f:v f:v ...``."""
    cells = F.array_join(F.transform("feats", lambda c: F.concat_ws(":", c["f"].cast("string"), c["v"].cast("string"))), " ")
    return rows.select(F.concat_ws(" ", F.col("row_id").cast("string"), F.col("label").cast("string"), cells).alias("value"))


def from_sparse_text(lines: DataFrame) -> DataFrame:
    part = F.split(F.trim("value"), " ")
    cell = lambda x: F.struct(F.split(x, ":")[0].cast("int").alias("f"), F.split(x, ":")[1].cast("double").alias("v"))
    return lines.select(part[0].cast("long").alias("row_id"), part[1].cast("double").alias("label"), F.transform(F.filter(F.slice(part, 3, 1 << 30), lambda x: x != ""), cell).alias("feats"))


def shard(df: DataFrame, workers: int, key: str = "row_id") -> DataFrame:
    """Rows dealt to ``workers`` partitions by a hash of ``key``."""
    return df.repartition(workers, key)


def spread(df: DataFrame) -> DataFrame:
    """Deal rows out where a small input came as fewer partitions than there are cores.

    Inputs of any size split into many partitions by themselves and are left
    alone, so no exchange is added at scale.
    """
    cores = df.sparkSession.sparkContext.defaultParallelism
    return df.repartition(cores) if df.rdd.getNumPartitions() < cores else df
