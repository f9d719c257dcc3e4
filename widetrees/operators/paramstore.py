"""A store of named vectors as DataFrames: dense and sparse storage, push, pull.

A vector is a frame (idx long, val double) placed on servers; the store is a
dictionary of immutable frames, an update makes a new frame.
"""

from __future__ import annotations

from collections.abc import Callable
from dataclasses import dataclass, field

from pyspark.sql import Column, DataFrame, SparkSession
from pyspark.sql import functions as F

from widetrees.operators.layout import assign_server


@dataclass(frozen=True)
class Param:
    """One vector: ``frame`` (idx, val), its dimension and whether absent indices are stored."""

    frame: DataFrame
    dim: int
    is_dense: bool

    @classmethod
    def dense(cls, spark: SparkSession, values: list[float]) -> Param:
        return cls(spark.createDataFrame(list(enumerate(map(float, values))), "idx long, val double"), len(values), True)

    @classmethod
    def sparse(cls, frame: DataFrame, dim: int) -> Param:
        """Ordered indices and values of the entries that are not zero."""
        return cls(frame.select(F.col("idx").cast("long").alias("idx"), F.col("val").cast("double").alias("val")).where("val <> 0"), dim, False)

    def to_sparse(self) -> Param:
        return Param(self.frame.where("val <> 0"), self.dim, False)

    def to_dense(self) -> Param:
        every = self.frame.sparkSession.range(self.dim).withColumnRenamed("id", "idx")
        return Param(every.join(self.frame, "idx", "left").select("idx", F.coalesce("val", F.lit(0.0)).alias("val")), self.dim, True)

    def stored_figures(self) -> Column:
        """Figures kept: one per index when dense, index and value per entry when sparse."""
        return F.lit(self.dim).cast("long") if self.is_dense else 2 * F.count(F.lit(1))

    def placed(self, servers: int, strategy: str = "range_hash", align: int = 1) -> DataFrame:
        """The entries with their server, one partition per server."""
        return self.frame.withColumn("server", assign_server(F.col("idx"), self.dim, servers, strategy, align=align)).repartitionById(servers, F.col("server"))


@dataclass
class ParamStore:
    servers: int = 10
    strategy: str = "range_hash"
    params: dict[str, Param] = field(default_factory=dict)

    def put(self, name: str, param: Param) -> None:
        self.params[name] = param

    def push(self, name: str, updates: DataFrame, how: str | Callable[[str], Column] = "add") -> None:
        """Merge (idx, val) updates into a vector: add them, or combine old and new by a column function.

        The exchange combines on the map side, so a hot index costs one row per task.
        """
        p = self.params[name]
        joined = p.frame.unionByName(updates.select(F.col("idx").cast("long").alias("idx"), F.col("val").cast("double").alias("val")))
        combine = {"add": F.sum, "max": F.max, "min": F.min}.get(how, how)
        self.params[name] = Param(joined.groupBy("idx").agg(combine("val").alias("val")), p.dim, p.is_dense)

    def pull(self, name: str, lo: int | None = None, hi: int | None = None, idx: DataFrame | None = None) -> DataFrame:
        """Current values: all, of indices in [lo, hi), or of a frame of indices."""
        frame = self.params[name].frame
        if lo is not None:
            frame = frame.where(F.col("idx") >= lo)
        if hi is not None:
            frame = frame.where(F.col("idx") < hi)
        return frame if idx is None else frame.join(idx.select("idx"), "idx", "left_semi")

    def pull_with(self, name: str, function: Callable[[DataFrame], DataFrame]) -> DataFrame:
        """Run ``function`` on the vector where its partitions live; only its result travels."""
        p = self.params[name]
        return function(p.placed(self.servers, self.strategy))
