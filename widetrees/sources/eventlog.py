"""Measured communication: shuffle bytes per stage from Spark's own event log."""

from __future__ import annotations

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

_SCHEMA = "Event string, `Stage ID` long, `Task Info` struct<`Launch Time`:long, `Finish Time`:long>, `Task Metrics` struct<`Executor Run Time`:long, `Shuffle Write Metrics`:struct<`Shuffle Bytes Written`:long, `Shuffle Records Written`:long>, `Shuffle Read Metrics`:struct<`Remote Bytes Read`:long, `Local Bytes Read`:long>>"


def stage_shuffle(spark: SparkSession, path: str) -> DataFrame:
    """(stage, tasks, run_ms, written_bytes, written_rows, read_bytes) of a log folder or file."""
    log = spark.read.schema(_SCHEMA).option("recursiveFileLookup", "true").json(path).where("Event = 'SparkListenerTaskEnd'")
    m = F.col("`Task Metrics`")
    zero = lambda c: F.coalesce(c, F.lit(0)).cast("long")
    return log.groupBy(F.col("`Stage ID`").alias("stage")).agg(
        F.count(F.lit(1)).alias("tasks"),
        F.sum(zero(m["Executor Run Time"])).alias("run_ms"),
        F.sum(zero(m["Shuffle Write Metrics"]["Shuffle Bytes Written"])).alias("written_bytes"),
        F.sum(zero(m["Shuffle Write Metrics"]["Shuffle Records Written"])).alias("written_rows"),
        F.sum(zero(m["Shuffle Read Metrics"]["Remote Bytes Read"]) + zero(m["Shuffle Read Metrics"]["Local Bytes Read"])).alias("read_bytes"),
    )
