"""Structured Streaming around training: windows, joins, scoring, sketches, state.

The events table is read as a file stream; its wall-clock timestamps become
UTC timestamps first, because watermarks need them.  ``drain`` runs a query over
everything available and returns what its sink holds as a batch frame.
"""

from __future__ import annotations

import numpy as np
import pandas as pd
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F
from pyspark.sql.streaming.state import GroupStateTimeout

from widetrees.sources.scratch import scratch
from widetrees.sources.tables import load

EVENTS_DDL = "event_id long, ts timestamp_ntz, user_id long, event_type string, value double, props string"


def event_stream(spark: SparkSession, sf_dir: str) -> DataFrame:
    raw = spark.readStream.schema(EVENTS_DDL).option("pathGlobFilter", "events.parquet").option("recursiveFileLookup", "true").parquet(sf_dir)
    return raw.withColumn("ts", F.col("ts").cast("timestamp"))


def files_as_stream(spark: SparkSession, parts: list[DataFrame], ddl: str) -> DataFrame:
    """Frames as files that arrive one after the other, one to a micro-batch.

    A file source orders files by modification time, so these are set apart.
    """
    path = scratch(spark, "stream-in")
    jvm, conf = spark._jvm, spark._jsc.hadoopConfiguration()
    folder = jvm.org.apache.hadoop.fs.Path(path)
    fs, seen = folder.getFileSystem(conf), set()
    for i, p in enumerate(parts):
        p.coalesce(1).write.mode("append").parquet(path)
        for f in fs.listStatus(folder):
            name = f.getPath().getName()
            if name.endswith(".parquet") and name not in seen:
                seen.add(name)
                fs.setTimes(f.getPath(), 1_700_000_000_000 + 10_000 * i, -1)
    return spark.readStream.schema(ddl).option("maxFilesPerTrigger", 1).parquet(path)


def drain(stream: DataFrame, mode: str = "append") -> DataFrame:
    """Run to the end of the available input; the sink as a frame.

    Append mode writes Parquet files; complete mode keeps the last full result.
    """
    spark, base = stream.sparkSession, scratch(stream.sparkSession, "stream-out")
    if mode == "append":
        q = stream.writeStream.format("parquet").option("path", f"{base}/data").option("checkpointLocation", f"{base}/state").trigger(availableNow=True).start()
        q.awaitTermination()
        return spark.read.schema(stream.schema).parquet(f"{base}/data")

    def keep(batch: DataFrame, _: int) -> None:
        batch.write.mode("overwrite").parquet(f"{base}/data")

    q = stream.writeStream.outputMode(mode).foreachBatch(keep).option("checkpointLocation", f"{base}/state").trigger(availableNow=True).start()
    q.awaitTermination()
    return spark.read.schema(stream.schema).parquet(f"{base}/data")


def windowed_counts(stream: DataFrame, length: str, slide: str | None = None) -> DataFrame:
    w = F.window("ts", length, slide or length)
    return stream.groupBy(w.alias("w"), "event_type").agg(F.count(F.lit(1)).alias("n"), F.sum("value").alias("v")).select(F.col("w.start").alias("start"), "event_type", "n", "v")


def sessions(stream: DataFrame, gap: str) -> DataFrame:
    w = F.session_window("ts", gap)
    return stream.groupBy(w.alias("w"), "user_id").agg(F.count(F.lit(1)).alias("n")).select(F.col("w.start").alias("start"), "user_id", "n")


def score_stream(stream: DataFrame, margin) -> DataFrame:
    """Score each row by a projection, no state: ``margin`` is a column over the row."""
    return stream.withColumn("prob", 1 / (1 + F.exp(-margin)))


def sketch_batches(stream: DataFrame, key: str, value: str) -> DataFrame:
    """One KLL sketch per key, merged over micro-batches in a sink table."""
    spark, base = stream.sparkSession, scratch(stream.sparkSession, "stream-sketch")

    def fold(batch: DataFrame, epoch: int) -> None:
        new = batch.groupBy(key).agg(F.count(F.lit(1)).alias("n"), F.kll_sketch_agg_double(value).alias("sketch"))
        if epoch:
            old = spark.read.parquet(f"{base}/{epoch - 1}")
            new = old.unionByName(new).groupBy(key).agg(F.sum("n").alias("n"), F.kll_merge_agg_double("sketch").alias("sketch"))
        new.write.mode("overwrite").parquet(f"{base}/{epoch}")
        fold.last = epoch

    fold.last = 0
    q = stream.writeStream.foreachBatch(fold).option("checkpointLocation", f"{base}/state").trigger(availableNow=True).start()
    q.awaitTermination()
    return spark.read.parquet(f"{base}/{fold.last}")


def running_histograms(stream: DataFrame, idle: str | None = None) -> DataFrame:
    """(user_id, n, counts): each user's values in ten buckets, kept in a state of its own per user.

    The state holds ten numbers.  With ``idle`` (a number of milliseconds) a user
    without events for that long is dropped from the state.  Every micro-batch
    reports the users it changed; the last report of each counts.
    """
    base = scratch(stream.sparkSession, "stream-state")

    def update(key, parts, state):
        counts = np.array(state.get[0] if state.exists else [0] * 10)
        if state.hasTimedOut:
            state.remove()
            return
        for part in parts:
            counts += np.bincount(np.clip(np.floor(part["value"] / 10), 0, 9).astype(int), minlength=10)
        state.update((counts.tolist(),))
        if idle:
            state.setTimeoutDuration(int(idle))
        yield pd.DataFrame({"user_id": [key[0]], "n": [int(counts.sum())], "counts": [",".join(map(str, counts.tolist()))]})

    changed = stream.groupBy("user_id").applyInPandasWithState(update, "user_id long, n long, counts string", "counts array<long>", "update", GroupStateTimeout.ProcessingTimeTimeout if idle else GroupStateTimeout.NoTimeout)

    def keep(batch: DataFrame, epoch: int) -> None:
        batch.write.mode("overwrite").parquet(f"{base}/data/epoch={epoch}")

    q = changed.writeStream.outputMode("update").foreachBatch(keep).option("checkpointLocation", f"{base}/state").trigger(availableNow=True).start()
    q.awaitTermination()
    told = stream.sparkSession.read.schema("user_id long, n long, counts string, epoch long").parquet(f"{base}/data")
    return told.groupBy("user_id").agg(F.max_by(F.struct("n", "counts"), "epoch").alias("s")).select("user_id", "s.n", "s.counts")


def batch_events(spark: SparkSession, sf_dir: str) -> DataFrame:
    return load(spark, sf_dir, "events").withColumn("ts", F.col("ts").cast("timestamp"))


