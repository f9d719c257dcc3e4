"""Accuracy measures over (label, score) frames, all distributed."""

from __future__ import annotations

from pyspark.sql import DataFrame
from pyspark.sql import Window as W
from pyspark.sql import functions as F


def auc_exact(scores: DataFrame, label: str = "label", score: str = "prob") -> DataFrame:
    """One row ``auc`` by rank sums with mid-ranks for ties.

    Scores are counted per distinct value first; ranks then need prefix sums over
    value ranges: sums per range partition, offsets of ranges, sums within.
    """
    per = scores.where(F.col(score).isNotNull()).groupBy(F.col(score).alias("s")).agg(F.sum((F.col(label) > 0.5).cast("long")).alias("pos"), F.count(F.lit(1)).alias("n"))
    part = per.withColumn("bucket", F.floor(F.col("s").cast("double") * 1024).cast("long"))
    sums = part.groupBy("bucket").agg(F.sum("n").alias("bn"))
    before = sums.withColumn("before", F.coalesce(F.sum("bn").over(W.orderBy("bucket").rowsBetween(W.unboundedPreceding, -1)), F.lit(0))).select("bucket", "before")
    inside = F.sum("n").over(W.partitionBy("bucket").orderBy("s").rowsBetween(W.unboundedPreceding, 0))
    ranked = part.join(F.broadcast(before), "bucket").withColumn("mid", F.col("before") + inside - (F.col("n") - 1) / 2.0)
    total = ranked.agg(F.sum(F.col("pos") * F.col("mid")).alias("ranks"), F.sum("pos").alias("p"), F.sum(F.col("n") - F.col("pos")).alias("q"))
    return total.select(F.when((F.col("p") > 0) & (F.col("q") > 0), (F.col("ranks") - F.col("p") * (F.col("p") + 1) / 2.0) / (F.col("p") * F.col("q"))).alias("auc"))


def auc_binned(scores: DataFrame, bins: int = 1024, label: str = "label", score: str = "prob") -> DataFrame:
    """(low, mid, high): AUC from a score histogram; the truth lies between low and high."""
    h = scores.groupBy(F.least(F.floor(F.col(score) * bins), F.lit(bins - 1)).alias("k")).agg(F.sum((F.col(label) > 0.5).cast("double")).alias("p"), F.sum((F.col(label) <= 0.5).cast("double")).alias("q"))
    w = W.orderBy("k").rowsBetween(W.unboundedPreceding, -1)
    x = h.withColumn("below", F.coalesce(F.sum("q").over(w), F.lit(0.0)))
    t = x.agg(F.sum(F.col("p") * F.col("below")).alias("sure"), F.sum(F.col("p") * F.col("q")).alias("tied"), F.sum("p").alias("p"), F.sum("q").alias("q"))
    pairs = F.col("p") * F.col("q")
    return t.select((F.col("sure") / pairs).alias("low"), ((F.col("sure") + 0.5 * F.col("tied")) / pairs).alias("mid"), ((F.col("sure") + F.col("tied")) / pairs).alias("high"))


def logloss(scores: DataFrame, label: str = "label", score: str = "prob") -> DataFrame:
    p = F.least(F.greatest(F.col(score), F.lit(1e-15)), F.lit(1 - 1e-15))
    return scores.agg(F.avg(-(F.col(label) * F.log(p) + (1 - F.col(label)) * F.log(1 - p))).alias("logloss"))


def accuracy(scores: DataFrame, label: str = "label", score: str = "prob", threshold: float = 0.5) -> DataFrame:
    return scores.agg(F.avg(((F.col(score) > threshold) == (F.col(label) > 0.5)).cast("double")).alias("accuracy"))


def rmse(scores: DataFrame, label: str = "label", score: str = "margin") -> DataFrame:
    return scores.agg(F.sqrt(F.avg(F.pow(F.col(label) - F.col(score), 2))).alias("rmse"))


def pr_auc(scores: DataFrame, bins: int = 1024, label: str = "label", score: str = "prob") -> DataFrame:
    """Average precision over a score histogram."""
    h = scores.groupBy(F.least(F.floor(F.col(score) * bins), F.lit(bins - 1)).alias("k")).agg(F.sum((F.col(label) > 0.5).cast("double")).alias("p"), F.count(F.lit(1)).cast("double").alias("n"))
    w = W.orderBy(F.col("k").desc()).rowsBetween(W.unboundedPreceding, 0)
    x = h.select("p", (F.sum("p").over(w) / F.sum("n").over(w)).alias("precision"))
    return x.agg((F.sum(F.col("p") * F.col("precision")) / F.sum("p")).alias("pr_auc"))


def calibration(scores: DataFrame, bins: int = 10, label: str = "label", score: str = "prob") -> DataFrame:
    k = F.least(F.floor(F.col(score) * bins), F.lit(bins - 1)).cast("int")
    return scores.groupBy(k.alias("bin")).agg(F.count(F.lit(1)).alias("n"), F.avg(score).alias("mean_score"), F.avg(label).alias("mean_label"))


def brier(scores: DataFrame, label: str = "label", score: str = "prob") -> DataFrame:
    return scores.agg(F.avg(F.pow(F.col(score) - F.col(label), 2)).alias("brier"))
