"""Best split of each node from a merged histogram.

A split record is (node, f, b, gain, gl, hl, nl, g, h, n): rows of bucket <= b of
feature f go left.  The order is total: larger gain, then smaller feature, then
smaller bucket, so results do not depend on the order of rows.

The histogram holds stored cells only.  The cell of bucket 0 follows inside the
window that forms the prefix sums: no exchange, no second pass.
"""

from __future__ import annotations

from pyspark.sql import DataFrame
from pyspark.sql import Window as W
from pyspark.sql import functions as F

from widetrees.functions.columns import split_gain, unfixed
from widetrees.operators.histogram import summed
from widetrees.operators.layout import assign_server

RECORD = ("f", "b", "gain", "gl", "hl", "nl", "g", "h", "n")
SUMS = ("g", "h", "n")


def candidates(hist: DataFrame, totals: DataFrame, lam: float, gamma: float, min_child_h: float = 0.0, *inside: str) -> DataFrame:
    """Every bucket with rows as a split with its gain.

    ``totals`` (node, tg, th, tn) has a row per active node and is sent to every
    task.  ``inside`` names columns that already partition ``hist`` (a server),
    so that the windows need no further exchange.
    """
    w = W.partitionBy(*inside, "node", "f").orderBy("b")
    run, whole = w.rowsBetween(W.unboundedPreceding, 0), w.rowsBetween(W.unboundedPreceding, W.unboundedFollowing)
    below = lambda c: F.when(F.col("b") < 0, F.col(c)).otherwise(F.lit(0).cast("long"))
    x = hist.select(
        *inside, "node", "f", "b", F.lag("b").over(w).isNull().alias("first"),
        *[F.sum(c).over(run).alias(f"run_{c}") for c in SUMS], *[F.sum(c).over(whole).alias(f"all_{c}") for c in SUMS], *[F.sum(below(c)).over(whole).alias(f"low_{c}") for c in SUMS],
    ).join(F.broadcast(totals), "node")
    rest = {c: F.col(f"t{c}") - F.col(f"all_{c}") for c in SUMS}  # the cell of bucket 0
    own = F.struct("b", *[(F.col(f"run_{c}") + F.when(F.col("b") > 0, rest[c]).otherwise(0)).alias(f"{c}l") for c in SUMS])
    zero = F.struct(F.lit(0).alias("b"), *[(F.col(f"low_{c}") + rest[c]).alias(f"{c}l") for c in SUMS])
    x = x.select(*inside, "node", "f", "tg", "th", "tn", F.inline(F.when(F.col("first") & (rest["n"] > 0), F.array(own, zero)).otherwise(F.array(own))))
    gl, hl, g, h = (unfixed(F.col(c)) for c in ("gl", "hl", "tg", "th"))
    x = x.withColumn("gain", split_gain(gl, hl, g, h, lam, gamma))
    legal = (F.col("nl") < F.col("tn")) & F.col("gain").isNotNull() & (hl >= min_child_h) & (h - hl >= min_child_h)
    return x.where(legal).select(*inside, "node", "f", "b", "gain", "gl", "hl", "nl", F.col("tg").alias("g"), F.col("th").alias("h"), F.col("tn").alias("n"))


def best(found: DataFrame, *keys: str) -> DataFrame:
    """The first record of each group in the total order: a partial and a final maximum."""
    order = F.struct(F.col("gain"), (-F.col("f")).alias("nf"), (-F.col("b")).alias("nb"), "gl", "hl", "nl", "g", "h", "n")
    top = found.groupBy(*keys).agg(F.max(order).alias("s"))
    return top.select(*keys, (-F.col("s.nf")).alias("f"), (-F.col("s.nb")).alias("b"), *[F.col(f"s.{c}").alias(c) for c in RECORD[2:]])


def better(a, b):
    """The record that comes first in the total order: what the leader does with pulled records."""
    return max(a, b, key=lambda r: (r.gain, -r.f, -r.b))


def find_splits(hist: DataFrame, totals: DataFrame, lam: float, gamma: float = 0.0, min_child_h: float = 0.0) -> DataFrame:
    """One record per node that has a legal split, whatever its gain."""
    return best(candidates(hist, totals, lam, gamma, min_child_h), "node")


def place(local: DataFrame, features: int, servers: int, strategy: str = "range_spread") -> DataFrame:
    """Local histograms moved to the server of their feature and summed there: one exchange."""
    moved = local.withColumn("server", assign_server(F.col("f"), features, servers, strategy)).repartitionById(servers, F.col("server"))
    return summed(moved, "server", "node", "f", "b")


def local_best(placed: DataFrame, totals: DataFrame, lam: float, gamma: float = 0.0, min_child_h: float = 0.0) -> DataFrame:
    """The winner of each (server, node), found where the histogram lies; no exchange follows :func:`place`."""
    return best(candidates(placed, totals, lam, gamma, min_child_h, "server"), "server", "node")


def sparse_pull(placed: DataFrame, totals: DataFrame, lam: float, gamma: float = 0.0, min_child_h: float = 0.0) -> DataFrame:
    """At most one record per (node, server) leaves the servers; the best of a node's is taken."""
    return best(local_best(placed, totals, lam, gamma, min_child_h).drop("server"), "node")


def dense_pull(hist: DataFrame, totals: DataFrame, lam: float, gamma: float = 0.0, min_child_h: float = 0.0) -> DataFrame:
    """The whole merged histogram goes to one task, which searches it (the ablated variant)."""
    return find_splits(hist.select("node", "f", "b", "g", "h", "n").coalesce(1), totals, lam, gamma, min_child_h)
