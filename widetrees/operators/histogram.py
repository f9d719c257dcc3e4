"""Gradient histograms in long form: (node, f, b, g, h, n), integers of the common scale.

Rows carry node, g, h and ``bins``.  Buckets count from the one that holds zero,
which is 0: negative values lie below, positive ones above.  Cells of bucket 0
are stored nowhere, because they are the node's totals less the stored cells of
the feature; :func:`with_zero` writes them out where a whole table is wanted.
"""

from __future__ import annotations

from pyspark.sql import Column, DataFrame, SparkSession
from pyspark.sql import functions as F

TOTALS_DDL = "node int, tg long, th long, tn long"


def summed(df: DataFrame, *keys: str) -> DataFrame:
    return df.groupBy(*keys).agg(F.sum("g").alias("g"), F.sum("h").alias("h"), F.sum("n").alias("n"))


def cells(rows: DataFrame, keep: Column | None, *extra: str) -> DataFrame:
    """One row per stored cell; ``keep`` tests feature ``f`` before the explode."""
    bins = F.col("bins") if keep is None else F.filter("bins", keep)
    return rows.select(*extra, "node", "g", "h", F.lit(1).cast("long").alias("n"), F.inline(bins))


def build_sql(rows: DataFrame, keep=None) -> DataFrame:
    """Whole layer in one scan: Spark's partial and final hash aggregation."""
    return summed(cells(rows, keep), "node", "f", "b")


def build_per_node(rows: DataFrame, nodes: list[int], keep=None) -> DataFrame:
    """One scan for each node: the variant without any index."""
    parts = [build_sql(rows.where(F.col("node") == n), keep) for n in nodes]
    out = parts[0]
    for p in parts[1:]:
        out = out.unionByName(p)
    return out


def with_worker(rows: DataFrame, workers: int, key: str) -> DataFrame:
    """Rows with a portable worker number, for oracle-comparable local histograms."""
    from widetrees.functions.columns import md5_long

    return rows.withColumn("worker", F.pmod(md5_long(F.col(key).cast("string")), F.lit(workers)).cast("int"))


def build_by_worker(rows: DataFrame, keep=None) -> DataFrame:
    """Local histograms of rows that carry a ``worker`` column, however they lie in partitions.

    Rows of a worker have to meet first, an exchange that real workers do not
    need: :func:`widetrees.operators.packed.build_local` sums inside tasks.
    """
    return summed(cells(rows, keep, "worker"), "worker", "node", "f", "b")


def totals(rows: DataFrame) -> DataFrame:
    """(node, tg, th, tn) of rows that carry node, g and h."""
    return rows.groupBy("node").agg(F.sum("g").alias("tg"), F.sum("h").alias("th"), F.count(F.lit(1)).alias("tn"))


def known_totals(spark: SparkSession, nodes) -> DataFrame:
    """The totals of nodes that the leader already knows: one row per active node, at most half the nodes of a tree."""
    rows = [(n.node, n.g, n.h, n.n) for n in nodes]
    if 0 < len(rows) <= 1024:  # a literal table needs no task of its own
        return spark.sql(f"select * from values {', '.join(f'({i}, {g}L, {h}L, {n}L)' for i, g, h, n in rows)} as t(node, tg, th, tn)")
    return spark.createDataFrame(rows, TOTALS_DDL)


def with_zero(hist: DataFrame, sums: DataFrame) -> DataFrame:
    """The stored cells and, for each (node, f) that has some, the cell of bucket 0 where rows are left for it."""
    rest = summed(hist, "node", "f").join(F.broadcast(sums), "node")
    rest = rest.select("node", "f", F.lit(0).alias("b"), (F.col("tg") - F.col("g")).alias("g"), (F.col("th") - F.col("h")).alias("h"), (F.col("tn") - F.col("n")).alias("n"))
    return hist.select("node", "f", "b", "g", "h", "n").unionByName(rest.where("n > 0"))


def absolute(df: DataFrame, zero: DataFrame) -> DataFrame:
    """``df`` with buckets counted from the lowest: ``zero`` says which one holds zero."""
    return df.join(zero, "f").withColumn("b", F.col("b") + F.col("zb")).drop("zb")


def to_dense(hist: DataFrame, bins: int, block: int) -> DataFrame:
    """(node, block, gh): rows of 2*bins figures per feature, G then H, ``block`` features to a row; buckets from the lowest."""
    cell = hist.withColumn("block", F.floor(F.col("f") / block).cast("int"))
    base = (F.col("f") % block) * (2 * bins) + F.col("b")
    entries = F.array(F.struct(base.cast("int").alias("i"), F.col("g").alias("x")), F.struct((base + bins).cast("int").alias("i"), F.col("h").alias("x")))
    packed = cell.where(F.col("b") < bins).select("node", "block", F.explode(entries).alias("e")).groupBy("node", "block").agg(F.map_from_entries(F.collect_list("e")).alias("m"))
    return packed.select("node", "block", F.transform(F.sequence(F.lit(0), F.lit(2 * bins * block - 1)), lambda i: F.coalesce(F.try_element_at("m", i), F.lit(0))).alias("gh"))
