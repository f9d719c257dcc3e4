"""Mergeable quantile sketches per feature, and split candidates from them.

Every kind is a partial/final aggregation: tasks summarise the cells they read,
only summaries are exchanged.  ``percentile_approx`` and the KLL functions are
Spark's own; :class:`GKSummary` is a rank-error summary with explicit state,
whose bound the tests prove.
"""

from __future__ import annotations

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import Window as W
from pyspark.sql import functions as F


def ranks(k: int) -> list[float]:
    return [i / (k + 1) for i in range(1, k + 1)]


def default_eps(k: int) -> float:
    """A quarter of a bucket."""
    return 1.0 / (4 * k)


class GKSummary:
    """Sorted tuples (value, gap, slack): the value's least rank is the sum of gaps
    up to it, its largest rank lies at most ``slack`` above that.

    A tuple may be absorbed by its successor while gap + slack stays within
    2*eps*n; a merge of two summaries adds to each tuple's slack what the other
    summary does not know about its neighbourhood.
    """

    def __init__(self, eps: float):
        self.eps, self.n = eps, 0
        self.value, self.gap, self.slack = np.zeros(0), np.zeros(0, np.int64), np.zeros(0, np.int64)

    def update(self, values: np.ndarray) -> GKSummary:
        """Add a batch: exact summary of the batch, merged in."""
        other = GKSummary(self.eps)
        other.value = np.sort(np.asarray(values, float))
        other.n = len(other.value)
        other.gap, other.slack = np.ones(other.n, np.int64), np.zeros(other.n, np.int64)
        return self.merge(other)

    def merge(self, other: GKSummary) -> GKSummary:
        if not other.n:
            return self
        if not self.n:
            self.n, self.value, self.gap, self.slack = other.n, other.value, other.gap, other.slack
            return self.compress()

        def widened(a: GKSummary, b: GKSummary) -> np.ndarray:
            # The next tuple of the other summary bounds how far the rank there may run ahead.
            at = np.searchsorted(b.value, a.value, side="right")
            extra = np.where(at < len(b.value), (b.gap + b.slack)[np.minimum(at, len(b.value) - 1)] - 1, 0)
            return a.slack + extra

        slack = np.concatenate([widened(self, other), widened(other, self)])
        value, gap = np.concatenate([self.value, other.value]), np.concatenate([self.gap, other.gap])
        order = np.argsort(value, kind="stable")
        self.value, self.gap, self.slack = value[order], gap[order], slack[order]
        self.n += other.n
        return self.compress()

    def compress(self) -> GKSummary:
        limit = int(2 * self.eps * self.n)
        if limit < 2 or len(self.value) < 3:
            return self
        gaps, slacks = self.gap.tolist(), self.slack.tolist()
        keep, held = [len(gaps) - 1], gaps[-1]
        total = {len(gaps) - 1: held}
        for i in range(len(gaps) - 2, 0, -1):
            last = keep[-1]
            if last != len(gaps) - 1 and total[last] + gaps[i] + slacks[last] <= limit:
                total[last] += gaps[i]
            else:
                keep.append(i)
                total[i] = gaps[i]
        keep.append(0)
        total[0] = gaps[0]
        keep.reverse()
        self.value, self.slack = self.value[keep], self.slack[keep]
        self.gap = np.array([total[i] for i in keep], np.int64)
        return self

    def query(self, q: float) -> float:
        """A value whose rank is within eps*n of ceil(q*n)."""
        rank = max(1, int(np.ceil(q * self.n)))
        low = np.cumsum(self.gap)
        high = low + self.slack
        off = np.maximum(np.abs(low - rank), np.abs(high - rank))
        return float(self.value[int(off.argmin())])

    def rows(self) -> dict[str, list]:
        return {"v": self.value.tolist(), "gap": self.gap.tolist(), "slack": self.slack.tolist()}

    @classmethod
    def of(cls, eps: float, v, gap, slack) -> GKSummary:
        s = cls(eps)
        s.value, s.gap, s.slack = np.asarray(v, float), np.asarray(gap, np.int64), np.asarray(slack, np.int64)
        s.n = int(s.gap.sum())
        return s


_GK = pa.schema([("f", pa.int32()), ("n", pa.int64()), ("v", pa.list_(pa.float64())), ("gap", pa.list_(pa.int64())), ("slack", pa.list_(pa.int64()))])
_GK_DDL = "f int, n long, v array<double>, gap array<long>, slack array<long>"


def gk_summaries(cells: DataFrame, eps: float) -> DataFrame:
    """(f, n, v, gap, slack): summaries local to each task, merged per feature."""

    def local(batches):
        found: dict[int, GKSummary] = {}
        for batch in batches:
            f, v = batch.column(0).to_numpy(), batch.column(1).to_numpy()
            order = np.argsort(f, kind="stable")
            f, v = f[order], v[order]
            cuts = np.flatnonzero(np.diff(f)) + 1
            for name, part in zip(f[np.concatenate(([0], cuts))].tolist() if len(f) else (), np.split(v, cuts)):
                found.setdefault(name, GKSummary(eps / 2)).update(part)
        if found:
            rows = [s.rows() for s in found.values()]
            yield pa.RecordBatch.from_pydict({"f": list(found), "n": [s.n for s in found.values()], **{c: [r[c] for r in rows] for c in ("v", "gap", "slack")}}, schema=_GK)

    def merge(table: pa.Table) -> pa.Table:
        rows = table.to_pylist()
        parts = [GKSummary.of(eps / 2, r["v"], r["gap"], r["slack"]) for r in rows]
        while len(parts) > 1:  # pairwise, so that slack grows with the logarithm of the parts
            parts = [a.merge(b) for a, b in zip(parts[::2], parts[1::2])] + parts[len(parts) // 2 * 2 :]
        got = parts[0].rows()
        return pa.table({"f": [rows[0]["f"]], "n": [parts[0].n], **{k: [x] for k, x in got.items()}}, schema=_GK)

    clean = cells.where("v is not null and not isnan(v)").select(F.col("f").cast("int").alias("f"), F.col("v").cast("double").alias("v"))
    return clean.mapInArrow(local, _GK_DDL).groupBy("f").applyInArrow(merge, _GK_DDL)


def gk_kernel_cuts(cells: DataFrame, k: int, eps: float | None = None) -> DataFrame:
    eps = eps or default_eps(k)

    def ask(batches):
        for batch in batches:
            r = batch.to_pydict()
            yield pa.RecordBatch.from_pydict({"f": r["f"], "q": [[GKSummary.of(eps, *row).query(x) for x in ranks(k)] for row in zip(r["v"], r["gap"], r["slack"])]}, schema=pa.schema([("f", pa.int32()), ("q", pa.list_(pa.float64()))]))

    return gk_summaries(cells, eps).mapInArrow(ask, "f int, q array<double>").select("f", F.array_sort(F.array_distinct("q")).alias("cut"))


def build_sketches(cells: DataFrame, kind: str, k: int, eps: float | None = None) -> DataFrame:
    """(f, n, and the sketch): mergeable state per feature.

    gk keeps the candidate quantiles of Spark's rank-error summary, kll the bytes
    of a KLL sketch, exact the distinct values with their counts.
    """
    clean = cells.where("v is not null and not isnan(v)")
    if kind == "gk":
        accuracy = int(np.ceil(1 / (eps or default_eps(k))))
        return clean.groupBy("f").agg(F.count(F.lit(1)).alias("n"), F.percentile_approx("v", ranks(k), accuracy).alias("q"))
    if kind == "kll":
        return clean.groupBy("f").agg(F.count(F.lit(1)).alias("n"), F.kll_sketch_agg_double("v").alias("sketch"))
    if kind == "exact":
        return clean.groupBy("f", "v").agg(F.count(F.lit(1)).alias("c"))
    raise ValueError(f"unknown sketch kind {kind!r}")


def merge_kll(sketches: DataFrame) -> DataFrame:
    """Sketches of several shards to one per feature."""
    return sketches.groupBy("f").agg(F.sum("n").alias("n"), F.kll_merge_agg_double("sketch").alias("sketch"))


def exact_quantiles(counts: DataFrame, k: int) -> DataFrame:
    """(f, q): values at ranks ceil(i*n/(k+1)), from distinct values and counts."""
    w = W.partitionBy("f").orderBy("v")
    run = counts.withColumn("hi", F.sum("c").over(w.rowsBetween(W.unboundedPreceding, 0))).withColumn("n", F.sum("c").over(W.partitionBy("f")))
    run = run.withColumn("lo", F.col("hi") - F.col("c"))
    # The i with lo < ceil(i*n/(k+1)) <= hi.
    first, last = F.floor(F.col("lo") * (k + 1) / F.col("n")) + 1, F.least(F.floor(F.col("hi") * (k + 1) / F.col("n")), F.lit(k))
    return run.where(first <= last).groupBy("f").agg(F.array_sort(F.collect_set("v")).alias("q"))


def ranked_values(cells: DataFrame, k: int) -> DataFrame:
    """(f, q): the exact value at each rank ceil(i*n/(k+1)), one per rank."""
    w = W.partitionBy("f").orderBy("v")
    run = build_sketches(cells, "exact", k).withColumn("hi", F.sum("c").over(w.rowsBetween(W.unboundedPreceding, 0))).withColumn("n", F.sum("c").over(W.partitionBy("f")))
    ask = run.select("f", "v", "hi", (F.col("hi") - F.col("c")).alias("lo"), "n", F.explode(F.sequence(F.lit(1), F.lit(k))).alias("i"))
    hit = ask.where((F.col("i") * F.col("n") > F.col("lo") * (k + 1)) & (F.col("i") * F.col("n") <= F.col("hi") * (k + 1)))
    return hit.groupBy("f").agg(F.transform(F.array_sort(F.collect_list(F.struct("i", "v"))), lambda x: x["v"]).alias("q"))


def propose_cuts(cells: DataFrame, k: int, kind: str = "gk", strategy: str = "quantile", eps: float | None = None, zero_cut: bool = False) -> DataFrame:
    """(f, cut): at most ``k`` ascending distinct candidates per feature, one more with ``zero_cut``.

    strategy: quantile, equiwidth, or distinct (all values where there are at
    most ``k``, quantiles elsewhere).  ``zero_cut`` adds the smallest positive
    value, and zero where values are negative, so that absence is told apart.
    """
    clean = cells.where("v is not null and not isnan(v)")
    if strategy == "equiwidth":
        ends = clean.groupBy("f").agg(F.min("v").alias("lo"), F.max("v").alias("hi"))
        steps = F.transform(F.sequence(F.lit(1), F.lit(k)), lambda i: F.col("lo") + (F.col("hi") - F.col("lo")) * i / (k + 1))
        cuts = ends.select("f", F.array_sort(F.array_distinct(steps)).alias("cut"))
    elif kind == "exact" or strategy == "distinct":
        counts = build_sketches(clean, "exact", k)
        cuts = exact_quantiles(counts, k).select("f", F.col("q").alias("cut"))
        if strategy == "distinct":
            few = counts.groupBy("f").agg(F.count(F.lit(1)).alias("m"), F.array_sort(F.collect_set("v")).alias("all")).where(F.col("m") <= k)
            cuts = cuts.join(few, "f", "left").select("f", F.coalesce("all", "cut").alias("cut"))
    elif kind == "kll":
        sketched = build_sketches(clean, "kll", k)
        cuts = sketched.select("f", F.array_sort(F.array_distinct(F.kll_sketch_get_quantile_double("sketch", F.array(*map(F.lit, ranks(k)))))).alias("cut"))
    else:
        cuts = build_sketches(clean, "gk", k, eps).select("f", F.array_sort(F.array_distinct("q")).alias("cut"))
    if zero_cut:
        near = clean.groupBy("f").agg(F.min(F.when(F.col("v") > 0, F.col("v"))).alias("up"), F.max(F.when(F.col("v") < 0, F.lit(0.0))).alias("zero"))
        cuts = cuts.join(near, "f").select("f", F.array_sort(F.array_distinct(F.concat("cut", F.array_compact(F.array("up", "zero"))))).alias("cut"))
    return cuts


def rank_error(cells: DataFrame, cuts: DataFrame, k: int) -> DataFrame:
    """(f, i, error): distance of the i-th quantile's rank interval from the rank ceil(i*n/(k+1)), over n.

    ``cuts`` must still hold one value per rank (before duplicates go): columns f, q.
    """
    asked = cuts.select("f", F.posexplode("q").alias("i", "q")).withColumn("i", F.col("i") + 1)
    w = W.partitionBy("f").orderBy("v")
    run = cells.groupBy("f", "v").agg(F.count(F.lit(1)).alias("c")).withColumn("hi", F.sum("c").over(w.rowsBetween(W.unboundedPreceding, 0))).withColumn("n", F.sum("c").over(W.partitionBy("f")))
    hit = asked.withColumnRenamed("q", "v").join(run, ["f", "v"]).select("f", "i", "hi", (F.col("hi") - F.col("c") + 1).alias("lo"), "n")
    target = F.floor((F.col("i") * F.col("n") + k) / (k + 1))
    return hit.select("f", "i", (F.greatest(F.col("lo") - target, target - F.col("hi"), F.lit(0.0)) / F.col("n")).alias("error"))
