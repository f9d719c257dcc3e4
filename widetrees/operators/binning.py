"""Rows of values to rows of bucket numbers.

bucket(x) = number of cuts <= x, so ``x < cut[b]`` is ``bucket <= b``.  Rows store
buckets counted from the one that holds zero, and leave out cells that lie in it,
as if absent: a reader needs no table to know an absent feature's bucket, which
is 0 for every feature, and histograms recover its sums from totals.
"""

from __future__ import annotations

from collections.abc import Iterator

import numpy as np
import pyarrow as pa
from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

BINS = "array<struct<f:int,b:int>>"
#: Cells that a task works on at once: some tens of bytes each, whatever a batch holds.
PIECE = 500_000


def pieces(batches: Iterator[pa.RecordBatch], column: str, most: int = PIECE) -> Iterator[pa.RecordBatch]:
    """The same rows in batches of at most ``most`` cells of the list ``column``, a longer row alone."""
    for batch in batches:
        size = batch.column(batch.schema.get_field_index(column)).value_lengths().fill_null(0).to_numpy()
        end, at = np.cumsum(size.astype(np.int64)), 0
        while at < len(size):
            to = max(at + 1, int(np.searchsorted(end, (end[at - 1] if at else 0) + most, side="right")))
            yield batch.slice(at, to - at)
            at = to


def zero_bucket() -> Column:
    """Over ``cut``: the number of the bucket that zero falls into."""
    return F.size(F.filter("cut", lambda c: c <= 0))


def zero_buckets(cuts: DataFrame) -> DataFrame:
    """(f, zb): the bucket that zero falls into."""
    return cuts.select("f", zero_bucket().alias("zb"))


def bin_cells(cells: DataFrame, cuts: DataFrame) -> DataFrame:
    """Cells with bucket numbers (from the lowest) by a join on the feature: any number of features."""
    return cells.join(cuts, "f").select(*[c for c in cells.columns if c != "v"], F.expr("size(filter(cut, c -> c <= v))").alias("b"))


def bin_rows(rows: DataFrame, cuts: DataFrame, max_sent: int = 20_000_000) -> DataFrame:
    """``rows`` with ``bins`` in place of ``feats``.

    Cuts of at most ``max_sent`` figures are sent to every task and searched in
    Arrow batches without an exchange; wider tables join cells with cuts on the
    feature and regroup by row, which needs row_id.
    """
    figures = cuts.agg(F.sum(F.size("cut") + 1)).first()[0] or 0
    if figures <= max_sent:
        return _bin_rows_sent(rows, cuts)
    return _bin_rows_joined(rows, cuts)


def _bin_rows_sent(rows: DataFrame, cuts: DataFrame) -> DataFrame:
    table = cuts.orderBy("f").toArrow()
    f = table.column("f").to_numpy().astype(np.int64)
    lists = table.column("cut").combine_chunks() if table.num_rows else pa.array([], pa.list_(pa.float64()))
    if isinstance(lists, pa.ChunkedArray):
        lists = pa.concat_arrays(lists.chunks)
    values, bounds = lists.flatten().to_numpy(), np.concatenate(([0], np.cumsum(lists.value_lengths().to_numpy().astype(np.int64)))) if table.num_rows else np.zeros(1, np.int64)
    sent = rows.sparkSession.sparkContext.broadcast((f, values, bounds))
    keep = [c for c in rows.columns if c != "feats"]
    schema = rows.select(*keep, F.lit(None).cast(BINS).alias("bins")).schema

    def search(batches):
        ids, cut, at = sent.value
        for batch in pieces(batches, "feats"):
            feats = batch.column(batch.schema.get_field_index("feats"))
            flat = feats.flatten()
            ff, v = flat.field(0).to_numpy().astype(np.int64), flat.field(1).to_numpy()
            where = np.minimum(np.searchsorted(ids, ff), max(len(ids) - 1, 0))
            known = (ids[where] == ff) & ~np.isnan(v) if len(ids) else np.zeros(len(ff), bool)
            lo, hi = at[where], at[np.minimum(where + 1, len(at) - 1)]
            b, z = _count_le(cut, lo, hi, v), _count_le(cut, lo, hi, np.zeros(len(v)))
            stay = known & (b != z)
            lengths = feats.value_lengths().fill_null(0).to_numpy()
            owner = np.repeat(np.arange(len(lengths)), lengths)
            offsets = np.concatenate(([0], np.cumsum(np.bincount(owner[stay], minlength=len(lengths)))))
            cell = pa.StructArray.from_arrays([pa.array(ff[stay].astype(np.int32)), pa.array((b - z)[stay].astype(np.int32))], ["f", "b"])
            bins = pa.ListArray.from_arrays(pa.array(offsets.astype(np.int32)), cell)
            yield pa.RecordBatch.from_arrays([*[batch.column(batch.schema.get_field_index(c)) for c in keep], bins], names=[*keep, "bins"])

    return rows.mapInArrow(search, schema)


def _count_le(cut: np.ndarray, lo: np.ndarray, hi: np.ndarray, v: np.ndarray) -> np.ndarray:
    """Per element, how many of cut[lo:hi] are <= v: binary search on all elements at once."""
    a, b = lo.copy(), hi.copy()
    while True:
        live = a < b
        if not live.any():
            return a - lo
        mid = (a + b) // 2
        right = live & (cut[np.minimum(mid, len(cut) - 1)] <= v)
        a = np.where(right, mid + 1, a)
        b = np.where(live & ~right, mid, b)


def _bin_rows_joined(rows: DataFrame, cuts: DataFrame) -> DataFrame:
    """Cells meet cuts by a join on the feature.

    A feature with more cells than a fair share of a shuffle partition would be a
    hot key.  There are no more of those than partitions, so their cuts are sent
    instead; the join takes the rest.
    """
    spark, keep = rows.sparkSession, [c for c in rows.columns if c != "feats"]
    cells = rows.select("row_id", F.inline("feats"))
    parts = int(spark.conf.get("spark.sql.shuffle.partitions"))
    often = cells.groupBy("f").agg(F.count(F.lit(1)).alias("n"))
    share = (often.agg(F.sum("n")).first()[0] or 0) / parts
    hot = [r.f for r in often.where(F.col("n") > share).select("f").collect()] if parts > 1 else []
    frequent = _bin_rows_sent(rows, cuts.where(F.col("f").isin(hot)))
    rare = cells.where(~F.col("f").isin(hot)).join(cuts, "f").select("row_id", "f", F.expr("size(filter(cut, c -> c <= v))").alias("b"), zero_bucket().alias("zb")).where("b <> zb")
    packed = rare.groupBy("row_id").agg(F.collect_list(F.struct("f", (F.col("b") - F.col("zb")).alias("b"))).alias("others"))
    every = F.array_sort(F.concat("bins", F.coalesce("others", F.expr(f"cast(array() as {BINS})"))))
    return frequent.join(packed, "row_id", "left").select(*keep, every.alias("bins"))
