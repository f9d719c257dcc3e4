"""Training rows as packed shards, and the local work on them: spans, local histograms, margins.

A block is some thousand rows of one shard in binary columns: CSR arrays of
(feature, bucket), labels and margins, and the sums of its gradients.  A layer
reads blocks as they are, without building a row or a nested value, and sums
them in NumPy; what leaves a task is its local histogram, ready to be pushed.

Tasks keep nothing between jobs, so a block's node index is rebuilt by replaying
the tree's splits on its spans, which reads one feature per row and split.
Building the histogram then reads the rows of

* the spans of the active nodes (index ``clustered``),
* every row, once for the layer (``column``), or
* every row, once for each active node, each a scan of its own (``none``).
"""

from __future__ import annotations

import hashlib
from collections.abc import Iterator
from dataclasses import dataclass

import numpy as np
import pyarrow as pa
from pyspark import TaskContext
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from widetrees.config import FIXED_POINT, TrainParams
from widetrees.functions import columns as C
from widetrees.operators import binning
from widetrees.operators.nodeindex import NodeIndex, child_ids

BLOCK_DDL = "n long, sg long, sh long, ptr binary, f binary, b binary, label binary, margin binary"
_BLOCK = pa.schema([("n", pa.int64()), ("sg", pa.int64()), ("sh", pa.int64()), *[(c, pa.binary()) for c in ("ptr", "f", "b", "label", "margin")]])
_HIST = pa.schema([("worker", pa.int32()), ("node", pa.int32()), ("f", pa.int32()), ("b", pa.int32()), ("g", pa.int64()), ("h", pa.int64()), ("n", pa.int64())])
HIST_DDL = "worker int, node int, f int, b int, g long, h long, n long"


def fixed(x: np.ndarray) -> np.ndarray:
    """Integers of the common scale, halves away from zero as in the column form."""
    x = x * FIXED_POINT
    return (np.sign(x) * np.floor(np.abs(x) + 0.5)).astype(np.int64)


def gradients(margin: np.ndarray, label: np.ndarray, loss: str) -> tuple[np.ndarray, np.ndarray]:
    if loss == "logistic":
        p = 1.0 / (1.0 + np.exp(-margin))
        return fixed(p - label), fixed(p * (1.0 - p))
    return fixed(margin - label), np.full(len(margin), FIXED_POINT, np.int64)


@dataclass
class Block:
    """Rows of a shard; features rise within a row."""

    ptr: np.ndarray
    f: np.ndarray
    b: np.ndarray
    label: np.ndarray
    margin: np.ndarray

    def __post_init__(self) -> None:
        owner = np.repeat(np.arange(len(self.label)), np.diff(self.ptr))
        self.key = owner << 32 | self.f.astype(np.int64)

    @classmethod
    def of_row(cls, row: dict) -> Block:
        return cls(*(np.frombuffer(row[c], t) for c, t in (("ptr", np.int64), ("f", np.int32), ("b", np.int16), ("label", np.float64), ("margin", np.float64))))

    def buckets(self, rows: np.ndarray, f: int) -> np.ndarray:
        """Bucket of one feature in some rows; 0 where it is absent."""
        want = rows << 32 | f
        at = np.minimum(np.searchsorted(self.key, want), max(len(self.key) - 1, 0))
        return np.where(self.key[at] == want, self.b[at], 0) if len(self.key) else np.zeros(len(rows), np.int16)

    def cells(self, rows: np.ndarray) -> tuple[np.ndarray, np.ndarray]:
        """(position among ``rows``, place in f and b) of all their cells."""
        lo, size = self.ptr[rows], self.ptr[rows + 1] - self.ptr[rows]
        own = np.repeat(np.arange(len(rows)), size)
        return own, np.arange(size.sum()) - np.repeat(np.cumsum(size) - size, size) + lo[own]

    def index(self, splits: list[tuple[int, int, int]]) -> NodeIndex:
        """The node index after ``splits`` (node, f, b), parents first."""
        found = NodeIndex(len(self.label))
        for node, f, b in splits:
            found.split(node, lambda rows, f=f, b=b: self.buckets(rows, f) <= b)
        return found

    def nodes(self, splits: list[tuple[int, int, int]]) -> np.ndarray:
        """The node of every row, as a column."""
        node = np.zeros(len(self.label), np.int64)
        for i, f, b in splits:
            rows = np.flatnonzero(node == i)
            left, right = child_ids(i)
            node[rows] = np.where(self.buckets(rows, f) <= b, left, right)
        return node

    def packed(self, loss: str) -> dict[str, list]:
        g, h = gradients(self.margin, self.label, loss)
        return {"n": [len(self.label)], "sg": [int(g.sum())], "sh": [int(h.sum())], "ptr": [self.ptr.astype(np.int64).tobytes()], "f": [self.f.astype(np.int32).tobytes()], "b": [self.b.astype(np.int16).tobytes()], "label": [self.label.tobytes()], "margin": [self.margin.tobytes()]}


def _blocks(batches: Iterator[pa.RecordBatch]) -> Iterator[Block]:
    for batch in batches:
        for i in range(batch.num_rows):
            yield Block.of_row({c: batch.column(c)[i].as_buffer() for c in ("ptr", "f", "b", "label", "margin")})


def pack(binned: DataFrame, loss: str, base_margin: float, most: int = binning.PIECE) -> DataFrame:
    """Rows (label, bins) as blocks of at most an Arrow batch and ``most`` cells each; rows without a label take no part."""

    def run(batches):
        for batch in binning.pieces(batches, "bins", most):
            bins = batch.column(1)
            flat, size = bins.flatten(), bins.value_lengths().fill_null(0).to_numpy()
            owner = np.repeat(np.arange(len(size)), size)
            f, b = flat.field(0).to_numpy().astype(np.int64), flat.field(1).to_numpy()
            order = np.argsort(owner << 32 | f, kind="stable")
            label = batch.column(0).to_numpy().astype(np.float64)
            block = Block(np.concatenate(([0], np.cumsum(size))).astype(np.int64), f[order], b[order], label, np.full(len(label), base_margin))
            yield pa.RecordBatch.from_pydict(block.packed(loss), schema=_BLOCK)

    return binned.where("label is not null").select(F.col("label").cast("double").alias("label"), "bins").mapInArrow(run, BLOCK_DDL)


def feature_mask(spark: SparkSession, features: int, tree: int, params: TrainParams) -> np.ndarray | None:
    """One flag per feature for the tree's sample: the parameter that the leader pushes (a byte per feature)."""
    if params.sigma >= 1:
        return None
    mask, bound = np.zeros(features, bool), int(params.sigma * 2**32)
    if features <= 100_000:
        lead = f"{params.seed}|{tree}|"
        mask[[f for f in range(features) if int(hashlib.md5(f"{lead}{f}".encode()).hexdigest()[:8], 16) < bound]] = True
    else:
        kept = spark.range(features).where(C.sampled(F.col("id"), tree, params.sigma, params.seed)).toArrow()
        mask[kept.column("id").to_numpy()] = True
    return mask


class Sums:
    """Cells by key with running sums, in sorted runs that merge when they grow."""

    def __init__(self) -> None:
        self.parts: list[tuple[np.ndarray, np.ndarray]] = []
        self.size = 0

    def add(self, key: np.ndarray, values: list[np.ndarray]) -> None:
        if len(key):
            order = np.argsort(key)
            key = key[order]
            at = np.flatnonzero(np.concatenate(([True], key[1:] != key[:-1])))
            self.parts.append((key[at], np.stack([np.add.reduceat(v[order], at) for v in values])))
            self.size += len(at)

    def take(self) -> tuple[np.ndarray, np.ndarray]:
        """Everything as one sorted run."""
        if not self.parts:
            return np.zeros(0, np.int64), np.zeros((3, 0), np.int64)
        if len(self.parts) > 1:
            parts, self.parts = self.parts, []
            self.add(np.concatenate([k for k, _ in parts]), list(np.concatenate([s for _, s in parts], axis=1)))
        self.size = len(self.parts[0][0])
        return self.parts[0]


def active_rows(block: Block, splits: list[tuple[int, int, int]], active: list[int], index: str) -> tuple[list[tuple[int, np.ndarray]], int]:
    """((active node, its rows), rows read to find and sum them)."""
    if index == "clustered":
        found = block.index(splits)
        rows = [(i, found.rows(i)) for i in active]
        return rows, sum(len(r) for _, r in rows)
    node = block.nodes(splits)
    return [(i, np.flatnonzero(node == i)) for i in active], len(node)


def _scan(blocks: DataFrame, splits, active: list[int], mask, features: int, params: TrainParams, flush: int, count_only: bool) -> DataFrame:
    sent = blocks.sparkSession.sparkContext.broadcast((splits, active, mask))
    off = 1 << 15  # buckets are 16-bit numbers
    index, loss = params.index, params.loss

    def out(worker: int, key: np.ndarray, s: np.ndarray) -> pa.RecordBatch:
        node, rest = np.divmod(key, features << 16)
        cols = [np.full(len(key), worker), np.array(sent.value[1])[node] if len(key) else node, rest >> 16, (rest & 0xFFFF) - off, *s]
        return pa.RecordBatch.from_arrays([pa.array(c.astype(t.to_pandas_dtype())) for c, t in zip(cols, _HIST.types)], schema=_HIST)

    def local(batches):
        splits, active, mask = sent.value
        worker, held, touched = TaskContext.get().partitionId(), Sums(), 0
        for block in _blocks(batches):
            found, read = active_rows(block, splits, active, index)
            touched += read
            if count_only:
                continue
            g, h = gradients(block.margin, block.label, loss)
            for k, (_, rows) in enumerate(found):
                own, at = block.cells(rows)
                if mask is not None:
                    some = mask[block.f[at]]
                    own, at = own[some], at[some]
                key = (k * features + block.f[at].astype(np.int64) << 16) + (block.b[at].astype(np.int64) + off)
                held.add(key, [g[rows][own], h[rows][own], np.ones(len(own), np.int64)])
            if held.size > flush:
                key, s = held.take()
                if held.size > flush // 2:
                    yield out(worker, key, s)
                    held = Sums()
        if count_only:
            yield pa.RecordBatch.from_pydict({"worker": [worker], "node": [-1], "f": [-1], "b": [0], "g": [0], "h": [0], "n": [touched]}, schema=_HIST)
        else:
            yield out(worker, *held.take())

    # The plan names what a task reads.
    local.__name__ = {"clustered": "sum_spans", "column": "sum_all_rows", "none": "sum_all_rows_for_one_node"}[index]
    return blocks.mapInArrow(local, HIST_DDL)


def build_local(blocks: DataFrame, splits: list[tuple[int, int, int]], active: list[int], features: int, params: TrainParams, mask: np.ndarray | None = None, flush: int = 4_000_000, count_only: bool = False) -> DataFrame:
    """Local histograms (worker, node, f, b, g, h, n) of the active nodes, summed inside each task.

    State is bounded: beyond ``flush`` cells a task emits what it has, which later
    sums absorb.  ``count_only`` reads the same rows and reports how many (as n).
    """
    if params.index != "none":
        return _scan(blocks, splits, active, mask, features, params, flush, count_only)
    out = None
    for node in active:
        one = _scan(blocks, splits, [node], mask, features, params, flush, count_only)
        out = one if out is None else out.unionAll(one)
    return out


def rows_touched(blocks: DataFrame, splits: list[tuple[int, int, int]], active: list[int], features: int, params: TrainParams) -> int:
    """Rows read by the builds of a layer, counted where they are read."""
    return build_local(blocks, splits, active, features, params, count_only=True).agg(F.sum("n")).first()[0] or 0


def moved_margins(blocks: DataFrame, splits: list[tuple[int, int, int]], step: dict[int, float], loss: str) -> DataFrame:
    """Blocks after a tree: each row's margin moved by its leaf's step."""
    sent = blocks.sparkSession.sparkContext.broadcast((splits, step))

    def run(batches):
        splits, step = sent.value
        for block in _blocks(batches):
            found, margin = block.index(splits), block.margin.copy()
            for leaf, by in step.items():
                margin[found.rows(leaf)] += by
            block.margin = margin
            yield pa.RecordBatch.from_pydict(block.packed(loss), schema=_BLOCK)

    return blocks.mapInArrow(run, BLOCK_DDL)
