"""Shared kernels: Arrow text batches, word scanning, reliable checkpoints.

Texts travel as UTF-8 byte buffers.  A batch is cut into *blocks* of bounded
byte size, so that NumPy temporaries stay small however large an Arrow batch
is; a single text larger than the bound forms a block of its own.
"""

from __future__ import annotations

import contextlib
import ctypes
import gc
import tempfile
from collections.abc import Callable, Hashable, Iterator

import numpy as np
import pandas as pd
import pyarrow as pa
import pyarrow.compute as pc
from pyspark.sql import Column, DataFrame, SparkSession
from pyspark.sql import functions as F

BLOCK_BYTES = 1 << 20

#: ASCII white space: blank, tab, line feed, vertical tab, form feed, return.
SPACE = np.zeros(256, dtype=bool)
SPACE[[0x20, 0x09, 0x0A, 0x0B, 0x0C, 0x0D]] = True

#: Upper-case ASCII folded onto lower case, every other byte kept.
FOLD = np.arange(256, dtype=np.uint8)
FOLD[0x41:0x5B] += 32


def shared_folder(spark: SparkSession) -> str:
    """The folder that all executors share, as the session names it.

    Only a local session without such a setting (tests) gets a temporary one.
    """
    sc = spark.sparkContext
    if sc.getCheckpointDir() is None:
        folder = spark.conf.get("spark.checkpoint.dir", None)
        if folder is None:
            if not sc.master.startswith("local[") and sc.master != "local":
                raise ValueError("set spark.checkpoint.dir to a folder that all executors share")
            folder = tempfile.mkdtemp(prefix="widetrees-checkpoint-")
        sc.setCheckpointDir(folder)
    return sc.getCheckpointDir()


#: Bytes of a batch that a Python worker is handed at once.
BATCH_BYTES = 4 << 20


def bound_batches(spark: SparkSession, limit: int = BATCH_BYTES) -> None:
    """Let the session hand rows to Python in batches of about ``limit`` bytes.

    Spark's own bound is 64 MB; a batch lies in the task's buffers, in those of its
    worker, and once more in what the worker makes of it.  Results do not depend on it.
    """
    spark.conf.set("spark.sql.execution.arrow.maxBytesPerBatch", str(limit))


def cut_lineage(df: DataFrame) -> DataFrame:
    """Materialise ``df`` in the shared checkpoint folder and forget its plan."""
    shared_folder(df.sparkSession)
    return df.checkpoint(eager=True)


def crc_mod(col: Column | str, m: int) -> Column:
    """crc32 of the decimal text of a column, modulo ``m``."""
    return F.pmod(F.crc32(F.col(col).cast("string") if isinstance(col, str) else col.cast("string")), F.lit(m))


def held_out(m: int, r: int) -> Column:
    """True where crc32(doc_id as text) mod m equals r; a null id is never held out."""
    return F.coalesce(crc_mod("doc_id", m) == r, F.lit(False))


def bounded_ids(df: DataFrame, limit: int, key: str = "doc_id") -> DataFrame:
    """At most ``limit`` distinct ids, chosen by a hash of the id (not by position)."""
    ids = df.select(key).where(F.col(key).isNotNull()).distinct()
    return ids.orderBy(F.xxhash64(F.lit("sample"), key), key).limit(limit)


def labelled_sample(docs: DataFrame, target: DataFrame, limit: int, *extra: str) -> DataFrame:
    """``docs`` text (and ``extra`` columns) joined with at most ``limit`` target rows.

    ``target`` has doc_id and y.  The sample's ids are bounded by ``limit``, so
    sending them to every task is safe; of repeated rows of an id the one of the
    smallest text counts.
    """
    one = target.where(F.col("y").isNotNull() & F.col("doc_id").isNotNull()).groupBy("doc_id").agg(F.max("y").alias("y"))
    picked = one.orderBy(F.xxhash64(F.lit("sample"), "doc_id"), "doc_id").limit(limit)
    one = docs.select("doc_id", "text", *extra).join(F.broadcast(picked), "doc_id").groupBy("doc_id", "y").agg(F.min(F.struct("text", *extra)).alias("s"))
    return one.select("doc_id", "y", "s.text", *[f"s.{c}" for c in extra])


def labelled(docs: DataFrame, target: DataFrame) -> DataFrame:
    """doc_id, y (0 or 1) and text of every document with a target row.

    Sorted ids and their marks, nine bytes a label, are sent to every task; of
    repeated rows of an id the one of the smallest text counts.
    """
    one = target.where(F.col("y").isNotNull() & F.col("doc_id").isNotNull()).groupBy(F.col("doc_id").cast("long").alias("doc_id")).agg((F.max("y") >= 0.5).cast("tinyint").alias("y")).toArrow()
    ids, marks = one.column("doc_id").to_numpy(), one.column("y").to_numpy()
    order = np.argsort(ids)
    sent = docs.sparkSession.sparkContext.broadcast((ids[order], marks[order]))

    @F.pandas_udf("tinyint")
    def mark(some: pd.Series) -> pd.Series:
        ids, marks = sent.value
        want = some.to_numpy().astype(np.int64)
        at = np.minimum(np.searchsorted(ids, want), max(len(ids) - 1, 0))
        found = ids[at] == want if len(ids) else np.zeros(len(want), bool)
        return pd.Series(np.where(found, marks[at] if len(ids) else 0, -1).astype(np.int8))

    some = docs.select(F.col("doc_id").cast("long").alias("doc_id"), "text").where("doc_id is not null").withColumn("m", mark("doc_id")).where("m >= 0")
    return some.groupBy("doc_id", "m").agg(F.min(F.struct("text")).alias("s")).select("doc_id", F.col("m").cast("double").alias("y"), "s.text")


def read_table(spark: SparkSession, sf_dir: str, name: str) -> DataFrame:
    return spark.read.parquet(f"{sf_dir}/{name}.parquet")


class Block:
    """A run of texts: their bytes laid end to end, and where each starts."""

    __slots__ = ("data", "offsets", "first")

    def __init__(self, data: np.ndarray, offsets: np.ndarray, first: int):
        self.data, self.offsets, self.first = data, offsets, first

    def __len__(self) -> int:
        return len(self.offsets) - 1

    def parts(self, limit: int = BLOCK_BYTES) -> Iterator[Block]:
        """The same texts as smaller blocks."""
        i, n, offs = 0, len(self), self.offsets
        while i < n:
            j = min(n, max(i + 1, int(np.searchsorted(offs, offs[i] + limit, side="right")) - 1))
            yield Block(self.data[offs[i] : offs[j]], offs[i : j + 1] - offs[i], i)
            i = j

    def texts(self) -> list[str]:
        raw, at = self.data.tobytes(), self.offsets
        return [raw[at[i] : at[i + 1]].decode("utf-8", "replace") for i in range(len(self))]


def text_blocks(column: pa.Array, limit: int = BLOCK_BYTES) -> Iterator[Block]:
    """Cut a string column (null: empty) into blocks of at most ``limit`` bytes."""
    if isinstance(column, pa.ChunkedArray):
        column = column.combine_chunks()
    if isinstance(column, pa.ChunkedArray):
        column = pa.concat_arrays(column.chunks) if column.num_chunks else pa.array([], pa.large_string())
    column = pc.fill_null(column.cast(pa.large_string()), "")
    if not len(column):
        return
    _, offs, data = column.buffers()
    offs = np.frombuffer(offs, dtype=np.int64)[column.offset : column.offset + len(column) + 1]
    data = np.frombuffer(data, dtype=np.uint8) if data is not None else np.zeros(0, np.uint8)
    yield from Block(data[offs[0] : offs[-1]], offs - offs[0], 0).parts(limit)


def spans_of(block: Block, inside: np.ndarray) -> tuple[np.ndarray, np.ndarray, np.ndarray]:
    """Maximal runs of true bytes that do not cross texts.

    Returns starts, ends (exclusive) and, per text, the index of its first run
    (length ``len(block) + 1``).
    """
    n = len(block.data)
    if n == 0:
        z = np.zeros(0, np.int64)
        return z, z, np.zeros(len(block) + 1, np.int64)
    first = block.offsets[:-1]
    first = first[first < n]
    opens = inside.copy()
    opens[1:] &= ~inside[:-1]
    opens[first] = inside[first]
    closes = inside.copy()
    closes[:-1] &= ~inside[1:]
    last = block.offsets[1:] - 1
    last = last[last >= 0]
    closes[last] = inside[last]
    starts, ends = np.flatnonzero(opens), np.flatnonzero(closes) + 1
    return starts, ends, np.searchsorted(starts, block.offsets)


class Hasher:
    """64-bit hashes of many byte spans at once.

    Bytes map to random 64-bit numbers, weighted by powers of an odd constant;
    prefix sums modulo 2**64 give every span's sum, which is shifted back to
    position zero and mixed.  Equal spans get equal hashes in every block.
    """

    BASE = 0x9E3779B97F4A7C15 | 1

    def __init__(self, seed: int = 7):
        self.table = np.random.default_rng(seed).integers(0, 2**63, 256, dtype=np.uint64) * np.uint64(2) + np.uint64(1)
        self.power = self.inverse = np.zeros(0, np.uint64)

    def _grow(self, n: int) -> None:
        n = max(n, 2 * len(self.power), 1 << 16)
        p = np.full(n, self.BASE, np.uint64)
        p[0] = 1
        q = np.full(n, pow(self.BASE, -1, 1 << 64), np.uint64)
        q[0] = 1
        self.power, self.inverse = np.cumprod(p), np.cumprod(q)

    def prefix(self, data: np.ndarray) -> np.ndarray:
        n = len(data)
        if n >= len(self.power):
            self._grow(n + 1)
        sums = np.zeros(n + 1, np.uint64)
        np.cumsum(self.table[data] * self.power[:n], out=sums[1:])
        return sums

    def spans(self, sums: np.ndarray, starts: np.ndarray, ends: np.ndarray) -> np.ndarray:
        if not len(starts):
            return np.zeros(0, np.uint64)
        return mix((sums[ends] - sums[starts]) * self.inverse[starts])


def mix(h: np.ndarray) -> np.ndarray:
    """Finalise 64-bit values so that their high and low bits are both usable."""
    h = h ^ (h >> np.uint64(32))
    h = h * np.uint64(0xD6E8FEB86659FD93)
    h = h ^ (h >> np.uint64(32))
    h = h * np.uint64(0xD6E8FEB86659FD93)
    return h ^ (h >> np.uint64(32))


def sum_by(values: np.ndarray, bounds: np.ndarray) -> np.ndarray:
    """Sums of the runs values[bounds[i]:bounds[i+1]], empty runs giving zero."""
    total = np.zeros((len(values) + 1,) + values.shape[1:], dtype=np.result_type(values, np.int64) if values.dtype.kind in "bui" else np.float64)
    np.cumsum(values, axis=0, out=total[1:])
    return total[bounds[1:]] - total[bounds[:-1]]


#: What a Python worker keeps from one task to the next, by its name.
_KEPT: dict[Hashable, object] = {}


def kept(name: Hashable, make: Callable[[], object]):
    """``make()``, made once in a worker and kept until a task ends or begins there that keeps another name or none."""
    if name not in _KEPT:
        _KEPT[name] = make()
    return _KEPT[name]


def release_memory(keep: Hashable = None) -> None:
    """Give memory back to the system, what is kept by other names included: idle Python workers stay alive between stages."""
    for name in [n for n in _KEPT if n != keep]:
        del _KEPT[name]
    gc.collect()
    pa.default_memory_pool().release_unused()
    with contextlib.suppress(OSError, AttributeError):
        ctypes.CDLL("libc.so.6").malloc_trim(0)


def tidy(run, keep: Hashable = None):
    """A batch generator that releases memory, but for what is kept as ``keep``, before and after its task."""

    def wrapped(batches):
        release_memory(keep)
        try:
            yield from run(batches)
        finally:
            release_memory(keep)

    return wrapped


def map_batches(df: DataFrame, kernel, schema: str, keep: Hashable = None) -> DataFrame:
    """Apply ``kernel(pa.RecordBatch) -> pa.RecordBatch | None`` to every Arrow batch."""

    def run(batches):
        for batch in batches:
            out = kernel(batch)
            if out is not None:
                yield out

    return df.mapInArrow(tidy(run, keep), schema)


def as_batch(columns: dict[str, object], schema: pa.Schema) -> pa.RecordBatch:
    return pa.RecordBatch.from_arrays([c if isinstance(c, pa.Array) else pa.array(c, type=f.type) for c, f in zip((columns[n] for n in schema.names), schema, strict=True)], schema=schema)


def sigmoid(z):
    return 1.0 / (1.0 + np.exp(-np.clip(z, -35, 35)))
