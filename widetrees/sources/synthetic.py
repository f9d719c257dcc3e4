"""A generated table of sparse rows with chosen size, for cost runs at any shape."""

from __future__ import annotations

import numpy as np
from pyspark.sql.datasource import DataSource, DataSourceReader, InputPartition


class SyntheticWide(DataSource):
    """Options rows, features, nnz, partitions, seed; schema row_id, label, feats.

    Every tenth feature id below 100 carries signal, the rest is noise.
    """

    @classmethod
    def name(cls) -> str:
        return "synthetic_wide"

    def schema(self) -> str:
        return "row_id long, label double, feats array<struct<f:int,v:double>>"

    def reader(self, schema) -> DataSourceReader:
        return _Reader({k.lower(): int(v) for k, v in self.options.items()})


class _Part(InputPartition):
    def __init__(self, lo: int, hi: int):
        self.lo, self.hi = lo, hi


class _Reader(DataSourceReader):
    def __init__(self, options: dict[str, int]):
        get = options.get
        self.rows, self.features, self.nnz, self.parts, self.seed = get("rows", 1000), get("features", 10_000), get("nnz", 50), get("partitions", 4), get("seed", 42)

    def partitions(self):
        edge = np.linspace(0, self.rows, self.parts + 1).astype(int).tolist()
        return [_Part(a, b) for a, b in zip(edge, edge[1:])]

    def read(self, partition):
        for i in range(partition.lo, partition.hi):
            rng = np.random.default_rng((self.seed, i))
            f = np.unique(np.minimum(rng.zipf(1.3, self.nnz), self.features) - 1)
            v = rng.integers(1, 5, len(f))
            label = float(v[(f < 100) & (f % 10 == 0)].sum() + rng.integers(0, 3) > 4)
            yield i, label, [(int(a), float(b)) for a, b in zip(f, v)]


def register(spark) -> None:
    spark.dataSource.register(SyntheticWide)
