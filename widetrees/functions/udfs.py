"""SQL-callable forms: functions, grouped aggregates and table functions."""

from __future__ import annotations

from collections.abc import Iterator

import pandas as pd
import pyarrow as pa
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F
from pyspark.sql.functions import arrow_udf, pandas_udf

from widetrees.operators.sketch import GKSummary


def register_sql(spark: SparkSession) -> None:
    """Temporary SQL functions equal to the column forms."""
    spark.sql("""create or replace temporary function split_gain(gl double, hl double, g double, h double, lam double, gamma double) returns double
        return 0.5 * (gl * gl / (hl + lam) + (g - gl) * (g - gl) / (h - hl + lam) - g * g / (h + lam)) - gamma""")
    spark.sql("""create or replace temporary function leaf_weight(g double, h double, lam double) returns double
        return case when h + lam > 0 then -g / (h + lam) else 0.0D end""")
    spark.sql("""create or replace temporary function server_of(idx bigint, dim bigint, servers int) returns int
        return cast(least(floor(idx / ceil(dim / servers)), servers - 1) as int)""")


def udf_gain():
    """The gain as an Arrow function."""

    @arrow_udf("double")
    def gain(gl: pa.Array, hl: pa.Array, g: pa.Array, h: pa.Array) -> pa.Array:
        a, b, c, d = (x.to_numpy(zero_copy_only=False) for x in (gl, hl, g, h))
        return pa.array(0.5 * (a * a / (b + 1) + (c - a) * (c - a) / (d - b + 1) - c * c / (d + 1)))

    return gain


def udaf_auc():
    """AUC of a group that fits one task; ``metrics.auc_exact`` is the unbounded form."""

    @pandas_udf("double")
    def auc(label: pd.Series, score: pd.Series) -> float:
        r = score.rank(method="average")
        pos = label > 0.5
        p, q = int(pos.sum()), int((~pos).sum())
        return float((r[pos].sum() - p * (p + 1) / 2) / (p * q)) if p and q else float("nan")

    return auc


def udaf_gk(eps: float, q: float):
    """A quantile of a group by the rank-error summary."""

    @pandas_udf("double")
    def gk(v: pd.Series) -> float:
        return GKSummary(eps / 2).update(v.to_numpy()).query(q)

    return gk


def udtf_sparse_parse():
    """``label f:v f:v`` lines to (label, f, v)."""

    @F.udtf(returnType="label double, f int, v double")
    class SparseParse:
        def eval(self, line: str) -> Iterator[tuple]:
            label, *cells = line.split()
            for c in cells:
                f, v = c.split(":")
                yield float(label), int(f), float(v)

    return SparseParse


def udtf_tree_paths():
    """A tree's nodes as arrays to (leaf, condition, weight), one row per leaf."""

    @F.udtf(returnType="leaf int, condition string, weight double")
    class TreePaths:
        def eval(self, node: list, split_f: list, split_v: list, weight: list) -> Iterator[tuple]:
            at = dict(zip(node, zip(split_f, split_v, weight)))
            stack = [(0, [])]
            while stack:
                i, path = stack.pop()
                f, v, w = at[i]
                if f is None:
                    yield i, " and ".join(path) or "true", w
                else:
                    stack.append((2 * i + 2, [*path, f"f{f} >= {v:g}"]))
                    stack.append((2 * i + 1, [*path, f"f{f} < {v:g}"]))

    return TreePaths


def tree_paths(nodes: DataFrame) -> DataFrame:
    """(tree, leaf, condition, weight) of a model's node table."""
    packed = nodes.groupBy("tree").agg(*[F.collect_list(F.struct("node", "split_f", "split_v", "weight")).alias("s")])
    arrays = packed.select("tree", *[F.col(f"s.{c}").alias(f"{c}s") for c in ("node", "split_f", "split_v", "weight")])
    call = udtf_tree_paths()
    return arrays.lateralJoin(call(*[F.col(f"{c}s").outer() for c in ("node", "split_f", "split_v", "weight")])).select("tree", "leaf", "condition", "weight")


