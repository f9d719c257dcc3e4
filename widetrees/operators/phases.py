"""The seven phases of a run and the barrier between them.

A phase is one or more Spark actions; the end of the action is the barrier.
The driver is the leader.
"""

from __future__ import annotations

import time
from contextlib import contextmanager
from enum import Enum

from pyspark.sql import DataFrame, SparkSession


class Phase(Enum):
    CREATE_SKETCH = "create_sketch"
    PULL_SKETCH = "pull_sketch"
    NEW_TREE = "new_tree"
    BUILD_HISTOGRAM = "build_histogram"
    SPLIT_FIND = "split_find"
    SPLIT_NODE = "split_node"
    FINISH = "finish"


def legal_next(phase: Phase | None, more_trees: bool, active_nodes: bool) -> Phase:
    """The phase that must follow, given what is left to do after ``phase``.

    ``active_nodes``: some node of the current tree may still be split.
    """
    if phase is None:
        return Phase.CREATE_SKETCH
    if phase is Phase.CREATE_SKETCH:
        return Phase.PULL_SKETCH
    if phase is Phase.BUILD_HISTOGRAM:
        return Phase.SPLIT_FIND
    if phase is Phase.SPLIT_FIND:
        return Phase.SPLIT_NODE
    if phase is Phase.FINISH:
        raise ValueError("nothing follows the last phase")
    if phase in (Phase.NEW_TREE, Phase.SPLIT_NODE) and active_nodes:
        return Phase.BUILD_HISTOGRAM
    return Phase.NEW_TREE if more_trees else Phase.FINISH


def expected_phases(trees: int, depth: int) -> list[tuple[int, int, Phase]]:
    """(tree, level, phase) of a run in which every layer splits."""
    out, phase, tree, level = [], None, 0, 0
    while phase is not Phase.FINISH:
        made = tree if phase in (None, Phase.CREATE_SKETCH, Phase.PULL_SKETCH) else tree + 1
        phase = legal_next(phase, made < trees, phase in (Phase.NEW_TREE, Phase.SPLIT_NODE) and level < depth - 1)
        if phase is Phase.NEW_TREE:
            tree, level = (made, 0)
        out.append((tree, level, phase))
        if phase is Phase.SPLIT_NODE:
            level += 1
    return out


class PhaseLog:
    """What ran, in order, with wall seconds; refuses an illegal order."""

    def __init__(self) -> None:
        self.rows: list[tuple[int, int, int, str, float]] = []
        self.last: Phase | None = None

    @contextmanager
    def phase(self, phase: Phase, tree: int, level: int, more_trees: bool = True, active: bool = False):
        want = legal_next(self.last, more_trees, active)
        if phase is not want:
            raise ValueError(f"{phase} may not follow {self.last}; expected {want}")
        began = time.perf_counter()
        yield
        self.rows.append((len(self.rows), tree, level, phase.value, time.perf_counter() - began))
        self.last = phase

    def frame(self, spark: SparkSession) -> DataFrame:
        return spark.createDataFrame(self.rows, "seq long, tree int, level int, phase string, seconds double")

    def seconds_per_tree(self) -> dict[int, float]:
        out: dict[int, float] = {}
        for _, tree, _, phase, s in self.rows:
            if phase in ("new_tree", "build_histogram", "split_find", "split_node"):
                out[tree] = out.get(tree, 0.0) + s
        return out
