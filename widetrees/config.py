"""Training parameters."""

from __future__ import annotations

from dataclasses import dataclass

#: Gradients are summed as integers of this scale, so sums do not depend on their order.
FIXED_POINT = 1 << 20

LOSSES = ("logistic", "squared")
AGGREGATIONS = ("plain", "partitioned", "mapreduce", "allreduce")
PULLS = ("sparse", "dense")
INDEXES = ("column", "clustered", "none")
IMPLEMENTATIONS = ("sql", "arrow")
SKETCHES = ("gk", "kll", "exact")


@dataclass(frozen=True)
class TrainParams:
    """What a training run may vary.

    ``depth`` counts levels of nodes: 1 is a lone root, ``depth`` levels hold at
    most ``2**depth - 1`` nodes and take ``depth - 1`` rounds of splitting.
    ``impl`` says how the plain scheme sums; combinations that would not be
    honoured are refused.
    """

    sigma: float = 0.8
    trees: int = 100
    depth: int = 7
    bins: int = 100
    eta: float = 0.1
    lam: float = 1.0
    gamma: float = 0.0
    min_child_h: float = 0.0
    loss: str = "logistic"
    seed: int = 42
    workers: int = 8
    servers: int = 10
    aggregation: str = "plain"
    pull: str = "sparse"
    index: str = "column"
    sketch: str = "gk"
    impl: str = "sql"
    base_margin: float = 0.0
    max_sent_cuts: int = 20_000_000

    @property
    def packed(self) -> bool:
        """Do rows lie in packed shards?  Every merge scheme starts from their local histograms."""
        return self.aggregation != "plain" or self.impl == "arrow"

    def __post_init__(self) -> None:
        checks = {
            "sigma in (0, 1]": 0 < self.sigma <= 1,
            "trees >= 0": self.trees >= 0,
            "1 <= depth <= 20": 1 <= self.depth <= 20,
            "1 <= bins <= 32000": 1 <= self.bins <= 32000,
            "eta > 0": self.eta > 0,
            "lam >= 0": self.lam >= 0,
            "workers >= 1": self.workers >= 1,
            "servers >= 1": self.servers >= 1,
            f"loss in {LOSSES}": self.loss in LOSSES,
            f"aggregation in {AGGREGATIONS}": self.aggregation in AGGREGATIONS,
            f"pull in {PULLS}": self.pull in PULLS,
            f"index in {INDEXES}": self.index in INDEXES,
            f"impl in {IMPLEMENTATIONS}": self.impl in IMPLEMENTATIONS,
            f"sketch in {SKETCHES}": self.sketch in SKETCHES,
            "a clustered index needs packed shards: impl 'arrow' or a merge scheme": self.index != "clustered" or self.packed,
            "dense pull needs the partitioned scheme; the others search where they merge": self.pull == "sparse" or self.aggregation == "partitioned",
        }
        if wrong := [k for k, ok in checks.items() if not ok]:
            raise ValueError("; ".join(wrong))
