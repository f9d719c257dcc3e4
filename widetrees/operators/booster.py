"""Layer-wise training of boosted trees, and the model.

A layer is one job.  With a merge scheme, rows lie in packed shards
(:mod:`widetrees.operators.packed`): a scan, local sums, one exchange of cells,
and a search on the servers whose result is at most one record per node and
server, of which the leader takes the best.  The leader knows the totals of all
active nodes from the records of the layer before, and sends them along with the
tree; the cells of bucket 0 follow from them where the histogram lies.  Leaf sums
come from the split records too, so the last layer needs no job of its own.

Without a scheme (``plain``, ``sql``) Spark plans the sums itself: rows carry
their bins and margin, and a row's node is a projection of the tree so far.
"""

from __future__ import annotations

from collections.abc import Callable
from dataclasses import dataclass, field

from pyspark.sql import Column, DataFrame, SparkSession
from pyspark.sql import functions as F

from widetrees.config import FIXED_POINT, TrainParams
from widetrees.functions import columns as C
from widetrees.operators import aggregate, binning, histogram, packed, sketch, splitfind
from widetrees.operators.nodeindex import child_ids
from widetrees.operators.phases import Phase, PhaseLog
from widetrees.sources.scratch import discard, written

NODE_DDL = "tree int, node int, level int, is_leaf boolean, split_f int, split_b int, zero_b int, split_v double, gain double, g long, h long, n long, weight double"


@dataclass
class Node:
    """``s`` is the split's bucket counted from that of zero, ``zb`` the latter's number, ``v`` the cut."""

    tree: int
    node: int
    level: int
    g: int
    h: int
    n: int
    weight: float
    f: int | None = None
    s: int | None = None
    zb: int | None = None
    v: float | None = None
    gain: float | None = None

    @property
    def is_leaf(self) -> bool:
        return self.f is None

    @property
    def b(self) -> int | None:
        """The split's bucket counted from the lowest."""
        return None if self.s is None or self.zb is None else self.s + self.zb

    def row(self) -> tuple:
        return self.tree, self.node, self.level, self.is_leaf, self.f, self.b, self.zb, self.v, self.gain, self.g, self.h, self.n, self.weight


def weight_of(g: int, h: int, lam: float) -> float:
    g, h = g / FIXED_POINT, h / FIXED_POINT
    return -g / (h + lam) if h + lam > 0 else 0.0


def _lookup(pairs: dict[int, Column]) -> Column:
    return F.create_map(*[x for k, v in pairs.items() for x in (F.lit(k), v)])


def route(tree: list[Node]) -> Column:
    """Node of a row after all splits of ``tree`` so far: a projection over ``bins``."""
    node: Column = F.lit(0)
    levels = sorted({n.level for n in tree if not n.is_leaf})
    for level in levels:
        at = {n.node: F.struct(F.lit(n.f).alias("f"), F.lit(n.s).alias("b")) for n in tree if n.level == level and not n.is_leaf}
        node = _step(node, _lookup(at))
    return node


def _step(node: Column, splits: Column) -> Column:
    # One lambda binds the node and its split once, whatever they cost.
    def of(pair: Column) -> Column:
        s = pair["s"]
        found = F.try_element_at(F.filter("bins", lambda c: c["f"] == s["f"]), F.lit(1))["b"]
        return F.when(s.isNull(), pair["i"]).otherwise(2 * pair["i"] + F.when(F.coalesce(found, F.lit(0)) <= s["b"], 1).otherwise(2))

    bound = F.transform(F.array(node), lambda i: F.struct(i.alias("i"), F.try_element_at(splits, i).alias("s")))
    return F.transform(bound, of)[0]


def splits_of(tree: list[Node]) -> list[tuple[int, int, int]]:
    """(node, f, bucket) of the inner nodes, parents first."""
    return [(n.node, n.f, n.s) for n in sorted(tree, key=lambda n: n.node) if not n.is_leaf]


def leaf_value(tree: list[Node]) -> Column:
    return F.coalesce(F.try_element_at(_lookup({n.node: F.lit(n.weight) for n in tree if n.is_leaf}), route(tree)), F.lit(0.0))


@dataclass
class Model:
    params: TrainParams
    nodes: list[Node]
    cuts: DataFrame | None = None
    log: PhaseLog = field(default_factory=PhaseLog)

    def trees(self) -> list[list[Node]]:
        out: dict[int, list[Node]] = {}
        for n in self.nodes:
            out.setdefault(n.tree, []).append(n)
        return [out[t] for t in sorted(out)]

    def frame(self, spark: SparkSession) -> DataFrame:
        return spark.createDataFrame([n.row() for n in self.nodes], NODE_DDL)

    def margin(self, trees: int | None = None) -> Column:
        out: Column = F.lit(self.params.base_margin)
        for tree in self.trees()[:trees]:
            out = out + self.params.eta * leaf_value(tree)
        return out

    def predict(self, binned: DataFrame, group: int = 8) -> DataFrame:
        """``binned`` with margin and prob; some trees to a projection, so that no expression grows with T."""
        df, trees = binned.withColumn("margin", F.lit(self.params.base_margin)), self.trees()
        for at in range(0, len(trees), group):
            step: Column = F.col("margin")
            for tree in trees[at : at + group]:
                step = step + self.params.eta * leaf_value(tree)
            df = df.withColumn("margin", step)
        return df.withColumn("prob", C.probability(F.col("margin")))

    def predict_arrow(self, binned: DataFrame) -> DataFrame:
        """The same scores by NumPy over Arrow batches, the model sent once as arrays."""
        import numpy as np
        import pyarrow as pa

        trees = [{n.node: (n.f, n.s, n.weight) for n in tree} for tree in self.trees()]
        sent = binned.sparkSession.sparkContext.broadcast((trees, self.params.eta, self.params.base_margin, self.params.depth))
        keep = [c for c in binned.columns if c != "bins"]
        schema = binned.select(*keep, F.lit(0.0).alias("margin"), F.lit(0.0).alias("prob")).schema

        def run(batches):
            trees, eta, base, depth = sent.value
            for batch in batches:
                bins = batch.column(batch.schema.get_field_index("bins"))
                n = len(bins)
                flat, lengths = bins.flatten(), bins.value_lengths().fill_null(0).to_numpy()
                key = np.repeat(np.arange(n), lengths) << 32 | flat.field(0).to_numpy().astype(np.int64)
                b = flat.field(1).to_numpy()
                order = np.argsort(key, kind="stable")
                key, b = key[order], b[order]
                margin = np.full(n, base)
                for tree in trees:
                    node, weight = np.zeros(n, np.int64), np.zeros(n)
                    for _ in range(depth - 1):
                        for i in np.unique(node).tolist():
                            f, cut, _w = tree.get(i, (None,) * 3)
                            if f is None:
                                continue
                            rows = np.flatnonzero(node == i)
                            want = rows << 32 | f
                            at = np.minimum(np.searchsorted(key, want), max(len(key) - 1, 0))
                            got = np.where(key[at] == want, b[at], 0) if len(key) else np.zeros(len(rows))
                            node[rows] = 2 * i + np.where(got <= cut, 1, 2)
                    for i in np.unique(node).tolist():
                        weight[node == i] = tree[i][2]
                    margin = margin + eta * weight
                yield pa.RecordBatch.from_arrays([*[batch.column(batch.schema.get_field_index(c)) for c in keep], pa.array(margin), pa.array(1 / (1 + np.exp(-margin)))], names=[*keep, "margin", "prob"])

        return binned.mapInArrow(run, schema)

    def save(self, spark: SparkSession, path: str) -> None:
        self.frame(spark).coalesce(1).write.mode("overwrite").parquet(f"{path}/nodes")
        spark.createDataFrame([(self.params.eta, self.params.base_margin, self.params.depth, self.params.loss)], "eta double, base_margin double, depth int, loss string").coalesce(1).write.mode("overwrite").parquet(f"{path}/params")
        if self.cuts is not None:
            self.cuts.write.mode("overwrite").parquet(f"{path}/cuts")

    @classmethod
    def load(cls, spark: SparkSession, path: str) -> Model:
        p = spark.read.parquet(f"{path}/params").first()
        rows = spark.read.parquet(f"{path}/nodes").orderBy("tree", "node").collect()
        nodes = [Node(r.tree, r.node, r.level, r.g, r.h, r.n, r.weight, r.split_f, None if r.split_b is None else r.split_b - r.zero_b, r.zero_b, r.split_v, r.gain) for r in rows]
        return cls(TrainParams(eta=p.eta, base_margin=p.base_margin, depth=p.depth, loss=p.loss), nodes)

    def describe(self, spark: SparkSession) -> DataFrame:
        return self.frame(spark).groupBy("tree").agg(F.count(F.lit(1)).alias("nodes"), F.sum(F.col("is_leaf").cast("int")).alias("leaves"), F.max("level").alias("deepest"), F.sum("gain").alias("gain"))

    def importance(self, spark: SparkSession, kind: str = "gain") -> DataFrame:
        """(f, importance): summed gain, number of splits, or rows covered."""
        value = {"gain": F.sum("gain"), "count": F.count(F.lit(1)).cast("double"), "cover": F.sum("n").cast("double")}[kind]
        return self.frame(spark).where("not is_leaf").groupBy(F.col("split_f").alias("f")).agg(value.alias("importance"))


def with_gradients(rows: DataFrame, loss: str) -> DataFrame:
    """(…, g, h) as integers of the common scale."""
    return rows.withColumn("g", C.fixed(C.gradient(F.col("margin"), F.col("label"), loss))).withColumn("h", C.fixed(C.curvature(F.col("margin"), loss)))


def sample_keep(tree: int, params: TrainParams, exact: DataFrame | None = None):
    """Predicate over a cell's feature for the tree's sample, or None when all features take part.

    The hash of the feature decides, so there is no message and no exchange;
    ``sample_features`` gives the exact-size variant as a table.
    """
    if params.sigma >= 1:
        return None
    return lambda c: C.sampled(c["f"], tree, params.sigma, params.seed)


def sample_features(features: DataFrame, tree: int, sigma: float, seed: int, exact: bool = True) -> DataFrame:
    """(f): the tree's features, ceil(sigma*M) of them when ``exact``."""
    hashed = features.select("f", C.md5_long(C.seeded(seed, F.lit(tree), F.col("f"))).alias("r"))
    if not exact:
        return hashed.where(F.col("r") < int(sigma * 2**32)).select("f")
    import math

    return hashed.orderBy("r", "f").limit(math.ceil(sigma * features.count())).select("f")


#: Finds the split records of a layer: (tree so far, active nodes) to rows of a node's best, one per server or one.
Layer = Callable[[list[Node], list[Node]], DataFrame]


def column_layer(rows: DataFrame, keep, params: TrainParams) -> Layer:
    """Layers over rows with node as a column, summed as Spark plans it."""

    def layer(tree: list[Node], active: list[Node]) -> DataFrame:
        ids = [n.node for n in active]
        placed = rows.withColumn("node", route(tree))
        hist = histogram.build_per_node(placed, ids, keep) if params.index == "none" else histogram.build_sql(placed.where(F.col("node").isin(ids)), keep)
        return splitfind.find_splits(hist, histogram.known_totals(rows.sparkSession, active), params.lam, params.gamma, params.min_child_h)

    return layer


def packed_layer(blocks: DataFrame, features: int, mask, params: TrainParams) -> Layer:
    """Layers over packed shards: local histograms, a merge scheme, a search where the merged histogram lies."""

    def layer(tree: list[Node], active: list[Node]) -> DataFrame:
        totals = histogram.known_totals(blocks.sparkSession, active)
        local = packed.build_local(blocks, splits_of(tree), [n.node for n in active], features, params, mask)
        limits = params.lam, params.gamma, params.min_child_h
        if params.aggregation == "partitioned" and params.pull == "sparse":
            return splitfind.local_best(splitfind.place(local, features, params.servers), totals, *limits)
        hist = aggregate.merge(local, params.aggregation, params.workers, params.servers, features)
        return splitfind.find_splits(hist, totals, *limits) if params.aggregation == "plain" else splitfind.dense_pull(hist, totals, *limits)

    return layer


def grow_tree(t: int, root: Node, layer: Layer, params: TrainParams, log: PhaseLog) -> list[Node]:
    """One tree, a layer at a time."""
    tree, active = [root], [root]
    for level in range(params.depth - 1):
        if not active or not root.n:
            break
        with log.phase(Phase.BUILD_HISTOGRAM, t, level, active=True):
            # One job: built, pushed, merged and searched on the servers.
            records = layer(tree, active).collect()
        with log.phase(Phase.SPLIT_FIND, t, level):
            best: dict[int, object] = {}
            for r in records:
                best[r.node] = splitfind.better(best[r.node], r) if r.node in best else r
        with log.phase(Phase.SPLIT_NODE, t, level):
            by_id, active = {n.node: n for n in tree}, []
            for r in sorted((r for r in best.values() if r.gain > 0), key=lambda r: r.node):
                n = by_id[r.node]
                n.f, n.s, n.gain = r.f, r.b, r.gain
                left, right = child_ids(r.node)
                for i, (g, h, c) in ((left, (r.gl, r.hl, r.nl)), (right, (n.g - r.gl, n.h - r.hl, n.n - r.nl))):
                    active.append(Node(t, i, level + 1, g, h, c, weight_of(g, h, params.lam)))
            tree += active
    return tree


def name_cuts(tree: list[Node], cuts: DataFrame) -> None:
    """Fill in the cut and the zero bucket of a tree's splits: a look-up of the few features it uses."""
    used = sorted({n.f for n in tree if not n.is_leaf})
    found = {r.f: (r.zb, r.cut) for r in cuts.where(F.col("f").isin(used)).select("f", "cut", binning.zero_bucket().alias("zb")).collect()} if used else {}
    for n in tree:
        if not n.is_leaf:
            n.zb, cut = found[n.f]
            n.v = cut[n.b]


class Shards:
    """What a run trains on: written once per tree, so that neither lineage nor plan grows."""

    def __init__(self, binned: DataFrame, features: int, params: TrainParams):
        self.params, self.features, self.spark = params, features, binned.sparkSession
        self.packed = params.packed
        self.path: str | None = None
        self._keep(packed.pack(binned, params.loss, params.base_margin) if self.packed else binned.where("label is not null").withColumn("margin", F.lit(params.base_margin)))

    def _keep(self, df: DataFrame) -> None:
        old = self.path
        self.data, self.path = written(df, "shards")
        if old:
            discard(self.spark, old)

    def root(self, t: int) -> Node:
        rows = self.data if self.packed else with_gradients(self.data, self.params.loss)
        sums = rows.agg(F.sum("sg"), F.sum("sh"), F.sum("n")) if self.packed else rows.agg(F.sum("g"), F.sum("h"), F.count(F.lit(1)))
        g, h, n = (int(x or 0) for x in sums.first())
        return Node(t, 0, 0, g, h, n, weight_of(g, h, self.params.lam))

    def layer(self, t: int) -> Layer:
        if self.packed:
            return packed_layer(self.data, self.features, packed.feature_mask(self.spark, self.features, t, self.params), self.params)
        return column_layer(with_gradients(self.data, self.params.loss), sample_keep(t, self.params), self.params)

    def move(self, tree: list[Node]) -> None:
        """Update predictions by a finished tree."""
        if self.packed:
            self._keep(packed.moved_margins(self.data, splits_of(tree), {n.node: self.params.eta * n.weight for n in tree if n.is_leaf}, self.params.loss))
        else:
            self._keep(self.data.withColumn("margin", F.col("margin") + self.params.eta * leaf_value(tree)))

    def close(self) -> None:
        if self.path:
            discard(self.spark, self.path)


def train_binned(binned: DataFrame, cuts: DataFrame, params: TrainParams, log: PhaseLog | None = None) -> Model:
    """Train on rows (label, bins, ...) that were binned with ``cuts``."""
    model = Model(params, [], cuts, log or PhaseLog())
    log = model.log
    if log.last is None:
        with log.phase(Phase.CREATE_SKETCH, 0, 0):
            pass  # made by whoever made the cuts
    with log.phase(Phase.PULL_SKETCH, 0, 0):
        features = int(cuts.agg(F.max("f")).first()[0] or 0) + 1
        shards = Shards(binned, features, params)
    try:
        for t in range(params.trees):
            with log.phase(Phase.NEW_TREE, t, 0, more_trees=True):
                root, layer = shards.root(t), shards.layer(t)
            tree = grow_tree(t, root, layer, params, log)
            name_cuts(tree, cuts)
            model.nodes += tree
            if t + 1 < params.trees:
                shards.move(tree)
        last = max((n.tree for n in model.nodes), default=0)
        with log.phase(Phase.FINISH, last, max((n.level for n in model.nodes if n.tree == last), default=0), more_trees=False):
            pass
    finally:
        shards.close()
    return model


def materialised(df: DataFrame) -> DataFrame:
    """A written copy in the session's shared folder, free of lineage."""
    return written(df)[0]


def train(rows: DataFrame, params: TrainParams, zero_cut: bool = True, strategy: str = "quantile") -> tuple[Model, DataFrame]:
    """Sketch, propose, bin, boost.  Returns the model and the binned rows."""
    log = PhaseLog()
    with log.phase(Phase.CREATE_SKETCH, 0, 0):
        cuts = materialised(sketch.propose_cuts(rows.select(F.inline("feats")), params.bins, params.sketch, strategy, zero_cut=zero_cut))
    binned = materialised(binning.bin_rows(rows, cuts, params.max_sent_cuts))
    return train_binned(binned, cuts, params, log), binned
