"""The experiments' data sets, re-expressed on the given tables, and the runs over them."""

from __future__ import annotations

import time
from collections.abc import Callable
from dataclasses import dataclass, field, replace

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from widetrees.config import TrainParams
from widetrees.functions.columns import train_split
from widetrees.operators import binning, booster, packed, sketch, splitfind
from widetrees.plans import baselines, metrics
from widetrees.sources import featurize as Z
from widetrees.sources.tables import load


@dataclass(frozen=True)
class Workload:
    """Rows split into train and test, over feature ids ordered so that prefixes make sense."""

    name: str
    train: DataFrame
    test: DataFrame
    features: int
    made: dict = field(default_factory=dict, compare=False)

    def binned(self, params: TrainParams) -> tuple[DataFrame, DataFrame, DataFrame]:
        """:func:`prepared`, once for all runs with the same sketches: they compare training, not preparation."""
        key = params.bins, params.sketch
        if key not in self.made:
            self.made[key] = prepared(self, params)
        return self.made[key]


def _split(name: str, cells: DataFrame, labels: DataFrame, features: int) -> Workload:
    rows = Z.pack_rows(cells, labels.select("row_id", "label")).join(labels.select("row_id", train_split(F.col("key")).alias("is_train")), "row_id")
    return Workload(name, rows.where("is_train").drop("is_train"), rows.where("not is_train").drop("is_train"), features)


def documents(spark: SparkSession, sf_dir: str, target: str = "toxic", n_features: int | None = None, min_df: int = 2, bits: int | None = None, pairs: bool = False) -> Workload:
    """Text classification over token counts: the news set's stand-in.

    ``n_features`` keeps the most frequent features; ``bits`` hashes instead.
    """
    labels = Z.doc_labels(spark, sf_dir, target)
    docs = load(spark, sf_dir, "documents").join(labels.select(F.col("row_id").alias("doc_id")), "doc_id", "left_semi")
    # No union of both: Spark may plan one by its parts' partitioning and run it without, and then its joins fail.
    found = Z.bigrams(docs, alone=True) if pairs else Z.tokens(docs)
    if bits is not None:
        return _split(f"docs_{target}_hashed", Z.token_cells(found, bits), labels, 1 << bits)
    cells = Z.token_cells(found)
    names = Z.dictionary(cells, min_df)
    cells = Z.named_to_ids(cells, names)
    if n_features is not None:
        cells = Z.prefix(cells, n_features)
    return _split(f"docs_{target}", cells, labels, n_features or names.count())


def baskets(spark: SparkSession, sf_dir: str, n_features: int | None = None, brands: bool = True) -> Workload:
    """Customer attributes over bought parts and suppliers: the user set's stand-in."""
    named = Z.basket_cells(spark, sf_dir, brands)
    names = Z.dictionary(named)
    cells = Z.named_to_ids(named, names)
    if n_features is not None:
        cells = Z.prefix(cells, n_features)
    return _split("basket", cells, Z.basket_labels(spark, sf_dir), n_features or names.count())


def dense(spark: SparkSession, sf_dir: str) -> Workload:
    """Line items with a planted target; rows have no id, the split hashes their figures."""
    rows = Z.line_rows(spark, sf_dir).withColumn("key", F.to_json("feats"))
    rows = rows.withColumn("is_train", train_split(F.col("key"))).drop("key")
    return Workload("line_dense", rows.where("is_train").drop("is_train"), rows.where("not is_train").drop("is_train"), len(Z.LINE_FEATURES))


def embeddings(spark: SparkSession, sf_dir: str) -> Workload:
    """Null control: labels are unrelated to the vectors."""
    rows = Z.embedding_rows(spark, sf_dir).withColumn("is_train", train_split(F.col("row_id").cast("string")))
    return Workload("embeddings", rows.where("is_train").drop("is_train"), rows.where("not is_train").drop("is_train"), 64)


WORKLOADS: dict[str, Callable[..., Workload]] = {"docs": documents, "basket": baskets, "line_dense": dense, "embeddings": embeddings}


def prepared(w: Workload, params: TrainParams) -> tuple[DataFrame, DataFrame, DataFrame]:
    """(binned train, binned test, cuts): sketches and bins come from the training rows alone.

    Rows are written once, as sketching and binning both read them.
    """
    train, test = booster.materialised(w.train), booster.materialised(w.test)
    cuts = booster.materialised(sketch.propose_cuts(train.select(F.inline("feats")), params.bins, params.sketch, zero_cut=True))
    both = [booster.materialised(binning.bin_rows(part, cuts, params.max_sent_cuts)) for part in (train, test)]
    return both[0], both[1], cuts


def run(w: Workload, params: TrainParams, repeats: int = 3) -> dict[str, float | str | int]:
    """Train and score: seconds per tree (mean, least, largest of ``repeats`` runs) and test AUC."""
    train, test, cuts = w.binned(params)
    seconds, model = [], None
    for _ in range(repeats):
        began = time.perf_counter()
        model = booster.train_binned(train, cuts, params)
        seconds.append((time.perf_counter() - began) / max(1, params.trees))
    auc = metrics.auc_exact(model.predict(test)).first()[0]
    return {"workload": w.name, "features": w.features, **spread(seconds), "auc": auc, "trees": params.trees}


def ablation(w: Workload, params: TrainParams, repeats: int = 3) -> list[dict]:
    """Neither optimisation, sparse pull alone, and with either index; seconds saved and speed-up over neither."""
    return compared([{"variant": k} | run(w, baselines.variant(params, k), repeats) for k in baselines.ABLATION], "neither")


def systems(w: Workload, params: TrainParams, repeats: int = 3, public: bool = True) -> list[dict]:
    """The three merge schemes, and Spark's public boosted trees; speed-up over the map-reduce scheme."""
    out = [{"variant": k} | run(w, baselines.variant(params, k), repeats) for k in baselines.SYSTEMS]
    if public:
        seconds = []
        for _ in range(repeats):
            began = time.perf_counter()
            model = baselines.public_trees(w.train, w.features, params)
            seconds.append((time.perf_counter() - began) / max(1, params.trees))
        auc = metrics.auc_exact(baselines.public_scores(model, w.test, w.features)).first()[0]
        out.append({"variant": "public_trees", "workload": w.name, "features": w.features, **spread(seconds), "auc": auc, "trees": params.trees})
    return compared(out, "mapreduce")


def spread(seconds: list[float]) -> dict[str, float]:
    """Mean, least and largest of repeated runs."""
    return {"per_tree_mean": sum(seconds) / len(seconds), "per_tree_min": min(seconds), "per_tree_max": max(seconds)}


def compared(rows: list[dict], base: str | int, key: str = "variant") -> list[dict]:
    """Rows with ``speedup``: the mean of the row whose ``key`` is ``base`` over the row's own."""
    reference = next(r["per_tree_mean"] for r in rows if r[key] == base)
    return [r | {"speedup": reference / r["per_tree_mean"], "seconds_saved": reference - r["per_tree_mean"]} for r in rows]


def feature_sweep(make: Callable[[int], Workload], sizes: list[int], params: TrainParams, repeats: int = 3) -> list[dict]:
    """Time and AUC of the three schemes over growing prefixes of the features."""
    return [r for n in sizes for r in systems(make(n), params, repeats, public=False)]


def server_sweep(w: Workload, params: TrainParams, servers=(1, 2, 5, 10, 20), repeats: int = 3) -> list[dict]:
    """Time over the number of servers, all else fixed; speed-up over ten."""
    return compared([{"servers": p} | run(w, replace(baselines.variant(params, "partitioned"), servers=p), repeats) for p in servers], 10 if 10 in servers else servers[0], "servers")


# --- counted figures of the same experiments ---


def _layers(model: booster.Model) -> list[tuple[list, list[int]]]:
    """(splits so far, active nodes) of each layer of the first tree."""
    tree = model.trees()[0]
    return [([s for s in booster.splits_of(tree) if s[0] < 2**lv - 1], [n.node for n in tree if n.level == lv]) for lv in range(model.params.depth - 1) if any(n.level == lv for n in tree)]


def _pulled(local: DataFrame, features: int, params: TrainParams) -> int:
    """Figures that come back to the leader: six per server and node with cells, or two per merged cell."""
    placed = splitfind.place(local, features, params.servers)
    if params.pull == "dense":
        return 2 * placed.count()
    return 6 * placed.select("server", "node").distinct().count()


def _shards(train: DataFrame, cuts: DataFrame, params: TrainParams) -> tuple[DataFrame, int]:
    return booster.materialised(packed.pack(train, params.loss, params.base_margin)), int(cuts.agg(F.max("f")).first()[0] or 0) + 1


def counted_ablation(train: DataFrame, cuts: DataFrame, params: TrainParams) -> list[tuple[str, int, int, bool]]:
    """(variant, rows read by the builds of the first tree, figures pulled, whether its trees are those of the first variant)."""
    blocks, features = _shards(train, cuts, params)
    out, first = [], None
    for name in baselines.ABLATION:
        p = baselines.variant(params, name)
        model = booster.train_binned(train, cuts, p)
        nodes = [n.row() for n in model.nodes]
        first = first or nodes
        touched = sum(packed.rows_touched(blocks, splits, active, features, p) for splits, active in _layers(model))
        pulled = sum(_pulled(packed.build_local(blocks, splits, active, features, p), features, p) for splits, active in _layers(model))
        out.append((name, touched, pulled, nodes == first))
    return out


def counted_servers(train: DataFrame, cuts: DataFrame, params: TrainParams, servers: tuple[int, ...]) -> list[tuple[int, int, int, bool]]:
    """(servers, figures of the root histogram on the fullest one, figures pulled, whether the trees are the same)."""
    blocks, features = _shards(train, cuts, params)
    out, first = [], None
    for n in servers:
        p = replace(baselines.variant(params, "partitioned"), servers=n)
        nodes = [x.row() for x in booster.train_binned(train, cuts, p).nodes]
        first = first or nodes
        local = packed.build_local(blocks, [], [0], features, p)
        fullest = splitfind.place(local, features, n).groupBy("server").count().agg(F.max("count")).first()[0] or 0
        out.append((n, 2 * fullest, _pulled(local, features, p), nodes == first))
    return out
