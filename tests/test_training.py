"""Training against NumPy brute force, invariants, edge cases and plan shapes."""

import math
import re
import shutil
import subprocess
import sys
from dataclasses import replace
from pathlib import Path

import numpy as np
import pytest
from hypothesis import given, settings
from hypothesis import strategies as st
from pyspark.sql import functions as F

from widetrees.config import FIXED_POINT, TrainParams
from widetrees.operators import binning, booster, histogram, packed, sketch
from widetrees.operators.nodeindex import NodeIndex
from widetrees.operators.phases import Phase, PhaseLog, expected_phases, legal_next
from widetrees.operators.sketch import GKSummary
from widetrees.plans import baselines, costmodel, metrics, workloads
from widetrees.sources import featurize as Z

SMALL = TrainParams(sigma=1.0, trees=2, depth=3, bins=8, sketch="exact")
ROWS = "row_id long, label double, feats array<struct<f:int,v:double>>"


def brute(x, y, cuts, p):
    """Boosting on a dense matrix, one node at a time: margins and (node -> (f, b))."""
    bins = np.stack([np.searchsorted(cuts[f], x[:, f], side="right") for f in range(x.shape[1])], axis=1)
    m, trees = np.zeros(len(y)), []
    for _ in range(p.trees):
        q = 1 / (1 + np.exp(-m))
        g, h = np.rint((q - y) * FIXED_POINT).astype(np.int64), np.rint(q * (1 - q) * FIXED_POINT).astype(np.int64)
        node, tree = np.zeros(len(y), int), {}
        for level in range(p.depth - 1):
            for i in range(2**level - 1, 2 ** (level + 1) - 1):
                mine = node == i
                if not mine.any():
                    continue
                G, H, best = g[mine].sum() / FIXED_POINT, h[mine].sum() / FIXED_POINT, None
                for f in range(x.shape[1]):
                    for b in range(len(cuts[f])):
                        left = mine & (bins[:, f] <= b)
                        if not left.any() or left.sum() == mine.sum():
                            continue
                        gl, hl = g[left].sum() / FIXED_POINT, h[left].sum() / FIXED_POINT
                        gain = 0.5 * (gl * gl / (hl + p.lam) + (G - gl) ** 2 / (H - hl + p.lam) - G * G / (H + p.lam)) - p.gamma
                        if gain > 0 and (best is None or gain > best[0] + 1e-12):
                            best = (gain, f, b)
                if best:
                    tree[i] = best[1:]
                    node[mine] = 2 * i + np.where(bins[mine, best[1]] <= best[2], 1, 2)
        for i in np.unique(node):
            mine = node == i
            m[mine] += p.eta * -(g[mine].sum() / FIXED_POINT) / (h[mine].sum() / FIXED_POINT + p.lam)
        trees.append(tree)
    return m, trees


@pytest.fixture(scope="module")
def toy(spark):
    rng = np.random.default_rng(1)
    x = np.where(rng.random((300, 6)) < 0.6, 0.0, rng.integers(-3, 6, (300, 6)).astype(float))
    y = ((x[:, 0] > 1) ^ (x[:, 3] < 0)).astype(float)
    data = [(i, float(y[i]), [(f, float(v)) for f, v in enumerate(x[i]) if v]) for i in range(300)]
    return spark.createDataFrame(data, ROWS), x, y


SCHEMES = [{}, {"impl": "arrow"}, {"aggregation": "partitioned", "servers": 10}, {"aggregation": "partitioned", "servers": 4, "pull": "dense"}, {"aggregation": "allreduce"}, {"aggregation": "mapreduce"}]
VARIANTS = [*SCHEMES, {"index": "none"}, *[{"index": i, **s} for i in ("none", "clustered") for s in SCHEMES[1:]]]


@pytest.mark.parametrize("change", VARIANTS)
def test_variants_equal_brute_force(spark, toy, change):
    rows, x, y = toy
    p = replace(SMALL, depth=4, **change)
    cuts = sketch.propose_cuts(rows.select(F.inline("feats")), p.bins, "exact", zero_cut=True)
    binned = binning.bin_rows(rows, cuts)
    model = booster.train_binned(binned, cuts, p)
    table = {r.f: r.cut for r in cuts.collect()}
    margins, trees = brute(x, y, [table.get(f, []) for f in range(6)], p)
    assert [{n.node: (n.f, n.b) for n in tree if not n.is_leaf} for tree in model.trees()] == trees
    got = {r.row_id: r.margin for r in model.predict(binned).collect()}
    assert np.allclose([got[i] for i in range(300)], margins, atol=1e-9)
    arrow = {r.row_id: r.margin for r in model.predict_arrow(binned).collect()}
    assert np.allclose([arrow[i] for i in range(300)], margins, atol=1e-9)


def test_bins_by_join_equal_bins_sent(toy):
    rows, _, _ = toy
    cuts = sketch.propose_cuts(rows.select(F.inline("feats")), 8, "exact", zero_cut=True)
    a = {r.row_id: [tuple(c) for c in r.bins] for r in binning.bin_rows(rows, cuts).collect()}
    b = {r.row_id: [tuple(c) for c in r.bins] for r in binning.bin_rows(rows, cuts, max_sent=0).collect()}
    assert a == b


def test_model_does_not_depend_on_partitions(spark, sf_small):
    rows = Z.line_rows(spark, sf_small)
    cuts = sketch.propose_cuts(rows.select(F.inline("feats")), 8, "exact")
    found = [[n.row() for n in booster.train_binned(binning.bin_rows(rows.repartition(k), cuts), cuts, SMALL).nodes] for k in (1, 5)]
    assert found[0] == found[1]


def test_loss_falls_and_children_partition_parents(spark, sf_small):
    rows = Z.line_rows(spark, sf_small)
    model, binned = booster.train(rows, replace(SMALL, trees=4, eta=0.5))
    losses = [metrics.logloss(binned.withColumn("prob", 1 / (1 + F.exp(-model.margin(t))))).first()[0] for t in range(5)]
    assert all(a > b for a, b in zip(losses, losses[1:]))
    for tree in model.trees():
        by = {n.node: n for n in tree}
        for n in tree:
            if not n.is_leaf:
                a, b = by[2 * n.node + 1], by[2 * n.node + 2]
                assert (a.g + b.g, a.h + b.h, a.n + b.n) == (n.g, n.h, n.n)


@pytest.mark.parametrize("data", [
    [],
    [(1, 1.0, [])],
    [(i, 1.0, [(0, 2.0)]) for i in range(5)],
    [(i, float(i % 2), [(0, 7.0)]) for i in range(6)],
    [(i, float(i % 2), [(0, float("nan")), (1, float(i % 2))]) for i in range(6)],
    [(i, float(i > 3), [(3, -float(i) - 1)]) for i in range(8)],
])
@pytest.mark.parametrize("change", [{}, {"bins": 1}, {"depth": 1}, {"trees": 0}, {"aggregation": "partitioned", "servers": 7}])
def test_edge_cases(spark, data, change):
    rows = spark.createDataFrame(data, ROWS)
    model, binned = booster.train(rows, replace(SMALL, **change))
    assert model.predict(binned).where("isnan(margin) or margin is null").count() == 0
    assert model.predict(binned).count() == len(data)


def plan_of(df):
    return df._jdf.queryExecution().executedPlan().toString().split("== Initial Plan ==")[-1]


def layer_plan(rows, change):
    """The plan of a run's second layer."""
    p = replace(SMALL, **change)
    cuts = sketch.propose_cuts(rows.select(F.inline("feats")), 8, "exact")
    shards = booster.Shards(binning.bin_rows(rows, cuts), 6, p)
    tree = [booster.Node(0, 0, 0, 0, 300 << 18, 300, 0.0, 0, 1, 0)]
    active = [booster.Node(0, i, 1, 0, 150 << 18, 150, 0.0) for i in (1, 2)]
    return plan_of(shards.layer(0)(tree + active, active))


def exchanges(plan):
    return len(re.findall(r"\bExchange\b", plan))


def test_a_layer_has_one_exchange_and_one_scan(toy):
    plan = layer_plan(toy[0], {"aggregation": "partitioned", "index": "clustered"})
    assert exchanges(plan) == 1 and plan.count("Scan parquet") == 1 and plan.count("MapInArrow") == 1


def test_ablation_plans_differ(toy):
    plans = {k: layer_plan(toy[0], v) for k, v in baselines.ABLATION.items()}
    read = {k: (p.count("sum_spans"), p.count("sum_all_rows("), p.count("sum_all_rows_for_one_node")) for k, p in plans.items()}
    assert read["neither"] == read["sparse_pull"] == (0, 0, 2)  # a scan for each of two nodes
    assert read["both"] == (1, 0, 0) and read["both_column"] == (0, 1, 0)
    assert "Coalesce 1" in plans["neither"] and "Coalesce 1" not in plans["sparse_pull"]


def test_schemes_agree_with_more_tasks_than_workers(spark):
    rng = np.random.default_rng(4)
    x = np.where(rng.random((400, 5)) < 0.5, 0.0, rng.integers(1, 9, (400, 5)).astype(float))
    y = (x[:, 0] + x[:, 1] > 6).astype(float)
    rows = spark.createDataFrame([(i, float(y[i]), [(f, float(v)) for f, v in enumerate(x[i]) if v]) for i in range(400)], ROWS)
    cuts = sketch.propose_cuts(rows.select(F.inline("feats")), 8, "exact", zero_cut=True)
    binned = binning.bin_rows(rows.repartition(20), cuts)
    assert packed.pack(binned, "logistic", 0.0).rdd.getNumPartitions() == 20
    spark.conf.set("spark.sql.files.maxPartitionBytes", "4k")
    spark.conf.set("spark.sql.files.openCostInBytes", "4k")
    try:
        found = [[n.row() for n in booster.train_binned(binned, cuts, replace(SMALL, workers=8, **s)).nodes] for s in SCHEMES]
    finally:
        spark.conf.unset("spark.sql.files.maxPartitionBytes")
        spark.conf.unset("spark.sql.files.openCostInBytes")
    assert all(f == found[0] for f in found) and len(found[0]) > 8


def test_builds_count_the_rows_they_read(toy):
    rows, _, _ = toy
    cuts = sketch.propose_cuts(rows.select(F.inline("feats")), 8, "exact")
    binned = binning.bin_rows(rows, cuts)
    model = booster.train_binned(binned, cuts, replace(SMALL, trees=1, depth=4))
    active = [n for n in model.nodes if n.level == 2]
    blocks, splits = packed.pack(binned, "logistic", 0.0), [s for s in booster.splits_of(model.nodes) if s[0] < 3]
    got = {i: packed.rows_touched(blocks, splits, [n.node for n in active], 6, replace(SMALL, impl="arrow", index=i)) for i in ("none", "column", "clustered")}
    assert got == {"none": 300 * len(active), "column": 300, "clustered": sum(n.n for n in active)}


def test_histograms_that_are_flushed_early_sum_up(toy):
    rows, _, _ = toy
    cuts = sketch.propose_cuts(rows.select(F.inline("feats")), 8, "exact")
    blocks = packed.pack(binning.bin_rows(rows.repartition(3), cuts), "logistic", 0.0)
    p = replace(SMALL, impl="arrow")
    whole, bits = (sorted(tuple(r) for r in histogram.summed(packed.build_local(blocks, [], [0], 6, p, flush=n), "node", "f", "b").collect()) for n in (10**6, 2))
    assert whole == bits and whole


def test_feature_samples_agree(spark):
    p = replace(SMALL, sigma=0.3, impl="arrow")
    small = packed.feature_mask(spark, 2000, 1, p)
    kept = {r.f for r in booster.sample_features(spark.range(2000).select(F.col("id").cast("int").alias("f")), 1, 0.3, p.seed, exact=False).collect()}
    assert set(np.flatnonzero(small).tolist()) == kept
    assert np.array_equal(packed.feature_mask(spark, 100_001, 1, p)[:2000], small)


def test_vectors_of_the_public_library(toy):
    rows, x, _ = toy
    got = {r.row_id: r.features for r in baselines.to_vectors(rows, 6).collect()}
    assert all(np.array_equal(got[i].toArray(), x[i]) for i in range(300)) and got[0].size == 6


def test_dictionary_ranks(spark):
    cells = spark.createDataFrame([(i, f"w{i * j % 37}") for i in range(60) for j in range(1, 8)], "row_id long, name string").distinct()
    got = {r.name: r.f for r in Z.dictionary(cells).collect()}
    df = {r.name: r["count"] for r in cells.groupBy("name").count().collect()}
    assert got == {n: k for k, n in enumerate(sorted(df, key=lambda n: (-df[n], n)))}


def test_comparisons_report_ratios():
    rows = workloads.compared([{"variant": "a", "per_tree_mean": 4.0}, {"variant": "b", "per_tree_mean": 2.0}], "a")
    assert [r["speedup"] for r in rows] == [1.0, 2.0] and rows[1]["seconds_saved"] == 2.0


def test_routing_does_not_shuffle(toy):
    rows, _, _ = toy
    model, binned = booster.train(rows, SMALL)
    plan = binned.select(booster.route(model.trees()[0]).alias("node"))._jdf.queryExecution().executedPlan().toString()
    assert "Exchange" not in plan


def test_feature_sampling_is_pushed_into_the_explode(toy):
    rows, _, _ = toy
    p = replace(SMALL, sigma=0.5)
    model, _ = booster.train(rows, p)
    used = {(n.tree, n.f) for n in model.nodes if n.f is not None}
    spark = rows.sparkSession
    for t in range(p.trees):
        kept = {r.f for r in booster.sample_features(spark.range(6).select(F.col("id").cast("int").alias("f")), t, 0.5, p.seed, exact=False).collect()}
        assert {f for u, f in used if u == t} <= kept


@settings(max_examples=60, deadline=None)
@given(st.lists(st.booleans(), min_size=1, max_size=60), st.integers(0, 5))
def test_node_index_invariants(goes_left, seed):
    index, left = NodeIndex(len(goes_left)), np.array(goes_left)
    a, b = index.split(0, left)
    assert a[0] == 0 and a[1] == b[0] and b[1] == len(left)
    assert sorted(index.order.tolist()) == list(range(len(left)))
    assert left[index.rows(1)].all() and not left[index.rows(2)].any()
    if a[1] > a[0]:
        again = np.random.default_rng(seed).random(len(left)) < 0.5
        c, d = index.split(1, again)
        assert (c[0], d[1]) == a and again[index.rows(3)].all() and not again[index.rows(4)].any()


def test_node_index_swaps_the_ends():
    index = NodeIndex(5)
    index.split(0, np.array([False, True, True, False, True]))
    assert index.order.tolist() == [4, 1, 2, 3, 0]


@settings(max_examples=60, deadline=None)
@given(st.lists(st.lists(st.integers(-50, 50), min_size=0, max_size=80), min_size=1, max_size=8), st.sampled_from([0.01, 0.05, 0.1]))
def test_gk_rank_bound(parts, eps):
    every = np.sort(np.concatenate([np.array(p, float) for p in parts]))
    merged = GKSummary(eps / 2)
    for p in parts:
        merged.merge(GKSummary(eps / 2).update(np.array(p, float)))
    assert merged.n == len(every)
    for q in (0.1, 0.5, 0.9) if len(every) else ():
        v, target = merged.query(q), max(1, math.ceil(q * len(every)))
        lo, hi = np.searchsorted(every, v, "left") + 1, np.searchsorted(every, v, "right")
        assert lo - target <= 2 * eps * len(every) + 1 and target - hi <= 2 * eps * len(every) + 1


def test_cost_model():
    assert costmodel.hist_figures(330_000, 100) == 66_000_000 and costmodel.pull_figures(10) == 60
    h, r = 66_000_000.0, 6.0
    cost = {s: costmodel.comm_cost(s, 50, 10, h, r)[2] for s in costmodel.SCHEMES}
    assert cost["partitioned"] < cost["allreduce"] < cost["mapreduce"]
    assert costmodel.comm_cost("partitioned", 50, 8, h, r)[2] > cost["allreduce"]  # below the crossover of 8.86 servers
    assert costmodel.crossover_servers(50) == pytest.approx(8.86, abs=0.01)
    a, b = costmodel.server_sweep()
    assert (a + b / 10) / (a + b / 20) == pytest.approx(1.23, abs=0.02)


@pytest.mark.parametrize("trees,depth", [(0, 1), (1, 1), (1, 4), (3, 2)])
def test_phase_sequence(trees, depth):
    found = [p for _, _, p in expected_phases(trees, depth)]
    assert found.count(Phase.CREATE_SKETCH) == found.count(Phase.PULL_SKETCH) == found.count(Phase.FINISH) == 1
    assert found.count(Phase.NEW_TREE) == trees and found.count(Phase.SPLIT_FIND) == trees * (depth - 1)
    with pytest.raises(ValueError):
        legal_next(Phase.FINISH, True, True)
    with pytest.raises(ValueError), PhaseLog().phase(Phase.NEW_TREE, 0, 0):
        pass


def test_auc_by_hand(spark):
    s = spark.createDataFrame([(1.0, 0.9), (0.0, 0.9), (1.0, 0.5), (0.0, 0.4), (1.0, 0.4), (0.0, 0.1)], "label double, prob double")
    # Pairs won 6, tied 2 of 9.
    assert metrics.auc_exact(s).first()[0] == pytest.approx((5 + 0.5 * 2) / 9)
    assert metrics.auc_exact(s.where("label > 0")).first()[0] is None
    low, mid, high = metrics.auc_binned(s).first()
    assert low <= mid <= high


def test_bad_parameters_are_refused():
    with pytest.raises(ValueError):
        TrainParams(sigma=0)
    for wrong in ({"aggregation": "gossip"}, {"index": "clustered"}, {"pull": "dense"}, {"pull": "dense", "aggregation": "allreduce"}, {"bins": 40_000}):
        with pytest.raises(ValueError):
            TrainParams(**wrong)


def test_library_does_not_need_the_text_operators(tmp_path):
    root = Path(__file__).resolve().parents[1]
    for f in (root / "widetrees").rglob("*.py"):
        if "llm" not in f.relative_to(root / "widetrees").parts:
            assert not re.search(r"^\s*(from|import) .*\bllm\b", f.read_text(), re.M), f
    # A copy without them still has every other query.
    shutil.copytree(root / "widetrees", tmp_path / "widetrees", ignore=shutil.ignore_patterns("llm", "__pycache__"))
    shutil.copy(root / "__spark_entry__.py", tmp_path)
    code = "import __spark_entry__ as e; q = e.queries(); assert len(q) > 170 and not [n for n in q if n.startswith('op1_') or n == 'pipeline']"
    subprocess.run([sys.executable, "-c", code], cwd=tmp_path, check=True)


def test_tokens_and_pairs_come_from_one_reading(spark, sf_small):
    docs = spark.createDataFrame([(1, "a b a"), (2, None), (3, ""), (4, "x"), (4, "x y")], "doc_id long, text string")
    got = sorted((r.doc_id, r.token) for r in Z.bigrams(docs, alone=True).collect())
    assert got == sorted((r.doc_id, r.token) for r in [*Z.tokens(docs).collect(), *Z.bigrams(docs).collect()])
    assert got == [(1, "a"), (1, "a"), (1, "a b"), (1, "b"), (1, "b a"), (4, "x"), (4, "x"), (4, "x y"), (4, "y")]
    # A union under joins is what Spark failed on at 0.1 GB: parts planned as 12 partitions ran as 24.
    plan = workloads.documents(spark, sf_small, "quality", bits=20, pairs=True).train._jdf.queryExecution().optimizedPlan().toString()
    assert "Union" not in plan


def test_batches_are_cut_by_cells(spark):
    import pyarrow as pa

    feats = pa.array([[1] * 3, [], None, [2] * 9, [3] * 4, [4]], pa.list_(pa.int64()))
    batch = pa.RecordBatch.from_arrays([pa.array(range(6)), feats], names=["k", "feats"])
    got = list(binning.pieces(iter([batch, batch.slice(0, 0)]), "feats", 5))
    assert [b.column(0).to_pylist() for b in got] == [[0, 1, 2], [3], [4, 5]]
    assert [x for b in got for x in b.column(1).to_pylist()] == feats.to_pylist()
    # Blocks hold a bounded number of cells, and lose none.
    rows = spark.createDataFrame([(i, float(i % 2), [(f, 1 + (i + f) % 3) for f in range(7)]) for i in range(50)], "row_id long, label double, bins array<struct<f:int,b:int>>").coalesce(1)
    made = [np.frombuffer(r.f, np.int32) for r in packed.pack(rows, "logistic", 0.0, 20).collect()]
    assert max(map(len, made)) <= 20 and sum(map(len, made)) == 350
