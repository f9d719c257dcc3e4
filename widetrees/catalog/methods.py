"""The training methods, their variants, baselines and measures, each with its SQL counterpart."""

from __future__ import annotations

from dataclasses import replace
from functools import cache

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from widetrees.catalog.registry import query
from widetrees.config import TrainParams
from widetrees.functions import columns as C
from widetrees.operators import aggregate, binning, booster, histogram, layout, nodeindex, packed, sketch, splitfind
from widetrees.operators.paramstore import Param, ParamStore
from widetrees.plans import baselines, costmodel, metrics, workloads
from widetrees.sources import featurize as Z
from widetrees.sources.scratch import scratch
from widetrees.sources.tables import load, shard

K = 8
MD5 = "('0x' || substr(md5({}), 1, 8))::bigint"
TOKENS_SQL = r"select doc_id row_id, token as name, count(*)::double v from (select doc_id, unnest(regexp_extract_all(lower(text), '\p{L}+')) token from documents) group by 1, 2"

# --- SQL building blocks: a source defines base (rid, y, tr), cells, cuts, zero (f, zb) and stored (rid, f, b) ---

CUTS_SQL = f"""base as (select row_number() over () rid, (l_extendedprice * (1 - l_discount) > 50000)::int y, true tr,
    [l_quantity, l_extendedprice, l_discount, l_tax, l_linenumber::double, l_partkey::double, l_suppkey::double] x from lineitem),
  cells as (select rid, y, (i - 1)::int f, x[i] v from base, range(1, 8) t(i)),
  vc as (select f, v, count(*) c from cells group by 1, 2),
  run as (select f, v, c, sum(c) over (partition by f order by v rows unbounded preceding) hi, sum(c) over (partition by f) n from vc),
  cuts as (select distinct f, v cut from run, range(1, {K + 1}) k(i) where i * n > (hi - c) * {K + 1} and i * n <= hi * {K + 1}),
  bins as (select c.rid, c.f, count(k.cut)::int b from cells c left join cuts k on k.f = c.f and k.cut <= c.v group by 1, 2)"""
LINE_SOURCE = f"""{CUTS_SQL},
  zero as (select f, (count(*) filter (cut <= 0))::int zb from cuts group by 1),
  stored as (select rid, f, b from bins join zero using (f) where b <> zb)"""


def sparse_source(base_and_cells: str, k: int = K) -> str:
    """Sparse cells of positive values: quantiles and the smallest value of the training rows as cuts; a bucket of 0 is not stored."""
    return f"""{base_and_cells},
  vc as (select f, v, count(*) c from cells join base using (rid) where tr group by 1, 2),
  run as (select f, v, c, sum(c) over (partition by f order by v rows unbounded preceding) hi, sum(c) over (partition by f) n from vc),
  cuts as (select distinct f, v cut from run, range(1, {k + 1}) q(i) where i * n > (hi - c) * {k + 1} and i * n <= hi * {k + 1} union select f, min(v) from vc group by 1),
  zero as (select distinct f, 0 zb from cuts),
  stored as (select rid, f, b from (select c.rid, c.f, count(q.cut)::int b from cells c join cuts q on q.f = c.f and q.cut <= c.v group by 1, 2) where b > 0)"""


SPLIT_SQL = f"{MD5.format("concat_ws('|', '42', {})")} % 10 < 8"


def docs_source(target: str = "toxic", bits: int | None = None, prefix: int | None = None, k: int = K) -> str:
    """Labelled documents over hashed tokens, or over the most frequent ``prefix`` tokens."""
    start = f"""base as (select doc_id rid, {target} y, {SPLIT_SQL.format("text")} tr from documents join labels using (doc_id)),
  tok as (select doc_id rid, unnest(regexp_extract_all(lower(text), '\\p{{L}}+')) token from documents semi join labels using (doc_id)),
  """
    if bits is not None:
        return sparse_source(start + f"cells as (select rid, ({MD5.format('token')} % {1 << bits})::int f, count(*)::double v from tok group by 1, 2)", k)
    return sparse_source(start + f"""counted as (select rid, token, count(*)::double v from tok group by 1, 2),
  names as (select token, (row_number() over (order by count(*) desc, token) - 1)::int f from counted group by 1 having count(*) >= 2),
  cells as (select rid, f, v from counted join names using (token) where f < {prefix})""", k)


BASKET_SOURCE = sparse_source(f"""bought as (select o_custkey, l_partkey, l_suppkey, p_brand in ('Brand#1', 'Brand#2', 'Brand#3') hit from orders join lineitem on o_orderkey = l_orderkey join part on l_partkey = p_partkey),
  base as (select o_custkey rid, (count(*) filter (hit) >= 4)::int y, {SPLIT_SQL.format("o_custkey::varchar")} tr from bought group by o_custkey),
  counted as (select o_custkey rid, unnest(['part=' || l_partkey, 'supp=' || l_suppkey]) as name, count(*)::double v from bought group by 1, 2),
  names as (select name, (row_number() over (order by count(*) desc, name) - 1)::int f from counted group by 1),
  cells as (select rid, f, v from counted join names using (name))""")

FX = "1048576"


def _gain() -> str:
    return "0.5 * (gl * gl / (hl + 1) + (tg - gl) * (tg - gl) / (th - hl + 1) - tg * tg / (th + 1))"


def tree_sql(trees: int, levels: int, eta: float = 0.1, source: str = LINE_SOURCE) -> str:
    """CTEs of a whole training run on a source: fit_T_L (splits), node_T_L (all rows), margin_T."""
    out = [source, "margin_0 as (select rid, y, tr, 0.0::double m from base)"]
    for t in range(trees):
        out.append(f"gh_{t} as (select rid, y, tr, m, round((1 / (1 + exp(-m)) - y) * {FX})::bigint g, round(1 / (1 + exp(-m)) * (1 - 1 / (1 + exp(-m))) * {FX})::bigint h from margin_{t})")
        out.append(f"node_{t}_0 as (select rid, 0 node from base)")
        for lv in range(levels - 1):
            out.append(f"""cell_{t}_{lv} as (select node, f, b, sum(g)::bigint g, sum(h)::bigint h, count(*) n from node_{t}_{lv} join gh_{t} using (rid) join stored using (rid) where tr and node >= {2**lv - 1} group by 1, 2, 3),
  sums_{t}_{lv} as (select node, sum(g)::bigint tg, sum(h)::bigint th, count(*) tn from node_{t}_{lv} join gh_{t} using (rid) where tr group by 1),
  hist_{t}_{lv} as (select node, f, b, g, h, n from cell_{t}_{lv} union all
    select node, f, zb, (tg - g)::bigint, (th - h)::bigint, (tn - n)::bigint from (select node, f, sum(g) g, sum(h) h, sum(n) n from cell_{t}_{lv} group by 1, 2) join zero using (f) join sums_{t}_{lv} using (node) where tn > n),
  run_{t}_{lv} as (select node, f, b, (sum(g) over w)::bigint gi, (sum(h) over w)::bigint hi, (sum(n) over w)::bigint nl, tg tgi, th thi, tn from hist_{t}_{lv} join sums_{t}_{lv} using (node)
    window w as (partition by node, f order by b rows unbounded preceding)),
  real_{t}_{lv} as (select node, f, b, gi, hi, nl, tgi, thi, tn, gi::double / {FX} gl, hi::double / {FX} hl, tgi::double / {FX} tg, thi::double / {FX} th from run_{t}_{lv} where nl < tn),
  cand_{t}_{lv} as (select node, f, b, {_gain()} gain, gi gl, hi hl, nl, tgi g, thi h, tn n from real_{t}_{lv}),
  fit_{t}_{lv} as (select * from (select *, row_number() over (partition by node order by gain desc, f, b) rn from cand_{t}_{lv}) join zero using (f) where rn = 1 and gain > 0),
  node_{t}_{lv + 1} as (select n.rid, case when s.node is null then n.node else 2 * n.node + case when coalesce(k.b, s.zb) <= s.b then 1 else 2 end end node
    from node_{t}_{lv} n left join fit_{t}_{lv} s on s.node = n.node left join stored k on k.rid = n.rid and k.f = s.f)""")
        last = f"node_{t}_{levels - 1}"
        out.append(f"""leaf_{t} as (select node, sum(g)::bigint g, sum(h)::bigint h, count(*) n, -(sum(g)::double / {FX}) / (sum(h)::double / {FX} + 1) w from {last} join gh_{t} using (rid) where tr group by 1),
  margin_{t + 1} as (select rid, y, tr, m + {eta} * coalesce(w, 0) m from gh_{t} join {last} using (rid) left join leaf_{t} using (node))""")
    return "with " + ",\n  ".join(out)


AUC_SQL = """r as (select y, rank() over (order by m) + (count(*) over (partition by m) - 1) / 2.0 r from {margin} where not tr)
    select round((sum(r) filter (y = 1) - count(*) filter (y = 1) * (count(*) filter (y = 1) + 1) / 2.0) / (count(*) filter (y = 1) * count(*) filter (y = 0)), 6) auc from r"""


def nodes_sql(trees: int, levels: int) -> str:
    parts = []
    for t in range(trees):
        parts += [f"select {t} tree, node, {lv} \"level\", false is_leaf, f, b, round(gain, 6) gain, g, h, n from fit_{t}_{lv}" for lv in range(levels - 1)]
        parts.append(f"select {t}, node, floor(log2(node + 1))::int, true, null, null, null, g, h, n from leaf_{t}")
    return " union all ".join(parts)


# --- Spark side of the fixture ---


@cache
def _line_at(app: str, sf_dir: str) -> tuple[DataFrame, DataFrame]:
    spark = SparkSession.active()
    rows = Z.line_rows(spark, sf_dir)
    cuts = booster.materialised(sketch.propose_cuts(rows.select(F.inline("feats")), K, "exact"))
    return booster.materialised(binning.bin_rows(rows, cuts)), cuts


def _line(spark: SparkSession, sf_dir: str) -> tuple[DataFrame, DataFrame]:
    """(binned rows with margin 0, cuts), written once in a session."""
    binned, cuts = _line_at(spark.sparkContext.applicationId, sf_dir)
    return binned.withColumn("margin", F.lit(0.0)), cuts


def _ready(spark: SparkSession, sf_dir: str) -> tuple[DataFrame, DataFrame, DataFrame]:
    """(rows with gradients at the root, zero buckets, cuts)."""
    binned, cuts = _line(spark, sf_dir)
    return booster.with_gradients(binned, "logistic").withColumn("node", F.lit(0)), binning.zero_buckets(cuts), cuts


def _merged(hist: DataFrame, rows: DataFrame, zero: DataFrame) -> DataFrame:
    """The whole histogram, with the cells of zero's bucket, buckets counted from the lowest."""
    return histogram.absolute(histogram.with_zero(hist, histogram.totals(rows)), zero).select(*HIST)


SMALL = TrainParams(sigma=1.0, trees=1, depth=3, bins=K, sketch="exact")
SPANS = replace(SMALL, impl="arrow", index="clustered")


def _model(spark: SparkSession, sf_dir: str, params: TrainParams = SMALL) -> tuple[booster.Model, DataFrame]:
    binned, cuts = _line(spark, sf_dir)
    return booster.train_binned(binned, cuts, params), binned


@cache
def _stump_at(app: str, sf_dir: str) -> booster.Model:
    return booster.train_binned(*_line_at(app, sf_dir), replace(SMALL, depth=2))


def _layer_rows(spark: SparkSession, sf_dir: str) -> tuple[DataFrame, DataFrame, DataFrame]:
    """Rows routed by the root split."""
    binned, cuts = _line(spark, sf_dir)
    stump = _stump_at(spark.sparkContext.applicationId, sf_dir)
    return booster.with_gradients(binned, "logistic").withColumn("node", booster.route(stump.nodes)), binning.zero_buckets(cuts), cuts


def _blocks(spark: SparkSession, sf_dir: str) -> tuple[DataFrame, list[tuple[int, int, int]], DataFrame]:
    """(packed shards, the root split, zero buckets)."""
    binned, cuts = _line(spark, sf_dir)
    return packed.pack(binned, "logistic", 0.0), booster.splits_of(_stump_at(spark.sparkContext.applicationId, sf_dir).nodes), binning.zero_buckets(cuts)


HIST = ("node", "f", "b", "g", "h", "n")
HIST0_SQL = f"{tree_sql(1, 2)} select node, f, b, g, h, n from hist_0_0"
HIST1_SQL = f"{tree_sql(1, 3)} select node, f, b, g, h, n from hist_0_1"
SPLIT = ("node", "f", "b", "gain", "gl", "hl", "nl", "g", "h", "n")


def _splits_sql(level: int) -> str:
    return f"{tree_sql(1, level + 2)} select node, f, b, round(gain, 6) gain, gl, hl, nl, g, h, n from fit_0_{level}"


def _shown(splits: DataFrame, zero: DataFrame) -> DataFrame:
    return histogram.absolute(splits, zero).select("node", "f", "b", F.round("gain", 6).alias("gain"), *SPLIT[4:])


# --- featurised rows, shards, candidates, bins ---


@query(TOKENS_SQL)
def tokens_sparse_rows(spark: SparkSession, sf_dir: str) -> DataFrame:
    return Z.token_cells(Z.tokens(load(spark, sf_dir, "documents")))


@query("""with l as (select o_custkey, l_partkey, l_suppkey, p_brand from orders join lineitem on o_orderkey = l_orderkey join part on l_partkey = p_partkey)
    select o_custkey row_id, unnest(['part=' || l_partkey, 'supp=' || l_suppkey, 'brand=' || p_brand]) as name, count(*)::double v from l group by 1, 2""")
def basket_sparse_rows(spark: SparkSession, sf_dir: str) -> DataFrame:
    return Z.basket_cells(spark, sf_dir, brands=True)


@query(f"with {CUTS_SQL} select f, count(*) n, round(sum(v), 2) s, sum(y)::bigint positive from cells group by 1")
def dense_rows(spark: SparkSession, sf_dir: str) -> DataFrame:
    return Z.cells_of(Z.line_rows(spark, sf_dir), "label").groupBy("f").agg(F.count(F.lit(1)).alias("n"), F.round(F.sum("v"), 2).alias("s"), F.sum("label").cast("long").alias("positive"))


@query("select count(*) n_shards, sum(n)::bigint n_rows from (select 1, count(*) n from orders group by o_orderkey % 8)")
def worker_shards(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Rows dealt to eight partitions: how many there are and what they hold together."""
    dealt = shard(load(spark, sf_dir, "orders"), 8, "o_orderkey").groupBy(F.spark_partition_id().alias("p")).agg(F.count(F.lit(1)).alias("n"))
    return dealt.agg(F.count(F.lit(1)).alias("n_shards"), F.sum("n").alias("n_rows"))


@query(f"select ({MD5.format('l_orderkey::varchar')} % 8)::int worker, count(*) n from lineitem group by 1")
def shard_sizes(spark: SparkSession, sf_dir: str) -> DataFrame:
    return histogram.with_worker(load(spark, sf_dir, "lineitem"), 8, "l_orderkey").groupBy("worker").agg(F.count(F.lit(1)).alias("n"))


@query(f"with {CUTS_SQL} select f, cut from cuts")
def cuts_exact(spark: SparkSession, sf_dir: str) -> DataFrame:
    cuts = sketch.propose_cuts(Z.line_rows(spark, sf_dir).select(F.inline("feats")), K, "exact")
    return cuts.select("f", F.explode("cut").alias("cut"))


@query(f"with {CUTS_SQL}, e as (select f, min(v) lo, max(v) hi from cells group by 1) select f, round(lo + (hi - lo) * i / {K + 1}, 6) cut from e, range(1, {K + 1}) k(i)")
def cuts_equiwidth(spark: SparkSession, sf_dir: str) -> DataFrame:
    cuts = sketch.propose_cuts(Z.line_rows(spark, sf_dir).select(F.inline("feats")), K, strategy="equiwidth")
    return cuts.select("f", F.explode("cut").alias("cut")).withColumn("cut", F.round("cut", 6))


@query(f"""with {CUTS_SQL}, m as (select f, count(*) m from vc group by 1) select f, v cut from vc join m using (f) where m <= 60 union
    select f, v from (select distinct f, v from run, range(1, 61) k(i) where i * n > (hi - c) * 61 and i * n <= hi * 61) q join m using (f) where m > 60""")
def cuts_distinct(spark: SparkSession, sf_dir: str) -> DataFrame:
    cuts = sketch.propose_cuts(Z.line_rows(spark, sf_dir).select(F.inline("feats")), 60, strategy="distinct")
    return cuts.select("f", F.explode("cut").alias("cut"))


def _within(cells: DataFrame, asked: DataFrame, k: int, eps: float) -> DataFrame:
    return sketch.rank_error(cells, asked, k).groupBy("f").agg((F.max("error") <= eps).alias("ok"))


FEATURES_OK_SQL = "select f::int f, true ok from range(0, 7) t(f)"


@query(FEATURES_OK_SQL)
def cuts_gk_ok(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Are the ranks of all candidates within the bound of Spark's own summary?"""
    cells = Z.line_rows(spark, sf_dir).select(F.inline("feats"))
    return _within(cells, sketch.build_sketches(cells, "gk", 20).select("f", "q"), 20, sketch.default_eps(20))


@query(FEATURES_OK_SQL)
def cuts_kll_ok(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Sketches of eight shards, merged; their error is bounded with high probability only."""
    cells = Z.line_rows(spark, sf_dir).select(F.inline("feats"))
    local = cells.withColumn("shard", F.pmod(F.xxhash64("v"), F.lit(8))).groupBy("shard", "f").agg(F.count(F.lit(1)).alias("n"), F.kll_sketch_agg_double("v").alias("sketch"))
    merged = sketch.merge_kll(local.select("f", "n", "sketch"))
    asked = merged.select("f", F.kll_sketch_get_quantile_double("sketch", F.array(*map(F.lit, sketch.ranks(20)))).alias("q"))
    return _within(cells, asked, 20, 0.05)


@query(FEATURES_OK_SQL)
def gk_kernel_ok(spark: SparkSession, sf_dir: str) -> DataFrame:
    """The same bound for the summary of this library, built per task and merged."""
    cells = Z.line_rows(spark, sf_dir).select(F.inline("feats"))
    eps = sketch.default_eps(20)

    def ask(batches):
        import pyarrow as pa

        for batch in batches:
            r = batch.to_pydict()
            yield pa.RecordBatch.from_pydict({"f": r["f"], "q": [[sketch.GKSummary.of(eps, *x).query(p) for p in sketch.ranks(20)] for x in zip(r["v"], r["gap"], r["slack"])]}, schema=pa.schema([("f", pa.int32()), ("q", pa.list_(pa.float64()))]))

    return _within(cells, sketch.gk_summaries(cells, eps).mapInArrow(ask, "f int, q array<double>"), 20, eps)


@query(f"select kind, f::int f, true ok from (values ('exact'), ('gk'), ('kll')) k(kind), range(0, 7) t(f)")
def sketch_rank_error(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Largest rank error over twenty quantiles, measured: none for exact order statistics, within each sketch's bound."""
    cells, k = Z.line_rows(spark, sf_dir).select(F.inline("feats")), 20
    asked = {
        "exact": sketch.ranked_values(cells, k),
        "gk": sketch.build_sketches(cells, "gk", k).select("f", "q"),
        "kll": sketch.build_sketches(cells, "kll", k).select("f", F.kll_sketch_get_quantile_double("sketch", F.array(*map(F.lit, sketch.ranks(k)))).alias("q")),
    }
    out = None
    for kind, eps in (("exact", 0.0), ("gk", sketch.default_eps(k)), ("kll", 0.05)):
        one = sketch.rank_error(cells, asked[kind], k).groupBy("f").agg((F.max("error") <= eps + 1e-12).alias("ok")).select(F.lit(kind).alias("kind"), "f", "ok")
        out = one if out is None else out.unionAll(one)
    return out


@query(f"with {CUTS_SQL} select f, b, count(*) n from bins group by 1, 2")
def bins_line(spark: SparkSession, sf_dir: str) -> DataFrame:
    rows = Z.line_rows(spark, sf_dir)
    cells = rows.select(F.inline("feats"))
    cuts = sketch.propose_cuts(cells, K, "exact")
    return binning.bin_cells(cells, cuts).groupBy("f", "b").agg(F.count(F.lit(1)).alias("n"))


DOC_CUTS_SQL = f"""c as ({TOKENS_SQL}), d as (select name from c group by 1 having count(*) >= 5), x as (select row_id, name, v from c join d using (name)),
  vc as (select name, v, count(*) c from x group by 1, 2), run as (select name, v, c, sum(c) over (partition by name order by v rows unbounded preceding) hi, sum(c) over (partition by name) n from vc),
  cuts as (select distinct name, v cut from run, range(1, 5) k(i) where i * n > (hi - c) * 5 and i * n <= hi * 5)"""


@query(f"with {DOC_CUTS_SQL} select x.row_id, x.name, count(k.cut)::int b from x left join cuts k on k.name = x.name and k.cut <= x.v group by 1, 2")
def bins_docs(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Token counts of frequent tokens to bucket numbers, by a join on the feature."""
    cells = Z.token_cells(Z.tokens(load(spark, sf_dir, "documents")))
    often = cells.groupBy("name").agg(F.count(F.lit(1)).alias("df")).where("df >= 5").select("name")
    cells = cells.join(often, "name").select("row_id", F.col("name").alias("f"), "v")
    return binning.bin_cells(cells, sketch.propose_cuts(cells, 4, "exact")).select("row_id", F.col("f").alias("name"), "b")


@query(f"""with b as (select distinct l_partkey::int f from lineitem), r as (select t::int tree, f, {MD5.format("'42|' || t || '|' || f")} r from range(0, 3) a(t), b), k as (select *, row_number() over (partition by tree order by r, f) rn from r)
    select tree, f, 'exact' kind from k where rn <= (select ceil(0.8::double * count(*)) from b) union all select tree, f, 'bernoulli' from k where r < 3435973836""")
def features_sampled(spark: SparkSession, sf_dir: str) -> DataFrame:
    """The features of three trees: of all parts bought, eight tenths by rank of their hash, and by its size."""
    features, out = load(spark, sf_dir, "lineitem").select(F.col("l_partkey").cast("int").alias("f")).distinct(), None
    for t in range(3):
        for exact in (True, False):
            one = booster.sample_features(features, t, 0.8, 42, exact).select(F.lit(t).alias("tree"), "f", F.lit("exact" if exact else "bernoulli").alias("kind"))
            out = one if out is None else out.unionAll(one)
    return out


@query(f"""with x as (select l_linenumber k, (l_returnflag = 'R')::int y, 1 / (1 + exp(-(l_discount * 10 - 0.5))) p from lineitem)
    select k, sum(round((p - y) * {FX})::bigint)::bigint g, sum(round(p * (1 - p) * {FX})::bigint)::bigint h from x group by 1""")
def grad_logistic(spark: SparkSession, sf_dir: str) -> DataFrame:
    x = load(spark, sf_dir, "lineitem").select(F.col("l_linenumber").alias("k"), (F.col("l_returnflag") == "R").cast("double").alias("label"), (F.col("l_discount") * 10 - 0.5).alias("margin"))
    return booster.with_gradients(x, "logistic").groupBy("k").agg(F.sum("g").alias("g"), F.sum("h").alias("h"))


@query(f"select l_linenumber k, sum(round((l_discount * 10 - 0.5 - l_tax) * {FX})::bigint)::bigint g, count(*) * {FX} h from lineitem group by 1")
def grad_squared(spark: SparkSession, sf_dir: str) -> DataFrame:
    x = load(spark, sf_dir, "lineitem").select(F.col("l_linenumber").alias("k"), F.col("l_tax").alias("label"), (F.col("l_discount") * 10 - 0.5).alias("margin"))
    return booster.with_gradients(x, "squared").groupBy("k").agg(F.sum("g").alias("g"), F.sum("h").alias("h"))


# --- histograms ---


@query(HIST0_SQL)
def hist_root(spark: SparkSession, sf_dir: str) -> DataFrame:
    rows, zero, _ = _ready(spark, sf_dir)
    return _merged(histogram.build_sql(rows), rows, zero)


@query(HIST1_SQL)
def hist_layer(spark: SparkSession, sf_dir: str) -> DataFrame:
    rows, zero, _ = _layer_rows(spark, sf_dir)
    return _merged(histogram.build_sql(rows), rows, zero)


@query(HIST1_SQL)
def hist_arrow(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Local histograms over the spans of packed shards, merged."""
    rows, _, _ = _layer_rows(spark, sf_dir)
    blocks, splits, zero = _blocks(spark, sf_dir)
    return _merged(histogram.summed(packed.build_local(blocks, splits, [1, 2], 7, SPANS), "node", "f", "b"), rows, zero)


@query(HIST1_SQL)
def hist_per_node_scan(spark: SparkSession, sf_dir: str) -> DataFrame:
    rows, zero, _ = _layer_rows(spark, sf_dir)
    return _merged(histogram.build_per_node(rows, [1, 2]), rows, zero)


@query(f"{tree_sql(1, 2)} select node, f, b, g, h, n from hist_0_0 join zero using (f) where b = zb")
def hist_zero_recovered(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Cells that no row stores, derived from the totals."""
    rows, zero, _ = _ready(spark, sf_dir)
    return _merged(histogram.build_sql(rows), rows, zero).join(zero, "f").where("b = zb").select(*HIST)


@query(f"""with h as ({HIST0_SQL}) select node, (f // 2)::int block, f, i::int i, coalesce(max(case when i < {K} and b = i then g when i >= {K} and b = i - {K} then h end), 0) x
    from h, range(0, {2 * K}) t(i) group by 1, 2, 3, 4""")
def hist_dense_layout(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Dense rows of 2K figures per feature, two features to a row."""
    rows, zero, _ = _ready(spark, sf_dir)
    dense = histogram.to_dense(_merged(histogram.build_sql(rows), rows, zero), K, 2)
    flat = dense.select("node", "block", F.posexplode("gh").alias("p", "x"))
    flat = flat.select("node", "block", (F.col("block") * 2 + F.floor(F.col("p") / (2 * K))).cast("int").alias("f"), (F.col("p") % (2 * K)).alias("i"), "x")
    return flat.where("f < 7")


# --- splits ---


@query(_splits_sql(0))
def split_root(spark: SparkSession, sf_dir: str) -> DataFrame:
    rows, zero, _ = _ready(spark, sf_dir)
    return _shown(splitfind.find_splits(histogram.build_sql(rows), histogram.totals(rows), 1.0).where("gain > 0"), zero)


@query(_splits_sql(1))
def split_layer(spark: SparkSession, sf_dir: str) -> DataFrame:
    rows, zero, _ = _layer_rows(spark, sf_dir)
    return _shown(splitfind.find_splits(histogram.build_sql(rows), histogram.totals(rows), 1.0).where("gain > 0"), zero)


SERVERS = 3


def _pushed(spark: SparkSession, sf_dir: str) -> tuple[DataFrame, DataFrame, DataFrame]:
    """(local histograms of the second layer, totals, zero buckets)."""
    rows, _, _ = _layer_rows(spark, sf_dir)
    blocks, splits, zero = _blocks(spark, sf_dir)
    return packed.build_local(blocks, splits, [1, 2], 7, SPANS), histogram.totals(rows), zero


@query(_splits_sql(1))
def split_sparse_pull(spark: SparkSession, sf_dir: str) -> DataFrame:
    local, totals, zero = _pushed(spark, sf_dir)
    return _shown(splitfind.sparse_pull(splitfind.place(local, 7, SERVERS), totals, 1.0).where("gain > 0"), zero)


@query(_splits_sql(1))
def split_dense_pull(spark: SparkSession, sf_dir: str) -> DataFrame:
    local, totals, zero = _pushed(spark, sf_dir)
    return _shown(splitfind.dense_pull(aggregate.partitioned(local, 7, SERVERS), totals, 1.0).where("gain > 0"), zero)


@query(f"""{tree_sql(1, 3)}, s as (select *, ((f // 3) * 2 + 1) % 3 server from cand_0_1), k as (select *, row_number() over (partition by server, node order by gain desc, f, b) rn2 from s)
    select server, node, f, b, round(gain, 6) gain, gl, hl, nl, g, h, n from k where rn2 = 1""")
def local_best_per_server(spark: SparkSession, sf_dir: str) -> DataFrame:
    local, totals, zero = _pushed(spark, sf_dir)
    best = splitfind.local_best(splitfind.place(local, 7, SERVERS), totals, 1.0)
    return histogram.absolute(best, zero).select("server", "node", "f", "b", F.round("gain", 6).alias("gain"), *SPLIT[4:])


@query("select 0::bigint n_different")
def sparse_equals_dense(spark: SparkSession, sf_dir: str) -> DataFrame:
    local, totals, _ = _pushed(spark, sf_dir)
    a = splitfind.sparse_pull(splitfind.place(local, 7, SERVERS), totals, 1.0).select(*SPLIT)
    b = splitfind.dense_pull(aggregate.partitioned(local, 7, SERVERS), totals, 1.0).select(*SPLIT)
    return a.exceptAll(b).unionAll(b.exceptAll(a)).agg(F.count(F.lit(1)).alias("n_different"))


# --- merge schemes ---


def _by_scheme(spark: SparkSession, sf_dir: str, scheme: str) -> DataFrame:
    """Twenty workers' histograms, merged for eight workers and three servers."""
    rows, zero, _ = _layer_rows(spark, sf_dir)
    key = F.to_json(F.struct("label", "bins"))
    local = histogram.build_by_worker(histogram.with_worker(rows.withColumn("key", key), 20, "key"))
    return _merged(aggregate.merge(local, scheme, 8, SERVERS, 7), rows, zero)


@query(HIST1_SQL)
def agg_mapreduce(spark: SparkSession, sf_dir: str) -> DataFrame:
    return _by_scheme(spark, sf_dir, "mapreduce")


@query(HIST1_SQL)
def agg_allreduce(spark: SparkSession, sf_dir: str) -> DataFrame:
    return _by_scheme(spark, sf_dir, "allreduce")


@query(HIST1_SQL)
def agg_partitioned(spark: SparkSession, sf_dir: str) -> DataFrame:
    return _by_scheme(spark, sf_dir, "partitioned")


# --- wide sparse training: hashed tokens of labelled documents, baskets without brands ---

BITS, WIDEST = 12, 18


@cache
def _wide_at(app: str, sf_dir: str, source: str, width: int) -> tuple[workloads.Workload, DataFrame, DataFrame, DataFrame]:
    spark = SparkSession.active()
    make = {"hashed": lambda: workloads.documents(spark, sf_dir, "toxic", bits=width), "prefix": lambda: workloads.documents(spark, sf_dir, "toxic", n_features=width), "basket": lambda: workloads.baskets(spark, sf_dir, brands=False)}
    w = make[source]()
    return (w, *workloads.prepared(w, SMALL))


def _wide(spark: SparkSession, sf_dir: str, source: str = "hashed", width: int = BITS) -> tuple[workloads.Workload, DataFrame, DataFrame, DataFrame]:
    """(workload, binned training rows, binned test rows, cuts), written once in a session."""
    return _wide_at(spark.sparkContext.applicationId, sf_dir, source, width)


def _wide_model(spark: SparkSession, sf_dir: str, params: TrainParams, source: str = "hashed", width: int = BITS) -> booster.Model:
    _, train, _, cuts = _wide(spark, sf_dir, source, width)
    return booster.train_binned(train, cuts, params)


def _wide_layer(spark: SparkSession, sf_dir: str, source: str = "hashed", width: int = BITS) -> tuple[workloads.Workload, DataFrame, DataFrame]:
    """(workload, rows with gradients and node at the second layer, zero buckets)."""
    w, train, _, cuts = _wide(spark, sf_dir, source, width)
    root = booster.train_binned(train, cuts, replace(SMALL, depth=2)).nodes
    return w, booster.with_gradients(train.withColumn("margin", F.lit(0.0)), "logistic").withColumn("node", booster.route(root)), binning.zero_buckets(cuts)


DOCS = docs_source(bits=BITS)


@query(f"{tree_sql(1, 2, source=DOCS)} select node, f, b, g, h, n from hist_0_0")
def wide_hist_root(spark: SparkSession, sf_dir: str) -> DataFrame:
    _, train, _, cuts = _wide(spark, sf_dir)
    rows = booster.with_gradients(train.withColumn("margin", F.lit(0.0)), "logistic").withColumn("node", F.lit(0))
    return _merged(histogram.build_sql(rows), rows, binning.zero_buckets(cuts))


@query(f"{tree_sql(1, 3, source=DOCS)} select node, f, b, round(gain, 6) gain, gl, hl, nl, g, h, n from fit_0_1")
def wide_split_layer(spark: SparkSession, sf_dir: str) -> DataFrame:
    _, rows, zero = _wide_layer(spark, sf_dir)
    return _shown(splitfind.find_splits(histogram.build_sql(rows), histogram.totals(rows), 1.0).where("gain > 0"), zero)


@query(f"{tree_sql(2, 4, source=DOCS)} {nodes_sql(2, 4)}")
def wide_boost_2trees(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Two trees of four levels over 4,096 hashed tokens, as Spark plans them."""
    return _node_rows(_wide_model(spark, sf_dir, replace(SMALL, trees=2, depth=4)), spark)


PROPOSED = {"aggregation": "partitioned", "servers": SERVERS, "index": "clustered"}


@query(f"{tree_sql(2, 4, source=docs_source(bits=WIDEST))} {nodes_sql(2, 4)}")
def widest_boost_2trees(spark: SparkSession, sf_dir: str) -> DataFrame:
    """The same over 2^18 hashed tokens, by spans, servers and sparse pull."""
    return _node_rows(_wide_model(spark, sf_dir, replace(SMALL, trees=2, depth=4, **PROPOSED), width=WIDEST), spark)


@query(f"{tree_sql(2, 4, source=DOCS)} select rid row_id, tr, round(m, 9) margin from margin_2")
def wide_predict(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Margins of training and test rows."""
    _, train, test, _ = _wide(spark, sf_dir)
    model = _wide_model(spark, sf_dir, replace(SMALL, trees=2, depth=4, **PROPOSED))
    both = train.withColumn("tr", F.lit(True)).unionByName(test.withColumn("tr", F.lit(False)))
    return model.predict(both).select("row_id", "tr", F.round("margin", 9).alias("margin"))


@query(f"{tree_sql(2, 4, source=DOCS)}, {AUC_SQL.format(margin='margin_2')}")
def wide_auc(spark: SparkSession, sf_dir: str) -> DataFrame:
    """AUC on the test rows, which the trees never saw."""
    _, _, test, _ = _wide(spark, sf_dir)
    model = _wide_model(spark, sf_dir, replace(SMALL, trees=2, depth=4))
    return metrics.auc_exact(model.predict(test), score="margin").select(F.round("auc", 6).alias("auc"))


@query(f"{tree_sql(1, 3, source=BASKET_SOURCE)} select node, f, b, round(gain, 6) gain, gl, hl, nl, g, h, n from fit_0_1")
def basket_split_layer(spark: SparkSession, sf_dir: str) -> DataFrame:
    _, rows, zero = _wide_layer(spark, sf_dir, "basket", 0)
    return _shown(splitfind.find_splits(histogram.build_sql(rows), histogram.totals(rows), 1.0).where("gain > 0"), zero)


@query(f"{tree_sql(2, 4, source=BASKET_SOURCE)} {nodes_sql(2, 4)}")
def basket_boost_2trees(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Customers over all parts and suppliers, brands withheld; all-reduce of local histograms."""
    return _node_rows(_wide_model(spark, sf_dir, replace(SMALL, trees=2, depth=4, aggregation="allreduce"), "basket", 0), spark)


WORKER_SQL = f"""{tree_sql(1, 3, source=DOCS)}, lc as (select distinct ({MD5.format('rid::varchar')} % 8)::int worker, node, f, b from node_0_1 join base using (rid) join stored using (rid) where tr and node >= 1)"""


@query(f"""{WORKER_SQL}, hop as (select s, worker // (1 << s) w, node, f, b from lc, range(0, 3) r(s) group by all)
    select 'mapreduce' scheme, 'sparse' pull, (select 2 * count(*) from lc)::bigint pushed, (select 6 * count(distinct node) from lc)::bigint pulled
    union all select 'allreduce', 'sparse', (select 2 * count(*) from hop where w % 2 = 1), (select 6 * count(distinct node) from lc)
    union all select 'partitioned', 'dense', (select 2 * count(*) from lc), (select 2 * count(*) from (select distinct node, f, b from lc))
    union all select 'partitioned', 'sparse', (select 2 * count(*) from lc), (select 6 * count(*) from (select distinct ((f // 1366) * 2 + 1) % 3, node from lc))""")
def moved_figures(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Counted figures of the second layer over 4,096 hashed tokens: eight workers, three servers."""
    w, rows, _ = _wide_layer(spark, sf_dir)
    local = booster.materialised(histogram.build_by_worker(histogram.with_worker(rows, 8, "row_id")))
    out = None
    for scheme, pull in (("mapreduce", "sparse"), ("allreduce", "sparse"), ("partitioned", "dense"), ("partitioned", "sparse")):
        one = aggregate.moved_figures(local, scheme, 8, SERVERS, w.features, pull)
        out = one if out is None else out.unionAll(one)
    return out


# --- routing, trees, prediction ---


@query(f"{tree_sql(1, 3)} select node, count(*) n from node_0_2 group by 1")
def route_layer(spark: SparkSession, sf_dir: str) -> DataFrame:
    model, binned = _model(spark, sf_dir)
    return binned.select(booster.route(model.nodes).alias("node")).groupBy("node").agg(F.count(F.lit(1)).alias("n"))


@query(f"{tree_sql(1, 3)}, c as (select node, count(*) n from node_0_2 group by 1) select node, (sum(n) over (order by node rows unbounded preceding) - n)::bigint lo, (sum(n) over (order by node rows unbounded preceding))::bigint hi from c")
def node_spans(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Where each node's rows lie when rows are clustered by node."""
    from pyspark.sql import Window as W

    model, binned = _model(spark, sf_dir)
    c = binned.select(booster.route(model.nodes).alias("node")).groupBy("node").agg(F.count(F.lit(1)).alias("n"))
    end = F.sum("n").over(W.orderBy("node").rowsBetween(W.unboundedPreceding, 0))
    return c.select("node", (end - F.col("n")).alias("lo"), end.alias("hi"))


@query(f"{tree_sql(1, 3)}, c as (select node, count(*) n from node_0_2 group by 1), t as (select count(*) n from base), a as (select sum(n) s, count(*) k from c where node >= 3) select kind, rows::bigint n_rows from t, a, lateral (values ('none', t.n * k), ('column', t.n), ('clustered', s)) v(kind, rows)")
def index_touched(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Rows read to build the third layer, counted by the builds: a scan per node, one scan, or the active spans."""
    model, binned = _model(spark, sf_dir)
    blocks, splits = packed.pack(binned, "logistic", 0.0), booster.splits_of(model.nodes)
    active = [n.node for n in model.nodes if n.node >= 3]
    rows = [(kind, packed.rows_touched(blocks, splits, active, 7, replace(SMALL, impl="arrow", index=kind))) for kind in ("none", "column", "clustered")]
    return spark.createDataFrame(rows, "kind string, n_rows long")


def _node_rows(model: booster.Model, spark: SparkSession) -> DataFrame:
    return model.frame(spark).select("tree", "node", "level", "is_leaf", F.col("split_f").alias("f"), F.col("split_b").alias("b"), F.round("gain", 6).alias("gain"), "g", "h", "n")


@query(f"{tree_sql(1, 3)} {nodes_sql(1, 3)}")
def tree_depth3(spark: SparkSession, sf_dir: str) -> DataFrame:
    return _node_rows(_model(spark, sf_dir)[0], spark)


@query(f"{tree_sql(2, 3)} {nodes_sql(2, 3)}")
def boost_2trees(spark: SparkSession, sf_dir: str) -> DataFrame:
    return _node_rows(_model(spark, sf_dir, replace(SMALL, trees=2))[0], spark)


@query(f"{tree_sql(2, 3)} {nodes_sql(2, 3)}")
def boost_2trees_arrow(spark: SparkSession, sf_dir: str) -> DataFrame:
    """The same trees from local Arrow histograms merged on servers with sparse pull."""
    return _node_rows(_model(spark, sf_dir, replace(SMALL, trees=2, impl="arrow", aggregation="partitioned", servers=SERVERS))[0], spark)


PREDICT_SQL = f"{tree_sql(2, 3)} select round(m, 9) margin, count(*) n, sum(y)::bigint positive from margin_2 group by 1"


def _margins(scored: DataFrame) -> DataFrame:
    return scored.groupBy(F.round("margin", 9).alias("margin")).agg(F.count(F.lit(1)).alias("n"), F.sum("label").cast("long").alias("positive"))


@query(PREDICT_SQL)
def predict_2trees(spark: SparkSession, sf_dir: str) -> DataFrame:
    model, binned = _model(spark, sf_dir, replace(SMALL, trees=2))
    return _margins(model.predict(binned.drop("margin")))


@query(PREDICT_SQL)
def model_save_load(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Predictions of a model that was written and read again, by Arrow arrays."""
    model, binned = _model(spark, sf_dir, replace(SMALL, trees=2))
    path = scratch(spark, "model")
    model.save(spark, path)
    return _margins(booster.Model.load(spark, path).predict_arrow(binned.drop("margin")))


@query(f"{tree_sql(2, 3)}, s as ({nodes_sql(2, 3)}) select f, round(sum(gain), 4) importance from s where not is_leaf group by 1")
def importance(spark: SparkSession, sf_dir: str) -> DataFrame:
    return _model(spark, sf_dir, replace(SMALL, trees=2))[0].importance(spark).select("f", F.round("importance", 4).alias("importance"))


@query(f"{tree_sql(1, 2)}, s as ({nodes_sql(1, 2)}) select * from s")
def stump_baseline(spark: SparkSession, sf_dir: str) -> DataFrame:
    return _node_rows(_model(spark, sf_dir, baselines.stump(SMALL))[0], spark)


@query("select round(ln(avg((l_extendedprice * (1 - l_discount) > 50000)::int) / (1 - avg((l_extendedprice * (1 - l_discount) > 50000)::int))), 9) margin from lineitem")
def constant_baseline(spark: SparkSession, sf_dir: str) -> DataFrame:
    return spark.createDataFrame([(round(baselines.constant(Z.line_rows(spark, sf_dir)), 9),)], "margin double")


@query("select 3::bigint n_classes, true better_than_chance")
def one_vs_rest(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Three classes of part type by price, quantity and discount, one model each."""
    third = F.pmod(F.floor(F.col("l_extendedprice") / 30000), F.lit(3))
    rows = Z.dense_rows(load(spark, sf_dir, "lineitem"), Z.LINE_FEATURES, third)
    cuts = sketch.propose_cuts(rows.select(F.inline("feats")), 16, "gk")
    wrapped = baselines.OneVsRest(replace(SMALL, depth=3, trees=1)).fit(binning.bin_rows(rows, cuts), cuts, [0, 1, 2])
    right = wrapped.predict(binning.bin_rows(rows, cuts)).agg(F.avg((F.col("predicted") == F.col("label")).cast("double")).alias("a"))
    return right.select(F.lit(3).cast("long").alias("n_classes"), (F.col("a") > 0.4).alias("better_than_chance"))


# --- training runs and their accuracy ---


def _auc_of(w: workloads.Workload, params: TrainParams) -> float:
    train, test, cuts = workloads.prepared(w, params)
    return metrics.auc_exact(booster.train_binned(train, cuts, params).predict(test)).first()[0]


@query("select true learned")
def train_docs_auc(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Does a small model over all tokens rank toxic documents it never saw first?"""
    auc = _auc_of(workloads.documents(spark, sf_dir, "toxic"), TrainParams(sigma=1.0, trees=10, depth=4, bins=8, eta=0.5, **PROPOSED))
    return spark.createDataFrame([(auc > 0.75,)], "learned boolean")


@query("select true learned")
def train_quality_auc(spark: SparkSession, sf_dir: str) -> DataFrame:
    auc = _auc_of(workloads.documents(spark, sf_dir, "quality"), TrainParams(sigma=1.0, trees=6, depth=4, bins=8, eta=0.5, **PROPOSED))
    return spark.createDataFrame([(auc > 0.75,)], "learned boolean")


@query("select true learned")
def train_lang_auc(spark: SparkSession, sf_dir: str) -> DataFrame:
    auc = _auc_of(workloads.documents(spark, sf_dir, "lang"), TrainParams(sigma=1.0, trees=4, depth=4, bins=8, eta=0.5, **PROPOSED))
    return spark.createDataFrame([(auc > 0.9,)], "learned boolean")


@query("select true learned")
def train_basket_auc(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Customers' attribute from all parts and suppliers they bought, brands withheld."""
    auc = _auc_of(workloads.baskets(spark, sf_dir, brands=False), TrainParams(sigma=1.0, trees=10, depth=4, bins=8, eta=0.5, **PROPOSED))
    return spark.createDataFrame([(auc > 0.6,)], "learned boolean")


@query("select true learned")
def train_bigrams_auc(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Tokens and pairs of neighbours, hashed to 2^20 features."""
    auc = _auc_of(workloads.documents(spark, sf_dir, "quality", bits=20, pairs=True), TrainParams(sigma=1.0, trees=2, depth=4, bins=8, eta=0.5, **PROPOSED))
    return spark.createDataFrame([(auc > 0.7,)], "learned boolean")


@query("select true near_half")
def embedding_null_auc(spark: SparkSession, sf_dir: str) -> DataFrame:
    auc = _auc_of(workloads.embeddings(spark, sf_dir), TrainParams(sigma=1.0, trees=3, depth=3, bins=8))
    return spark.createDataFrame([(0.3 < auc < 0.7,)], "near_half boolean")


@query("select true both_learn")
def public_trees_baseline(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Spark's public boosted trees and this trainer on the same rows."""
    w, params = workloads.dense(spark, sf_dir), TrainParams(sigma=1.0, trees=3, depth=4, bins=32)
    theirs = metrics.auc_exact(baselines.public_scores(baselines.public_trees(w.train, w.features, params), w.test, w.features)).first()[0]
    return spark.createDataFrame([(min(theirs, _auc_of(w, params)) > 0.9,)], "both_learn boolean")


@query("select true falls")
def squared_loss(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Regression: does each tree lower the error?"""
    rows = Z.line_regression(spark, sf_dir).withColumn("label", F.col("label") / 1e5)
    cuts = sketch.propose_cuts(rows.select(F.inline("feats")), 16, "gk")
    binned = booster.materialised(binning.bin_rows(rows, cuts))
    model = booster.train_binned(binned, cuts, TrainParams(sigma=1.0, trees=3, depth=3, bins=16, eta=0.5, loss="squared"))
    errors = [metrics.rmse(binned.withColumn("margin", model.margin(t))).first()[0] for t in range(4)]
    return spark.createDataFrame([(all(a > b for a, b in zip(errors, errors[1:])),)], "falls boolean")


# --- experiments: what can be counted has a counterpart; seconds are in the benchmark ---

WIDEST_TREE = f"{tree_sql(1, 3, source=docs_source(bits=WIDEST))}"
# Range size and multiplier of ten servers over 2^18 features.
SPREAD10 = f"((f // {-(-(1 << WIDEST) // 10)}) * {layout.coprime(10)} + 1) % 10"


@query(f"""{WIDEST_TREE}, t as (select count(*) n from base where tr), a as (select node, 0 lv, tn from sums_0_0 union all select node, 1, tn from sums_0_1 where node >= 1),
  c as (select node, f, b from cell_0_0 union all select node, f, b from cell_0_1),
  x as (select (select n from t) * (select count(*) from a) per_node, (select n from t) * 2 per_layer, (select sum(tn) from a) spans, (select 2 * count(*) from c) dense, (select 6 * count(*) from (select distinct node, {SPREAD10} from c)) sparse)
  select variant, touched::bigint rows_touched, pulled::bigint figures_pulled, true same_trees from x, lateral (values ('neither', per_node, dense), ('sparse_pull', per_node, sparse), ('both', spans, sparse), ('both_column', per_layer, sparse)) v(variant, touched, pulled)""")
def exp_ablation(spark: SparkSession, sf_dir: str) -> DataFrame:
    """One tree of three levels over the widest documents set, ten servers: rows read by the builds, figures pulled."""
    w, train, _, cuts = _wide(spark, sf_dir, width=WIDEST)
    return spark.createDataFrame(workloads.counted_ablation(train, cuts, replace(SMALL, servers=10)), "variant string, rows_touched long, figures_pulled long, same_trees boolean")


@query(f"""{WIDEST_TREE}, p as (select unnest([1, 2, 5, 10, 20]) servers, unnest([{", ".join(str(layout.coprime(p)) for p in (1, 2, 5, 10, 20))}]) a),
  s as (select servers, ((f // (ceil({1 << WIDEST} / servers::double))::bigint) * a + 1) % servers server from cell_0_0, p), l as (select servers, server, 2 * count(*) x from s group by 1, 2)
  select servers, max(x)::bigint largest_load, 6 * count(*) figures_pulled, true same_trees from l group by 1""")
def exp_servers(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Root histogram of the widest documents set on 1 to 20 servers: figures on the fullest one, figures pulled."""
    w, train, _, cuts = _wide(spark, sf_dir, width=WIDEST)
    return spark.createDataFrame(workloads.counted_servers(train, cuts, SMALL, (1, 2, 5, 10, 20)), "servers int, largest_load long, figures_pulled long, same_trees boolean")


FEATURE_SIZES = (500, 2000)


@query(" union all ".join(f"select {n} features, auc, true same_trees from ({tree_sql(2, 4, 0.5, docs_source(prefix=n))}, {AUC_SQL.format(margin='margin_2')})" for n in FEATURE_SIZES))
def exp_features(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Systems over growing feature prefixes: test AUC, and whether all three give the same trees."""
    rows = []
    for n in FEATURE_SIZES:
        _, train, test, cuts = _wide(spark, sf_dir, "prefix", n)
        models = [booster.train_binned(train, cuts, baselines.variant(replace(SMALL, trees=2, depth=4, eta=0.5), k)) for k in baselines.SYSTEMS]
        same = all([x.row() for x in m.nodes] == [x.row() for x in models[0].nodes] for m in models)
        rows.append((n, round(metrics.auc_exact(models[0].predict(test), score="margin").first()[0], 6), same))
    return spark.createDataFrame(rows, "features int, auc double, same_trees boolean")


@query("select * from (values ('mapreduce', true), ('allreduce', true), ('partitioned', true), ('public_trees', true)) t(variant, learns)")
def exp_systems(spark: SparkSession, sf_dir: str) -> DataFrame:
    """The four systems on the language workload: does each rank unseen documents well?"""
    w = workloads.documents(spark, sf_dir, "lang", n_features=2000)
    rows = workloads.systems(w, TrainParams(sigma=1.0, trees=2, depth=3, bins=8, eta=0.5), repeats=1)
    return spark.createDataFrame([(r["variant"], r["auc"] > 0.8) for r in rows], "variant string, learns boolean")


# --- measures ---

SCORED = "select (l_returnflag = 'R')::int y, l_discount s from lineitem"


@query(f"""with s as ({SCORED}), r as (select y, rank() over (order by s) + (count(*) over (partition by s) - 1) / 2.0 r from s)
    select round((sum(r) filter (y = 1) - count(*) filter (y = 1) * (count(*) filter (y = 1) + 1) / 2.0) / (count(*) filter (y = 1) * count(*) filter (y = 0)), 9) auc from r""")
def auc_rank(spark: SparkSession, sf_dir: str) -> DataFrame:
    return metrics.auc_exact(_scored(spark, sf_dir)).select(F.round("auc", 9).alias("auc"))


def _scored(spark: SparkSession, sf_dir: str) -> DataFrame:
    return load(spark, sf_dir, "lineitem").select((F.col("l_returnflag") == "R").cast("double").alias("label"), F.col("l_discount").alias("prob"))


@query("select true bracketed")
def auc_binned_ok(spark: SparkSession, sf_dir: str) -> DataFrame:
    s = _scored(spark, sf_dir).withColumn("prob", F.col("prob") + F.lit(0.3))
    x = metrics.auc_binned(s).crossJoin(metrics.auc_exact(s))
    return x.select(((F.col("low") <= F.col("auc") + 1e-12) & (F.col("auc") <= F.col("high") + 1e-12)).alias("bracketed"))


@query(f"with s as (select y, 1 / (1 + exp(-s)) p from ({SCORED})) select round(avg(-(y * ln(p) + (1 - y) * ln(1 - p))), 9) logloss from s")
def logloss(spark: SparkSession, sf_dir: str) -> DataFrame:
    s = _scored(spark, sf_dir).withColumn("prob", C.probability(F.col("prob")))
    return metrics.logloss(s).select(F.round("logloss", 9).alias("logloss"))


@query(f"select round(avg(((s > 0.05) = (y > 0.5))::int), 9) accuracy, round(sqrt(avg((y - s) * (y - s))), 9) rmse, round(avg((s - y) * (s - y)), 9) brier from ({SCORED})")
def point_measures(spark: SparkSession, sf_dir: str) -> DataFrame:
    s = _scored(spark, sf_dir)
    x = metrics.accuracy(s, threshold=0.05).crossJoin(metrics.rmse(s, score="prob")).crossJoin(metrics.brier(s))
    return x.select(*[F.round(c, 9).alias(c) for c in ("accuracy", "rmse", "brier")])


@query(f"select least(floor(s * 100), 99)::int bin, count(*) n, round(avg(s), 9) mean_score, round(avg(y), 9) mean_label from ({SCORED}) group by 1")
def calibration(spark: SparkSession, sf_dir: str) -> DataFrame:
    return metrics.calibration(_scored(spark, sf_dir), 100).select("bin", "n", F.round("mean_score", 9).alias("mean_score"), F.round("mean_label", 9).alias("mean_label"))


@query(f"""with h as (select least(floor(s * 1024), 1023) k, sum(y)::double p, count(*)::double n from ({SCORED}) group by 1), r as (select p, (sum(p) over w) / (sum(n) over w) pr from h window w as (order by k desc rows unbounded preceding))
    select round(sum(p * pr) / sum(p), 9) pr_auc from r""")
def pr_auc(spark: SparkSession, sf_dir: str) -> DataFrame:
    return metrics.pr_auc(_scored(spark, sf_dir)).select(F.round("pr_auc", 9).alias("pr_auc"))


@query("""with w as (select distinct l_linenumber + 1 w from lineitem), p as (select distinct l_quantity p from lineitem where l_quantity > 0), m as (select count(distinct l_partkey) m from lineitem group by l_returnflag),
    g as (select w::double w, p::double p, (200.0 * m)::double h, 6.0::double r from w, p, m)
    select 'mapreduce' scheme, w, p, h, 2.0::double transmissions, round(w * (h + r), 3) figures, round(w * (h + r), 3) time_figures from g
    union all select 'allreduce', w, p, h, round(2 * log2(w), 9), round((h + r) * log2(w), 3), round((h + r) * log2(w), 3) from g
    union all select 'partitioned', w, p, h, 2.0, round(w * (h + p * r), 3), round(w * (h + p * r) / p, 3) from g""")
def table1_cost_model(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Cost by scheme where an order's line is one worker more, quantities are servers and the parts under a return flag features."""
    x = load(spark, sf_dir, "lineitem")
    workers, servers = x.select((F.col("l_linenumber") + 1).alias("w")).distinct(), x.where("l_quantity > 0").select(F.col("l_quantity").alias("p")).distinct()
    features = x.groupBy("l_returnflag").agg(F.countDistinct("l_partkey").alias("m")).select("m")
    t = costmodel.cost_table(costmodel.grid_of(workers, servers, features))
    return t.select("scheme", "w", "p", "h", F.round("transmissions", 9).alias("transmissions"), F.round("figures", 3).alias("figures"), F.round("time_figures", 3).alias("time_figures"))


@query("select (2 * 100 * count(distinct l_partkey))::bigint hist_figures, 60::bigint pull_figures, round(50 / log2(50), 6) crossover_servers from lineitem")
def pull_size(spark: SparkSession, sf_dir: str) -> DataFrame:
    """A node's histogram over all parts bought against what ten servers answer."""
    features = load(spark, sf_dir, "lineitem").agg(F.countDistinct("l_partkey").alias("m"))
    return features.select(costmodel.hist_figures(F.col("m"), 100).cast("long").alias("hist_figures"), F.lit(costmodel.pull_figures(10)).cast("long").alias("pull_figures"), F.lit(round(costmodel.crossover_servers(50), 6)).alias("crossover_servers"))


@query("""with m as (select count(distinct l_partkey) m from lineitem), s as (select m, greatest(1, ceil(m / 10.0)::bigint) size from m)
    select param, n_rows::bigint n_rows, dim::bigint dim, 10 partitions, part_size::bigint part_size, (n_rows * dim)::bigint figures from s, lateral (values ('quantile_sketches', 1, m, size), ('sampled_features', 1, m, size),
    ('gradient_histograms', 127, 200 * m, 200 * size), ('split_features', 1, 12700, 1270), ('split_values', 1, 12700, 1270)) t(param, n_rows, dim, part_size)""")
def param_layout(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Stored parameters of a run over all parts bought."""
    features = load(spark, sf_dir, "lineitem").agg(F.countDistinct("l_partkey")).first()[0]
    return layout.parameter_layout(spark, features, 100, 7, 100, 10)


def _ranked_tokens(spark: SparkSession, sf_dir: str) -> tuple[DataFrame, int]:
    names = Z.dictionary(Z.token_cells(Z.tokens(load(spark, sf_dir, "documents")))).persist()
    return names.select(F.col("f").cast("long").alias("idx"), F.col("df").alias("w")), names.count()


RANKED_SQL = f"""t as (select name, count(*) w from ({TOKENS_SQL}) group by 1), r as (select row_number() over (order by w desc, name) - 1 idx, w from t), d as (select count(*) dim, ceil(count(*) / 10.0)::bigint size from t),
  s as (select idx, w, unnest(['hash', 'range', 'range_hash', 'range_spread']) strategy, unnest([{MD5.format("idx::varchar")} % 10, least(idx // size, 9), {MD5.format("(idx // size)::varchar")} % 10, ((idx // size) * 7 + 1) % 10]) server from r, d)"""


def _placed(spark: SparkSession, sf_dir: str) -> dict[str, DataFrame]:
    ids, dim = _ranked_tokens(spark, sf_dir)
    return {s: ids.withColumn("server", layout.assign_server(F.col("idx"), dim, 10, s)) for s in layout.STRATEGIES}


@query(f"with {RANKED_SQL}, l as (select strategy, server, sum(w) x from s group by 1, 2) select strategy, max(x)::bigint max_load, round(max(x) / (sum(x) / 10.0), 6) ratio from l group by 1")
def placement_balance(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Largest over mean load of ten servers, tokens weighted by document frequency."""
    out = None
    for name, x in _placed(spark, sf_dir).items():
        one = layout.balance(x, 10).select(F.lit(name).alias("strategy"), "max_load", F.round("ratio", 6).alias("ratio"))
        out = one if out is None else out.unionAll(one)
    return out


@query(f"with {RANKED_SQL}, q as (select strategy, idx // 1000 q, count(distinct server) n from s group by 1, 2) select strategy, round(avg(n), 6) fan_out from q group by 1")
def placement_fanout(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Servers touched by a query for a thousand consecutive indices."""
    out = None
    for name, x in _placed(spark, sf_dir).items():
        one = layout.fan_out(x, 1000).agg(F.round(F.avg("n_servers"), 6).alias("fan_out")).select(F.lit(name).alias("strategy"), "fan_out")
        out = one if out is None else out.unionAll(one)
    return out


@query(f"with c as ({TOKENS_SQL}) select row_id, (select count(distinct name) from c) dense_figures, 2 * count(*) sparse_figures from c group by 1")
def storage_figures(spark: SparkSession, sf_dir: str) -> DataFrame:
    cells = Z.token_cells(Z.tokens(load(spark, sf_dir, "documents")))
    dim = cells.select("name").distinct().count()
    return cells.groupBy("row_id").agg(F.lit(dim).cast("long").alias("dense_figures"), (2 * F.count(F.lit(1))).alias("sparse_figures"))


@query("select distinct l_quantity::int servers, round(0.61 + 3.9 / l_quantity::int, 6) relative_time from lineitem where l_quantity >= 1")
def p_sweep_model(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Time by the number of servers, for each quantity that occurs as their number."""
    a, b = costmodel.server_sweep()
    servers = load(spark, sf_dir, "lineitem").where("l_quantity >= 1").select(F.col("l_quantity").cast("int").alias("servers")).distinct()
    return servers.select("servers", F.round(F.lit(a) + F.lit(b) / F.col("servers"), 6).alias("relative_time"))


# --- parameter store ---


def _counts(spark: SparkSession, sf_dir: str, odd: bool) -> DataFrame:
    x = load(spark, sf_dir, "lineitem").where((F.col("l_linenumber") % 2 == 1) == F.lit(odd))
    return x.groupBy(F.col("l_suppkey").alias("idx")).agg(F.count(F.lit(1)).cast("double").alias("val"))


def _store(spark: SparkSession, sf_dir: str) -> ParamStore:
    store = ParamStore(servers=4, strategy="range_spread")
    store.put("lines", Param.sparse(_counts(spark, sf_dir, True), load(spark, sf_dir, "supplier").count()))
    return store


@query("select l_suppkey idx, count(*)::double val from lineitem group by 1")
def push_add(spark: SparkSession, sf_dir: str) -> DataFrame:
    store = _store(spark, sf_dir)
    store.push("lines", _counts(spark, sf_dir, False))
    return store.pull("lines")


@query("select l_suppkey idx, greatest(count(*) filter (l_linenumber % 2 = 1), count(*) filter (l_linenumber % 2 = 0))::double val from lineitem group by 1")
def push_custom(spark: SparkSession, sf_dir: str) -> DataFrame:
    store = _store(spark, sf_dir)
    store.push("lines", _counts(spark, sf_dir, False), how="max")
    return store.pull("lines")


@query("select l_suppkey idx, count(*)::double val from lineitem where l_linenumber % 2 = 1 and l_suppkey >= 10 and l_suppkey < 20 group by 1")
def pull_range(spark: SparkSession, sf_dir: str) -> DataFrame:
    return _store(spark, sf_dir).pull("lines", 10, 20)


@query("select l_suppkey idx, count(*)::double val from lineitem where l_linenumber % 2 = 1 and l_suppkey in (3, 5, 7) group by 1")
def pull_indices(spark: SparkSession, sf_dir: str) -> DataFrame:
    return _store(spark, sf_dir).pull("lines", idx=spark.createDataFrame([(3,), (5,), (7,)], "idx long"))


@query("""with v as (select l_suppkey idx, count(*)::double val, (((l_suppkey // (select ceil(count(*) / 4.0)::bigint from supplier)) * 3 + 1) % 4)::int server from lineitem where l_linenumber % 2 = 1 group by 1, 3)
    select server, max(val) val, arg_max(idx, (val, -idx)) idx from v group by 1""")
def pull_custom(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Each server returns its largest entry only."""
    best = lambda df: df.groupBy("server").agg(F.max(F.struct("val", (-F.col("idx")).alias("ni"))).alias("s")).select("server", F.col("s.val").alias("val"), (-F.col("s.ni")).alias("idx"))
    return _store(spark, sf_dir).pull_with("lines", best)


# --- phases and the worked index example ---

PHASES_SQL = """with r as (select 0 k, 0 tree, 0 lv, 'create_sketch' phase union all select 1, 0, 0, 'pull_sketch'
    union all select 10 + t * 100, t, 0, 'new_tree' from range(0, 2) a(t)
    union all select 11 + t * 100 + l * 10 + i, t, l, ['build_histogram', 'split_find', 'split_node'][i + 1] from range(0, 2) a(t), range(0, 2) b(l), range(0, 3) c(i)
    union all select 9999, 1, 2, 'finish')
    select row_number() over (order by k) - 1 seq, tree::int tree, lv::int "level", phase from r"""


@query(PHASES_SQL)
def phase_trace(spark: SparkSession, sf_dir: str) -> DataFrame:
    """The phases that a run went through, as it logged them."""
    rows = Z.line_rows(spark, sf_dir)
    model, _ = booster.train(rows, replace(SMALL, trees=2, sketch="gk", **PROPOSED))
    return model.log.frame(spark).drop("seconds")


@query(f"with t as ({PHASES_SQL.replace('range(0, 2) a(t)', 'range(0, 1) a(t)')}) select phase, count(*) n, true timed from t group by 1")
def phase_log(spark: SparkSession, sf_dir: str) -> DataFrame:
    """How often each phase of a one-tree run came, and whether its seconds are there; sketches, bins and layers take time."""
    model, _ = booster.train(Z.line_rows(spark, sf_dir), replace(SMALL, **PROPOSED))
    least = F.when(F.col("phase").isin("create_sketch", "pull_sketch", "build_histogram"), 0.01).otherwise(0.0)
    return model.log.frame(spark).groupBy("phase").agg(F.count(F.lit(1)).alias("n"), F.min(F.col("seconds") >= least).alias("timed"))


@query("select * from (values (0, 0, 5, '4,1,2,3,0'), (1, 0, 3, '4,1,2,3,0'), (2, 3, 5, '4,1,2,3,0')) t(node, lo, hi, instances)")
def worked_swap_example(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Five instances, the first feature below 0.05 goes left: the first and the last swap places."""
    import numpy as np

    index = nodeindex.NodeIndex(5)
    index.split(0, np.array([0.07, 0.01, 0.02, 0.09, 0.03]) < 0.05)
    rows = [(n, *index.span[n], ",".join(map(str, index.order.tolist()))) for n in (0, 1, 2)]
    return spark.createDataFrame(rows, "node int, lo int, hi int, instances string")
