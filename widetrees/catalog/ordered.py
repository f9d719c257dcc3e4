"""Windows, ordering, set operations, subqueries, streams and user functions."""

from __future__ import annotations

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import Window as W
from pyspark.sql import functions as F

from widetrees.catalog.registry import query
from widetrees.functions import udfs
from widetrees.functions.columns import md5_long, seeded, split_gain
from widetrees.sources.tables import load
from widetrees.streaming import streams as S

MD5 = "('0x' || substr(md5({}), 1, 8))::bigint"


@query("""select c_custkey, row_number() over w rn, rank() over (partition by c_mktsegment order by c_nationkey) rk, dense_rank() over (partition by c_mktsegment order by c_nationkey) dr,
    round(percent_rank() over (partition by c_mktsegment order by c_nationkey), 6) pr, round(cume_dist() over (partition by c_mktsegment order by c_nationkey), 6) cd
    from customer window w as (partition by c_mktsegment order by c_acctbal desc, c_custkey)""")
def win_ranking(spark: SparkSession, sf_dir: str) -> DataFrame:
    a, b = W.partitionBy("c_mktsegment").orderBy(F.col("c_acctbal").desc(), "c_custkey"), W.partitionBy("c_mktsegment").orderBy("c_nationkey")
    long = lambda c, n: c.cast("long").alias(n)
    return load(spark, sf_dir, "customer").select("c_custkey", long(F.row_number().over(a), "rn"), long(F.rank().over(b), "rk"), long(F.dense_rank().over(b), "dr"), F.round(F.percent_rank().over(b), 6).alias("pr"), F.round(F.cume_dist().over(b), 6).alias("cd"))


@query("select p_partkey, ntile(10) over (partition by p_brand order by p_retailprice, p_partkey) tile from part")
def win_ntile(spark: SparkSession, sf_dir: str) -> DataFrame:
    return load(spark, sf_dir, "part").select("p_partkey", F.ntile(10).over(W.partitionBy("p_brand").orderBy("p_retailprice", "p_partkey")).cast("long").alias("tile"))


@query("""select conv_id, turn, length(text) n, lag(role) over w before, lead(role) over w after from conversations
    window w as (partition by conv_id order by turn, role, text)""")
def win_lag_lead(spark: SparkSession, sf_dir: str) -> DataFrame:
    w = W.partitionBy("conv_id").orderBy("turn", "role", "text")
    return load(spark, sf_dir, "conversations").select("conv_id", "turn", F.length("text").cast("long").alias("n"), F.lag("role").over(w).alias("before"), F.lead("role").over(w).alias("after"))


@query("""select p_partkey, first_value(p_partkey) over w cheapest, last_value(p_partkey) over w dearest from part
    window w as (partition by p_brand order by p_retailprice, p_partkey rows between unbounded preceding and unbounded following)""")
def win_first_last(spark: SparkSession, sf_dir: str) -> DataFrame:
    w = W.partitionBy("p_brand").orderBy("p_retailprice", "p_partkey").rowsBetween(W.unboundedPreceding, W.unboundedFollowing)
    return load(spark, sf_dir, "part").select("p_partkey", F.first("p_partkey").over(w).alias("cheapest"), F.last("p_partkey").over(w).alias("dearest"))


@query("""select p_partkey, nth_value(p_partkey, 2) over (partition by p_brand order by p_retailprice, p_partkey rows between unbounded preceding and unbounded following) runner_up from part""")
def win_nth(spark: SparkSession, sf_dir: str) -> DataFrame:
    w = W.partitionBy("p_brand").orderBy("p_retailprice", "p_partkey").rowsBetween(W.unboundedPreceding, W.unboundedFollowing)
    return load(spark, sf_dir, "part").select("p_partkey", F.nth_value("p_partkey", 2).over(w).alias("runner_up"))


@query("""select l_linenumber, l_quantity::int q, sum(count(*)) over (partition by l_linenumber order by l_quantity rows unbounded preceding)::bigint below from lineitem group by 1, l_quantity""")
def win_running_rows(spark: SparkSession, sf_dir: str) -> DataFrame:
    c = load(spark, sf_dir, "lineitem").groupBy("l_linenumber", "l_quantity").agg(F.count(F.lit(1)).alias("n"))
    w = W.partitionBy("l_linenumber").orderBy("l_quantity").rowsBetween(W.unboundedPreceding, 0)
    return c.select("l_linenumber", F.col("l_quantity").cast("int").alias("q"), F.sum("n").over(w).alias("below"))


@query("""select o_orderkey, count(*) over (partition by o_custkey order by o_orderdate range between interval 30 days preceding and interval 30 days following) near from orders""")
def win_range(spark: SparkSession, sf_dir: str) -> DataFrame:
    o = load(spark, sf_dir, "orders").withColumn("day", F.unix_seconds(F.col("o_orderdate").cast("timestamp")))
    month = 30 * 86_400
    return o.select("o_orderkey", F.count(F.lit(1)).over(W.partitionBy("o_custkey").orderBy("day").rangeBetween(-month, month)).alias("near"))


@query("""with g as (select user_id, ts, event_id, case when ts - lag(ts) over (partition by user_id order by ts, event_id) <= interval 30 minutes then 0 else 1 end fresh from events),
    s as (select user_id, sum(fresh) over (partition by user_id order by ts, event_id rows unbounded preceding)::bigint session from g)
    select user_id, session, count(*) n from s group by 1, 2""")
def win_sessions(spark: SparkSession, sf_dir: str) -> DataFrame:
    w = W.partitionBy("user_id").orderBy("us", "event_id")
    e = load(spark, sf_dir, "events").withColumn("us", F.unix_micros(F.col("ts").cast("timestamp")))
    g = e.withColumn("fresh", F.when(F.col("us") - F.lag("us").over(w) <= 30 * 60 * 1_000_000, 0).otherwise(1))
    return g.withColumn("session", F.sum("fresh").over(w.rowsBetween(W.unboundedPreceding, 0))).groupBy("user_id", "session").agg(F.count(F.lit(1)).alias("n"))


@query("select o_orderkey, o_totalprice from orders order by o_totalprice desc, o_orderkey limit 100")
def sort_limit(spark: SparkSession, sf_dir: str) -> DataFrame:
    return load(spark, sf_dir, "orders").select("o_orderkey", "o_totalprice").orderBy(F.col("o_totalprice").desc(), "o_orderkey").limit(100)


@query("select o_orderkey, o_totalprice from orders order by o_totalprice desc, o_orderkey limit 50 offset 50")
def sort_offset(spark: SparkSession, sf_dir: str) -> DataFrame:
    return load(spark, sf_dir, "orders").select("o_orderkey", "o_totalprice").orderBy(F.col("o_totalprice").desc(), "o_orderkey").offset(50).limit(50)


@query("select p_brand, p_partkey, rn from (select p_brand, p_partkey, row_number() over (partition by p_brand order by p_retailprice desc, p_partkey) rn from part) where rn <= 3")
def topk_per_group(spark: SparkSession, sf_dir: str) -> DataFrame:
    w = W.partitionBy("p_brand").orderBy(F.col("p_retailprice").desc(), "p_partkey")
    return load(spark, sf_dir, "part").select("p_brand", "p_partkey", F.row_number().over(w).cast("long").alias("rn")).where("rn <= 3")


@query("select l_linenumber, count(*) n, true one_span from lineitem group by 1")
def sort_within(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Rows clustered by a group inside each partition, and the span of each group there."""
    x = load(spark, sf_dir, "lineitem").select("l_linenumber").repartition(4).sortWithinPartitions("l_linenumber")
    at = F.monotonically_increasing_id()
    y = x.select(F.shiftright(at, 33).alias("shard"), F.expr("monotonically_increasing_id() & 8589934591").alias("pos"), "l_linenumber")
    spans = y.groupBy("shard", "l_linenumber").agg(F.min("pos").alias("lo"), (F.max("pos") + 1).alias("hi"), F.count(F.lit(1)).alias("n"))
    return spans.groupBy("l_linenumber").agg(F.sum("n").alias("n"), F.min(F.col("hi") - F.col("lo") == F.col("n")).alias("one_span"))


def _nations(spark: SparkSession, sf_dir: str) -> tuple[DataFrame, DataFrame]:
    return load(spark, sf_dir, "customer").select(F.col("c_nationkey").alias("k")), load(spark, sf_dir, "supplier").select(F.col("s_nationkey").alias("k"))


A_SQL, B_SQL = "select c_nationkey k from customer", "select s_nationkey k from supplier"


@query(f"{A_SQL} union all {B_SQL}")
def set_union_all(spark: SparkSession, sf_dir: str) -> DataFrame:
    a, b = _nations(spark, sf_dir)
    return a.unionAll(b)


@query(f"{A_SQL} union {B_SQL}")
def set_union(spark: SparkSession, sf_dir: str) -> DataFrame:
    a, b = _nations(spark, sf_dir)
    return a.union(b).distinct()


@query("select n_nationkey k, n_name \"name\", null::varchar extra from nation union all by name select r_name \"name\", 'region' extra, r_regionkey k from region")
def set_by_name(spark: SparkSession, sf_dir: str) -> DataFrame:
    a = load(spark, sf_dir, "nation").select(F.col("n_nationkey").alias("k"), F.col("n_name").alias("name"))
    b = load(spark, sf_dir, "region").select(F.col("r_name").alias("name"), F.lit("region").alias("extra"), F.col("r_regionkey").alias("k"))
    return a.unionByName(b, allowMissingColumns=True)


@query(f"{A_SQL} intersect {B_SQL}")
def set_intersect(spark: SparkSession, sf_dir: str) -> DataFrame:
    a, b = _nations(spark, sf_dir)
    return a.intersect(b)


@query(f"{A_SQL} intersect all {B_SQL}")
def set_intersect_all(spark: SparkSession, sf_dir: str) -> DataFrame:
    a, b = _nations(spark, sf_dir)
    return a.intersectAll(b)


@query(f"{A_SQL} except {B_SQL}")
def set_except(spark: SparkSession, sf_dir: str) -> DataFrame:
    a, b = _nations(spark, sf_dir)
    return a.subtract(b)


@query(f"{A_SQL} except all {B_SQL}")
def set_except_all(spark: SparkSession, sf_dir: str) -> DataFrame:
    a, b = _nations(spark, sf_dir)
    return a.exceptAll(b)


def _views(spark: SparkSession, sf_dir: str, *names: str) -> dict[str, DataFrame]:
    return {n: load(spark, sf_dir, n) for n in names}


SCALAR = "select c_custkey from {customer} where c_acctbal > (select avg(c_acctbal) from {customer})"
EXISTS = "select o_orderkey from {orders} o where exists (select 1 from {lineitem} l where l.l_orderkey = o.o_orderkey and l.l_quantity = 50)"
CORRELATED = "select c_custkey from {customer} c where c_acctbal > (select avg(d.c_acctbal) from {customer} d where d.c_nationkey = c.c_nationkey)"


def _plain(sql: str) -> str:
    return sql.replace("{", "").replace("}", "")


@query(_plain(SCALAR))
def subq_scalar(spark: SparkSession, sf_dir: str) -> DataFrame:
    return spark.sql(SCALAR, **_views(spark, sf_dir, "customer"))


@query(_plain(EXISTS))
def subq_exists(spark: SparkSession, sf_dir: str) -> DataFrame:
    return spark.sql(EXISTS, **_views(spark, sf_dir, "orders", "lineitem"))


@query(_plain(CORRELATED))
def subq_correlated(spark: SparkSession, sf_dir: str) -> DataFrame:
    return spark.sql(CORRELATED, **_views(spark, sf_dir, "customer"))


@query("""with recursive leaves as (select (7 + least(7, greatest(0, floor(l_quantity / 7))))::int leaf, count(*) n from lineitem where l_quantity is not null group by 1),
    up(leaf, node, depth, n) as (select leaf, leaf, 0, n from leaves union all select leaf, (node - 1) // 2, depth + 1, n from up where node > 0) select leaf, node, depth, n from up""")
def cte_recursive(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Ancestors of the leaves of a four-level tree, with the lines that each leaf holds by their quantity."""
    return spark.sql("""with recursive leaves as (select cast(7 + least(7, greatest(0, floor(l_quantity / 7))) as int) leaf, count(*) n from {lineitem} where l_quantity is not null group by 1),
        up(leaf, node, depth, n) as (select leaf, leaf, 0, n from leaves
        union all select leaf, cast((node - 1) div 2 as int), depth + 1, n from up where node > 0) select leaf, node, depth, n from up""", **_views(spark, sf_dir, "lineitem"))


@query(f"select o_orderkey from orders where {MD5.format(chr(39) + '42|' + chr(39) + ' || o_orderkey')} < 429496729")
def sample_md5(spark: SparkSession, sf_dir: str) -> DataFrame:
    return load(spark, sf_dir, "orders").where(md5_long(seeded(42, F.col("o_orderkey"))) < 429496729).select("o_orderkey")


@query("select o_orderstatus, true as_asked from orders where o_orderstatus in ('F', 'O', 'P') group by 1")
def sample_by(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Does each stratum's sample have the asked share, within five standard errors?"""
    share = {"F": 0.2, "O": 0.1, "P": 0.5}
    o = load(spark, sf_dir, "orders").select("o_orderstatus")
    took = o.sampleBy("o_orderstatus", share, seed=42).groupBy("o_orderstatus").agg(F.count(F.lit(1)).alias("n"))
    p = F.element_at(F.create_map(*[F.lit(x) for kv in share.items() for x in kv]), F.col("o_orderstatus"))
    both = o.groupBy("o_orderstatus").agg(F.count(F.lit(1)).alias("total")).where(F.col("o_orderstatus").isin(*share)).join(took, "o_orderstatus", "left")
    return both.select("o_orderstatus", (F.abs(F.coalesce("n", F.lit(0)) - p * F.col("total")) <= 5 * F.sqrt(p * (1 - p) * F.col("total")) + 1).alias("as_asked"))


# --- streams ---



@query("select epoch_ms(time_bucket(interval 1 hour, ts)) // 1000 s, event_type, count(*) n, round(sum(value), 4) v from events group by 1, 2")
def stream_tumbling(spark: SparkSession, sf_dir: str) -> DataFrame:
    out = S.drain(S.windowed_counts(S.event_stream(spark, sf_dir), "1 hour"), "complete")
    return out.select(F.unix_seconds("start").alias("s"), "event_type", "n", F.round("v", 4).alias("v"))


@query("""select epoch_ms(time_bucket(interval 30 minutes, ts)) // 1000 - 1800 * i s, event_type, count(*) n, round(sum(value), 4) v from events, range(0, 2) t(i) group by 1, 2""")
def stream_sliding(spark: SparkSession, sf_dir: str) -> DataFrame:
    out = S.drain(S.windowed_counts(S.event_stream(spark, sf_dir), "1 hour", "30 minutes"), "complete")
    return out.select(F.unix_seconds("start").alias("s"), "event_type", "n", F.round("v", 4).alias("v"))


@query("""with g as (select user_id, ts, event_id, case when ts - lag(ts) over w < interval 30 minutes then 0 else 1 end fresh from events window w as (partition by user_id order by ts, event_id)),
    s as (select user_id, ts, sum(fresh) over (partition by user_id order by ts, event_id rows unbounded preceding) k from g)
    select user_id, epoch_us(min(ts)) us, count(*) n from s group by user_id, k""")
def stream_session(spark: SparkSession, sf_dir: str) -> DataFrame:
    out = S.drain(S.sessions(S.event_stream(spark, sf_dir), "30 minutes"), "complete")
    return out.select("user_id", F.unix_micros("start").alias("us"), "n")


@query("select (epoch_ms(time_bucket(interval 1 hour, ts)) // 1000)::int s, count(*)::int n from events where ts is not null and event_id % 10 <> 0 group by 1")
def stream_late_data(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Nine tenths of the events, two far later rows that close their windows, then the last tenth, too late for them."""
    e = S.batch_events(spark, sf_dir).where("ts is not null").select("event_id", "ts")
    last = F.max(F.unix_seconds("ts"))
    after = lambda s: e.agg(F.lit(-1).cast("long").alias("event_id"), F.timestamp_seconds(last + s).alias("ts")).where("ts is not null")
    late = F.col("event_id") % 10 == 0
    stream = S.files_as_stream(spark, [e.where(~late), after(86_400), after(86_500), e.where(late), after(200_000)], "event_id long, ts timestamp")
    counted = stream.withWatermark("ts", "10 minutes").groupBy(F.window("ts", "1 hour").alias("w")).agg(F.count(F.lit(1)).alias("n"), F.max("event_id").alias("id"))
    out = S.drain(counted.select(F.unix_seconds("w.start").alias("s"), "n", "id")).where("id >= 0")
    return out.select(F.col("s").cast("int").alias("s"), F.col("n").cast("int").alias("n"))


@query("select event_id, event_type from events")
def stream_dedup(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Every event arrives twice; ids within the watermark pass once."""
    e = S.batch_events(spark, sf_dir).select("event_id", "ts", "event_type")
    stream = S.files_as_stream(spark, [e, e], "event_id long, ts timestamp, event_type string")
    return S.drain(stream.withWatermark("ts", "60 days").dropDuplicatesWithinWatermark(["event_id"])).select("event_id", "event_type")


@query("select c_mktsegment, count(*) n from events join customer on user_id = c_custkey group by 1")
def stream_static_join(spark: SparkSession, sf_dir: str) -> DataFrame:
    customers = load(spark, sf_dir, "customer").select("c_custkey", "c_mktsegment")
    x = S.event_stream(spark, sf_dir).join(customers, F.col("user_id") == F.col("c_custkey")).groupBy("c_mktsegment").agg(F.count(F.lit(1)).alias("n"))
    return S.drain(x, "complete")


@query("""select a.event_id click_id, b.event_id purchase_id from events a join events b on a.user_id = b.user_id and a.event_type = 'click' and b.event_type = 'purchase'
    and b.ts >= a.ts and b.ts <= a.ts + interval 1 hour""")
def stream_interval_join(spark: SparkSession, sf_dir: str) -> DataFrame:
    e = S.event_stream(spark, sf_dir)
    a = e.where("event_type = 'click'").select(F.col("event_id").alias("click_id"), F.col("user_id").alias("u"), F.col("ts").alias("t0")).withWatermark("t0", "2 hours")
    b = e.where("event_type = 'purchase'").select(F.col("event_id").alias("purchase_id"), "user_id", F.col("ts").alias("t1")).withWatermark("t1", "2 hours")
    x = a.join(b, (F.col("u") == F.col("user_id")) & (F.col("t1") >= F.col("t0")) & (F.col("t1") <= F.col("t0") + F.expr("interval 1 hour")))
    return S.drain(x.select("click_id", "purchase_id"))


@query("select event_id, round(1 / (1 + exp(-(case when value < 50 then -0.5 else 0.5 end))), 6) prob from events")
def stream_score(spark: SparkSession, sf_dir: str) -> DataFrame:
    """A stump as a column, applied to every arriving row."""
    margin = F.when(F.col("value") < 50, -0.5).otherwise(0.5)
    return S.drain(S.score_stream(S.event_stream(spark, sf_dir), margin).select("event_id", F.round("prob", 6).alias("prob")))


@query("select event_type, count(*) n, true ok from events group by 1")
def stream_sketch(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Per type, is the merged sketch's median within five percent of ranks?"""
    e = S.batch_events(spark, sf_dir).select("event_id", "event_type", "value")
    stream = S.files_as_stream(spark, [e.where(F.col("event_id") % 3 == i) for i in range(3)], "event_id long, event_type string, value double")
    got = S.sketch_batches(stream, "event_type", "value").select("event_type", "n", F.kll_sketch_get_quantile_double("sketch", F.lit(0.5)).alias("q"))
    rank = e.join(F.broadcast(got), "event_type").groupBy("event_type", "n").agg(F.avg((F.col("value") <= F.col("q")).cast("double")).alias("r"))
    return rank.select("event_type", "n", (F.abs(F.col("r") - 0.5) < 0.05).alias("ok"))


@query("""select epoch_ms(time_bucket(interval 1 day, ts)) // 1000 s, count(*) n, round(avg(((value >= 50) = (event_type = 'purchase'))::int), 6) accuracy from events group by 1""")
def stream_prequential(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Accuracy by day of a fixed rule, tested on each event before it could be learned from."""
    e = S.event_stream(spark, sf_dir).withColumn("right", ((F.col("value") >= 50) == (F.col("event_type") == "purchase")).cast("int"))
    x = e.groupBy(F.window("ts", "1 day").alias("w")).agg(F.count(F.lit(1)).alias("n"), F.avg("right").alias("a"))
    return S.drain(x.select(F.unix_seconds("w.start").alias("s"), "n", F.round("a", 6).alias("accuracy")), "complete")


@query("select user_id, count(*) n, array_to_string(list_transform(range(0, 10), lambda b: len(list_filter(list(value), lambda v: least(9, greatest(0, floor(v / 10))) = b))), ',') counts from events group by 1")
def stream_state(spark: SparkSession, sf_dir: str) -> DataFrame:
    e = S.batch_events(spark, sf_dir).select("event_id", "user_id", "value")
    stream = S.files_as_stream(spark, [e.where(F.col("event_id") % 2 == i) for i in range(2)], "event_id long, user_id long, value double")
    return S.running_histograms(stream).select("user_id", "n", "counts")


# --- user functions and SQL ---

LINE_GH = """select l_linenumber k, sum(round((0.5 - (l_extendedprice * (1 - l_discount) > 50000)::int) * 1048576)::bigint)::bigint g, count(*) * 262144 h from lineitem group by 1"""


@query(f"""with x as ({LINE_GH}), r as (select k, (sum(g) over w)::double / 1048576 gl, (sum(h) over w)::double / 1048576 hl, (sum(g) over ())::double / 1048576 g, (sum(h) over ())::double / 1048576 h from x
    window w as (order by k rows unbounded preceding))
    select k, round(0.5 * (gl * gl / (hl + 1) + (g - gl) * (g - gl) / (h - hl + 1) - g * g / (h + 1)), 6) gain, true same from r""")
def udf_gain(spark: SparkSession, sf_dir: str) -> DataFrame:
    """The gain as a column, a SQL function and an Arrow function: equal."""
    udfs.register_sql(spark)
    y = (F.col("l_extendedprice") * (1 - F.col("l_discount")) > 50000).cast("int")
    x = load(spark, sf_dir, "lineitem").groupBy(F.col("l_linenumber").alias("k")).agg(F.sum(F.round((0.5 - y) * 1048576).cast("long")).alias("g"), (F.count(F.lit(1)) * 262144).alias("h"))
    w, every = W.orderBy("k").rowsBetween(W.unboundedPreceding, 0), W.partitionBy()
    unit = lambda c: c.cast("double") / 1048576.0
    r = x.select("k", unit(F.sum("g").over(w)).alias("gl"), unit(F.sum("h").over(w)).alias("hl"), unit(F.sum("g").over(every)).alias("tg"), unit(F.sum("h").over(every)).alias("th"))
    a = split_gain(F.col("gl"), F.col("hl"), F.col("tg"), F.col("th"), 1.0, 0.0)
    r = r.withColumn("a", a).withColumn("b", F.expr("split_gain(gl, hl, tg, th, 1.0D, 0.0D)")).withColumn("c", udfs.udf_gain()("gl", "hl", "tg", "th"))
    same = (F.abs(F.coalesce("a", F.lit(0.0)) - F.coalesce("b", F.lit(0.0))) < 1e-9) & (F.abs(F.coalesce("b", F.lit(0.0)) - F.coalesce("c", F.lit(0.0))) < 1e-9)
    return r.select("k", F.round("b", 6).alias("gain"), same.alias("same"))


@query("""with s as (select l_linenumber k, (l_returnflag = 'R')::int y, l_discount s from lineitem), r as (select k, y, rank() over (partition by k order by s) + (count(*) over (partition by k, s) - 1) / 2.0 r from s)
    select k, round((sum(r) filter (y = 1) - count(*) filter (y = 1) * (count(*) filter (y = 1) + 1) / 2.0) / (count(*) filter (y = 1) * count(*) filter (y = 0)), 6) auc from r group by 1""")
def udaf_auc(spark: SparkSession, sf_dir: str) -> DataFrame:
    x = load(spark, sf_dir, "lineitem").select(F.col("l_linenumber").alias("k"), (F.col("l_returnflag") == "R").cast("double").alias("y"), F.col("l_discount").alias("s"))
    return x.groupBy("k").agg(F.round(udfs.udaf_auc()("y", "s"), 6).alias("auc"))


@query("select l_linenumber k, true ok from lineitem group by 1")
def udaf_gk(spark: SparkSession, sf_dir: str) -> DataFrame:
    x = load(spark, sf_dir, "lineitem").select(F.col("l_linenumber").alias("k"), F.col("l_extendedprice").alias("v"))
    q = x.groupBy("k").agg(udfs.udaf_gk(0.01, 0.5)("v").alias("q"))
    r = x.join(F.broadcast(q), "k").groupBy("k").agg(F.avg((F.col("v") <= F.col("q")).cast("double")).alias("hi"), F.avg((F.col("v") < F.col("q")).cast("double")).alias("lo"))
    return r.select("k", ((F.col("lo") <= 0.51) & (F.col("hi") >= 0.49)).alias("ok"))


@query("select o_custkey::double label, l_partkey::int f, count(*)::double v from orders join lineitem on o_orderkey = l_orderkey group by 1, 2")
def udtf_sparse_parse(spark: SparkSession, sf_dir: str) -> DataFrame:
    x = load(spark, sf_dir, "orders").join(load(spark, sf_dir, "lineitem"), F.col("o_orderkey") == F.col("l_orderkey"))
    cells = x.groupBy("o_custkey", "l_partkey").agg(F.count(F.lit(1)).alias("v")).groupBy("o_custkey").agg(F.array_join(F.collect_list(F.concat_ws(":", F.col("l_partkey").cast("string"), F.col("v").cast("string"))), " ").alias("c"))
    lines = cells.select(F.concat_ws(" ", F.col("o_custkey").cast("string"), "c").alias("line"))
    call = udfs.udtf_sparse_parse()
    return lines.lateralJoin(call(F.col("line").outer())).select("label", "f", "v")


@query("select * from (values (0, 1, 'f3 < 0.5', -0.2), (0, 5, 'f3 >= 0.5 and f1 < 2', 0.1), (0, 6, 'f3 >= 0.5 and f1 >= 2', 0.3)) t(tree, leaf, condition, weight)")
def udtf_tree_paths(spark: SparkSession, sf_dir: str) -> DataFrame:
    nodes = spark.createDataFrame([(0, 0, 3, 0.5, 0.0), (0, 1, None, None, -0.2), (0, 2, 1, 2.0, 0.0), (0, 5, None, None, 0.1), (0, 6, None, None, 0.3)], "tree int, node int, split_f int, split_v double, weight double")
    return udfs.tree_paths(nodes)


ROOT_SQL = """with rows as (select case when l_extendedprice * (1 - l_discount) > 50000 then -524288 else 524288 end g, l_quantity, l_discount from {lineitem}),
    cells as (select 0 f, cast(floor(l_quantity / 5) as int) b, g from rows union all select 1, cast(floor(l_discount * 50 + 0.5) as int), g from rows),
    hist as (select f, b, sum(g) g, count(*) n from cells group by f, b),
    run as (select f, b, cast(sum(g) over w as double) / 1048576 gl, cast(sum(n) over w as double) / 4 hl, cast(sum(g) over (partition by f) as double) / 1048576 g, cast(sum(n) over (partition by f) as double) / 4 h
        from hist window w as (partition by f order by b rows between unbounded preceding and current row)),
    gains as (select f, b, 0.5 * (gl * gl / (hl + 1) + (g - gl) * (g - gl) / (h - hl + 1) - g * g / (h + 1)) gain from run where hl < h),
    ranked as (select f, b, gain, row_number() over (order by gain desc, f, b) rn from gains)
    select f, b, round(gain, 6) gain from ranked where rn = 1"""


@query(_plain(ROOT_SQL))
def sql_end_to_end(spark: SparkSession, sf_dir: str) -> DataFrame:
    """A whole root split as one statement."""
    return spark.sql(ROOT_SQL, **_views(spark, sf_dir, "lineitem"))


