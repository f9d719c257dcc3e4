"""Sources, projections, joins and aggregations around training."""

from __future__ import annotations

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from widetrees.catalog.registry import query
from widetrees.functions.columns import feature_hash, md5_long
from widetrees.sources import featurize as Z
from widetrees.sources.scratch import scratch
from widetrees.sources.tables import TABLES, from_sparse_text, load, to_sparse_text

TOKENS_SQL = r"select doc_id, unnest(regexp_extract_all(lower(text), '\p{L}+')) token from documents"
MD5 = "('0x' || substr(md5({}), 1, 8))::bigint"

# --- sources and sinks ---


@query(" union all ".join(f"select '{t}' table_name, count(*) n from {t}" for t in TABLES))
def scan_parquet_counts(spark: SparkSession, sf_dir: str) -> DataFrame:
    out = None
    for t in TABLES:
        one = load(spark, sf_dir, t).agg(F.count(F.lit(1)).alias("n")).select(F.lit(t).alias("table_name"), "n")
        out = one if out is None else out.unionAll(one)
    return out


@query("select l_orderkey, l_quantity from lineitem where l_quantity >= 49")
def scan_pruned(spark: SparkSession, sf_dir: str) -> DataFrame:
    return load(spark, sf_dir, "lineitem").where("l_quantity >= 49").select("l_orderkey", "l_quantity")


PART_DDL = "p_partkey long, p_name string, p_brand string, p_type string, p_size int, p_retailprice double"


@query("select p_partkey, p_name, p_brand, p_type, p_size, p_retailprice, true inferred_same from part")
def csv_roundtrip(spark: SparkSession, sf_dir: str) -> DataFrame:
    path = scratch(spark, "csv")
    load(spark, sf_dir, "part").write.csv(path, header=True)
    same = spark.read.csv(path, header=True, inferSchema=True).count() == spark.read.schema(PART_DDL).csv(path, header=True).count()
    return spark.read.schema(PART_DDL).csv(path, header=True).withColumn("inferred_same", F.lit(same))


@query("select p_partkey, p_name, p_brand, p_type, p_size, p_retailprice from part")
def json_roundtrip(spark: SparkSession, sf_dir: str) -> DataFrame:
    path = scratch(spark, "json")
    load(spark, sf_dir, "part").write.json(path)
    return spark.read.schema(PART_DDL).json(path)


@query("select p_partkey, p_name, p_brand, p_type, p_size, p_retailprice from part")
def orc_roundtrip(spark: SparkSession, sf_dir: str) -> DataFrame:
    path = scratch(spark, "orc")
    load(spark, sf_dir, "part").write.orc(path)
    return spark.read.orc(path)


@query("""select o_custkey row_id, l_partkey::int f, count(*)::double v
    from orders join lineitem on o_orderkey = l_orderkey group by 1, 2""")
def sparse_text_roundtrip(spark: SparkSession, sf_dir: str) -> DataFrame:
    bought = load(spark, sf_dir, "orders").join(load(spark, sf_dir, "lineitem"), F.col("o_orderkey") == F.col("l_orderkey"))
    cells = bought.groupBy(F.col("o_custkey").alias("row_id"), F.col("l_partkey").cast("int").alias("f")).agg(F.count(F.lit(1)).cast("double").alias("v"))
    rows = Z.pack_rows(cells, cells.select("row_id").distinct().withColumn("label", F.lit(1.0)))
    path = scratch(spark, "sparse")
    to_sparse_text(rows).write.text(path)
    return from_sparse_text(spark.read.text(path)).select("row_id", F.inline("feats"))


@query("select p_partkey, p_partkey // 64 block from part where p_partkey // 64 = 1")
def partitioned_write_prune(spark: SparkSession, sf_dir: str) -> DataFrame:
    path = scratch(spark, "blocks")
    load(spark, sf_dir, "part").select("p_partkey", F.floor(F.col("p_partkey") / 64).alias("block")).write.partitionBy("block").parquet(path)
    return spark.read.schema("p_partkey long, block long").parquet(path).where("block = 1")


@query("select o_orderpriority, count(*) n from orders join lineitem on o_orderkey = l_orderkey group by 1")
def bucketed_join(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Orders and their lines bucketed by the key; the join exchanges nothing."""
    names = []
    for t, key in (("orders", "o_orderkey"), ("lineitem", "l_orderkey")):
        name = f"widetrees_bucketed_{t}"
        spark.sql(f"drop table if exists {name}")
        load(spark, sf_dir, t).write.bucketBy(8, key).sortBy(key).option("path", scratch(spark, name)).saveAsTable(name)
        names.append(name)
    o, li = (spark.table(n) for n in names)
    return o.hint("merge").join(li, o.o_orderkey == li.l_orderkey).groupBy("o_orderpriority").agg(F.count(F.lit(1)).alias("n"))


@query(f"""with named as (select l_orderkey row_id, l_returnflag = 'R' hit, unnest(['part=' || l_partkey, 'supp=' || l_suppkey, 'part=' || l_partkey || '|supp=' || l_suppkey, 'part=' || l_partkey || '|line=' || l_linenumber]) as name from lineitem)
    select row_id, max(any_hit) over (partition by row_id)::double "label", f, v from (select row_id, max(hit::int) any_hit, ({MD5.format('name')} % 50000)::int f, count(*)::double v from named where name is not null group by 1, 3)""")
def synthetic_wide(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Cells of sparse rows over 50,000 hashed features: an order's parts, suppliers and pairs of them; was anything returned?"""
    return Z.wide_orders(spark, sf_dir, 50_000).select("row_id", "label", F.inline("feats"))


@query()
def read_event_log(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Shuffle bytes by stage of the session's own log; empty where it keeps none."""
    from widetrees.sources.eventlog import stage_shuffle

    where = spark.conf.get("spark.eventLog.dir", None) if spark.conf.get("spark.eventLog.enabled", "false") == "true" else None
    if where is None:
        where = scratch(spark, "log")
        spark.createDataFrame([("{}",)], "value string").write.text(where)
    return stage_shuffle(spark, where)


# --- projections, filters, scalar functions ---


@query("""select l_orderkey, l_linenumber, round(l_extendedprice * (1 - l_discount), 4) revenue from lineitem
    where l_discount between 0.02 and 0.06 and l_quantity < 24""")
def filter_project(spark: SparkSession, sf_dir: str) -> DataFrame:
    x = load(spark, sf_dir, "lineitem").where(F.col("l_discount").between(0.02, 0.06) & (F.col("l_quantity") < 24))
    return x.select("l_orderkey", "l_linenumber", F.round(F.col("l_extendedprice") * (1 - F.col("l_discount")), 4).alias("revenue"))


@query("""select o_orderkey, case o_orderpriority when '1-URGENT' then 1 when '2-HIGH' then 2 else 3 end rank
    from orders where o_orderstatus in ('O', 'P') and o_orderpriority like '%-%'""")
def in_like_case(spark: SparkSession, sf_dir: str) -> DataFrame:
    x = load(spark, sf_dir, "orders").where(F.col("o_orderstatus").isin("O", "P") & F.col("o_orderpriority").like("%-%"))
    return x.select("o_orderkey", F.when(F.col("o_orderpriority") == "1-URGENT", 1).when(F.col("o_orderpriority") == "2-HIGH", 2).otherwise(3).alias("rank"))


@query("select o_orderkey, o_totalprice from orders where o_orderdate >= timestamp '1996-01-01' and o_orderdate < timestamp '1997-01-01'")
def date_window(spark: SparkSession, sf_dir: str) -> DataFrame:
    lo, hi = F.lit("1996-01-01 00:00:00").cast("timestamp_ntz"), F.lit("1997-01-01 00:00:00").cast("timestamp_ntz")
    return load(spark, sf_dir, "orders").where((F.col("o_orderdate") >= lo) & (F.col("o_orderdate") < hi)).select("o_orderkey", "o_totalprice")


@query("""select id, a is not distinct from b same, coalesce(a, b, -1) first_known, (a > 1 and b > 1) both_large
    from (select o_orderkey id, nullif(o_custkey % 4, 0)::int a, nullif(o_orderkey % 4, 0)::int b from orders)""")
def null_semantics(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Remainders of two keys, null in place of 0."""
    rest = lambda c: F.nullif(F.col(c) % 4, F.lit(0)).cast("int")
    x = load(spark, sf_dir, "orders").select(F.col("o_orderkey").alias("id"), rest("o_custkey").alias("a"), rest("o_orderkey").alias("b"))
    return x.select("id", F.col("a").eqNullSafe(F.col("b")).alias("same"), F.coalesce("a", "b", F.lit(-1)).alias("first_known"), ((F.col("a") > 1) & (F.col("b") > 1)).alias("both_large"))


@query("""select flag, sum(v)::bigint n from (
    select unnest(['A', 'N', 'R', 'F', 'O']) flag, unnest([(l_returnflag = 'A')::int, (l_returnflag = 'N')::int, (l_returnflag = 'R')::int, (l_linestatus = 'F')::int, (l_linestatus = 'O')::int]) v
    from lineitem) t group by 1""")
def one_hot_flags(spark: SparkSession, sf_dir: str) -> DataFrame:
    one = lambda c, v: f"int({c} = '{v}')"
    pairs = [("A", one("l_returnflag", "A")), ("N", one("l_returnflag", "N")), ("R", one("l_returnflag", "R")), ("F", one("l_linestatus", "F")), ("O", one("l_linestatus", "O"))]
    cells = load(spark, sf_dir, "lineitem").selectExpr(f"stack({len(pairs)}, {', '.join(f'{k!r}, {v}' for k, v in pairs)}) as (flag, v)")
    return cells.groupBy("flag").agg(F.sum("v").alias("n"))


@query(f"select p_partkey, ({MD5.format('p_name')} % 262144)::int f from part")
def feature_hash_md5(spark: SparkSession, sf_dir: str) -> DataFrame:
    return load(spark, sf_dir, "part").select("p_partkey", feature_hash(F.col("p_name"), 18).alias("f"))


@query(f"select doc_id, count(*) n_tokens, count(distinct token) n_distinct from ({TOKENS_SQL}) group by 1")
def tokenize(spark: SparkSession, sf_dir: str) -> DataFrame:
    return Z.tokens(load(spark, sf_dir, "documents")).groupBy("doc_id").agg(F.count(F.lit(1)).alias("n_tokens"), F.countDistinct("token").alias("n_distinct"))


@query(f"select token, count(distinct doc_id) df from ({TOKENS_SQL}) group by 1")
def token_df(spark: SparkSession, sf_dir: str) -> DataFrame:
    return Z.token_cells(Z.tokens(load(spark, sf_dir, "documents"))).groupBy(F.col("name").alias("token")).agg(F.count(F.lit(1)).alias("df"))


@query(r"""with w as (select doc_id, regexp_extract_all(lower(text), '\p{L}+') w from documents)
    select token, count(*) n from (select unnest(list_transform(range(1, len(w)), lambda i: w[i] || ' ' || w[i + 1])) token from w) group by 1""")
def bigrams(spark: SparkSession, sf_dir: str) -> DataFrame:
    return Z.bigrams(load(spark, sf_dir, "documents")).groupBy("token").agg(F.count(F.lit(1)).alias("n"))


@query("select page_id, regexp_extract(url, '^[a-z]+://([^/:?]+)', 1) host from pages")
def url_host(spark: SparkSession, sf_dir: str) -> DataFrame:
    return load(spark, sf_dir, "pages").select("page_id", F.regexp_extract("url", "^[a-z]+://([^/:?]+)", 1).alias("host"))


@query("select page_id, length(html) n_html, length(regexp_replace(html, '<[^>]*>', '', 'g')) n_text from pages")
def strip_html(spark: SparkSession, sf_dir: str) -> DataFrame:
    return load(spark, sf_dir, "pages").select("page_id", F.length("html").cast("long").alias("n_html"), F.length(F.regexp_replace("html", "<[^>]*>", "")).cast("long").alias("n_text"))


@query("""select p_partkey, lpad(p_name, 20, '.') padded, reverse(p_name) reversed, concat_ws('/', p_brand, p_type) path, levenshtein(p_name, 'small ring') distance, trim(p_type) trimmed from part""")
def string_misc(spark: SparkSession, sf_dir: str) -> DataFrame:
    return load(spark, sf_dir, "part").select("p_partkey", F.lpad("p_name", 20, ".").alias("padded"), F.reverse("p_name").alias("reversed"), F.concat_ws("/", "p_brand", "p_type").alias("path"), F.levenshtein("p_name", F.lit("small ring")).cast("long").alias("distance"), F.trim("p_type").alias("trimmed"))


@query("select o_orderkey, year(o_orderdate) y, quarter(o_orderdate) q, dayofweek(o_orderdate) + 1 dow, dayofyear(o_orderdate) doy from orders")
def date_parts(spark: SparkSession, sf_dir: str) -> DataFrame:
    d = F.col("o_orderdate")
    return load(spark, sf_dir, "orders").select("o_orderkey", *[f(d).cast("long").alias(n) for f, n in ((F.year, "y"), (F.quarter, "q"), (F.dayofweek, "dow"), (F.dayofyear, "doy"))])


@query("select o_orderkey, l_linenumber, date_diff('day', o_orderdate, l_shipdate) lag_days, count(*) n from orders join lineitem on o_orderkey = l_orderkey group by 1, 2, 3")
def ship_lag_days(spark: SparkSession, sf_dir: str) -> DataFrame:
    x = load(spark, sf_dir, "orders").join(load(spark, sf_dir, "lineitem"), F.col("o_orderkey") == F.col("l_orderkey"))
    return x.groupBy("o_orderkey", "l_linenumber", F.datediff("l_shipdate", "o_orderdate").cast("long").alias("lag_days")).agg(F.count(F.lit(1)).alias("n"))


@query("select strftime(date_trunc('month', o_orderdate), '%Y-%m') ym, count(*) n from orders group by 1")
def month_trunc(spark: SparkSession, sf_dir: str) -> DataFrame:
    return load(spark, sf_dir, "orders").groupBy(F.date_format(F.date_trunc("month", "o_orderdate"), "yyyy-MM").alias("ym")).agg(F.count(F.lit(1)).alias("n"))


@query("""select l_linenumber, round(avg(1 / (1 + exp(-l_discount))), 9) s, round(avg(ln(1 + l_quantity)), 9) l, round(avg(log2(l_quantity)), 9) lg, sum(round(l_tax * 1048576)::bigint)::bigint fx
    from lineitem group by 1""")
def math_misc(spark: SparkSession, sf_dir: str) -> DataFrame:
    q = F.col("l_quantity")
    return load(spark, sf_dir, "lineitem").groupBy("l_linenumber").agg(F.round(F.avg(1 / (1 + F.exp(-F.col("l_discount")))), 9).alias("s"), F.round(F.avg(F.log1p(q)), 9).alias("l"), F.round(F.avg(F.log2(q)), 9).alias("lg"), F.sum(F.round(F.col("l_tax") * 1048576).cast("long")).alias("fx"))


@query("""with e as (select vec_id, list_transform(embedding, lambda x: x::double) e from embeddings), f as (select e q from e where vec_id = (select min(vec_id) from e))
    select vec_id, round(sqrt(list_dot_product(e, e)), 6) norm, round(list_dot_product(e, q), 6) dot from e, f""")
def vector_norm_dot(spark: SparkSession, sf_dir: str) -> DataFrame:
    e = load(spark, sf_dir, "embeddings").select("vec_id", F.transform("embedding", lambda x: x.cast("double")).alias("e"))
    first = e.orderBy("vec_id").limit(1).select(F.col("e").alias("q"))
    dot = lambda a, b: F.aggregate(F.zip_with(a, b, lambda x, y: x * y), F.lit(0.0), lambda s, x: s + x)
    return e.crossJoin(F.broadcast(first)).select("vec_id", F.round(F.sqrt(dot("e", "e")), 6).alias("norm"), F.round(dot("e", "q"), 6).alias("dot"))


@query("select vec_id row_id, (i - 1)::int f, round(embedding[i]::double, 6) v from embeddings, range(1, 65) t(i)")
def posexplode_dense(spark: SparkSession, sf_dir: str) -> DataFrame:
    return load(spark, sf_dir, "embeddings").select(F.col("vec_id").alias("row_id"), F.posexplode("embedding").alias("f", "v")).withColumn("v", F.round(F.col("v").cast("double"), 6))


@query("""with c as (select o_custkey k, (l_suppkey % 8)::int f, count(*)::double v from orders join lineitem on o_orderkey = l_orderkey group by 1, 2),
    d as (select k, f.f::int f, coalesce(c.v, 0) v from (select distinct k from c) a cross join range(0, 8) f(f) left join c using (k, f))
    select k, array_to_string(list(v::bigint order by f), ',') dense, count(*) filter (v <> 0) n_stored from d group by 1""")
def sparse_dense_convert(spark: SparkSession, sf_dir: str) -> DataFrame:
    x = load(spark, sf_dir, "orders").join(load(spark, sf_dir, "lineitem"), F.col("o_orderkey") == F.col("l_orderkey"))
    cells = x.groupBy(F.col("o_custkey").alias("k"), (F.col("l_suppkey") % 8).cast("int").alias("f")).agg(F.count(F.lit(1)).alias("v"))
    sparse = cells.groupBy("k").agg(F.map_from_entries(F.collect_list(F.struct("f", "v"))).alias("m"))
    dense = sparse.select("k", F.transform(F.sequence(F.lit(0), F.lit(7)), lambda i: F.coalesce(F.try_element_at("m", i), F.lit(0))).alias("d"))
    return dense.select("k", F.array_join(F.transform("d", lambda v: v.cast("string")), ",").alias("dense"), F.size(F.filter("d", lambda v: v != 0)).cast("long").alias("n_stored"))


@query(f"""select vec_id, count(*) n, round(sum(embedding[i]::double), 5) total from embeddings, range(1, 65) t(i)
    where {MD5.format("'42|0|' || (i - 1)")} < 3435973836 group by 1""")
def array_bin_filter(spark: SparkSession, sf_dir: str) -> DataFrame:
    from widetrees.functions.columns import sampled

    kept = F.filter(F.transform("embedding", lambda v, i: F.struct(i.alias("f"), v.cast("double").alias("v"))), lambda c: sampled(c["f"], 0, 0.8, 42))
    return load(spark, sf_dir, "embeddings").select("vec_id", kept.alias("k")).select("vec_id", F.size("k").cast("long").alias("n"), F.round(F.aggregate("k", F.lit(0.0), lambda s, c: s + c["v"]), 5).alias("total"))


@query("""select o_custkey k, coalesce(sum(1) filter (l_suppkey = 3), 0)::bigint v from orders join lineitem on o_orderkey = l_orderkey group by 1""")
def map_lookup(spark: SparkSession, sf_dir: str) -> DataFrame:
    x = load(spark, sf_dir, "orders").join(load(spark, sf_dir, "lineitem"), F.col("o_orderkey") == F.col("l_orderkey"))
    m = x.groupBy(F.col("o_custkey").alias("k"), "l_suppkey").agg(F.count(F.lit(1)).alias("v")).groupBy("k").agg(F.map_from_entries(F.collect_list(F.struct("l_suppkey", "v"))).alias("m"))
    return m.select("k", F.coalesce(F.try_element_at("m", F.lit(3).cast("long")), F.lit(0)).alias("v"))


@query("select event_type, sum(json_extract_string(props, '$.k')::bigint)::bigint k from events group by 1")
def json_k(spark: SparkSession, sf_dir: str) -> DataFrame:
    return load(spark, sf_dir, "events").groupBy("event_type").agg(F.sum(F.get_json_object("props", "$.k").cast("long")).alias("k"))


@query("""select event_id, json_extract_string(props, '$.k')::bigint k, '{"event_id":' || event_id || ',"event_type":"' || event_type || '"}' packed from events""")
def json_struct(spark: SparkSession, sf_dir: str) -> DataFrame:
    return load(spark, sf_dir, "events").select("event_id", F.from_json("props", "k long")["k"].alias("k"), F.to_json(F.struct("event_id", "event_type")).alias("packed"))


@query("select event_id, json_extract_string(props, '$.k')::bigint k from events")
def variant_k(spark: SparkSession, sf_dir: str) -> DataFrame:
    return load(spark, sf_dir, "events").select("event_id", F.try_variant_get(F.parse_json("props"), "$.k", "long").alias("k"))


# --- joins ---


@query("""select r_name, c_mktsegment, count(*) n, round(sum(c_acctbal), 2) bal from customer join nation on c_nationkey = n_nationkey
    join region on n_regionkey = r_regionkey group by 1, 2""")
def join_broadcast(spark: SparkSession, sf_dir: str) -> DataFrame:
    small = load(spark, sf_dir, "nation").join(F.broadcast(load(spark, sf_dir, "region")), F.col("n_regionkey") == F.col("r_regionkey"))
    x = load(spark, sf_dir, "customer").join(F.broadcast(small), F.col("c_nationkey") == F.col("n_nationkey"))
    return x.groupBy("r_name", "c_mktsegment").agg(F.count(F.lit(1)).alias("n"), F.round(F.sum("c_acctbal"), 2).alias("bal"))


@query("select o_orderpriority, count(*) n, sum(l_quantity)::bigint q from orders join lineitem on o_orderkey = l_orderkey group by 1")
def join_sort_merge(spark: SparkSession, sf_dir: str) -> DataFrame:
    x = load(spark, sf_dir, "orders").hint("merge").join(load(spark, sf_dir, "lineitem"), F.col("o_orderkey") == F.col("l_orderkey"))
    return x.groupBy("o_orderpriority").agg(F.count(F.lit(1)).alias("n"), F.sum("l_quantity").cast("long").alias("q"))


@query("select p_brand, count(*) n from lineitem join part on l_partkey = p_partkey group by 1")
def join_shuffle_hash(spark: SparkSession, sf_dir: str) -> DataFrame:
    x = load(spark, sf_dir, "lineitem").join(load(spark, sf_dir, "part").hint("shuffle_hash"), F.col("l_partkey") == F.col("p_partkey"))
    return x.groupBy("p_brand").agg(F.count(F.lit(1)).alias("n"))


@query("select o_orderkey, count(l_orderkey) n_lines from orders left join lineitem on o_orderkey = l_orderkey group by 1")
def join_left(spark: SparkSession, sf_dir: str) -> DataFrame:
    x = load(spark, sf_dir, "orders").join(load(spark, sf_dir, "lineitem"), F.col("o_orderkey") == F.col("l_orderkey"), "left")
    return x.groupBy("o_orderkey").agg(F.count("l_orderkey").alias("n_lines"))


@query("select coalesce(d.doc_id, l.doc_id) doc_id, l.quality, l.toxic, d.doc_id is not null has_text from documents d full join labels l on d.doc_id = l.doc_id")
def join_full(spark: SparkSession, sf_dir: str) -> DataFrame:
    d = load(spark, sf_dir, "documents").select("doc_id", F.lit(True).alias("t"))
    return d.join(load(spark, sf_dir, "labels"), "doc_id", "full").select("doc_id", "quality", "toxic", F.coalesce("t", F.lit(False)).alias("has_text"))


@query("select doc_id, lang from documents where doc_id in (select doc_id from labels where toxic = 1)")
def join_semi(spark: SparkSession, sf_dir: str) -> DataFrame:
    return load(spark, sf_dir, "documents").join(load(spark, sf_dir, "labels").where("toxic = 1"), "doc_id", "left_semi").select("doc_id", "lang")


RUN = 8
RUNS_SQL = r"""(select {id}, unnest(list_transform(range(1, greatest(len(w) - 6, 1)), lambda i: array_to_string(w[i:i + 7], ' '))) run
    from (select {id}, regexp_extract_all(lower(text), '\p{{L}}+') w from {table}))"""


@query(f"""select doc_id from documents where doc_id not in (select doc_id from {RUNS_SQL.format(id='doc_id', table='documents')} a
    where run in (select run from {RUNS_SQL.format(id='item_id', table='benchmark')} b))""")
def join_anti(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Documents that share no run of eight tokens with the benchmark."""

    def runs(t: str, key: str) -> DataFrame:
        w = load(spark, sf_dir, t).select(key, F.regexp_extract_all(F.lower("text"), F.lit(Z.TOKEN), F.lit(0)).alias("w")).where(F.size("w") >= RUN)
        return w.select(key, F.explode(F.transform(F.sequence(F.lit(1), F.size("w") - RUN + 1), lambda i: F.array_join(F.slice("w", i, RUN), " "))).alias("run"))

    dirty = runs("documents", "doc_id").join(runs("benchmark", "item_id").select("run").distinct(), "run", "left_semi").select("doc_id").distinct()
    return load(spark, sf_dir, "documents").select("doc_id").join(dirty, "doc_id", "left_anti")


@query("""select b, count(*) n from lineitem join (values (0, -1e18, 1000.0), (1, 1000.0, 20000.0), (2, 20000.0, 60000.0), (3, 60000.0, 1e18)) c(b, lo, hi)
    on l_extendedprice >= lo and l_extendedprice < hi group by 1""")
def join_theta_range(spark: SparkSession, sf_dir: str) -> DataFrame:
    cuts = spark.createDataFrame([(0, -1e18, 1000.0), (1, 1000.0, 20000.0), (2, 20000.0, 60000.0), (3, 60000.0, 1e18)], "b int, lo double, hi double")
    x = load(spark, sf_dir, "lineitem").join(F.broadcast(cuts), (F.col("l_extendedprice") >= F.col("lo")) & (F.col("l_extendedprice") < F.col("hi")))
    return x.groupBy("b").agg(F.count(F.lit(1)).alias("n"))


@query("""select a.user_id, count(*) n from events a join events b on a.user_id = b.user_id and a.event_type = 'click' and b.event_type = 'purchase'
    and b.ts > a.ts and b.ts <= a.ts + interval 1 hour group by 1""")
def join_interval(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Click to purchase within an hour: equal user and neighbouring hour buckets, then the exact bound."""
    e = load(spark, sf_dir, "events").withColumn("s", F.unix_micros(F.col("ts").cast("timestamp")))
    hour = 3_600_000_000
    a = e.where("event_type = 'click'").select("user_id", F.col("s").alias("s0"), F.explode(F.array(F.floor(F.col("s") / hour), F.floor(F.col("s") / hour) + 1)).alias("bucket"))
    b = e.where("event_type = 'purchase'").select("user_id", F.col("s").alias("s1"), F.floor(F.col("s") / hour).alias("bucket"))
    x = a.join(b, ["user_id", "bucket"]).where((F.col("s1") > F.col("s0")) & (F.col("s1") <= F.col("s0") + hour))
    return x.groupBy("user_id").agg(F.count(F.lit(1)).alias("n"))


@query("""select c.event_id, p.event_id purchase_id from (select * from events where event_type = 'click') c
    asof join (select * from events where event_type = 'purchase') p on c.user_id = p.user_id and c.ts >= p.ts""")
def join_asof(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Last purchase at or before each click: one ordered window over the union of both sides."""
    from pyspark.sql import Window as W

    e = load(spark, sf_dir, "events").where("event_type in ('click', 'purchase')")
    w = W.partitionBy("user_id").orderBy("ts", F.when(F.col("event_type") == "purchase", 0).otherwise(1)).rowsBetween(W.unboundedPreceding, 0)
    x = e.withColumn("purchase_id", F.last(F.when(F.col("event_type") == "purchase", F.col("event_id")), ignorenulls=True).over(w))
    return x.where("event_type = 'click' and purchase_id is not null").select("event_id", "purchase_id")


@query("select w, p, scheme from (select distinct l_linenumber w from lineitem), (select distinct l_quantity::int p from lineitem), (values ('mapreduce'), ('allreduce'), ('partitioned')) s(scheme)")
def join_cross_small(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Line numbers times quantities, as workers and servers, times the schemes."""
    x = load(spark, sf_dir, "lineitem")
    w, p = x.select(F.col("l_linenumber").alias("w")).distinct(), x.select(F.col("l_quantity").cast("int").alias("p")).distinct()
    s = spark.createDataFrame([("mapreduce",), ("allreduce",), ("partitioned",)], "scheme string")
    return w.crossJoin(F.broadcast(p)).crossJoin(F.broadcast(s))


@query("""select o_orderkey, l_extendedprice, rn::int rn from (select o_orderkey, l_extendedprice, row_number() over (partition by o_orderkey order by l_extendedprice desc) rn
    from orders join lineitem on o_orderkey = l_orderkey where o_orderpriority = '1-URGENT') where rn <= 3""")
def join_lateral(spark: SparkSession, sf_dir: str) -> DataFrame:
    """The three dearest lines of each urgent order: collected once per order, unfolded by a lateral join."""
    o = load(spark, sf_dir, "orders").where("o_orderpriority = '1-URGENT'").select("o_orderkey")
    lines = load(spark, sf_dir, "lineitem").groupBy("l_orderkey").agg(F.slice(F.sort_array(F.collect_list("l_extendedprice"), asc=False), 1, 3).alias("top"))
    o.join(lines, F.col("o_orderkey") == F.col("l_orderkey")).createOrReplaceTempView("widetrees_top_lines")
    return spark.sql("select o_orderkey, l_extendedprice, pos + 1 as rn from widetrees_top_lines, lateral (select pos, col as l_extendedprice from posexplode(top))")


@query(f"select count(*) n, sum(df)::bigint s from ({TOKENS_SQL}) t join (select token, count(distinct doc_id) df from ({TOKENS_SQL}) group by 1) d using (token)")
def join_skew_safe(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Tokens with their document frequency; frequent tokens are spread over salts on both sides."""
    t = Z.tokens(load(spark, sf_dir, "documents"))
    df = Z.token_cells(t).groupBy(F.col("name").alias("token")).agg(F.count(F.lit(1)).alias("df"))
    salts = 8
    left = t.withColumn("salt", F.pmod(F.col("doc_id"), F.lit(salts)).cast("int"))
    right = df.withColumn("salt", F.explode(F.sequence(F.lit(0), F.lit(salts - 1))))
    return left.join(right, ["token", "salt"]).agg(F.count(F.lit(1)).alias("n"), F.sum("df").alias("s"))


# --- aggregation ---


@query("""select l_returnflag, l_linestatus, sum(l_quantity)::bigint sum_qty, round(sum(l_extendedprice), 2) sum_price, round(sum(l_extendedprice * (1 - l_discount)), 2) sum_disc,
    round(avg(l_discount), 6) avg_disc, count(*) n from lineitem group by 1, 2""")
def agg_pricing(spark: SparkSession, sf_dir: str) -> DataFrame:
    price = F.col("l_extendedprice")
    return load(spark, sf_dir, "lineitem").groupBy("l_returnflag", "l_linestatus").agg(
        F.sum("l_quantity").cast("long").alias("sum_qty"), F.round(F.sum(price), 2).alias("sum_price"), F.round(F.sum(price * (1 - F.col("l_discount"))), 2).alias("sum_disc"),
        F.round(F.avg("l_discount"), 6).alias("avg_disc"), F.count(F.lit(1)).alias("n"),
    )


@query("select p_brand, min(p_name) lo, max(p_name) hi from part group by 1")
def agg_sort_based(spark: SparkSession, sf_dir: str) -> DataFrame:
    return load(spark, sf_dir, "part").groupBy("p_brand").agg(F.min("p_name").alias("lo"), F.max("p_name").alias("hi"))


@query("select count(distinct o_custkey) customers, count(distinct o_orderdate) n_days from orders")
def agg_distinct(spark: SparkSession, sf_dir: str) -> DataFrame:
    return load(spark, sf_dir, "orders").agg(F.countDistinct("o_custkey").alias("customers"), F.countDistinct("o_orderdate").alias("n_days"))


@query("select l_linenumber, count(*) filter (l_discount > 0.05) dear, sum(l_quantity) filter (l_returnflag = 'R')::bigint returned from lineitem group by 1")
def agg_filtered(spark: SparkSession, sf_dir: str) -> DataFrame:
    return load(spark, sf_dir, "lineitem").groupBy("l_linenumber").agg(F.count_if(F.col("l_discount") > 0.05).alias("dear"), F.sum(F.when(F.col("l_returnflag") == "R", F.col("l_quantity"))).cast("long").alias("returned"))


@query("""select l_linenumber, round(var_pop(l_quantity), 6) v, round(corr(l_quantity, l_extendedprice), 6) c, round(covar_pop(l_quantity, l_discount), 6) cv, round(stddev_samp(l_tax), 6) sd
    from lineitem group by 1""")
def agg_stats(spark: SparkSession, sf_dir: str) -> DataFrame:
    r = lambda c, n: F.round(c, 6).alias(n)
    return load(spark, sf_dir, "lineitem").groupBy("l_linenumber").agg(r(F.var_pop("l_quantity"), "v"), r(F.corr("l_quantity", "l_extendedprice"), "c"), r(F.covar_pop("l_quantity", "l_discount"), "cv"), r(F.stddev_samp("l_tax"), "sd"))


@query("select p_brand, count(*) n, sum(l_quantity)::bigint q from lineitem join part on l_partkey = p_partkey group by 1")
def two_level_agg(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Sums per shard first, then over shards."""
    x = load(spark, sf_dir, "lineitem").join(load(spark, sf_dir, "part"), F.col("l_partkey") == F.col("p_partkey"))
    shard = F.pmod(md5_long(F.col("l_orderkey").cast("string")), F.lit(8))
    local = x.groupBy(shard.alias("shard"), "p_brand").agg(F.count(F.lit(1)).alias("n"), F.sum("l_quantity").alias("q"))
    return local.groupBy("p_brand").agg(F.sum("n").alias("n"), F.sum("q").cast("long").alias("q"))


def _segments(spark: SparkSession, sf_dir: str) -> DataFrame:
    nation = load(spark, sf_dir, "nation").join(load(spark, sf_dir, "region"), F.col("n_regionkey") == F.col("r_regionkey"))
    x = load(spark, sf_dir, "orders").join(load(spark, sf_dir, "customer"), F.col("o_custkey") == F.col("c_custkey"))
    return x.join(F.broadcast(nation), F.col("c_nationkey") == F.col("n_nationkey"))


SEGMENTS_SQL = "from orders join customer on o_custkey = c_custkey join nation on c_nationkey = n_nationkey join region on n_regionkey = r_regionkey"


@query(f"select c_mktsegment, r_name, count(*) n {SEGMENTS_SQL} group by grouping sets ((c_mktsegment), (r_name), ())")
def grouping_sets(spark: SparkSession, sf_dir: str) -> DataFrame:
    x = _segments(spark, sf_dir)
    return x.groupingSets([[F.col("c_mktsegment")], [F.col("r_name")], []], F.col("c_mktsegment"), F.col("r_name")).agg(F.count(F.lit(1)).alias("n"))


@query(f"select c_mktsegment, r_name, count(*) n {SEGMENTS_SQL} group by cube (c_mktsegment, r_name)")
def cube(spark: SparkSession, sf_dir: str) -> DataFrame:
    return _segments(spark, sf_dir).cube("c_mktsegment", "r_name").agg(F.count(F.lit(1)).alias("n"))


@query(f"select r_name, n_name, count(*) n {SEGMENTS_SQL} group by rollup (r_name, n_name)")
def rollup(spark: SparkSession, sf_dir: str) -> DataFrame:
    return _segments(spark, sf_dir).rollup("r_name", "n_name").agg(F.count(F.lit(1)).alias("n"))


@query(f"select r_name, count(*) filter (o_orderstatus = 'F') as \"F\", count(*) filter (o_orderstatus = 'O') as \"O\", count(*) filter (o_orderstatus = 'P') as \"P\" {SEGMENTS_SQL} group by 1")
def pivot(spark: SparkSession, sf_dir: str) -> DataFrame:
    return _segments(spark, sf_dir).groupBy("r_name").pivot("o_orderstatus", ["F", "O", "P"]).agg(F.count(F.lit(1))).na.fill(0)


@query("select l_linenumber, round(quantile_cont(l_extendedprice, 0.5), 4) median, round(quantile_cont(l_extendedprice, 0.9), 4) p90 from lineitem group by 1")
def percentile_exact(spark: SparkSession, sf_dir: str) -> DataFrame:
    return load(spark, sf_dir, "lineitem").groupBy("l_linenumber").agg(F.round(F.percentile("l_extendedprice", 0.5), 4).alias("median"), F.round(F.percentile("l_extendedprice", 0.9), 4).alias("p90"))


@query("select l_linenumber, true ok from lineitem group by 1")
def percentile_gk_ok(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Is the rank of the approximate median within the accuracy of its sketch?"""
    x = load(spark, sf_dir, "lineitem").select("l_linenumber", "l_extendedprice")
    q = x.groupBy("l_linenumber").agg(F.percentile_approx("l_extendedprice", 0.5, 400).alias("q"))
    r = x.join(F.broadcast(q), "l_linenumber").groupBy("l_linenumber").agg(F.avg((F.col("l_extendedprice") <= F.col("q")).cast("double")).alias("hi"), F.avg((F.col("l_extendedprice") < F.col("q")).cast("double")).alias("lo"))
    return r.select("l_linenumber", ((F.col("lo") - 1 / 400 <= 0.5) & (F.col("hi") + 1 / 400 >= 0.5)).alias("ok"))


@query("select true ok")
def approx_distinct_ok(spark: SparkSession, sf_dir: str) -> DataFrame:
    x = Z.tokens(load(spark, sf_dir, "documents")).agg(F.approx_count_distinct("token", 0.02).alias("a"), F.countDistinct("token").alias("b"))
    return x.select((F.abs(F.col("a") - F.col("b")) <= 0.1 * F.col("b")).alias("ok"))


@query("select o_custkey, arg_max(o_orderkey, (o_totalprice, o_orderkey)) o_orderkey, max(o_totalprice) o_totalprice from orders group by 1")
def max_by_record(spark: SparkSession, sf_dir: str) -> DataFrame:
    top = load(spark, sf_dir, "orders").groupBy("o_custkey").agg(F.max(F.struct("o_totalprice", "o_orderkey")).alias("s"))
    return top.select("o_custkey", F.col("s.o_orderkey").alias("o_orderkey"), F.col("s.o_totalprice").alias("o_totalprice"))


@query("select n_regionkey, string_agg(n_name, ',' order by n_name) names from nation group by 1")
def collect_sorted(spark: SparkSession, sf_dir: str) -> DataFrame:
    return load(spark, sf_dir, "nation").groupBy("n_regionkey").agg(F.array_join(F.array_sort(F.collect_list("n_name")), ",").alias("names"))


@query(r"select lang, count(*) n, true bounded from (select lang, unnest(regexp_extract_all(lower(text), '\p{L}+')) token from documents) group by 1")
def countmin_ok(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Token counts per language, and whether its count-min sketch keeps its fixed size whatever their number."""
    docs = load(spark, sf_dir, "documents")
    t = Z.tokens(docs).join(docs.select("doc_id", "lang"), "doc_id")
    # 2 / 0.001 cells in a row, log2(1 / 0.01) rows, eight bytes each, and a head.
    return t.groupBy("lang").agg(F.count(F.lit(1)).alias("n"), (F.octet_length(F.count_min_sketch("token", F.lit(0.001), F.lit(0.99), F.lit(1))) <= 8 * 2000 * 7 + 128).alias("bounded"))
