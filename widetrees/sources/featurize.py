"""Given tables as training rows: (row_id, label, feats array<struct<f,v>>).

Cells are sorted by feature inside a row; absent features are zero.  Token
features get ids by a portable hash (any scale) or by a dictionary ordered by
document frequency (experiments over feature prefixes).
"""

from __future__ import annotations

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import Window as W
from pyspark.sql import functions as F

from widetrees.functions.columns import feature_hash, md5_long
from widetrees.sources.scratch import written
from widetrees.sources.tables import load, spread

TOKEN = r"\p{L}+"
LINE_FEATURES = ("l_quantity", "l_extendedprice", "l_discount", "l_tax", "l_linenumber", "l_partkey", "l_suppkey")


def tokens(docs: DataFrame) -> DataFrame:
    """(doc_id, token), repeats included."""
    return spread(docs.select("doc_id", "text")).select("doc_id", F.explode(F.regexp_extract_all(F.lower("text"), F.lit(TOKEN), F.lit(0))).alias("token"))


def bigrams(docs: DataFrame, alone: bool = False) -> DataFrame:
    """(doc_id, token) of adjacent token pairs; with ``alone`` of the tokens too, from one reading of the text."""
    w = spread(docs.select("doc_id", "text")).select("doc_id", F.regexp_extract_all(F.lower("text"), F.lit(TOKEN), F.lit(0)).alias("w"))
    m = F.greatest(F.size("w") - 1, F.lit(0))
    pairs = F.zip_with(F.slice("w", F.lit(1), m), F.slice("w", F.lit(2), m), lambda a, b: F.concat_ws(" ", a, b))
    return w.select("doc_id", F.explode(F.concat("w", pairs) if alone else pairs).alias("token"))


def token_cells(token_rows: DataFrame, bits: int | None = None) -> DataFrame:
    """(row_id, f or name, v): counts of tokens; ids by hash when ``bits`` is given."""
    if bits is None:
        return token_rows.groupBy(F.col("doc_id").alias("row_id"), F.col("token").alias("name")).agg(F.count(F.lit(1)).cast("double").alias("v"))
    return token_rows.groupBy(F.col("doc_id").alias("row_id"), feature_hash(F.col("token"), bits).alias("f")).agg(F.count(F.lit(1)).cast("double").alias("v"))


def dictionary(cells: DataFrame, min_df: int = 1) -> DataFrame:
    """(f, name, df): ids by falling document frequency, ties by name.

    The sorted partitions are numbered from the number of names before them, so
    ranks need one sort and no task that sees them all.  Meant for experiments
    over feature prefixes; hashed ids need no sort.
    """
    df = cells.groupBy("name").agg(F.count(F.lit(1)).alias("df")).where(F.col("df") >= min_df)
    place = F.monotonically_increasing_id()
    ranked = written(df.orderBy(F.col("df").desc(), "name").select("name", "df", F.shiftright(place, 33).alias("part"), place.bitwiseAND(F.lit((1 << 33) - 1)).alias("at")), "dictionary")[0]
    sizes = ranked.groupBy("part").agg(F.count(F.lit(1)).alias("size"))  # a row per partition of the sort
    before = sizes.select("part", (F.sum("size").over(W.orderBy("part").rowsBetween(W.unboundedPreceding, 0)) - F.col("size")).alias("before"))
    return ranked.join(F.broadcast(before), "part").select((F.col("before") + F.col("at")).cast("int").alias("f"), "name", "df")


def named_to_ids(cells: DataFrame, features: DataFrame) -> DataFrame:
    return cells.join(features.select("f", "name"), "name").select("row_id", "f", "v")


def prefix(cells: DataFrame, n: int) -> DataFrame:
    """Only the first ``n`` features."""
    return cells.where(F.col("f") < n)


def pack_rows(cells: DataFrame, labels: DataFrame) -> DataFrame:
    """Cells and (row_id, label) as rows; a labelled row without cells keeps an empty array."""
    packed = cells.groupBy("row_id").agg(F.array_sort(F.collect_list(F.struct("f", "v"))).alias("feats"))
    empty = F.expr("cast(array() as array<struct<f:int,v:double>>)")
    return labels.join(packed, "row_id", "left").select("row_id", F.col("label").cast("double").alias("label"), F.coalesce("feats", empty).alias("feats"))


def doc_labels(spark: SparkSession, sf_dir: str, target: str) -> DataFrame:
    """(row_id, label, key): the key splits train and test, and is the text, as copies exist."""
    docs = load(spark, sf_dir, "documents")
    if target == "lang":
        return docs.select(F.col("doc_id").alias("row_id"), (F.col("lang") == "en").cast("double").alias("label"), F.col("text").alias("key"))
    labels = load(spark, sf_dir, "labels").select("doc_id", F.col(target).cast("double").alias("label"))
    return docs.join(labels, "doc_id").select(F.col("doc_id").alias("row_id"), "label", F.col("text").alias("key"))


def basket_cells(spark: SparkSession, sf_dir: str, brands: bool = False) -> DataFrame:
    """(row_id, name, v): how often a customer bought each part and from each supplier."""
    lines = load(spark, sf_dir, "orders").select("o_orderkey", "o_custkey").join(load(spark, sf_dir, "lineitem").select("l_orderkey", "l_partkey", "l_suppkey"), F.col("o_orderkey") == F.col("l_orderkey"))
    names = [F.concat(F.lit("part="), F.col("l_partkey").cast("string")), F.concat(F.lit("supp="), F.col("l_suppkey").cast("string"))]
    if brands:
        lines = lines.join(load(spark, sf_dir, "part").select("p_partkey", "p_brand"), F.col("l_partkey") == F.col("p_partkey"))
        names.append(F.concat(F.lit("brand="), F.col("p_brand")))
    return lines.select(F.col("o_custkey").alias("row_id"), F.explode(F.array(*names)).alias("name")).groupBy("row_id", "name").agg(F.count(F.lit(1)).cast("double").alias("v"))


def basket_labels(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Planted target: at least four line items of the first three brands."""
    lines = load(spark, sf_dir, "orders").select("o_orderkey", "o_custkey").join(load(spark, sf_dir, "lineitem").select("l_orderkey", "l_partkey"), F.col("o_orderkey") == F.col("l_orderkey"))
    hit = load(spark, sf_dir, "part").select("p_partkey", F.col("p_brand").isin("Brand#1", "Brand#2", "Brand#3").cast("int").alias("hit"))
    bought = lines.join(hit, F.col("l_partkey") == F.col("p_partkey")).groupBy(F.col("o_custkey").alias("row_id")).agg(F.sum("hit").alias("hits"))
    return bought.select("row_id", (F.col("hits") >= 4).cast("double").alias("label"), F.col("row_id").cast("string").alias("key"))


def wide_orders(spark: SparkSession, sf_dir: str, features: int) -> DataFrame:
    """Orders as very sparse rows over ``features`` hashed names of their lines, labelled by whether a line was returned."""
    lines = load(spark, sf_dir, "lineitem").select(F.col("l_orderkey").alias("row_id"), "l_partkey", "l_suppkey", "l_linenumber", (F.col("l_returnflag") == "R").cast("double").alias("hit"))
    part, supp, line = (F.concat(F.lit(k), F.col(c).cast("string")) for k, c in (("part=", "l_partkey"), ("supp=", "l_suppkey"), ("line=", "l_linenumber")))
    named = lines.select("row_id", F.explode(F.array(part, supp, F.concat(part, F.lit("|"), supp), F.concat(part, F.lit("|"), line))).alias("name")).where("name is not null")
    cells = named.groupBy("row_id", F.pmod(md5_long(F.col("name")), F.lit(features)).cast("int").alias("f")).agg(F.count(F.lit(1)).cast("double").alias("v"))
    return pack_rows(cells, lines.groupBy("row_id").agg(F.max("hit").alias("label")))


def dense_rows(df: DataFrame, columns: tuple[str, ...], label) -> DataFrame:
    """Numeric columns as rows without an id: every feature is present."""
    cells = F.array(*[F.struct(F.lit(i).alias("f"), F.col(c).cast("double").alias("v")) for i, c in enumerate(columns)])
    return df.select(label.cast("double").alias("label"), cells.alias("feats"))


def line_rows(spark: SparkSession, sf_dir: str) -> DataFrame:
    """line items, seven numeric features, planted target on the discounted price."""
    return dense_rows(spread(load(spark, sf_dir, "lineitem").select(*LINE_FEATURES)), LINE_FEATURES, F.col("l_extendedprice") * (1 - F.col("l_discount")) > 50000)


def line_regression(spark: SparkSession, sf_dir: str) -> DataFrame:
    return dense_rows(spread(load(spark, sf_dir, "lineitem").select(*LINE_FEATURES)), LINE_FEATURES, F.col("l_extendedprice") * (1 - F.col("l_discount")) * (1 + F.col("l_tax")))


def embedding_rows(spark: SparkSession, sf_dir: str) -> DataFrame:
    cells = F.transform("embedding", lambda v, i: F.struct(i.cast("int").alias("f"), v.cast("double").alias("v")))
    return load(spark, sf_dir, "embeddings").select(F.col("vec_id").alias("row_id"), (F.col("label") < 5).cast("double").alias("label"), cells.alias("feats"))


def cells_of(rows: DataFrame, *keep: str) -> DataFrame:
    """Explode packed rows to (keep..., f, v)."""
    return rows.select(*keep, F.inline("feats"))


def numbered(df: DataFrame, *order: str) -> DataFrame:
    """Row numbers over a total order; one sort in one task, for oracle runs only."""
    return df.withColumn("row_id", F.row_number().over(W.orderBy(*order)).cast("long"))
