"""Basket fixtures on the given tables: (tid, key, items) with sorted, distinct, non-null items; key places the basket at a site."""

from __future__ import annotations

from pyspark.sql import Column, DataFrame, SparkSession
from pyspark.sql import functions as F

from ruleparley.sources.generator import basket_db
from ruleparley.sources.tables import load

WORD = r"[^\s\p{Punct}]+"
#: Baskets of the generated database that experiments sample.
GENERATED = 30_000


def _grouped(rows: DataFrame, *keys: str) -> DataFrame:
    """Baskets of (tid, *keys, item) rows, with map-side partial sets."""
    return rows.groupBy("tid", *keys).agg(F.array_sort(F.collect_set("item")).alias("items"))


def _own(*items: Column) -> Column:
    return F.array_sort(F.array_distinct(F.array_compact(F.array(*items))))


def _orders(spark: SparkSession, sf_dir: str, item: str) -> DataFrame:
    lines = load(spark, sf_dir, "lineitem").select("l_orderkey", "l_partkey")
    parts = load(spark, sf_dir, "part").select("p_partkey", F.col(item).alias("item"))
    rows = lines.join(parts, F.col("l_partkey") == F.col("p_partkey")).select(F.col("l_orderkey").alias("tid"), "item")
    return _grouped(rows).withColumn("key", F.col("tid"))


def order_ptype(spark: SparkSession, sf_dir: str) -> DataFrame:
    return _orders(spark, sf_dir, "p_type")


def order_brand(spark: SparkSession, sf_dir: str) -> DataFrame:
    return _orders(spark, sf_dir, "p_brand")


def order_ptype_nation(spark: SparkSession, sf_dir: str) -> DataFrame:
    """order_ptype placed by the customer's nation."""
    return _by_customer(spark, sf_dir, order_ptype(spark, sf_dir), "c_nationkey")


def order_ptype_customer(spark: SparkSession, sf_dir: str) -> DataFrame:
    """order_ptype with one site per customer."""
    return _by_customer(spark, sf_dir, order_ptype(spark, sf_dir), "c_custkey")


def order_ptype_region(spark: SparkSession, sf_dir: str) -> DataFrame:
    """order_ptype placed by the customer's region."""
    tx = _by_customer(spark, sf_dir, order_ptype(spark, sf_dir), "c_nationkey")
    nations = load(spark, sf_dir, "nation").select(F.col("n_nationkey").cast("long").alias("key"), F.col("n_regionkey").cast("long").alias("_region"))
    return tx.join(nations, "key").select("tid", F.col("_region").alias("key"), "items")


def _by_customer(spark: SparkSession, sf_dir: str, tx: DataFrame, column: str) -> DataFrame:
    orders = load(spark, sf_dir, "orders").select("o_orderkey", "o_custkey")
    customers = load(spark, sf_dir, "customer").select("c_custkey", F.col(column).cast("long").alias("_site"))
    placed = orders.join(customers, F.col("o_custkey") == F.col("c_custkey")).select("o_orderkey", "_site")
    return tx.join(placed, tx["tid"] == placed["o_orderkey"]).select("tid", F.col("_site").alias("key"), "items")


def generated(spark: SparkSession, n_tx: int = GENERATED) -> DataFrame:
    """A generated market-basket database."""
    return basket_db(spark, n_tx, n_items=160, n_patterns=60, avg_len=9.0, avg_pattern=3.0, seed=3)


def customer_brand(spark: SparkSession, sf_dir: str) -> DataFrame:
    lines = load(spark, sf_dir, "lineitem").select("l_orderkey", "l_partkey")
    parts = load(spark, sf_dir, "part").select("p_partkey", F.col("p_brand").alias("item"))
    orders = load(spark, sf_dir, "orders").select("o_orderkey", F.col("o_custkey").alias("tid"))
    rows = lines.join(parts, F.col("l_partkey") == F.col("p_partkey")).join(orders, F.col("l_orderkey") == F.col("o_orderkey"))
    return _grouped(rows.select("tid", "item")).withColumn("key", F.col("tid"))


def order_attr(spark: SparkSession, sf_dir: str) -> DataFrame:
    orders = load(spark, sf_dir, "orders").select("o_orderkey", "o_custkey", "o_orderstatus", "o_orderpriority", "o_orderdate")
    customers = load(spark, sf_dir, "customer").select("c_custkey", "c_mktsegment", "c_nationkey")
    nations = load(spark, sf_dir, "nation").select("n_nationkey", "n_regionkey")
    rows = orders.join(customers, F.col("o_custkey") == F.col("c_custkey")).join(nations, F.col("c_nationkey") == F.col("n_nationkey"))
    tag = lambda k, c: F.concat(F.lit(k), c.cast("string"))
    items = _own(
        tag("st=", F.col("o_orderstatus")), tag("pr=", F.col("o_orderpriority")), tag("sg=", F.col("c_mktsegment")),
        tag("rg=", F.col("n_regionkey")), tag("yr=", F.year("o_orderdate")),
    )
    return rows.select(F.col("o_orderkey").alias("tid"), F.col("o_orderkey").alias("key"), items.alias("items"))


def line_attr(spark: SparkSession, sf_dir: str) -> DataFrame:
    """One basket a lineitem row; (order, line) is no key, so tid only tells rows apart."""
    tag = lambda k, c: F.concat(F.lit(k), c.cast("string"))
    items = _own(
        tag("rf=", F.col("l_returnflag")), tag("ls=", F.col("l_linestatus")),
        tag("q=", F.ceil(F.col("l_quantity") / 10).cast("int")), tag("d=", F.round(F.col("l_discount") * 100).cast("int")),
    )
    return load(spark, sf_dir, "lineitem").select(F.monotonically_increasing_id().alias("tid"), F.col("l_orderkey").alias("key"), items.alias("items"))


def user_day(spark: SparkSession, sf_dir: str) -> DataFrame:
    rows = load(spark, sf_dir, "events").select("user_id", F.to_date("ts").alias("_day"), F.col("event_type").alias("item"))
    tid = F.concat_ws("/", F.col("user_id").cast("string"), F.col("_day").cast("string"))
    return _grouped(rows.select(tid.alias("tid"), F.col("user_id").alias("key"), "item"), "key")


def kv_events(spark: SparkSession, sf_dir: str) -> DataFrame:
    rows = load(spark, sf_dir, "events").select("user_id", F.to_date("ts").alias("_day"), F.get_json_object("props", "$.k").alias("_k"))
    tid = F.concat_ws("/", F.col("user_id").cast("string"), F.col("_day").cast("string"))
    return _grouped(rows.select(tid.alias("tid"), F.col("user_id").alias("key"), F.concat(F.lit("k="), "_k").alias("item")), "key")


def _words(text: Column) -> Column:
    return F.array_sort(F.array_distinct(F.regexp_extract_all(F.lower(text), F.lit(WORD), F.lit(0))))


def doc_words(spark: SparkSession, sf_dir: str, site: str = "doc_id") -> DataFrame:
    """site: the document column that places a basket (doc_id, lang or source)."""
    docs = load(spark, sf_dir, "documents").select("doc_id", "text", *{site} - {"doc_id"})
    return docs.select(F.col("doc_id").alias("tid"), F.col(site).alias("key"), _words(F.coalesce("text", F.lit(""))).alias("items"))


def conv_words(spark: SparkSession, sf_dir: str) -> DataFrame:
    turns = load(spark, sf_dir, "conversations").select("conv_id", F.explode(_words(F.coalesce("text", F.lit("")))).alias("item"))
    return _grouped(turns.withColumnRenamed("conv_id", "tid")).withColumn("key", F.col("tid"))


def embed_sign(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Dimensions of an embedding above 0.1, placed by label."""
    rows = load(spark, sf_dir, "embeddings").select("vec_id", "label", "embedding")
    items = F.filter(F.transform("embedding", lambda v, i: F.when(v.cast("double") > 0.1, F.concat(F.lit("e"), F.lpad(i.cast("string"), 2, "0")))), lambda s: s.isNotNull())
    return rows.select(F.col("vec_id").alias("tid"), F.col("label").cast("long").alias("key"), F.array_sort(items).alias("items"))


def page_tags(spark: SparkSession, sf_dir: str) -> DataFrame:
    tags = F.regexp_extract_all(F.lower("html"), F.lit(r"<([a-z][a-z0-9]*)"), F.lit(1))
    return load(spark, sf_dir, "pages").select(F.col("page_id").alias("tid"), F.col("page_id").alias("key"), F.array_sort(F.array_distinct(tags)).alias("items"))
