"""The experiment workloads on the given tables: each builder gives a database (tid, items[, weight])."""

from __future__ import annotations

from collections.abc import Callable

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from itemset_engine.operators import model
from itemset_engine.sources import readers as r


def _lines_with_brand(spark: SparkSession, d: str) -> DataFrame:
    lines = r.table(spark, d, "lineitem").select("l_orderkey", "l_partkey")
    parts = r.table(spark, d, "part").select("p_partkey", "p_brand")
    return lines.join(parts, F.col("l_partkey") == F.col("p_partkey"))


def order_brand(spark: SparkSession, d: str) -> DataFrame:
    return model.baskets(_lines_with_brand(spark, d), "l_orderkey", "p_brand")


def order_part(spark: SparkSession, d: str) -> DataFrame:
    return model.baskets(r.table(spark, d, "lineitem").select("l_orderkey", "l_partkey"), "l_orderkey", "l_partkey")


def customer_brand(spark: SparkSession, d: str) -> DataFrame:
    orders = r.table(spark, d, "orders").select("o_orderkey", "o_custkey")
    return model.baskets(_lines_with_brand(spark, d).join(orders, F.col("l_orderkey") == F.col("o_orderkey")), "o_custkey", "p_brand")


def user_event(spark: SparkSession, d: str) -> DataFrame:
    events = r.table(spark, d, "events").select("user_id", r.json_item("event_type", "props", "k").alias("item"))
    return model.baskets(events, "user_id", "item")


def doc_words(spark: SparkSession, d: str) -> DataFrame:
    return model.from_arrays(r.table(spark, d, "documents").select(F.col("doc_id").alias("tid"), r.token_items(F.col("text")).alias("items")))


def page_words(spark: SparkSession, d: str) -> DataFrame:
    return model.from_arrays(r.table(spark, d, "pages").select(F.col("page_id").alias("tid"), r.token_items(r.strip_tags("html")).alias("items")))


def conv_words(spark: SparkSession, d: str) -> DataFrame:
    turns = r.table(spark, d, "conversations").select("conv_id", F.explode(r.token_items(F.col("text"))).alias("item"))
    return model.baskets(turns, "conv_id", "item")


def benchmark_words(spark: SparkSession, d: str) -> DataFrame:
    return model.from_arrays(r.table(spark, d, "benchmark").select(F.col("item_id").alias("tid"), r.token_items(F.col("text")).alias("items")))


def line_attr(spark: SparkSession, d: str) -> DataFrame:
    """Rows by their attributes; equal rows are one transaction with a weight."""
    rows = r.table(spark, d, "lineitem")
    items = F.array(
        F.concat(F.lit("rf="), "l_returnflag"), F.concat(F.lit("ls="), "l_linestatus"), r.bucket_item("q", "l_quantity", 10),
        r.percent_item("d", "l_discount"), r.percent_item("t", "l_tax"), r.date_item("y", "l_shipdate"),
    )
    grouped = rows.select(F.array_sort(items).alias("items")).groupBy("items").agg(F.count("*").alias("weight"))
    return grouped.select(F.array_join("items", "|").alias("tid"), "items", "weight")


def embed_bits(spark: SparkSession, d: str) -> DataFrame:
    return model.from_arrays(r.table(spark, d, "embeddings").select(F.col("vec_id").alias("tid"), r.vector_items("embedding", 0.1).alias("items")))


def session_event(spark: SparkSession, d: str) -> DataFrame:
    day = F.date_format("ts", "yyyy-MM-dd")
    events = r.table(spark, d, "events").select(F.concat_ws("@", F.col("user_id").cast("string"), day).alias("tid"), F.col("event_type").alias("item"))
    return model.baskets(events)


def doc_labels(spark: SparkSession, d: str) -> DataFrame:
    docs = r.table(spark, d, "documents").select("doc_id", "lang", "source", "n_chars")
    labels = r.table(spark, d, "labels")
    rows = docs.join(labels, "doc_id").withColumn("decade", F.length(F.col("n_chars").cast("string")))
    return model.from_arrays(rows.select(F.col("doc_id").alias("tid"), r.attr_items("lang", "source", "quality", "toxic", "decade").alias("items")))


def geo_profile(spark: SparkSession, d: str) -> DataFrame:
    """Customers by nation, region, segment, balance bucket and the order priorities they used."""
    nation, region = r.table(spark, d, "nation"), r.table(spark, d, "region")
    people = (
        r.table(spark, d, "customer").join(F.broadcast(nation), F.col("c_nationkey") == F.col("n_nationkey")).join(F.broadcast(region), F.col("n_regionkey") == F.col("r_regionkey"))
    )  # 25 and 5 rows
    own = people.select(
        F.col("c_custkey").alias("tid"),
        F.explode(F.array(F.concat(F.lit("nation="), "n_name"), F.concat(F.lit("region="), "r_name"), F.concat(F.lit("segment="), "c_mktsegment"), r.bucket_item("balance", "c_acctbal", 2000))).alias("item"),
    )
    used = r.table(spark, d, "orders").select(F.col("o_custkey").alias("tid"), F.concat(F.lit("priority="), "o_orderpriority").alias("item"))
    used = used.join(people.select(F.col("c_custkey").alias("tid")), "tid", "left_semi")
    return model.baskets(own.unionByName(used))


def supplier_profile(spark: SparkSession, d: str) -> DataFrame:
    nation, region = r.table(spark, d, "nation"), r.table(spark, d, "region")
    rows = r.table(spark, d, "supplier").join(F.broadcast(nation), F.col("s_nationkey") == F.col("n_nationkey")).join(F.broadcast(region), F.col("n_regionkey") == F.col("r_regionkey"))
    return model.from_arrays(rows.select(F.col("s_suppkey").alias("tid"), F.array(F.concat(F.lit("nation="), "n_name"), F.concat(F.lit("region="), "r_name"), r.bucket_item("balance", "s_acctbal", 2000)).alias("items")))


#: The worked example: five transactions.
TABLE1 = [(0, "acf"), (1, "bcf"), (2, "acf"), (3, "de"), (4, "abcdef")]


def table1(spark: SparkSession, d: str = "") -> DataFrame:
    return r.literal(spark, TABLE1)


WORKLOADS: dict[str, Callable[[SparkSession, str], DataFrame]] = {
    f.__name__: f
    for f in (customer_brand, user_event, doc_words, page_words, order_part, order_brand, line_attr, embed_bits, conv_words, session_event, table1, doc_labels, benchmark_words, geo_profile, supplier_profile)
}
#: Relative threshold and length bound each workload is run with.
THRESHOLDS: dict[str, tuple[float, int | None]] = {
    "customer_brand": (0.40, 3), "user_event": (0.05, 2), "doc_words": (0.40, 3), "page_words": (0.30, 2), "order_brand": (0.005, None), "line_attr": (0.005, None),
    "embed_bits": (0.02, None), "conv_words": (0.60, 2), "session_event": (0.02, None), "doc_labels": (0.05, None), "benchmark_words": (0.20, None), "geo_profile": (0.05, None), "supplier_profile": (0.05, None),
}
