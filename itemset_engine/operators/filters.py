"""What to keep of the frequent itemsets: closed, maximal, top-k, constrained; and rules."""

from __future__ import annotations

from pyspark.sql import DataFrame, Window
from pyspark.sql import functions as F


def drop_one(itemsets: DataFrame) -> DataFrame:
    """(child, dropped, items, len, support): each itemset of two items or more with one item taken out."""
    each = itemsets.where("len > 1").select("items", "len", "support", F.explode("items").alias("dropped"))
    return each.select(F.filter("items", lambda x: x != F.col("dropped")).alias("child"), "dropped", "items", "len", "support")


def closed(itemsets: DataFrame) -> DataFrame:
    """Itemsets no superset of which has the same support: an anti-join with the supersets' children."""
    parts = drop_one(itemsets).select(F.col("child").alias("items"), "support").distinct()
    return itemsets.join(parts, ["items", "support"], "left_anti").select("items", "len", "support")


def maximal(itemsets: DataFrame) -> DataFrame:
    """Itemsets without a frequent superset."""
    parts = drop_one(itemsets).select(F.col("child").alias("items")).distinct()
    return itemsets.join(parts, "items", "left_anti").select("items", "len", "support")


def top_k(itemsets: DataFrame, k: int, min_len: int = 1) -> DataFrame:
    """The k of highest support, ties by length and then items."""
    return itemsets.where(F.col("len") >= min_len).orderBy(F.desc("support"), "len", "items").limit(k)


def top_k_by_length(itemsets: DataFrame, k: int) -> DataFrame:
    w = Window.partitionBy("len").orderBy(F.desc("support"), "items")
    return itemsets.withColumn("n", F.row_number().over(w)).where(F.col("n") <= k).drop("n")


def containing(itemsets: DataFrame, include: list[str]) -> DataFrame:
    out = itemsets
    for item in include:
        out = out.where(F.array_contains("items", item))
    return out


def rules(itemsets: DataFrame, n: int, min_confidence: float = 0.5) -> DataFrame:
    """Rules with one item on the right: antecedent, consequent, support, confidence, lift, leverage, conviction.

    Conviction is null for confidence 1.
    """
    parts = drop_one(itemsets).select(F.col("child").alias("left_items"), F.col("dropped").alias("consequent"), "support")
    left = itemsets.select(F.col("items").alias("left_items"), F.col("support").alias("left_support"))
    right = itemsets.where("len = 1").select(F.get("items", F.lit(0)).alias("consequent"), F.col("support").alias("right_support"))
    conf = F.col("support") / F.col("left_support")
    share = F.col("right_support") / F.lit(n)
    joined = parts.join(left, "left_items").join(right, "consequent").withColumn("confidence", conf)
    return joined.where(F.col("confidence") >= min_confidence).select(
        F.array_join("left_items", "|").alias("antecedent"), "consequent", "support", "confidence",
        (F.col("confidence") / share).alias("lift"),
        (F.col("support") / n - F.col("left_support") / n * share).alias("leverage"),
        F.when(F.col("confidence") < 1, (1 - share) / (1 - F.col("confidence"))).alias("conviction"),
    )


def lattice_edges(itemsets: DataFrame) -> DataFrame:
    """(child, parent): edges of the lattice among the itemsets, from each to those one item longer."""
    return drop_one(itemsets).select(F.array_join("child", "|").alias("child"), F.array_join("items", "|").alias("parent"))


def dfs_order(coded: DataFrame) -> DataFrame:
    """Visiting rank of (ranks, support) in a depth-first walk over prefix classes."""
    from itemset_engine.operators import layout

    n = int(coded.sparkSession.conf.get("spark.sql.shuffle.partitions"))
    ranged = coded.repartitionByRange(n, "ranks")
    return layout.assign_positions(ranged, ["ranks"]).withColumnRenamed("pos", "visit")
