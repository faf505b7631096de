"""Seeded basket generator in the shape of the classic market-basket benchmarks (mean length T, patterns of mean length I)."""

from __future__ import annotations

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F


def synthetic(spark: SparkSession, transactions: int, mean_length: int = 10, mean_pattern: int = 4, items: int = 1000, patterns: int = 200, seed: int = 7, partitions: int | None = None) -> DataFrame:
    """(tid, items): each transaction joins some of ``patterns`` fixed item groups, popular ones more often, and drops a few of their items.

    Everything is a hash of (seed, position), so a rerun gives the same rows at any parallelism.
    """
    unit = lambda *c: F.xxhash64(F.lit(seed), *c).bitwiseAND(F.lit(2**53 - 1)) / F.lit(float(2**53))
    picks = max(1, round(mean_length / mean_pattern))
    rows = spark.range(0, transactions, 1, partitions) if partitions else spark.range(transactions)
    chosen = F.transform(F.sequence(F.lit(1), F.lit(picks)), lambda k: F.floor(F.pow(unit("id", k), F.lit(2.0)) * patterns).cast("int"))
    size = 2 * mean_pattern - 1

    def members(p):
        keep = F.filter(F.sequence(F.lit(1), 1 + F.floor(unit(p, F.lit(-1)) * size).cast("int")), lambda j: unit("id", p, j) < 0.9)
        return F.transform(keep, lambda j: F.floor(F.pow(unit(p, j), F.lit(1.5)) * items).cast("int").cast("string"))

    return rows.select(F.col("id").alias("tid"), F.array_sort(F.array_distinct(F.flatten(F.transform(chosen, members)))).alias("items"))


#: Shapes after the published data sets: transactions, mean length, mean pattern, items, patterns and relative support.  The last two
#: stand in for web documents (long, dense, high support) and news text (many, short, sparse, low support), whose texts aren't given.
SHAPES = {
    "long_60": (300_000, 60, 10, 1000, 2000, 0.01),
    "long_70": (300_000, 70, 10, 1000, 2000, 0.01),
    "web": (500_000, 120, 20, 2000, 60, 0.1),
    "news": (1_800_000, 20, 3, 20_000, 8000, 0.0011),
}


def shape(spark: SparkSession, name: str, scale: float = 1.0) -> tuple[DataFrame, int]:
    """A database in one of ``SHAPES`` with ``scale`` of its transactions, and its absolute support."""
    n, length, pattern, items, patterns, support = SHAPES[name]
    n = max(1, round(n * scale))
    return synthetic(spark, n, length, pattern, items, patterns), max(1, round(support * n))
