"""Order of transactions: natural (by id) and lexicographic over ranks, with positions and without global windows."""

from __future__ import annotations

from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from itemset_engine.plans import ordering


def natural(encoded: DataFrame) -> DataFrame:
    """(pos, tid, ranks, weight) in order of tid."""
    n = int(encoded.sparkSession.conf.get("spark.sql.shuffle.partitions"))
    return ordering.number_ranged(encoded.repartitionByRange(n, "tid"), ["tid"], "pos", "natural").select("pos", "tid", "ranks", "weight")


def lexicographic(encoded: DataFrame, scope: str = "global", prefix_ranks: int | None = None, partitions: int | None = None) -> DataFrame:
    """(pos, tid, ranks, weight), transactions sorted as words over ranks, shorter words first, ties by tid.

    ``prefix_ranks`` ranges only over a word's start, which cuts the cost of sampling and
    comparing; the rest is sorted inside partitions.  With scope 'partition' rows stay where they are
    and only each partition is sorted.
    """
    n = partitions or int(encoded.sparkSession.conf.get("spark.sql.shuffle.partitions"))
    if scope == "partition":
        return ordering.number_ranged(encoded, ["ranks", "tid"], "pos", "lexicographic").select("pos", "tid", "ranks", "weight")
    head = F.col("ranks") if prefix_ranks is None else F.slice("ranks", 1, prefix_ranks)
    return ordering.number_ranged(encoded.withColumn("__head", head).repartitionByRange(n, "__head"), ["ranks", "tid"], "pos", "lexicographic").select("pos", "tid", "ranks", "weight")


def assign_positions(rows: DataFrame, order: list) -> DataFrame:
    """Positions for rows already range-partitioned by ``order``."""
    return ordering.number_ranged(rows, order, "pos", "positions")
