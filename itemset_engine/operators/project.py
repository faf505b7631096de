"""Projected (conditional) databases."""

from __future__ import annotations

from pyspark.sql import DataFrame
from pyspark.sql import functions as F


def project(encoded: DataFrame, ranks: list[int]) -> DataFrame:
    """(ranks, weight): of each transaction that holds all of ``ranks``, the items before the smallest of them."""
    low = min(ranks)
    holds = [F.array_contains("ranks", r) for r in ranks]
    cond = holds[0]
    for h in holds[1:]:
        cond = cond & h
    return encoded.where(cond).select(F.filter("ranks", lambda x: x < low).alias("ranks"), "weight")


def project_all(rows: DataFrame) -> DataFrame:
    """(suffix ARRAY<INT>, ranks, weight) for every item of every transaction with items before it."""
    at = rows.select("ranks", "weight", F.posexplode("ranks").alias("at", "r")).where("at > 0")
    return at.select(F.array("r").alias("suffix"), F.slice("ranks", F.lit(1), F.col("at")).alias("ranks"), "weight")


def deepen(level: DataFrame) -> DataFrame:
    """One item more in every suffix: the next level of projections of the rows given."""
    at = level.select("suffix", "ranks", "weight", F.posexplode("ranks").alias("at", "r"))
    return at.select(F.concat("suffix", F.array("r")).alias("suffix"), F.slice("ranks", F.lit(1), F.col("at")).alias("ranks"), "weight")


def compacted(level: DataFrame) -> DataFrame:
    """Equal conditional rows of a suffix merged."""
    return level.groupBy("suffix", "ranks").agg(F.sum("weight").alias("weight"))
