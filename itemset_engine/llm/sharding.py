"""Sharding by byte size: contiguous shards cut from global prefix sums (native).

Documents are ordered by doc_id (nulls last, equal ids by a hash of checksum and size, equal rows anyhow).  Per-bucket totals
give the offset of every bucket, a window inside a bucket gives the rest of the prefix sum, and a
document goes to the shard in which the middle of its bytes falls when the total is cut at equal
targets.  No shard is off its target by more than one document at each end.

Null text counts as no bytes; every document weighs ``overhead`` bytes besides.  Very long texts are one document
like any other.  An id (or null) that many rows have is cut into several buckets.  An empty table gives an empty result.  Rows that repeat are documents of their own.  Extra columns are ignored.
"""

from __future__ import annotations

from pyspark.sql import DataFrame, Window
from pyspark.sql import functions as F

from itemset_engine.plans import ordering, storage


def document_sizes(docs: DataFrame, id_col: str = "doc_id", text_col: str = "text", overhead: int = 16) -> DataFrame:
    text = F.coalesce(F.col(text_col), F.lit(""))
    return docs.select(
        F.col(id_col).alias("doc_id"),
        (F.octet_length(text) + F.lit(overhead)).cast("long").alias("size"),
        F.crc32(text.cast("binary")).cast("long").alias("text_crc32"),
    )


def byte_shards(sizes: DataFrame, shards: int, rows_per_bucket: int = 100_000) -> DataFrame:
    """Add shard and slot (gapless from 0 within a shard) to (doc_id, size, ...)."""
    kept = [c for c in sizes.columns if c not in ("doc_id", "size")]
    narrow = storage.stage(sizes.withColumn("__key", ordering.second_key(*kept, "size")), "shard-sizes")
    cuts = ordering.range_cuts(narrow, "doc_id", F.col("__key"), rows_per_bucket)
    cut = narrow.withColumn("__bucket", ordering.bucket_of(cuts, F.col("doc_id"), F.col("__key")))
    totals = cut.groupBy("__bucket").agg(F.sum("size").alias("__bytes"), F.count("*").alias("__rows"))
    offsets = ordering.bucket_offsets(totals, "__bucket", {"__bytes": "__bytes_before", "__rows": "__rows_before"})
    whole = totals.agg(F.sum("__bytes").alias("__total"))
    inside = Window.partitionBy("__bucket").orderBy(F.col("doc_id").asc_nulls_last(), "__key")
    before = inside.rowsBetween(Window.unboundedPreceding, -1)
    placed = (
        cut.withColumn("__in_bytes", F.coalesce(F.sum("size").over(before), F.lit(0)))
        .withColumn("__in_rows", F.row_number().over(inside).cast("long") - 1)
        .join(F.broadcast(offsets), "__bucket")  # one row per bucket: bounded
        .join(F.broadcast(whole))  # one row
        .withColumn("__middle", 2 * (F.col("__bytes_before") + F.col("__in_bytes")) + F.col("size"))
        .withColumn("shard", F.least(F.expr(f"__middle * {shards} div (2 * __total)"), F.lit(shards - 1)).cast("int"))
        .withColumn("__row", F.col("__rows_before") + F.col("__in_rows"))
    )
    placed = storage.stage(placed.select("doc_id", "size", *kept, "shard", "__row"), "shard-placed")
    first = placed.groupBy("shard").agg(F.min("__row").alias("__first"))
    return placed.join(F.broadcast(first), "shard").select(  # one row per shard
        "doc_id", "size", *kept, "shard", (F.col("__row") - F.col("__first")).alias("slot")
    )


def shard_documents(docs: DataFrame, shards: int = 40, id_col: str = "doc_id", text_col: str = "text", overhead: int = 16) -> DataFrame:
    return byte_shards(document_sizes(docs, id_col, text_col, overhead), shards).select(
        "doc_id", "size", "text_crc32", F.lit("bytes").alias("law"), "shard", "slot", F.lit(None).cast("int").alias("grown_shard")
    )
