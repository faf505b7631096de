"""Counting pairs of items: in one pass by tiles, item by item, from dense blocks, and by self-join."""

from __future__ import annotations

from collections.abc import Iterator

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from itemset_engine.functions import wordops
from itemset_engine.operators import kernels
from itemset_engine.plans import storage


def pair_counts(rows: DataFrame) -> DataFrame:
    """(rank_a, rank_b, support), a < b, of (ranks, weight): pairs made inside each transaction, partial sums, one shuffle."""
    pairs = F.flatten(F.transform("ranks", lambda x: F.transform(F.filter("ranks", lambda y: y > x), lambda y: F.struct(x.alias("a"), y.alias("b")))))
    each = rows.where(F.size("ranks") > 1).select("weight", F.explode(pairs).alias("p"))
    return each.groupBy(F.col("p.a").alias("rank_a"), F.col("p.b").alias("rank_b")).agg(F.sum("weight").alias("support"))


def tiled_counts(rows: DataFrame, width: int, tile_rows: int = 4096) -> DataFrame:
    """The same with the loop order of tiling: a tile of rows is counted for all items before the next is read.

    The counter is width x width for the whole task and leaves it once; beyond
    ``MAX_WIDTH`` items, pairs are made transaction by transaction instead.
    """
    if width > MAX_WIDTH:
        return pair_counts(rows)
    storage.ship_package(rows.sparkSession)

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        total = np.zeros((width, width), np.int64)
        for batch in batches:
            lists = batch.column(0)
            off = lists.offsets.to_numpy().astype(np.int64)
            flat = lists.values.to_numpy(zero_copy_only=False)[off[0] : off[-1]].astype(np.int64)
            db = kernels.Rows(flat, off - off[0], batch.column(1).to_numpy(zero_copy_only=False).astype(np.int64))
            total += kernels._pair_counts(db, width, tile_rows)
        a, b = np.nonzero(np.triu(total, 1))
        yield pa.RecordBatch.from_arrays([pa.array(a.astype(np.int32)), pa.array(b.astype(np.int32)), pa.array(total[a, b])], names=["rank_a", "rank_b", "support"])

    partial = rows.select("ranks", "weight").mapInArrow(run, "rank_a int, rank_b int, support long")
    return partial.groupBy("rank_a", "rank_b").agg(F.sum("support").alias("support"))


MAX_WIDTH, tile_rows_for = kernels.MAX_WIDTH, kernels.tile_rows_for


def per_item_counts(rows: DataFrame, items: list[int]) -> DataFrame:
    """Untiled: one pass over the database for each item, counting what stands before it (a baseline)."""
    out = None
    for i in items:
        own = rows.where(F.array_contains("ranks", i)).select("weight", F.explode(F.filter("ranks", lambda x: x < i)).alias("rank_a"))
        counted = own.groupBy("rank_a").agg(F.sum("weight").alias("support")).select("rank_a", F.lit(i).alias("rank_b"), "support")
        out = counted if out is None else out.unionByName(counted)
    return out


def cooccurrence_dense(vectors: DataFrame, popcount: str = "native") -> DataFrame:
    """(rank_a, rank_b, support) as a blocked product of the 0/1 matrix with its transpose: blocks are chunks of bit vectors."""
    a = vectors.select(F.col("rank").alias("rank_a"), "chunk", F.col("words").alias("wa"))
    b = vectors.select(F.col("rank").alias("rank_b"), "chunk", F.col("words").alias("wb"))
    ones = wordops.popcount(wordops.and_words("wa", "wb"), popcount)
    return a.join(b, "chunk").where("rank_a < rank_b").groupBy("rank_a", "rank_b").agg(F.sum(ones).alias("support")).where("support > 0")


def calc_freq(rows: DataFrame, item: int) -> DataFrame:
    """(rank, support): how often every other item stands with ``item``, by following its occurrences."""
    own = rows.where(F.array_contains("ranks", item)).select("weight", F.explode("ranks").alias("rank"))
    return own.where(F.col("rank") != item).groupBy("rank").agg(F.sum("weight").alias("support"))


def occurrence_array(ordered: DataFrame, chunk: int = 1 << 20) -> DataFrame:
    """(rank, chunk, tids): the occurrence array, each item's transactions in pieces of bounded size."""
    from itemset_engine.operators import vertical

    return vertical.tidlists(ordered, chunk)


def dedup_transactions(rows: DataFrame, method: str = "hash", block: int = 16) -> DataFrame:
    """(ranks, weight): identical transactions merged.  'hash' and 'sort' are plans; the bucket forms group inside tasks first."""
    if method == "hash":
        return rows.groupBy("ranks").agg(F.sum("weight").alias("weight"))
    if method == "sort":
        from pyspark.sql import Window

        w = Window.partitionBy(F.xxhash64("ranks")).orderBy("ranks").rowsBetween(Window.unboundedPreceding, 0)
        same = F.coalesce(F.lag("ranks").over(Window.partitionBy(F.xxhash64("ranks")).orderBy("ranks")) == F.col("ranks"), F.lit(False))
        marked = rows.withColumn("new", (~same).cast("int")).withColumn("run", F.sum("new").over(w))
        return marked.groupBy("ranks", "run").agg(F.sum("weight").alias("weight")).groupBy("ranks").agg(F.sum("weight").alias("weight"))
    if method not in ("bucket", "bucket_aggregated"):
        raise ValueError(f"dedup method {method!r}")
    storage.ship_package(rows.sparkSession)

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in batches:
            lists = batch.column(0)
            off = lists.offsets.to_numpy().astype(np.int64)
            flat = lists.values.to_numpy(zero_copy_only=False)[off[0] : off[-1]].astype(np.int64)
            db = kernels.merge_equal(kernels.Rows(flat, off - off[0], batch.column(1).to_numpy(zero_copy_only=False).astype(np.int64)), method, block)
            yield pa.RecordBatch.from_arrays([pa.array([list(r) for r in db.lists()], pa.list_(pa.int32())), pa.array(db.weight)], names=["ranks", "weight"])

    partial = rows.select("ranks", "weight").mapInArrow(run, "ranks array<int>, weight long")
    return partial.groupBy("ranks").agg(F.sum("weight").alias("weight"))
