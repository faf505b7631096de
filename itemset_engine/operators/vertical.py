"""Vertical and dense forms: bit vectors by chunk, id lists, dense rows, and conversions."""

from __future__ import annotations

from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from itemset_engine.functions import wordops


def bitmaps(ordered: DataFrame, chunk_bits: int = 32_768) -> DataFrame:
    """(rank, chunk, words, lo, hi): of every item, the 64-bit words of each chunk of positions with a one.

    lo and hi are the chunk's first and last one (positions), its 1-range.  Words are filled with
    zeros to the chunk's end, so all vectors of a chunk line up.
    """
    if chunk_bits % 64:
        raise ValueError("chunk_bits is a multiple of 64")
    size = chunk_bits // 64
    ones = ordered.select(F.explode("ranks").alias("rank"), "pos")
    word = ones.groupBy("rank", F.expr(f"pos div {chunk_bits}").cast("int").alias("chunk"), F.expr(f"cast(pos % {chunk_bits} div 64 as int)").alias("w")).agg(
        F.bit_or(F.expr("shiftleft(1L, cast(pos % 64 as int))")).alias("bits"), F.min("pos").alias("lo"), F.max("pos").alias("hi")
    )
    packed = word.groupBy("rank", "chunk").agg(F.map_from_entries(F.collect_list(F.struct("w", "bits"))).alias("m"), F.min("lo").alias("lo"), F.max("hi").alias("hi"))
    words = F.transform(F.sequence(F.lit(0), F.lit(size - 1)), lambda k: F.coalesce(F.element_at("m", k), F.lit(0).cast("long")))
    return packed.select("rank", "chunk", words.alias("words"), "lo", "hi")


def builtin_bitmaps(ordered: DataFrame) -> DataFrame:
    """(rank, bucket, bitmap BINARY) by Spark's own bitmap functions: buckets of 32,768 positions, counted from 1."""
    at = ordered.select(F.explode("ranks").alias("rank"), (F.col("pos") + 1).alias("p"))
    grouped = at.groupBy("rank", F.bitmap_bucket_number("p").alias("bucket"))
    return grouped.agg(F.bitmap_construct_agg(F.bitmap_bit_position("p")).alias("bitmap"))


def builtin_ones(bitmaps_: DataFrame) -> DataFrame:
    return bitmaps_.groupBy("rank").agg(F.sum(F.bitmap_count("bitmap")).alias("ones"))


def ranges(ordered: DataFrame) -> DataFrame:
    """(rank, lo, hi, ones): each item's global 1-range."""
    return ordered.select(F.explode("ranks").alias("rank"), "pos").groupBy("rank").agg(F.min("pos").alias("lo"), F.max("pos").alias("hi"), F.count("*").alias("ones"))


def tidlists(ordered: DataFrame, chunk: int = 1 << 20) -> DataFrame:
    """(rank, chunk, tids): positions that hold each item, ascending; lists are cut so none grows with the data."""
    cells = ordered.select(F.explode("ranks").alias("rank"), "pos", F.expr(f"cast(pos div {chunk} as int)").alias("chunk"))
    return cells.groupBy("rank", "chunk").agg(F.array_sort(F.collect_list("pos")).alias("tids"))


def diffsets(lists: DataFrame, pairs: DataFrame) -> DataFrame:
    """(rank_a, rank_b, chunk, diff) for the pairs given: positions of a that lack b."""
    a = lists.select(F.col("rank").alias("rank_a"), "chunk", F.col("tids").alias("ta"))
    b = lists.select(F.col("rank").alias("rank_b"), "chunk", F.col("tids").alias("tb"))
    left = pairs.join(a, "rank_a").join(b, ["rank_b", "chunk"], "left")
    return left.select("rank_a", "rank_b", "chunk", F.array_except("ta", F.coalesce("tb", F.array().cast("array<bigint>"))).alias("diff"))


def dense_rows(encoded: DataFrame, items: int) -> DataFrame:
    """(tid, bits ARRAY<BIGINT>, weight): each transaction as a bit vector over ranks."""
    words = F.transform(
        F.sequence(F.lit(0), F.lit(max(0, (items - 1) // 64))),
        lambda k: F.aggregate(F.filter("ranks", lambda r: F.floor(r / 64) == k), F.lit(0).cast("long"), lambda acc, r: acc.bitwiseOR(F.call_function("shiftleft", F.lit(1).cast("long"), (r % 64).cast("int")))),
    )
    return encoded.select("tid", words.alias("bits"), "weight")


def to_horizontal(lists: DataFrame) -> DataFrame:
    """Id lists back to (pos, ranks)."""
    cells = lists.select("rank", F.explode("tids").alias("pos"))
    return cells.groupBy("pos").agg(F.array_sort(F.collect_list("rank")).alias("ranks"))


def pair_supports(vectors: DataFrame, popcount: str = "native") -> DataFrame:
    """(rank_a, rank_b, support) from AND and count of bit vectors, 1-ranges first."""
    a = vectors.select(F.col("rank").alias("rank_a"), "chunk", F.col("words").alias("wa"), F.col("lo").alias("la"), F.col("hi").alias("ha"))
    b = vectors.select(F.col("rank").alias("rank_b"), "chunk", F.col("words").alias("wb"), F.col("lo").alias("lb"), F.col("hi").alias("hb"))
    pairs = a.join(b, "chunk").where((F.col("rank_a") < F.col("rank_b")) & (F.col("la") <= F.col("hb")) & (F.col("lb") <= F.col("ha")))
    ones = wordops.popcount(wordops.and_words("wa", "wb"), popcount)
    return pairs.groupBy("rank_a", "rank_b").agg(F.sum(ones).alias("support")).where("support > 0")


def ones_count(vectors: DataFrame, method: str) -> DataFrame:
    return vectors.groupBy("rank").agg(F.sum(wordops.popcount("words", method)).alias("ones"))


def words_processed(vectors: DataFrame) -> DataFrame:
    """Words that ANDs of all item pairs read: all, those in shared chunks, and those in overlapping 1-ranges of chunks."""
    size = F.size("wa")
    a = vectors.select(F.col("rank").alias("rank_a"), "chunk", F.col("words").alias("wa"), F.expr("lo div 64").alias("la"), F.expr("hi div 64").alias("ha"))
    b = vectors.select(F.col("rank").alias("rank_b"), "chunk", F.expr("lo div 64").alias("lb"), F.expr("hi div 64").alias("hb"))
    met = a.join(b, "chunk").where("rank_a < rank_b")
    span = F.greatest(F.lit(0).cast("long"), F.least("ha", "hb") - F.greatest("la", "lb") + 1)
    return met.agg(F.coalesce(F.sum(size), F.lit(0)).cast("long").alias("shared_chunk_words"), F.coalesce(F.sum(span), F.lit(0)).cast("long").alias("range_words"))
