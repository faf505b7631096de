"""Transactions, their two forms, and the frequency-ordered dictionary.

A database is a DataFrame (tid, items ARRAY<STRING>), optionally with weight BIGINT; its long form
is (tid, item).  Inside the engine items are ranks: 0 is the most frequent item, ties go by item
text.  An encoded database is (tid, ranks ARRAY<INT> ascending, weight BIGINT).

Null items are dropped, repeated items of a transaction count once, and a transaction without items
counts in n but matches nothing.  Long rows are gathered by tid, so there a null tid is rejected.  In the
nested form every row is a transaction: its tid is a name, which may be null or occur again.
"""

from __future__ import annotations

import math
from collections.abc import Iterator
from dataclasses import dataclass

import numpy as np
import pyarrow as pa
import pyarrow.compute as pc
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from itemset_engine.plans import ordering, storage

#: Dictionaries up to this many items are broadcast; larger ones are joined by shuffle.
BROADCAST_ITEMS = 500_000


def baskets(long: DataFrame, tid: str = "tid", item: str = "item") -> DataFrame:
    """Long rows to (tid, items): sets, sorted by item text."""
    rows = long.select(F.col(tid).alias("tid"), F.col(item).cast("string").alias("item"))
    rows = rows.withColumn("tid", F.when(F.col("tid").isNull(), F.raise_error(F.lit("a transaction has no id"))).otherwise(F.col("tid")))
    return rows.groupBy("tid").agg(F.array_sort(F.collect_set("item")).alias("items"))


def from_arrays(db: DataFrame, tid: str = "tid", items: str = "items") -> DataFrame:
    """Nested rows to the same sets without a shuffle."""
    clean = F.array_sort(F.array_distinct(F.array_compact(F.coalesce(F.col(items), F.array().cast("array<string>")))))
    return db.select(F.col(tid).alias("tid"), clean.alias("items"))


def to_long(db: DataFrame) -> DataFrame:
    return db.select("tid", F.explode("items").alias("item"))


def to_nested(long: DataFrame) -> DataFrame:
    return baskets(long)


def resolve_support(db: DataFrame, support: float, relative: bool = False) -> int:
    """Absolute threshold; a fraction of the summed weights is rounded up."""
    if not relative:
        return max(1, int(support))
    if not 0 < support <= 1:
        raise ValueError("a relative support lies in (0, 1]")
    weight = F.sum("weight") if "weight" in db.columns else F.count("*")
    n = db.agg(weight.alias("n")).first()["n"] or 0
    return max(1, math.ceil(round(support * n, 9)))


def item_frequency(db: DataFrame) -> DataFrame:
    """(item, freq): summed weight of the transactions that hold each item."""
    weight = F.col("weight") if "weight" in db.columns else F.lit(1).cast("long")
    return db.select(weight.alias("w"), F.explode("items").alias("item")).groupBy("item").agg(F.sum("w").cast("long").alias("freq"))


def item_rank(frequency: DataFrame) -> DataFrame:
    """(item, freq, rank): rank 0 is the most frequent, ties by item text.

    Ranges go over (freq, item), so no task sorts the whole alphabet, nor all items that occur once.
    """
    ranked = ordering.with_row_number(frequency, [F.col("freq").desc(), F.col("item").asc()], "rank")
    return ranked.select("item", "freq", F.col("rank").cast("int").alias("rank"))


@dataclass(frozen=True)
class Dictionary:
    """The frequent alphabet: a staged table (item, freq, rank) and its size."""

    table: DataFrame
    size: int
    support: int

    def side(self) -> DataFrame:
        return F.broadcast(self.table) if self.size <= BROADCAST_ITEMS else self.table


def build_dictionary(db: DataFrame, support: int) -> Dictionary:
    frequent = item_frequency(db).where(F.col("freq") >= support)
    table = storage.stage(item_rank(storage.stage(frequent, "frequency")), "dictionary")
    return Dictionary(table, table.count(), support)


def encode(db: DataFrame, dictionary: Dictionary) -> DataFrame:
    """(tid, ranks, weight): frequent items only, by rank; transactions left empty are dropped.

    Each row is encoded by itself, whatever its tid.  Small alphabets are literals of the plan, larger ones
    a broadcast lookup over Arrow batches, both without a shuffle; only an alphabet beyond
    ``BROADCAST_ITEMS`` is joined, and then rows are told apart by a number written beforehand.
    """
    weight = F.col("weight") if "weight" in db.columns else F.lit(1).cast("long")
    rows = db.select("tid", "items", weight.cast("long").alias("weight"))
    if dictionary.size == 0:
        return rows.select("tid", F.array().cast("array<int>").alias("ranks"), "weight").limit(0)
    if dictionary.size <= 256:
        pairs = dictionary.table.select("item", "rank").collect()  # at most 256 rows
        known, ranks = F.lit([r["item"] for r in pairs]), F.lit([r["rank"] for r in pairs])
        found = F.transform(F.array_intersect("items", known), lambda x: F.get(ranks, (F.array_position(known, x) - 1).cast("int")))
        return rows.select("tid", F.array_sort(found).alias("ranks"), "weight").where(F.size("ranks") > 0)
    if dictionary.size <= BROADCAST_ITEMS:
        return _looked_up(rows, dictionary)
    numbered = storage.stage(rows.withColumn("row", F.monotonically_increasing_id()), "encode-rows")
    cells = numbered.select("row", F.explode("items").alias("item")).join(dictionary.table.select("item", "rank"), "item")
    ranked = cells.groupBy("row").agg(F.array_sort(F.collect_list("rank")).alias("ranks"))
    return numbered.join(ranked, "row").select("tid", "ranks", "weight")


def _looked_up(rows: DataFrame, dictionary: Dictionary) -> DataFrame:
    """``encode`` by a lookup table of at most BROADCAST_ITEMS items in every worker."""
    alphabet = dictionary.table.select("item").orderBy("rank").toArrow().column(0).combine_chunks()
    sent = rows.sparkSession.sparkContext.broadcast(alphabet)

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        known = sent.value
        for batch in batches:
            lists = batch.column(1)
            row = pc.list_parent_indices(lists).to_numpy()
            rank = pc.index_in(lists.flatten(), value_set=known.cast(lists.type.value_type)).to_numpy(zero_copy_only=False)
            there = ~np.isnan(rank) if rank.dtype.kind == "f" else np.ones(len(rank), bool)
            row, rank = row[there], rank[there].astype(np.int32)
            order = np.lexsort((rank, row))
            sizes = np.bincount(row, minlength=batch.num_rows)
            some = pa.array(sizes > 0)
            ranks = pa.ListArray.from_arrays(pa.array(np.concatenate(([0], np.cumsum(sizes[sizes > 0]))).astype(np.int32)), pa.array(rank[order]))
            yield pa.RecordBatch.from_arrays([batch.column(0).filter(some), ranks, batch.column(2).filter(some)], names=["tid", "ranks", "weight"])

    return rows.mapInArrow(run, f"tid {rows.schema['tid'].dataType.simpleString()}, ranks array<int>, weight long")


def encoded_long(encoded: DataFrame) -> DataFrame:
    return encoded.select("tid", "weight", F.explode("ranks").alias("rank"))


def merged(encoded: DataFrame) -> DataFrame:
    """(ranks, weight): identical transactions merged, weights added; partial sums before the shuffle."""
    return encoded.groupBy("ranks").agg(F.sum("weight").alias("weight"))


def decode(found: DataFrame, dictionary: Dictionary) -> DataFrame:
    """(ranks, support) to (items sorted by text, len, support)."""
    if dictionary.size <= 5_000:  # looked up in a literal array of at most 5,000 items
        rows = dictionary.table.select("item").orderBy("rank").collect()
        known = F.lit([r["item"] for r in rows]) if rows else F.array().cast("array<string>")
        items = F.array_sort(F.transform("ranks", lambda r: F.get(known, r)))
        return found.select(items.alias("items"), F.size("ranks").alias("len"), F.col("support").cast("long").alias("support"))
    each = found.select("ranks", "support", F.explode("ranks").alias("rank")).join(dictionary.side().select("rank", "item"), "rank")
    return each.groupBy("ranks", "support").agg(F.array_sort(F.collect_list("item")).alias("items")).select("items", F.size("items").alias("len"), F.col("support").cast("long").alias("support"))


def as_text(itemsets: DataFrame) -> DataFrame:
    """The result contract: itemset ('a|b', a bar or backslash in an item escaped), len, support."""
    clean = F.transform("items", lambda x: F.regexp_replace(x, r"([|\\])", r"\\$1"))
    return itemsets.select(F.array_join(clean, "|").alias("itemset"), F.col("len").cast("int").alias("len"), "support")
