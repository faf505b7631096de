"""Miners as DataFrame plans: breadth first, level-wise bitmaps, brute force, Spark's own, and two phases."""

from __future__ import annotations

import itertools
import math
from collections.abc import Iterator

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from itemset_engine.functions import wordops
from itemset_engine.operators import kernels, vertical
from itemset_engine.plans import storage

FOUND = ("ranks", "support")


def candidates(frequent: DataFrame) -> DataFrame:
    """Itemsets one item longer all of whose parts one item shorter are frequent: join on the common start, then prune."""
    head, last = F.slice("ranks", F.lit(1), F.size("ranks") - 1), F.element_at("ranks", -1)
    a = frequent.select(head.alias("h"), last.alias("x"))
    b = a.select("h", F.col("x").alias("y"))
    joined = a.join(b, "h").where("x < y").select(F.concat("h", F.array("x", "y")).alias("ranks"))
    parts = joined.select("ranks", F.posexplode("ranks").alias("k", "r")).select("ranks", F.filter("ranks", lambda v: v != F.col("r")).alias("part"))
    known = frequent.select(F.col("ranks").alias("part"))
    return parts.join(known, "part", "left_semi").groupBy("ranks").agg(F.count("*").alias("n")).where(F.col("n") == F.size("ranks")).select("ranks")


def levelwise(rows: DataFrame, s: int, max_len: int | None = None) -> DataFrame:
    """Breadth first: candidates by join and pruning, counts by extending each transaction's covers item by item.

    ``rows`` is (ranks, weight).  Covers are staged per level; each carries its transaction's weight and of its items only
    those that can still be added.
    """
    base = rows.select("ranks", "weight")
    singles = base.select("weight", F.explode("ranks").alias("r")).groupBy("r").agg(F.sum("weight").alias("support")).where(F.col("support") >= s)
    level = storage.stage(singles.select(F.array("r").alias("ranks"), "support"), "level")
    found, length = level, 1
    rest = lambda of, at: F.slice(of, F.col(at) + 2, F.size(of))
    covers = base.select("weight", "ranks", F.posexplode("ranks").alias("at", "r")).select("weight", F.array("r").alias("ranks"), rest("ranks", "at").alias("tail"))
    while max_len is None or length < max_len:
        wanted = storage.stage(candidates(level), "candidates")
        if wanted.isEmpty():
            break
        longer = covers.select("weight", "ranks", "tail", F.posexplode("tail").alias("at", "r")).select("weight", F.concat("ranks", F.array("r")).alias("ranks"), rest("tail", "at").alias("tail"))
        covers = storage.stage(longer.join(wanted, "ranks", "left_semi"), "covers")
        level = storage.stage(covers.groupBy("ranks").agg(F.sum("weight").alias("support")).where(F.col("support") >= s), "level")
        if level.isEmpty():
            break
        covers = covers.join(level.select("ranks"), "ranks", "left_semi").where(F.size("tail") > 0)
        found = found.unionByName(level)
        length += 1
    return found


def bitmap_levelwise(ordered: DataFrame, s: int, max_len: int | None = None, chunk_bits: int = 4096, popcount: str = "native") -> DataFrame:
    """Bit vectors by chunk: siblings with a common start join on (start, chunk), overlap of 1-ranges first, then AND and count.

    ``ordered`` is (pos, ranks, weight) with weight 1; chunks without a one have no row and never join.
    """
    vectors = vertical.bitmaps(ordered, chunk_bits).select(F.array().cast("array<int>").alias("head"), "rank", "chunk", "words", "lo", "hi")
    vectors = storage.stage(vectors, "vectors")
    ones = vectors.groupBy("head", "rank").agg(F.sum(wordops.popcount("words", popcount)).alias("support")).where(F.col("support") >= s)
    level = storage.stage(ones, "level")
    found, length = level.select(F.concat("head", F.array("rank")).alias("ranks"), "support"), 1
    while max_len is None or length < max_len:
        live = vectors.join(level.select("head", "rank"), ["head", "rank"], "left_semi")
        a = live.select("head", "chunk", F.col("rank").alias("ra"), F.col("words").alias("wa"), F.col("lo").alias("la"), F.col("hi").alias("ha"))
        b = live.select("head", "chunk", F.col("rank").alias("rb"), F.col("words").alias("wb"), F.col("lo").alias("lb"), F.col("hi").alias("hb"))
        pairs = a.join(b, ["head", "chunk"]).where((F.col("ra") < F.col("rb")) & (F.col("la") <= F.col("hb")) & (F.col("lb") <= F.col("ha")))
        both = pairs.select(
            F.concat("head", F.array("ra")).alias("head"), F.col("rb").alias("rank"), "chunk", wordops.and_words("wa", "wb").alias("words"),
            F.greatest("la", "lb").alias("lo"), F.least("ha", "hb").alias("hi"),
        ).where(F.exists("words", lambda x: x != 0))
        vectors = storage.stage(both, "vectors")
        level = storage.stage(vectors.groupBy("head", "rank").agg(F.sum(wordops.popcount("words", popcount)).alias("support")).where(F.col("support") >= s), "level")
        if level.isEmpty():
            break
        found = found.unionByName(level.select(F.concat("head", F.array("rank")).alias("ranks"), "support"))
        length += 1
    return found


def brute(rows: DataFrame, s: int, most_items: int = 15) -> DataFrame:
    """Every subset of every transaction, counted: for tiny alphabets only."""
    width = rows.agg(F.max(F.size("ranks")).alias("n")).first()["n"] or 0
    if width > most_items:
        raise ValueError(f"brute force takes transactions of {most_items} items at most")
    masks = F.sequence(F.lit(1), F.expr("shiftleft(1, size(ranks))") - 1)
    each = rows.where(F.size("ranks") > 0).select("weight", F.explode(F.transform(masks, lambda m: F.filter("ranks", lambda x, i: F.call_function("shiftright", m, i).bitwiseAND(F.lit(1)) == 1))).alias("ranks"))
    return each.groupBy("ranks").agg(F.sum("weight").alias("support")).where(F.col("support") >= s)


def builtin(rows: DataFrame, s: int, n: int) -> DataFrame:
    """Spark's own parallel FP-growth, for comparison; weights are written out as repeated rows."""
    from pyspark.ml.fpm import FPGrowth

    each = rows.select("ranks", F.explode(F.sequence(F.lit(1).cast("long"), F.col("weight")))).select("ranks")
    model = FPGrowth(itemsCol="ranks", minSupport=min(1.0, max(0.0, (s - 0.5) / max(n, 1)))).fit(each)
    return model.freqItemsets.where(F.col("freq") >= s).select(F.array_sort("items").alias("ranks"), F.col("freq").alias("support"))


def support_batch(rows: DataFrame, wanted: DataFrame) -> DataFrame:
    """(ranks, support) of each of ``wanted`` (ranks): a candidate meets the transactions that hold its rarest item, and is held where the rest stands before it.

    Ranks follow frequency, so the rarest item is the last.  Candidates without support have 0.
    """
    keyed = wanted.select(F.array_sort(F.array_distinct("ranks")).alias("ranks")).distinct()
    asked = keyed.where(F.size("ranks") > 0).select("ranks", F.element_at("ranks", -1).alias("r"), F.slice("ranks", F.lit(1), F.size("ranks") - 1).alias("others"))
    met = rows.select("weight", "ranks", F.posexplode("ranks").alias("at", "item")).select("weight", "item", F.slice("ranks", F.lit(1), F.col("at")).alias("before"))
    held = met.join(asked, F.col("item") == F.col("r")).where(F.size(F.array_intersect("others", "before")) == F.size("others"))
    counted = held.groupBy("ranks").agg(F.sum("weight").alias("support"))
    whole = rows.agg(F.coalesce(F.sum("weight"), F.lit(0)).alias("n")).first()["n"]  # the empty itemset is in every transaction
    found = F.when(F.size("ranks") == 0, F.lit(whole)).otherwise(F.coalesce("support", F.lit(0).cast("long")))
    return keyed.join(counted, "ranks", "left").select("ranks", found.cast("long").alias("support"))


#: Cells (items of transactions) of a part that is mined at once: 64 MB as 64-bit numbers.
PART_CELLS = 8_000_000


def partitioned(rows: DataFrame, s: int, max_len: int | None = None, parts: int | None = None, cells: int = PART_CELLS) -> DataFrame:
    """Two phases: mine each part at its share of the threshold, then count the union of what is locally frequent.

    A task cuts what it reads into parts of ``cells`` cells, so its memory doesn't grow with the data; any cut is right.
    """
    spark = rows.sparkSession
    storage.ship_package(spark)
    n = parts or int(spark.conf.get("spark.sql.shuffle.partitions"))
    total = rows.agg(F.sum("weight").alias("w")).first()["w"] or 0
    opts, room = kernels.Options(dedup="hash", counters="compact"), 10**9 if max_len is None else max_len

    def mined(flat: list, size: list, weight: list) -> Iterator[pa.RecordBatch]:
        w = np.concatenate(weight)
        local = max(1, math.ceil(s * int(w.sum()) / total))
        db = kernels.Rows(np.concatenate(flat), np.concatenate(([0], np.cumsum(np.concatenate(size)))).astype(np.int64), w)
        found = (sorted(items) for items, _ in kernels.mine_occurrence(kernels.merge_equal(db), local, opts, room, kernels.Work()))
        while some := list(itertools.islice(found, 20_000)):
            yield pa.RecordBatch.from_arrays([pa.array(some, pa.list_(pa.int32()))], names=["ranks"])

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        flat, size, weight, held = [], [], [], 0
        for batch in batches:
            lists = batch.column(0)
            off = lists.offsets.to_numpy()
            flat.append(lists.values.to_numpy(zero_copy_only=False)[off[0] : off[-1]].astype(np.int64))
            size.append(np.diff(off).astype(np.int64))
            weight.append(batch.column(1).to_numpy(zero_copy_only=False).astype(np.int64))
            held += len(flat[-1])
            if held >= cells:
                yield from mined(flat, size, weight)
                flat, size, weight, held = [], [], [], 0
        if flat:
            yield from mined(flat, size, weight)

    local = rows.select("ranks", "weight").repartition(n, F.xxhash64("ranks")).mapInArrow(run, "ranks array<int>").distinct()
    return support_batch(rows, local).where(F.col("support") >= s)
