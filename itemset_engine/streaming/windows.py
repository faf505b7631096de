"""Frequent items and itemsets over event streams; every function also takes a batch DataFrame.

Events are (ts, user_id, event_type, event_id).  The given tables carry TIMESTAMP_NTZ, which watermarks
don't take, so ``events_with_time`` casts first (the session's time zone is UTC).
"""

from __future__ import annotations

from collections.abc import Callable

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from itemset_engine.operators import mining


def read_events(spark: SparkSession, path: str, files_per_trigger: int = 1) -> DataFrame:
    """A file stream of Parquet event files under ``path``."""
    schema = "event_id long, ts timestamp_ntz, user_id long, event_type string, value double, props string"
    return spark.readStream.schema(schema).option("maxFilesPerTrigger", files_per_trigger).parquet(path)


def events_with_time(events: DataFrame, delay: str = "1 hour") -> DataFrame:
    """ts as TIMESTAMP, repeated event_ids dropped within the watermark, late rows counted by ``observe``."""
    timed = events.withColumn("ts", F.col("ts").cast("timestamp")).withWatermark("ts", delay)
    return timed.dropDuplicatesWithinWatermark(["event_id"]) if events.isStreaming else timed.dropDuplicates(["event_id"])


def observed(events: DataFrame, name: str = "events") -> DataFrame:
    """Counts rows, and rows without a time, as they pass."""
    return events.observe(name, F.count("*").alias("rows"), F.sum(F.col("ts").isNull().cast("long")).alias("no_time"))


def item_frequency(events: DataFrame, window: str = "1 day", slide: str | None = None) -> DataFrame:
    """(start, end, item, freq) by tumbling or sliding window."""
    w = F.window("ts", window, slide) if slide else F.window("ts", window)
    counted = events.groupBy(w.alias("w"), F.col("event_type").alias("item")).agg(F.count("*").alias("freq"))
    return counted.select(F.col("w.start").alias("start"), F.col("w.end").alias("end"), "item", "freq")


def session_baskets(events: DataFrame, gap: str = "6 hours") -> DataFrame:
    """(user_id, start, end, items): the different event types of each user's sessions."""
    grouped = events.groupBy("user_id", F.session_window("ts", gap).alias("s")).agg(F.array_sort(F.collect_set("event_type")).alias("items"))
    return grouped.select("user_id", F.col("s.start").alias("start"), F.col("s.end").alias("end"), "items")


def window_baskets(events: DataFrame, window: str = "1 day") -> DataFrame:
    """(user_id, start, end, items) by tumbling window."""
    grouped = events.groupBy("user_id", F.window("ts", window).alias("w")).agg(F.array_sort(F.collect_set("event_type")).alias("items"))
    return grouped.select("user_id", F.col("w.start").alias("start"), F.col("w.end").alias("end"), "items")


def pair_supports(events: DataFrame, window: str = "1 day") -> DataFrame:
    """(end, item_a, item_b, support): exact pair supports per window, kept up as events arrive."""
    baskets = events.groupBy("user_id", F.window("ts", window).alias("w")).agg(F.array_sort(F.collect_set("event_type")).alias("items"))
    pairs = F.flatten(F.transform("items", lambda x: F.transform(F.filter("items", lambda y: y > x), lambda y: F.struct(x.alias("a"), y.alias("b")))))
    each = baskets.select("w", F.explode(pairs).alias("p"))
    counted = each.groupBy("w", F.col("p.a").alias("item_a"), F.col("p.b").alias("item_b")).agg(F.count("*").alias("support"))
    return counted.select(F.col("w.end").alias("end"), "item_a", "item_b", "support")


def mine_window(baskets: DataFrame, support: float, relative: bool = False, **options) -> DataFrame:
    """Frequent itemsets of each window among closed baskets: (end, items, len, support).

    The few distinct windows of a batch are mined one after the other, each as a distributed run.
    """
    out = None
    for row in baskets.select("end").distinct().orderBy("end").collect():  # windows that closed in one micro-batch
        own = baskets.where(F.col("end") == F.lit(row["end"])).select(F.col("user_id").alias("tid"), "items")
        found = mining.mine(own, support, relative=relative, **options).select(F.lit(row["end"]).alias("end"), "items", "len", "support")
        out = found if out is None else out.unionByName(found)
    return out


def start_mining(baskets: DataFrame, support: float, sink: Callable[[DataFrame, int], None], checkpoint: str, relative: bool = False, **options):
    """Mine windows as they close: ``sink`` gets each micro-batch's itemsets and its number (once per number after a restart)."""

    def batch(df: DataFrame, number: int) -> None:
        if not df.isEmpty():
            sink(mine_window(df, support, relative, **options), number)

    return baskets.writeStream.outputMode("append").foreachBatch(batch).option("checkpointLocation", checkpoint).trigger(availableNow=True).start()
