"""A stream and its batch twin give the same windows."""

import shutil

from pyspark.sql import functions as F

from itemset_engine.operators import model
from itemset_engine.streaming import windows


def source(tmp_path, small):
    (tmp_path / "in").mkdir()
    shutil.copy(f"{small}/events.parquet", tmp_path / "in" / "events.parquet")
    return str(tmp_path / "in")


def run(query):
    query.processAllAvailable()
    query.stop()


def test_frequency_by_window(spark, small, tmp_path):
    stream = windows.events_with_time(windows.read_events(spark, source(tmp_path, small)))
    q = windows.item_frequency(stream).writeStream.outputMode("append").format("memory").queryName("freq").trigger(availableNow=True).start()
    q.awaitTermination(120)
    got = {tuple(r) for r in spark.table("freq").collect()}
    batch = {tuple(r) for r in windows.item_frequency(windows.events_with_time(spark.read.parquet(f"{small}/events.parquet"))).collect()}
    last = max(r[1] for r in batch)
    assert got <= batch and {r for r in batch if r[1] < last} <= got


def test_windows_are_mined_as_they_close(spark, small, tmp_path):
    stream = windows.events_with_time(windows.read_events(spark, source(tmp_path, small)))
    found = []
    q = windows.start_mining(windows.window_baskets(stream, "30 days"), 2, lambda df, n: found.extend(tuple(r) for r in df.select("end", F.array_join("items", "|"), "support").collect()), str(tmp_path / "cp"))
    q.awaitTermination(300)
    events = windows.events_with_time(spark.read.parquet(f"{small}/events.parquet"))
    twin = windows.mine_window(windows.window_baskets(events, "30 days"), 2)
    batch = {tuple(r) for r in twin.select("end", F.array_join("items", "|"), "support").collect()}
    last = max(r[0] for r in batch)
    assert set(found) <= batch and {r for r in batch if r[0] < last} <= set(found)


def test_sessions_and_late_rows(spark):
    rows = spark.createDataFrame([(1, "2024-01-01 00:00:00", 1, "a"), (1, "2024-01-01 00:00:00", 1, "a"), (2, "2024-01-01 01:00:00", 1, "b"), (3, "2024-01-02 00:00:00", 1, "c")], "event_id long, ts string, user_id long, event_type string")
    events = windows.events_with_time(rows.withColumn("ts", F.to_timestamp_ntz("ts")))
    assert sorted(tuple(r["items"]) for r in windows.session_baskets(events).collect()) == [("a", "b"), ("c",)]
    assert windows.pair_supports(events).first()["support"] == 1
    assert model.baskets(windows.session_baskets(events).select(F.col("start").alias("tid"), F.explode("items").alias("item"))).count() == 2
