"""Cost and accuracy measures: counted ones as DataFrames, timed ones as functions."""

from __future__ import annotations

import time
from collections.abc import Callable

from pyspark.sql import Column, DataFrame, Window
from pyspark.sql import functions as F

from itemset_engine.functions import codec


def profile(db: DataFrame) -> DataFrame:
    """One row: n transactions, m items, nnz, avg_len, max_len, density = avg_len / m."""
    weight = F.col("weight") if "weight" in db.columns else F.lit(1).cast("long")
    rows = db.select(F.size("items").cast("long").alias("l"), weight.alias("w"))
    lens = rows.agg(F.coalesce(F.sum("w"), F.lit(0)).alias("n"), F.coalesce(F.sum(F.col("l") * F.col("w")), F.lit(0)).alias("nnz"), F.coalesce(F.max("l"), F.lit(0)).alias("max_len"))
    alphabet = db.select(F.explode("items").alias("i")).groupBy("i").agg(F.count("*").alias("c")).agg(F.count("*").alias("m"))
    both = lens.join(F.broadcast(alphabet))  # one row each
    avg = F.coalesce(F.try_divide(F.col("nnz").cast("double"), F.col("n")), F.lit(0.0))
    return both.select("n", "m", "nnz", avg.alias("avg_len"), "max_len", F.coalesce(F.try_divide(avg, F.col("m")), F.lit(0.0)).alias("density"))


def runs(ordered: DataFrame, cut: int = 1 << 20) -> DataFrame:
    """(rank, freq, runs): maximal runs of consecutive positions that hold each item.

    Runs are found inside ranges of ``cut`` positions (islands: position less row number is constant
    in a run); one that goes on across a range's border is counted once.
    """
    cells = ordered.select(F.explode("ranks").alias("rank"), "pos").withColumn("part", F.expr(f"pos div {cut}"))
    w = Window.partitionBy("rank", "part").orderBy("pos")
    island = cells.withColumn("island", F.col("pos") - F.row_number().over(w))
    parts = island.groupBy("rank", "part").agg(F.count("*").alias("freq"), F.count_distinct("island").alias("runs"), F.min("pos").alias("lo"), F.max("pos").alias("hi"))
    along = Window.partitionBy("rank").orderBy("part")  # one row per item and range of positions
    joined = parts.withColumn("goes_on", (F.lag("hi").over(along) + 1 == F.col("lo")).cast("int"))
    return joined.groupBy("rank").agg(F.sum("freq").alias("freq"), (F.sum("runs") - F.sum(F.coalesce("goes_on", F.lit(0)))).alias("runs"))


def discontinuities(ordered: DataFrame) -> DataFrame:
    """(rank, freq, runs, discontinuities): runs less one; k-th item at most 2**(k-1) runs in lexicographic order."""
    return runs(ordered).withColumn("discontinuities", F.col("runs") - 1)


def clustering(ordered: DataFrame) -> DataFrame:
    """One row: clustering = 1 - sum(runs - 1) / sum(freq - 1), 1 for perfectly clustered items."""
    found = runs(ordered)
    return found.agg(F.sum("freq").alias("nnz"), F.sum("runs").alias("runs"), (1 - F.try_divide(F.sum(F.col("runs") - 1), F.sum(F.col("freq") - 1))).alias("clustering"))


def adjacent_overlap(ordered: DataFrame, cut: int = 1 << 20) -> DataFrame:
    """Mean number of items that a transaction shares with the one before it (within ranges of positions)."""
    w = Window.partitionBy(F.expr(f"pos div {cut}")).orderBy("pos")
    both = ordered.withColumn("before", F.lag("ranks").over(w)).where("before is not null")
    return both.agg(F.avg(F.size(F.array_intersect("ranks", "before"))).alias("overlap"))


def range_fill(ordered: DataFrame) -> DataFrame:
    """(rank, lo, hi, ones, fill): the global 1-range and the share of all positions it spans."""
    n = ordered.agg((F.max("pos") + 1).alias("n"))
    spans = ordered.select(F.explode("ranks").alias("rank"), "pos").groupBy("rank").agg(F.min("pos").alias("lo"), F.max("pos").alias("hi"), F.count("*").alias("ones"))
    return spans.join(F.broadcast(n)).select("rank", "lo", "hi", "ones", ((F.col("hi") - F.col("lo") + 1) / F.col("n")).alias("fill"))


def tile_reuse(ordered: DataFrame, tile_rows: int) -> DataFrame:
    """One row: item-tile pairs touched, entries, and entries per pair."""
    cells = ordered.select(F.explode("ranks").alias("rank"), F.expr(f"pos div {tile_rows}").alias("tile"))
    pairs = cells.groupBy("rank", "tile").agg(F.count("*").alias("c"))
    return pairs.agg(F.count("*").alias("pairs"), F.sum("c").alias("nnz"), F.try_divide(F.sum("c").cast("double"), F.count("*")).alias("reuse"))


def tree_size(tree: DataFrame) -> DataFrame:
    """One row: nodes, stored bytes plain (four per id) and coded, escapes."""
    step = F.col("rank") - F.coalesce(F.get("path", F.size("path") - 2), F.lit(-1))
    cost = F.when(step < codec.ESCAPE, 1).otherwise(5)
    return tree.agg(
        F.count("*").alias("nodes"), (F.lit(4) * F.count("*")).alias("plain_bytes"), F.coalesce(F.sum(cost), F.lit(0)).alias("coded_bytes"), F.coalesce(F.sum((step >= codec.ESCAPE).cast("int")), F.lit(0)).alias("escapes")
    )


def replication(super_levels: DataFrame) -> DataFrame:
    """One row: ranks stored in supernodes (compare with the tree's nodes)."""
    stored = F.aggregate("paths", F.lit(0), lambda acc, p: acc + F.size(p["ranks"]))
    return super_levels.agg(F.sum(stored).alias("stored_ranks"), F.count("*").alias("supernodes"))


def result_diff(a: DataFrame, b: DataFrame) -> DataFrame:
    """(side, rows): what either result has and the other lacks; 0 and 0 for equal results."""
    cols = sorted(a.columns)
    left, right = a.select(*cols), b.select(*cols)
    return left.exceptAll(right).agg(F.count("*").alias("rows")).select(F.lit("first").alias("side"), "rows").unionByName(
        right.exceptAll(left).agg(F.count("*").alias("rows")).select(F.lit("second").alias("side"), "rows")
    )


def output_profile(itemsets: DataFrame) -> DataFrame:
    return itemsets.groupBy("len").agg(F.count("*").alias("itemsets"), F.min("support").alias("least"), F.max("support").alias("most"))


def time_shares(work: DataFrame) -> DataFrame:
    """(step, share): each step's part of the kernels' time, from the counts of a profiled run (mining.run with profile=True)."""
    total = work.where("metric = 'ns_total'").select(F.col("value").alias("total"))
    steps = work.where("metric like 'ns_%' and metric <> 'ns_total'").select(F.substring("metric", 4, 100).alias("step"), "value")
    return steps.join(F.broadcast(total)).select("step", (F.col("value") / F.col("total")).alias("share"))  # one row


def timed(run: Callable[[], DataFrame]) -> float:
    """Seconds of a whole run, results computed and discarded."""
    start = time.perf_counter()
    run().write.format("noop").mode("overwrite").save()
    return time.perf_counter() - start


def cpu_ns_per_unit(cpu_ns: Column | str, units: Column | str) -> Column:
    """Stand-in for cycles per instruction: processor time per counted unit of work."""
    as_col = lambda c: F.col(c) if isinstance(c, str) else c
    return F.try_divide(as_col(cpu_ns).cast("double"), as_col(units))
