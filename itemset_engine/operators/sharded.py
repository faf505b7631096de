"""One shell for the three kernels: conditional databases sharded by suffix.

Each suffix's rows meet in one task and are mined there.  A suffix whose conditional rows hold more
than ``budget`` cells is not mined but projected one item deeper, and again until all fit, so
the largest group is bounded whatever the data; its support is a grouped sum meanwhile.  Sizes come from where
items stand in their rows, before anything is projected.  Equal conditional rows are merged before they travel
where a sample says that this leaves fewer than half of them.
"""

from __future__ import annotations

from collections.abc import Iterator

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from itemset_engine.operators import kernels, project
from itemset_engine.plans import storage, tuner

#: Cells (items of conditional rows) a group may have: 64 MB as 64-bit numbers.
GROUP_CELLS = 8_000_000
#: Rows that tell whether merging pays.
SAMPLE_ROWS = 50_000
#: Suffixes over the budget that are broadcast; each stands for so many cells that there are rarely more than a few.
BROADCAST_SUFFIXES = 100_000
SCHEMA = "ranks array<int>, support long, metric string, value long"


def _kernel(name: str, s: int, opts: kernels.Options, max_len: int | None, profile: bool = False):
    mine = kernels.KERNELS.get(name)

    def group(suffix: tuple[int, ...], parts: list[tuple[np.ndarray, np.ndarray, np.ndarray]], work: kernels.Work):
        flat = np.concatenate([p[0] for p in parts]).astype(np.int64)
        size = np.concatenate([p[1] for p in parts])
        weight = np.concatenate([p[2] for p in parts])
        rows = kernels.Rows(flat, np.concatenate(([0], np.cumsum(size))).astype(np.int64), weight)
        room = 10**9 if max_len is None else max_len - len(suffix)
        if room < 1:
            return
        if name == "closed":
            found = kernels.mine_closed(kernels.merge_equal(rows), suffix[0], s, room + 1, work)
            suffix = ()
        else:
            rows = kernels.merge_equal(rows, opts.dedup, opts.block) if name != "bitmap" else rows
            found = mine(rows, s, opts, room, work)
        for items, support in work.timed("total", list, found) if profile else found:
            yield sorted((*suffix, *items)), support

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        work = kernels.Work()
        now, parts = None, []
        ranks: list[list[int]] = []
        supports: list[int] = []

        def out() -> pa.RecordBatch:
            n = len(ranks)
            columns = [pa.array(ranks, pa.list_(pa.int32())), pa.array(supports, pa.int64()), pa.nulls(n, pa.string()), pa.nulls(n, pa.int64())]
            return pa.RecordBatch.from_arrays(columns, names=["ranks", "support", "metric", "value"])

        def closed(suffix, parts):
            for items, support in group(suffix, parts, work):
                ranks.append(items)
                supports.append(support)
                if len(ranks) >= 20_000:
                    yield out()
                    ranks.clear()
                    supports.clear()

        for batch in batches:
            suffixes = batch.column(0).to_pylist()
            lists = batch.column(1)
            offsets = lists.offsets.to_numpy()
            values = lists.values.to_numpy(zero_copy_only=False)
            weights = batch.column(2).to_numpy(zero_copy_only=False)
            a = 0
            while a < len(suffixes):
                b = a
                while b < len(suffixes) and suffixes[b] == suffixes[a]:
                    b += 1
                suffix = tuple(suffixes[a])
                if suffix != now:
                    if parts:
                        yield from closed(now, parts)
                    now, parts = suffix, []
                cut = slice(offsets[a], offsets[b])
                parts.append((values[cut].copy(), np.diff(offsets[a : b + 1]).astype(np.int64), weights[a:b].astype(np.int64)))
                a = b
        if parts:
            yield from closed(now, parts)
        if ranks:
            yield out()
        names = sorted(work.counts)
        metrics = [pa.nulls(len(names), pa.list_(pa.int32())), pa.nulls(len(names), pa.int64()), pa.array(names, pa.string()), pa.array([work.counts[k] for k in names], pa.int64())]
        yield pa.RecordBatch.from_arrays(metrics, names=["ranks", "support", "metric", "value"])

    return run


def mine_groups(rows: DataFrame, s: int, algo: str, opts: kernels.Options, max_len: int | None = None, groups: int | None = None, budget: int = GROUP_CELLS, profile: bool = False) -> DataFrame:
    """Itemsets of two items or more among (ranks, weight): (ranks, support), and the kernels' counts as (metric, value).

    Metrics named ns_* are nanoseconds of a step; with ``profile`` a group's results are gathered first,
    which gives ns_total.
    """
    spark = rows.sparkSession
    storage.ship_package(spark)
    n = groups or int(spark.conf.get("spark.sql.shuffle.partitions"))
    level, found = project.project_all(rows), None
    if _merging_pays(rows):
        level = storage.stage(project.compacted(level), "projected")
    depth = 1
    while True:
        if depth == 1:
            cells = rows.select("weight", F.posexplode("ranks").alias("at", "r")).where("at > 0")
            sizes = cells.groupBy(F.array("r").alias("suffix")).agg(F.sum("at").alias("cells"), F.sum("weight").alias("support"))
        else:  # deeper suffixes are itemsets of their own
            sizes = level.groupBy("suffix").agg(F.sum(F.size("ranks")).alias("cells"), F.sum("weight").alias("support"))
            sizes = storage.stage(sizes.where(F.col("support") >= s), "suffixes")
            own = sizes.select(F.array_sort("suffix").alias("ranks"), "support", F.lit(None).cast("string").alias("metric"), F.lit(None).cast("long").alias("value"))
            found = own if found is None else found.unionByName(own)
            if max_len is not None and depth >= max_len:
                return found
            level = level.join(sizes.select("suffix"), "suffix", "left_semi").where(F.size("ranks") > 0)
        hot = storage.stage(sizes.where(F.col("cells") > budget).select("suffix"), "hot-suffixes")
        n_hot = hot.count()
        hot = F.broadcast(hot) if n_hot <= BROADCAST_SUFFIXES else hot
        cold = level.join(hot, "suffix", "left_anti") if n_hot else level
        keys = ["suffix", "ranks"] if opts.lex else ["suffix"]
        dealt = cold.select("suffix", "ranks", "weight").repartition(n, "suffix").sortWithinPartitions(*keys)
        mined = dealt.mapInArrow(_kernel(algo, s, opts, max_len, profile), SCHEMA)
        found = mined if found is None else found.unionByName(mined)
        if not n_hot:
            return found
        level = project.deepen(level.join(hot, "suffix", "left_semi"))
        level = storage.stage(level, "deeper")
        depth += 1


def _merging_pays(rows: DataFrame) -> bool:
    """Whether conditional rows repeat so often that they should be merged by a shuffle of their own before they go to their suffixes."""
    part = max(1, rows.count() // SAMPLE_ROWS)
    sample = rows.where(F.pmod(F.xxhash64("ranks"), F.lit(part)) == 0)
    seen = project.project_all(sample).agg(F.count("*").alias("n"), F.approx_count_distinct(F.xxhash64("suffix", "ranks")).alias("d")).first()
    return tuner.compaction_pays(seen["n"], seen["d"])


def mine_closed_groups(rows: DataFrame, s: int, max_len: int | None = None, groups: int | None = None, budget: int = GROUP_CELLS) -> DataFrame | None:
    """Closed itemsets among (ranks, weight), found without the others: (ranks, support) as ``mine_groups`` gives them.

    Each suffix gets the whole rows that hold it, for a closure may lie beyond it.  None if a suffix has more cells than ``budget``:
    closures can't be told from parts of a group.
    """
    storage.ship_package(rows.sparkSession)
    n = groups or int(rows.sparkSession.conf.get("spark.sql.shuffle.partitions"))
    held = rows.select(F.explode("ranks").alias("r"), "ranks", "weight")
    largest = rows.select(F.explode("ranks").alias("r"), F.size("ranks").alias("l")).groupBy("r").agg(F.sum("l").alias("cells")).agg(F.max("cells").alias("m")).first()["m"]
    if (largest or 0) > budget:
        return None
    dealt = held.select(F.array("r").alias("suffix"), "ranks", "weight").repartition(n, "suffix").sortWithinPartitions("suffix")
    return dealt.mapInArrow(_kernel("closed", s, kernels.Options(), max_len), SCHEMA)
