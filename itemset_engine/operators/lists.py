"""Lists in blocks, compacted counters, and wave-front traversal of arrays of short lists."""

from __future__ import annotations

from collections import deque
from collections.abc import Callable, Iterable, Iterator
from concurrent.futures import Future, ThreadPoolExecutor

from pyspark.sql import DataFrame
from pyspark.sql import functions as F


def chunk_list(df: DataFrame, list_id: str, pos: str, value: str, size: int = 16) -> DataFrame:
    """(list_id, block, items): consecutive elements of each list in arrays of ``size``."""
    block = F.expr(f"{pos} div {size}")
    cells = df.select(F.col(list_id).alias("list_id"), block.alias("block"), F.struct(F.col(pos).alias("pos"), F.col(value).alias("value")).alias("cell"))
    return cells.groupBy("list_id", "block").agg(F.transform(F.array_sort(F.collect_list("cell")), lambda c: c["value"]).alias("items"))


def counter_vector(encoded: DataFrame, width: int) -> DataFrame:
    """One row, counters ARRAY<BIGINT> by rank: the frequencies in one place."""
    counts = encoded.select("weight", F.explode("ranks").alias("r")).groupBy("r").agg(F.sum("weight").alias("c"))
    entries = counts.agg(F.map_from_entries(F.collect_list(F.struct("r", "c"))).alias("m"))  # ``width`` entries at most
    return entries.select(F.transform(F.sequence(F.lit(0), F.lit(width - 1)), lambda k: F.coalesce(F.element_at("m", k), F.lit(0).cast("long"))).alias("counters"))


def materialise(level: DataFrame, path: str, partitions: int) -> DataFrame:
    """A projection copied together by suffix and stored, for later reads."""
    level.repartition(partitions, "suffix").sortWithinPartitions("suffix").write.parquet(path)
    return level.sparkSession.read.schema(level.schema).parquet(path)


def wavefront_schedule(lists: DataFrame, lookahead: int = 2) -> DataFrame:
    """(wave, list_id, pos, late) for lists (list_id 0.., length).

    List i is traversed in wave i.  Its element p is fetched in wave i + p - lookahead, one element of
    each of several lists per wave, so every address fetched was loaded a wave earlier.  An
    element is late if it is fetched after its list's turn.  Negative waves are the prologue.
    """
    cells = lists.where("length > 0").select("list_id", F.explode(F.sequence(F.lit(0), F.col("length").cast("int") - 1)).alias("pos"))
    wave = F.col("list_id") + F.col("pos") - lookahead
    return cells.select(wave.alias("wave"), "list_id", "pos", (wave > F.col("list_id")).alias("late"))


def wavefront_traverse(lists: list[list], lookahead: int = 2) -> Iterator[tuple[int, list]]:
    """(list number, elements) in order; elements are fetched by the schedule, late ones at their list's turn."""
    fetched: list[list] = [[] for _ in lists]
    for wave in range(-lookahead, len(lists)):
        for i in range(max(0, wave), min(len(lists), wave + lookahead + 1)):
            p = wave - i + lookahead
            if p < len(lists[i]):
                fetched[i].append(lists[i][p])
        if wave >= 0:
            fetched[wave] += lists[wave][len(fetched[wave]) :]
            yield wave, fetched[wave]
            fetched[wave] = []


def pipeline(groups: Iterable, load: Callable, depth: int = 1) -> Iterator:
    """Results of ``load`` for each group in order, up to ``depth`` of them loading while one is used."""
    with ThreadPoolExecutor(max_workers=max(1, depth)) as pool:
        ahead: deque[Future] = deque()
        for g in groups:
            ahead.append(pool.submit(load, g))
            if len(ahead) > depth:
                yield ahead.popleft().result()
        while ahead:
            yield ahead.popleft().result()
