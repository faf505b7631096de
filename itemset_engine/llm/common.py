"""What the text operators share."""

from __future__ import annotations

import contextlib
import ctypes
import functools
import gc
from collections.abc import Callable, Iterable, Iterator

import pyarrow as pa
import pyarrow.compute
from pyspark.sql import Column, DataFrame, SparkSession, Window
from pyspark.sql import functions as F

from itemset_engine.plans import ordering, storage

#: A word is a run of code points other than blank, tab, LF, VT, FF and CR.
WORD = r"[^\x20\x09-\x0D]+"
BLANKS = r"[\x20\x09-\x0D]+"
BLANK_CHARS = " \t\n\x0b\f\r"


def documents(spark: SparkSession, sf_dir: str) -> DataFrame:
    return spark.read.parquet(f"{sf_dir}/documents.parquet")


def text_of(col: str = "text") -> Column:
    return F.coalesce(F.col(col), F.lit(""))


def words_of(text: Column) -> Column:
    """The words of a non-null text as an array without nulls.

    Splitting is cheaper than extracting; a blank start or end gives one empty string each,
    which the caller's trimming avoids.
    """
    bare = F.trim(text, F.lit(BLANK_CHARS))
    return F.when(bare == "", F.array().cast("array<string>")).otherwise(F.split(bare, BLANKS))


def row_key(id_col: str = "doc_id", source_col: str | None = "source") -> tuple[Column, Column]:
    """128 bits, never null, that tell rows apart by id, source and text; null differs from every value."""
    parts = [F.col(id_col), *([F.col(source_col)] if source_col else []), F.col("text")]
    nulls = [p.isNull() for p in parts]
    return F.xxhash64(*parts, *nulls), F.xxhash64(F.lit(1), *nulls, *reversed(parts))


def fresh(df: DataFrame, *names: str) -> list[str]:
    """Names based on ``names`` that no column of ``df`` has (Spark compares without case)."""
    taken, out = {c.lower() for c in df.columns}, []
    for name in names:
        while name.lower() in taken:
            name += "_"
        taken.add(name.lower())
        out.append(name)
    return out


def keyed(df: DataFrame, *names: str, source_col: str | None = "source") -> tuple[DataFrame, str, str]:
    """``df`` with its row keys under two new names, which are returned, too."""
    a, b = fresh(df, *(names or ("row_k1", "row_k2")))
    k1, k2 = row_key(source_col=source_col)
    return df.withColumns({a: k1, b: k2}), a, b


def columns(df: DataFrame) -> list[Column]:
    """References to all columns of ``df``, whatever their names hold."""
    return [F.col(f"`{c}`") for c in df.columns]


def numbered_repeats(rows: DataFrame, keys: list[str], name: str) -> DataFrame:
    """Add ``name``, the 1-based number of each row among those equal in ``keys``; which row gets which doesn't matter.

    A group is numbered where its rows stand, one input partition at a time, and the partitions' counts are
    added up, so that no task holds a group that is a large share of all rows.
    """
    part, before = fresh(rows, "repeat_part", "repeat_before")
    rows = storage.stage(rows.withColumn(part, F.spark_partition_id()), "repeats")
    counts = rows.groupBy(*keys, part).agg(F.count("*").alias("n"))
    offsets = ordering.bucket_offsets(counts, part, {"n": before}, tuple(keys))
    there = [F.col(f"r.{k}").eqNullSafe(F.col(f"o.{k}")) for k in [*keys, part]]
    on = there[0]
    for t in there[1:]:
        on = on & t
    own = F.row_number().over(Window.partitionBy(*keys, part).orderBy(F.lit(0)))
    joined = rows.withColumn(name, own).alias("r").join(offsets.alias("o"), on)
    return joined.select(*(F.col(f"r.`{c}`") for c in rows.columns if c != part), (F.col(f"r.`{name}`") + F.col(f"o.{before}")).cast("long").alias(name))


def side(rows: DataFrame, label: str, most_rows: int = 400_000) -> DataFrame:
    """``rows`` (a few numbers each) written out for a join: broadcast up to ``most_rows``, and joined by shuffle beyond."""
    staged = storage.stage(rows, label)
    return F.broadcast(staged) if staged.count() <= most_rows else staged


def slices(batches: Iterable[pa.RecordBatch], column: str, most_chars: int = 8_000_000) -> Iterable[tuple[pa.RecordBatch, list]]:
    """Arrow batches cut so that the texts made into Python strings at once stay small."""
    for batch in batches:
        col = batch.column(batch.schema.get_field_index(column))
        ends, start, size = [], 0, 0
        for i, n in enumerate(pa.compute.binary_length(col).to_pylist()):
            if size and size + (n or 0) > most_chars:
                ends.append((start, i))
                start, size = i, 0
            size += n or 0
        if batch.num_rows > start:
            ends.append((start, batch.num_rows))
        for a, b in ends:
            yield batch.slice(a, b - a), col.slice(a, b - a).to_pylist()


def free_memory() -> None:
    """Give what is no longer used back to the system."""
    gc.collect()
    pa.default_memory_pool().release_unused()
    with contextlib.suppress(OSError, AttributeError):  # a C library without it
        ctypes.CDLL(None).malloc_trim(0)


def freeing(run: Callable[[Iterator[pa.RecordBatch]], Iterator[pa.RecordBatch]], last: Callable[[], None] | None = None):
    """The Arrow kernel ``run``, with ``last`` called and memory freed when a task ends: Python workers outlive tasks, and idle ones add up."""

    @functools.wraps(run)
    def freed(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        try:
            yield from run(batches)
        finally:
            if last:
                last()
            free_memory()

    return freed
