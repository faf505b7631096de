"""Sinks for results and for layouts."""

from __future__ import annotations

from pyspark.sql import DataFrame


def write(df: DataFrame, path: str, fmt: str = "parquet", partition_by: list[str] | None = None, mode: str = "errorifexists") -> None:
    writer = df.write.format(fmt).mode(mode)
    (writer.partitionBy(*partition_by) if partition_by else writer).save(path)


def write_bucketed(df: DataFrame, table: str, by: str, buckets: int, mode: str = "errorifexists") -> None:
    """A table bucketed by ``by``, so that later joins on it need no shuffle."""
    df.write.mode(mode).bucketBy(buckets, by).sortBy(by).saveAsTable(table)


def write_layout(ordered: DataFrame, path: str, partitions: int, rows_per_file: int = 1_000_000) -> None:
    """Rows of a layout (pos, ...) in order: range partitions, sorted, so that readers prune files by pos and first_rank."""
    from pyspark.sql import functions as F

    cut = ordered.withColumn("first_rank", F.get("ranks", F.lit(0))).repartitionByRange(partitions, "pos").sortWithinPartitions("pos")
    cut.write.option("maxRecordsPerFile", rows_per_file).parquet(path)


def discard(df: DataFrame) -> None:
    """Run a query to its end and keep nothing, for timing."""
    df.write.format("noop").mode("overwrite").save()
