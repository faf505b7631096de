"""Global order without a single-partition window.

Rows are cut into range buckets by approximate quantiles of the ordering column.  Everything that
crosses buckets (offsets of row numbers or running sums) needs one small row per bucket; all else
happens inside a bucket.  ``MAX_BUCKETS`` bounds that table, not the data: beyond it buckets grow, and
whoever sorts or streams a bucket does so in bounded memory.
"""

from __future__ import annotations

import itertools
from collections import Counter
from dataclasses import dataclass, field

from pyspark.sql import Column, DataFrame, Window
from pyspark.sql import functions as F

from itemset_engine.plans import storage

MAX_BUCKETS = 100_000
#: Low bits of a second key that tell equal rows apart.
PLACE_BITS = 20


def second_key(*ties: Column | str) -> Column:
    """A BIGINT that orders rows with equal first keys by a hash of ``ties``, and rows equal in these, too, by where they stand."""
    low = (1 << PLACE_BITS) - 1
    return F.xxhash64(*ties).bitwiseAND(F.lit(~low)).bitwiseOR(F.xxhash64(F.monotonically_increasing_id()).bitwiseAND(F.lit(low)))


@dataclass(frozen=True)
class Cuts:
    """Range buckets of a column, null last.

    Bucket 0 lies below ``starts[0]``, bucket k + 1 begins with ``starts[k]``.  A value (or null) that alone
    fills more than a bucket is cut again by a second key: ``inner`` holds its bucket's cut points.
    """

    kind: str
    starts: tuple = ()
    inner: dict[int, tuple] = field(default_factory=dict)

    @property
    def null_bucket(self) -> int:
        return len(self.starts) + 1

    @property
    def before(self) -> list[int]:
        """Number of the first part of each bucket, then of all parts."""
        return list(itertools.accumulate((1 + len(self.inner.get(k, ())) for k in range(self.null_bucket + 1)), initial=0))

    @property
    def total(self) -> int:
        return self.before[-1]


def _table(values, kind: str) -> Column:
    """An array literal made from one string: a plan node, however many values."""
    if not values:
        return F.array().cast(f"array<{kind}>")
    return F.split(F.lit(",".join(map(str, values))), ",").cast(f"array<{kind}>")


def _at_or_below(table: Column, n: int, value: Column) -> Column:
    """How many of the ascending ``table``'s values, ``n`` at most, are at or below ``value``; by binary search."""
    if not n:
        return F.lit(0)
    steps = [1 << k for k in reversed(range(n.bit_length()))]
    reach = lambda low, s: F.coalesce(F.get(table, low + s - F.lit(1)) <= value, F.lit(False))
    return F.aggregate(F.lit(steps), F.lit(0), lambda low, s: F.when(reach(low, s), low + s).otherwise(low))


def range_cuts(df: DataFrame, col: str, key: Column, rows_per_bucket: int, most: int = MAX_BUCKETS) -> Cuts:
    """Cuts of ``col`` (a number) with about ``rows_per_bucket`` rows each; ``key`` is the second key of its frequent values."""
    kind = df.schema[col].dataType.simpleString()
    counts = df.agg(F.count("*").alias("n"), F.count(col).alias("there")).first()
    parts = lambda n: min(most, max(1, -(-n // rows_per_bucket)))
    buckets, nulls = parts(counts["there"]), parts(counts["n"] - counts["there"])
    fine = lambda n: max(10_000, 4 * n)
    values = []
    if buckets > 1:
        values = df.agg(F.percentile_approx(col, [k / buckets for k in range(1, buckets)], fine(buckets)).alias("v")).first()["v"] or []
    often = {v: c + 1 for v, c in Counter(values).items() if c > 1} if kind in ("tinyint", "smallint", "int", "bigint") else {}
    starts, inner_of = set(values), {}
    if often or nulls > 1:
        grid = max([nulls, *often.values()])
        held = F.col(col).isin(list(often)) | F.col(col).isNull() if often else F.col(col).isNull()
        cut_at = F.percentile_approx("__key", [k / grid for k in range(1, grid)], fine(grid))
        keyed = df.where(held).select(F.col(col).alias("__v"), key.alias("__key"))
        for row in keyed.groupBy("__v").agg(cut_at.alias("at")).collect():  # at most a row for each bucket
            n = nulls if row["__v"] is None else often[row["__v"]]
            inner_of[row["__v"]] = tuple(sorted({row["at"][max(0, round(k * grid / n) - 1)] for k in range(1, n)}))
        starts |= {v + 1 for v in inner_of if v is not None}
    ordered = tuple(sorted(starts))
    place = {v: k + 1 for k, v in enumerate(ordered)} | {None: len(ordered) + 1}
    return Cuts(kind, ordered, {place[v]: at for v, at in inner_of.items() if at})


def bucket_of(cuts: Cuts, value: Column, key: Column) -> Column:
    """The number of a row's part, a BIGINT that ascends with (value, key), null last."""
    bucket = F.when(value.isNull(), F.lit(cuts.null_bucket)).otherwise(_at_or_below(_table(cuts.starts, cuts.kind), len(cuts.starts), value))
    if not cuts.inner:
        return bucket.cast("long")
    longest = max(map(len, cuts.inner.values()))
    first = F.get(_table(cuts.before, "bigint"), bucket)
    inside = F.lit(0)
    for k, at in cuts.inner.items() if len(cuts.inner) <= 64 else ():
        inside = F.when(bucket == k, _at_or_below(_table(at, "bigint"), len(at), key)).otherwise(inside)
    if len(cuts.inner) > 64:  # one table instead of a branch for each
        flat, ends, sizes = [], [], []
        for k in range(cuts.null_bucket + 1):
            at = cuts.inner.get(k, ())
            ends.append(len(flat) + 1)
            sizes.append(len(at))
            flat += at
        n = F.get(_table(sizes, "int"), bucket)
        own = F.slice(_table(flat, "bigint"), F.get(_table(ends, "int"), bucket), n)
        inside = F.when(n == 0, 0).otherwise(_at_or_below(own, longest, key))
    return (first + inside).cast("long")


def bucket_offsets(totals: DataFrame, bucket: str, sums: dict[str, str], by: tuple[str, ...] = ()) -> DataFrame:
    """Exclusive prefix sums of the columns ``sums`` (total -> offset name) over ``bucket``.

    ``totals`` holds one row per bucket, a few times ``MAX_BUCKETS`` at most for each value of ``by``.
    """
    w = Window.partitionBy(*by).orderBy(bucket).rowsBetween(Window.unboundedPreceding, -1)
    keep = [*by, bucket]
    return totals.select(*keep, *(F.coalesce(F.sum(c).over(w), F.lit(0)).alias(name) for c, name in sums.items()))


def number_ranged(ranged: DataFrame, order: list, name: str, label: str) -> DataFrame:
    """Positions ``name`` for rows that are range-partitioned by ``order``: written once, then offset by partition counts."""
    parts = storage.stage(ranged.withColumn("__part", F.spark_partition_id()), label)
    offsets = bucket_offsets(parts.groupBy("__part").agg(F.count("*").alias("__n")), "__part", {"__n": "__before"})
    w = Window.partitionBy("__part").orderBy(*order)
    return (
        parts.withColumn("__in", F.row_number().over(w) - 1)
        .join(F.broadcast(offsets), "__part")  # one row per shuffle partition
        .withColumn(name, (F.col("__before") + F.col("__in")).cast("long"))
        .drop("__part", "__before", "__in")
    )


def with_row_number(df: DataFrame, order: list[Column], name: str, rows_per_bucket: int = 200_000) -> DataFrame:
    """Add ``name``: the 0-based global position by ``order``, whose columns may be of any type, as BIGINT.

    Spark samples whole sort keys for its ranges, so neither equal first columns nor texts with a long
    common start meet in one task.
    """
    n = min(MAX_BUCKETS, max(int(df.sparkSession.conf.get("spark.sql.shuffle.partitions")), -(-df.count() // rows_per_bucket)))
    return number_ranged(df.repartitionByRange(n, *order), order, name, "numbered")
