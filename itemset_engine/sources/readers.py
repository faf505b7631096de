"""Sources: tables, basket text files, long-form files, literals; and item builders for columns."""

from __future__ import annotations

from pyspark.sql import Column, DataFrame, SparkSession
from pyspark.sql import functions as F

from itemset_engine.operators import model
from itemset_engine.plans import ordering


def table(spark: SparkSession, sf_dir: str, name: str) -> DataFrame:
    return spark.read.parquet(f"{sf_dir}/{name}.parquet")


def literal(spark: SparkSession, rows: list[tuple]) -> DataFrame:
    """(tid, items) from Python lists."""
    return model.from_arrays(spark.createDataFrame([(t, list(i)) for t, i in rows], "tid long, items array<string>"))


def read_baskets_text(spark: SparkSession, path: str) -> DataFrame:
    """One transaction per line, items between blanks; ids follow file name and position."""
    lines = spark.read.text(path).select("value", F.monotonically_increasing_id().alias("at"))
    items = F.filter(F.split(F.trim("value"), r"\s+"), lambda x: x != "")
    rows = lines.select("at", items.alias("items"))
    return model.from_arrays(ordering.with_row_number(rows, [F.col("at").asc()], "tid"))


def read_long(spark: SparkSession, path: str, fmt: str = "parquet", schema: str = "tid long, item string", **options) -> DataFrame:
    return model.baskets(spark.read.format(fmt).schema(schema).options(**options).load(path))


def attr_items(*cols: str) -> Column:
    """One item name=value per column; null values give none."""
    return F.array_compact(F.array(*(F.when(F.col(c).isNotNull(), F.concat(F.lit(f"{c}="), F.col(c).cast("string"))) for c in cols)))


def bucket_item(name: str, col: str, width: float) -> Column:
    return F.concat(F.lit(f"{name}="), F.floor(F.col(col) / width).cast("string"))


def percent_item(name: str, col: str) -> Column:
    return F.concat(F.lit(f"{name}="), F.round(F.col(col) * 100).cast("int").cast("string"))


def date_item(name: str, col: str, part: str = "year") -> Column:
    return F.concat(F.lit(f"{name}="), F.date_part(F.lit(part), F.col(col)).cast("int").cast("string"))


def token_items(col: Column) -> Column:
    """The different lower-case words of a text."""
    return F.array_distinct(F.regexp_extract_all(F.lower(F.coalesce(col, F.lit(""))), F.lit("([a-zà-ÿ]+)"), F.lit(1)))


def json_item(prefix: str, col: str, key: str) -> Column:
    return F.concat(F.col(prefix), F.lit(":"), F.from_json(col, f"{key} int")[key].cast("string"))


def vector_items(col: str, least: float) -> Column:
    """Numbers of the dimensions above ``least``, as text."""
    hit = F.transform(col, lambda x, i: F.when(x > least, F.concat(F.lit("d"), i.cast("string"))))
    return F.array_compact(hit)


def strip_tags(col: str) -> Column:
    return F.regexp_replace(col, "<[^>]*>", " ")
