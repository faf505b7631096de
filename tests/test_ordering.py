"""Range buckets and positions against plain sorting, with frequent values, nulls and repeated rows."""

import random

import pytest
from pyspark.sql import functions as F

from itemset_engine.operators import mining, model
from itemset_engine.plans import ordering


@pytest.mark.parametrize("rows_per_bucket", [1, 7, 50, 10_000])
def test_buckets_ascend_with_value_and_second_key(spark, rows_per_bucket):
    rng = random.Random(3)
    values = [None] * 90 + [5] * 200 + [2**60 + 3] * 40 + [rng.randint(-(2**62), 2**62) for _ in range(100)] + list(range(20))
    rng.shuffle(values)
    df = spark.createDataFrame([(v, rng.choice(["same", f"t{i}"])) for i, v in enumerate(values)], "v long, t string").repartition(3).withColumn("k", ordering.second_key("t"))
    cuts = ordering.range_cuts(df, "v", F.col("k"), rows_per_bucket)
    rows = df.withColumn("b", ordering.bucket_of(cuts, F.col("v"), F.col("k"))).collect()
    ordered = sorted(rows, key=lambda r: (r["v"] is None, r["v"] or 0, r["k"]))
    assert [r["b"] for r in ordered] == sorted(r["b"] for r in rows)
    assert all(0 <= r["b"] < cuts.total for r in rows)
    if rows_per_bucket == 7:  # neither null, 5 nor equal rows with them keep to one bucket
        for v in (None, 5):
            assert len({r["b"] for r in rows if r["v"] == v}) >= 5
            sizes = {}
            for r in rows:
                sizes[r["b"]] = sizes.get(r["b"], 0) + 1
            assert max(sizes.values()) <= 45


def test_row_numbers_with_equal_starts(spark):
    texts = [None, ""] + [f"https://example.org/{i:05d}" for i in range(500)]
    df = spark.createDataFrame([(t,) for t in texts], "t string").repartition(4)
    got = {r["t"]: r["n"] for r in ordering.with_row_number(df, [F.col("t").asc_nulls_last()], "n", 50).collect()}
    assert got == {t: i for i, t in enumerate(sorted(texts, key=lambda t: (t is None, t or "")))}


@pytest.mark.parametrize("extra", [0, 400])
def test_repeated_and_null_ids_are_transactions_of_their_own(spark, extra, monkeypatch):
    """The same law whether the alphabet is a literal, looked up or joined."""
    data = [(1, ["a", "b"]), (1, ["a", "c"]), (None, ["b", None, "b"]), (None, ["c"]), (2, []), (2, None)] + [(9, [f"x{i:03d}"]) for i in range(extra)]
    db = model.from_arrays(spark.createDataFrame(data, "tid long, items array<string>"))
    expected = {("a", 2), ("b", 2), ("c", 2), ("ab", 1), ("ac", 1)}
    for most in (model.BROADCAST_ITEMS, 300):
        monkeypatch.setattr(model, "BROADCAST_ITEMS", most)
        got = {("".join(r["items"]), r["support"]) for r in mining.mine(db, 1, "occurrence", "none").collect()}
        assert {x for x in got if "x" not in x[0]} == expected and len(got) == 5 + extra
