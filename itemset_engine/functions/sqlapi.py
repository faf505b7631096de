"""The engine from SQL: scalar functions, table functions and views."""

from __future__ import annotations

import itertools

import pandas as pd
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F
from pyspark.sql import types as T

from itemset_engine.functions import codec, wordops
from itemset_engine.plans import storage


@F.pandas_udf(T.LongType())
def popcount_words(words: pd.Series) -> pd.Series:
    import numpy as np

    return words.map(lambda w: int(wordops.popcount_np(np.asarray(w, np.int64).view(np.uint64)).sum()))


@F.pandas_udf(T.ArrayType(T.LongType()))
def and_words(a: pd.Series, b: pd.Series) -> pd.Series:
    import numpy as np

    return pd.Series([np.bitwise_and(np.asarray(x, np.int64), np.asarray(y, np.int64)).tolist() for x, y in zip(a, b)])


@F.pandas_udf(T.ArrayType(T.LongType()))
def merge_counts(vectors: pd.Series) -> list:
    """Grouped aggregate: the sum of count vectors of any lengths."""
    import numpy as np

    out = np.zeros(max((len(v) for v in vectors), default=0), np.int64)
    for v in vectors:
        out[: len(v)] += np.asarray(v, np.int64)
    return out.tolist()


class FrequentItemsets:
    """SELECT * FROM frequent_itemsets(TABLE(t) PARTITION BY (g), s): t has g first and then items ARRAY<STRING>."""

    def __init__(self):
        self.rows: list[list[str]] = []
        self.support = 1

    def eval(self, row, support: int):
        self.rows.append(sorted({x for x in (row["items"] or []) if x is not None}))
        self.support = support

    def terminate(self):
        from itemset_engine.operators import kernels

        items = sorted({x for r in self.rows for x in r})
        rank = {x: k for k, x in enumerate(items)}
        db = kernels.merge_equal(kernels.Rows.of([[rank[x] for x in r] for r in self.rows]))
        for found, support in kernels.mine_occurrence(db, self.support, kernels.Options(), 10**9, kernels.Work()):
            yield "|".join(sorted(items[k] for k in found)), len(found), support


class SubsetsOf:
    """SELECT * FROM subsets_of(array(...), k): all subsets of k items, as text."""

    def eval(self, items: list[str], k: int):
        for c in itertools.combinations(sorted(set(items)), k):
            yield ("|".join(c),)


def register(spark: SparkSession) -> None:
    """Make the functions known to SQL in this session."""
    storage.ship_package(spark)
    for name, f in (("popcount_words", popcount_words), ("and_words", and_words), ("merge_counts", merge_counts), ("encode_path", codec.encode_path), ("decode_path", codec.decode_path)):
        spark.udf.register(name, f)
    spark.udtf.register("frequent_itemsets", F.udtf(FrequentItemsets, returnType="itemset string, len int, support long"))
    spark.udtf.register("subsets_of", F.udtf(SubsetsOf, returnType="subset string"))


def view_baskets(name: str, db: DataFrame) -> None:
    db.createOrReplaceTempView(f"baskets_{name}")


def view_itemsets(name: str, itemsets: DataFrame) -> None:
    itemsets.createOrReplaceTempView(f"itemsets_{name}")
