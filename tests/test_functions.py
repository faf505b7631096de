import random

import numpy as np
import pytest
from pyspark.sql import functions as F

from itemset_engine.functions import codec, sqlapi, wordops

WORDS = [0, -1, 1, -(2**63), 2**63 - 1, 0x5555555555555555, -(2**62), 255]


@pytest.mark.parametrize("method", wordops.METHODS)
def test_popcount_methods_agree(spark, method):
    rng = random.Random(1)
    words = WORDS + [rng.getrandbits(64) - 2**63 for _ in range(50)]
    expected = [bin(w & (2**64 - 1)).count("1") for w in words]
    assert wordops.popcount_np(np.array(words, np.int64).view(np.uint64), method).tolist() == expected
    rows = spark.createDataFrame([(i, w) for i, w in enumerate(words)], "i int, w long").select("i", wordops.popcount_word(F.col("w"), method).alias("n")).orderBy("i").collect()
    assert [r["n"] for r in rows] == expected


def test_pad_words_edges():
    for n in (1, 63, 64, 65, 128):
        w = wordops.pad_words(np.ones((1, n), np.uint8))
        assert w.shape == (1, -(-n // 64))
        assert int(np.bitwise_count(w).sum()) == n


@pytest.mark.parametrize("ranks", [[], [0], [253], [254], [255], [0, 255, 256, 70_000, 70_001], list(range(300))])
def test_codec_round_trip(ranks):
    data = codec.encode_ranks(ranks)
    assert codec.decode_ranks(data) == ranks
    steps = [b - a for a, b in zip([-1, *ranks], ranks)]
    assert len(data) == sum(1 if d < 255 else 5 for d in steps)


def test_codec_rejects_paths_that_do_not_ascend():
    with pytest.raises(ValueError):
        codec.encode_ranks([3, 3])


def test_sql_functions(spark):
    sqlapi.register(spark)
    assert spark.sql("select popcount_words(array(3L, -1L)) as n").first()["n"] == 66
    assert spark.sql("select and_words(array(6L), array(3L)) as w").first()["w"] == [2]
    assert spark.sql("select decode_path(encode_path(array(1, 400))) as p").first()["p"] == [1, 400]
    assert spark.sql("select merge_counts(v) as v from values (array(1L, 2L)), (array(1L)) as t(v)").first()["v"] == [2, 2]
    assert sorted(r[0] for r in spark.sql("select * from subsets_of(array('b', 'a', 'c'), 2)").collect()) == ["a|b", "a|c", "b|c"]
    spark.createDataFrame([(0, list("acf")), (0, list("bcf")), (0, list("acf")), (0, list("de")), (0, list("abcdef"))], "g int, items array<string>").createOrReplaceTempView("t1")
    got = spark.sql("select * from frequent_itemsets(table(select * from t1) partition by (g), 2)").collect()
    assert len(got) == 14
