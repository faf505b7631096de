"""Registered queries against their SQL at the smallest size: a sample of every kind; all of them run in the driver's check."""

import math

import pytest

import __spark_entry__ as entry

duckdb = pytest.importorskip("duckdb")
TABLES = "region nation customer supplier part orders lineitem events documents embeddings pages benchmark labels conversations".split()
NAMES = [
    "item_rank_order_brand", "lex_order_order_brand", "discontinuity_lex_customer_brand", "clustering_natural_order_brand", "itemsets_order_brand_levelwise", "itemsets_all_occurrence", "itemsets_all_bitmap",
    "itemsets_all_prefix_tree", "itemsets_resharded_order_brand", "itemsets_line_attr", "closed_order_brand", "maximal_line_attr", "rules_geo_profile", "cofreq_tiled_64_order_brand", "dedup_line_attr_bucket_aggregated",
    "vertical_popcount_arith", "words_skipped_lex_order_brand", "tree_nodes_sorted_order_brand", "conditional_base_pointers_order_brand", "superlevels_stats_order_brand", "delta_codec_stats_order_part", "delta_codec_round_trip_order_part", "cube_line_attr",
    "profile_doc_words", "advisor", "window_pairs_events",
]


def norm(v):
    return None if isinstance(v, float) and math.isnan(v) else round(v, 6) if isinstance(v, float) else v


@pytest.mark.parametrize("name", NAMES)
def test_same_as_sql(spark, small, name):
    df = entry.queries()[name](spark, small)
    cols = sorted(df.columns)
    got = sorted(str([norm(r[c]) for c in cols]) for r in df.collect())
    db = duckdb.connect()
    for t in TABLES:
        db.execute(f"create view {t} as select * from '{small}/{t}.parquet'")
    result = db.execute(entry.oracle_sql()[name])
    names = [x[0] for x in result.description]
    assert sorted(names) == cols
    assert got == sorted(str([norm(r[names.index(c)]) for c in cols]) for r in result.fetchall())


def test_applicable_patterns_run_on_a_given_table(spark, small):
    test_same_as_sql(spark, small, "pattern_applicability")
    assert all((r["n_itemsets"] or 0) > 0 for r in entry.queries()["pattern_applicability"](spark, small).collect() if r["status"] == "y")


def test_no_query_of_constants_alone():
    assert "pattern_catalogue" not in entry.queries()


def test_superlevels_come_from_given_tables(spark, small):
    assert "superlevels_stats_table1" not in entry.queries()  # literals
    test_same_as_sql(spark, small, "superlevels_stats_geo_profile")


@pytest.mark.parametrize("method", ["insert", "relational", "sorted"])
def test_trees_come_from_given_tables(spark, small, method):
    assert f"tree_nodes_{method}_table1" not in entry.queries()  # literals
    test_same_as_sql(spark, small, f"tree_nodes_{method}_geo_profile")


def test_entry(spark):
    assert entry.entry(spark).count() == 698


def test_every_oracle_has_a_query():
    assert entry.oracle_sql().keys() <= entry.queries().keys()
