import duckdb

import __spark_entry__ as entry
from itemset_engine.llm import line_dedup

LINE = "one two three four five six seven eight"


def test_single_long_lines_go_and_short_ones_need_a_window(spark):
    docs = [(1, f"a\n{LINE}\nb"), (2, f"c\n{LINE}\nd\nshort line"), (3, LINE), (4, "e\nshort line\nf"), (5, "g\nshort line\nf"), (6, None)]
    df = spark.createDataFrame([(i, t, "s") for i, t in docs], "doc_id long, text string, source string")
    got = {r["doc_id"]: r["text"] for r in line_dedup.dedup_lines(df, alone=line_dedup.ALONE).collect()}
    assert got == {1: docs[0][1], 2: "c\nd\nshort line", 3: "", 4: docs[3][1], 5: "g", 6: None}


def test_query_against_sql_and_more_than_windows(spark, small):
    name = "op5_single_lines"
    db = duckdb.connect()
    db.execute(f"create view documents as select * from '{small}/documents.parquet'")
    expected = sorted(db.execute(entry.oracle_sql()[name]).fetchall())
    got = sorted(tuple(r) for r in entry.queries()[name](spark, small).collect())
    assert got == expected
    assert sum(r[2] for r in got) > db.execute(f"select sum(n_removed) from ({line_dedup.ORACLE_SQL})").fetchone()[0]
