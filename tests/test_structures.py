import pytest

from itemset_engine.operators import lists, mining, tiling
from itemset_engine.plans import ablation, measures
from itemset_engine.sources import workloads


def test_wavefront_schedule(spark):
    given = spark.createDataFrame([(0, 3), (1, 1), (2, 2), (3, 0), (4, 5)], "list_id long, length long")
    got = {}
    for r in lists.wavefront_schedule(given, 2).collect():
        got.setdefault(r["wave"], set()).add((r["list_id"], r["pos"]))
        assert r["late"] == (r["pos"] > 2)
    assert got[-2] == {(0, 0)} and got[-1] == {(0, 1), (1, 0)} and got[0] == {(0, 2), (2, 0)} and got[1] == {(2, 1)}


@pytest.mark.parametrize("lookahead", [0, 1, 2, 5])
def test_wavefront_traversal_gives_every_list_whole(lookahead):
    given = [[1, 2, 3], [], [4], [5, 6], list(range(9))]
    assert [x for _, x in lists.wavefront_traverse(given, lookahead)] == given


def test_pipeline_keeps_order():
    assert list(lists.pipeline(range(7), lambda x: x * x, depth=3)) == [x * x for x in range(7)]


def test_chunks(spark):
    df = spark.createDataFrame([(1, p, f"v{p}") for p in range(5)], "l int, p int, v string")
    assert sorted((r["block"], r["items"]) for r in lists.chunk_list(df, "l", "p", "v", 2).collect()) == [(0, ["v0", "v1"]), (1, ["v2", "v3"]), (2, ["v4"])]


def test_tile_rows():
    assert tiling.tile_rows_for(16 * 1024, 10) == 186
    assert tiling.tile_rows_for(1, 1000) == 1


def test_ablation_grid(spark):
    db = workloads.table1(spark).cache()
    runs = ablation.keep_runs(ablation.grid(spark, {"table1": (lambda: db, 2, None)}, ["bitmap"], repeats=1))
    assert {r["bar"] for r in runs.collect()} == {"baseline", "lex", "wide", "all"}
    assert {r["n_itemsets"] for r in runs.collect()} == {14}
    assert ablation.speedup(runs).where("bar = 'baseline'").first()["speedup"] == 1
    s = ablation.summary(runs).first()
    assert s["best"] >= max(s["single"], s["all"])
    assert ablation.interaction(runs).count() == 1 and ablation.table(runs).count() == 1 and ablation.fastest_untuned(runs).count() == 1


def test_time_shares_and_preparation(spark):
    db = workloads.table1(spark)
    for algo, step in (("occurrence", "frequency"), ("bitmap", "and_count"), ("prefix_tree", "build")):
        work = mining.run(db, mining.resolve(db, 1, algo, "all"), profile=True)[1]
        shares = {r["step"]: r["share"] for r in measures.time_shares(work).collect()}
        assert 0 < shares[step] <= 1
    assert ablation.preparation(lambda: db, 2, True) > 0


def test_result_diff_sees_differences(spark):
    a = spark.createDataFrame([(1,), (1,)], "x int")
    b = spark.createDataFrame([(1,)], "x int")
    assert [(r["side"], r["rows"]) for r in measures.result_diff(a, b).collect()] == [("first", 1), ("second", 0)]
