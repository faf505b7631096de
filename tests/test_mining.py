"""The front: the worked example, every algorithm, modes, constraints, edge cases."""

import random

import pytest

from itemset_engine.operators import filters, layout, mining, model, project, relational, sharded, tree
from itemset_engine.plans import measures, patterns, storage, tuner
from itemset_engine.sources import readers, sinks, synthetic, workloads


def rows(df):
    return {("".join(r["items"]), r["support"]) for r in df.collect()}


def parse(text):
    return {(x[:-1], int(x[-1])) for x in text.split()}


ALL2 = parse("a3 b2 c4 d2 e2 f4 cf4 ac3 af3 bc2 bf2 de2 acf3 bcf2")
ALGOS = [a for a in mining.ALGORITHMS if a != "auto"]


@pytest.mark.parametrize("algo", ALGOS)
def test_worked_example(spark, algo):
    t = workloads.table1(spark)
    assert rows(mining.mine(t, 2, algo, "none")) == ALL2
    assert rows(mining.mine(t, 3, algo, "none", mode="closed")) == parse("cf4 acf3")


def test_modes_of_worked_example(spark):
    t = workloads.table1(spark)
    assert rows(mining.mine(t, 2, mode="closed")) == parse("cf4 acf3 bcf2 de2")
    assert {i for i, _ in rows(mining.mine(t, 2, mode="maximal"))} == {"acf", "bcf", "de"}
    assert rows(mining.mine(t, 4)) == parse("c4 f4 cf4")
    assert mining.mine(t, 1).count() == 63
    assert mining.mine(t, 1, mode="closed").count() == 5
    assert mining.mine(t, 1, mode="maximal").count() == 1


def test_closed_under_a_length_bound_is_cut_from_the_whole(spark):
    t = workloads.table1(spark)
    assert rows(mining.mine(t, 2, mode="closed", max_len=2)) == parse("cf4 de2")
    assert rows(mining.mine(t, 2, mode="maximal", max_len=2)) == parse("de2")


@pytest.mark.parametrize("db", ["empty", "blank", "one", "same", "long", "bar", "nulls"])
@pytest.mark.parametrize("algo", ["occurrence", "bitmap", "prefix_tree", "levelwise", "bitmap_levelwise", "partitioned"])
def test_edges(spark, algo, db):
    data = {
        "empty": ([], 1, set()), "blank": ([(0, [])], 1, set()), "one": ([(i, ["x"]) for i in range(3)], 2, {("x", 3)}),
        "same": ([(i, ["x", "y"]) for i in range(3)], 3, {("x", 3), ("y", 3), ("xy", 3)}),
        "long": ([(0, [f"{i:02d}" for i in range(70)])], 2, set()), "bar": ([(0, ["a|b"]), (1, ["a|b", "é"])], 1, {("a|b", 2), ("é", 1), ("a|bé", 1)}),
        "nulls": ([(0, ["a", None, "a"]), (1, None)], 1, {("a", 1)}),
    }
    given, s, expected = data[db]
    frame = model.from_arrays(spark.createDataFrame(given, "tid long, items array<string>"))
    assert rows(mining.mine(frame, s, algo, "none")) == expected


def test_text_of_items_is_escaped(spark):
    frame = readers.literal(spark, [(0, ["a|b"]), (1, ["c\\d"])])
    assert {r["itemset"] for r in model.as_text(mining.mine(frame, 1)).collect()} == {"a\\|b", "c\\\\d"}


def test_weights_add_up(spark):
    frame = spark.createDataFrame([("t", ["a", "b"], 2**40), ("u", ["a"], 5)], "tid string, items array<string>, weight long")
    for algo in ("occurrence", "bitmap", "prefix_tree"):
        assert rows(mining.mine(frame, 2, algo, "all")) == {("a", 2**40 + 5), ("b", 2**40), ("ab", 2**40)}


def test_random_databases_agree(spark):
    rng = random.Random(8)
    data = [(i, rng.sample("abcdefgh", rng.randint(0, 6))) for i in range(60)]
    frame = readers.literal(spark, data)
    expected = rows(mining.mine(frame, 4, "brute"))
    for algo in patterns.TUNED:
        for on in ("none", "all"):
            assert rows(mining.mine(frame, 4, algo, on, group_budget=15)) == expected  # over budget: projected deeper
    assert rows(mining.mine(frame, 4, "levelwise")) == expected
    doubled = readers.literal(spark, data + [(i + 100, x) for i, x in data])
    assert rows(mining.mine(doubled, 8)) == {(i, 2 * s) for i, s in expected}
    renamed = readers.literal(spark, [(99 - i, [x.upper() for x in items]) for i, items in data])
    assert rows(mining.mine(renamed, 4)) == {(i.upper(), s) for i, s in expected}
    sets = dict(expected)
    assert all("".join(sorted(set(i) - {x})) in sets for i in sets if len(i) > 1 for x in i)
    closed = dict(rows(mining.mine(frame, 4, mode="closed")))
    assert all(s == max(t for c, t in closed.items() if set(i) <= set(c)) for i, s in sets.items())


def test_options_and_validation(spark):
    t = workloads.table1(spark)
    assert rows(mining.mine(t, 0.4, relative=True)) == ALL2
    assert rows(mining.mine(t, 2, include=["a"])) == {x for x in ALL2 if "a" in x[0]}
    assert rows(mining.mine(t, 2, exclude=["a"])) == {x for x in ALL2 if "a" not in x[0]}
    assert rows(mining.mine(t, 2, min_len=3)) == {x for x in ALL2 if len(x[0]) > 2}
    for bad in ({"algo": "bitmap", "patterns": ["tile"]}, {"algo": "nothing"}, {"patterns": ["magic"], "algo": "bitmap"}, {"mode": "some"}):
        with pytest.raises(ValueError):
            mining.mine(t, 2, **bad)
    with pytest.raises(ValueError):
        mining.mine(t, 1.5, relative=True)
    assert "prefix_tree" in mining.resolve(t, 2, "prefix_tree", "all").explain()


def test_layout_of_worked_example(spark):
    t = workloads.table1(spark)
    d = model.build_dictionary(t, 2)
    assert [(r["item"], r["freq"]) for r in d.table.orderBy("rank").collect()] == [("c", 4), ("f", 4), ("a", 3), ("b", 2), ("d", 2), ("e", 2)]
    enc = storage.stage(model.encode(t, d), "t")
    lex = layout.lexicographic(enc)
    assert [(r["pos"], r["tid"]) for r in lex.orderBy("pos").collect()] == [(0, 0), (1, 2), (2, 4), (3, 1), (4, 3)]
    assert {r["rank"]: r["runs"] for r in measures.runs(layout.natural(enc)).collect()} == {0: 2, 1: 2, 2: 3, 3: 2, 4: 1, 5: 1}
    assert {r["rank"]: r["runs"] for r in measures.runs(lex).collect()} == {0: 1, 1: 1, 2: 1, 3: 1, 4: 2, 5: 2}
    assert {r["rank"]: (r["lo"], r["hi"]) for r in measures.range_fill(lex).collect()} == {0: (0, 3), 1: (0, 3), 2: (0, 2), 3: (2, 3), 4: (2, 4), 5: (2, 4)}
    # Cutting positions into short ranges doesn't change runs.
    assert {r["rank"]: r["runs"] for r in measures.runs(lex, cut=2).collect()} == {0: 1, 1: 1, 2: 1, 3: 1, 4: 2, 5: 2}
    by_head = layout.lexicographic(enc, prefix_ranks=1, partitions=3)
    assert [r["tid"] for r in by_head.orderBy("pos").collect()] == [0, 2, 4, 1, 3]
    assert layout.lexicographic(enc, scope="partition").count() == 5


def test_runs_are_bounded_by_rank(spark, small):
    db = workloads.order_brand(spark, small)
    d = model.build_dictionary(db, 8)
    found = measures.runs(layout.lexicographic(model.encode(db, d))).collect()
    assert all(r["runs"] <= 2 ** r["rank"] for r in found)


def test_tree_of_worked_example(spark):
    t = workloads.table1(spark)
    d = model.build_dictionary(t, 2)
    nodes = tree.build(model.merged(model.encode(t, d)), checked=True)
    names = "cfabde"
    assert {("".join(names[i] for i in r["path"]), r["count"]) for r in nodes.collect()} == parse("c4 cf4 cfa3 cfab1 cfabd1 cfabde1 cfb1 d1 de1")
    packed = tree.superlevels(nodes, 4)
    assert measures.replication(packed).first()["stored_ranks"] == 11
    assert {(tuple(r["path"]), r["count"]) for r in tree.expand_superlevels(packed).collect()} == {(tuple(r["path"]), r["count"]) for r in nodes.collect()}
    ids = {tuple(r["path"]): r["node_id"] for r in nodes.collect()}
    deep = ids[(0, 1, 2, 3, 4, 5)]
    hops = {r["hop"]: r["target_id"] for r in tree.jump_pointers(nodes, (1, 2, 4)).where(f"node_id = {deep}").collect()}
    assert hops == {1: ids[(0, 1, 2, 3, 4)], 2: ids[(0, 1, 2, 3)], 4: ids[(0, 1)]}


def test_files_in_and_out(spark, tmp_path):
    (tmp_path / "b.txt").write_text("a c f\nb c f\na  c f\nd e\n\na b c d e f\n")
    db = readers.read_baskets_text(spark, str(tmp_path / "b.txt"))
    assert db.count() == 6
    assert rows(mining.mine(db, 2)) == ALL2
    found = mining.mine(db, 2)
    sinks.write(found, str(tmp_path / "out"), partition_by=["len"])
    assert spark.read.parquet(str(tmp_path / "out")).count() == 14
    d = model.build_dictionary(db, 2)
    sinks.write_layout(layout.lexicographic(model.encode(db, d)), str(tmp_path / "layout"), 2)
    assert spark.read.parquet(str(tmp_path / "layout")).count() == 5
    (tmp_path / "l.csv").write_text("1,x\n1,y\n2,x\n")
    assert readers.read_long(spark, str(tmp_path / "l.csv"), "csv").count() == 2


def test_null_transaction_id_is_rejected(spark):
    long = spark.createDataFrame([(None, "a")], "tid long, item string")
    with pytest.raises(Exception, match="no id"):
        model.baskets(long).collect()


def test_synthetic_is_reproducible(spark):
    a = synthetic.synthetic(spark, 500, 10, 4, 50, 20, partitions=2)
    b = synthetic.synthetic(spark, 500, 10, 4, 50, 20, partitions=5)
    assert {r["rows"] for r in measures.result_diff(a, b).collect()} == {0}


def test_support_batch_counts_candidates_without_support(spark):
    t = workloads.table1(spark)
    d = model.build_dictionary(t, 2)
    wanted = spark.createDataFrame([([0, 1],), ([2, 3],), ([0, 1, 2, 3, 4, 5],)], "ranks array<int>")
    got = {tuple(r["ranks"]): r["support"] for r in relational.support_batch(model.encode(t, d), wanted).collect()}
    assert got == {(0, 1): 4, (2, 3): 1, (0, 1, 2, 3, 4, 5): 1}
    assert relational.support_batch(model.encode(t, d), wanted.limit(0)).count() == 0


def test_project(spark):
    t = workloads.table1(spark)
    enc = model.encode(t, model.build_dictionary(t, 2))
    assert sorted(tuple(r["ranks"]) for r in project.project(enc, [2]).collect()) == [(0, 1)] * 3


def test_rules(spark):
    fi = mining.mine(workloads.table1(spark), 2)
    got = {(r["antecedent"], r["consequent"]): r for r in filters.rules(fi, 5, 0.6).collect()}
    r = got[("c", "f")]
    assert (r["support"], r["confidence"], r["lift"], r["conviction"]) == (4, 1.0, 1.25, None)
    assert ("f", "a") in got and abs(got[("f", "a")]["confidence"] - 0.75) < 1e-9


def test_tuner(spark):
    profile = {"n": 10**9, "m": 10**6, "nnz": 4 * 10**9, "avg_len": 4.0, "density": 4e-6}
    on, why = tuner.choose_patterns(profile, "prefix_tree")
    assert "lex" not in on and why
    assert "tile" not in tuner.choose_patterns(profile, "occurrence")[0]
    assert tuner.choose_algo({"density": 0.75, "m": 25, "avg_len": 19}) == "bitmap"
    assert tuner.choose_patterns(profile | {"n": 100}, "occurrence", clustering=0.95)[0].isdisjoint({"lex"})
    assert tuner.compaction_pays(100, 10) and not tuner.compaction_pays(100, 60)
    assert tuner.Platform.of(spark).shuffle_partitions == 4


def test_plans(spark, small):
    """No cartesian product, no single-partition window over rows, pruned columns, broadcast of bounded sides only."""
    db = workloads.order_part(spark, small)
    plan = db._jdf.queryExecution().executedPlan().toString()
    assert "l_comment" not in plan and "l_quantity" not in plan and "Cartesian" not in plan
    rows_ = model.merged(model.encode(db, model.build_dictionary(db, 2)))
    mined = sharded.mine_groups(storage.stage(rows_, "r"), 2, "occurrence", sharded.kernels.options_for("occurrence", frozenset()))
    text = mined._jdf.queryExecution().executedPlan().toString()
    assert "Cartesian" not in text and "SinglePartition" not in text and "MapInArrow" in text


def test_tuner_on_measured_facts(spark):
    ordered = spark.createDataFrame([(i, ["a", "b"] if i < 300 else ["c"]) for i in range(600)], "tid long, items array<string>").coalesce(1)
    mixed = spark.createDataFrame([(i, ["a", "b"] if i % 2 else ["c"]) for i in range(600)], "tid long, items array<string>").coalesce(1)
    assert tuner.facts(ordered)["clustering"] == 1 and tuner.facts(mixed)["clustering"] == 0
    assert tuner.facts(mixed, tile_rows=2)["reuse"] == 1 and tuner.facts(mixed, tile_rows=200)["reuse"] == 100
    assert tuner.facts(mixed.limit(0)) == {"clustering": None, "reuse": None}
    small, large = tuner.Platform(1, 8, "1g", 10_000, cache_bytes=1 << 30), tuner.Platform(1, 8, "1g", 10_000, cache_bytes=64)
    assert "lex" in tuner.select(mixed, "occurrence", large).patterns and "lex" not in tuner.select(ordered, "occurrence", large).patterns
    assert "tile" in tuner.select(mixed, "occurrence", large).patterns and "tile" not in tuner.select(mixed, "occurrence", small).patterns


def test_closed_alone_and_from_all(spark):
    """The closed miner, the filter over all itemsets, and the fallback when a group is over its budget agree, with and without a length bound."""
    rng = random.Random(12)
    db = readers.literal(spark, [(i, [f"i{x}" for x in rng.sample(range(9), rng.randint(1, 8))]) for i in range(60)])
    for bound in (None, 3):
        expected = rows(mining.mine(db, 6, "prefix_tree", "none", mode="closed", max_len=bound))
        assert rows(mining.mine(db, 6, "occurrence", "none", mode="closed", max_len=bound)) == expected
        assert rows(mining.mine(db, 6, "occurrence", "none", mode="closed", max_len=bound, group_budget=50)) == expected
    wide = readers.literal(spark, [(i, [f"i{x:02d}" for x in range(40)]) for i in range(3)])
    assert mining.mine(wide, 2, mode="closed").collect()[0]["len"] == 40  # 2**40 itemsets, one of them closed


def test_support_batch_and_parts(spark):
    rng = random.Random(13)
    db = readers.literal(spark, [(i, [f"i{x}" for x in rng.sample(range(9), rng.randint(1, 8))]) for i in range(80)])
    dictionary = model.build_dictionary(db, 1)
    coded = model.merged(model.encode(db, dictionary))
    wanted = spark.createDataFrame([([],), ([0],), ([8, 0, 3],), ([3, 0],), ([0, 3, 3],), ([1, 2, 4, 5, 6, 7],), ([99],)], "ranks array<int>")
    held = [(set(r["ranks"]), r["weight"]) for r in coded.collect()]
    got = {tuple(r["ranks"]): r["support"] for r in relational.support_batch(coded, wanted).collect()}
    assert got == {c: sum(w for t, w in held if set(c) <= t) for c in [(), (0,), (0, 3, 8), (0, 3), (1, 2, 4, 5, 6, 7), (99,)]}
    expected = rows(mining.mine(db, 8, "prefix_tree", "none"))
    coded = storage.stage(coded, "t")
    assert rows(model.decode(relational.partitioned(coded, 8, cells=40), dictionary)) == expected


def test_owner_deletes_what_was_staged(spark):
    import os

    with storage.owner(spark):
        inner = storage.stage(spark.range(3), "inner")
        kept = storage.stage(inner, "kept", owned=False)
        path = inner.inputFiles()[0].removeprefix("file://")
        assert os.path.exists(path)
    assert not os.path.exists(path) and kept.count() == 3
