import re

import numpy as np
from pyspark.sql import functions as F

from itemset_engine.llm import common, mixing, queries


def targets(sizes):
    """Water filling by hand: sources in order weigh 1, 2, 3, repeating, and stop at three times their size."""
    names = sorted(sizes, key=lambda s: (s is None, (s or "").encode()))
    weight = {s: 1 + k % 3 for k, s in enumerate(names)}
    out, free, left = {}, set(names), float(sum(sizes.values()))
    while free:
        share = left / sum(weight[s] for s in free)
        over = {s for s in free if weight[s] * share > 3 * sizes[s]}
        if not over:
            return out | {s: weight[s] * share for s in free}
        for s in over:
            out[s] = 3.0 * sizes[s]
            left -= out[s]
        free -= over
    return out


def pair(docs, chance, toss, dice):
    """Rounding of one group in plain Python: docs are keys by falling size, chance their fractions by key (changed in place); what stays fractional."""
    held, todo = None, [d for d in docs if 0 < chance[d] < 1]
    while True:
        todo = [d for d in todo if 0 < chance[d] < 1]
        if held is None:
            if not todo:
                return []
            held = todo.pop(0)
            continue
        if not todo:
            return [held]
        q, b = chance[held], held[0]
        sway = {d: chance[d] * (1 - chance[d]) for d in todo}
        room = sum(d[0] * sway[d] for d in todo)
        up, down = (1 - q) * b / room, q * b / room
        if all(up * (1 - chance[d]) < 1 and down * chance[d] < 1 for d in todo):
            yes = toss[held] < q
            for d in todo:
                chance[d] += -up * sway[d] if yes else down * sway[d]
            chance[held], held = float(yes), None
            continue
        d = todo.pop(0)
        p, a = chance[d], d[0]
        up, down = min((1 - p) * a, q * b), min(p * a, (1 - q) * b)
        move = up if dice[d] * (up + down) < down else -down
        chance[d], chance[held] = p + move / a, q - move / b
        for x in (d, held):
            if abs(chance[x] - round(chance[x])) < 1e-9:
                chance[x] = float(round(chance[x]))
        if 0 < chance[d] < 1:
            held = d
        elif not 0 < chance[held] < 1:
            held = None


def replay(docs, seed=11, bucket_rows=mixing.BUCKET_ROWS):
    """{doc_id: copies} of the whole mix in plain Python; only hashes come from Spark.  Rows are distinct."""
    k1, k2 = common.row_key()
    keyed = docs.select("doc_id", "source", "text", k1.alias("k1"), k2.alias("k2"))
    drawn = lambda salt: F.xxhash64(F.lit(seed + salt), "k1", "k2")
    rows = keyed.select("*", *(drawn(k).alias(f"h{k}") for k in (1, 2, 3))).collect()
    unit = lambda h: (h & (2**53 - 1)) / 2**53
    size = {r["doc_id"]: len(re.findall(r"[^\x20\x09-\x0D]+", r["text"] or "")) for r in rows}
    sources = {}
    for r in rows:
        sources.setdefault(r["source"], []).append(r)
    want = targets({s: sum(size[r["doc_id"]] for r in rs) for s, rs in sources.items()})
    copies = {}
    for s, rs in sources.items():
        total = sum(size[r["doc_id"]] for r in rs)
        ratio = want[s] / total if total else 0.0
        buckets = -(-len(rs) // bucket_rows)
        chance, toss, dice, now = {}, {}, {}, {}
        for r in rs:
            n = size[r["doc_id"]]
            copies[r["doc_id"]] = int(ratio + 1e-9)
            part = ratio - int(ratio + 1e-9)
            if n and part > 1e-9:
                key = (n, unit(r["h1"]), r["k1"], r["k2"], r["doc_id"])
                chance[key], toss[key], dice[key] = part, unit(r["h1"]), unit(r["h2"])
                now.setdefault(r["h3"] % buckets, []).append(key)
        while now:
            left = {}
            for b, keys in now.items():
                rest = pair(sorted(keys, key=lambda k: (-k[0], *k[1:4])), chance, toss, dice)
                left.setdefault(b // mixing.FAN_IN, []).extend(rest)
            if len(now) == 1 and buckets == 1:
                break
            now, buckets = {b: k for b, k in left.items() if k}, -(-buckets // mixing.FAN_IN)
        for key, p in chance.items():
            copies[key[4]] += int(p > 0.5)
    return copies, want


def test_query_against_replay(spark, small, docs, rows):
    got = {r["doc_id"]: r for r in queries.op8_mix(spark, small).collect()}
    copies, want = replay(docs)
    assert {i: r["copies"] for i, r in got.items()} == copies
    sizes = {}
    for r in rows:
        n = len(re.findall(r"[^\x20\x09-\x0D]+", r["text"]))
        g = got[r["doc_id"]]
        assert (g["size"], g["taken"]) == (n, n * copies[r["doc_id"]]) and 0 <= g["taken"] <= 3 * n
        sizes[r["source"]] = sizes.get(r["source"], 0) + n
    for r in rows:
        g = got[r["doc_id"]]
        assert g["source_size"] == sizes[r["source"]] and abs(g["target"] - want[r["source"]]) < 1e-6 * want[r["source"]] + 1e-6


def test_several_levels_and_partitions(spark):
    df = spark.createDataFrame([(i, "w " * (1 + i % 9), "s" if i % 3 else "t") for i in range(3000)], "doc_id long, text string, source string")
    plan = mixing.mix(df.repartition(7), bucket_rows=5).collect()
    assert {r["doc_id"]: r["copies"] for r in plan} == replay(df, bucket_rows=5)[0]
    for s in "st":
        assert abs(sum(r["taken"] for r in plan if r["source"] == s) - next(r["target"] for r in plan if r["source"] == s)) <= 9


def test_rounding_keeps_mass_and_leaves_one():
    rng = np.random.default_rng(1)
    for _ in range(50):
        n = int(rng.integers(1, 60))
        size, part = np.sort(rng.integers(1, 500, n).astype(float))[::-1], rng.random(n)
        out = mixing.settle(size, part, rng.random(n), rng.random(n))
        assert abs((out * size).sum() - (part * size).sum()) < 1e-6 * size.sum()
        assert ((out > 0) & (out < 1)).sum() <= 1 and out.min() >= 0 and out.max() <= 1


def test_rounding_keeps_every_chance():
    rng = np.random.default_rng(2)
    for size, part in (([9, 5, 2, 1], [0.5, 0.3, 0.2, 0.6]), ([300, 40, 30, 20, 20, 10, 9, 9, 5, 3, 1, 1], [0.35] * 12)):
        mean = np.mean([mixing.settle(np.array(size, float), np.array(part), rng.random(len(size)), rng.random(len(size))) for _ in range(6000)], 0)
        assert np.abs(mean - part).max() < 0.03


def test_sources_come_near_their_targets(spark):
    """At 100 documents a source and more, each source's words miss its target by less than a tenth of a mean document."""
    rng = np.random.default_rng(5)
    errors = []
    for _ in range(30):
        size = np.sort(np.exp(rng.normal(5, 1.2, 120)).astype(int) + 1)[::-1].astype(float)
        part = np.full(120, rng.uniform(0.05, 0.95))
        out = np.round(mixing.settle(size, part, rng.random(120), rng.random(120)))
        errors.append(abs((out * size).sum() - (part * size).sum()) / size.mean())
    assert np.median(errors) < 0.1


def test_documents_are_repeated(spark, docs):
    plan = {r["doc_id"]: r["copies"] for r in mixing.mix(docs).collect()}
    out = mixing.mixed_documents(docs)
    assert out.columns == docs.columns
    assert {r["doc_id"]: r["count"] for r in out.groupBy("doc_id").count().collect()} == {i: c for i, c in plan.items() if c}


def test_equal_rows_share_their_copies(spark):
    data = [(1, "a b c", "s")] * 50 + [(None, None, None)] * 30 + [(i, "w " * i, "t") for i in range(2, 40)]
    df = spark.createDataFrame(data, "doc_id long, text string, source string").repartition(5)
    plan = mixing.mix(df).collect()
    assert len(plan) == len(data)
    same = [r["copies"] for r in plan if r["doc_id"] == 1]
    assert len(same) == 50 and max(same) - min(same) <= 1 and max(same) <= 3
    out = mixing.mixed_documents(df)
    assert out.where("doc_id = 1").count() == sum(same)
    assert out.count() == sum(r["copies"] for r in plan)


def test_odd_tables(odd, empty):
    plan = mixing.mix(odd).collect()
    assert len(plan) == odd.count()
    assert all(r["taken"] <= 3 * r["size"] for r in plan)
    out = mixing.mixed_documents(odd)
    assert out.columns == odd.columns
    assert out.count() == sum(r["copies"] for r in plan)
    assert mixing.mix(empty).count() == 0 and mixing.mixed_documents(empty).count() == 0
