import random

import numpy as np
import xxhash

from itemset_engine.llm import queries, simhash

BLANK = " \t\n\x0b\f\r"


def fingerprint(text, size=4):
    text = "".join(chr(ord(c) + 32) if "A" <= c <= "Z" else c for c in text or "")
    words = "".join(" " if c in BLANK else c for c in text).split(" ")
    words = [w for w in words if w]
    shingles = [" ".join(words[i : i + size]) for i in range(max(1, len(words) - size + 1))] if words else []
    hashes = [xxhash.xxh64_intdigest(s.encode(), 42) for s in shingles]
    return sum(1 << b for b in range(64) if 2 * sum(h >> b & 1 for h in hashes) > len(hashes))


def classes(points, most=4):
    parent = list(range(len(points)))

    def find(x):
        while parent[x] != x:
            x = parent[x]
        return x

    f = np.array(points, np.uint64)
    for i in range(len(f)):
        for j in np.flatnonzero(np.bitwise_count(f[i] ^ f[i + 1 :]) <= most):
            a, b = find(i), find(i + 1 + int(j))
            parent[max(a, b)] = min(a, b)
    return [find(i) for i in range(len(f))]


def test_query_against_brute_force(spark, small, rows):
    got = {r["doc_id"]: (r["fingerprint"], r["component_id"]) for r in queries.op2_simhash(spark, small).collect()}
    prints = [fingerprint(r["text"]) for r in rows]
    group = classes(prints)
    ids = [r["doc_id"] for r in rows]
    assert got == {i: (f"{p:016x}", min(ids[k] for k in range(len(ids)) if group[k] == g)) for i, p, g in zip(ids, prints, group)}


def test_dense_groups_lose_no_link(spark):
    rng = random.Random(1)
    points = {rng.getrandbits(64) for _ in range(200)}
    for _ in range(2):
        centre = rng.getrandbits(64)
        for _ in range(300):
            x = centre
            for _ in range(rng.randint(0, 7)):
                x ^= 1 << rng.randrange(64)
            points.add(x)
    points = sorted(points)
    table = spark.createDataFrame([(simhash._signed(x),) for x in points], "fp long")
    expected = classes(points)
    for block in (40, 8192):  # cells over a block are cut and every two parts are searched
        found = {r["node"]: r["root"] for r in simhash.components(simhash.links(table, 4, block)).collect()}
        roots = [found.get(simhash._signed(x), simhash._signed(x)) for x in points]
        assert len(set(zip(roots, expected))) == len(set(roots)) == len(set(expected))


def test_embedding_bounds_hamming_distance():
    rng = np.random.default_rng(2)
    a, b = (rng.integers(0, 2**64, 1000, np.uint64) for _ in range(2))
    near = a ^ (np.uint64(1) << rng.integers(0, 64, 1000, np.uint64))
    for x, y in ((a, b), (a, near)):
        d = simhash.manhattan(simhash.embed(x), simhash.embed(y))
        assert (d <= np.bitwise_count(x ^ y)).all()
        assert d[0] == sum(abs(bin(int(x[0]) >> 2 * k & 3).count("1") - bin(int(y[0]) >> 2 * k & 3).count("1")) for k in range(32))


def test_long_chain_is_one_component(spark):
    edges = spark.createDataFrame([(i, i + 1) for i in range(300)], "a long, b long")
    assert {r["root"] for r in simhash.components(edges).collect()} == {0}


def test_odd_tables(odd, empty):
    out = {r["at"]: r for r in simhash.near_duplicates(odd, keep=("at", "doc_id")).collect()}
    assert len(out) == odd.count()
    assert {out[k]["component_id"] for k in (3, 4, 5, 7)} == {2}  # no words: fingerprint zero, one group
    assert {out[k]["fp"] for k in (3, 4, 5, 7)} == {0}
    kept = simhash.one_of_each(odd)
    assert kept.columns == odd.columns
    assert kept.count() == len({r["root"] for r in out.values()}) == 6  # two groups have a document of id 1, one has none
    assert simhash.near_duplicates(empty).count() == 0 and simhash.one_of_each(empty).count() == 0
