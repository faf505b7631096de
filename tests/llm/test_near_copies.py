import random

import numpy as np
from itemset_engine.llm import near_copies, simhash, stages

SCHEMA = "doc_id long, text string, lang string, source string, n_chars long"


def shingles(text, size=5):
    words = (text or "").lower().split()
    return frozenset(tuple(words[i : i + size]) for i in range(max(1, len(words) - size + 1))) if words else frozenset()


def kept(docs, p=4, q=5):
    """doc_ids of the smallest of each component of the exact links."""
    sets = [(i, shingles(t)) for i, t in sorted(docs)]
    root = {i: i for i, _ in sets}

    def find(x):
        while root[x] != x:
            x = root[x]
        return x

    for k, (i, x) in enumerate(sets):
        for j, y in sets[:k]:
            if q * len(x & y) >= p * len(x | y):
                a, b = find(i), find(j)
                root[max(a, b)] = min(a, b)
    return {find(i) for i in root}


def edited(rng, words, share):
    return [f"n{rng.getrandbits(40)}" if rng.random() < share else w for w in words]


def table(spark, docs):
    return spark.createDataFrame([(i, t, "en", "s", len(t)) for i, t in docs], SCHEMA)


def copies(seed, groups, each):
    rng = random.Random(seed)
    docs = []
    for _ in range(groups):
        words = [f"w{rng.getrandbits(30)}" for _ in range(rng.randint(20, 300))]
        docs += [" ".join(edited(rng, words, rng.choice([0, 0.01, 0.02, 0.04]))) for _ in range(each)]
    rng.shuffle(docs)
    return list(enumerate(docs))


def test_stage_drops_near_copies_at_similarity_0_8(spark, small):
    rng = random.Random(3)
    words = [f"w{k}" for k in range(400)]
    other = words[:]
    for k in range(20, 400, 60):
        other[k] = "new"  # seven words: 35 of 396 shingles differ, similarity 0.84
    x, y = " ".join(words), " ".join(other)
    assert 0.8 <= len(shingles(x) & shingles(y)) / len(shingles(x) | shingles(y)) < 0.9
    assert bin(simhash.text_fingerprint(x, 4) ^ simhash.text_fingerprint(y, 4)).count("1") > 4
    docs = [(1, x), (2, y), (3, " ".join(edited(rng, words, 0.5)))]
    got = stages.near_duplicates(spark, table(spark, docs), small).collect()
    assert {r["doc_id"] for r in got} == {1, 3}


def test_against_brute_force(spark):
    docs = copies(4, 25, 8) + [(900, ""), (901, " \n"), (902, "one two"), (903, "One  two")]
    expected = kept(docs)
    assert 25 < len(expected) < len(docs) - 40
    for block in (300, near_copies.BLOCK):  # components over a block are cut and every two parts are searched
        assert {r["doc_id"] for r in near_copies.one_of_each(table(spark, docs), block=block).collect()} == expected


def test_given_documents(docs, rows):
    assert {r["doc_id"] for r in near_copies.one_of_each(docs).collect()} == kept([(r["doc_id"], r["text"]) for r in rows])


def test_odd_tables(odd, empty):
    out = near_copies.one_of_each(odd)
    assert out.columns == odd.columns
    assert len({near_copies.point_of(near_copies.shingle_set(r["text"], 5)) for r in odd.collect()}) == out.count()
    assert near_copies.one_of_each(empty).count() == 0


def test_candidates_come_from_fingerprints(spark):
    """A bit is set if most shingles vote for it, similar sets differ in few bits, and candidates are what differs in few."""
    rng = np.random.default_rng(5)
    some = lambda n: rng.integers(0, 1 << 63, n, np.uint64)
    for n in (1, 3, 255, 301):
        x = np.sort(some(n))
        mixed = near_copies._mixed(x[:, None] * near_copies._TIMES + near_copies._PLUS)
        ones = [[sum(int(v) >> b & 1 for v in mixed[:, w]) for b in range(64)] for w in range(mixed.shape[1])]
        assert near_copies.words_of(x).tolist() == [sum(1 << b for b in range(64) if 2 * c[b] > n) for c in ones]
    two = np.mean([near_copies._apart(near_copies.words_of(np.sort(some(2))), near_copies.words_of(np.sort(some(2)))) for _ in range(50)])
    assert abs(two / (64 * (near_copies.FP + near_copies.DEAL)) - 0.5) < 0.02  # tied votes make no two sets alike
    rows, groups = [], []
    for k in range(150):  # pairs at 0.8, pairs at 1/3
        shared, a, b = (80, 10, 10) if k % 2 else (50, 50, 50)
        x, y, z = some(shared), some(a), some(b)
        rows += [near_copies.words_of(np.sort(np.concatenate([x, y]))), near_copies.words_of(np.sort(np.concatenate([x, z])))]
        groups += [2 * k, 2 * k if k % 2 else 2 * k + 1]
    table = spark.createDataFrame([(i, w.tobytes()) for i, w in enumerate(rows)], "point long, words binary")
    for cell in (40, near_copies.CELL):  # cells over the size are cut and every two parts are searched
        found = {r["node"]: r["root"] for r in simhash.components(near_copies.candidates(table, cell)).collect()}
        assert [found.get(i, i) for i in range(len(rows))] == groups
