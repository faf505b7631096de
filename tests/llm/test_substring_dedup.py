import random

import numpy as np

from itemset_engine.llm import queries, substring_dedup as sd


def test_gear_hash_is_the_rolling_one():
    data = bytes(random.Random(1).randrange(256) for _ in range(400))
    rolled, h = [], 0
    for b in data:
        h = ((h << 1) + int(sd.GEAR[b])) & 0xFFFF
        rolled.append(h)
    assert sd.gear_hash(np.frombuffer(data, np.uint8)).tolist() == rolled


def test_cuts_are_local_and_bounded():
    rng = random.Random(2)
    text = "".join(rng.choice("abc déf ghi ") for _ in range(5000)).encode()
    ends = sd.cuts(text)
    assert ends[-1] == len(text)
    sizes = [b - a for a, b in zip([0, *ends], ends)]
    assert all(sd.LEAST <= s <= sd.MOST for s in sizes[:-1]) and sizes[-1] <= sd.MOST
    for a, b in zip([0, *ends], ends):
        text[a:b].decode()  # never inside a character
    shifted = b"inserted in front " + text
    common = {text[a:b] for a, b in zip([0, *ends], ends)} & {shifted[a:b] for a, b in zip([0, *sd.cuts(shifted)], sd.cuts(shifted))}
    assert len(common) > 0.9 * len(ends)
    assert sd.cuts(b"") == [] and sd.cuts(b"x") == [1]
    assert sum(1 for _ in sd.cuts(b"z" * 1000)) == 4


def passage(rng, n):
    return " ".join("".join(rng.choice("abcdefghijklmnoprstuv") for _ in range(rng.randint(3, 9))) for _ in range(n))


def test_shared_passages_are_found_and_clean_documents_are_not(spark):
    rng = random.Random(3)
    shared = [passage(rng, 55) for _ in range(6)]
    data, planted = [], set()
    for i in range(80):
        text = passage(rng, rng.randint(60, 200))
        if i % 4 == 0:
            text += "\n" + shared[i % 6] + " " + passage(rng, 30)
            planted.add(i)
        data.append((i, text, "s"))
    df = spark.createDataFrame(data, "doc_id long, text string, source string")
    runs = {r["doc_id"]: r for r in sd.repeated_runs(df).collect()}
    assert set(runs) == planted
    out = {r["doc_id"]: r["text"] for r in sd.dedup_documents(df).collect()}
    for i, text, _ in data:
        removed = runs[i]["removed_bytes"] if i in runs else 0
        assert len(text.encode()) - len(out[i].encode()) == removed
        first = i in planted and all(runs[i]["first_doc_ids"][k] == i for k in range(len(runs[i]["first_doc_ids"])))
        assert removed == 0 if i not in planted or first else removed > 200


def chunks(data):
    """Byte by byte with a rolling hash: a cut where its top five bits are zero, 16 to 256 bytes, never inside a character."""
    out, start, h = [], 0, 0
    edge = lambda k: k == len(data) or data[k] & 0xC0 != 0x80
    for k, b in enumerate(data):
        if k - start == sd.MOST:  # no cut came in time: back to the last edge of a character
            end = k
            while not edge(end):
                end -= 1
            out.append((start, end))
            start = end
        h = (2 * h + int(sd.GEAR[b])) & 0xFFFF
        if k + 1 == len(data) or h < 1 << 11 and edge(k + 1) and k + 1 - start >= sd.LEAST:
            if k + 1 - start > sd.MOST:
                continue
            out.append((start, k + 1))
            start = k + 1
    return out


def brute(docs):
    """{doc_id: (runs, repeated bytes, removed bytes, documents of first places)} of (doc_id, text)."""
    places, cut = {}, {}
    for i, text in sorted(docs):
        data = text.encode()
        cut[i] = [(a, b, data[a:b]) for a, b in chunks(data)]
        for a, _, c in cut[i]:
            places.setdefault(c, []).append((i, a))
    out = {}
    for i, found in cut.items():
        runs, last = [], None
        for a, b, c in found:
            if len(places[c]) > 1:
                if last != a:
                    runs.append([])
                runs[-1].append((a, b, c))
                last = b
        runs = [r for r in runs if sum(b - a for a, b, _ in r) >= sd.LEAST_RUN]
        every = [x for r in runs for x in r]
        if runs:
            later = sum(b - a for a, b, c in every if places[c][0] != (i, a))
            out[i] = len(runs), sum(b - a for a, b, _ in every), later, sorted({places[c][0][0] for _, _, c in every})
    return out


def test_query_against_brute_force(spark, small, rows):
    got = {r["doc_id"]: tuple(r)[1:] for r in queries.op7_substrings(spark, small).collect()}
    assert got == brute([(r["doc_id"], r["text"]) for r in rows])


def test_query_catches_long_shared_word_runs(spark, small, rows):
    owners = {}
    for r in rows:
        w = r["text"].split()
        for k in range(len(w) - 49):
            owners.setdefault(tuple(w[k : k + 50]), set()).add(r["doc_id"])
    sharing = {i for v in owners.values() if len(v) > 1 for i in v}
    varied = {r["doc_id"] for r in rows if len(set(r["text"].split())) > 0.2 * len(r["text"].split())}
    got = {r["doc_id"] for r in queries.op7_substrings(spark, small).collect()}
    assert sharing & varied <= got


def test_odd_tables(odd, empty):
    assert {r["doc_id"] for r in sd.repeated_runs(odd).collect()} == {7}  # a text that repeats itself
    out = sd.dedup_documents(odd)
    assert out.columns == odd.columns and out.count() == odd.count()
    assert len(next(r["text"] for r in out.collect() if r["doc_id"] == 7)) < 3000
    assert sd.repeated_runs(empty).count() == 0 and sd.dedup_documents(empty).count() == 0
