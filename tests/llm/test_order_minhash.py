import hashlib
import re

import xxhash
from pyspark.sql import functions as F

from itemset_engine.llm import order_minhash as omh
from itemset_engine.llm import queries

LOW = 2**64 - 1


def chained(*values):
    """Spark's xxhash64: each value's hash is the seed of the next; numbers are (value, bytes)."""
    h = 42
    for v in values:
        data = v.encode() if isinstance(v, str) else (v[0] & (1 << 8 * v[1]) - 1).to_bytes(v[1], "little")
        h = xxhash.xxh64_intdigest(data, h)
    return h


def brute(text):
    """The 64 tuples' entries by walking the circle from every mark."""
    words = re.findall(r"[^\x20\x09-\x0D]+", text)
    bits = len(bin(len(words))) - 2
    pairs = [chained(a, b) for a, b in zip(words, words[1:])] or [chained(w) for w in words]
    seen, items = {}, []
    for i, h in enumerate(pairs):
        key = h << bits & LOW  # equal as far as the bits above a position go
        nth = seen[key] = seen.get(key, -1) + 1
        rank = chained((h, 8), (nth, 4)) >> bits << bits | i
        items.append((rank, i))
    out = []
    for mark in range(64) if items else ():
        first = sorted(items, key=lambda x: (x[0] - (mark << 58)) & LOW)[:2]
        hashes = [pairs[i] for _, i in sorted(first, key=lambda x: x[1])]
        out.append(f"{(mark << 24 | chained(*((h, 8) for h in hashes)) & 0xFFFFFF):08x}")
    return out


def likeness(a, b):
    return 1.0 if not a and not b else len(set(a) & set(b)) / 64


def test_query_against_brute_force(spark, small, rows):
    got = {r["doc_id"]: r for r in queries.op6_order_minhash(spark, small).collect()}
    ordered = sorted(rows, key=lambda r: -r["doc_id"])
    for k, r in enumerate(ordered):
        nxt = ordered[(k + 1) % len(ordered)]
        n = len(r["text"])
        edited = r["text"][: n - n // 2] + nxt["text"][: n // 2]
        g = got[r["doc_id"]]
        own, changed, other = brute(r["text"]), brute(edited), brute(nxt["text"])
        assert (g["n_chars"], g["edited_sha256"]) == (n, hashlib.sha256(edited.encode()).hexdigest())
        assert (g["fingerprint"], g["edited_fingerprint"]) == ("".join(own), "".join(changed))
        assert (g["near_edited"], g["near_next"]) == (likeness(own, changed), likeness(own, other))


def signatures(spark, texts):
    df = spark.createDataFrame(list(enumerate(texts)), "i int, t string")
    return {r["i"]: r["sig"] for r in omh.add_signature(df, F.col("t"), "sig").collect()}


def test_signature_at_any_length(spark):
    base = " ".join(f"w{i % 37}x{i % 11}" for i in range(400))
    words = base.split()
    texts = [base, base, base + " more", " ".join(words[200:] + words[:200]), "", "one", "one  \n", "a b " * 5000, "a b", "a b c", "c b a", " ".join("abcdefghijklmnop")]
    s = signatures(spark, texts)
    for i, text in enumerate(texts):
        assert [f"{x:08x}" for x in s[i]] == brute(text), text[:20]
    assert s[0] == s[1] and s[5] == s[6] and s[4] == []
    assert all(len(s[i]) == 64 for i in s if i != 4)  # no mark is without its tuple
    assert likeness(s[0], s[2]) > 0.8 > likeness(s[0], s[3])  # the same words in another order are less alike


def test_short_texts_see_order(spark):
    """Of fifty different pairs, moved halves keep nearly all pairs; an order-blind sketch would hardly see it."""
    words = [f"w{i}" for i in range(50)]
    whole, turned = " ".join(words), " ".join(words[25:] + words[:25])
    s = signatures(spark, [whole, turned])
    assert likeness(s[0], s[1]) < 0.75


def test_next_across_buckets(spark):
    df = spark.createDataFrame([(i, f"t{i}") for i in range(100)] + [(None, "none")], "doc_id long, text string").withColumn("k", F.xxhash64("text"))
    for rows_per_bucket in (7, 10_000):
        out = {r["doc_id"]: r["next_text"] for r in omh.with_next(df, "k", ["text"], rows_per_bucket).collect()}
        assert out == {i: f"t{i - 1}" for i in range(1, 100)} | {0: "none", None: "t99"}


def test_next_among_equal_ids(spark):
    data = [(i % 3 if i % 4 else None, f"t{i % 50}") for i in range(400)]
    df = spark.createDataFrame(data, "doc_id long, text string").repartition(3).withColumn("k", omh.ordering.second_key("text"))
    out = omh.with_next(df, "k", ["doc_id", "text"], 20).collect()
    assert len(out) == 400 and all(r["next_text"] is not None for r in out)
    assert sorted(r["next_text"] for r in out) == sorted(t for _, t in data)  # every row follows one other
    turns = sorted((str(r["doc_id"]), str(r["next_doc_id"])) for r in out if r["doc_id"] != r["next_doc_id"])
    assert turns == [("0", "None"), ("1", "0"), ("2", "1"), ("None", "2")]


def test_no_python_in_the_plan(spark, small):
    text = queries.op6_order_minhash(spark, small)._jdf.queryExecution().executedPlan().toString()
    assert not re.search("Python|Pandas|Arrow", text)


def test_odd_tables(odd, empty, spark):
    got = omh.edited_fingerprints(odd).collect()
    assert len(got) == odd.count()
    assert all(r["fingerprint"] == "" and r["n_chars"] == 0 for r in got if r["doc_id"] in (2, 3))
    assert omh.edited_fingerprints(empty).count() == 0
    one = spark.createDataFrame([(5, "a b c d")], "doc_id long, text string")
    assert omh.edited_fingerprints(one).first()["near_next"] == 1


def test_marks_are_looked_up_once(spark, small):
    """Loops over arrays are interpreted and nothing in them is shared, so a mark's first item is found once, not at each use."""
    plan = queries.op6_order_minhash(spark, small)._jdf.queryExecution().optimizedPlan().toString()
    assert 1 <= plan.count("array_position") <= 2  # one for each of the two fingerprints
