import math
import zlib
from collections import Counter

from pyspark.sql import functions as F

from itemset_engine.llm import classifier, queries


def test_held_out_accuracy(spark):
    d = "/root/testdata/sf0.1"
    docs, labels = spark.read.parquet(f"{d}/documents.parquet"), spark.read.parquet(f"{d}/labels.parquet")
    judged = classifier.classify(docs, labels.where("doc_id % 5 <> 0"), [F.col("doc_id")], F.col("source"), F.col("lang"))
    held = judged.join(labels.where("doc_id % 5 = 0"), "doc_id").collect()
    clean = [r for r in held if r["quality"] == 1 and r["toxic"] == 0]
    toxic = [r for r in held if r["toxic"] == 1]
    junk = [r for r in held if r["quality"] == 0]
    assert sum(r["kept"] for r in clean) >= 0.99 * len(clean)
    assert sum(not r["kept"] for r in toxic) >= 0.95 * len(toxic)
    assert sum(not r["kept"] for r in junk) >= 0.95 * len(junk)


def judged(sites):
    """(host posterior, path posterior, final, kept) of rows (host, path, evidence) by hand."""
    n, total = len(sites), sum(x[2] for x in sites)
    prior = total / n
    within = sum(x[2] ** 2 for x in sites) / n - prior**2
    sums = {}
    for h, p, g in sites:
        for key in ((h,), (h, p)):
            c, t = sums.get(key, (0, 0.0))
            sums[key] = c + 1, t + g

    def strength(groups, parent):
        s = sum(c * (t / c - parent(k)) ** 2 for k, (c, t) in groups.items())
        room = n - sum(c * c for c, _ in groups.values()) / n
        between = (s - (len(groups) - 1) * within) / room if room > 0 else 0
        return min(1e9, within / between) if between > 0 else 1e9

    kh = strength({k: v for k, v in sums.items() if len(k) == 1}, lambda k: prior)
    kp = strength({k: v for k, v in sums.items() if len(k) == 2}, lambda k: sums[k[:1]][1] / sums[k[:1]][0])
    odds = lambda x: math.log((x := min(max(x, 1e-6), 1 - 1e-6)) / (1 - x))
    out = []
    for h, p, g in sites:
        c, t = sums[h,]
        host = (kh * prior + t - g) / (kh + c - 1)
        c, t = sums[h, p]
        path = (kp * host + t - g) / (kp + c - 1)
        final = odds(g) + odds(path) - odds(prior)
        out.append((host, path, final, final >= -1e-9))
    return out


def evidence(model, text):
    z = model.bias + sum(w for f, w in model.weights.items() if f in classifier.features(text or ""))
    return 1 / (1 + math.exp(-z.real)) / (1 + math.exp(z.imag))


def test_query_against_brute_force(spark, small, docs, rows):
    labels = spark.read.parquet(f"{small}/labels.parquet")
    model = classifier.fit(docs, labels)
    got = {r["doc_id"]: r for r in queries.op10_classifier(spark, small).collect()}
    assert sorted(got) == [r["doc_id"] for r in rows]
    g = {r["doc_id"]: evidence(model, r["text"]) for r in rows}
    expected = judged([(r["source"], r["lang"], g[r["doc_id"]]) for r in rows])
    for r, (host, path, final, kept) in zip(rows, expected):
        x = got[r["doc_id"]]
        assert (x["host"], x["path"]) == (r["source"], r["lang"])
        for mine, other in ((x["evidence"], g[r["doc_id"]]), (x["host_posterior"], host), (x["path_posterior"], path), (x["final"], final)):
            assert abs(mine - other) < 1e-6
        assert x["kept"] == kept or abs(final) < 1e-6


def test_every_labelled_row_counts(spark, docs, rows, small):
    """Features and weights of the sample: copies share the weight of one row, and nothing is left out."""
    labels = spark.read.parquet(f"{small}/labels.parquet")
    found = classifier.labelled_features(docs, labels).collect()
    known = {r["doc_id"]: r for r in labels.collect() if None not in (r["doc_id"], r["quality"], r["toxic"])}
    text = {r["doc_id"]: r["text"] for r in rows}
    assert sorted(r["i"] for r in found) == sorted(i for i in known if i in text)
    assert all(set(r["words"]) == classifier.features(text[r["i"]]) for r in found)
    heads = {}
    least = lambda r: tuple(sorted(zlib.crc32(w.encode()) for w in r["words"])[:3])
    for r in sorted(found, key=lambda r: r["i"]):
        heads.setdefault(least(r), set(r["words"]))
    alike = lambda r: len(set(r["words"]) & heads[least(r)]) >= 0.8 * len(set(r["words"]) | heads[least(r)])
    sizes = Counter(least(r) for r in found if alike(r))
    assert all(abs(r["weight"] - (1 / sizes[least(r)] if alike(r) else 1)) < 1e-12 for r in found)


def test_telling_features_by_hand(spark):
    texts = [("good plain words here", 1, 0)] * 30 + [("bad plain noise here", 0, 0)] * 30
    data = [(i, f"{t} u{chr(97 + i % 26)}{chr(97 + i // 26)}x", q, x) for i, (t, q, x) in enumerate(texts)]
    docs = spark.createDataFrame([(i, t) for i, t, _, _ in data], "doc_id long, text string")
    labels = spark.createDataFrame([(i, q, t) for i, _, q, t in data], "doc_id long, quality int, toxic int")
    model = classifier.fit(docs, labels)
    words = {w for w in model.weights if " " not in w}
    assert words == {"good", "words", "bad", "noise"}  # the others stand in both classes, or in too few rows
    assert evidence(model, data[0][1]) > 0.9 > 0.1 > evidence(model, data[-1][1])


def test_posteriors_against_hand_count(spark):
    data = [("a", "x", 0.9)] * 30 + [("a", "y", 0.8)] * 20 + [("b", "x", 0.1)] * 30 + [("c", "z", 0.5)]
    out = classifier.posteriors(spark.createDataFrame(data, "host string, path string, evidence double")).collect()
    expected = dict(zip(data, judged(data)))
    for r in out:
        host, path, final, kept = expected[r["host"], r["path"], r["evidence"]]
        assert abs(r["host_posterior"] - host) < 1e-9 and abs(r["path_posterior"] - path) < 1e-9
        assert abs(r["final"] - final) < 1e-9 and r["kept"] == kept
    prior = sum(x[2] for x in data) / len(data)
    by = {r["host"]: r["host_posterior"] for r in out}
    assert by["a"] > prior > by["b"]
    assert abs(by["c"] - prior) < abs(by["a"] - prior)  # one document says little about its site


def test_odd_tables(spark, odd, empty):
    labels = spark.createDataFrame([(1, 1, 0), (7, 0, 0), (None, 1, 1), (8, None, 0)], "doc_id long, quality int, toxic int")
    out = classifier.classify(odd, labels, [F.col("at")], F.col("source"), F.col("lang")).collect()
    assert len(out) == odd.count() and all(r["kept"] is not None for r in out)
    none = labels.limit(0)
    assert all(r["kept"] for r in classifier.classify(odd, none, [F.col("at")], F.col("source"), F.col("lang")).collect())
    kept = classifier.filter_documents(odd, none, F.col("source"), F.col("lang"))
    assert kept.columns == odd.columns and kept.count() == odd.count()
    assert classifier.classify(empty, labels, [F.col("doc_id")], F.col("source"), F.col("lang")).count() == 0
