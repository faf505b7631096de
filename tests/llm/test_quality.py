import math
import random
import re
from collections import Counter

from pyspark.sql import functions as F

from itemset_engine.llm import common, quality, queries


def counts(text):
    words = re.findall(r"[^\x20\x09-\x0D]+", text or "")
    grams = list(zip(words, words[1:], words[2:]))
    often = Counter(grams)
    covered = {i + k for i, g in enumerate(grams) if often[g] > 1 for k in range(3)}
    lines = [x for x in (text or "").split("\n") if re.search(r"[^\x20\x09-\x0D]", x)]
    return len(words), sum(map(len, words)), len(re.findall(r"[#*$%&|<>]", text or "")), len(lines) - len(set(lines)), len(covered)


CLASSES = [r"[A-Z\u00C0-\u00D6\u00D8-\u00DE]", r"[0-9]", r"[\x20\x09-\x0D]", r"[#*$%&|<>]", r"""[.,;:!?'"()\[\]{}/\\@^_`~+=-]"""]


def distance(p, q):
    if not sum(p) or not sum(q):
        return None
    p, q = ([x / sum(v) for x in v] for v in (p, q))
    m = [(a + b) / 2 for a, b in zip(p, q)]
    kl = lambda a: sum(x * math.log2(x / y) for x, y in zip(a, m) if x)
    return math.sqrt(max(0, (kl(p) + kl(q)) / 2))


def brute(docs):
    """{doc_id: (counts, base_failed, class distance, word distance, kept)} from rows with doc_id, text and lang."""
    words = {r["doc_id"]: re.findall(r"[^\x20\x09-\x0D]+", r["text"] or "") for r in docs}
    bare = lambda w: w.strip(",.;:").lower()
    common = {}
    for lang in {r["lang"] for r in docs}:
        every = Counter(bare(w) for r in docs if r["lang"] == lang and len(words[r["doc_id"]]) >= 50 for w in words[r["doc_id"]])
        often = [w for w, c in every.items() if w and c >= 0.002 * sum(every.values())]
        common[lang] = sorted(often, key=lambda w: (-every[w], w.encode()))[:30]
    base, hist = {}, {}
    for r in docs:
        i, text, w = r["doc_id"], r["text"] or "", words[r["doc_id"]]
        c = counts(text)
        base[i] = c, c[0] < 50 or 100 * c[4] > 50 * c[0]
        marks = [len(re.findall(x, text)) for x in CLASSES]
        own = Counter(map(bare, w))
        known = [own[x] for x in common[r["lang"]]] + [0] * (30 - len(common[r["lang"]]))
        hist[i] = [*marks, len(text) - sum(marks)], [*known, len(w) - sum(known)]

    def measured(good):
        out = {}
        for r in docs:
            i, mates = r["doc_id"], [hist[x["doc_id"]] for x in good if x["lang"] == r["lang"]]
            ref = [[sum(x) for x in zip(*(m[k] for m in mates))] for k in (0, 1)]
            d = [distance(hist[i][k], ref[k]) if mates else None for k in (0, 1)]
            d = [d[0] if len(r["text"] or "") >= 200 else None, d[1] if len(words[i]) >= 100 else None]
            out[i] = (*d, not base[i][1] and not (d[0] or 0) > 0.18 and not (d[1] or 0) > 0.30)
        return out

    first = measured([r for r in docs if not base[r["doc_id"]][1]])
    last = measured([r for r in docs if first[r["doc_id"]][2]])
    return {i: (*base[i], *last[i]) for i in base}


def check(got, expected):
    assert len(got) == len(expected)
    for r in got:
        c, failed, d_class, d_word, kept = expected[r["doc_id"]]
        assert tuple(r[k] for k in ("n_words", "word_chars", "n_symbols", "n_dup_lines", "n_repeat_words")) == c
        assert (r["base_failed"], r["kept"]) == (failed, kept)
        for mine, other in ((r["class_distance"], d_class), (r["word_distance"], d_word)):
            assert (mine is None) == (other is None) and (mine is None or abs(mine - other) < 1e-9)


def test_query_against_brute_force(spark, small, rows):
    check(queries.op4_quality(spark, small).collect(), brute(rows))


def test_windows_whose_hashes_clash(spark):
    """With a hash of three bits most windows share theirs with others, which then alternate by position."""
    rng = random.Random(8)
    data = [(i, " ".join(rng.choice("abcd") for _ in range(rng.randint(0, 70))), "xy"[i % 2]) for i in range(60)]
    df = spark.createDataFrame(data, "doc_id long, text string, lang string")
    check(quality.judge(df, head_bits=3).collect(), brute(df.collect()))


def test_divergence_follows_labels(spark):
    d = "/root/testdata/sf0.01"
    judged = quality.judge(spark.read.parquet(f"{d}/documents.parquet")).join(spark.read.parquet(f"{d}/labels.parquet"), "doc_id").where("not base_failed").collect()
    good, bad = [r for r in judged if r["quality"] == 1], [r for r in judged if r["quality"] == 0]
    assert sum(r["kept"] for r in good) >= 0.97 * len(good)
    assert sum(r["kept"] for r in bad) <= 0.05 * len(bad)


def test_distance(spark):
    cases = [([1, 2, 3], [1, 2, 3]), ([1, 0], [0, 1]), ([5, 1, 0], [1, 1, 7])]
    df = spark.createDataFrame([(i, p, q) for i, (p, q) in enumerate(cases)], "i int, p array<long>, q array<long>")
    got = {r["i"]: r["d"] for r in df.select("i", quality.js_distance(F.col("p"), F.col("q")).alias("d")).collect()}
    assert all(abs(got[i] - distance(p, q)) < 1e-9 for i, (p, q) in enumerate(cases))
    none = spark.createDataFrame([([0], [1])], "p array<long>, q array<long>")
    assert none.select(quality.js_distance(F.col("p"), F.col("q")).alias("d")).first()["d"] is None


def test_no_python_in_the_plan(spark, small, docs):
    text = queries.op4_quality(spark, small)._jdf.queryExecution().executedPlan().toString() + quality.base_features(docs, quality.common_words(docs))._jdf.queryExecution().executedPlan().toString()
    assert not re.search("Python|Pandas|Arrow", text)


def test_odd_tables(odd, empty):
    got = quality.judge(odd).collect()
    assert len(got) == odd.count()
    assert all(r["base_failed"] and not r["kept"] and r["n_words"] == 0 for r in got if r["doc_id"] in (2, 3, 4))
    long = next(r for r in got if r["doc_id"] == 7)
    assert (long["n_words"], long["n_repeat_words"]) == (30_001, 30_000)
    assert quality.judge(empty).count() == 0


def test_words_bared_in_one_split(spark):
    rng = random.Random(5)
    texts = ["".join(rng.choices("aÀΣ.,;:! \t\n\x0b-", k=rng.randrange(1, 40))) for _ in range(400)]
    texts += [" ", ", hello", ",", ". , ;", "a .. b", "a. .b", "x" + "." * 300_000 + "y . z"]
    df = spark.createDataFrame([(t,) for t in texts], "text string")
    each = F.transform(common.words_of(F.col("text")), quality.bare)
    for text, one, all_ in df.select("text", each, quality.bare_words(F.col("text"))).collect():
        assert one == all_ or not text.strip(common.BLANK_CHARS)


def test_distance_sums_each_histogram_once(spark):
    """Loops over arrays are interpreted: a total inside one is summed again for each bin."""
    rows = spark.createDataFrame([([1, 2, 0], [3, 0, 1])], "p array<long>, q array<long>")
    plan = rows.select(quality.js_distance(F.col("p"), F.col("q")).alias("d"))._jdf.queryExecution().analyzed().toString()
    divisors = re.findall(r"try_divide\(cast\([^,]*, (\w+)", plan)
    assert divisors and "aggregate" not in divisors


def test_texts_are_split_once_to_count_words(spark, docs):
    """A filter by the number of words would be moved below the split and hold it again."""
    counted = quality.word_counts(docs)
    assert counted._jdf.queryExecution().optimizedPlan().toString().count("split(") == 1
    expected = Counter()
    for r in docs.collect():
        words = re.findall(r"[^\x20\x09-\x0D]+", r["text"] or "")
        expected.update((r["lang"], w) for w in words if len(words) >= 50)
    assert {(r["grp"], r["word"]): r["c"] for r in counted.collect()} == expected


def test_windows_are_sorted_only_where_one_repeats(spark):
    plain = [f"w{i}" for i in range(60)]
    texts = [plain, [*plain, *plain[:3]], [*plain[:3], *plain[:3], *plain[3:]], [*plain, *plain[:2]], ["a"] * 60, ["a"] * 3, ["a", "b"], []]
    df = spark.createDataFrame([(i, " ".join(x), "x") for i, x in enumerate(texts)], "doc_id long, text string, lang string")
    found = quality.base_features(df, quality.common_words(df))
    assert re.search(r"CASE WHEN \(size\(array_distinct\(hashes[^)]*\)[^<]*< size\(hashes", found._jdf.queryExecution().optimizedPlan().toString())
    assert {r["doc_id"]: r["n_repeat_words"] for r in found.collect()} == {i: counts(" ".join(x))[4] for i, x in enumerate(texts)}


def test_classes_of_all_plain_code_points(spark):
    """The commonest characters are left out before classes are counted; no counted class may lose one."""
    texts = [chr(c) for c in range(1, 0x250)] + ["".join(map(chr, range(1, 0x250))), "zß\u00d7÷ÿŸ \U0001d400a\U0001f600é#É9"]
    df = spark.createDataFrame([(i, t, "x") for i, t in enumerate(texts)], "doc_id long, text string, lang string")
    names = list(quality.CLASSES)
    whole = df.select("doc_id", *(F.regexp_count("text", F.lit(p)).alias(c) for c, p in quality.CLASSES.items()))
    expected = {r["doc_id"]: [r[c] for c in names] for r in whole.collect()}
    got = quality.base_features(df, quality.common_words(df)).select("doc_id", "class_hist").collect()
    assert {r["doc_id"]: r["class_hist"][:-1] for r in got} == expected
