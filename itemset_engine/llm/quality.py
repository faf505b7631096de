"""Quality rules by distribution divergence, in DataFrame functions only (native).

A document's histogram over character classes and over common words of its language is held
against the language's reference by Jensen-Shannon distance (base 2, so 0 to 1).  The common words of a language
are the ``COMMON`` most frequent of its own documents that are long enough, counted over all of them.  References are
sums over all documents of the language that pass the base rules.  Guards: a document
with fewer than ``min_chars`` characters has no verdict on classes, one with fewer than
``min_words`` words none on common words; without a verdict it is kept.

Null text counts as no words and fails the base rules, as does any text of under 50 words.  Null
language is a language of its own.  Very long texts are read whole.  Repeated rows are judged one by one.  An empty
table gives an empty result.  Extra columns are ignored.
"""

from __future__ import annotations

from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

from itemset_engine.llm import common
from itemset_engine.plans import storage

#: Common words of a language.
COMMON = 30
#: A common word makes up this share of a language's words or more: so no language has more than 1 / LEAST_SHARE candidates.
LEAST_SHARE = 0.002
#: Lengths in bytes that are told apart before a word is looked up.
MARKS = 15
#: Words of a document that the base rules ask for.
LEAST_WORDS = 50
# Character classes that are counted; all other characters are one more class.
CLASSES = {
    "upper": r"\p{Lu}",
    "digit": r"[0-9]",
    "blank": r"[\x20\x09-\x0D]",
    "symbol": r"[#*$%&|<>]",
    "mark": r"""[.,;:!?'"()\[\]{}/\\@^_`~+=-]""",
}
#: Most characters of a text are lower-case Latin letters or blanks: of the classes, only "blank" has any of these.
COMMONEST = r"[a-z\xDF-\xF6\xF8-\xFF\x20\x09-\x0D]"


def bare(word: Column) -> Column:
    """A word as it is counted: in lower case, without punctuation around it."""
    return F.lower(F.trim(word, F.lit(",.;:")))


def bare_words(text: Column) -> Column:
    """``bare`` of each word of a non-null text, all in one split.

    A run of punctuation is looked at from its start only, so that a long one takes no time of its square.
    The look ahead changes no match; it passes over letters in fewer steps.
    """
    whole = F.trim(F.lower(F.trim(text, F.lit(common.BLANK_CHARS))), F.lit(",.;:"))
    return F.split(whole, rf"(?=[\x20\x09-\x0D,.;:])(?:(?<![,.;:])[,.;:]++)?{common.BLANKS}[,.;:]*")


def marks_of(words: Column) -> Column:
    """By length (that of MARKS or more in one), 64 bits of which each word of that length sets one by its hash."""
    slot = lambda j: F.aggregate(words, F.lit(0).cast("long"), lambda a, w: F.when(_length(w) == j, a.bitwiseOR(_mark(w))).otherwise(a))
    return F.transform(F.sequence(F.lit(0), F.lit(MARKS)), slot)


def _length(word: Column) -> Column:
    return F.least(F.octet_length(word), F.lit(MARKS))


def _mark(word: Column) -> Column:
    return F.call_function("shiftleft", F.lit(1).cast("long"), F.hash(word).bitwiseAND(63))


def _with_words(docs: DataFrame) -> DataFrame:
    """doc_id, grp (the language), text and words."""
    text = common.text_of()
    return docs.select("doc_id", F.col("lang").cast("string").alias("grp"), text.alias("text"), common.words_of(text).alias("words"))


def word_counts(docs: DataFrame) -> DataFrame:
    """(grp, word, c): per language the counts of words as they stand in documents that are long enough."""
    # Not by where(), which moves below the split, and then texts are split for its conditions once more.
    each = _with_words(docs).select("grp", F.explode(F.when(F.size("words") >= LEAST_WORDS, F.col("words"))).alias("word"))
    return each.groupBy("grp", "word").agg(F.count("*").alias("c"))


def common_words(docs: DataFrame) -> DataFrame:
    """(grp, common): per language its most frequent words, the most frequent first, ties by code point."""
    raw = word_counts(docs)  # words as they stand first: far fewer are left to be bared
    counts = storage.stage(raw.groupBy("grp", bare(F.col("word")).alias("word")).agg(F.sum("c").alias("c")), "quality-words")
    totals = counts.groupBy(F.col("grp").alias("g")).agg(F.sum("c").alias("total"))
    often = counts.join(common.side(totals, "quality-totals"), F.col("grp").eqNullSafe(F.col("g"))).where((F.col("c") >= LEAST_SHARE * F.col("total")) & (F.col("word") != ""))
    ranked = F.array_sort(F.collect_list(F.struct((-F.col("c")).alias("c"), "word")))  # at most 1 / LEAST_SHARE of a language
    return often.groupBy("grp").agg(F.transform(F.slice(ranked, 1, COMMON), lambda x: x["word"]).alias("common"))


def window_masks(n: Column, head_bits: int = 64) -> tuple[Column, Column]:
    """Of a window's 64-bit key in a text of ``n`` words, the bits of its position, and those of its hash.

    These are as many bits as the position and the sign leave free, ``head_bits`` at most.
    """
    low = F.call_function("shiftleft", F.lit(1).cast("long"), F.length(F.bin(n))) - 1
    high = F.lit(2**63 - 1) if head_bits >= 63 else F.call_function("shiftleft", low + 1, F.lit(head_bits)) - 1
    return low, high.bitwiseXOR(low)


def window_hashes(words: Column, n: Column) -> Column:
    """A hash of each 3-word window of ``words``, in order; ``n`` is the number of words."""
    each = F.transform(F.slice(words, 1, n - 2), lambda w, i: F.xxhash64(w, F.get(words, i + 1), F.get(words, i + 2)))
    return F.when(n >= 3, each).otherwise(F.array().cast("array<long>"))


def window_keys(hashes: Column, high: Column) -> Column:
    """Of each window, the bits ``high`` of its hash above its position, sorted; none is negative.

    Sorting puts windows with equal hashes side by side.
    """
    return F.sort_array(F.transform(hashes, lambda h, i: h.bitwiseAND(high).bitwiseOR(i.cast("long"))))


def base_features(docs: DataFrame, lists: DataFrame, head_bits: int = 64) -> DataFrame:
    """doc_id, grp, the base counts and the two histograms; ``lists`` has each language's common words."""
    lists = lists.select(F.col("grp").alias("g"), "common", marks_of(F.col("common")).alias("marks"))
    step = _with_words(docs).join(common.side(lists, "quality-lists", 10_000), F.col("grp").eqNullSafe(F.col("g")), "left").drop("g")
    # Most words that aren't common fail on their mark; the others are looked up.
    marked = lambda w: F.get("marks", _length(w)).bitwiseAND(_mark(w)) != 0
    asked = F.when(F.size("words") > 0, F.filter(bare_words(F.col("text")), marked)).otherwise(F.array().cast("array<string>"))
    step = step.withColumns({"n": F.size("words"), "common": F.coalesce("common", F.array().cast("array<string>")), "rare": F.regexp_replace("text", f"{COMMONEST}++", "")})
    low, high = window_masks(F.col("n"), head_bits)
    step = step.withColumns({"low": low, "high": high})
    lines = F.filter(F.split("text", "\n"), lambda x: F.trim(x, F.lit(common.BLANK_CHARS)) != "")
    counts = {c: F.regexp_count("rare", F.lit(p)).cast("long") for c, p in CLASSES.items() if c != "blank"}
    counts["blank"] = (F.length("text") - F.length(F.array_join("words", ""))).cast("long")  # the words are there already
    step = step.select(
        "doc_id",
        "grp",
        F.length("text").cast("long").alias("chars"),
        "n",
        "words",
        "low",
        "high",  # used twice below: a column used once would be put into the loop over windows
        window_hashes(F.col("words"), F.col("n")).alias("hashes"),
        lines.alias("lines"),
        F.array_remove(F.transform(asked, lambda w: F.array_position("common", w)), 0).alias("hits"),
        *(x.alias(c) for c, x in counts.items()),
    )
    # Most texts repeat no window, which their hashes tell in one step.
    repeats = F.size(F.array_distinct("hashes")) < F.size("hashes")
    step = step.withColumn("keys", F.when(repeats, window_keys(F.col("hashes"), F.col("high"))).otherwise(F.array().cast("array<long>"))).drop("hashes")
    get, words = (lambda j: F.get("keys", j)), F.col("words")
    place_of = lambda x: x.bitwiseAND(F.col("low")).cast("int")
    word = lambda x, k: F.get(words, place_of(x) + k)

    def same_words(x: Column, y: Column) -> Column:
        same = word(x, 0) == word(y, 0)
        for k in (1, 2):
            same = same & (word(x, k) == word(y, k))
        return F.coalesce(same, F.lit(False))

    clash = lambda x, y: x.bitwiseXOR(y).bitwiseAND(F.col("high")) == 0  # noqa: E731  equal hashes
    # Each neighbouring pair of equal windows marks both of its starts.  Where equal hashes hold different words,
    # which is rare, a window is compared with all of its hash.
    near = F.filter(F.sequence(F.lit(0), F.size("keys") - 2), lambda j: get(j).bitwiseXOR(get(j + 1)) <= F.col("low"))
    step = step.withColumn("near", F.when(F.size("keys") >= 2, near).otherwise(F.array().cast("array<int>")))
    found = F.filter("near", lambda j: same_words(get(j), get(j + 1)))
    mixed = F.filter("near", lambda j: ~same_words(get(j), get(j + 1)))
    both = lambda js: F.flatten(F.transform(js, lambda j: F.array(get(j), get(j + 1))))
    again = F.filter(both(mixed), lambda x: F.exists(F.filter("keys", lambda y: clash(x, y) & (x != y)), lambda y: same_words(x, y)))
    step = step.withColumn("starts", F.sort_array(F.array_distinct(F.transform(F.concat(both(found), again), place_of))))
    s = lambda j: F.get("starts", j)
    gaps = F.transform(F.sequence(F.lit(0), F.size("starts") - 2), lambda j: F.least(F.lit(3), s(j + 1) - s(j)))
    covered = F.when(F.size("starts") == 0, 0).when(F.size("starts") == 1, 3).otherwise(F.aggregate(gaps, F.lit(3), lambda a, x: a + x))
    classes = [F.col(c) for c in CLASSES]
    rest = F.col("chars") - sum(classes[1:], classes[0])
    bins = [F.size("hits") - F.size(F.array_remove("hits", k)) for k in range(1, COMMON + 1)]
    return step.select(
        "doc_id",
        "grp",
        "chars",
        F.col("n").cast("long").alias("n_words"),
        (F.col("chars") - F.col("blank")).alias("word_chars"),
        F.col("symbol").alias("n_symbols"),
        (F.size("lines") - F.size(F.array_distinct("lines"))).cast("long").alias("n_dup_lines"),
        covered.cast("long").alias("n_repeat_words"),
        F.array(*classes, rest).alias("class_hist"),
        F.array(*bins, F.col("n") - F.size("hits")).cast("array<long>").alias("word_hist"),
    ).withColumn("base_failed", (F.col("n_words") < LEAST_WORDS) | (100 * F.col("n_repeat_words") > 50 * F.col("n_words")))


def js_distance(p: Column, q: Column) -> Column:
    """Jensen-Shannon distance of two histograms of counts, null if either is empty."""
    total = lambda h: F.aggregate(h, F.lit(0.0), lambda a, x: a + x)
    # An array of one binds the total, which is otherwise summed again for each bin.
    norm = lambda h: F.get(F.transform(F.array(total(h)), lambda t: F.transform(h, lambda x: F.try_divide(x.cast("double"), t))), F.lit(0))

    def part(a: Column, b: Column) -> Column:
        mean = (a + b) / 2
        term = lambda x: F.when(x > 0, x * F.log2(F.try_divide(x, mean))).otherwise(0.0)
        return (term(a) + term(b)) / 2

    both = F.zip_with(norm(p), norm(q), part)
    return F.when((total(p) > 0) & (total(q) > 0), F.sqrt(F.greatest(F.lit(0.0), F.aggregate(both, F.lit(0.0), lambda a, x: a + x))))


def references(good: DataFrame) -> DataFrame:
    """Per language, the summed histograms of the documents given."""
    def summed(col: str, size: int) -> Column:
        return F.array(*(F.sum(F.get(col, F.lit(i))) for i in range(size)))

    return good.groupBy(F.col("grp").alias("g")).agg(summed("class_hist", len(CLASSES) + 1).alias("class_ref"), summed("word_hist", COMMON + 1).alias("word_ref"))


def judge(docs: DataFrame, max_class: float = 0.18, max_word: float = 0.30, min_chars: int = 200, min_words: int = 100, head_bits: int = 64) -> DataFrame:
    """The base counts, both distances, base_failed and kept for every document.

    References are made twice: from all documents that pass the base rules, then from those of
    them that the first references keep, so that junk doesn't shape what it is held against.
    """
    features = storage.stage(base_features(docs, common_words(docs), head_bits), "quality-features")

    def measured(good: DataFrame) -> DataFrame:
        joined = features.join(common.side(references(good), "quality-references", 10_000), F.col("grp").eqNullSafe(F.col("g")), "left")
        d_class = F.when(F.col("chars") >= min_chars, js_distance(F.col("class_hist"), F.col("class_ref")))
        d_word = F.when(F.col("n_words") >= min_words, js_distance(F.col("word_hist"), F.col("word_ref")))
        far = (F.coalesce(d_class, F.lit(0.0)) > max_class) | (F.coalesce(d_word, F.lit(0.0)) > max_word)
        return joined.select(*features.columns, d_class.alias("class_distance"), d_word.alias("word_distance"), (~F.col("base_failed") & ~far).alias("kept"))

    first = measured(features.where(~F.col("base_failed")))
    return measured(first.where("kept")).select(
        "doc_id", "n_words", "word_chars", "n_symbols", "n_dup_lines", "n_repeat_words", "base_failed", "kept", "class_distance", "word_distance"
    )
