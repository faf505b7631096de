"""Order MinHash fingerprints, in DataFrame functions only (native).

A text's word pairs are numbered by occurrence, so that a pair found three times gives three
items.  The items stand on a circle by their hashes; it has 64 marks at equal distances, and the first two items
from a mark on are the two smallest under that mark's order.  They are kept in text order and hashed as one tuple.
Where many items stand between two marks these pairs are independent; where few or none do, a mark
borrows the next ones, so every tuple has its two items and an order, however short the text.  Two texts agree at a
mark if the same two items come first there and stand in the same order, which moved or replaced passages upset:
likeness follows edit distance, not mere word overlap.  Likeness is the share of the 64 marks that agree.

Null and blank texts have no items and an empty fingerprint; two of these have likeness 1, one
and another text 0.  A text of one word or two has one item, which is a tuple alone.  Long texts are taken whole.  Equal texts
have equal fingerprints.  Repeated rows are documents of their own; equal doc_ids are ordered by
text hash, null doc_ids come last.  An empty table gives an empty result, a single document is its
own next.  Extra columns are ignored.
"""

from __future__ import annotations

from pyspark.sql import Column, DataFrame, Window
from pyspark.sql import functions as F

from itemset_engine.llm import common
from itemset_engine.plans import ordering, storage

BIN_BITS = 6
MARKS = 1 << BIN_BITS
KEPT_BITS = 24


def _left(x: Column, bits: Column) -> Column:
    return F.call_function("shiftleft", x, bits)


def _right(x: Column, bits: Column) -> Column:
    return F.call_function("shiftright", x, bits)


def _bin(x: Column) -> Column:
    return F.shiftrightunsigned(x, 64 - BIN_BITS).cast("int")


def add_signature(df: DataFrame, text: Column, name: str) -> DataFrame:
    """Add ``name``: the fingerprint as an array of INT, a mark's number above a 24-bit tuple hash.

    Arrays that lambda functions look into are columns of their own, each with several uses, so
    that the optimizer doesn't inline them into the loops.
    """
    kept = df.columns
    w, n, hs, bits, low, keys, near, one, many, nth, items, chosen, bins, mask_of, at = (f"__omh_{x}" for x in ("w", "n", "hs", "bits", "low", "keys", "near", "one", "many", "nth", "items", "chosen", "bins", "mask", "at"))
    c, longs = F.col, F.array().cast("array<long>")
    df = df.withColumn(w, common.words_of(text)).withColumn(n, F.size(w))
    pairs = F.transform(F.sequence(F.lit(0), c(n) - 2), lambda i: F.xxhash64(F.get(w, i), F.get(w, i + 1)))
    df = df.select(*kept, F.when(c(n) == 0, longs).when(c(n) == 1, F.array(F.xxhash64(F.get(w, F.lit(0))))).otherwise(pairs).alias(hs), F.length(F.bin(c(n))).alias(bits))
    # Sorted words of a hash's upper bits and a position: equal pairs stand side by side in text order.  ``low`` masks the position.
    ordered = F.sort_array(F.transform(hs, lambda h, i: _left(h, c(bits)).bitwiseOR(i.cast("long"))))
    df = df.select(*kept, hs, bits, ordered.alias(keys), (_left(F.lit(1).cast("long"), c(bits)) - 1).alias(low))
    head = lambda x: _right(x, c(bits))
    same = lambda j: F.call_function("shiftrightunsigned", F.get(keys, j).bitwiseXOR(F.get(keys, j + 1)), c(bits)) == 0  # noqa: E731  null after the last
    df = df.select(*kept, hs, bits, low, keys, F.filter(F.sequence(F.lit(0), F.size(keys)), same).alias(near))
    both = F.array_distinct(F.flatten(F.transform(near, lambda j: F.array(F.get(keys, j), F.get(keys, j + 1)))))
    df = df.select(*kept, hs, bits, low, keys, both.alias(many))
    df = df.select(*kept, hs, bits, low, many, F.when(F.size(many) == 0, c(keys)).otherwise(F.array_except(keys, many)).alias(one))
    # Where each run of equal pairs starts: a running maximum by doubling steps.
    first = F.transform(many, lambda x, j: F.when(F.coalesce(head(x) == head(F.get(many, j - 1)), F.lit(False)), 0).otherwise(j))
    steps = F.transform(F.sequence(F.lit(0), F.length(F.bin(F.size(many)))), lambda p: F.call_function("shiftleft", F.lit(1), p))
    running = F.aggregate(steps, first, lambda acc, s: F.transform(acc, lambda x, j: F.greatest(x, F.coalesce(F.get(acc, j - s), F.lit(0)))))
    df = df.select(*kept, hs, low, one, many, F.when(F.size(many) == 0, F.array().cast("array<int>")).otherwise(F.transform(running, lambda x, j: j - x)).alias(nth))
    place = lambda x: x.bitwiseAND(c(low))
    item = lambda x, k: F.xxhash64(F.get(hs, place(x).cast("int")), k).bitwiseAND(F.bitwise_not(c(low))).bitwiseOR(place(x))
    singles = F.transform(one, lambda x: item(x, F.lit(0)))
    repeats = F.zip_with(many, nth, item)
    df = df.select(*kept, hs, low, F.sort_array(F.concat(singles, repeats)).alias(items))
    first_two = lambda x, j: F.coalesce(F.shiftrightunsigned(x.bitwiseXOR(F.get(items, j - 2)), 64 - BIN_BITS) != 0, F.lit(True))  # noqa: E731  between two marks
    df = df.select(*kept, hs, low, F.filter(items, first_two).alias(chosen))
    # Of the marks: bit b is 1 if an item of ``chosen`` stands between mark b and the next.
    df = df.select(*kept, hs, low, chosen, F.transform(chosen, _bin).alias(bins))
    df = df.withColumn(mask_of, F.aggregate(bins, F.lit(0).cast("long"), lambda acc, x: acc.bitwiseOR(_left(F.lit(1).cast("long"), x))))
    m = F.size(chosen)
    pair_hash = lambda x: F.get(hs, place(x).cast("int"))

    def start(b: Column) -> Column:
        """Where in ``chosen`` the first item from mark ``b`` on stands."""
        turned = F.call_function("shiftrightunsigned", F.col(mask_of), b).bitwiseOR(_left(F.col(mask_of), MARKS - b))
        lowest = turned.bitwiseAND(F.try_subtract(F.lit(0).cast("long"), turned))  # null if only the topmost bit is 1
        ahead = F.coalesce(F.bit_count(lowest - 1), F.lit(MARKS - 1))  # marks until one with an item
        return F.array_position(bins, (b + ahead) % MARKS).cast("int") - 1

    def entry(a: Column, b: Column) -> Column:
        """The tuple from mark ``b`` on, whose first item is at ``a``; arrays are sorted, so the item after the last is the first."""
        one, two = F.get(chosen, a), F.get(chosen, (a + 1) % m)
        swap = place(one) > place(two)
        first, second = F.when(swap, pair_hash(two)).otherwise(pair_hash(one)), F.when(swap, pair_hash(one)).otherwise(pair_hash(two))
        tuple_hash = F.when(m == 1, F.xxhash64(pair_hash(one))).otherwise(F.xxhash64(first, second))
        return _left(b, F.lit(KEPT_BITS)).bitwiseOR(tuple_hash.bitwiseAND(F.lit((1 << KEPT_BITS) - 1)).cast("int"))

    all_marks = F.sequence(F.lit(0), F.lit(MARKS - 1))
    df = df.select(*kept, hs, low, chosen, F.transform(all_marks, start).alias(at))
    return df.select(*kept, F.when(m == 0, F.array().cast("array<int>")).otherwise(F.transform(at, entry)).alias(name))


def likeness(a: Column, b: Column) -> Column:
    both = F.size(F.array_intersect(a, b)) / MARKS
    return F.when((F.size(a) == 0) & (F.size(b) == 0), 1.0).otherwise(both)


def signature_text(sig: Column) -> Column:
    """Eight hexadecimal digits a mark, in order of marks."""
    return F.lower(F.array_join(F.transform(sig, lambda x: F.lpad(F.hex(x.cast("long").bitwiseAND(F.lit(0xFFFFFFFF))), 8, "0")), ""))


def with_next(df: DataFrame, key: str, carry: list[str], rows_per_bucket: int = 8192) -> DataFrame:
    """Add next_<c> for each column of ``carry``: that of the row after this one by descending doc_id, after the last the first.

    Equal doc_ids are in descending order of the BIGINT ``key``, null ones come last.  Rows meet in range buckets.  The
    first row of a bucket is also sent, as a guest, to the end of the bucket before it, so one shuffle suffices and no
    window is global.
    """
    cuts = ordering.range_cuts(df, "doc_id", F.col(key), rows_per_bucket)
    up = ordering.bucket_of(cuts, F.col("doc_id"), F.col(key))
    if cuts.inner:  # rows of one id are told apart by where they stand, which has to stay
        df = storage.stage(df, "next-rows")
    cut = df.withColumn("__b", F.when(F.col("doc_id").isNull(), F.lit(cuts.total) - up).otherwise(-up))  # ascending in order of rows
    named = F.struct("doc_id", F.shiftright(key, ordering.PLACE_BITS).alias("tie"))  # the part of the key that says nothing of places
    heads = cut.groupBy("__b").agg(F.max(named).alias("__top"))
    in_turn = Window.orderBy("__b")  # one row per bucket: a few times ordering.MAX_BUCKETS at most
    everything = in_turn.rowsBetween(Window.unboundedPreceding, Window.unboundedFollowing)
    heads = heads.select("__b", "__top", F.coalesce(F.lag("__b").over(in_turn), F.last("__b").over(everything)).alias("__host"))
    joined = cut.join(F.broadcast(heads), "__b")  # bounded as above
    is_head = named.eqNullSafe(F.col("__top"))
    seat = lambda b, guest: F.struct(F.col(b).alias("b"), F.lit(guest).alias("guest"))
    seats = F.when(is_head, F.array(seat("__b", 0), seat("__host", 1))).otherwise(F.array(seat("__b", 0)))
    seated = joined.select(*df.columns, F.explode(seats).alias("__s")).select(*df.columns, F.col("__s.b").alias("__b"), F.col("__s.guest").alias("__guest"))
    w = Window.partitionBy("__b").orderBy("__guest", F.col("doc_id").desc_nulls_last(), F.col(key).desc())
    return seated.select(*df.columns, "__guest", *(F.lead(c).over(w).alias(f"next_{c}") for c in carry)).where("__guest = 0").drop("__guest")


def edited_fingerprints(docs: DataFrame) -> DataFrame:
    """Fingerprints of every text and of the text whose last half gives way to the start of the next document's."""
    base = docs.select("doc_id", common.text_of().alias("text"))
    base = base.withColumn("n_chars", F.length("text").cast("long")).withColumn("tie", ordering.second_key("text"))
    placed = with_next(add_signature(base, F.col("text"), "sig"), "tie", ["text", "sig"])
    half = F.floor(F.col("n_chars") / 2).cast("int")
    edited = F.concat(F.substring("text", F.lit(1), F.col("n_chars").cast("int") - half), F.substring("next_text", F.lit(1), half))
    near = placed.select("doc_id", "n_chars", "sig", likeness(F.col("sig"), F.col("next_sig")).alias("near_next"), edited.alias("edited"))
    both = add_signature(near, F.col("edited"), "edited_sig")
    return both.select(
        "doc_id", "n_chars", F.sha2("edited", 256).alias("edited_sha256"),
        signature_text(F.col("sig")).alias("fingerprint"), signature_text(F.col("edited_sig")).alias("edited_fingerprint"),
        likeness(F.col("sig"), F.col("edited_sig")).alias("near_edited"), "near_next",
    )
