"""Mixing sources to target weights by pivotal dependent rounding.

Every document of a source gets the same fractional number of copies, target / source size.  The
whole part is taken as it is; the fractional parts are rounded by moving mass, in a random direction
that keeps each expectation, until one of the sides is 0 or 1.  The moved mass is measured in words, so
the words of a source stay constant throughout.  Documents are met in order of size, the largest first: one is
paired with all that follow, from or to which the mass flows evenly, where these can settle it either way, and
else with the next one alone.  So large documents are settled while there are smaller ones to make up for
them, and small ones are left for the end.  A bucket leaves at most one fractional document; the buckets of a
source have about ``bucket_rows`` rows each, and what they leave meets in a reduction tree until one document
is left per source.  That one goes to the nearer side: only its chance is not kept.

Results depend on the rows and the seed only, not on how they are partitioned: buckets come from
hashes, rows within them are sorted, and random numbers are hashes of row keys.  Rows equal in id, source and text
are one unit of as many copies, dealt out evenly, so none of them is special and no task gathers them.  Null text
counts as no words (such rows are taken whole copies only), null source sorts last as a source of its
own.  Extra columns are ignored, or kept by ``mixed_documents``.  An empty table gives no rows.
"""

from __future__ import annotations

from collections.abc import Sequence

import numpy as np
import pandas as pd
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from itemset_engine.llm import common
from itemset_engine.plans import ordering, storage

FAN_IN = 256
BUCKET_ROWS = 512
#: Rows equal in id, source and text that one task writes out.
SLICE = 65_536
#: Sides of one row per source are broadcast up to so many sources, and joined by shuffle beyond.
BROADCAST_SOURCES = 100_000


def source_targets(sources: DataFrame, weights: Sequence[float] = (1, 2, 3), most_times: float = 3.0) -> DataFrame:
    """(source, source_size, ...) -> the same with target.

    Sources in code-point order, null last, weigh ``weights`` in turn.  Targets share the sum of
    all sizes by weight; one above ``most_times`` its source's size stops there and the rest is
    shared again.  Each round brings two sums to the driver.
    """
    in_turn = ordering.with_row_number(sources, [F.col("source").asc_nulls_last()], "__rank")
    ranked = storage.stage(
        in_turn.withColumn("__weight", F.element_at(F.lit([float(w) for w in weights]), (F.col("__rank") % len(weights) + 1).cast("int")))
        .withColumn("__cap", F.col("source_size") * F.lit(float(most_times))),
        "source-weights",
    )
    total = ranked.agg(F.sum("source_size").alias("t")).first()["t"] or 0
    share = None
    while True:
        free = F.lit(True) if share is None else F.col("__weight") * F.lit(share) <= F.col("__cap")
        row = ranked.agg(
            F.sum(F.when(free, F.col("__weight"))).alias("w"),
            F.sum(F.when(~free, F.col("__cap"))).alias("c"),
        ).first()
        if not row["w"]:
            break
        new = (total - (row["c"] or 0.0)) / row["w"]
        if share is not None and new <= share * (1 + 1e-12):
            break
        share = new
    goal = F.least(F.col("__weight") * F.lit(float(share or 0.0)), F.col("__cap"))
    return ranked.select(*sources.columns, goal.alias("target"))


def _whole(x: float) -> float:
    near = round(x)
    return float(near) if abs(x - near) < 1e-12 else x


def settle(size: np.ndarray, part: np.ndarray, toss: np.ndarray, dice: np.ndarray) -> np.ndarray:
    """Pivotal rounding of ``part`` in the order given, keeping sum(size * part); at most one stays fractional.

    ``toss`` decides for a document against all that follow, ``dice`` for one that is paired with the document held.
    """
    out, held = part.astype(float), -1
    order = np.flatnonzero((out > 0) & (out < 1))
    at = 0
    while at < len(order):
        if held < 0:
            held, at = order[at], at + 1
            continue
        pool = order[at:]
        pool = pool[(out[pool] > 0) & (out[pool] < 1)]
        if not len(pool):
            break
        p, b, q = out[pool], size[held], out[held]
        sway = p * (1 - p)
        room = float((size[pool] * sway).sum())
        up, down = (1 - q) * b / room, q * b / room  # how far the pool falls if the document is taken, and rises if not
        if up * (1 - p).max() < 1 and down * p.max() < 1:
            taken = toss[held] < q  # expectations stay: q * up = (1 - q) * down
            out[pool] = p - up * sway if taken else p + down * sway
            out[held], held = float(taken), -1
            continue
        i, at = order[at], at + 1
        if not 0 < out[i] < 1:
            continue
        p, a = out[i], size[i]
        up, down = min((1 - p) * a, q * b), min(p * a, (1 - q) * b)  # mass that can move from the held one to this, and back
        if dice[i] * (up + down) < down:  # chance of moving up is down / (up + down)
            p, q = (1.0, q - up / b) if up == (1 - p) * a else (p + up / a, 0.0)
        else:
            p, q = (0.0, q + down / b) if down == p * a else (p - down / a, 1.0)
        out[i], out[held] = p, q = _whole(p), _whole(q)
        if 0 < p < 1:
            held = i
        elif not 0 < q < 1:
            held = -1
    return out


def _settle_group(last: bool):
    def run(pdf: pd.DataFrame) -> pd.DataFrame:
        pdf = pdf.sort_values(["size", "toss", "k1", "k2"], ascending=[False, True, True, True], kind="stable")
        part = settle(*(pdf[c].to_numpy(float) for c in ("size", "part", "toss", "dice")))
        return pdf.assign(part=np.round(part) if last else part, bucket=pdf["bucket"] // FAN_IN)

    return run


def _plan(docs: DataFrame, weights: Sequence[float], most_times: float, seed: int, bucket_rows: int) -> DataFrame:
    """Per distinct (id, source, text): k1, k2, each (how many rows), doc_id, source, size, source_size, target and total, their copies in all."""
    spark = docs.sparkSession
    storage.ship_package(spark)
    k1, k2 = common.row_key()
    sized = docs.select(
        "doc_id", F.col("source").cast("string").alias("source"), F.size(common.words_of(common.text_of())).cast("long").alias("size"), k1.alias("k1"), k2.alias("k2")
    )
    units = storage.stage(sized.groupBy("k1", "k2", "doc_id", "source", "size").agg(F.count("*").alias("each")), "mix-units")
    sources = units.groupBy("source").agg(F.sum(F.col("size") * F.col("each")).alias("source_size"), F.ceil(F.count("*") / bucket_rows).cast("long").alias("buckets"))
    targets = storage.stage(source_targets(sources, weights, most_times), "mix-targets")
    bounds = targets.agg(F.count("*").alias("n"), F.max("buckets").alias("b")).first()
    side = targets.withColumnRenamed("source", "__source")
    side = F.broadcast(side) if bounds["n"] <= BROADCAST_SOURCES else side
    ratio = F.when(F.col("source_size") > 0, F.col("target") / F.col("source_size")).otherwise(F.lit(0.0))
    rows = units.join(side, F.col("source").eqNullSafe(F.col("__source"))).drop("__source").withColumn("__copies", ratio * F.col("each"))
    rows = rows.withColumn("whole", F.floor(F.col("__copies") + 1e-9)).withColumn("part", F.greatest(F.lit(0.0), F.col("__copies") - F.col("whole"))).drop("__copies")
    drawn = lambda salt: F.xxhash64(F.lit(seed + salt), "k1", "k2")
    unit = lambda salt: drawn(salt).bitwiseAND(F.lit(2**53 - 1)) / F.lit(float(2**53))
    loose = rows.where((F.col("part") > 1e-9) & (F.col("size") > 0)).select(
        "k1", "k2", "source", "size", "part", unit(1).alias("toss"), unit(2).alias("dice"), F.pmod(drawn(3), F.col("buckets")).alias("bucket")
    )
    schema, settled, buckets = loose.schema, None, bounds["b"] or 1
    while True:  # levels of the tree: the number of a source's buckets shrinks by FAN_IN each time
        last = buckets == 1
        level = storage.stage(loose.groupBy("source", "bucket").applyInPandas(_settle_group(last), schema), "mix-level")
        ends = level.where((F.col("part") <= 0) | (F.col("part") >= 1))
        settled = ends if settled is None else settled.unionByName(ends)
        if last:
            break
        loose = level.where((F.col("part") > 0) & (F.col("part") < 1))
        buckets = -(-buckets // FAN_IN)
    chosen = settled.where(F.col("part") >= 1).select("k1", "k2", F.lit(1).alias("extra"))
    total = (F.col("whole") + F.coalesce(F.col("extra"), F.lit(0))).cast("long")
    return storage.stage(rows.join(chosen, ["k1", "k2"], "left").select("k1", "k2", "each", "doc_id", "source", "size", "source_size", "target", total.alias("total")), "mix-plan")


def _dealt(rows: DataFrame, a: str, b: str, each: str, total: str, copies: str) -> DataFrame:
    """Rows that carry their unit's ``each`` and ``total``, and ``copies``: the total dealt evenly among the unit's rows."""
    (nth,) = common.fresh(rows, "mix_nth")
    even = F.expr(f"`{total}` div `{each}`")
    alone = rows.where(F.col(total) % F.col(each) == 0).withColumn(copies, even)
    odd = common.numbered_repeats(rows.where(F.col(total) % F.col(each) != 0), [a, b], nth)
    return alone.unionByName(odd.withColumn(copies, even + (F.col(nth) <= F.col(total) % F.col(each)).cast("long")).drop(nth))


def mix(docs: DataFrame, weights: Sequence[float] = (1, 2, 3), most_times: float = 3.0, seed: int = 11, bucket_rows: int = BUCKET_ROWS) -> DataFrame:
    """Per document: doc_id, size, source, source_size, target, copies and taken."""
    plan = _plan(docs, weights, most_times, seed, bucket_rows)
    # A unit of several rows becomes as many rows; a very large one is first dealt out in slices.
    few = plan.where(F.col("each") <= SLICE).withColumn("__nth", F.expr("explode(sequence(1L, each))"))
    slices = plan.where(F.col("each") > SLICE).withColumn("__slice", F.expr(f"explode(sequence(0L, (each - 1) div {SLICE}))")).repartition("k1", "__slice")
    many = slices.withColumn("__nth", F.expr(f"explode(sequence({SLICE} * __slice + 1, least({SLICE} * (__slice + 1), each)))")).drop("__slice")
    copies = F.expr("total div each") + (F.col("__nth") <= F.col("total") % F.col("each")).cast("long")
    return few.unionByName(many).select("doc_id", "source", "size", "source_size", "target", copies.alias("copies"), (copies * F.col("size")).alias("taken"))


def mixed_documents(docs: DataFrame, weights: Sequence[float] = (1, 2, 3), most_times: float = 3.0, seed: int = 11, bucket_rows: int = BUCKET_ROWS) -> DataFrame:
    """The documents themselves, each as many times as the mix takes it; the columns are those of ``docs``."""
    rows, a, b = common.keyed(docs, "mix_k1", "mix_k2")
    each, total, copies = common.fresh(rows, "mix_each", "mix_total", "mix_copies")
    plan = _plan(docs, weights, most_times, seed, bucket_rows).where("total > 0").select(F.col("k1").alias(a), F.col("k2").alias(b), F.col("each").alias(each), F.col("total").alias(total))
    joined = rows.join(plan, [a, b])
    once = joined.where(F.col(each) == 1).withColumn(copies, F.col(total))
    many = plan.where(F.col(each) > 1)
    if not many.isEmpty():  # rows that occur more than once, with their texts
        once = once.unionByName(_dealt(rows.join(many, [a, b]), a, b, each, total, copies))
    times = once.where(F.col(copies) > 0).withColumn(copies, F.explode(F.sequence(F.lit(1).cast("long"), F.col(copies))))
    return times.select(*common.columns(docs))
