"""Quality classifier with hierarchical empirical Bayes over sites.

A linear classifier with two heads (quality, toxicity) reads which words and which shape marks a
text has.  It is fitted on a bounded sample of labelled rows (``sample``, a parameter: the labels
with the smallest hashes of doc_id).  All of these rows count, but copies among them, whose features have a Jaccard
likeness of ``ALIKE`` or more, share the weight of one row; else their rare words would seem to tell classes apart.
Features that tell the classes apart are found by grouped counts; only they reach the driver, which fits their
weights.  Everything after that covers all documents.  The evidence
g = P(good quality) * P(not toxic) is averaged by host and by path below a host.  Each mean is
shrunk toward its parent's (path to host, host to all documents) with a strength that is the
within-group over the between-group variance, from grouped sums, so sparse sites follow the
global prior.  A document's own evidence is left out of its site's mean.  The log odds of its
evidence move by what its path's posterior differs from the global prior, and it is kept if
they come out at or above zero.

Null text counts as empty and is judged like any text.  Null host or path is a site of its own.
Without any labelled row evidence is 0.5 and every document is kept.  Repeated rows are judged
alike.  Very long texts are read whole.  An empty table gives an empty result.  Extra columns are ignored, or kept by ``filter_documents``.
"""

from __future__ import annotations

import math
import operator
import re
import zlib
from collections import Counter
from collections.abc import Iterator
from dataclasses import dataclass, field

import numpy as np
import pyarrow as pa
from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

from itemset_engine.llm import common
from itemset_engine.plans import storage

SAMPLE = 8_000
#: A word counts as a feature from so many documents of the sample on.
LEAST_DOCUMENTS = 4
#: Likeness from which on labelled rows count as copies.
ALIKE = 0.8
_LETTERS = re.compile(r"[^\W\d_]+")
_SYMBOL = re.compile(r"[#*$%&|<>]")
_UPPER = re.compile(r"[A-ZÀ-ÖØ-Þ]")


def features(text: str) -> set[str]:
    """The different words of a text, how many share their first six letters, and marks (with a blank in them) of its shape."""
    found = _LETTERS.findall(text.lower())
    words = set(found)
    kinds = len(words)
    heads = Counter([w[:6] for w in words if len(w) > 6])
    words.update([f"{h} {min(c, 3)}" for h, c in heads.items()])
    n, chars = len(found), max(1, len(text))
    step = lambda x, *cuts: sum(x >= c for c in cuts)
    size = step(n, 20, 50, 100, 200, 400, 800, 1600, 3200, 6400)
    words.add(f"size {step(n, 5, 20, 50)}")
    words.add(f"symbols {step(len(_SYMBOL.findall(text)) / chars, 0.005, 0.02, 0.05)}")
    words.add(f"upper {step(len(_UPPER.findall(text)) / chars, 0.1, 0.3)}")
    words.add(f"shouts {step(text.count('!') / chars, 0.005, 0.02)}")
    stutter = sum(map(operator.eq, found, found[1:]))
    words.add(f"stutter {step(stutter / max(1, n), 0.05, 0.2, 0.5)}")
    words.add(f"variety {size} {step(kinds / max(1, n), 0.02, 0.05, 0.1, 0.2, 0.3, 0.4, 0.5, 0.6, 0.7, 0.8)}")
    return words


@dataclass
class Model:
    #: Word to its weights for (quality, toxicity) as one complex number, so that one sum serves both.
    weights: dict[str, complex] = field(default_factory=dict)
    bias: complex = 0j
    #: Labelled rows that share their weight with copies.
    copies: int = 0

    def evidence(self, text: str | None) -> float:
        """P(good quality) * P(not toxic)."""
        if not self.weights and not self.bias:
            return 0.5
        hit = features(text or "") & self.weights.keys()
        z = sum(map(self.weights.__getitem__, hit), self.bias)
        return 1 / (1 + math.exp(-max(-30.0, min(30.0, z.real)))) / (1 + math.exp(max(-30.0, min(30.0, z.imag))))


def _logistic(rows: np.ndarray, starts: np.ndarray, cols: np.ndarray, width: int, y: np.ndarray, each: np.ndarray, rounds: int, ridge: float) -> tuple[np.ndarray, float]:
    """Logistic regression on 0/1 features by full-batch Adam; rows weigh ``each``, both classes the same in all."""
    w, b = np.zeros(width), 0.0
    m, v, mb, vb = np.zeros(width), np.zeros(width), 0.0, 0.0
    share = min(max(np.average(y, weights=each), 1e-3), 1 - 1e-3)
    weight = each * np.where(y > 0, 0.5 / share, 0.5 / (1 - share)) / each.sum()
    for t in range(1, rounds + 1):
        z = np.add.reduceat(w[cols], starts) + b
        err = (1 / (1 + np.exp(-np.clip(z, -30, 30))) - y) * weight
        g = np.bincount(cols, err[rows], width) + ridge * w
        gb = err.sum()
        m, v = 0.9 * m + 0.1 * g, 0.99 * v + 0.01 * g * g
        mb, vb = 0.9 * mb + 0.1 * gb, 0.99 * vb + 0.01 * gb * gb
        rate = 0.1 * math.sqrt(1 - 0.99**t) / (1 - 0.9**t)
        w = w - rate * m / (np.sqrt(v) + 1e-8)
        b = b - rate * mb / (math.sqrt(vb) + 1e-8)
    return w, b


def telling(n: float, ones: float, label: str, least_z: float) -> Column:
    """Whether a feature (in rows of weight c, ``label`` of it in the class) has shares in the two classes that differ by ``least_z`` standard errors or more."""
    zeros = n - ones
    if ones <= 0 or zeros <= 0:
        return F.lit(False)
    c, own = F.col("c"), F.col(label)
    p = c / n
    gap = own / ones - (c - own) / zeros
    return F.abs(gap) >= least_z * F.sqrt(p * (1 - p) * (1 / ones + 1 / zeros))


def fit_rows(rows: list[dict], vocabs: tuple[list[str], list[str]], rounds: int = 400, ridge: float = 1e-4) -> Model:
    """A model from rows with words, quality, toxic and weight: each head is fitted on its own vocabulary."""
    weights: dict[str, complex] = {}
    bias = 0j
    share = np.array([r["weight"] for r in rows], float)
    for label, names, unit in (("quality", vocabs[0], 1), ("toxic", vocabs[1], 1j)):
        y = np.array([r[label] for r in rows], float)
        if not len(y) or y.min() == y.max():
            bias += unit * (0 if not len(y) else 10 if y.max() else -10)
            continue
        vocab = {w: i for i, w in enumerate(names)}
        # A feature of its own in every row keeps rows without any other from being empty.
        each = [np.array([len(vocab), *sorted(vocab[w] for w in r["words"] if w in vocab)], np.int64) for r in rows]
        sizes = np.array([len(x) for x in each])
        cols, starts = np.concatenate(each), np.concatenate(([0], np.cumsum(sizes)[:-1]))
        w, b = _logistic(np.repeat(np.arange(len(each)), sizes), starts, cols, len(vocab) + 1, y, share, rounds, ridge)
        bias += unit * (b + w[len(vocab)])
        for word, i in vocab.items():
            weights[word] = weights.get(word, 0j) + unit * w[i]
    return Model(weights, bias)


def labelled_features(docs: DataFrame, labels: DataFrame, sample: int = SAMPLE) -> DataFrame:
    """(i, quality, toxic, words) of at most ``sample`` labels' documents, written out."""
    storage.ship_package(docs.sparkSession)
    chosen = labels.where("doc_id is not null and quality is not null and toxic is not null").select(
        F.col("doc_id").alias("i"), (F.col("quality") > 0).cast("int").alias("quality"), (F.col("toxic") > 0).cast("int").alias("toxic")
    )
    chosen = chosen.orderBy(F.xxhash64("i"), "i", "quality", "toxic").limit(sample)

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch, texts in common.slices(batches, "text"):
            found = [sorted(features(t or "")) for t in texts]
            checks = pa.array([sorted({zlib.crc32(w.encode("utf-8", "replace")) for w in f}) for f in found], pa.list_(pa.int64()))
            yield pa.RecordBatch.from_arrays([*(batch.column(k) for k in range(3)), pa.array(found, pa.list_(pa.string())), checks], names=["i", "quality", "toxic", "words", "checks"])

    both = docs.select("doc_id", "text").join(F.broadcast(chosen), F.col("doc_id") == F.col("i")).select("i", "quality", "toxic", "text")
    rows = both.mapInArrow(common.freeing(run), "i long, quality int, toxic int, words array<string>, checks array<long>")
    rows = storage.stage(rows.withColumn("least", F.slice("checks", 1, 3)), "labelled")
    # Rows whose three smallest checksums agree may be copies of the first of them; whether they are, all their features say.
    # One head or less for each row of the sample.
    head = rows.groupBy("least").agg(F.min(F.struct("i", "checks")).alias("first")).select(F.col("least").alias("l"), F.col("first.checks").alias("other"))
    same = F.size(F.array_intersect("checks", "other")) >= ALIKE * F.size(F.array_union("checks", "other"))
    marked = rows.join(common.side(head, "labelled-heads"), F.col("least") == F.col("l")).select("i", "quality", "toxic", "words", "least", same.alias("alike"))
    marked = storage.stage(marked, "labelled-marked")
    sizes = marked.where("alike").groupBy("least").agg(F.count("*").alias("n")).withColumnRenamed("least", "l")
    joined = marked.join(common.side(sizes, "labelled-sizes"), (F.col("least") == F.col("l")) & F.col("alike"), "left")
    return joined.select("i", "quality", "toxic", "words", (1 / F.coalesce("n", F.lit(1))).alias("weight"))


def fit(docs: DataFrame, labels: DataFrame, sample: int = SAMPLE, least_z: float = 4.5) -> Model:
    """Fit on the labelled documents; of at most ``sample`` of them the telling features reach the driver."""
    rows = storage.stage(labelled_features(docs, labels, sample), "labelled-weighed")
    w = F.col("weight")
    total = lambda c: F.coalesce(F.sum(c), F.lit(0.0))
    sums = rows.agg(total(w).alias("n"), total(w * F.col("quality")).alias("q"), total(w * F.col("toxic")).alias("t"), F.count_if(w < 1).alias("copies")).first()
    counts = rows.select("quality", "toxic", "weight", F.explode("words").alias("w")).groupBy("w").agg(F.sum(w).alias("c"), F.sum(w * F.col("quality")).alias("q"), F.sum(w * F.col("toxic")).alias("t"))
    marked = counts.where((F.col("c") >= LEAST_DOCUMENTS - 1e-6) & (F.col("c") < sums["n"] - 1e-6)).select("w", *(telling(sums["n"], sums[k], k, least_z).alias(f"by_{k}") for k in ("q", "t")))
    words = sorted(marked.where("by_q or by_t").collect())  # each stands in LEAST_DOCUMENTS rows of the sample or more
    table = F.split(F.lit("\n".join(r["w"] for r in words)), "\n")  # no feature holds a line feed
    got = rows.select("i", F.array_intersect("words", table).alias("words"), "quality", "toxic", "weight").orderBy("i", "quality", "toxic", "weight").toArrow().to_pylist()
    model = fit_rows(got, ([r["w"] for r in words if r["by_q"]], [r["w"] for r in words if r["by_t"]]))
    model.copies = sums["copies"]
    return model


def score(docs: DataFrame, model: Model, keep: list[Column]) -> DataFrame:
    """``keep`` and evidence for every document; the model goes to the executors once."""
    spark = docs.sparkSession
    storage.ship_package(spark)
    sent = spark.sparkContext.broadcast(model)  # at most sample * words of a text, see fit()
    chosen = docs.select(*keep, F.col("text").alias("__text"))
    names = chosen.columns[:-1]

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        m = sent.value
        for batch, texts in common.slices(batches, "__text"):
            values = pa.array([m.evidence(t) for t in texts], pa.float64())
            yield pa.RecordBatch.from_arrays([*(batch.column(k) for k in range(len(names))), values], names=[*names, "evidence"])

    return chosen.mapInArrow(common.freeing(run), ", ".join([*(f"`{c}` {chosen.schema[c].dataType.simpleString()}" for c in names), "evidence double"]))


def shrinkage(groups: DataFrame, parent_mean: Column, within: float) -> float:
    """How many documents the parent's mean weighs: within-group over between-group variance.

    ``groups`` has n and total per group.  The between-group variance is the excess of the spread
    of group means over what sampling explains (method of moments); without excess the parent decides.
    """
    gap = F.try_divide(F.col("total"), F.col("n")) - parent_mean
    row = groups.agg(
        F.count("*").alias("k"), F.sum("n").alias("n"), F.sum(F.col("n").cast("double") * F.col("n")).alias("nn"), F.sum(F.col("n") * gap * gap).alias("s")
    ).first()
    if not row["n"] or within <= 0:
        return 1e9
    room = row["n"] - row["nn"] / row["n"]
    between = (row["s"] - (row["k"] - 1) * within) / room if room > 0 else 0.0
    return min(1e9, within / between) if between > 0 else 1e9


def posteriors(scored: DataFrame) -> DataFrame:
    """Add host_posterior, path_posterior, final (log odds) and kept to rows with host, path and evidence."""
    paths = storage.stage(
        scored.groupBy("host", "path").agg(F.count("*").alias("n"), F.sum("evidence").alias("total"), F.sum(F.col("evidence") ** 2).alias("squares")), "sites"
    )
    whole = paths.agg(F.sum("n").alias("n"), F.sum("total").alias("t"), F.sum("squares").alias("q")).first()
    n = whole["n"] or 0
    prior = (whole["t"] / n) if n else 0.5
    within = max(0.0, (whole["q"] / n - prior * prior)) if n else 0.0
    hosts = paths.groupBy("host").agg(F.sum("n").alias("n"), F.sum("total").alias("total"))
    k_host = shrinkage(hosts, F.lit(prior), within)
    hosts = hosts.select(F.col("host").alias("h"), F.col("n").alias("host_n"), F.col("total").alias("host_total"))
    sites = paths.join(hosts, F.col("host").eqNullSafe(F.col("h"))).drop("h")
    k_path = shrinkage(sites, F.col("host_total") / F.col("host_n"), within)
    sites = storage.stage(sites.withColumnRenamed("host", "h").withColumnRenamed("path", "p").drop("squares"), "sites")
    side = F.broadcast(sites) if sites.count() <= 200_000 else sites  # broadcast only behind this check
    joined = scored.join(side, F.col("host").eqNullSafe(F.col("h")) & F.col("path").eqNullSafe(F.col("p")))
    g = F.col("evidence")
    host = (F.lit(k_host * prior) + F.col("host_total") - g) / (F.lit(k_host) + F.col("host_n") - 1)
    path = (F.lit(k_path) * F.col("host_posterior") + F.col("total") - g) / (F.lit(k_path) + F.col("n") - 1)
    bounded = lambda x: F.least(F.greatest(x, F.lit(1e-6)), F.lit(1 - 1e-6))
    odds = lambda x: F.log(bounded(x) / (1 - bounded(x)))
    return (
        joined.withColumn("host_posterior", host)
        .withColumn("path_posterior", path)
        .withColumn("final", odds(g) + odds(F.col("path_posterior")) - odds(F.lit(prior)))
        .withColumn("kept", F.col("final") >= -1e-9)
        .drop("h", "p", "n", "total", "host_n", "host_total")
    )


def classify(docs: DataFrame, labels: DataFrame, keep: list[Column], host: Column, path: Column, sample: int = SAMPLE) -> DataFrame:
    model = fit(docs, labels, sample)
    scored = score(docs, model, [*keep, host.cast("string").alias("host"), path.cast("string").alias("path")])
    return posteriors(storage.stage(scored, "evidence"))


def filter_documents(docs: DataFrame, labels: DataFrame, host: Column, path: Column, sample: int = SAMPLE) -> DataFrame:
    """The rows of ``docs`` that are kept, with its columns."""
    rows, a, b = common.keyed(docs, "qc_k1", "qc_k2")
    k1, k2 = common.row_key()
    judged = classify(docs, labels, [k1.alias("k1"), k2.alias("k2")], host, path, sample)
    bad = common.side(judged.where(~F.col("kept")).select(F.col("k1").alias(a), F.col("k2").alias(b)), "rejected")
    return rows.join(bad, [a, b], "left_anti").select(*common.columns(docs))
