"""Substring dedup by content-defined chunking with a gear rolling hash.

A text's UTF-8 bytes are cut where a gear hash of the last 16 bytes has its top five bits zero
(one place in 32), at characters' borders, with chunks of ``LEAST`` to ``MOST`` bytes.  Cuts depend on
nearby bytes only, so an insertion moves the chunks behind it without changing them.  Chunks meet
by a 96-bit digest; of equal ones the first (order: doc_id, nulls last, row hash, offset) stays.
Repeated chunks that follow one another make a run; runs of ``least_run`` bytes or more are what
is reported and what is deleted, shorter ones are chance and stay.

Null and empty texts have no chunks.  Equal rows (id, source, text) are one document.  Long texts
are cut whole.  An empty table gives an empty result.  Extra columns are ignored, or kept by ``dedup_documents``.
"""

from __future__ import annotations

from collections.abc import Iterator

import numpy as np
import pyarrow as pa
import xxhash
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from itemset_engine.llm import common
from itemset_engine.plans import storage

LEAST, MOST = 16, 256
LEAST_RUN = 120


def gear_table(seed: int = 1) -> np.ndarray:
    """A random 16-bit number for each byte, from a fixed hash."""
    return np.array([xxhash.xxh64_intdigest(bytes([b]), seed) & 0xFFFF for b in range(256)], np.uint16)


GEAR = gear_table()


def gear_hash(data: np.ndarray) -> np.ndarray:
    """At each byte, the sum over the last 16 bytes of their gear numbers shifted by their age, modulo 2**16."""
    h = GEAR[data]
    for age in (1, 2, 4, 8):  # doubling: a hash of 2k bytes is two hashes of k bytes
        older = np.zeros_like(h)
        older[age:] = h[:-age] << age if age < len(h) else 0
        h = h + older
    return h


def cuts(data: bytes) -> list[int]:
    """Ends of the chunks, ascending; the last is the length."""
    n = len(data)
    if n == 0:
        return []
    a = np.frombuffer(data, np.uint8)
    ends = np.flatnonzero(gear_hash(a) < 1 << 11) + 1
    ends = ends[ends < n]
    ends = ends[(a[ends] & 0xC0) != 0x80] if len(ends) else ends
    out, last = [], 0
    for e in [*ends.tolist(), n]:
        while e - last > MOST:
            forced = last + MOST
            while (data[forced] & 0xC0) == 0x80:
                forced -= 1
            out.append(forced)
            last = forced
        if e - last >= LEAST or e == n:
            out.append(e)
            last = e
    return out


def chunk_rows(docs: DataFrame) -> DataFrame:
    """(d, e, doc_id, k, at, size) for every chunk."""
    storage.ship_package(docs.sparkSession)
    k1, _ = common.row_key()
    chosen = docs.where("text is not null and text <> ''").select("doc_id", k1.alias("k"), "text")

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch, texts in common.slices(batches, "text", 2_000_000):
            digest = xxhash.xxh3_128_intdigest
            rows, high, low, at, size = [], [], [], [], []
            for r, text in enumerate(texts):
                data = text.encode("utf-8", "surrogatepass")
                ends = cuts(data)
                starts = [0, *ends[:-1]]
                found = [digest(data[s:e]) for s, e in zip(starts, ends)]
                high += [x >> 64 for x in found]
                low += [x & 0x7FFFFFFF for x in found]
                at += starts
                size += [e - s for s, e in zip(starts, ends)]
                rows.append(len(ends))
            index = pa.array(np.repeat(np.arange(len(texts)), rows))
            columns = [pa.array(np.array(high, np.uint64).view(np.int64)), pa.array(np.array(low, np.int32)), batch.column(0).take(index), batch.column(1).take(index), pa.array(np.array(at, np.int32)), pa.array(np.array(size, np.int16))]
            yield pa.RecordBatch.from_arrays(columns, names=["d", "e", "doc_id", "k", "at", "size"])

    return chosen.mapInArrow(run, "d long, e int, doc_id long, k long, at int, size short")


def repeated_chunks(docs: DataFrame) -> DataFrame:
    """(doc_id, k, chunks): per document, its repeated chunks as (at, size, later, first_doc)."""
    rows = chunk_rows(docs)
    place = F.struct(F.col("doc_id").isNull().alias("none"), F.col("doc_id").alias("doc_id"), F.col("k").alias("k"), F.col("at").alias("at"))
    firsts = rows.groupBy("d", "e").agg(F.min(place).alias("first"), F.max(place).alias("last"))
    # Equal rows share all their places, so a chunk repeats only if its first and last place differ.
    firsts = storage.stage(firsts.where("first <> last").select("d", "e", "first"), "chunk-firsts")
    hits = rows.join(firsts, ["d", "e"]).select(
        "doc_id", "k", F.struct("at", "size", (place != F.col("first")).alias("later"), F.col("first.doc_id").alias("first_doc")).alias("c")
    )
    return hits.groupBy("doc_id", "k").agg(F.sort_array(F.collect_set("c")).alias("chunks"))  # at most a text's own chunks


def repeated_runs(docs: DataFrame, least_run: int = LEAST_RUN) -> DataFrame:
    """Documents with runs: doc_id, k, runs (at, end, deleted bytes), cut (spans to delete) and first_doc_ids."""
    found = repeated_chunks(docs)

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in batches:
            out: dict[str, list] = {c: [] for c in ("doc_id", "k", "n_runs", "repeated_bytes", "removed_bytes", "first_doc_ids", "cut")}
            for doc, k, chunks in zip(*(batch.column(i).to_pylist() for i in range(3))):
                runs: list[list[dict]] = []
                for c in chunks:
                    if runs and runs[-1][-1]["at"] + runs[-1][-1]["size"] == c["at"]:
                        runs[-1].append(c)
                    else:
                        runs.append([c])
                runs = [r for r in runs if sum(c["size"] for c in r) >= least_run]
                if runs:
                    every = [c for r in runs for c in r]
                    spans = [(c["at"], c["at"] + c["size"]) for c in every if c["later"]]
                    merged: list[list[int]] = []
                    for a, b in spans:
                        if merged and merged[-1][1] == a:
                            merged[-1][1] = b
                        else:
                            merged.append([a, b])
                    for c, v in zip(out, (doc, k, len(runs), sum(c["size"] for c in every), sum(b - a for a, b in merged), sorted({c["first_doc"] for c in every if c["first_doc"] is not None}), merged)):
                        out[c].append(v)
            kinds = [pa.int64(), pa.int64(), pa.int64(), pa.int64(), pa.int64(), pa.list_(pa.int64()), pa.list_(pa.list_(pa.int32()))]
            yield pa.RecordBatch.from_arrays([pa.array(v, t) for v, t in zip(out.values(), kinds)], names=list(out))

    schema = "doc_id long, k long, n_runs long, repeated_bytes long, removed_bytes long, first_doc_ids array<long>, cut array<array<int>>"
    return found.mapInArrow(run, schema)


def dedup_documents(docs: DataFrame, least_run: int = LEAST_RUN) -> DataFrame:
    """``docs`` with the later occurrences of repeated runs deleted from text."""
    a, b, c = common.fresh(docs, "sd_key", "sd_doc_key", "sd_cut")
    k1, _ = common.row_key()
    plan = repeated_runs(docs, least_run).where("removed_bytes > 0").select(F.col("k").alias(b), F.col("cut").alias(c))
    joined = docs.withColumn(a, k1).join(plan, F.col(a) == F.col(b), "left")
    raw = F.col("text").cast("binary")
    ends = F.concat(F.array(F.lit(0)), F.transform(c, lambda s: F.get(s, F.lit(1))))
    until = F.concat(F.transform(c, lambda s: F.get(s, F.lit(0))), F.array(F.octet_length("text")))
    left = F.array_join(F.zip_with(ends, until, lambda s, e: F.decode(F.substring(raw, s + 1, e - s), "UTF-8")), "")
    new = {"text": F.when(F.col(c).isNull(), F.col("text")).otherwise(left)}
    return joined.select(*(new.get(x, F.col(f"`{x}`")).alias(x) for x in docs.columns))
