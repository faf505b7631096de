"""Line dedup by winnowing over line hashes.

Lines are the parts of a text between LF.  Over the hashes of a text's lines slides a window of
``window`` lines; the smallest hash in each (the rightmost of equals) is selected as a fingerprint, so any run
of ``window`` or more lines that two places share has a fingerprint in common.  Only selected lines travel.  They
meet by fingerprint, and where one stands in more than one place, the match is extended to both sides by the hashes
of the lines around it: to each window whose minimum the line is.  A window that occurred at an earlier place
(order: doc_id, nulls last, row key, line) is a repetition, and so is the run that such windows make up
together; every line of a later run goes.  What is deleted is thus exactly the lines of repeated runs of ``window``
lines or more, save each run's first occurrence.

With ``alone`` a single line of that many words or more is a fingerprint and a run of its own, too, whatever stands
around it; shorter lines still need a window.

A window of blank lines only never counts.  A text with fewer lines is left alone, as is null.  Very long texts
are taken whole.  Equal rows (id, source, text) are one document and come out alike.  A text that is repeated
entirely becomes empty; its row stays.  Extra columns are kept, whatever their names.  An empty table gives an empty result.
"""

from __future__ import annotations

import re
from collections.abc import Iterator

import numpy as np
import pyarrow as pa
import xxhash
from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

from itemset_engine.llm import common
from itemset_engine.plans import storage

WINDOW = 2
#: Words of a line that is a run of its own.
ALONE = 8
_WORD = re.compile(common.WORD)


def fingerprints(text: str, window: int, alone: int | None = None) -> list[tuple[int, int, list[tuple[int, int, int]]]]:
    """(line, print, runs) for every selected line; runs are the (first line, lines, content hash) around it that may repeat.

    A run is a window whose minimum the line is, or the line itself if it has ``alone`` words or more.
    """
    lines = text.split("\n")
    hashes = [xxhash.xxh64_intdigest(x, 7) for x in lines]
    runs: dict[int, list[tuple[int, int, int]]] = {}
    if len(lines) >= window:
        digests = [xxhash.xxh3_64_digest(x) + h.to_bytes(8, "big") for x, h in zip(lines, hashes)]
        blank = [not x.strip(common.BLANK_CHARS) for x in lines]
        for i in range(len(lines) - window + 1):
            if not all(blank[i : i + window]):
                least = min(range(i + window - 1, i - 1, -1), key=hashes.__getitem__)
                runs.setdefault(least, []).append((i, window, xxhash.xxh64_intdigest(b"".join(digests[i : i + window]))))
    if alone:
        for i, x in enumerate(lines):
            if len(x) >= 2 * alone - 1 and len(_WORD.findall(x)) >= alone:
                runs.setdefault(i, []).append((i, 1, xxhash.xxh3_64_intdigest(x)))
    return [(i, hashes[i], found) for i, found in sorted(runs.items())]


def selected_lines(docs: DataFrame, window: int, alone: int | None = None) -> DataFrame:
    """(doc_id, k1, k2, print, runs) for every selected line of every text."""
    storage.ship_package(docs.sparkSession)
    k1, k2 = common.row_key()
    chosen = docs.where(F.col("text").isNotNull()).select(F.col("doc_id"), k1.alias("k1"), k2.alias("k2"), "text")
    signed = lambda x: pa.array(np.array(x, np.uint64).view(np.int64))

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch, texts in common.slices(batches, "text"):
            found = [fingerprints(t, window, alone) for t in texts]
            base = [batch.column(k).take(pa.array(np.repeat(np.arange(len(texts)), [len(f) for f in found]))) for k in range(3)]
            lists = [runs for f in found for _, _, runs in f]
            flat = [r for runs in lists for r in runs]
            ends = np.concatenate(([0], np.cumsum([len(x) for x in lists]))).astype(np.int32)
            parts = [pa.array([r[k] for r in flat], pa.int32()) for k in (0, 1)]
            each = pa.StructArray.from_arrays([*parts, signed([r[2] for r in flat])], names=["start", "size", "content"])
            yield pa.RecordBatch.from_arrays([*base, signed([p for f in found for _, p, _ in f]), pa.ListArray.from_arrays(pa.array(ends), each)], names=["doc_id", "k1", "k2", "print", "runs"])

    return chosen.mapInArrow(common.freeing(run), "doc_id long, k1 long, k2 long, print long, runs array<struct<start: int, size: int, content: long>>")


def later_lines(docs: DataFrame, window: int, alone: int | None = None) -> DataFrame:
    """(k1, k2, line): the lines of runs that occurred at an earlier place; a line may come more than once."""
    rows = storage.stage(selected_lines(docs, window, alone), "line-prints")
    # Written keys make both sides of each join plain exchanges, whose hot partitions Spark splits.
    shared = storage.stage(rows.groupBy("print").agg(F.count("*").alias("n")).where("n > 1").select("print"), "line-shared")
    met = rows.join(shared, "print", "left_semi").select("doc_id", "k1", "k2", "print", F.explode("runs").alias("r"))
    met = storage.stage(met.select("doc_id", "k1", "k2", "print", "r.start", "r.size", "r.content"), "line-runs")
    place = F.struct(F.col("doc_id").isNull(), "doc_id", "k1", "k2", "start")
    run = ["print", "size", "content"]
    # Equal rows are one document and share their places: a run is repeated if it has two places.
    firsts = met.groupBy(*run).agg(F.min(place).alias("first"), F.max(place).alias("last")).where("first <> last").select(*run, "first")
    later = met.join(storage.stage(firsts, "line-firsts"), run).where(place != F.col("first"))
    return later.select("k1", "k2", F.explode(F.sequence("start", F.col("start") + F.col("size") - 1)).alias("line"))


def repeated_lines(docs: DataFrame, window: int = WINDOW, alone: int | None = None) -> DataFrame:
    """(k1, k2, gone): per document with repetitions, the numbers of the lines to delete."""
    return later_lines(docs, window, alone).groupBy("k1", "k2").agg(F.collect_set("line").alias("gone"))  # at most a text's own lines


def with_lines_removed(docs: DataFrame, window: int = WINDOW, alone: int | None = None) -> tuple[DataFrame, Column, Column, Column]:
    """``docs`` with columns of new names, and what these say: number of lines (null for no text), number of lines deleted, and the text left."""
    rows, a, b = common.keyed(docs, "ld_k1", "ld_k2")
    g, s = common.fresh(rows, "ld_gone", "ld_split")
    gone = repeated_lines(docs, window, alone).withColumnsRenamed({"k1": a, "k2": b, "gone": g})
    split = rows.join(gone, [a, b], "left").withColumn(s, F.split("text", "\n"))
    kept = F.array_except(F.sequence(F.lit(0), F.size(s) - 1), F.col(g))
    left = F.array_join(F.transform(kept, lambda i: F.get(s, i)), "\n")
    return split, F.when(F.col("text").isNotNull(), F.size(s)), F.coalesce(F.when(F.col(g).isNotNull(), F.size(g)), F.lit(0)), F.when(F.col(g).isNull(), F.col("text")).otherwise(left)


def dedup_lines(docs: DataFrame, window: int = WINDOW, alone: int | None = None) -> DataFrame:
    """``docs`` with repeated runs deleted from text; n_chars, if there is one, follows."""
    out, _, removed, left = with_lines_removed(docs, window, alone)
    (t,) = common.fresh(out, "ld_text")
    new = {"text": F.col(t)}
    if "n_chars" in docs.columns:
        new["n_chars"] = F.when(removed == 0, F.col("n_chars")).otherwise(F.length(t).cast(docs.schema["n_chars"].dataType))
    return out.withColumn(t, left).select(*(new.get(c, F.col(f"`{c}`")).alias(c) for c in docs.columns))


def line_report(docs: DataFrame, window: int = WINDOW, alone: int | None = None) -> DataFrame:
    out, lines, removed, left = with_lines_removed(docs.select("doc_id", "source", "text"), window, alone)
    return out.select(
        "doc_id", F.coalesce(lines, F.lit(0)).cast("long").alias("n_lines"), removed.cast("long").alias("n_removed"), F.sha2(F.coalesce(left, F.lit("")), 256).alias("text_sha256")
    )


#: The same in SQL for windows of two lines and unique doc_id.
ORACLE_SQL = """
with d as (select doc_id, string_split(text, chr(10)) as ls from documents where text is not null),
w as (
  select doc_id, s, ls[s] || chr(10) || ls[s + 1] as content
  from (select doc_id, ls, unnest(range(1, len(ls))) as s from d)
  where regexp_matches(ls[s] || ls[s + 1], '[^\\x20\\x09-\\x0D]')
),
later as (select doc_id, s from (select doc_id, s, row_number() over (partition by content order by doc_id, s) as nth from w) where nth > 1),
gone as (select distinct doc_id, s + k as line from later, (values (0), (1)) as t(k)),
parts as (select doc_id, ls[i] as l, i from (select doc_id, ls, unnest(range(1, len(ls) + 1)) as i from d)),
kept as (
  select p.doc_id, string_agg(p.l, chr(10) order by p.i) as t
  from parts p left join gone g on g.doc_id = p.doc_id and g.line = p.i where g.line is null group by p.doc_id
),
n as (select doc_id, count(*) as n from gone group by doc_id)
select documents.doc_id, cast(coalesce(len(d.ls), 0) as bigint) as n_lines, cast(coalesce(n.n, 0) as bigint) as n_removed,
  sha256(coalesce(kept.t, '')) as text_sha256
from documents left join d using (doc_id) left join n using (doc_id) left join kept using (doc_id)
"""

#: Windows of two and single lines of eight words or more, for unique doc_id.
ALONE_SQL = """
with lines as (
  select doc_id, i, ls[i] as l, lead(ls[i]) over (partition by doc_id order by i) as following
  from (select doc_id, ls, unnest(range(1, len(ls) + 1)) as i from (select doc_id, string_split(text, chr(10)) as ls from documents where text is not null))
),
runs as (
  select doc_id, i, 1 as size, l as content from lines where len(regexp_extract_all(l, '[^\\x20\\x09-\\x0D]+')) >= 8
  union all
  select doc_id, i, 2, l || chr(10) || following from lines where following is not null and regexp_matches(l || following, '[^\\x20\\x09-\\x0D]')
),
again as (select doc_id, i, size from runs qualify row_number() over (partition by size, content order by doc_id, i) > 1),
gone as (select doc_id, i from again union select doc_id, i + 1 from again where size = 2),
kept as (select doc_id, string_agg(l, chr(10) order by i) as t from lines anti join gone using (doc_id, i) group by doc_id),
a as (select doc_id, count(*) as n from lines group by doc_id),
b as (select doc_id, count(*) as n from gone group by doc_id)
select doc_id, coalesce(a.n, 0) as n_lines, coalesce(b.n, 0) as n_removed, sha256(coalesce(t, '')) as text_sha256
from documents left join a using (doc_id) left join b using (doc_id) left join kept using (doc_id)
"""
