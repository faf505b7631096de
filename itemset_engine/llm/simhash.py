"""SimHash near-duplicate detection: segment-popcount embedding, grid range-join, exact verification.

A document's fingerprint has 64 bits; bit b is 1 if it is set in over half of the XXH64 hashes
(seed 42) of its word shingles.  Documents link when their fingerprints differ in at most
``most`` bits, and linked documents form components.

Finding the links.  Each fingerprint is embedded by the number of ones in its 32 segments of two
bits.  The Manhattan distance of two embeddings never exceeds the fingerprints' Hamming distance,
so a link needs a Manhattan distance of at most ``most``.  The segments are cut into ``most + 3``
blocks; within that distance at least three blocks agree entirely, so for every choice of three
blocks there is a grid whose cells are the exact coordinates there, and linked fingerprints share
a cell in at least one grid.  Within a cell the Manhattan distance is tested first, then the
Hamming distance.

Only distinct fingerprints are embedded: copies weigh one point.  A cell emits no pairs but a
spanning forest of its links, found breadth first against the points not yet reached, so a dense
cell costs little more than its size.  A cell of more than ``block`` points is cut into blocks of
points, and every two blocks are searched together: no task holds more than two blocks.

Edges meet in star contractions (each node points to the smallest node near it) until nothing
moves.  Nothing about single documents reaches the driver.

Null and empty texts have no shingle and get fingerprint zero; they link like any other.  Rows
that repeat are documents of their own.  A null doc_id is never a component's smallest.  Very long texts
are fingerprinted whole.  An empty table gives an empty result.  Extra columns are ignored, or kept by
``one_of_each``.
"""

from __future__ import annotations

import itertools
import re
from collections.abc import Iterator

import numpy as np
import pyarrow as pa
import xxhash
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from itemset_engine.llm import common
from itemset_engine.plans import storage

SEED = 42
SEGMENTS = 32
LOW = 0x5555555555555555
_WORD = re.compile(common.WORD)
_LOWER = {c: c + 32 for c in range(65, 91)}


def shingle_hashes(text: str | None, size: int) -> np.ndarray:
    """One hash a shingle in text order; a text of fewer words than ``size`` has one shingle, one without words none."""
    if not text:
        return np.empty(0, np.uint64)
    words = _WORD.findall(text.translate(_LOWER) if not text.isascii() else text.lower())
    if not words:
        return np.empty(0, np.uint64)
    if len(words) <= size:
        return np.array([xxhash.xxh64_intdigest(" ".join(words), SEED)], np.uint64)
    joined = " ".join(words).encode("utf-8", "surrogatepass")
    data = np.frombuffer(joined, np.uint8)
    ends = np.append(np.flatnonzero(data == 32), len(data))
    starts = np.concatenate(([0], ends[:-1] + 1))
    digest = xxhash.xxh64_intdigest
    n = len(ends) - size + 1
    return np.fromiter(
        (digest(joined[a:b], SEED) for a, b in zip(starts[:n].tolist(), ends[size - 1 :].tolist())), np.uint64, n
    )


def text_fingerprint(text: str | None, size: int) -> int:
    """The fingerprint of one text as an unsigned integer."""
    hashes = shingle_hashes(text, size)
    if not len(hashes):
        return 0
    ones = np.zeros(64, np.int64)
    for part in range(0, len(hashes), 1 << 16):
        ones += np.unpackbits(hashes[part : part + (1 << 16)].astype("<u8").view(np.uint8).reshape(-1, 8), axis=1, bitorder="little").sum(0, np.int64)
    return int.from_bytes(np.packbits(2 * ones > len(hashes), bitorder="little").tobytes(), "little")


def fingerprints(docs: DataFrame, size: int = 4, keep: tuple[str, ...] = ("doc_id",)) -> DataFrame:
    """``keep`` columns and fp, the fingerprint as a signed 64-bit integer."""
    storage.ship_package(docs.sparkSession)
    names = list(keep)

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch, texts in common.slices(batches, "text"):
            fp = np.array([text_fingerprint(t, size) for t in texts], np.uint64).view(np.int64)
            yield pa.RecordBatch.from_arrays([*(batch.column(batch.schema.get_field_index(c)) for c in names), pa.array(fp)], names=[*names, "fp"])

    chosen = docs.select(*dict.fromkeys([*names, "text"]))
    fields = [f"`{c}` {chosen.schema[c].dataType.simpleString()}" for c in names]
    return chosen.mapInArrow(common.freeing(run), ", ".join([*fields, "fp long"]))


def grid_masks(most: int) -> list[int]:
    """For each choice of three of the ``most + 3`` blocks, the mask of its segments' two-bit counts."""
    cuts = np.linspace(0, SEGMENTS, most + 4).round().astype(int)
    blocks = [sum(3 << (2 * s) for s in range(a, b)) for a, b in zip(cuts, cuts[1:])]
    return [sum(c) for c in itertools.combinations(blocks, 3)]


def _signed(x: int) -> int:
    return x - (1 << 64) if x >= 1 << 63 else x


def embed(fp: np.ndarray) -> np.ndarray:
    """The 32 segment counts, two bits each, in one word."""
    return (fp & np.uint64(LOW)) + ((fp >> np.uint64(1)) & np.uint64(LOW))


def manhattan(a: np.ndarray, b: np.ndarray) -> np.ndarray:
    """Sum over segments of |count - count|; counts are 0, 1 or 2, so the difference is, too."""
    low, one = np.uint64(LOW), np.uint64(1)
    d = a ^ b
    # Counts differ by two only as 0 and 2 (high bit alone); 1 and 2 differ in both bits and by one.
    high = (d >> one) & low
    odd = d & low
    return np.bitwise_count(odd) + 2 * np.bitwise_count(high & ~odd)


def forest(fp: np.ndarray, most: int) -> tuple[np.ndarray, np.ndarray]:
    """Edges of a spanning forest of the links among distinct fingerprints of one cell."""
    e = embed(fp)
    todo = np.arange(len(fp))
    a, b = [], []
    while len(todo) > 1:
        front, todo = todo[:1], todo[1:]
        while len(front) and len(todo):
            reached = np.zeros(len(todo), bool)
            parent = np.zeros(len(todo), np.int64)
            for node in front:
                near = np.flatnonzero(~reached)
                if not len(near):
                    break
                near = near[manhattan(e[node], e[todo[near]]) <= most]
                near = near[np.bitwise_count(fp[node] ^ fp[todo[near]]) <= most]
                reached[near] = True
                parent[near] = node
            front = todo[reached]
            a.append(parent[reached])
            b.append(front)
            todo = todo[~reached]
    if not a:
        return np.empty(0, np.uint64), np.empty(0, np.uint64)
    return fp[np.concatenate(a)], fp[np.concatenate(b)]


def _cells(most: int, block: int, split: bool):
    """Arrow kernel over rows (cell, part, fp) sorted by (cell, part): edges (a, b) and, for cells over ``block`` points, the rows themselves.

    Of a cell with more points than a block, rows pass through with the number of their block.
    """
    empty = np.empty(0, np.uint64)

    def flush(fps: list[np.ndarray]) -> tuple[np.ndarray, np.ndarray]:
        return forest(np.unique(np.concatenate(fps)), most)

    def out(a, b, cell=None, fp=None, part=None) -> pa.RecordBatch:
        n, m = len(a), 0 if fp is None else len(fp)
        signed = lambda x: pa.array(np.asarray(x, np.uint64).view(np.int64))
        before = [pa.concat_arrays([signed(x), pa.nulls(m, pa.int64())]) for x in (a, b)]
        rows = (np.asarray(x if m else [], np.int64) for x in (cell, None if fp is None else fp.view(np.int64), part))
        cols = before + [pa.concat_arrays([pa.nulls(n, pa.int64()), pa.array(x)]) for x in rows]
        return pa.RecordBatch.from_arrays(cols, names=["a", "b", "cell", "fp", "part"])

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        key, held, count, passed = None, [], 0, 0
        for batch in batches:
            if not batch.num_rows:
                continue
            cells = batch.column(0).to_numpy(zero_copy_only=False)
            parts = batch.column(1).to_numpy(zero_copy_only=False)
            fps = batch.column(2).to_numpy(zero_copy_only=False).view(np.uint64)
            new = np.flatnonzero((cells[1:] != cells[:-1]) | (parts[1:] != parts[:-1])) + 1
            starts = np.concatenate(([0], new))
            ends = np.append(new, len(cells))
            ea, eb = [empty], [empty]
            # Cells of two within the batch, most of all cells, are compared all at once.
            two = np.flatnonzero((ends - starts == 2) & (starts > 0) & (ends < len(cells)))
            if len(two):
                x, y = fps[starts[two]], fps[starts[two] + 1]
                ok = manhattan(embed(x), embed(y)) <= most
                ok &= np.bitwise_count(x ^ y) <= most
                ea.append(x[ok])
                eb.append(y[ok])
            rest = np.flatnonzero((ends - starts > 2) | (starts == 0) | (ends == len(cells)))
            hot: list[tuple] = []
            for s, e in zip(starts[rest].tolist(), ends[rest].tolist()):
                now = (cells[s], parts[s])
                if now != key:
                    if count > 1 and not passed:
                        a, b = flush(held)
                        ea.append(a)
                        eb.append(b)
                    key, held, count, passed = now, [], 0, 0
                if split and count + (e - s) > block:
                    rows = np.concatenate([*held, fps[s:e]])
                    hot.append((np.full(len(rows), cells[s]), rows, (passed + np.arange(len(rows))) // block))
                    passed += len(rows)
                    held, count = [], block
                else:
                    held.append(fps[s:e].copy())
                    count += e - s
            if s0 := sum(map(len, ea)):
                yield out(np.concatenate(ea), np.concatenate(eb))
            del s0
            if hot:
                yield out(empty, empty, *(np.concatenate([h[k] for h in hot]) for k in (0, 1, 2)))
        if count > 1 and not passed:
            yield out(*flush(held))

    return run


_CELL_FIELDS = "a long, b long, cell long, fp long, part long"


def links(points: DataFrame, most: int = 4, block: int = 8192) -> DataFrame:
    """Edges (a, b) between distinct fingerprints ``fp`` that connect all that differ in at most ``most`` bits."""
    masks = [_signed(m) for m in grid_masks(most)]
    low = F.lit(LOW)
    x, y = F.col("fp").bitwiseAND(low), F.shiftrightunsigned("fp", 1).bitwiseAND(low)
    e = x.bitwiseXOR(y).bitwiseOR(F.shiftleft(x.bitwiseAND(y), 1)).alias("e")
    cells = (
        points.select("fp", e)
        .select("fp", F.posexplode(F.transform(F.lit(masks), lambda m: F.col("e").bitwiseAND(m))).alias("grid", "at"))
        .select(F.xxhash64("grid", "at").alias("cell"), F.lit(0).cast("long").alias("part"), "fp")
    )
    n = int(points.sparkSession.conf.get("spark.sql.shuffle.partitions"))
    dealt = cells.repartition(n, "cell").sortWithinPartitions("cell", "part")
    first = storage.stage(dealt.mapInArrow(common.freeing(_cells(most, block, True)), _CELL_FIELDS), "simhash-cells")
    edges = first.where(F.col("a").isNotNull()).select("a", "b")
    hot = first.where(F.col("cell").isNotNull()).select("cell", "part", "fp")
    parts = hot.groupBy("cell").agg((F.max("part") + 1).alias("parts"))
    if hot.isEmpty():
        return edges
    # Every two blocks of a hot cell meet in one group; a block also meets itself there.
    other = F.explode(F.sequence(F.lit(0).cast("long"), F.col("parts") - 1))
    paired = (
        hot.join(parts, "cell")
        .select("cell", "fp", "part", "parts", other.alias("o"))
        .where((F.col("o") != F.col("part")) | (F.col("parts") == 1))
        .select("cell", (F.least("part", "o") * F.col("parts") + F.greatest("part", "o")).alias("part"), "fp")
    )
    more = paired.repartition(n, "cell", "part").sortWithinPartitions("cell", "part").mapInArrow(common.freeing(_cells(most, block, False)), _CELL_FIELDS)
    return edges.unionByName(more.select("a", "b"))


def _contract(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
    """Replace a partition's edges by stars with the same connections: never more edges than nodes."""
    root: dict[int, int] = {}

    def find(x: int) -> int:
        while (p := root.setdefault(x, x)) != x:
            root[x] = root[p] if p in root else p
            x = p
        return x

    for batch in batches:
        for a, b in zip(batch.column(0).to_pylist(), batch.column(1).to_pylist()):
            a, b = find(a), find(b)
            if a != b:
                root[max(a, b)] = min(a, b)
        if len(root) > 500_000:  # bounded memory: what is connected so far leaves as stars
            yield _stars(root, find)
            root.clear()
    yield _stars(root, find)


def _stars(root: dict[int, int], find) -> pa.RecordBatch:
    pairs = [(x, r) for x in list(root) if (r := find(x)) != x]
    return pa.RecordBatch.from_arrays([pa.array([p[k] for p in pairs], pa.int64()) for k in (0, 1)], names=["a", "b"])


def _are_stars(edges: DataFrame) -> bool:
    """Whether every node has one edge at most to a smaller node, and none if a larger one points to it."""
    ends = edges.select(F.explode(F.array(F.struct(F.col("a").alias("node"), F.lit(1).alias("out")), F.struct(F.col("b").alias("node"), F.lit(0).alias("out")))).alias("e")).select("e.*")
    return ends.groupBy("node").agg(F.sum("out").alias("outs"), F.min("out").alias("least")).where("outs > 1 or outs = 1 and least = 0").isEmpty()


def components(edges: DataFrame) -> DataFrame:
    """(node, root) for every node of the edges (a, b) but the roots; root is the smallest node reachable.

    Large-star and small-star steps in turn, until the edges are stars: all neighbours of a node that are larger
    (smaller) than it are connected to the smallest of them.  Each step's edges are a staged table.
    """
    storage.ship_package(edges.sparkSession)
    stars = lambda e: e.mapInArrow(common.freeing(_contract), "a long, b long")  # noqa: E731  within each partition, without a shuffle
    now = storage.stage(stars(edges.where("a != b")).distinct(), "cc-edges")
    while not _are_stars(now):
        both = now.unionByName(now.select(F.col("b").alias("a"), F.col("a").alias("b")))
        low = both.groupBy("a").agg(F.min("b").alias("m")).select(F.col("a").alias("u"), F.least("a", "m").alias("m"))
        low = storage.stage(low, "cc-low")  # both sides of the join are plain exchanges, whose hot partitions Spark splits
        large = both.where("b > a").join(low, F.col("a") == F.col("u")).select(F.col("b").alias("a"), F.col("m").alias("b")).where("a != b")
        large = large.unionByName(low.where("u != m").select(F.col("u").alias("a"), F.col("m").alias("b")))
        large = storage.stage(stars(large).distinct(), "cc-large")
        down = large.groupBy("a").agg(F.min("b").alias("m"))
        small = large.join(down.withColumnRenamed("a", "u"), F.col("a") == F.col("u")).where("b != m").select(F.col("b").alias("a"), F.col("m").alias("b"))
        small = small.select(F.greatest("a", "b").alias("a"), F.least("a", "b").alias("b")).unionByName(down.select("a", F.col("m").alias("b")))
        after = storage.stage(stars(small).distinct(), "cc-edges")
        for done in (now, low, large):
            storage.unstage(done)
        now = after
    return now.select(F.col("a").alias("node"), F.col("b").alias("root"))


def near_duplicates(docs: DataFrame, size: int = 4, most: int = 4, keep: tuple[str, ...] = ("doc_id",)) -> DataFrame:
    """``keep`` columns, fp, root (the component's smallest fingerprint) and component_id: the smallest doc_id reachable by links, the document's own included."""
    marked = storage.stage(fingerprints(docs, size, tuple(dict.fromkeys(("doc_id", *keep)))), "simhash-fps")
    points = storage.stage(marked.groupBy("fp").agg(F.min("doc_id").alias("first")), "simhash-points")
    found = components(links(points.select("fp"), most))
    placed = points.join(found, F.col("fp") == F.col("node"), "left").select("fp", "first", F.coalesce("root", "fp").alias("root"))
    placed = storage.stage(placed, "simhash-placed")
    smallest = placed.groupBy("root").agg(F.min("first").alias("component_id"))
    labels = placed.join(smallest, "root").select(F.col("fp").alias("p"), "root", "component_id")
    return marked.join(labels, F.col("fp") == F.col("p")).select(*keep, "fp", "root", "component_id")


def one_of_each(docs: DataFrame, size: int = 4, most: int = 4) -> DataFrame:
    """The documents with one of each component: the one of the smallest doc_id, of equal ids the one with the smallest key."""
    k1, k2 = common.row_key()
    marked = near_duplicates(docs.select("doc_id", "text", k1.alias("k1"), k2.alias("k2")), size, most, ("doc_id", "k1", "k2"))
    return keep_first(docs, storage.stage(marked.select("doc_id", "k1", "k2", "root"), "simhash-marked"))


def keep_first(docs: DataFrame, marked: DataFrame) -> DataFrame:
    """``docs`` with one row of each group; ``marked`` has doc_id, k1, k2 and the group's root of every row.

    The first by (doc_id, nulls last, key) stays.  Only what goes is looked up, so texts aren't shuffled
    while the rows that go are few enough for a broadcast.
    """
    rows, a, b = common.keyed(docs, "nd_k1", "nd_k2")
    first = F.min(F.struct(F.col("doc_id").isNull(), "doc_id", "k1", "k2")).alias("first")
    groups = marked.groupBy("root").agg(first, F.count("*").alias("n")).where("n > 1").select(F.col("root").alias("r"), "first")
    members = storage.stage(marked.join(common.side(groups, "groups"), F.col("root") == F.col("r")).select("k1", "k2", ((F.col("k1") == F.col("first.k1")) & (F.col("k2") == F.col("first.k2"))).alias("stays")), "group-members")
    # Rows equal in id, source and text share their key: of a first that occurs again, one row stays.
    again = members.where("stays").groupBy("k1", "k2").agg(F.count("*").alias("n")).where("n > 1").select(F.col("k1").alias(a), F.col("k2").alias(b))
    gone = members.where("not stays").select(F.col("k1").alias(a), F.col("k2").alias(b)).unionByName(again)
    out = rows.join(common.side(gone, "gone"), [a, b], "left_anti")
    again = storage.stage(again, "again")
    if not again.isEmpty():
        out = out.unionByName(rows.join(again, [a, b], "left_semi").dropDuplicates([a, b]))
    return out.select(*common.columns(docs))


def fingerprint_text(fp) -> F.Column:
    return F.lower(F.lpad(F.hex(fp), 16, "0"))
