"""Token-id output in a grammar-compressed file format (Re-Pair per shard) with random access.

Every text is encoded first and only ids travel.  Documents meet in range buckets of doc_id; a bucket's rows
stream in order through one task, which closes a shard whenever ``IDS_A_SHARD`` ids have come together.
A shard's ids, each document closed by ``end_id``, are compressed by Re-Pair: pairs of neighbouring symbols are
counted without overlaps and ranked by count, an occurrence gives way to a nonterminal unless a
better-ranked neighbour takes one of its symbols, and rounds go on until no pair occurs twice.  All pairs of
a round are replaced at once; the least counts of the first rounds (``LEAST_COUNTS``) only keep rare pairs
from getting in the way of frequent ones.  A shard is one blob: header, rules, expansion lengths of the rules, the
final sequence, and the documents' ids and starts; symbols take as many bits as the grammar has symbols.  From
the expansion lengths any range of ids is decoded without the rest.  Blobs are rows of Parquet files, so
files can lie in any store that Spark writes.

Null text counts as empty: one id, the end.  Null doc_ids come last; equal doc_ids are ordered by a hash of
the text.  Repeated rows are documents of their own.  Very long texts are encoded whole: a shard holds whole
documents and may be longer than ``IDS_A_SHARD`` by its last.  Extra columns are ignored.  An empty table gives no shard.
"""

from __future__ import annotations

import struct
import zlib
from collections.abc import Iterator

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from itemset_engine.llm import bpe, common
from itemset_engine.plans import ordering, storage

# Fixed values of the file format: magic, then counts of rules, symbols, documents and ids, the
# first nonterminal and the bits of a symbol.  An expansion length of 255 or more is written as LONG, and again among the long ones.
MAGIC = b"IEG2"
HEADER = struct.Struct("<4sQQQQII")
LONG = 255
END_ID = 2
#: Pairs rarer than this wait while more frequent ones are replaced; the last rounds take all that occur twice.
LEAST_COUNTS = (64, 8, 2)
#: A round that replaces less than this share of the sequence hands over to the next least count.
LEAST_SHARE = 0.1
IDS_A_SHARD = 1 << 20
DOCS_A_BUCKET = 4096


def _run_places(at: np.ndarray) -> np.ndarray:
    """For ascending places, the number of each within its run of consecutive places."""
    heads = np.ones(len(at), bool)
    heads[1:] = at[1:] != at[:-1] + 1
    k = np.arange(len(at))
    return k - np.maximum.accumulate(np.where(heads, k, 0))


def _grouped(one: np.ndarray, two: np.ndarray, at: np.ndarray, bits: int, n: int) -> tuple[np.ndarray, np.ndarray, np.ndarray, np.ndarray]:
    """(pair's first symbol, second, occurrences) of every pair, and all of ``at`` pair by pair; ``at`` has numbers up to n."""
    room = int(n).bit_length()
    if 2 * bits + room <= 64:  # pair and place in one number, so that a single sort groups the places
        packed = one.astype(np.uint64) << np.uint64(bits)
        packed |= two
        packed <<= np.uint64(room)
        packed |= at.astype(np.uint64)
        packed.sort()
        places = (packed & np.uint64((1 << room) - 1)).astype(np.int64)
        packed >>= np.uint64(room)
    else:
        packed = (one.astype(np.uint64) << np.uint64(32)) | two
        order = np.argsort(packed, kind="stable")
        packed, places, bits = packed[order], at[order], 32
    new = np.ones(len(packed), bool)
    new[1:] = packed[1:] != packed[:-1]
    starts = np.flatnonzero(new)
    pairs = packed[starts]
    return (pairs >> np.uint64(bits)).astype(np.uint32), (pairs & np.uint64((1 << bits) - 1)).astype(np.uint32), np.diff(np.append(starts, len(packed))), places


def compress(ids: np.ndarray, first: int) -> tuple[np.ndarray, np.ndarray]:
    """(rules, sequence): rule r stands for a pair of symbols and is symbol first + r; a rule only uses earlier symbols.

    In the end no pair of the sequence occurs twice without overlapping itself.
    """
    seq, rules, made, least = ids.astype(np.uint32), [], first, list(LEAST_COUNTS)
    live = None  # places whose pair may occur twice; none is ruled out before all pairs that do are replaced
    while len(seq) > 1:
        n, final = len(seq), len(least) == 1
        at = np.arange(n - 1) if live is None else live
        # In a run of one symbol every second pair counts.
        same = np.flatnonzero(seq[1:] == seq[:-1])
        odd = np.zeros(n - 1, bool)
        odd[same[_run_places(same) % 2 == 1]] = True
        out = odd[at] if live is not None else odd
        skipped, at = at[np.flatnonzero(out)], at[np.flatnonzero(~out)]
        one, two, counts, each = _grouped(seq[at], seq[at + 1], np.arange(len(at)), int(made - 1).bit_length(), n)
        often = np.flatnonzero(counts >= least[0])
        if not len(often):
            if final:
                break
            least.pop(0)
            continue
        by_count = often[np.argsort(-counts[often], kind="stable")]
        rank = np.full(len(counts), len(often), np.int32)
        rank[by_count] = np.arange(len(often), dtype=np.int32)
        here = np.empty(len(at), np.int32)  # ranks of the pairs at the places ``at``
        here[each] = np.repeat(rank, counts)
        touch = at[1:] == at[:-1] + 1  # only such neighbours contend for a symbol
        go = here < len(often)
        want = go.copy()
        better, apart = here[1:] < here[:-1], ~touch
        go[1:] &= better | apart
        go[:-1] &= (here[:-1] < here[1:]) | apart
        covered = go.copy()
        covered[1:] |= touch & go[:-1]
        covered[:-1] |= touch & go[1:]
        rest = np.flatnonzero(want & ~covered)  # no neighbour was taken: every second one goes, too
        go[rest[_run_places(at[rest]) % 2 == 0]] = True
        k = np.flatnonzero(go)
        ranks = here[k]
        uses = np.bincount(ranks, minlength=len(often))
        used = uses >= 2
        keep = np.flatnonzero(used[ranks])
        taken, ranks = at[k[keep]], ranks[keep]
        number = (np.cumsum(used) - 1 + made).astype(np.uint32)
        rules.append(np.stack([one[by_count[used]], two[by_count[used]]], 1))
        gone = taken + 1
        if final:
            again = np.concatenate([at[np.flatnonzero(want)], skipped, np.maximum(taken - 1, 0)])
            again.sort()
            before = np.searchsorted(gone, again)  # symbols that go before each place
            live = (again - before)[np.append(gone, n)[before] != again]
            live = live[np.flatnonzero((np.diff(live, prepend=-1) > 0) & (live < n - len(gone) - 1))]
        seq[taken] = number[ranks]
        stay = np.ones(n, bool)
        stay[gone] = False
        seq = seq[stay]
        made += int(used.sum())
        if not final and len(taken) < LEAST_SHARE * n:
            least.pop(0)
    return (np.concatenate(rules) if rules else np.empty((0, 2), np.uint32)), seq


def lengths_of(rules: np.ndarray, first: int) -> np.ndarray:
    """How many ids each rule expands to."""
    out = np.ones(len(rules), np.int64)
    done = 0
    while done < len(rules):  # rules of one round only use those of earlier rounds
        part = rules[done:].astype(np.int64)
        late = part.max(1) >= first + done
        ready = int(np.argmax(late)) if late.any() else len(part)
        sizes = [np.where(s >= first, out[np.maximum(s - first, 0)], 1) for s in (part[:ready, 0], part[:ready, 1])]
        out[done : done + ready] = sizes[0] + sizes[1]
        done += ready
    return out


def pack_bits(values: np.ndarray, bits: int) -> bytes:
    """Unsigned numbers in ``bits`` bits each, low bit first."""
    parts = []
    for k in range(0, len(values), 1 << 18):  # whole bytes: a multiple of eight numbers
        each = np.ascontiguousarray(values[k : k + (1 << 18)], "<u4").view(np.uint8).reshape(-1, 4)
        parts.append(np.packbits(np.unpackbits(each, axis=1, bitorder="little")[:, :bits], bitorder="little").tobytes())
    return b"".join(parts)


def unpack_bits(data: np.ndarray, count: int, bits: int) -> np.ndarray:
    out = np.empty(count, np.uint32)
    for k in range(0, count, 1 << 18):
        n = min(1 << 18, count - k)
        wide = np.zeros((n, 32), np.uint8)
        wide[:, :bits] = np.unpackbits(data[k * bits // 8 : (k * bits + n * bits + 7) // 8], count=n * bits, bitorder="little").reshape(n, bits)
        out[k : k + n] = np.packbits(wide, axis=1, bitorder="little").view("<u4")[:, 0]
    return out


def pack(ids: np.ndarray, starts: np.ndarray, doc_ids: list[int | None], first: int) -> bytes:
    """The blob of one shard; ``starts`` are the documents' first positions."""
    rules, seq = compress(ids, first)
    bits = max(1, int(first + len(rules) - 1).bit_length())
    sizes = lengths_of(rules, first)
    none = np.array([d is None for d in doc_ids], np.uint8)
    parts = [
        HEADER.pack(MAGIC, len(rules), len(seq), len(doc_ids), len(ids), first, bits),
        pack_bits(rules.reshape(-1), bits), np.minimum(sizes, LONG).astype(np.uint8).tobytes(), sizes[sizes >= LONG].astype("<u8").tobytes(), pack_bits(seq, bits),
        starts.astype("<u8").tobytes(), np.array([d or 0 for d in doc_ids], "<i8").tobytes(), none.tobytes(),
    ]
    return b"".join(parts)


class Shard:
    """A blob read back."""

    def __init__(self, blob: bytes):
        magic, n_rules, n_seq, n_docs, self.n_ids, self.first, bits = HEADER.unpack_from(blob)
        if magic != MAGIC:
            raise ValueError("not a shard of this format")
        at = HEADER.size

        def take(kind: str, count: int) -> np.ndarray:
            nonlocal at
            out = np.frombuffer(blob, kind, count, at)
            at += out.nbytes
            return out

        symbols = lambda n: unpack_bits(take("u1", (n * bits + 7) // 8), n, bits)
        self.rules = symbols(2 * n_rules).reshape(-1, 2)
        self.lengths = take("u1", n_rules).astype(np.int64)
        big = np.flatnonzero(self.lengths == LONG)
        self.lengths[big] = take("<u8", len(big))
        self.seq = symbols(n_seq)
        self.starts = take("<u8", n_docs).astype(np.int64)
        ids, none = take("<i8", n_docs), take("u1", n_docs)
        self.doc_ids = [None if x else int(d) for d, x in zip(ids, none)]
        self.size_of = np.concatenate((np.ones(self.first, np.int64), self.lengths))
        self.ends = np.cumsum(self.sizes(self.seq))

    def sizes(self, symbols: np.ndarray) -> np.ndarray:
        """How many ids each symbol stands for."""
        return self.size_of[symbols]

    def expand(self, seq: np.ndarray) -> np.ndarray:
        """All ids of a sequence of symbols.

        Each nonterminal is expanded once and copied to its other places.  In an expansion a nonterminal knows where
        its two halves begin, so a level touches only what is still open.
        """
        sizes = self.sizes(seq)
        total = int(sizes.sum())
        if total <= 2 * len(self.rules):  # a short range: nothing is worth sharing
            return self._unfolded(seq, np.cumsum(sizes) - sizes, total)
        used = np.zeros(len(self.size_of), bool)
        used[seq] = True
        kinds = np.flatnonzero(used)
        kind_sizes = self.size_of[kinds]
        starts = np.cumsum(kind_sizes) - kind_sizes
        once = self._unfolded(kinds, starts, int(kind_sizes.sum()))
        start_of = np.zeros(len(self.size_of), np.int64)
        start_of[kinds] = starts
        return once[np.repeat(start_of[seq] - (np.cumsum(sizes) - sizes), sizes) + np.arange(total)]

    def _unfolded(self, seq: np.ndarray, at: np.ndarray, total: int) -> np.ndarray:
        """The ids of symbols whose expansions begin at places ``at``."""
        out = np.empty(total, np.uint32)
        while len(seq):
            closed = seq < self.first
            out[at[closed]] = seq[closed]
            at, pair = at[~closed], self.rules[seq[~closed] - self.first]
            at = np.concatenate((at, at + self.size_of[pair[:, 0]]))
            seq = np.concatenate((pair[:, 0], pair[:, 1]))
        return out

    def read(self, start: int, stop: int) -> np.ndarray:
        """Ids ``start`` to ``stop`` of the shard, expanding only the symbols that hold them."""
        if stop <= start:
            return np.empty(0, np.uint32)
        a, b = int(np.searchsorted(self.ends, start, "right")), int(np.searchsorted(self.ends, stop, "left"))
        skip = start - (int(self.ends[a - 1]) if a else 0)
        return self.expand(self.seq[a : b + 1])[skip : skip + stop - start]

    def document(self, k: int) -> np.ndarray:
        return self.read(int(self.starts[k]), int(self.starts[k + 1]) if k + 1 < len(self.starts) else self.n_ids)


#: A file's rows: ids before the shard within its bucket, and the shard itself.
FILE_FIELDS = "bucket long, inside long, n_ids long, blob binary"


def _encoded(docs: DataFrame, tokenizer: str, end_id: int) -> DataFrame:
    """(doc_id, key, ids): the ids of every text with the end id, two bytes each where the vocabulary allows."""

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        codec = bpe.codec(tokenizer, bpe.LibraryCodec)
        kind, end = _id_type(codec, end_id), np.array([end_id], "<u4").tobytes()
        for batch, texts in common.slices(batches, "text", bpe.SLICE_CHARS):
            ids = [np.frombuffer(x + end, "<u4").astype(kind).tobytes() for x in codec.encode_many([t or "" for t in texts])]
            yield pa.RecordBatch.from_arrays([batch.column(0), batch.column(1), pa.array(ids, pa.binary())], names=["doc_id", "key", "ids"])

    return docs.mapInArrow(run, f"doc_id {docs.schema['doc_id'].dataType.simpleString()}, key long, ids binary")


def _id_type(codec: bpe.BpeCodec, end_id: int) -> str:
    return "<u2" if max(len(codec.strings), end_id + 1) <= 1 << 16 else "<u4"


def write_shards(docs: DataFrame, tokenizer: str, path: str, end_id: int = END_ID, docs_a_bucket: int = DOCS_A_BUCKET, ids_a_shard: int = IDS_A_SHARD) -> None:
    """Encode every text and write the shards' blobs below ``path``; (bucket, inside) ascends with doc_id."""
    storage.ship_package(docs.sparkSession)
    base = docs.select("doc_id", ordering.second_key("text").alias("key"), "text")
    cuts = ordering.range_cuts(base, "doc_id", F.col("key"), docs_a_bucket)
    dealt = _encoded(base, tokenizer, end_id).withColumn("bucket", ordering.bucket_of(cuts, F.col("doc_id"), F.col("key")))
    n = max(int(docs.sparkSession.conf.get("spark.sql.shuffle.partitions")), cuts.total)
    dealt = dealt.repartition(n, "bucket").sortWithinPartitions("bucket", F.col("doc_id").asc_nulls_last(), "key").select("bucket", "doc_id", "ids")

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        codec = bpe.codec(tokenizer, bpe.LibraryCodec)
        first, kind = max(len(codec.strings), end_id + 1), _id_type(codec, end_id)
        now, before, parts, starts, ids, size = None, 0, [], [], [], 0

        def close() -> pa.RecordBatch:
            blob = pack(np.frombuffer(b"".join(parts), kind), np.array(starts), ids, first)
            columns = [pa.array([x], pa.int64()) for x in (now, before, size)]
            return pa.RecordBatch.from_arrays([*columns, pa.array([blob], pa.binary())], names=["bucket", "inside", "n_ids", "blob"])

        for batch in batches:
            for bucket, doc, encoded in zip(batch.column(0).to_pylist(), batch.column(1).to_pylist(), batch.column(2)):
                if bucket != now or size >= ids_a_shard:
                    if ids:
                        yield close()
                    before = before + size if bucket == now else 0
                    now, parts, starts, ids, size = bucket, [], [], [], 0
                starts.append(size)
                ids.append(doc)
                parts.append(encoded.as_py())
                size += len(parts[-1]) // int(kind[2])
        if ids:
            yield close()

    dealt.mapInArrow(run, FILE_FIELDS).write.parquet(path)


def read_documents(spark, path: str) -> DataFrame:
    """Per document of the shards below ``path``: doc_id, start (ids before it), n_tokens and ids_crc32."""
    storage.ship_package(spark)
    files = spark.read.schema(FILE_FIELDS).parquet(path)
    # One row per bucket, a few times ordering.MAX_BUCKETS at most, however many shards there are.
    totals = files.groupBy(F.col("bucket").alias("b")).agg(F.sum("n_ids").alias("n"))
    offsets = F.broadcast(ordering.bucket_offsets(totals, "b", {"n": "before"}))

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in batches:
            for bucket, inside, blob in zip(batch.column(0).to_pylist(), batch.column(1).to_pylist(), batch.column(2)):
                x = Shard(blob.as_buffer())
                ids = x.expand(x.seq).astype("<u4")
                ends = np.append(x.starts[1:], x.n_ids)
                crc = [zlib.crc32(ids[a:b]) for a, b in zip(x.starts.tolist(), ends.tolist())]
                columns = [pa.array([bucket] * len(crc), pa.int64()), pa.array(x.doc_ids, pa.int64()), pa.array(inside + x.starts), pa.array(ends - x.starts), pa.array(crc, pa.int64())]
                yield pa.RecordBatch.from_arrays(columns, names=["bucket", "doc_id", "inside", "n_tokens", "ids_crc32"])

    rows = files.select("bucket", "inside", "blob").mapInArrow(run, "bucket long, doc_id long, inside long, n_tokens long, ids_crc32 long")
    return rows.join(offsets, F.col("bucket") == F.col("b")).select("doc_id", (F.col("before") + F.col("inside")).alias("start"), "n_tokens", "ids_crc32", "bucket")
