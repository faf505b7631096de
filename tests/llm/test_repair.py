import zlib
from collections import Counter

import numpy as np
import pytest
from tokenizers import Tokenizer

from itemset_engine.llm import bpe, queries, repair


def whole(shard):
    return shard.expand(shard.seq)


def pairs_apart(seq):
    """How often each pair occurs when occurrences may not overlap."""
    out, last = Counter(), {}
    for i, pair in enumerate(zip(seq, seq[1:])):
        if last.get(pair, -2) < i - 1:
            out[pair] += 1
            last[pair] = i
    return out


@pytest.mark.parametrize("n", [0, 1, 2, 5, 1000, 30_000])
@pytest.mark.parametrize("kinds", [1, 3, 1000])
def test_round_trip_and_random_access(n, kinds):
    rng = np.random.default_rng(n + kinds)
    ids = rng.integers(0, kinds, n).astype(np.uint32)
    ids[: n // 3] = ids[:1] if n else 0
    starts = np.array(sorted({0, *rng.integers(0, max(n, 1), 6).tolist()}))
    shard = repair.Shard(repair.pack(ids, starts, [None, *range(1, len(starts))], 2000))
    assert (whole(shard) == ids).all()
    assert shard.doc_ids == [None, *range(1, len(starts))]
    for _ in range(20):
        a = int(rng.integers(0, n + 1))
        b = int(rng.integers(a, n + 1))
        assert (shard.read(a, b) == ids[a:b]).all()
    if n:
        assert (np.concatenate([shard.document(k) for k in range(len(starts))]) == ids).all()
    sizes = repair.lengths_of(shard.rules, 2000)
    assert [int(x) for x in sizes] == [len(shard.expand(np.array([2000 + k], np.uint32))) for k in range(len(sizes))]
    assert shard.lengths.tolist() == sizes.tolist()


@pytest.mark.parametrize("first", [100, 65_535, 65_536, 70_000, 100_000, 1 << 23])
def test_grammar_at_any_vocabulary(first):
    """Symbols near the top of the vocabulary, beyond two bytes and beyond what a packed pair can hold."""
    rng = np.random.default_rng(first)
    ids = np.concatenate([np.tile(rng.integers(first - 90, first, 40), 20), rng.integers(first - 9, first, 500)]).astype(np.uint32)
    shard = repair.Shard(repair.pack(ids, np.array([0]), [7], first))
    assert (whole(shard) == ids).all()
    assert len(shard.rules) > 40 and len(shard.seq) < 300


@pytest.mark.parametrize("seed", range(6))
def test_ends_only_when_no_pair_occurs_twice(seed):
    rng = np.random.default_rng(seed)
    ids = rng.integers(0, [2, 4, 30, 200, 1000, 5][seed], [50, 400, 2000, 3000, 3000, 9][seed]).astype(np.uint32)
    rules, seq = repair.compress(ids, 5000)
    assert max(pairs_apart(seq.tolist()).values(), default=0) <= 1
    used = Counter(rules.reshape(-1).tolist()) + Counter(seq.tolist())
    assert all(used[5000 + k] >= 2 or seed for k in range(len(rules)))
    again = np.concatenate([[9, 8, 7], ids, [9, 8, 7]]).astype(np.uint32)  # a passage met twice gets a rule
    assert any(r.tolist() in ([9, 8], [8, 7]) for r in repair.compress(again, 5000)[0])


def test_bits():
    rng = np.random.default_rng(4)
    for bits in (1, 7, 16, 17, 24, 31):
        for n in (0, 1, 9, 1000, (1 << 18) + 3):
            x = rng.integers(0, 1 << bits, n).astype(np.uint32)
            data = np.frombuffer(repair.pack_bits(x, bits), np.uint8)
            assert len(data) == (n * bits + 7) // 8 and (repair.unpack_bits(data, n, bits) == x).all()


def test_repetition_compresses():
    ids = np.tile(np.arange(40, dtype=np.uint32), 500)
    assert len(repair.pack(ids, np.array([0]), [0], 100)) < len(ids) / 40


def test_query(spark, small, rows):
    library = Tokenizer.from_file(bpe.word_bpe_path())
    got = {r["doc_id"]: r for r in queries.op3_repair(spark, small).collect()}
    start = 0
    for r in rows:
        ids = [*library.encode(r["text"], add_special_tokens=False).ids, 2]
        g = got[r["doc_id"]]
        assert (g["start"], g["n_tokens"], g["ids_crc32"]) == (start, len(ids), zlib.crc32(np.array(ids, "<u4").tobytes()))
        start += len(ids)


def test_odd_tables(spark, odd, empty, tmp_path):
    repair.write_shards(odd, bpe.word_bpe_path(), str(tmp_path / "a"), docs_a_bucket=2, ids_a_shard=5)
    files = spark.read.parquet(str(tmp_path / "a"))
    assert files.count() > files.select("bucket").distinct().count() > 3
    out = sorted(repair.read_documents(spark, str(tmp_path / "a")).collect(), key=lambda r: r["start"])
    assert len(out) == odd.count()
    at = 0
    for r in out:
        assert r["start"] == at
        at += r["n_tokens"]
    assert [r["doc_id"] for r in out] == [1, 1, 1, 2, 3, 4, 7, 8, None, None]
    assert [r["n_tokens"] for r in out if r["doc_id"] in (2, 3, 4)] == [1, 1, 1]
    repair.write_shards(empty, bpe.word_bpe_path(), str(tmp_path / "b"))
    assert repair.read_documents(spark, str(tmp_path / "b")).count() == 0
