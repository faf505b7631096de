import re
import zlib

from itemset_engine.llm import queries, sharding


def test_query(spark, small, rows):
    got = {r["doc_id"]: r for r in queries.op9_shards(spark, small).collect()}
    total = sum(len(r["text"].encode()) + 16 for r in rows)
    before, shards = 0, {}
    for r in rows:
        g, size = got[r["doc_id"]], len(r["text"].encode()) + 16
        assert (g["size"], g["text_crc32"], g["law"], g["grown_shard"]) == (size, zlib.crc32(r["text"].encode()), "bytes", None)
        assert g["shard"] == min(39, (2 * before + size) * 40 // (2 * total))
        shards.setdefault(g["shard"], []).append(g["slot"])
        before += size
    assert all(s == list(range(len(s))) for s in shards.values())


def test_many_buckets_give_the_same(spark, docs):
    sizes = sharding.document_sizes(docs)
    a = {tuple(r) for r in sharding.byte_shards(sizes, 7, rows_per_bucket=9).collect()}
    b = {tuple(r) for r in sharding.byte_shards(sizes, 7).collect()}
    assert a == b


def test_no_python_in_the_plan(spark, small):
    assert not re.search("Python|Pandas|Arrow", queries.op9_shards(spark, small)._jdf.queryExecution().executedPlan().toString())


def test_odd_tables(odd, empty):
    out = sharding.shard_documents(odd, 3).collect()
    assert len(out) == odd.count()
    assert sorted(r["size"] for r in out if r["doc_id"] in (2, 3)) == [16, 16]
    for s in {r["shard"] for r in out}:
        slots = sorted(r["slot"] for r in out if r["shard"] == s)
        assert slots == list(range(len(slots)))
    assert sharding.shard_documents(empty).count() == 0
