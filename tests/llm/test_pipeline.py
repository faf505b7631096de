import corpus_pipeline
import pytest
from itemset_engine.llm import bpe, classifier, line_dedup
from tests.llm.test_classifier import evidence, judged
from tests.llm.test_line_dedup import brute
from tests.llm.test_mixing import replay
from tests.llm.test_near_copies import kept
from tokenizers import Tokenizer


def test_stages_against_brute_force(spark, small, docs, tmp_path):
    assert [n for n, _ in corpus_pipeline.STAGES] == ["quality classifier", "line dedup", "SimHash near-dedup", "mixing sources to target weights", "BPE encoding and decoding"]
    given, now, tables = docs.collect(), docs, []
    for k, (_, stage) in enumerate(corpus_pipeline.STAGES):
        stage(spark, now, small).write.parquet(str(tmp_path / str(k)))
        now = spark.read.parquet(str(tmp_path / str(k)))
        if k < 4:
            assert now.columns == docs.columns
        tables.append(now)
    first, lines, near, mixed, tokens = (t.collect() for t in tables)
    model = classifier.fit(docs, spark.read.parquet(f"{small}/labels.parquet"))
    verdicts = judged([(r["source"], r["lang"], evidence(model, r["text"])) for r in given])
    assert {r["doc_id"] for r in first} == {r["doc_id"] for r, v in zip(given, verdicts) if v[3]}
    assert 0.5 * len(given) < len(first) < len(given)
    assert {r["doc_id"]: r["text"] for r in lines} == brute([(r["doc_id"], r["text"]) for r in first], 2, line_dedup.ALONE)
    assert {r["doc_id"] for r in near} == kept([(r["doc_id"], r["text"]) for r in lines])
    copies, _ = replay(tables[2])
    assert sorted(r["doc_id"] for r in mixed) == sorted(i for i, c in copies.items() for _ in range(c))
    library, texts = Tokenizer.from_file(bpe.word_bpe_path()), {r["doc_id"]: r["text"] for r in near}
    assert sorted(r["doc_id"] for r in tokens) == sorted(r["doc_id"] for r in mixed)
    for r in tokens:
        ids = library.encode(texts[r["doc_id"]], add_special_tokens=False).ids
        assert list(memoryview(bytes(r["ids"])).cast("I")) == ids and r["n_tokens"] == len(ids)


@pytest.mark.parametrize("name", ["odd", "empty"])
def test_odd_and_empty_tables(spark, small, request, name):
    now = table = request.getfixturevalue(name)
    for k, (_, stage) in enumerate(corpus_pipeline.STAGES):
        before, now = now.count(), stage(spark, now, small)
        if k < 4:
            assert now.columns == table.columns
        if k < 3:
            assert now.count() <= before
    assert set(now.columns) == {"doc_id", "n_tokens", "ids", "decoded_sha256"}
    if name == "empty":
        assert now.count() == 0
    else:  # the long text, which no rule of a kept row touches, is encoded whole
        assert all(r["n_tokens"] == len(r["ids"]) // 4 for r in now.collect())
