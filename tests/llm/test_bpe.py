"""Encoding against the library, decoding against it, and queue against plain merging."""

import hashlib
import random

import numpy as np
import pyarrow as pa
import pytest
from tokenizers import Tokenizer

from itemset_engine.llm import bpe, queries


@pytest.fixture(scope="module")
def library():
    t = Tokenizer.from_file(bpe.word_bpe_path())
    t.no_truncation()
    t.no_padding()
    return t


ODD = ["", "  \n", "<|endoftext|>a<|startoftext|> b", "<|endoftext", "ΑΣ Σίσυφος", "İstanbul I'M they'RE don't 's", "áé", "\x1c\x1d\x85 x\x00y", "½²Ⅷ 12", "中文字符 test", "\U0001f600\U0001f44d\U0001f3fd", "x" * 5000, "ǅ ß ẞ ª º", "a_b __ '' !!'s", "ÀÉ́ é"]


@pytest.mark.parametrize("kind", [bpe.BpeCodec, bpe.LibraryCodec])
def test_same_as_library(library, rows, kind):
    codec = bpe.codec(bpe.word_bpe_path(), kind)
    rng = random.Random(3)
    texts = ODD + [r["text"] for r in rows[:60]] + ["".join(rng.choice("abé'1 !\n\U0001f600σΣ") for _ in range(40)) for _ in range(200)]
    for text, ids in zip(texts, codec.encode_many(texts)):
        expected = library.encode(text, add_special_tokens=False).ids
        assert np.frombuffer(ids, "<u4").tolist() == expected, text
        assert codec.decode(ids) == library.decode(expected, skip_special_tokens=False)


def code_points():
    """Every code point of the plain ranges and around them, and every 97th of the rest, with some that letter tables of other versions miss."""
    some = [c for c in range(0x110000) if not 0xD800 <= c <= 0xDFFF and (c < 0x300 or 0x2000 <= c < 0x2080 or c % 97 == 5)]
    return [*some, 0x0558, 0x058B, 0x088F, 0x0C5C, 0x1C89, 0xA7CB, 0x10940]


@pytest.mark.parametrize("kind", [bpe.BpeCodec, bpe.LibraryCodec])
def test_same_ids_on_all_kinds_of_code_points(library, kind):
    codec = kind(bpe.word_bpe_path())
    texts = [t for c in map(chr, code_points()) for t in (f"a{c}b 1{c}2", f"{c}'s !{c}!é{c}")]
    expected = library.encode_batch(texts, add_special_tokens=False)
    for text, ids, e in zip(texts, codec.encode_many(texts), expected):
        assert np.frombuffer(ids, "<u4").tolist() == e.ids, ascii(text)


def test_same_words_as_library_on_every_code_point(library):
    """Words, not ids, of each code point in plain surroundings, where a text is split here and not by the library."""
    codec = bpe.codec(bpe.word_bpe_path())
    for c in map(chr, range(0x110000)):
        if not 0xD800 <= ord(c) <= 0xDFFF and (c.isascii() or not bpe._NOT_PLAIN(c)):
            text = f"a{c}b 1{c}2 {c}'s !{c}!"
            found = library.pre_tokenizer.pre_tokenize_str(library.normalizer.normalize_str(text))
            assert codec.find(text) == [bytes(map(codec.byte_of.__getitem__, w)).decode() for w, _ in found], ascii(text)


def test_cache_turns_over(monkeypatch, library):
    monkeypatch.setattr(bpe, "CACHE_WORDS", 3)
    codec = bpe.BpeCodec(bpe.word_bpe_path())
    for text in ("a bb ccc dddd", "bb eeeee a", "ffff ccc", "a bb " + "z" * 100, "z" * 100):
        assert np.frombuffer(codec.encode(text), "<u4").tolist() == library.encode(text, add_special_tokens=False).ids
    assert len(codec.young) + len(codec.old) <= 12


def test_queue_equals_plain_merging():
    codec = bpe.codec(bpe.word_bpe_path())
    rng = random.Random(5)
    for _ in range(300):
        word = "".join(rng.choice("abcdehnorstt") for _ in range(rng.randint(1, 30)))
        ids = [codec.vocab[s] for s in [*word[:-1], word[-1] + codec.suffix]]
        while True:
            ranked = [(codec.merges[p][0], i) for i, p in enumerate(zip(ids, ids[1:])) if p in codec.merges]
            if not ranked:
                break
            i = min(ranked)[1]
            ids[i : i + 2] = [codec.merges[ids[i], ids[i + 1]][1]]
        assert codec.merge(word) == ids


def test_query(spark, small, rows, library):
    got = {r["doc_id"]: r for r in queries.op1_bpe(spark, small).collect()}
    assert len(got) == len(rows)
    for r in rows:
        ids = library.encode(r["text"], add_special_tokens=False).ids
        g = got[r["doc_id"]]
        assert g["n_tokens"] == len(ids)
        assert g["ids_sha256"] == hashlib.sha256(np.array(ids, "<u4").tobytes()).hexdigest()
        assert g["decoded_sha256"] == hashlib.sha256(library.decode(ids, skip_special_tokens=False).encode()).hexdigest()


def test_odd_tables(odd, empty):
    out = bpe.encode_documents(odd, bpe.word_bpe_path(), keep=("at", "doc_id")).collect()
    assert len(out) == odd.count()
    assert {r["at"]: r["n_tokens"] for r in out if r["at"] in (3, 4, 5, 7)} == {3: 0, 4: 0, 5: 0, 7: 0}
    back = bpe.decode_documents(bpe.encode_documents(odd, bpe.word_bpe_path(), keep=("at",)), bpe.word_bpe_path(), keep=("at",))
    assert {r["at"]: r["decoded"] for r in back.collect()} == {r["at"]: r["decoded"] for r in out}
    assert bpe.encode_documents(empty, bpe.word_bpe_path()).count() == 0


@pytest.mark.parametrize("kind", [bpe.BpeCodec, bpe.LibraryCodec])
def test_each_distinct_piece_is_looked_up_once(library, kind):
    codec, asked = kind(bpe.word_bpe_path()), []
    looked_up = codec._looked_up
    codec._looked_up = lambda plans: asked.extend(w for plan in plans for x in plan for w in x) or looked_up(plans)
    texts = ["One, two\tTHREE.\r\n" * 500, "one,\x85two\xa0three. don't\x1fstop", "", " \n\x0b", "İ one", "<|ENDOFTEXT|> \n<|endoftext|>x"]
    for text, ids in zip(texts, codec.encode_many(texts)):
        assert np.frombuffer(ids, "<u4").tolist() == library.encode(text, add_special_tokens=False).ids, ascii(text)
    assert len(asked) < 50


def test_a_task_leaves_no_cache(docs, monkeypatch):
    kernels = []
    monkeypatch.setattr(type(docs), "mapInArrow", lambda self, run, schema: kernels.append(run))
    bpe.encode_documents(docs, bpe.word_bpe_path())
    batch = pa.RecordBatch.from_pydict({"doc_id": [1], "text": ["some words of a text"]})
    assert [b.column(1).to_pylist() for b in kernels[0](iter([batch]))] == [[5]]
    codec = bpe.codec(bpe.word_bpe_path())
    assert not codec.young and not codec.old


def test_words_go_to_the_model_alone(library):
    codec = bpe.LibraryCodec(bpe.word_bpe_path())
    words = [w for text in ODD for w in codec.find(text)]
    assert codec.merger.normalizer is None
    assert codec.merger.encode(" ".join(words)).ids == [i for w in words for i in library.encode(w, add_special_tokens=False).ids]
    assert [np.frombuffer(x, np.uint32).tolist() for x in codec.merged(words)] == [codec.merge(w) for w in words]
