"""Byte-pair encoding and decoding with a vocabulary file of the ``tokenizers`` format.

``BpeCodec`` encodes as that library does with add_special_tokens=False for files of this make:
added tokens, normalizers NFC / Replace / Lowercase, a Split pre-tokenizer with removed gaps and
ByteLevel, a BPE model with an end-of-word suffix.  A word's symbols form a doubly linked list; a
priority queue holds (merge rank, position) of neighbouring pairs, and an entry is skipped when
the pair it was made for is gone.  Words already encoded are kept in a cache of bounded size; ``encode_documents``
empties it when a task ends, since idle Python workers would keep theirs.
Decoding joins the vocabulary's strings with blanks, as the library does without a decoder.

What a letter, a number or white space is, and how it is normalized, differs between versions of
Unicode.  Latin text and common punctuation, where nothing differs, are split by a pattern here; a piece
of text with any other code point is normalized and split by the library itself.

Null text counts as empty and gives no ids and an empty string.  Long texts are encoded whole.
Repeated rows are encoded one by one.  Columns other than those asked for are ignored, whatever their names.
An empty table gives an empty result.
"""

from __future__ import annotations

import functools
import hashlib
import heapq
import itertools
import json
import os
import re
from array import array
from collections.abc import Iterator

import numpy as np
import pyarrow as pa
import pyarrow.compute
from pyspark.sql import DataFrame

from itemset_engine.llm import common
from itemset_engine.plans import storage

#: Words kept in each of the cache's two generations.
CACHE_WORDS = 300_000
#: Characters whose words are looked up together.
SLICE_CHARS = 2_000_000
#: Words given to the library as one text.
WORDS_AT_ONCE = 4096
#: Longer words are not kept.
CACHE_WORD_CHARS = 64


def byte_symbols() -> dict[int, str]:
    """The printable code point that stands for each byte: itself, or the next free one from 256."""
    plain = [*range(0x21, 0x7F), *range(0xA1, 0xAD), *range(0xAE, 0x100)]
    table = {b: chr(b) for b in plain}
    for b in range(256):
        if b not in table:
            table[b] = chr(0x100 + len(table) - len(plain))
    return table


# Lower-case Latin text, most of all text, has few enough code points to name them one by one.
_LATIN = "a-zªµºß-öø-ſ"
#: The one split pattern that has a faster form for such text, and that form.
KNOWN_SPLIT = r"'s|'t|'re|'ve|'m|'ll|'d|[\p{L}]+|[\p{N}]|[^\s\p{L}\p{N}]+"
_PLAIN_WORD = rf"[{_LATIN}]+|[0-9²³¹¼½¾]|'(?:s|t|re|ve|m|ll|d)|[^\x09-\x0D\x20\x85\xA0{_LATIN}0-9²³¹¼½¾]+"
_PLAIN_FIND = re.compile(_PLAIN_WORD).findall
#: The same with ends of lines, which stand as this id.
_PLAIN_FIND_LINES = re.compile(_PLAIN_WORD + "|\n").findall
_BREAK = np.array(0xFFFFFFFF, np.uint32)
#: Code points that are not plain; one of them lies among Latin letters, but its lower case is two code points.
_NOT_PLAIN = re.compile("[^\x00-\u017f\u2010-\u2027\u2030-\u205e]|\u0130").search


class BpeCodec:
    def __init__(self, path: str):
        spec = json.load(open(path, encoding="utf-8"))
        model = spec["model"]
        steps = [x["type"] for x in spec["normalizer"]["normalizers"]]
        splits = spec["pre_tokenizer"]["pretokenizers"]
        if model["type"] != "BPE" or steps != ["NFC", "Replace", "Lowercase"] or [x["type"] for x in splits] != ["Split", "ByteLevel"]:
            raise ValueError("this codec reads BPE files with NFC, Replace, Lowercase and Split, ByteLevel only")
        self.vocab: dict[str, int] = model["vocab"]
        self.suffix: str = model["end_of_word_suffix"] or ""
        self.added = {x["content"]: x["id"] for x in spec["added_tokens"]}
        strings = {i: s for s, i in self.vocab.items()} | {i: s for s, i in self.added.items()}
        self.strings = [strings.get(i, "") for i in range(max(strings) + 1)]
        self.merges: dict[tuple[int, int], tuple[int, int]] = {}
        for rank, (a, b) in enumerate(model["merges"]):
            self.merges.setdefault((self.vocab[a], self.vocab[b]), (rank, self.vocab[a + b]))
        self.path, self.known = path, splits[0]["pattern"]["Regex"] == KNOWN_SPLIT
        self.find_added = re.compile("(" + "|".join(map(re.escape, sorted(self.added, key=len, reverse=True))) + ")")
        self.bytes = byte_symbols()
        self.byte_of = {c: b for b, c in self.bytes.items()}
        self.young: dict[str, bytes] = {}
        self.old: dict[str, bytes] = {}

    def merge(self, word: str) -> list[int]:
        """Ids of one pre-token by repeated merging of its best-ranked pair, leftmost first."""
        symbols = [self.bytes[b] for b in word.encode("utf-8", "surrogatepass")]
        symbols[-1] += self.suffix
        ids = [self.vocab[s] for s in symbols if s in self.vocab]
        merges, n = self.merges, len(ids)
        before, after = list(range(-1, n - 1)), list(range(1, n + 1))
        queue = [(m[0], i, pair, m[1]) for i, pair in enumerate(zip(ids, ids[1:])) if (m := merges.get(pair))]
        heapq.heapify(queue)
        while queue:
            _, i, pair, new = heapq.heappop(queue)
            j = after[i]
            if j >= n or ids[i] != pair[0] or ids[j] != pair[1]:
                continue  # stale: one of the two has been merged meanwhile
            ids[i], ids[j] = new, -1
            after[i] = k = after[j]
            if k < n:
                before[k] = i
                if m := merges.get((new, ids[k])):
                    heapq.heappush(queue, (m[0], i, (new, ids[k]), m[1]))
            if (h := before[i]) >= 0 and (m := merges.get((ids[h], new))):
                heapq.heappush(queue, (m[0], h, (ids[h], new), m[1]))
        return [x for x in ids if x >= 0]

    @functools.cached_property
    def library(self):
        os.environ.setdefault("TOKENIZERS_PARALLELISM", "false")  # Spark has a task for every core
        from tokenizers import Tokenizer

        return Tokenizer.from_file(self.path)

    def find(self, text: str) -> list[str]:
        """The normalized pre-tokens of a text without added tokens."""
        if self.known and (text.isascii() or not _NOT_PLAIN(text)):
            return _PLAIN_FIND(text.lower())  # NFC and replacing white space change nothing here
        found = self.library.pre_tokenizer.pre_tokenize_str(self.library.normalizer.normalize_str(text))
        return [w if w.isascii() else bytes(map(self.byte_of.__getitem__, w)).decode("utf-8", "surrogatepass") for w, _ in found]

    def merged(self, words: list[str]) -> list[bytes]:
        """Ids of pre-tokens as native unsigned 32-bit integers."""
        return [array("I", self.merge(w)).tobytes() for w in words]

    def learn(self, words: set[str]) -> None:
        """Put words into the young generation of the cache, from the old one where it has them."""
        old, young = self.old, self.young
        new = []
        for w in words:
            if (found := old.get(w)) is None:
                new.append(w)
            else:
                young[w] = found
        young.update(zip(new, self.merged(new)))

    def encode_many(self, texts: list[str]) -> list[bytes]:
        """Little-endian unsigned 32-bit ids of whole texts."""
        added = [any(a in text for a in self.added) for text in texts]
        plain = [self.known and not a and (text.isascii() or not _NOT_PLAIN(text)) for text, a in zip(texts, added)]
        plans: list[list] = []  # of a text that isn't plain: lists of words, and added tokens as they stand
        for text, a, p in zip(texts, added, plain):
            if not p:
                pieces = self.find_added.split(text) if a else (text,)
                plans.append([x if x in self.added else self.find(x) for x in pieces if x])
        others = iter(self._looked_up(plans))
        whole = iter(self._encode_plain([text for text, p in zip(texts, plain) if p]))
        return [next(whole if p else others) for p in plain]

    def _encode_plain(self, texts: list[str]) -> list[bytes]:
        """Ids of plain texts without added tokens.

        No word goes across ASCII white space, so each distinct piece between such is looked up once.
        """
        if not texts:
            return []
        lists = pa.compute.ascii_split_whitespace(pa.array([t.lower() for t in texts], pa.large_string()))
        pieces = lists.flatten().dictionary_encode()
        self.young["\n"] = _BREAK.tobytes()
        (found,) = self._looked_up([[_PLAIN_FIND_LINES("\n".join(pieces.dictionary.to_numpy(zero_copy_only=False)))]])
        ids = np.frombuffer(found, np.uint32)
        breaks = np.flatnonzero(ids == _BREAK)
        starts = np.append(0, breaks + 1)
        sizes = np.append(breaks, len(ids)) - starts
        code = pieces.indices.to_numpy()
        each = sizes[code]
        ends = np.cumsum(each)
        ids = ids[np.repeat(starts[code] - (ends - each), each) + np.arange(ends[-1] if len(ends) else 0)]
        cuts = 4 * np.append(0, ends)[lists.offsets.to_numpy() - lists.offsets[0].as_py()]
        data = ids.tobytes()
        return [data[a:b] for a, b in itertools.pairwise(cuts.tolist())]

    def _looked_up(self, plans: list[list]) -> list[bytes]:
        """Ids of lists of words and added tokens, by the cache."""
        words = set().union(*(x for plan in plans for x in plan if x.__class__ is list))
        cache = self.young
        missing = words.difference(cache)
        self.learn(missing)
        find = cache.__getitem__
        part = lambda x: array("I", [self.added[x]]).tobytes() if x.__class__ is str else b"".join(map(find, x))
        out = [part(plan[0]) if len(plan) == 1 else b"".join(map(part, plan)) for plan in plans]
        for w in missing:
            if len(w) > CACHE_WORD_CHARS:
                del cache[w]
        if len(cache) > CACHE_WORDS:
            self.old, self.young = cache, {}
        return out

    def forget(self) -> None:
        """Empty the cache."""
        self.young, self.old = {}, {}

    def encode(self, text: str) -> bytes:
        return self.encode_many([text])[0]

    def decode(self, ids: bytes) -> str:
        return " ".join(map(self.strings.__getitem__, memoryview(ids).cast("I")))


class LibraryCodec(BpeCodec):
    """The same with the ``tokenizers`` library as the encoder of words that the cache lacks.

    Words go to it many at a time, with blanks between; where every word ends in a symbol of its own kind, the ids tell them apart.
    """

    @functools.cached_property
    def merger(self):
        """The library's model alone, for words that are normalized and split already."""
        from tokenizers import Tokenizer, pre_tokenizers

        out = Tokenizer(self.library.model)
        out.pre_tokenizer = pre_tokenizers.Sequence([pre_tokenizers.WhitespaceSplit(), pre_tokenizers.ByteLevel(add_prefix_space=False, use_regex=False)])
        return out

    @functools.cached_property
    def closing(self) -> np.ndarray | None:
        """Which ids end a word; None if a word can end otherwise."""
        if not self.suffix or any(c + self.suffix not in self.vocab for c in self.bytes.values()):
            return None
        return np.array([s.endswith(self.suffix) for s in self.strings])

    def merged(self, words: list[str]) -> list[bytes]:
        out: list[bytes] = []
        for k in range(0, len(words), WORDS_AT_ONCE):
            some = words[k : k + WORDS_AT_ONCE]
            if self.closing is not None:
                ids = np.array(self.merger.encode_batch_fast([" ".join(some)], add_special_tokens=False)[0].ids, np.uint32)
                ends = (4 * np.flatnonzero(self.closing[ids]) + 4).tolist()
                if len(ends) == len(some):
                    data = ids.tobytes()
                    out += [data[a:b] for a, b in zip([0, *ends], ends)]
                    continue
            out += [array("I", x.ids).tobytes() for x in self.library.encode_batch_fast(some, add_special_tokens=False)]
        return out


_CODECS: dict[tuple, BpeCodec] = {}


def codec(path: str, kind: type[BpeCodec] = BpeCodec) -> BpeCodec:
    if (path, kind) not in _CODECS:
        _CODECS[path, kind] = kind(path)
    return _CODECS[path, kind]


def word_bpe_path() -> str:
    from itemset_engine import _tokenizer_assets

    return _tokenizer_assets.path("word_bpe_49k.json")


#: What encode_documents can add, and the Arrow type of each.
OUTPUTS = {"n_tokens": pa.int64(), "ids": pa.binary(), "decoded": pa.string(), "ids_sha256": pa.string(), "decoded_sha256": pa.string()}


def encode_documents(docs: DataFrame, path: str, outputs: tuple[str, ...] = ("n_tokens", "ids", "decoded"), keep: tuple[str, ...] = ("doc_id",), text_col: str = "text") -> DataFrame:
    """``keep`` columns and the chosen ``outputs``; ids are little-endian unsigned 32-bit integers."""
    storage.ship_package(docs.sparkSession)
    names, want = list(keep), list(outputs)

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        bpe = codec(path)
        for batch, texts in common.slices(batches, text_col, SLICE_CHARS):
            got: dict[str, list] = {o: [] for o in want}
            for ids in bpe.encode_many([t or "" for t in texts]):
                decoded = bpe.decode(ids) if "decoded" in got or "decoded_sha256" in got else ""
                for o in want:
                    if o == "n_tokens":
                        got[o].append(len(ids) // 4)
                    elif o == "ids":
                        got[o].append(ids)
                    elif o == "decoded":
                        got[o].append(decoded)
                    elif o == "ids_sha256":
                        got[o].append(hashlib.sha256(ids).hexdigest())
                    else:
                        got[o].append(hashlib.sha256(decoded.encode()).hexdigest())
            columns = [batch.column(batch.schema.get_field_index(c)) for c in names] + [pa.array(got[o], OUTPUTS[o]) for o in want]
            yield pa.RecordBatch.from_arrays(columns, names=names + want)

    chosen = docs.select(*dict.fromkeys([*names, text_col]))
    kinds = {"n_tokens": "long", "ids": "binary", "decoded": "string", "ids_sha256": "string", "decoded_sha256": "string"}
    fields = [f"`{c}` {chosen.schema[c].dataType.simpleString()}" for c in names] + [f"{o} {kinds[o]}" for o in want]
    return chosen.mapInArrow(common.freeing(run, lambda: codec(path).forget()), ", ".join(fields))


def decode_documents(encoded: DataFrame, path: str, keep: tuple[str, ...] = ("doc_id",)) -> DataFrame:
    """``keep`` columns and ``decoded`` from a column ``ids`` as encode_documents gives it."""
    storage.ship_package(encoded.sparkSession)
    names = list(keep)

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        bpe = codec(path)
        for batch, ids in common.slices(batches, "ids"):
            columns = [batch.column(batch.schema.get_field_index(c)) for c in names]
            yield pa.RecordBatch.from_arrays([*columns, pa.array([bpe.decode(x or b"") for x in ids], pa.string())], names=[*names, "decoded"])

    chosen = encoded.select(*dict.fromkeys([*names, "ids"]))
    fields = [f"`{c}` {chosen.schema[c].dataType.simpleString()}" for c in names] + ["decoded string"]
    return chosen.mapInArrow(common.freeing(run), ", ".join(fields))
