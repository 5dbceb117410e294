"""Byte-level BPE encoding and decoding with a contiguous rank array per short word.

A word keeps its part boundaries and, beside them, the rank of each adjacent pair. The smallest rank
is found by scanning, its inner boundary deleted and the two neighbouring ranks looked up again; for
short words this beats any heap. Words beyond ``SHORT`` bytes use a heap over a linked list, as the
scan is quadratic. Both give what the tokenizers library gives for the same vocabulary file.

Null text counts as empty: no tokens, empty decoded text. Rows repeat as they come; extra columns
are ignored.
"""

from __future__ import annotations

import heapq
import json
from collections.abc import Iterator

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from tierfold.llm import common

SHORT = 96
NONE = 1 << 60
#: How byte-level vocabularies split text before merging.
SPLIT = r"'s|'t|'re|'ve|'m|'ll|'d| ?\p{L}+| ?\p{N}+| ?[^\s\p{L}\p{N}]+|\s+(?!\S)|\s+"
ENCODED = "doc_id long, ids_packed binary, decoded string"


def byte_alphabet() -> dict[str, int]:
    """The printable stand-in of each byte: itself if visible in Latin-1, else the next free code from 256."""
    visible = [*range(33, 127), *range(161, 173), *range(174, 256)]
    hidden = [b for b in range(256) if b not in set(visible)]
    return {chr(b): b for b in visible} | {chr(256 + i): b for i, b in enumerate(hidden)}


class RankedBpe:
    """A vocabulary file of the tokenizers library (byte-level BPE), encoded and decoded here."""

    def __init__(self, path: str):
        import regex

        with open(path, encoding="utf-8") as f:
            spec = json.load(f)
        as_byte = byte_alphabet()
        vocab = spec["model"]["vocab"]
        self.special = {t["content"]: t["id"] for t in spec["added_tokens"]}
        self.bytes_of = {i: bytes(as_byte[c] for c in token) for token, i in vocab.items() if token not in self.special}
        self.bytes_of |= {i: text.encode() for text, i in self.special.items()}
        self.byte_id = [0] * 256
        for char, b in as_byte.items():
            self.byte_id[b] = vocab[char]
        self.rank_of: dict[tuple[int, int], int] = {}
        self.merged: list[int] = []
        for rank, pair in enumerate(spec["model"]["merges"]):
            left, right = pair if isinstance(pair, list) else pair.split(" ")
            self.rank_of.setdefault((vocab[left], vocab[right]), rank)
            self.merged.append(vocab[left + right])
        self.words = regex.compile(SPLIT).findall
        self.specials = regex.compile("|".join(regex.escape(s) for s in sorted(self.special, key=len, reverse=True))) if self.special else None
        self.cache = common.WordCache()

    def merge_short(self, word: bytes) -> list[int]:
        """Scan a contiguous array of ranks for the leftmost minimum until nothing merges."""
        rank_of = self.rank_of
        bounds = list(range(len(word) + 1))
        parts = [self.byte_id[b] for b in word]
        ranks = [rank_of.get(p, NONE) for p in zip(parts, parts[1:])]
        while ranks:
            least = min(ranks)
            if least == NONE:
                break
            at = ranks.index(least)
            parts[at] = self.merged[least]
            del parts[at + 1], bounds[at + 1], ranks[at]
            if at < len(ranks):
                ranks[at] = rank_of.get((parts[at], parts[at + 1]), NONE)
            if at:
                ranks[at - 1] = rank_of.get((parts[at - 1], parts[at]), NONE)
        assert len(bounds) == len(parts) + 1
        return parts

    def merge_long(self, word: bytes) -> list[int]:
        """The same merges through a heap over a doubly linked list: n log n for words of any length."""
        n = len(word)
        parts = [self.byte_id[b] for b in word]
        after, before = list(range(1, n + 1)), list(range(-1, n - 1))
        heap = [(r, i, parts[i], parts[i + 1]) for i in range(n - 1) if (r := self.rank_of.get((parts[i], parts[i + 1]), NONE)) != NONE]
        heapq.heapify(heap)
        while heap:
            rank, at, left, right = heapq.heappop(heap)
            nxt = after[at]
            if parts[at] != left or nxt >= n or parts[nxt] != right:
                continue
            parts[at], parts[nxt] = self.merged[rank], -1
            after[at] = after[nxt]
            if after[at] < n:
                before[after[at]] = at
            for i, j in ((before[at], at), (at, after[at])):
                if i >= 0 and j < n and (r := self.rank_of.get((parts[i], parts[j]), NONE)) != NONE:
                    heapq.heappush(heap, (r, i, parts[i], parts[j]))
        return [p for p in parts if p >= 0]

    def word_ids(self, word: str) -> list[int]:
        raw = word.encode("utf-8")
        if len(raw) > SHORT:
            return self.merge_long(raw)
        ids = self.merge_short(raw)
        self.cache.put(word, ids, 4 + len(ids))
        return ids

    def _plain(self, text: str, out: list[int]) -> None:
        known, word_ids = self.cache.get, self.word_ids
        for word in self.words(text):
            out += known(word) or word_ids(word)

    def encode(self, text: str) -> list[int]:
        out: list[int] = []
        at = 0
        if self.specials:
            for m in self.specials.finditer(text):
                self._plain(text[at : m.start()], out)
                out.append(self.special[m[0]])
                at = m.end()
        self._plain(text[at:] if at else text, out)
        return out

    def decode(self, ids) -> str:
        return b"".join(map(self.bytes_of.__getitem__, ids)).decode("utf-8", "replace")


def vocabulary_path(vocabulary: str) -> str:
    """A path as it is; a bare file name is looked up among the installed public tokenizers."""
    if "/" in vocabulary:
        return vocabulary
    from tierfold import _tokenizer_assets

    return _tokenizer_assets.path(vocabulary)


def load(vocabulary: str) -> RankedBpe:
    """A vocabulary, read anew: a task loads it once and leaves nothing of it in its worker."""
    return RankedBpe(vocabulary_path(vocabulary))


def encode_documents(docs: DataFrame, vocabulary: str) -> DataFrame:
    """Per row: doc_id, ids_packed (little-endian unsigned 32-bit ids) and the text decoded from them."""

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        bpe = load(vocabulary)
        for batch in common.slices(batches, "text"):
            packed, decoded = [], []
            for text in batch.column("text").to_pylist():
                ids = bpe.encode(text or "")
                packed.append(np.array(ids, dtype="<u4").tobytes())
                decoded.append(bpe.decode(ids))
            yield pa.RecordBatch.from_arrays([batch.column("doc_id"), pa.array(packed, pa.binary()), pa.array(decoded, pa.string())], ["doc_id", "ids_packed", "decoded"])

    common.bound_batches(docs.sparkSession)
    return docs.select(F.col("doc_id").cast("long").alias("doc_id"), "text").mapInArrow(common.lean(run), ENCODED)


def op10_bpe(spark: SparkSession, sf_dir: str, vocabulary: str = "byte_bpe_50k.json") -> DataFrame:
    """Digests of every document's ids and of the text decoded from them."""
    docs = common.table(spark, sf_dir, "documents", "doc_id", "text")
    return digests(encode_documents(docs, vocabulary))


def digests(encoded: DataFrame, *more: str) -> DataFrame:
    return encoded.select(
        "doc_id",
        *more,
        (F.octet_length("ids_packed") / 4).cast("long").alias("n_tokens"),
        F.sha2("ids_packed", 256).alias("ids_sha256"),
        F.sha2(F.col("decoded").cast("binary"), 256).alias("decoded_sha256"),
    )
