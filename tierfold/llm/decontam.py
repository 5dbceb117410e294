"""Benchmark decontamination: a BM25 index of the test items, queried with every training passage.

Documents are cut into overlapping passages of ``WINDOW`` words, ``STRIDE`` apart, so that every item
no longer than ``WINDOW - STRIDE`` words lies whole within one passage (longer items widen both). An
item's impacts are scaled so that its own text scores 1 against it; a passage retrieves every item
that it scores at least ``SCORE_AT`` against, by block-max WAND. A cursor runs over the postings of each
of the passage's terms. The pivot is the first item at which the largest impacts of the cursors before
it sum up to the threshold; it is scored only if the largest impacts within its block of items do so
too, else the cursors skip the block. Whether a block can hold a pivot at all is summed up beforehand
for many passages at once, in slices of bounded size; the commonest terms, whose largest impacts sum
to at most ``COMMON_SHARE`` in every block, count at that sum there whether they occur or not. Passages
without such a block, nearly all, need no cursors. No item at or above the threshold is missed; as all
of them are wanted, the threshold stays as it is throughout.
Retrieved pairs are verified by the share of the question's and of the answer's word 5-grams (all
words, for parts shorter than that) that the passage holds: both must reach ``OVERLAP``.

An item's answer is its last sentence, its question the rest; an item of one sentence has only a
question. Words are runs of letters and digits, lower-cased. Null or empty texts and items without
words match nothing. Repeated documents are reported alike, repeated item ids once per distinct text.
Items go through in index parts of at most ``MAX_ITEM_BYTES`` of text, one at a time on the driver; all
parts share the document frequencies, mean and largest length of all items, so scores do not depend on
the parts. An index is built once and broadcast as arrays of some ten times its text.
"""

from __future__ import annotations

import math
import re
from collections import Counter
from collections.abc import Callable, Iterable, Iterator
from dataclasses import dataclass

import numpy as np
import pyarrow as pa
from pyspark import Broadcast
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from tierfold.llm import common

K1, B = 1.2, 0.75
WINDOW, STRIDE = 128, 64
SCORE_AT = 0.7
OVERLAP = 0.8
NGRAM = 5
BLOCK_ITEMS = 4
COMMON_SHARE = 0.25
MAX_ITEM_BYTES = 8 << 20
#: Bounds that are summed at a time: (passage, block) cells, and entries of block lists.
SLICE_CELLS = 1 << 20
_WORD = re.compile(r"[^\W_]+")
_SENTENCE = re.compile(r"(?<=[.?!])\s+")
HITS = "doc_id long, item_id long, score double, question_overlap double, answer_overlap double"


def words(text: str | None) -> list[str]:
    return _WORD.findall(text.lower()) if text else []


def question_answer(text: str) -> tuple[list[str], list[str]]:
    """The last sentence with words is the answer, what stands before it the question."""
    parts = [w for s in _SENTENCE.split(text) if (w := words(s))]
    if not parts:
        return [], []
    return ([w for p in parts[:-1] for w in p], parts[-1]) if len(parts) > 1 else (parts[0], [])


def grams(tokens: list) -> set[tuple]:
    n = min(NGRAM, len(tokens))
    return {tuple(tokens[i : i + n]) for i in range(len(tokens) - n + 1)} if n else set()


@dataclass(frozen=True)
class Totals:
    """What scores and passages take from all items, in whatever parts they are indexed."""

    n: int
    mean: float
    longest: int
    df: dict[str, int]


def totals(texts: Iterable[str]) -> Totals:
    n = total = longest = 0
    df: Counter[str] = Counter()
    for text in texts:
        if w := words(text):
            n, total, longest = n + 1, total + len(w), max(longest, len(w))
            df.update(set(w))
    return Totals(n, total / max(1, n), longest, dict(df))


class ItemIndex:
    """Postings by term with impacts, each term's largest impact in all and per block, and the items' words."""

    def __init__(self, items: list[tuple[int, str]], whole: Totals | None = None):
        whole = whole or totals(t for _, t in items)
        texts = [(i, t, w) for i, t in items if (w := words(t))]
        # items of like length share a block, which keeps the block bounds tight
        texts.sort(key=lambda x: (len(x[2]), x[0], x[1]))
        self.ids = np.array([i if i is not None else 0 for i, _, _ in texts], dtype=np.int64)
        self.no_id = np.array([i is None for i, _, _ in texts], dtype=bool)
        self.longest = whole.longest
        n = len(texts)
        df = {t: whole.df[t] for _, _, w in texts for t in w}
        self.term = {t: k for k, t in enumerate(sorted(df, key=lambda t: (df[t], t)))}  # rare terms first
        idf = np.array([math.log(1 + (whole.n - df[t] + 0.5) / (df[t] + 0.5)) for t in self.term])
        # the items' words as numbers, one after another, and how many of each are the question's
        self.codes = np.fromiter((self.term[x] for _, _, w in texts for x in w), dtype=np.int32)
        self.code_at = np.concatenate([[0], np.cumsum([len(w) for _, _, w in texts])]).astype(np.int64)
        self.asked = np.array([len(question_answer(t)[0]) for _, t, _ in texts], dtype=np.int64)
        self._index(n, idf, whole.mean)
        self._bound(n, len(df))

    def _index(self, n: int, idf: np.ndarray, mean: float) -> None:
        """Postings by term and item, with impacts that sum up to 1 over an item."""
        owner = np.repeat(np.arange(n), np.diff(self.code_at))
        key, times = np.unique(self.codes.astype(np.int64) * max(1, n) + owner, return_counts=True)
        term, self.post_item = key // max(1, n), key % max(1, n)
        norm = K1 * (1 - B + B * np.diff(self.code_at) / max(mean, 1e-9))
        impact = idf[term] * times * (K1 + 1) / (times + norm[self.post_item]) if n else np.zeros(0)
        own = np.bincount(self.post_item, impact, minlength=n)
        self.post_impact = impact / own[self.post_item] if n else impact
        self.post_at = np.searchsorted(term, np.arange(len(idf) + 1))

    def _bound(self, n: int, n_terms: int) -> None:
        """The largest impacts of each term, in all its list and in each block it reaches."""
        self.n_blocks = -(-n // BLOCK_ITEMS)
        term = np.repeat(np.arange(n_terms), np.diff(self.post_at))
        key, first = np.unique(term * max(1, self.n_blocks) + self.post_item // BLOCK_ITEMS, return_index=True)
        self.block = key % max(1, self.n_blocks)
        self.block_max = np.maximum.reduceat(self.post_impact, first) if len(first) else np.zeros(0)
        self.block_at = np.searchsorted(key // max(1, self.n_blocks), np.arange(n_terms + 1))
        self.term_max = np.maximum.reduceat(self.post_impact, self.post_at[:-1]) if n_terms else np.zeros(0)
        self.common = np.zeros(self.n_blocks)
        self.n_rare = n_terms
        while self.n_rare:
            at = slice(self.block_at[self.n_rare - 1], self.block_at[self.n_rare])
            more = self.common.copy()
            more[self.block[at]] += self.block_max[at]
            if more.max() > COMMON_SHARE:
                break
            self.common = more
            self.n_rare -= 1

    def live_blocks(self, passage: np.ndarray, term: np.ndarray, n_passages: int, least: float = SCORE_AT) -> np.ndarray:
        """[passage, block]: whether the bounds of distinct (passage, rare term) pairs reach ``least``."""
        lengths = self.block_at[term + 1] - self.block_at[term]
        owner = np.repeat(np.arange(len(term)), lengths)
        at = np.repeat(self.block_at[term] - (np.cumsum(lengths) - lengths), lengths) + np.arange(len(owner))
        cell = passage[owner] * self.n_blocks + self.block[at]
        bound = np.bincount(cell, self.block_max[at], minlength=n_passages * self.n_blocks)
        return bound.reshape(n_passages, self.n_blocks) + self.common >= least - 1e-9

    def competitive(self, passage: np.ndarray, term: np.ndarray, n_passages: int) -> Iterator[tuple[int, np.ndarray]]:
        """(passage, its live blocks) of the passages that have any; pairs come sorted by passage."""
        starts = np.searchsorted(passage, np.arange(n_passages + 1))
        entries = np.concatenate([[0], np.cumsum(self.block_at[term + 1] - self.block_at[term])])
        cost = entries[starts] + np.arange(n_passages + 1) * self.n_blocks
        at = 0
        while at < n_passages:
            stop = max(at + 1, int(np.searchsorted(cost, cost[at] + SLICE_CELLS, side="right")) - 1)
            pairs = slice(starts[at], starts[stop])
            live = self.live_blocks(passage[pairs] - at, term[pairs], stop - at)
            for p in np.flatnonzero(live.any(axis=1)).tolist():
                yield at + p, live[p]
            at = stop

    def retrieve(self, terms: np.ndarray, live: np.ndarray, least: float = SCORE_AT) -> list[tuple[int, float]]:
        """(item, score) of the items that a passage with these distinct terms scores at least ``least``."""
        least -= 1e-9
        ends = self.post_at[terms + 1].tolist()
        tops = self.term_max[terms].tolist()
        place = self.post_at[terms].tolist()
        post_item, n_items = self.post_item, len(self.ids)
        open_blocks = np.flatnonzero(live)
        cursors = [(int(post_item[p]), k) for k, p in enumerate(place)]
        found: list[tuple[int, float]] = []

        def moved(k: int, item: int) -> tuple[int, int]:
            """Cursor k at its first posting from ``item`` on; behind all items where it has none."""
            place[k] += int(np.searchsorted(post_item[place[k] : ends[k]], item))
            return (int(post_item[place[k]]) if place[k] < ends[k] else n_items, k)

        while True:
            cursors = sorted(c for c in cursors if c[0] < n_items)
            bound = 0.0
            for last, (_, k) in enumerate(cursors):
                bound += tops[k]
                if bound >= least:
                    break
            else:
                return found
            pivot = cursors[last][0]
            while last + 1 < len(cursors) and cursors[last + 1][0] == pivot:
                last += 1
            block = pivot // BLOCK_ITEMS
            if not live[block]:
                later = int(np.searchsorted(open_blocks, block))
                if later == len(open_blocks):
                    return found
                cursors = [moved(k, int(open_blocks[later]) * BLOCK_ITEMS) for _, k in cursors]
            elif sum(self._block_bound(int(terms[k]), block) for _, k in cursors[: last + 1]) < least:
                beyond = (block + 1) * BLOCK_ITEMS
                target = min(beyond, cursors[last + 1][0]) if last + 1 < len(cursors) else beyond
                cursors = [moved(k, target) for _, k in cursors[: last + 1]] + cursors[last + 1 :]
            elif cursors[0][0] == pivot:
                score = sum(float(self.post_impact[place[k]]) for _, k in cursors[: last + 1])
                if score >= least:
                    found.append((pivot, score))
                cursors = [moved(k, pivot + 1) for _, k in cursors[: last + 1]] + cursors[last + 1 :]
            else:
                cursors = [moved(k, pivot) if item < pivot else (item, k) for item, k in cursors]

    def _block_bound(self, term: int, block: int) -> float:
        a, b = self.block_at[term], self.block_at[term + 1]
        at = a + int(np.searchsorted(self.block[a:b], block))
        return float(self.block_max[at]) if at < b and self.block[at] == block else 0.0

    def overlaps(self, item: int, passage: list[int]) -> tuple[float, float]:
        """The shares of the question's and the answer's word n-grams that the passage holds."""
        words_of = self.codes[self.code_at[item] : self.code_at[item + 1]].tolist()
        asked, out = int(self.asked[item]), []
        for part in (words_of[:asked], words_of[asked:]):
            wanted = grams(part)
            n = min(NGRAM, len(part))
            held = {tuple(passage[i : i + n]) for i in range(len(passage) - n + 1)} if n else set()
            out.append(len(wanted & held) / len(wanted) if wanted else 1.0)
        return out[0], out[1]

    def leaks(self, text: str | None) -> list[tuple[int | None, float, float, float]]:
        """(item id, best score, question overlap, answer overlap) of the verified items of a text."""
        tokens = words(text)
        if not tokens or not len(self.ids):
            return []
        window = max(WINDOW, 2 * self.longest)
        stride = window // 2
        get = self.term.get
        coded = np.fromiter([get(t, -1) for t in tokens], dtype=np.int64, count=len(tokens))
        where = np.flatnonzero((coded >= 0) & (coded < self.n_rare))
        n_passages = max(1, -(-max(0, len(tokens) - window) // stride) + 1)
        # a word stands in at most two passages: the one that starts in its stride, and the one before
        own = where // stride
        both = np.concatenate([np.minimum(own, n_passages - 1), np.maximum(own - 1, 0)])
        key = np.unique(both * len(self.term) + np.concatenate([coded[where]] * 2))
        best: dict[int, tuple[float, float, float]] = {}
        for p, live in self.competitive(key // len(self.term), key % len(self.term), n_passages):
            passage = coded[p * stride : p * stride + window]
            terms = np.unique(passage)
            for item, score in self.retrieve(terms[terms >= 0], live):
                q, a = self.overlaps(item, passage.tolist())
                if q >= OVERLAP and a >= OVERLAP:
                    best[item] = max(best.get(item, (0.0, 0.0, 0.0)), (score, q, a))
        return [(None if self.no_id[i] else int(self.ids[i]), *v) for i, v in sorted(best.items())]


def item_parts(items: DataFrame) -> tuple[int, Callable[[int], list[tuple[int, str]]]]:
    """How many index parts of at most some ``MAX_ITEM_BYTES`` of text there are, and the items of each."""
    rows = items.select(F.col("item_id").cast("long").alias("item_id"), "text").where(F.length("text") > 0).dropDuplicates(["item_id", "text"])
    total = rows.agg(F.sum(F.octet_length("text"))).first()[0] or 0
    n = -(-total // MAX_ITEM_BYTES)
    part = F.pmod(F.xxhash64("item_id", "text"), F.lit(max(1, n)))
    return n, lambda k: [(r["item_id"], r["text"]) for r in rows.where(part == k).collect()]


def indexes(items: DataFrame) -> Iterator[Broadcast]:
    """The broadcast index of each part in turn; the driver holds one part at a time."""
    n, rows_of = item_parts(items)
    whole = totals(t for k in range(n) for _, t in rows_of(k))
    for k in range(n):
        yield items.sparkSession.sparkContext.broadcast(ItemIndex(rows_of(k), whole))


def contaminated(docs: DataFrame, items: DataFrame) -> DataFrame:
    """One row per document and test item whose question and answer one of its passages holds."""
    spark = docs.sparkSession
    common.bound_batches(spark)
    texts = docs.select(F.col("doc_id").cast("long").alias("doc_id"), "text")
    out = None
    for shared in indexes(items):

        def run(batches: Iterator[pa.RecordBatch], shared=shared) -> Iterator[pa.RecordBatch]:
            index = shared.value
            for batch in common.slices(batches, "text"):
                rows = [(d, *hit) for d, t in zip(batch.column("doc_id").to_pylist(), batch.column("text").to_pylist(), strict=True) for hit in index.leaks(t)]
                kinds = (pa.int64(), pa.int64(), pa.float64(), pa.float64(), pa.float64())
                yield pa.RecordBatch.from_arrays([pa.array([r[i] for r in rows], kind) for i, kind in enumerate(kinds)], ["doc_id", "item_id", "score", "question_overlap", "answer_overlap"])

        found = texts.mapInArrow(common.lean(run), HITS)
        out = found if out is None else out.unionByName(found)
    return spark.createDataFrame([], HITS) if out is None else out


def drop_contaminated(docs: DataFrame, items: DataFrame) -> DataFrame:
    """``docs`` without the rows whose text holds a test item; columns as they are.

    What one index part leaves is written before the next, so that a task never holds two.
    """
    common.bound_batches(docs.sparkSession)
    kept, before = docs, None
    for shared in indexes(items):

        def run(batches: Iterator[pa.RecordBatch], shared=shared) -> Iterator[pa.RecordBatch]:
            for batch in common.slices(batches, "text"):
                yield batch.filter(pa.array([not shared.value.leaks(t) for t in batch.column("text").to_pylist()], pa.bool_()))

        if kept is not docs:
            kept = common.written(kept, "kept")
            if before is not None:
                common.discard(before)
            before = kept
        kept = kept.mapInArrow(common.lean(run), docs.schema)
    return kept


def op8_decontam(spark: SparkSession, sf_dir: str) -> DataFrame:
    """The (document, test item) pairs found in all documents, with their scores and overlaps."""
    docs = common.table(spark, sf_dir, "documents", "doc_id", "text")
    return contaminated(docs, common.table(spark, sf_dir, "benchmark", "item_id", "text"))
