"""Toxicity grades by cumulative-link ordinal regression on sparse text features.

Grades are ordered: 0 not toxic, 1 toxic, 2 toxic in a document labelled of low quality. One weight
vector serves all thresholds: P(grade >= k) = sigmoid(x.w - theta_k) with theta_1 < theta_2, and a
document's likelihood is the difference of two such, the probability of its own grade. Features
are hashed words, lower-cased and stripped of what is not a letter or digit, their prefixes, and
prefixes that two or three different words of the text share. The model is fitted on a bounded sample
of labelled documents, some ``SAMPLE_PER_GRADE`` of each grade (twice that of grade 0) by hash, with an
L1 penalty, so words without bearing keep weight zero and long clean documents gather no noise. The
output is the expected severity, the sum over k of P(grade >= k); a document is rejected when
P(grade >= 1) is at least ``REJECT_AT``.

Null or empty text has no features; the model's intercept decides. Repeated rows are scored alike;
extra columns are ignored. Without labels of both toxic and other documents nothing is rejected.
"""

from __future__ import annotations

import re
from collections.abc import Iterator
from dataclasses import dataclass

import numpy as np
import pyarrow as pa
import xxhash
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F
from pyspark.sql import types as T

from tierfold.llm import common

BUCKETS = 1 << 20
PREFIXES = (3, 4, 5, 6, 7)
SAMPLE_PER_GRADE = 2500
MIN_DOCS = 4
SCREENED = 4000
REJECT_AT = 0.22
GRADES = 3
#: How far apart the thresholds may lie, and where a weak prior keeps them while a grade is missing.
GAP, USUAL_GAP, GAP_PRIOR = (1e-2, 20.0), 3.0, 1e-4
_TRIM = re.compile(r"^[\W_]+|[\W_]+$")


def _shared(buckets: np.ndarray, times: int) -> np.ndarray:
    """The bucket of a feature that so many different words of a text have in common."""
    return (buckets * 31 + 7919 * times) % BUCKETS


class TextHasher:
    """Feature buckets of a text: its words, their prefixes, and prefixes that several words share."""

    def __init__(self, weights: np.ndarray | None = None):
        """With ``weights`` only features that carry weight, by themselves or as shared ones, are kept."""
        self.known = common.WordCache()
        every = np.arange(BUCKETS)
        self.keep = None if weights is None else (weights != 0) | (weights[_shared(every, 2)] != 0) | (weights[_shared(every, 3)] != 0)

    def _new(self, word: str) -> tuple[int, ...]:
        core = (word if word.isalnum() else _TRIM.sub("", word)).lower()
        names = [f"w {core}", *(f"p {core[:k]}" for k in PREFIXES if len(core) > k)] if core else []
        buckets = [xxhash.xxh3_64_intdigest(x.encode("utf-8", "replace")) % BUCKETS for x in names]
        found = tuple(b for b in buckets if self.keep is None or self.keep[b])
        self.known.put(word, found, 2 + len(found))
        return found

    def __call__(self, text: str | None) -> np.ndarray:
        flat: list[int] = []
        get = self.known.get
        for w in set((text or "").split()):
            known = get(w)
            flat += self._new(w) if known is None else known
        present, times = np.unique(np.array(flat, dtype=np.int64), return_counts=True)
        several = [_shared(present[times >= k], k) for k in (2, 3)]
        return np.unique(np.concatenate([present, *several])).astype(np.int32)


@dataclass
class OrdinalModel:
    buckets: np.ndarray  # the buckets that carry weight, ascending
    weights: np.ndarray
    thresholds: np.ndarray  # ascending, one fewer than grades

    def dense(self) -> np.ndarray:
        w = np.zeros(BUCKETS)
        w[self.buckets] = self.weights
        return w


def _sigmoid(z: np.ndarray) -> np.ndarray:
    return 1 / (1 + np.exp(-np.clip(z, -35, 35)))


def log_likelihood(score: np.ndarray, theta: np.ndarray, grades: np.ndarray) -> tuple[np.ndarray, np.ndarray, np.ndarray, np.ndarray]:
    """Per row the log probability of its grade, its slope by the score, and by the thresholds; curvatures of the latter.

    The probability of the middle grade is p1 (1 - p2) (1 - exp(theta_1 - theta_2)), where pk is that of
    reaching grade k: no difference of near equal numbers is ever taken.
    """
    p1, p2 = _sigmoid(score - theta[0]), _sigmoid(score - theta[1])
    apart = -np.expm1(theta[0] - theta[1])
    pull = 1 / apart - 1  # slope of log(apart) by theta_2
    log = np.log(np.choose(grades, [1 - p1, p1 * (1 - p2) * apart, p2]) + 1e-300)
    by_score = np.choose(grades, [-p1, 1 - p1 - p2, 1 - p2])
    by_theta = np.stack([np.choose(grades, [p1, p1 - 1 - pull, 0 * p1]), np.choose(grades, [0 * p2, p2 + pull, p2 - 1])])
    bend, both = pull * (1 + pull), (grades == 1)
    curves = np.stack([p1 * (1 - p1) * (grades < 2) + bend * both, p2 * (1 - p2) * (grades > 0) + bend * both, -bend * both])
    return log, by_score, by_theta, curves


def best_thresholds(score: np.ndarray, grades: np.ndarray, weight: np.ndarray, theta: np.ndarray, steps: int) -> np.ndarray:
    """Newton steps on the two thresholds for fixed scores."""
    for _ in range(steps):
        _, _, slope, curve = log_likelihood(score, theta, grades)
        gap = theta[1] - theta[0] - USUAL_GAP
        g = slope @ weight + GAP_PRIOR * gap * np.array([1.0, -1.0])
        h11, h22, h12 = curve @ weight + GAP_PRIOR * np.array([1.0, 1.0, -1.0]) + np.array([1e-9, 1e-9, 0.0])
        move = np.linalg.solve(np.array([[h11, h12], [h12, h22]]), g)
        move *= min(1.0, 2.0 / max(1e-12, np.abs(move).max()))
        theta = theta + move
        theta[1] = theta[0] + np.clip(theta[1] - theta[0], *GAP)
    return theta


def telling_features(flat: np.ndarray, doc: np.ndarray, grades: np.ndarray) -> tuple[np.ndarray, np.ndarray]:
    """The buckets that tell toxic documents most clearly from others, and how many documents hold each bucket."""
    n, n1 = len(grades), (grades > 0).sum()
    docs_with, toxic_with = np.bincount(flat, minlength=BUCKETS), np.bincount(flat, (grades > 0)[doc], minlength=BUCKETS)
    p1, p0, p = toxic_with / n1, (docs_with - toxic_with) / (n - n1), docs_with / n
    clear = np.abs(p1 - p0) / np.sqrt(p * (1 - p) * (1 / n1 + 1 / (n - n1)) + 1e-9) * (docs_with >= MIN_DOCS)
    kept = np.sort(np.argsort(-clear, kind="stable")[:SCREENED])
    return kept[clear[kept] > 2], docs_with


def fit(rows: list[np.ndarray], grades: np.ndarray, weight: np.ndarray | None = None, l1: float = 0.1, rounds: int = 60) -> OrdinalModel | None:
    """Penalised maximum likelihood of the grades, by accelerated proximal steps on the shared weights.

    The thresholds are at their best for the scores of each step, so the steps go down the profile of
    the likelihood, whose curvature in a score is at most a half. They stop early, which does more for
    held-out documents than the last digits of the maximum.
    """
    if not (grades > 0).any() or not (grades == 0).any():
        return None
    n = len(rows)
    weight = np.full(n, 1 / n) if weight is None else weight / weight.sum()
    flat = np.concatenate(rows)
    doc = np.repeat(np.arange(n), [len(r) for r in rows])
    kept, docs_with = telling_features(flat, doc, grades)
    place = np.full(BUCKETS, -1)
    place[kept] = np.arange(len(kept))
    use = place[flat] >= 0
    col, doc = place[flat][use], doc[use]
    theta = best_thresholds(np.zeros(n), grades, weight, np.array([0.0, USUAL_GAP]), 50)
    # features are scaled to like spread: a rare word that tells much is not held back for being rare
    scale = np.sqrt(n / np.maximum(docs_with[kept], 1))
    penalty = l1 / np.sqrt(n)
    w = np.zeros(len(kept))
    w_mom, t = w.copy(), 1.0
    # a bound of the curvature by the power method on the weighted design
    v = np.ones(len(kept)) / max(1, len(kept)) ** 0.5
    norm = 1.0
    for _ in range(12):
        u = np.bincount(doc, (v * scale)[col], minlength=n) * weight
        v = np.bincount(col, u[doc], minlength=len(kept)) * scale
        norm = max(float(np.linalg.norm(v)), 1e-9)
        v /= norm
    step = 1.0 / (0.55 * norm)
    for _ in range(rounds):
        score = np.bincount(doc, (w_mom * scale)[col], minlength=n)
        theta = best_thresholds(score, grades, weight, theta, 2)
        miss = log_likelihood(score, theta, grades)[1] * weight
        new = w_mom + step * np.bincount(col, miss[doc], minlength=len(kept)) * scale
        new = np.sign(new) * np.maximum(np.abs(new) - step * penalty, 0)
        t_next = (1 + (1 + 4 * t * t) ** 0.5) / 2
        w_mom = new + (t - 1) / t_next * (new - w)
        w, t = new, t_next
    score = np.bincount(doc, (w * scale)[col], minlength=n)
    live = np.flatnonzero(w)
    return OrdinalModel(kept[live], (w * scale)[live], best_thresholds(score, grades, weight, theta, 20))


def training_rows(docs: DataFrame, labels: DataFrame) -> tuple[list[np.ndarray], np.ndarray, np.ndarray]:
    """Features, grades and weights of a bounded sample of labelled documents.

    The weights give each grade the share that it has among all labels.
    """
    toxic, quality = F.coalesce("toxic", F.lit(0)), F.coalesce("quality", F.lit(1))
    graded = labels.where(F.col("doc_id").isNotNull()).select("doc_id", F.when(toxic <= 0, 0).when(quality > 0, 1).otherwise(2).alias("grade"))
    of_all = {r["grade"]: r["count"] for r in graded.groupBy("grade").count().collect()}
    # a share of each grade by hash, some more than wanted, so that few rows are sorted for the bound
    place = F.pmod(F.xxhash64("doc_id"), F.lit(1 << 30))
    sample = None
    for g in range(GRADES):
        bound = SAMPLE_PER_GRADE * (1 if g else 2)
        share = min(1.0, (1.2 * bound + 200) / max(1, of_all.get(g, 0)))
        part = graded.where((F.col("grade") == g) & (place < int(share * (1 << 30)))).orderBy(place, "doc_id").limit(bound)
        sample = part if sample is None else sample.unionByName(part)
    # at most 4 * SAMPLE_PER_GRADE rows of two numbers, so safe to broadcast
    picked = docs.select(F.col("doc_id").cast("long").alias("doc_id"), "text").join(F.broadcast(sample.dropDuplicates(["doc_id"])), "doc_id")

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        hasher = TextHasher()
        for batch in common.slices(batches, "text"):
            words = [np.sort(hasher(t)) for t in batch.column("text").to_pylist()]
            yield pa.RecordBatch.from_arrays([batch.column("doc_id"), batch.column("grade"), pa.array(words, pa.list_(pa.int32()))], ["doc_id", "grade", "words"])

    common.bound_batches(docs.sparkSession)
    rows = picked.select("doc_id", "grade", "text").mapInArrow(common.lean(run), "doc_id long, grade int, words array<int>").dropDuplicates(["doc_id"]).toArrow()
    rows = rows.sort_by("doc_id")
    words = [x.values.to_numpy() for x in rows.column("words")]
    grades = rows.column("grade").to_numpy().astype(np.int64)
    share = np.array([of_all.get(g, 0) for g in range(GRADES)]) / np.maximum(1, np.bincount(grades, minlength=GRADES))
    return words, grades, share[grades]


def train(docs: DataFrame, labels: DataFrame) -> OrdinalModel | None:
    return fit(*training_rows(docs, labels))


class Scorer:
    """P(grade >= k) of texts, as a task computes it."""

    def __init__(self, model: OrdinalModel):
        self.dense, self.thresholds = model.dense(), model.thresholds
        self.hasher = TextHasher(self.dense)

    def __call__(self, texts: list[str | None]) -> np.ndarray:
        z = np.array([self.dense[self.hasher(t)].sum() for t in texts])
        return _sigmoid(z[:, None] - self.thresholds[None, :])


ADDED = ("p_toxic", "p_severe", "severity", "rejected")


def score(docs: DataFrame, model: OrdinalModel | None) -> DataFrame:
    """``docs`` with p_toxic, p_severe, severity (expected grade) and rejected, in place of columns of these names."""

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        scorer = Scorer(model) if model else None
        for batch in common.slices(batches, "text"):
            p = scorer(batch.column("text").to_pylist()) if scorer else np.zeros((batch.num_rows, GRADES - 1))
            more = [pa.array(p[:, 0]), pa.array(p[:, 1]), pa.array(p.sum(axis=1)), pa.array(p[:, 0] >= REJECT_AT)]
            yield pa.RecordBatch.from_arrays([*batch.columns, *more], [*batch.schema.names, *ADDED])

    common.bound_batches(docs.sparkSession)
    docs = docs.drop(*(c for c in docs.columns if c.lower() in ADDED))
    fields = T.StructType(list(docs.schema.fields))
    for name in ADDED:
        fields = fields.add(name, "boolean" if name == "rejected" else "double")
    return docs.mapInArrow(common.lean(run), fields)


def keep_clean(docs: DataFrame, labels: DataFrame) -> DataFrame:
    """The documents that the model does not reject; all columns as they are, whatever their names."""
    model = train(docs, labels)
    if model is None:
        return docs

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        scorer = Scorer(model)
        for batch in common.slices(batches, "text"):
            yield batch.filter(pa.array(scorer(batch.column("text").to_pylist())[:, 0] < REJECT_AT))

    common.bound_batches(docs.sparkSession)
    return docs.mapInArrow(common.lean(run), docs.schema)


def op4_toxicity(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Every document with its severity and whether it is rejected."""
    docs = common.table(spark, sf_dir, "documents", "doc_id", "text")
    labels = common.table(spark, sf_dir, "labels", "doc_id", "quality", "toxic")
    return score(docs, train(docs, labels)).drop("text")
