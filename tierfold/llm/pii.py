"""Personal data by weak supervision: labelers vote, EM weighs them, a classifier decides.

Candidates are spans of four kinds: the exact base patterns and looser forms of them. Regex,
gazetteer and context labelers vote yes, no or nothing on each candidate. How often each pattern of
votes occurs is counted over all documents, and expectation-maximisation on those counts estimates
every labeler's reliability and the share of true spans. Its posteriors train a logistic classifier
on the candidates' own form and surroundings, again over the counts of all candidates: of what the
labelers vote on it sees the checksum and the token's edges only, so it carries their verdicts over to
candidates on which they are silent. Base spans always stay; a loose candidate is added when the
classifier is sure (``ADD_AT``) and it overlaps no base span. The driver takes a row per pattern that
occurs: at most 4 kinds x 3**5 votes x 2**8 features, 248,832, whatever the corpus.

Null text counts as empty: no spans. Rows repeat as they come; extra columns are ignored. With no
candidates at all nothing is trained and nothing added.
"""

from __future__ import annotations

import re
from collections.abc import Iterator
from dataclasses import dataclass

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from tierfold.llm import common
from tierfold.llm.secrets import spans_text

KINDS = ("email", "ip", "card", "phone")
ADD_AT = 0.95

_LOCAL = frozenset("ABCDEFGHIJKLMNOPQRSTUVWXYZabcdefghijklmnopqrstuvwxyz0123456789._%+-")
_DOMAIN = re.compile(r"[A-Za-z0-9-]+(?:\.[A-Za-z0-9-]+)+")
_IP = re.compile(r"[0-9](?<![0-9][0-9])[0-9]*+\.[0-9]++\.[0-9]++\.[0-9]++")
_CARD = re.compile(r"[0-9](?:[ -]?[0-9])+")
_PHONE = re.compile(r"\+[0-9][ ().0-9-]+[0-9]")
_DIGIT = re.compile(r"[0-9]")
_GROUP = re.compile(r"[0-9]+")


def luhn(digits: str) -> bool:
    total = 0
    for i, c in enumerate(reversed(digits)):
        d = ord(c) - 48
        total += d if i % 2 == 0 else d * 2 - 9 * (d > 4)
    return total % 10 == 0


def _digits(s: str) -> str:
    return "".join(c for c in s if "0" <= c <= "9")


def emails(text: str) -> list[tuple[int, int]]:
    """Leftmost non-overlapping addresses, found from each at sign outwards, so in linear time."""
    out, taken, at = [], 0, text.find("@")
    while at >= 0:
        start = at
        while start > taken and text[start - 1] in _LOCAL:
            start -= 1
        m = _DOMAIN.match(text, at + 1) if start < at else None
        if m:
            out.append((start, m.end()))
            taken = m.end()
        else:
            taken = at + 1
        at = text.find("@", taken)
    return out


def base_spans(text: str) -> list[tuple[int, int, int]]:
    """(start, kind, end) of the base matches: leftmost, non-overlapping per kind, failing ones dropped."""
    out = [(s, 0, e) for s, e in emails(text)] if "@" in text else []
    if _DIGIT.search(text):
        if "." in text:
            out += [(m.start(), 1, m.end()) for m in _IP.finditer(text) if all(len(p.lstrip("0")) <= 3 and int(p.lstrip("0") or 0) <= 255 for p in m[0].split("."))]
        out += [(m.start(), 2, m.end()) for m in _CARD.finditer(text) if 14 <= len(d := _digits(m[0])) <= 19 and luhn(d)]
        if "+" in text:
            out += [(m.start(), 3, m.end()) for m in _PHONE.finditer(text) if 10 <= len(_digits(m[0])) <= 15]
    return sorted(out)


# --- candidates -------------------------------------------------------------------

_LOOSE_EMAIL = re.compile(r"\b[A-Za-z0-9][A-Za-z0-9._%+-]{0,63} ?(?:\[at\]|\(at\)| at )[ ]?[A-Za-z0-9-]{1,63}(?: ?(?:\[dot\]|\(dot\)|\.) ?[A-Za-z0-9-]{2,63}){1,4}")
_LOOSE_CARD = re.compile(r"(?<![0-9.])[0-9]{4}([ .-]?)[0-9]{4}\1[0-9]{4}\1[0-9]{1,7}(?![0-9])")
_LOOSE_PHONE = re.compile(r"(?<![0-9+.-])(?:00[1-9][0-9]{0,2}[ .-]?)?\(?[0-9]{3}\)?[ .-][0-9]{3}[ .-][0-9]{4}(?![0-9-])")
_LOOSE_IP = re.compile(r"(?<![0-9A-Fa-f:])(?:[0-9A-Fa-f]{1,4}:){7}[0-9A-Fa-f]{1,4}(?![0-9A-Fa-f:])")

#: Words that speak for or against a kind when they stand near a candidate.
NEAR = (
    ("mail", "email", "e-mail", "contact", "write"),
    ("ip", "host", "server", "address", "addr", "client"),
    ("card", "visa", "mastercard", "credit", "debit", "amex", "payment", "cvv"),
    ("phone", "tel", "call", "mobile", "fax", "cell", "telephone"),
)
AGAINST = ("version", "isbn", "order", "invoice", "serial", "section", "page", "id", "ref")
#: Gazetteers of top-level domains, card prefixes and country calling codes.
TLDS = frozenset("com net org edu gov mil int info biz io dev app co uk de fr es it nl be ch at se no dk fi pl pt eu us ca au nz jp cn in br mx ru".split())
CARD_PREFIXES = ("4", "51", "52", "53", "54", "55", "34", "37", "6011", "65", "35", "36", "38", "30", "2221", "2720")
CALLING_CODES = ("1", "7", "20", "27", "30", "31", "32", "33", "34", "36", "39", "40", "41", "43", "44", "45", "46", "47", "48", "49", "51", "52", "54", "55", "56", "57", "60", "61", "62", "63", "64", "65", "66", "81", "82", "84", "86", "90", "91")
N_LABELERS, N_FEATURES = 5, 8


def candidates(text: str) -> list[tuple[int, int, int, bool]]:
    """(start, kind, end, is base): base spans, and looser ones that overlap no base span of any kind."""
    base = base_spans(text)
    loose: list[tuple[int, int, int]] = []
    if " at " in text or "(at)" in text or "[at]" in text:
        loose += [(m.start(), 0, m.end()) for m in _LOOSE_EMAIL.finditer(text)]
    if _DIGIT.search(text):
        loose += [(m.start(), k, m.end()) for k, p in ((2, _LOOSE_CARD), (3, _LOOSE_PHONE)) for m in p.finditer(text)]
        if text.count(":") > 6:
            loose += [(m.start(), 1, m.end()) for m in _LOOSE_IP.finditer(text)]
    out = [(s, k, e, True) for s, k, e in base]
    reach, at = -1, 0
    for s, k, e in sorted(loose):
        while at < len(base) and base[at][0] < e:
            reach = max(reach, base[at][2])
            at += 1
        if s >= reach:
            out.append((s, k, e, False))
            reach = e
    return sorted(out)


def _gazetteer(kind: int, span: str, digits: str) -> int:
    if kind == 0:
        return 1 if re.split(r"[.\])\s]+", span.lower())[-1] in TLDS else -1
    if kind == 1:
        parts = span.split(".")
        return -1 if len(parts) == 4 and (parts[0] in ("0", "1", "2") or any(len(p) > 1 and p[0] == "0" for p in parts)) else 1
    if kind == 2:
        return 1 if digits.startswith(CARD_PREFIXES) else -1
    return 1 if digits.lstrip("0").startswith(CALLING_CODES) else -1


def votes_and_features(text: str, start: int, kind: int, end: int, base: bool) -> tuple[int, int]:
    """Votes as base-3 digits (0 no, 1 nothing, 2 yes) and feature bits of one candidate."""
    span = text[start:end]
    digits = _digits(span)
    before = text[max(0, start - 48) : start]
    around = set(re.findall(r"[a-z-]+", before.lower()[-48:]))
    left, right = text[start - 1 : start], text[end : end + 1]
    near, against = not around.isdisjoint(NEAR[kind]), not around.isdisjoint(AGAINST)
    embedded = left.isalnum() or right.isalnum()
    seps = {c for c in span if c in " -.()"}
    valid = (kind == 0 and span.count("@") == 1) or (kind == 1) or (kind == 2 and luhn(digits)) or (kind == 3 and 10 <= len(digits) <= 15)
    gaz = _gazetteer(kind, span, digits)
    votes = (
        1 if base else -1,  # regex labeler: the strict pattern
        1 if valid else -1,  # regex labeler: checksum or length
        gaz,  # gazetteer labeler
        1 if near and not against else -1 if against else 0,  # context labeler: words before
        -1 if embedded else 0,  # context labeler: inside a longer token
    )
    lead = before.rstrip(" \"'(<[")
    tests = (
        valid,
        embedded,
        len(seps) > 1,
        not seps,
        len(_GROUP.findall(span)) >= 4,
        lead[-1:] in (":", "=", "#"),  # a label stands before
        lead[-1:].isalpha(),  # a word does
        not right or right in " \t\n.,;!?)>]\"'",
    )
    return sum((v + 1) * 3**i for i, v in enumerate(votes)), sum(bool(t) << i for i, t in enumerate(tests))


# --- reliabilities and the classifier ------------------------------------------------


@dataclass
class Labelers:
    """Per kind: the share of true spans, and P(vote | true or not) of each labeler."""

    prior: np.ndarray  # [kind]
    says: np.ndarray  # [kind, true, labeler, vote]

    def posterior(self, kind: np.ndarray, votes: np.ndarray) -> np.ndarray:
        logs = np.log(self.says[kind[:, None], :, np.arange(N_LABELERS)[None, :], votes])  # [row, labeler, true]
        joint = logs.sum(axis=1) + np.log(np.stack([1 - self.prior, self.prior], axis=1))[kind]
        joint -= joint.max(axis=1, keepdims=True)
        p = np.exp(joint)
        return p[:, 1] / p.sum(axis=1)


def unpack_votes(packed: np.ndarray) -> np.ndarray:
    return (packed[:, None] // 3 ** np.arange(N_LABELERS)) % 3


def estimate(kind: np.ndarray, votes: np.ndarray, n: np.ndarray, rounds: int = 50) -> Labelers:
    """EM on counted vote patterns, from the majority vote, with one pseudo-count in every cell."""
    held = votes.astype(int) - 1
    p = np.clip(0.5 + 0.15 * (held.sum(axis=1) + held[:, 0]), 0.05, 0.95)
    model = Labelers(np.full(len(KINDS), 0.5), np.full((len(KINDS), 2, N_LABELERS, 3), 1 / 3))
    for _ in range(rounds):
        for k in range(len(KINDS)):
            mine = kind == k
            w = n[mine] * np.stack([1 - p[mine], p[mine]])  # [true, row]
            model.prior[k] = (w[1].sum() + 1) / (w.sum() + 2)
            for j in range(N_LABELERS):
                for v in range(3):
                    lean = 1 + 2 * np.array([v == 0, v == 2])  # labelers are better than chance
                    model.says[k, :, j, v] = w[:, votes[mine, j] == v].sum(axis=1) + lean
            model.says[k] /= model.says[k].sum(axis=2, keepdims=True)
        p = model.posterior(kind, votes)
    return model


@dataclass
class SpanClassifier:
    """Logistic weights per kind over a bias, the feature bits and the strict pattern."""

    weights: np.ndarray  # [kind, 1 + features]

    def probability(self, kind: int, features: int) -> float:
        w = self.weights[kind]
        score = w[0] + sum(w[1 + i] for i in range(N_FEATURES) if features >> i & 1)
        return float(1 / (1 + np.exp(-score)))


def train(patterns: list[tuple[int, int, int, int]]) -> tuple[Labelers, SpanClassifier] | None:
    """From (kind, votes, features, count) over all candidates: EM, then weighted logistic regression."""
    if not patterns:
        return None
    kind, votes, features, n = (np.array(x, dtype=np.int64) for x in zip(*sorted(patterns), strict=True))
    labelers = estimate(kind, unpack_votes(votes), n)
    target = labelers.posterior(kind, unpack_votes(votes))
    x = np.concatenate([np.ones((len(n), 1)), (features[:, None] >> np.arange(N_FEATURES)) & 1], axis=1)
    weights = np.zeros((len(KINDS), 1 + N_FEATURES))
    for k in range(len(KINDS)):
        mine = kind == k
        if not mine.any():
            weights[k, 0] = -10.0
            continue
        xs, ys, ws = x[mine], target[mine], n[mine] / n[mine].sum()
        ridge = 1e-3 * np.eye(x.shape[1])
        for _ in range(30):  # Newton steps
            p = 1 / (1 + np.exp(-np.clip(xs @ weights[k], -30, 30)))
            hess = (xs * (ws * np.maximum(p * (1 - p), 1e-6))[:, None]).T @ xs + ridge
            weights[k] += np.linalg.solve(hess, xs.T @ (ws * (ys - p)) - ridge @ weights[k])
    return labelers, SpanClassifier(weights)


# --- on Spark ------------------------------------------------------------------------


def vote_patterns(docs: DataFrame) -> DataFrame:
    """(kind, votes, features, n): how often each pattern occurs among the candidates of all documents."""

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        counts: dict[tuple[int, int, int], int] = {}
        for batch in common.slices(batches, "text"):
            for text in batch.column("text").to_pylist():
                for s, k, e, b in candidates(text) if text else ():
                    key = (k, *votes_and_features(text, s, k, e, b))
                    counts[key] = counts.get(key, 0) + 1
        rows = [(*key, n) for key, n in counts.items()]
        yield pa.RecordBatch.from_arrays([pa.array([r[i] for r in rows], pa.int64()) for i in range(4)], ["kind", "votes", "features", "n"])

    common.bound_batches(docs.sparkSession)
    part = docs.select("text").mapInArrow(common.lean(run), "kind long, votes long, features long, n long")
    return part.groupBy("kind", "votes", "features").agg(F.sum("n").alias("n"))


def learn(docs: DataFrame) -> tuple[Labelers, SpanClassifier] | None:
    return train([tuple(r) for r in vote_patterns(docs).collect()])


def all_spans(text: str, classifier: SpanClassifier | None) -> tuple[list[tuple[int, int, int]], list[tuple[int, int, int]]]:
    """Base spans, and base spans with those the classifier adds."""
    if not text:
        return [], []
    if classifier is None:
        base = base_spans(text)
        return base, base
    found = candidates(text)
    base = [(s, k, e) for s, k, e, b in found if b]
    more = [(s, k, e) for s, k, e, b in found if not b and classifier.probability(k, votes_and_features(text, s, k, e, b)[1]) >= ADD_AT]
    return base, sorted(base + more)


def find(docs: DataFrame, classifier: SpanClassifier | None) -> DataFrame:
    """Per row: doc_id, the base spans and all spans, as lists of (kind, start, end)."""
    schema = "doc_id long, base array<struct<kind:string,start:long,end:long>>, spans array<struct<kind:string,start:long,end:long>>"
    struct = pa.list_(pa.struct([("kind", pa.string()), ("start", pa.int64()), ("end", pa.int64())]))
    as_dicts = lambda spans: [{"kind": KINDS[k], "start": s, "end": e} for s, k, e in spans]

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in common.slices(batches, "text"):
            pairs = [all_spans(t, classifier) for t in batch.column("text").to_pylist()]
            yield pa.RecordBatch.from_arrays([batch.column("doc_id"), pa.array([as_dicts(b) for b, _ in pairs], struct), pa.array([as_dicts(a) for _, a in pairs], struct)], ["doc_id", "base", "spans"])

    common.bound_batches(docs.sparkSession)
    return docs.select(F.col("doc_id").cast("long").alias("doc_id"), "text").mapInArrow(common.lean(run), schema)


def redact_text(text: str, classifier: SpanClassifier | None) -> str:
    """The text with every span replaced by its kind in brackets; overlapping spans leave one mark."""
    _, spans = all_spans(text, classifier)
    if not spans:
        return text
    out, at = [], 0
    for s, k, e in spans:
        if s >= at:
            out += [text[at:s], f"[{KINDS[k]}]"]
        at = max(at, e)
    return "".join(out) + text[at:]


def redact(docs: DataFrame, classifier: SpanClassifier | None) -> DataFrame:
    """``docs`` with personal data replaced in ``text``; null text stays null, n_chars follows the text."""

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in common.slices(batches, "text"):
            texts = [None if t is None else redact_text(t, classifier) for t in batch.column("text").to_pylist()]
            at = batch.schema.get_field_index("text")
            yield pa.RecordBatch.from_arrays([pa.array(texts, pa.string()) if i == at else c for i, c in enumerate(batch.columns)], batch.schema.names)

    common.bound_batches(docs.sparkSession)
    out = docs.mapInArrow(common.lean(run), docs.schema)
    return out.withColumn("n_chars", F.length("text").cast("long")) if "n_chars" in docs.columns else out


def op1_pii(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Counts and positions of personal data in every document."""
    docs = common.table(spark, sf_dir, "documents", "doc_id", "text")
    model = learn(docs)
    found = find(docs, model[1] if model else None)
    count = lambda kind: F.size(F.filter("base", lambda s: s["kind"] == kind)).cast("long")
    return found.select(
        "doc_id",
        *(count(k).alias(f"n_{k}") for k in KINDS),
        F.sha2(spans_text("base").cast("binary"), 256).alias("base_sha256"),
        spans_text("spans").alias("spans"),
    )
