"""Secret scan: exact base patterns, and a linear-chain conditional random field over tokens.

The field tags each white-space token as outside, begin or inside of a secret. Its features are the
token's shape, the shapes of both neighbours, the words before and after it (hashed, digits alike) and
features of the whole file. It is trained on a bounded sample of lines, which the base patterns tag, and
decoded by Viterbi over whole texts. So that it learns more than those patterns, each line with a
secret is also learned with the key words before the secret taken away, and with the secret's value
redrawn from letters of both cases and digits: shape and neighbours must then do without the patterns'
own marks. Tokens whose best possible gain from leaving "outside" is below twice the range of the
transition weights are outside in every best path, so Viterbi runs exactly on the stretches between.

The sample are the lines of some ``SAMPLE_DOCS`` documents by hash: up to ``SAMPLE_LINES`` with an apparent
secret, as many without one but with digits, and one of any kind from as many documents, each of up to
``SAMPLE_LINE_CHARS``; of a line up to ``SAMPLE_TOKENS`` tokens around its secret are learned.

Null text counts as empty: no spans. Rows repeat as they come; extra columns are ignored. With no
apparent secret in the sample the field is not trained and adds nothing.
"""

from __future__ import annotations

import random
import re
from collections.abc import Iterator
from dataclasses import dataclass

import numpy as np
import pyarrow as pa
import xxhash
from pyspark.sql import Column, DataFrame, SparkSession
from pyspark.sql import functions as F

from tierfold.llm import common

KINDS = ("assign", "access", "hex", "field")
#: Key words before an assigned secret.
KEYWORDS = ("password", "passwd", "secret", "token", "api_?key")
SAMPLE_DOCS = 40_000
SAMPLE_LINES = 400
SAMPLE_LINE_CHARS = 2000
SAMPLE_TOKENS = 24
#: Buckets of neighbouring words; 0 is a sequence's end.
WORD_BUCKETS = 512
OUTSIDE, BEGIN, INSIDE = range(3)


def _either_case(word: str) -> str:
    return "".join(f"[{c}{c.upper()}]" if c.isalpha() else c for c in word)


ASSIGN = re.compile("(" + "|".join(map(_either_case, KEYWORDS)) + r""")["']? *[:=] *["']?([A-Za-z0-9+/_.=-]+)""")
ACCESS = re.compile(r"AKIA[A-Z0-9]+")
HEX = re.compile(r"[0-9a-f]{32,}")
HINTS = ("passw", "secret", "token", "api")
#: The same, coarsely, for the JVM to pick training lines.
COARSE = r"(?i:passw|secret|token|api_?key)|AKIA|[0-9a-f]{32}"


def base_spans(text: str) -> list[tuple[int, int, int]]:
    """(start, kind, end) of the base matches: leftmost, non-overlapping per kind, failing ones dropped."""
    out = []
    low = text.lower()
    if any(h in low for h in HINTS):
        out += [(m.start(), 0, m.end()) for m in ASSIGN.finditer(text) if len(m[2]) >= 8]
    if "AKIA" in text:
        out += [(m.start(), 1, m.end()) for m in ACCESS.finditer(text) if m.end() - m.start() >= 16]
    out += [(m.start(), 2, m.end()) for m in HEX.finditer(text)]
    return sorted(out)


def secret_values(text: str) -> list[tuple[int, int]]:
    """Where the secret itself stands in each base match: the value of an assignment, else all of it."""
    out = [m.span(2) for m in ASSIGN.finditer(text) if len(m[2]) >= 8]
    out += [m.span() for m in ACCESS.finditer(text) if m.end() - m.start() >= 16]
    out += [m.span() for m in HEX.finditer(text)]
    return sorted(out)


# --- features -----------------------------------------------------------------

_EDGE = "\"'`.,;:!?()[]{}<>|*#$%&"
_KEYWORD = re.compile("(?:" + "|".join(map(_either_case, KEYWORDS)) + r")[\"']?[:=]?$")
_GLUED = re.compile("(?:" + "|".join(map(_either_case, KEYWORDS)) + r")[\"']?[:=][\"']?[^\s\"']{6}")
_LENGTHS = (1, 4, 8, 16, 24, 40)
N_SHAPE, N_FILE = 25, 3
BOUNDARY = 1 << 24  # the shape bit of a sequence's end


class _Kinds(dict):
    """For str.translate: the kind of each character, by code point."""

    def __missing__(self, code: int) -> str:
        return "o"


_KIND = _Kinds({ord(c): k for k, some in (("l", "abcdefghijklmnopqrstuvwxyz"), ("u", "ABCDEFGHIJKLMNOPQRSTUVWXYZ"), ("d", "0123456789"), ("s", "+/_.=-")) for c in some})
_RUN = re.compile(r"l+|u+|d+|s+|o+")
_PLAIN_KEYS = tuple(k.replace("_?", "") for k in KEYWORDS)
_LENGTH_BITS = [1 << sum(n >= x for x in _LENGTHS) for n in range(_LENGTHS[-1] + 1)]
_LOWER, _UPPER = 1 << 7, 1 << 8
_LOW_HEX = re.compile(r"[0-9a-f]*\Z")


def shape(word: str) -> int:
    """Bits of a token: its length class, the characters it mixes, key words and operators."""
    core = word.strip(_EDGE)
    n = len(core)
    bits = _LENGTH_BITS[min(n, _LENGTHS[-1])]
    if core.isascii() and core.isalpha() and word[-1] not in "\"':=" and word[0] not in "\"'" and not core.lower().endswith(_PLAIN_KEYS):
        if core.islower():  # plain words have none of the rest
            return bits | _LOWER
        if core.isupper():
            return bits | _UPPER
        if core[1:].islower():
            return bits | _LOWER | _UPPER
    kinds = core.translate(_KIND)
    lower, upper, digit, symbol, other = (kinds.count(k) for k in "ludso")
    for i, count in enumerate((lower, upper, digit, symbol, other)):
        bits |= bool(count) << (7 + i)
    letters = lower + upper
    tests = (
        n > 0 and digit == n,
        digit > 0 and lower > 0 and not (upper or symbol or other) and bool(_LOW_HEX.match(core)),
        len(_RUN.findall(kinds)) >= 6,
        digit > 0 and letters > 0 and n >= 8,
        upper >= 4 and digit > 0 and not (lower or symbol or other),
        bool(_KEYWORD.search(word)),
        word in ("=", ":", ":=", "=>"),
        word[:1] in "\"'",
        bool(_GLUED.search(word)),
        word[-1:] in ":=",
        "@" in core,
        digit > 0 and letters == 0,
    )
    for i, test in enumerate(tests):
        bits |= bool(test) << (12 + i)
    return bits


_DIGITS = re.compile(r"[0-9]")


def word_bucket(word: str) -> int:
    """The bucket of a neighbouring word: without case, edges and the value of its digits."""
    core = word.strip(_EDGE).lower()
    core = core if core.isalpha() else _DIGITS.sub("0", core)
    return 1 + xxhash.xxh3_64_intdigest(core.encode("utf-8", "replace")) % (WORD_BUCKETS - 1)


def file_bits(text: str) -> int:
    return ("=" in text) | ("{" in text or ";" in text) << 1 | (text.count("\n") * 40 > len(text)) << 2


def _unpack(bits: list[int], n: int) -> np.ndarray:
    return (np.asarray(bits, dtype=np.int64)[:, None] >> np.arange(n)) & 1


@dataclass
class Field:
    """Weights: per feature and tag for the token, the one before, the one after; words; files; transitions."""

    token: np.ndarray
    before: np.ndarray
    after: np.ndarray
    word_before: np.ndarray
    word_after: np.ndarray
    file: np.ndarray
    moves: np.ndarray  # moves[a, b]: from tag a to tag b; a sequence starts as if after "outside"


# --- training -------------------------------------------------------------------


def _tags(line: str, values: list[tuple[int, int]]) -> tuple[list[str], list[int]]:
    words, tags = [], []
    open_value, at = None, 0
    for m in re.finditer(r"\S+", line):
        while at < len(values) and values[at][1] <= m.start():
            at += 1
        hit = values[at] if at < len(values) and values[at][0] < m.end() else None
        tags.append(OUTSIDE if hit is None else INSIDE if hit == open_value else BEGIN)
        open_value = hit
        words.append(m[0])
    return words, tags


def _window(words: list[str], tags: list[int]) -> tuple[list[str], list[int]]:
    """At most ``SAMPLE_TOKENS`` tokens of a training line, around its first secret if it has one."""
    at = max(0, (tags.index(BEGIN) if BEGIN in tags else 0) - SAMPLE_TOKENS // 2)
    return words[at : at + SAMPLE_TOKENS], tags[at : at + SAMPLE_TOKENS]


_LETTERS = "ABCDEFGHIJKLMNOPQRSTUVWXYZabcdefghijklmnopqrstuvwxyz0123456789"
_KEYED = re.compile("(?:" + "|".join(map(_either_case, KEYWORDS)) + r")[\"']?\x20*[:=]?\x20*[\"']?$")


def variants(line: str) -> list[tuple[str, list[tuple[int, int]]]]:
    """A line with its secrets, and where it has any: without the key words before them, and with other values."""
    spans: list[tuple[int, int]] = []
    for s, e in secret_values(line):
        if not spans or s >= spans[-1][1]:
            spans.append((s, e))
        else:
            spans[-1] = (spans[-1][0], max(e, spans[-1][1]))
    if not spans:
        return [(line, [])]
    out = [(line, spans)]
    rnd = random.Random(xxhash.xxh3_64_intdigest(line.encode("utf-8", "replace")))
    for keyed, redrawn in ((False, False), (True, True), (False, True)):
        text, marks, at = "", [], 0
        for s, e in spans:
            before = line[at:s]
            text += before if keyed else _KEYED.sub("", before)
            value = "".join(rnd.choices(_LETTERS, k=rnd.randint(16, 44))) if redrawn else line[s:e]
            marks.append((len(text), len(text) + len(value)))
            text, at = text + value, e
        out.append((text + line[at:], marks))
    return out


def train(lines: list[str], rounds: int = 100, ridge: float = 0.002) -> Field | None:
    """Maximum likelihood with a ridge, by forward-backward over all lines at once."""
    tagged = [(*_window(*_tags(text, marks)), file_bits(line)) for line in lines for text, marks in variants(line)]
    with_secret = [r for r in tagged if BEGIN in r[1]]
    if not with_secret:
        return None
    rows = with_secret + [r for r in tagged if r[0] and BEGIN not in r[1]]
    rows.sort(key=lambda r: -len(r[0]))
    lengths = np.array([len(r[0]) for r in rows])
    steps, n = int(lengths[0]), len(rows)
    x = np.zeros((n, steps + 2), dtype=np.int64)
    y = np.zeros((n, steps), dtype=np.int64)
    near = np.zeros((n, steps + 2), dtype=np.int64)
    x[:, 0] = BOUNDARY
    for i, (words, tags, _) in enumerate(rows):
        x[i, 1 : len(words) + 1] = [shape(w) for w in words]
        x[i, len(words) + 1] = BOUNDARY
        near[i, 1 : len(words) + 1] = [word_bucket(w) for w in words]
        y[i, : len(tags)] = tags
    kinds, inverse = np.unique(x, return_inverse=True)
    inverse = inverse.reshape(x.shape)
    feats = _unpack(list(kinds), N_SHAPE).astype(float)
    files = _unpack([r[2] for r in rows], N_FILE).astype(float)
    live = [int(np.searchsorted(-lengths, -t, side="left")) for t in range(steps)]  # lines with more than t tokens
    mask = np.arange(steps)[None, :] < lengths[:, None]
    onehot = np.eye(3)[y] * mask[:, :, None]
    shapes = [(N_SHAPE, 3)] * 3 + [(WORD_BUCKETS, 3)] * 2 + [(N_FILE, 3), (3, 3)]
    theta = [np.zeros(s) for s in shapes]
    m1, m2 = [np.zeros(s) for s in shapes], [np.zeros(s) for s in shapes]
    seen_moves = np.zeros((3, 3))
    prev = np.concatenate([np.zeros((n, 1), dtype=np.int64), y[:, :-1]], axis=1)
    np.add.at(seen_moves, (prev[mask], y[mask]), 1)
    for step in range(1, rounds + 1):
        tok, bef, aft, wbef, waft, fil, mov = theta
        e = (feats @ tok)[inverse[:, 1:-1]] + (feats @ bef)[inverse[:, :-2]] + (feats @ aft)[inverse[:, 2:]]
        e += wbef[near[:, :-2]] + waft[near[:, 2:]] + (files @ fil)[:, None, :]
        alpha, beta = np.zeros((n, steps, 3)), np.zeros((n, steps, 3))
        alpha[:, 0] = e[:, 0] + mov[0]
        for t in range(1, steps):
            k = live[t]
            a = alpha[:k, t - 1, :, None] + mov
            top = a.max(axis=1)
            alpha[:k, t] = top + np.log(np.exp(a - top[:, None, :]).sum(axis=1)) + e[:k, t]
        for t in range(steps - 2, -1, -1):
            k = live[t + 1]
            b = mov + (e[:k, t + 1] + beta[:k, t + 1])[:, None, :]
            top = b.max(axis=2)
            beta[:k, t] = top + np.log(np.exp(b - top[:, :, None]).sum(axis=2))
        ends = alpha[np.arange(n), lengths - 1]
        z = ends.max(axis=1) + np.log(np.exp(ends - ends.max(axis=1, keepdims=True)).sum(axis=1))
        node = np.exp(alpha + beta - z[:, None, None]) * mask[:, :, None]
        moves = np.zeros((3, 3))
        moves[0] += node[:, 0].sum(axis=0)
        for t in range(1, steps):
            k = live[t]
            moves += np.exp(alpha[:k, t - 1, :, None] + mov + (e[:k, t] + beta[:k, t])[:, None, :] - z[:k, None, None]).sum(axis=0)
        diff = onehot - node
        sums = []
        for part in (inverse[:, 1:-1], inverse[:, :-2], inverse[:, 2:]):
            by_kind = np.stack([np.bincount(part[mask], diff[:, :, c][mask], minlength=len(kinds)) for c in range(3)], axis=1)
            sums.append(feats.T @ by_kind)
        for part in (near[:, :-2], near[:, 2:]):
            sums.append(np.stack([np.bincount(part[mask], diff[:, :, c][mask], minlength=WORD_BUCKETS) for c in range(3)], axis=1))
        grads = [*sums, files.T @ diff.sum(axis=1), seen_moves - moves]
        scale = 1.0 / n
        for i, g in enumerate(grads):
            g = g * scale - ridge * theta[i]
            m1[i] = 0.9 * m1[i] + 0.1 * g
            m2[i] = 0.99 * m2[i] + 0.01 * g * g
            theta[i] = theta[i] + 0.2 * (m1[i] / (1 - 0.9**step)) / (np.sqrt(m2[i] / (1 - 0.99**step)) + 1e-8)
    return Field(*theta)


# --- decoding -------------------------------------------------------------------


class Decoder:
    """Viterbi over whole texts; the shape and bucket of a token are remembered per distinct token."""

    def __init__(self, field: Field):
        self.field = field
        self.spread = float(field.moves.max() - field.moves.min())
        self.words = common.WordCache()
        self.classes: dict[int, int] = {}
        self.class_of(BOUNDARY)
        self.tables: tuple[np.ndarray, ...] = ()

    def class_of(self, bits: int) -> int:
        return self.classes.setdefault(bits, len(self.classes))

    def _word(self, word: str) -> int:
        """Class and word bucket of a token, in one number."""
        k = self.class_of(shape(word)) * WORD_BUCKETS + word_bucket(word)
        self.words.put(word, k)
        return k

    def scores(self, text: str) -> np.ndarray:
        """[token, tag]: what each token's features say of its tag."""
        known = self.words.get
        codes = [0]
        codes += [k if (k := known(w)) is not None else self._word(w) for w in text.split()]
        codes.append(0)
        if not self.tables or len(self.tables[0]) < len(self.classes):
            feats = _unpack(list(self.classes), N_SHAPE)
            self.tables = tuple(feats @ w for w in (self.field.token, self.field.before, self.field.after))
        kind, near = np.divmod(np.array(codes), WORD_BUCKETS)
        tok, bef, aft = self.tables
        e = tok[kind[1:-1]] + bef[kind[:-2]] + aft[kind[2:]]
        return e + self.field.word_before[near[:-2]] + self.field.word_after[near[2:]] + _unpack([file_bits(text)], N_FILE)[0] @ self.field.file

    def begins(self, text: str) -> list[tuple[int, int]]:
        """Token ranges [first, last] tagged as one secret."""
        e = self.scores(text)
        may = np.flatnonzero(np.maximum(e[:, 1], e[:, 2]) - e[:, 0] >= -2 * self.spread)
        out: list[tuple[int, int]] = []
        for run in np.split(may, np.flatnonzero(np.diff(may) > 1) + 1):
            if len(run):
                first = int(run[0])
                ends_text = int(run[-1]) == len(e) - 1
                out += [(first + a, first + b) for a, b in _spans(self.viterbi(e[first : run[-1] + 1], ends_text))]
        return out

    def viterbi(self, e: np.ndarray, ends_text: bool) -> list[int]:
        """Best tags of a stretch that follows an outside tag and, unless the text ends, precedes one."""
        mov = self.field.moves.tolist()
        best, back = [mov[0][y] + e[0, y] for y in range(3)], []
        for row in e[1:].tolist():
            choice = [max(range(3), key=lambda a, y=y: best[a] + mov[a][y]) for y in range(3)]
            best = [best[a] + mov[a][y] + row[y] for y, a in enumerate(choice)]
            back.append(choice)
        if not ends_text:
            best = [b + mov[y][0] for y, b in enumerate(best)]
        tag = max(range(3), key=best.__getitem__)
        tags = [tag]
        for choice in reversed(back):
            tag = choice[tag]
            tags.append(tag)
        return tags[::-1]

    def spans(self, text: str) -> list[tuple[int, int]]:
        """Character ranges of the secrets found, without the quotes and punctuation around them."""
        ranges = self.begins(text)
        if not ranges:
            return []
        offsets = [m.span() for m in re.finditer(r"\S+", text)]
        out = []
        for a, b in ranges:
            s, t = offsets[a][0], offsets[b][1]
            if m := re.match("(?:" + "|".join(map(_either_case, KEYWORDS)) + r""")["']?[:=]["']?""", text[s:t]):
                s += m.end()
            while s < t and text[s] in _EDGE:
                s += 1
            while t > s and text[t - 1] in _EDGE:
                t -= 1
            if s < t:
                out.append((s, t))
        return out


def _spans(tags: list[int]) -> list[tuple[int, int]]:
    out: list[tuple[int, int]] = []
    for i, tag in enumerate(tags):
        if tag == BEGIN or tag == INSIDE and (not i or tags[i - 1] == OUTSIDE):
            out.append((i, i))
        elif tag == INSIDE:
            out[-1] = (out[-1][0], i)
    return out


# --- on Spark -------------------------------------------------------------------


def training_lines(docs: DataFrame, bound: int = SAMPLE_LINES) -> list[str]:
    """Up to ``bound`` lines each with an apparent secret, with digits only, and of any kind, by hash."""
    place = F.pmod(F.xxhash64("doc_id"), F.lit(1 << 30))
    share = min(1.0, SAMPLE_DOCS / max(1, docs.count()))
    lines = F.split("text", "\n")
    some = docs.where(place < int(share * (1 << 30))).select(place.alias("place"), F.col("text").isNotNull().alias("ok"), lines.alias("lines"))
    suits = lambda line: F.length(line).between(1, SAMPLE_LINE_CHARS)
    marked = some.select("place", F.explode(F.filter("lines", lambda x: suits(x) & x.rlike(f"[0-9]|{COARSE}"))).alias("line")).withColumn("apparent", F.col("line").rlike(COARSE))
    # one line of each of some documents, wherever it stands
    any_line = some.where("ok").select("place", F.get("lines", F.pmod(F.col("place"), F.size("lines")).cast("int")).alias("line")).where(suits(F.col("line")))
    out: list[str] = []
    for part in (marked.where("apparent"), any_line, marked.where("NOT apparent")):
        out += [r["line"] for r in part.orderBy(F.xxhash64("place", "line"), "line").limit(bound).collect()]
    return out


def apart(more: list[tuple[int, int, int]], base: list[tuple[int, int, int]]) -> list[tuple[int, int, int]]:
    """Of ``more``, which don't overlap one another, the spans that overlap none of ``base``: one pass over both, sorted."""
    out, at, reach = [], 0, -1
    for s, k, e in more:
        while at < len(base) and base[at][0] < e:
            reach = max(reach, base[at][2])
            at += 1
        if s >= reach:
            out.append((s, k, e))
    return out


def scan(docs: DataFrame, field: Field | None) -> DataFrame:
    """Per row: doc_id, the base spans and all spans, as lists of (kind, start, end)."""
    schema = "doc_id long, base array<struct<kind:string,start:long,end:long>>, spans array<struct<kind:string,start:long,end:long>>"
    struct = pa.list_(pa.struct([("kind", pa.string()), ("start", pa.int64()), ("end", pa.int64())]))

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        decoder = Decoder(field) if field else None
        for batch in common.slices(batches, "text"):
            base, spans = [], []
            for text in batch.column("text").to_pylist():
                found = base_spans(text) if text else []
                more = apart([(s, 3, e) for s, e in decoder.spans(text)], found) if decoder and text else []
                base.append([{"kind": KINDS[k], "start": s, "end": e} for s, k, e in found])
                spans.append([{"kind": KINDS[k], "start": s, "end": e} for s, k, e in sorted(found + more)] if more else base[-1])
            yield pa.RecordBatch.from_arrays([batch.column("doc_id"), pa.array(base, struct), pa.array(spans, struct)], ["doc_id", "base", "spans"])

    common.bound_batches(docs.sparkSession)
    return docs.select(F.col("doc_id").cast("long").alias("doc_id"), "text").mapInArrow(common.lean(run), schema)


def spans_text(column: str) -> Column:
    return F.array_join(F.transform(column, lambda s: F.concat_ws(":", s["kind"], s["start"].cast("string"), s["end"].cast("string"))), ",")


def op9_secrets(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Counts and positions of secrets in every document."""
    docs = common.table(spark, sf_dir, "documents", "doc_id", "text")
    found = scan(docs, train(training_lines(docs)))
    count = lambda kind: F.size(F.filter("base", lambda s: s["kind"] == kind)).cast("long")
    return found.select(
        "doc_id",
        *(count(k).alias(f"n_{k}") for k in KINDS[:3]),
        F.sha2(spans_text("base").cast("binary"), 256).alias("base_sha256"),
        spans_text("spans").alias("spans"),
    )
