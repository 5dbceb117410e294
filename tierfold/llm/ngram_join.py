"""N-gram Jaccard join with adaptive multi-match prefixes, and the components of its links.

A document is the set of its distinct word shingles. Tokens (shingles) are ordered by their document
frequency, rarest first, ties by hash: by a sketch of it, and after that with the tokens last that a
first look at the prefixes counts exactly as shared by several documents. Sketch and the filter of
shared tokens have a fixed size, so the order is the same function of a token for every document. Two sets of Jaccard similarity t or more share
at least l of the first |x| - ceil(t |x|) + l tokens of either, for every l. Each document picks the l
that makes its estimated cost least: reading the postings of its prefix, and verifying the candidates,
of which there are at most (sum of frequencies) / l. A pair is a candidate when the prefixes share at
least the smaller of the two l; so nothing similar is lost, whatever the estimates are.

Equal sets become one node before anything is joined. Each posting list has a leader, its smallest
node, and pairs with a leader come first: they link the bulk of a group of near copies in linear work.
They too must share enough tokens, counting only those that the leader leads, which are fewer than all;
what this leaves out is still in different components afterwards. Then every pair in different
components that shares enough prefix tokens becomes a candidate, where the places of a shared token
in both prefixes allow enough others to be shared. Posting lists of over ``HOT_LIST`` nodes are split
by classes of set size, of which a similar pair lies in the same or in neighbouring ones. Before whole
sets are built, candidates must pass a bound: sets differ by at least the bits in which 1024 parities
of them differ. What remains is verified on whole sets. Components come from alternating star
contraction over written tables.

Words are what ASCII white space separates, with A-Z lower-cased. A text with fewer words than a
shingle is one shingle of all of them; null texts and texts without words have empty sets, link with
nothing and are their own component. Repeated rows fall in one component; rows without a doc_id take
part and share the component of what they link with, null if that holds no id. Extra columns are
ignored.
"""

from __future__ import annotations

import math
import zlib
from collections.abc import Iterator

import numpy as np
import pyarrow as pa
import xxhash
from pyspark.sql import Column, DataFrame, SparkSession
from pyspark.sql import functions as F

from tierfold.llm import common

#: Text hashed at a time: its prefix sums take some 50 times as much memory.
SLICE_BYTES = 1 << 19
SKETCH_BITS = 22
SKETCH_BLOCKS = 64
MAX_MATCHES = 8
FILTER_BITS = 25
#: Tokens that the filter of shared tokens may mark; if more are shared, those held by most documents.
MAX_MARKED = 1 << (FILTER_BITS - 3)
LEAST_SHARED = 3
VERIFY_COST = 1.0
#: Posting lists longer than this are split by classes of set size before their pairs are formed.
HOT_LIST = 256
#: Bits of a filter per id it holds, and its largest size: 2**27 bits are 16 MB in each task.
ID_BITS, MAX_ID_FILTER = 16, 27

_U = np.uint64
_STEP = 0x9E3779B97F4A7C15  # an odd multiplier: position weights are its powers modulo 2**64
_STEP_INVERSE = pow(_STEP, -1, 1 << 64)


def _mix(h: np.ndarray) -> np.ndarray:
    """A bijective finalizer of 64 bits."""
    h = (h ^ (h >> _U(30))) * _U(0xBF58476D1CE4E5B9)
    h = (h ^ (h >> _U(27))) * _U(0x94D049BB133111EB)
    return h ^ (h >> _U(31))


def _byte_values() -> tuple[np.ndarray, np.ndarray]:
    lower = np.arange(256)
    lower[65:91] += 32
    values = _mix((lower.astype(np.uint64) + _U(1)) * _U(_STEP))
    space = np.zeros(256, dtype=bool)
    space[[9, 10, 11, 12, 13, 32]] = True
    values[space] = 0
    return values, space


_VALUE, _SPACE = _byte_values()


class Shingler:
    """Shingle hashes of whole Arrow batches: words are hashed by prefix sums over the raw bytes."""

    def __init__(self, n: int):
        self.n = n
        self.powers = self.inverses = np.ones(1, dtype=np.uint64)

    def _grow(self, size: int) -> None:
        if len(self.powers) < size:
            size = 1 << int(size - 1).bit_length()
            with np.errstate(over="ignore"):
                for name, step in (("powers", _STEP), ("inverses", _STEP_INVERSE)):
                    steps = np.full(size, step, dtype=np.uint64)
                    steps[0] = 1
                    setattr(self, name, np.cumprod(steps, dtype=np.uint64))

    def sets(self, column: pa.Array) -> list[np.ndarray]:
        """For each text the ascending distinct hashes of its shingles."""
        if pa.types.is_large_string(column.type):
            column = column.cast(pa.string())
        if column.null_count:
            column = column.fill_null("")
        offsets = np.frombuffer(column.buffers()[1], dtype=np.int32)[column.offset : column.offset + len(column) + 1].astype(np.int64)
        first, last = int(offsets[0]), int(offsets[-1])
        if first == last:
            return [np.empty(0, dtype=np.uint64)] * len(column)
        data = np.frombuffer(column.buffers()[2], dtype=np.uint8)[first:last]
        offsets = offsets - first
        self._grow(len(data) + 1)
        gap = _SPACE[data]
        start = ~gap
        start[1:] &= gap[:-1]
        heads = offsets[:-1][offsets[:-1] < len(data)]
        start[heads] = ~gap[heads]
        end = ~gap
        end[:-1] &= gap[1:]
        tails = offsets[1:][offsets[1:] > 0] - 1
        end[tails] = ~gap[tails]
        starts, ends = np.flatnonzero(start), np.flatnonzero(end) + 1
        with np.errstate(over="ignore"):
            sums = np.zeros(len(data) + 1, dtype=np.uint64)
            np.cumsum(_VALUE[data] * self.powers[: len(data)], out=sums[1:])
            word = _mix((sums[ends] - sums[starts]) * self.inverses[starts])
            bounds = np.searchsorted(starts, offsets)
            shingle = word.copy()
            for k in range(1, self.n):  # shingle[i] covers words i to i + n - 1
                shingle = _mix(shingle[:-1] * _U(_STEP) + word[k:]) if len(shingle) > 1 else shingle[:0]
            out = []
            for a, b in zip(bounds[:-1].tolist(), bounds[1:].tolist(), strict=True):
                if b - a >= self.n:
                    out.append(np.unique(shingle[a : b - self.n + 1]))
                elif b > a:
                    h = word[a : a + 1]
                    for k in range(a + 1, b):
                        h = _mix(h * _U(_STEP) + word[k : k + 1])
                    out.append(_mix(h + _U(b - a)))
                else:
                    out.append(np.empty(0, dtype=np.uint64))
        return out


def _counter(tokens: np.ndarray) -> np.ndarray:
    return (tokens >> _U(64 - SKETCH_BITS)).astype(np.int64)


def _blocks(counts: np.ndarray) -> Iterator[pa.RecordBatch]:
    width = len(counts) // SKETCH_BLOCKS
    for b in range(SKETCH_BLOCKS):
        part = counts[b * width : (b + 1) * width]
        if part.any():
            yield pa.RecordBatch.from_arrays([pa.array([b], pa.int32()), pa.array([zlib.compress(part.tobytes(), 1)], pa.binary())], ["block", "counts"])


def _summed(parts: DataFrame, start: np.ndarray, combine: np.ufunc) -> np.ndarray:
    """The tasks' arrays combined into ``start``, block by block as a stream; bounded, whatever the data."""
    kind, width = start.dtype, len(start) // SKETCH_BLOCKS

    def add(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        sums: dict[int, np.ndarray] = {}
        for batch in batches:
            for b, raw in zip(batch.column("block").to_pylist(), batch.column("counts").to_pylist(), strict=True):
                part = np.frombuffer(zlib.decompress(raw), dtype=kind)
                sums[b] = combine(sums[b], part) if b in sums else part
        for b, total in sums.items():
            yield pa.RecordBatch.from_arrays([pa.array([b], pa.int32()), pa.array([_packed(total)], pa.binary())], ["block", "counts"])

    out = start.copy()
    for r in parts.repartition(SKETCH_BLOCKS, "block").mapInArrow(common.lean(add), BLOCK).collect():  # at most SKETCH_BLOCKS rows
        out[r["block"] * width : (r["block"] + 1) * width] = np.frombuffer(zlib.decompress(r["counts"]), dtype=kind)
    return out


BLOCK = "block int, counts binary"


def frequency_sketch(docs: DataFrame, n: int) -> np.ndarray:
    """How many documents hold a token of each counter; its size does not depend on the data."""

    def count(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        shingler, counts = Shingler(n), np.zeros(1 << SKETCH_BITS, dtype=np.uint32)
        for batch in common.slices(batches, "text", SLICE_BYTES):
            for tokens in shingler.sets(batch.column("text")):
                np.add.at(counts, _counter(tokens), 1)
        yield from _blocks(counts)

    return _summed(docs.select("text").mapInArrow(common.lean(count), BLOCK), np.zeros(1 << SKETCH_BITS, dtype=np.uint32), np.add)


def _hashed_ids(ids: pa.Array) -> np.ndarray:
    with np.errstate(over="ignore"):
        return _mix(ids.fill_null(0).to_numpy(zero_copy_only=False).astype(np.int64).view(np.uint64) + _U(_STEP))


class BitFilter:
    """A set of hashes as packed bits of a fixed size: it passes all of them and, as it fills, others too."""

    def __init__(self, bits: int, packed: np.ndarray | None = None):
        self.bits = bits
        self.packed = np.zeros(1 << (bits - 3), dtype=np.uint8) if packed is None else packed

    def _places(self, hashes: np.ndarray) -> tuple[np.ndarray, np.ndarray]:
        at = (hashes & _U((1 << self.bits) - 1)).astype(np.int64)
        return at >> 3, (at & 7).astype(np.uint8)

    def add(self, hashes: np.ndarray) -> None:
        byte, bit = self._places(hashes)
        np.bitwise_or.at(self.packed, byte, np.left_shift(np.uint8(1), bit))

    def holds(self, hashes: np.ndarray) -> np.ndarray:
        byte, bit = self._places(hashes)
        return (self.packed[byte] >> bit) & 1

    def sent(self) -> tuple[int, bytes]:
        return self.bits, _packed(self.packed)

    @classmethod
    def received(cls, sent: tuple[int, bytes]) -> BitFilter:
        return cls(sent[0], np.frombuffer(zlib.decompress(sent[1]), dtype=np.uint8))


def bit_filter(column: DataFrame, bits: int, hashed: bool) -> BitFilter:
    """The filter of a column's values, or of their hashes if they are not ``hashed`` already."""

    def mark(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        marks = BitFilter(bits)
        for batch in batches:
            values = batch.column(0)
            marks.add(values.to_numpy(zero_copy_only=False).view(np.uint64) if hashed else _hashed_ids(values))
        yield from _blocks(marks.packed)

    empty = BitFilter(bits)
    return BitFilter(bits, _summed(column.mapInArrow(common.lean(mark), BLOCK), empty.packed, np.bitwise_or))


def id_filter(ids: DataFrame) -> BitFilter:
    """A filter of ids that grows with their number up to ``MAX_ID_FILTER`` bits."""
    bits = max(16, min(MAX_ID_FILTER, math.ceil(math.log2(ID_BITS * max(1, ids.count())))))
    return bit_filter(ids, bits, False)


def needed(percent: int, size: int) -> int:
    """ceil(t * size): tokens that a similar set shares at least."""
    return -(-percent * size // 100)


class Order:
    """The order of tokens and the estimates of their frequency, as every task sees them."""

    def __init__(self, sketch: np.ndarray, load: float, marked: BitFilter | None):
        self.sketch, self.load, self.marked = sketch, load, marked

    def frequencies(self, tokens: np.ndarray) -> np.ndarray:
        counted = self.sketch[_counter(tokens)].astype(np.int64)
        if self.marked is not None:
            counted += self.marked.holds(tokens).astype(np.int64) << 40
        return counted

    def rarest(self, tokens: np.ndarray, reach: int) -> tuple[np.ndarray, np.ndarray]:
        """The first ``reach`` tokens in order, and what other documents hold each by estimate."""
        counted = self.frequencies(tokens)
        if reach < len(tokens):
            cut = np.partition(counted, reach - 1)[reach - 1]
            near = np.flatnonzero(counted <= cut)  # all ties at the cut, so that the order is total
        else:
            near = np.arange(len(tokens))
        near = near[np.lexsort((tokens[near], counted[near]))][:reach]
        found = counted[near]
        others = np.maximum((found & ((1 << 40) - 1)) - 1.0 - self.load, LEAST_SHARED * (found >> 40))
        return tokens[near], others

    def prefix(self, tokens: np.ndarray, percent: int) -> tuple[int, np.ndarray]:
        """The matches required and the prefix of a set, at the least estimated cost."""
        n = len(tokens)
        base = n - needed(percent, n) + 1
        reach = min(n, base + MAX_MATCHES - 1)
        near, others = self.rarest(tokens, reach)
        lengths = np.arange(base, reach + 1)
        matches = lengths - base + 1
        cost = others.cumsum()[lengths - 1] * (1.0 + VERIFY_COST / matches)
        pick = int(np.argmin(cost))
        return int(matches[pick]), near[: lengths[pick]]


def _packed(raw: np.ndarray) -> bytes:
    return zlib.compress(raw.tobytes(), 1)


def shared_tokens(docs: DataFrame, n: int, percent: int, sketch: bytes, load: float) -> BitFilter:
    """A bit filter of the tokens that the first prefixes show to be held by several documents."""

    def first_look(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        order, shingler = Order(np.frombuffer(zlib.decompress(shared.value), dtype=np.uint32), load, None), Shingler(n)
        for batch in common.slices(batches, "text", SLICE_BYTES):
            sets = [t for t in shingler.sets(batch.column("text")) if len(t)]
            looked = [order.rarest(t, min(len(t), 3 * (len(t) - needed(percent, len(t)) + 1) // 2 + MAX_MATCHES))[0] for t in sets]
            if looked:
                yield pa.RecordBatch.from_arrays([pa.array(np.concatenate(looked).view(np.int64))], ["token"])

    shared = docs.sparkSession.sparkContext.broadcast(sketch)
    looked = docs.select("text").mapInArrow(common.lean(first_look), "token long")
    counts = looked.groupBy("token").agg(F.count("*").alias("held")).where(F.col("held") >= LEAST_SHARED)
    counts = common.written(counts.withColumn("size", F.floor(F.log2("held")).cast("int")), "shared")
    least, total = LEAST_SHARED, 0
    for r in counts.groupBy("size").count().orderBy(F.desc("size")).collect():  # a row per power of two
        total += r["count"]
        if total > MAX_MARKED:
            least = 1 << (r["size"] + 1)
            break
    marked = bit_filter(counts.where(F.col("held") >= least).select("token"), FILTER_BITS, True)
    common.discard(counts)
    return marked


def _keys(sets: list[np.ndarray]) -> list[pa.Array]:
    keys = [xxhash.xxh3_128_intdigest(s.tobytes()) for s in sets]
    return [pa.array(np.array(half, dtype=np.uint64).view(np.int64)) for half in ([k >> 64 for k in keys], [k & (1 << 64) - 1 for k in keys])]


def _lists(sets: list[np.ndarray]) -> pa.Array:
    at = np.concatenate([[0], np.cumsum([len(s) for s in sets])]).astype(np.int32)
    return pa.ListArray.from_arrays(pa.array(at), pa.array(np.concatenate(sets).view(np.int64)))


PARITY_BITS = 1024


def _parity(tokens: np.ndarray) -> np.ndarray:
    """Per bit, whether an odd number of tokens falls on it: sets differ by at least the bits that differ."""
    odd = np.bincount((tokens & _U(PARITY_BITS - 1)).astype(np.int64), minlength=PARITY_BITS) & 1
    return np.packbits(odd.astype(np.uint8)).view(np.uint64)


NODES = "doc_id long, key_high long, key_low long, n_shingles long, matches int, prefix array<long>, parity array<long>"


def describe(docs: DataFrame, n: int, percent: int) -> DataFrame:
    """Per row: the key and size of its set, and its prefix with the matches it requires."""
    sketch = frequency_sketch(docs, n)
    load, packed = float(sketch.mean()), _packed(sketch)
    marked = shared_tokens(docs, n, percent, packed, load)
    shared = docs.sparkSession.sparkContext.broadcast((packed, marked.sent()))

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        counts, marks = shared.value
        order, shingler = Order(np.frombuffer(zlib.decompress(counts), dtype=np.uint32), load, BitFilter.received(marks)), Shingler(n)
        for batch in common.slices(batches, "text", SLICE_BYTES):
            sets = shingler.sets(batch.column("text"))
            chosen = [order.prefix(t, percent) if len(t) else (0, t) for t in sets]
            sizes, matches = pa.array([len(t) for t in sets], pa.int64()), pa.array([m for m, _ in chosen], pa.int32())
            columns = [batch.column("doc_id"), *_keys(sets), sizes, matches, _lists([p for _, p in chosen]), _lists([_parity(t) for t in sets])]
            yield pa.RecordBatch.from_arrays(columns, ["doc_id", "key_high", "key_low", "n_shingles", "matches", "prefix", "parity"])

    return common.written(docs.mapInArrow(common.lean(run), NODES), "nodes")


def node_of(high: Column, low: Column, ids_repeat: bool, first_id: Column) -> Column:
    """The name of a set: its smallest doc_id; its own hash if ids repeat or it has none."""
    own = F.xxhash64(high, low)
    return own if ids_repeat else F.coalesce(first_id, own)


def token_sets(docs: DataFrame, ids: DataFrame, n: int) -> DataFrame:
    """The key and all tokens of the texts with the given ids, and of some others; ids don't repeat."""
    shared = docs.sparkSession.sparkContext.broadcast(id_filter(ids).sent())

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        wanted, shingler = BitFilter.received(shared.value), Shingler(n)
        for batch in common.slices(batches, "text", SLICE_BYTES):
            batch = batch.filter(pa.array(wanted.holds(_hashed_ids(batch.column("doc_id"))).astype(bool)))
            if batch.num_rows:
                sets = shingler.sets(batch.column("text"))
                yield pa.RecordBatch.from_arrays([*_keys(sets), _lists(sets)], ["key_high", "key_low", "tokens"])

    return docs.select("doc_id", "text").mapInArrow(common.lean(run), "key_high long, key_low long, tokens array<long>")


# --- links -----------------------------------------------------------------------


def parity_difference() -> Column:
    """In how many of their parities pa and pb differ."""
    words = [F.bit_count(F.col("pa")[k].bitwiseXOR(F.col("pb")[k])) for k in range(PARITY_BITS // 64)]
    return sum(words[1:], words[0])


def sizes_allow(percent: int) -> Column:
    return F.least("na", "nb") * 100 >= F.greatest("na", "nb") * percent


def parities_allow(percent: int) -> Column:
    return parity_difference() * (100 + percent) <= (F.col("na") + F.col("nb")) * (100 - percent)


def plausible(pairs: DataFrame, nodes: DataFrame, percent: int) -> DataFrame:
    """Of (a, b, shared) the pairs that share enough prefix tokens and that sizes and parities allow."""

    def side(x: str) -> DataFrame:
        return nodes.select(F.col("node").alias(x), F.col("n_shingles").alias(f"n{x}"), F.col("matches").alias(f"m{x}"), F.col("parity").alias(f"p{x}"))

    both = pairs.join(side("a"), "a").join(side("b"), "b")
    return both.where((F.col("shared") >= F.least("ma", "mb")) & sizes_allow(percent) & parities_allow(percent)).select("a", "b")


def verified(pairs: DataFrame, docs: DataFrame, nodes: DataFrame, n: int, percent: int) -> DataFrame:
    """The (a, b) pairs whose whole sets are similar enough; only the sets in pairs are built."""
    in_pairs = pairs.select(F.col("a").alias("node")).unionByName(pairs.select(F.col("b").alias("node"))).distinct()
    involved = common.written(nodes.select("node", "kh", "kl", "first_id").join(in_pairs, "node", "left_semi"), "involved")
    keyed = token_sets(docs, involved.select("first_id"), n).join(involved, (F.col("key_high") == F.col("kh")) & (F.col("key_low") == F.col("kl")))
    sets = common.written(keyed.select("node", "tokens").dropDuplicates(["node"]), "sets")
    left = sets.select(F.col("node").alias("a"), F.col("tokens").alias("ta"))
    right = sets.select(F.col("node").alias("b"), F.col("tokens").alias("tb"))
    both = F.size(F.array_intersect("ta", "tb"))
    joined = pairs.join(right, "b").join(left, "a")
    links = common.written(joined.where(both * 100 >= percent * (F.size("ta") + F.size("tb") - both)).select("a", "b"), "links")
    common.discard(involved)
    common.discard(sets)
    return links


def components(edges: DataFrame) -> DataFrame:
    """(node, component) for every node of the edges, by alternating large and small stars.

    Each star takes minima that combine before the shuffle, and a join that splits large neighbourhoods.
    """
    now = common.written(edges.select(F.greatest("a", "b").alias("u"), F.least("a", "b").alias("v")).where("u <> v").distinct(), "edges")
    before = None
    while True:
        checks = now.agg(F.count("*").alias("n"), F.sum(F.xxhash64("u", "v").cast("decimal(20,0)")).alias("h")).first()
        state = (checks["n"], checks["h"])
        if state == before or not state[0]:
            break
        before = state
        both = now.unionByName(now.select(F.col("v").alias("u"), F.col("u").alias("v")))
        least = both.groupBy("u").agg(F.min("v").alias("m")).select("u", F.least("u", "m").alias("m"))
        large = both.join(least, "u").where("v > u").select(F.col("v").alias("u"), F.col("m").alias("v")).where("u <> v").distinct()
        large = common.written(large, "large")
        low = large.groupBy("u").agg(F.min("v").alias("m"))
        small = large.join(low, "u").select(F.explode(F.array(F.struct(F.col("v").alias("u"), F.col("m").alias("v")), F.struct("u", F.col("m").alias("v")))).alias("e")).select("e.u", "e.v").where("u <> v").distinct()
        new = common.written(small, "small")
        common.discard(large)
        common.discard(now)
        now = new
    return now.select(F.col("u").alias("node"), F.col("v").alias("component")).unionByName(now.select(F.col("v").alias("node"), F.col("v").alias("component")).distinct()).distinct()


def representatives(nodes: DataFrame) -> tuple[DataFrame, DataFrame]:
    """Equal sets as one node each: (keys of all sets with their node, a row that stands for each node)."""
    repeats = _repeats(nodes)
    first = nodes.where("n_shingles > 0").groupBy("key_high", "key_low").agg(F.min("doc_id").alias("first_id"))
    keys = common.written(first.withColumn("node", node_of(F.col("key_high"), F.col("key_low"), repeats, F.col("first_id"))), "keys")
    of_set = keys.select("node", F.col("key_high").alias("kh"), F.col("key_low").alias("kl"), "first_id")
    same = (F.col("key_high") == F.col("kh")) & (F.col("key_low") == F.col("kl")) & F.col("doc_id").eqNullSafe(F.col("first_id"))
    stands = nodes.join(of_set, same)
    stands = stands.dropDuplicates(["node"]) if repeats else stands
    return keys, common.written(stands.select("node", "kh", "kl", "first_id", "n_shingles", "matches", "prefix", "parity"), "named")


def posting_lists(named: DataFrame) -> DataFrame:
    """(token, leader, node, place) of the tokens that several prefixes hold.

    Counts and leaders are combined before they are shuffled, and a bit filter of the shared tokens
    keeps the others from the join; a long list is a skewed side of that join, which Spark can split.
    """
    index = named.select("node", F.posexplode("prefix").alias("place", "token"))
    shared = index.groupBy("token").agg(F.count("*").alias("held"), F.min("node").alias("leader")).where("held > 1")
    shared = common.written(shared.select("token", "leader"), "tokens")
    passing = named.sparkSession.sparkContext.broadcast(bit_filter(shared.select("token"), FILTER_BITS, True).sent())

    def several(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        held = BitFilter.received(passing.value)
        for batch in batches:
            tokens = batch.column("token").to_numpy(zero_copy_only=False).view(np.uint64)
            yield batch.filter(pa.array(held.holds(tokens).astype(bool)))

    kept = index.select("token", "node", "place").mapInArrow(common.lean(several), "token long, node long, place int")
    lists = common.written(kept.join(shared, "token"), "lists")
    common.discard(shared)
    return lists


def open_postings(lists: DataFrame, comps: DataFrame, named: DataFrame) -> DataFrame:
    """Postings of the tokens whose lists span several components, with what their pairs are tested by."""
    of_node = comps.select(F.col("node").alias("c_node"), "component")
    placed = lists.join(of_node, F.col("node") == F.col("c_node"), "left").select("token", "node", "place", F.coalesce("component", "node").alias("comp"))
    placed = common.written(placed, "placed")
    spans = placed.groupBy("token").agg(F.min("comp").alias("lo"), F.max("comp").alias("hi"), F.count("*").alias("held"))
    spans = spans.where("lo < hi").select("token", (F.col("held") > HOT_LIST).alias("hot"))
    facts = named.select(F.col("node").alias("n_node"), "n_shingles", "matches", "parity")
    out = placed.join(spans, "token").join(facts, F.col("node") == F.col("n_node"))
    out = common.written(out.select("token", "hot", "node", "place", "comp", "n_shingles", "matches", "parity"), "open")
    common.discard(placed)
    return out


def open_pairs(postings: DataFrame, percent: int) -> DataFrame:
    """The (a, b) pairs across components whose prefixes share enough tokens; a's set is not the larger.

    In a hot list the smaller set meets only the size classes that its size allows, its own and the next.
    """
    width = math.log(100 / percent) * 1.000001 if percent < 100 else 1e-9
    size_class = F.floor(F.log(F.col("n_shingles")) / width).cast("long")
    classed = postings.withColumn("class", F.when(F.col("hot"), size_class).otherwise(-1))

    def side(x: str, classes: Column) -> DataFrame:
        named = {"node": x, "place": f"i{x}", "n_shingles": f"n{x}", "matches": f"m{x}", "comp": f"c{x}", "parity": f"p{x}"}
        return classed.select("token", classes.alias("class"), *(F.col(c).alias(to) for c, to in named.items()))

    smaller = side("a", F.explode(F.when(F.col("hot"), F.array("class", F.col("class") + 1)).otherwise(F.array("class"))))
    ordered = (F.col("na") < F.col("nb")) | ((F.col("na") == F.col("nb")) & (F.col("a") < F.col("b")))
    # Of a similar pair's k-th shared token, what stands before it on either side and is not among the
    # k - 1 shared ones is in one set only, so its places bound the difference of the sets from below.
    # The first min(l) shared tokens of every similar pair pass; most other rows never leave the join.
    matches = F.least("ma", "mb")
    early = (F.col("ia") + F.col("ib") - 2 * (matches - 1)) * (100 + percent) <= (F.col("na") + F.col("nb")) * (100 - percent)
    tests = ordered & (F.col("ca") != F.col("cb")) & sizes_allow(percent) & early & parities_allow(percent)
    met = smaller.join(side("b", F.col("class")), ["token", "class"]).where(tests)
    counted = met.groupBy("a", "b").agg(F.count("*").alias("shared"), F.min(matches).alias("least"))
    return common.written(counted.where(F.col("shared") >= F.col("least")).select("a", "b"), "rest")


def labelled(nodes: DataFrame, keys: DataFrame, comps: DataFrame) -> DataFrame:
    """Per row of ``nodes`` the smallest id of its component."""
    of_node = comps.select(F.col("node").alias("c_node"), "component")
    found = keys.join(of_node, F.col("node") == F.col("c_node"), "left")
    found = found.select(F.col("key_high").alias("kh"), F.col("key_low").alias("kl"), "first_id", F.coalesce("component", "node").alias("comp"))
    found = common.written(found, "found")
    smallest = found.groupBy("comp").agg(F.min("first_id").alias("component_id"))
    of_key = found.join(smallest, "comp").select("kh", "kl", "component_id")
    out = nodes.join(of_key, (F.col("key_high") == F.col("kh")) & (F.col("key_low") == F.col("kl")), "left")
    own = F.when(F.col("n_shingles") == 0, F.col("doc_id")).otherwise(F.col("component_id"))
    return out.select("doc_id", "n_shingles", own.alias("component_id"))


def classes(docs: DataFrame, n: int = 5, percent: int = 80) -> DataFrame:
    """Per row: doc_id, n_shingles and component_id, the smallest doc_id that links reach."""
    spark = docs.sparkSession
    common.bound_batches(spark)
    docs = docs.select(F.col("doc_id").cast("long").alias("doc_id"), F.col("text").cast("string").alias("text"))
    nodes = describe(docs, n, percent)
    common.settle(spark)
    keys, named = representatives(nodes)
    lists = posting_lists(named)
    common.settle(spark)
    led = lists.where("leader <> node").groupBy(F.col("leader").alias("a"), F.col("node").alias("b")).agg(F.count("*").alias("shared"))
    near = common.written(plausible(led, named, percent), "near")
    links = verified(near, docs, named, n, percent)
    comps = common.written(components(links), "comps")
    common.settle(spark)
    postings = open_postings(lists, comps, named)
    common.discard(lists)
    rest = open_pairs(postings, percent)
    common.settle(spark)
    more = verified(rest, docs, named, n, percent)
    stars = comps.select(F.col("node").alias("a"), F.col("component").alias("b"))
    out = labelled(nodes, keys, components(stars.unionByName(more)))
    for t in (named, near, links, comps, postings, rest, more):
        common.discard(t)
    return out


def _repeats(nodes: DataFrame) -> bool:
    """Whether a doc_id stands in more than one row."""
    return not nodes.groupBy("doc_id").count().where("count > 1").isEmpty()


def keep_one(docs: DataFrame, n: int = 5, percent: int = 80) -> DataFrame:
    """``docs`` without the rows that are not the smallest id of their class; columns as they are.

    Where ids repeat or are null, rows are numbered by id, nulls last, then by text and the other columns,
    and each class keeps its first row; so do rows of equal id and text that have no words.
    """
    ids = docs.select(F.col("doc_id").cast("long").alias("doc_id"))
    unique = not _repeats(ids) and ids.where("doc_id IS NULL").isEmpty()
    row = common.free_name(docs.columns, "_row")
    if unique:
        rows = docs.withColumn(row, F.col("doc_id").cast("long"))
    else:
        id_, whole = F.col("doc_id").cast("long").asc_nulls_last(), F.to_json(F.struct(*docs.columns))
        ordered = docs.orderBy(id_, F.substring("text", 1, 256), F.length("text"), F.md5(whole))
        rows = common.written(ordered.withColumn(row, F.monotonically_increasing_id()), "rows")
    found = classes(rows.select(F.col(row).alias("doc_id"), "text"), n, percent)
    drop = common.free_name(rows.columns, "_dropped")
    dropped = found.where("component_id < doc_id").select(F.col("doc_id").alias(drop)).distinct()
    if not unique:
        plain = rows.select("doc_id", "text", F.col(row).alias("r"))
        wordless = plain.where(F.col("text").isNull() | ~F.col("text").rlike("[^ \\t\\n\\x0B\\f\\r]"))
        first = wordless.groupBy("doc_id", "text").agg(F.min("r").alias("f"))
        again = wordless.alias("w").join(first.alias("f"), F.expr("w.doc_id <=> f.doc_id AND w.text <=> f.text AND w.r > f.f"))
        dropped = dropped.unionByName(again.select(F.col("w.r").alias(drop)))
    dropped = common.written(dropped, "dropped")
    return rows.join(dropped, F.col(row) == F.col(drop), "left_anti").select(*docs.columns)


def op3_ngram_join(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Components of all documents by 3-word shingles and a similarity of 0.9 or more."""
    return classes(common.table(spark, sf_dir, "documents", "doc_id", "text"), 3, 90)


OP3_SQL = """
WITH RECURSIVE w AS (
  SELECT doc_id, list_filter(regexp_split_to_array(translate(coalesce(text, ''), 'ABCDEFGHIJKLMNOPQRSTUVWXYZ', 'abcdefghijklmnopqrstuvwxyz'), '[\\x09-\\x0D ]+'), lambda x: x <> '') AS words FROM documents
), s AS (
  SELECT doc_id, CASE WHEN len(words) = 0 THEN [] WHEN len(words) < 3 THEN [array_to_string(words, ' ')]
    ELSE list_distinct(list_transform(range(1, len(words) - 1), lambda i: words[i] || ' ' || words[i + 1] || ' ' || words[i + 2])) END AS grams
  FROM w
), n AS (SELECT doc_id, len(grams) AS n FROM s),
g AS (SELECT doc_id, unnest(grams) AS gram FROM s),
p AS (SELECT a.doc_id AS a, b.doc_id AS b, count(*) AS c FROM g a JOIN g b ON a.gram = b.gram AND a.doc_id <> b.doc_id GROUP BY 1, 2),
l AS (SELECT p.a, p.b FROM p JOIN n x ON x.doc_id = p.a JOIN n y ON y.doc_id = p.b WHERE 100 * p.c >= 90 * (x.n + y.n - p.c)),
r(doc_id, other) AS (SELECT doc_id, doc_id FROM n UNION SELECT r.doc_id, l.b FROM r JOIN l ON l.a = r.other)
SELECT n.doc_id, CAST(n.n AS BIGINT) AS n_shingles, CAST(min(r.other) AS BIGINT) AS component_id
FROM n JOIN r ON r.doc_id = n.doc_id GROUP BY n.doc_id, n.n
"""
