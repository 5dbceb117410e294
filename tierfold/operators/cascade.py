"""Local cascades: from the finest level's groups to coarser levels without another exchange."""

from __future__ import annotations

from collections.abc import Callable, Iterator
from dataclasses import dataclass

import numpy as np
import pyarrow as pa
import pyarrow.compute as pc
from pyspark.accumulators import Accumulator, AccumulatorParam
from pyspark.sql import DataFrame, Window
from pyspark.sql import functions as F
from pyspark.sql import types as T

from tierfold.functions.aggregates import AggSpec
from tierfold.hierarchy import Hierarchy
from tierfold.operators.levels import masked

ENGINES = ("explode", "branches", "window", "stream")


def finest(df: DataFrame, keys: list[str], aggs: list[AggSpec], raw: bool) -> DataFrame:
    return df.groupBy(*keys).agg(*(c for a in aggs for c in (a.initials() if raw else a.merges())))


def cascade_branches(states: DataFrame, h: Hierarchy, low: int, high: int, aggs: list[AggSpec]) -> DataFrame:
    """Level i from level i + 1, in nested aggregates over one shuffle."""
    names = [s for a in aggs for s in a.states]
    at, out = states, None
    for i in range(high, low - 1, -1):
        if i < high:
            # a constant key for the total: without any key an empty table would have one here
            at = at.groupBy(*(h.cols(i) or [F.lit(0).alias("_all")])).agg(*(c for a in aggs for c in a.merges()))
        part = at.select(*(masked(states, h, i)), F.lit(i).alias("lvl"), *names)
        out = part if out is None else out.unionByName(part)
    return out


def cascade_window(states: DataFrame, h: Hierarchy, low: int, high: int, aggs: list[AggSpec]) -> DataFrame:
    """Running merges over one sort for all levels; a group leaves with its last row."""
    names = [s for a in aggs for s in a.states]
    order = list(h.cols(high))
    df, made = states, []
    for i in range(low, high):
        rest = order[len(h.cols(i)) :]
        base = Window.partitionBy(*(h.cols(i) or [F.lit(0)])).orderBy(*rest)
        running = base.rowsBetween(Window.unboundedPreceding, Window.currentRow)
        merged = {f"_w{i}_{s}": m.over(running) for a in aggs for s, m in zip(a.states, a.merge([F.col(s) for s in a.states]), strict=True)}
        df = df.withColumns({**merged, f"_last{i}": F.lead(F.lit(1)).over(base).isNull()})
        made.append(F.when(F.col(f"_last{i}"), F.struct(*masked(states, h, i), F.lit(i).alias("lvl"), *(F.col(f"_w{i}_{s}").alias(s) for s in names))))
    made.append(F.struct(*masked(states, h, high), F.lit(high).alias("lvl"), *names))
    return df.select(F.inline(F.filter(F.array(*made), lambda x: x.isNotNull())))


@dataclass(frozen=True)
class StreamAgg:
    """An aggregate for the ordered pass: Python functions over Arrow values and states."""

    name: str
    column: str
    start: Callable[[pa.Array], object]
    merge: Callable[[object, object], object]
    result: T.DataType
    finish: Callable[[object], object] = lambda s: s


def stream_sum(name: str, column: str) -> StreamAgg:
    add = lambda a, b: b if a is None else a if b is None else a + b
    return StreamAgg(name, column, lambda v: pc.sum(v).as_py(), add, T.LongType())


def stream_count(name: str, column: str) -> StreamAgg:
    return StreamAgg(name, column, lambda v: len(v) - v.null_count, lambda a, b: a + b, T.LongType())


@dataclass
class StreamStats:
    """The most accumulators that were open at once: no more than there are levels."""

    open_groups: int = 0


class Largest(AccumulatorParam):
    """A Spark accumulator that keeps the largest number any task adds."""

    def zero(self, value: int) -> int:
        return 0

    def addInPlace(self, value1: int, value2: int) -> int:  # noqa: N802
        return max(value1, value2)


def run_ends(columns: list[pa.Array], rows: int) -> list[int]:
    """Where runs of equal keys end, nulls being equal, by comparing each column with itself one row on."""
    differs = np.zeros(rows - 1, dtype=bool)
    for c in columns:
        if rows > 1:
            a, b = c.slice(0, rows - 1), c.slice(1)
            nulls = np.asarray(pc.is_null(a)) != np.asarray(pc.is_null(b))
            differs |= np.asarray(pc.fill_null(pc.not_equal(a, b), False)) | nulls
    return [*(np.flatnonzero(differs) + 1).tolist(), rows]


def ordered_pass(batches: Iterator[pa.RecordBatch], keys: list[str], depth: list[int], low: int, aggs: list[StreamAgg], stats: StreamStats | None = None, chunk: int = 4096) -> Iterator[list[tuple]]:
    """Lists of (keys, level, results) from batches sorted by ``keys``; ``depth`` has each level's key count.

    A group is emitted as soon as its key has passed, and feeds the next coarser level then.
    """
    n = len(depth)
    open_key: tuple | None = None
    held: list[list | None] = [None] * (n + 1)  # states of the open group of each level
    rows: list[tuple] = []

    def fold(level: int, states: list) -> None:
        held[level] = states if held[level] is None else [a.merge(x, y) for a, x, y in zip(aggs, held[level], states, strict=True)]
        if stats:
            stats.open_groups = max(stats.open_groups, sum(h is not None for h in held))

    def close(down_to: int) -> None:
        for i in range(n, down_to - 1, -1):
            if held[i] is not None:
                key = open_key[: depth[i - 1]] + (None,) * (len(keys) - depth[i - 1])
                rows.append((*key, i, *(a.finish(s) for a, s in zip(aggs, held[i], strict=True))))
                if i > low:
                    fold(i - 1, held[i])
                held[i] = None

    for batch in batches:
        if not batch.num_rows:
            continue
        columns = [batch.column(k) for k in keys]
        ends = run_ends(columns, batch.num_rows)
        firsts = pa.array([0, *ends[:-1]])
        runs = zip(*(c.take(firsts).to_pylist() for c in columns), strict=True) if keys else [()]
        at = 0
        for key, stop in zip(runs, ends, strict=True):
            if open_key is not None and key != open_key:
                same = next((j for j, (x, y) in enumerate(zip(key, open_key, strict=True)) if x != y), len(keys))
                close(next(i for i in range(low, n + 1) if depth[i - 1] > same))
            open_key = key
            fold(n, [a.start(batch.column(a.column).slice(at, stop - at)) for a in aggs])
            at = stop
        if len(rows) >= chunk:
            yield rows
            rows = []
    if open_key is not None:
        close(low)
    if rows:
        yield rows


def cascade_stream(df: DataFrame, h: Hierarchy, low: int, aggs: list[StreamAgg], watch: Accumulator | None = None) -> DataFrame:
    """The on-line pass: over rows sorted by all keys, one open accumulator per level and aggregate.

    ``df`` must be routed by the columns of level ``low``; it is sorted here, spilling if need be.
    ``watch``, a ``Largest`` accumulator, learns how many accumulators were open at once.
    """
    types = {f.name: f.dataType for f in df.schema.fields}
    keys, n = list(h.columns), h.n
    schema = T.StructType([*(T.StructField(k, types[k]) for k in keys), T.StructField("lvl", T.IntegerType()), *(T.StructField(a.name, a.result) for a in aggs)])
    depth = [len(h.cols(i)) for i in range(1, n + 1)]

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        from pyspark.sql.pandas.types import to_arrow_schema

        target, stats = to_arrow_schema(schema), StreamStats()
        for rows in ordered_pass(batches, keys, depth, low, aggs, stats):
            yield pa.RecordBatch.from_arrays([pa.array([r[j] for r in rows], f.type) for j, f in enumerate(target)], schema=target)
        if watch is not None:
            watch.add(stats.open_groups)

    needed = [*keys, *dict.fromkeys(a.column for a in aggs)]
    return df.select(*needed).sortWithinPartitions(*keys).mapInArrow(run, schema)
