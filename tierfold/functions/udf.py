"""Users' Python functions, in Arrow batches: scalars, and aggregates over groups of any size."""

from __future__ import annotations

import pickle
from collections.abc import Callable, Iterator

import pyarrow as pa
from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F
from pyspark.sql import types as T

from tierfold.operators.cascade import run_ends

#: Groups whose states a task holds before it sends them on.
HELD_GROUPS = 1 << 16


def scalar(fn: Callable[..., pa.Array], result: str) -> Callable[..., Column]:
    """A function of Arrow arrays as a column function; it gets whole batches, never single rows."""
    return F.arrow_udf(fn, result)


def per_group(df: DataFrame, keys: list[str], fn: Callable[[pa.Table], pa.Table], schema: str | T.StructType) -> DataFrame:
    """A function of a group's whole table, for groups that fit a task; larger ones take ``reduced``."""
    return df.groupBy(*keys).applyInArrow(fn, schema)


def reduced(df: DataFrame, keys: list[str], columns: list[str], start: Callable[[pa.RecordBatch], object], merge: Callable[[object, object], object], finish: Callable[[object], tuple], result: str) -> DataFrame:
    """A user's aggregate in iterator form: ``start`` makes a state of some rows of a group, ``merge`` joins two.

    Tasks hold a state per group and at most ``HELD_GROUPS`` of them; what travels is states, and a group's
    states are merged one after another in a sorted partition. No group is ever whole in memory.
    """
    kept = df.select(*keys, *columns)
    key_fields = [kept.schema[k] for k in keys]
    states = T.StructType([*key_fields, T.StructField("_state", T.BinaryType())])
    schema = T.StructType([*key_fields, *T._parse_datatype_string(result).fields])

    def arrow(fields: T.StructType) -> pa.Schema:
        from pyspark.sql.pandas.types import to_arrow_schema

        return to_arrow_schema(fields)

    def batch_of(rows: list[tuple], target: pa.Schema) -> pa.RecordBatch:
        return pa.RecordBatch.from_arrays([pa.array([r[i] for r in rows], f.type) for i, f in enumerate(target)], schema=target)

    def runs(batch: pa.RecordBatch) -> Iterator[tuple[tuple, int, int]]:
        cols = [batch.column(k) for k in keys]
        at = 0
        for stop in run_ends(cols, batch.num_rows):
            yield tuple(c[at].as_py() for c in cols), at, stop
            at = stop

    def partial(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        target, held = arrow(states), {}
        for batch in batches:
            if not batch.num_rows:
                continue
            batch = batch.sort_by([(k, "ascending") for k in keys]) if keys else batch
            for key, at, stop in runs(batch):
                state = start(batch.slice(at, stop - at).select(columns))
                held[key] = merge(held[key], state) if key in held else state
            if len(held) >= HELD_GROUPS:
                yield batch_of([(*k, pickle.dumps(s)) for k, s in held.items()], target)
                held = {}
        if held:
            yield batch_of([(*k, pickle.dumps(s)) for k, s in held.items()], target)

    def total(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        target, open_key, state, rows = arrow(schema), None, None, []
        for batch in batches:
            for key, at, stop in runs(batch) if batch.num_rows else ():
                if key != open_key and open_key is not None:
                    rows.append((*open_key, *finish(state)))
                    state = None
                for raw in batch.column("_state").slice(at, stop - at).to_pylist():
                    state = pickle.loads(raw) if state is None else merge(state, pickle.loads(raw))  # noqa: S301  written by ``partial``
                open_key = key
            if len(rows) >= 4096:
                yield batch_of(rows, target)
                rows = []
        if open_key is not None:
            rows.append((*open_key, *finish(state)))
        if rows:
            yield batch_of(rows, target)

    sent = kept.mapInArrow(partial, states)
    routed = sent.repartition(*keys).sortWithinPartitions(*keys) if keys else sent.repartition(1)
    return routed.mapInArrow(total, schema)
