"""Map-side combining: none, by Catalyst's partial aggregates, or by Arrow ahead of a single exchange."""

from __future__ import annotations

from collections.abc import Iterator

import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import types as T

from tierfold.functions.aggregates import AggSpec

MODES = ("auto", "off", "coarse", "catalyst", "arrow")


def combine_catalyst(df: DataFrame, keys: list[str], aggs: list[AggSpec]) -> DataFrame:
    """States per key; its exchange hashes all keys, so routing by a prefix takes a second one, of as many
    records as there are keys: no smaller than the first where most keys occur once."""
    return df.groupBy(*keys).agg(*(c for a in aggs for c in a.initials()))


def arrow_ready(aggs: list[AggSpec]) -> bool:
    return all(a.arrow and a.arrow_first for a in aggs)


def combine_arrow(df: DataFrame, keys: list[str], aggs: list[AggSpec], max_groups: int = 1 << 18) -> DataFrame:
    """States per key and task, flushed whenever ``max_groups`` groups are held; no exchange at all."""
    if not arrow_ready(aggs):
        raise TypeError("Arrow combining knows sums, counts, minima and maxima only")
    types = {f.name: f.dataType for f in df.schema.fields}
    fields = [T.StructField(k, types[k]) for k in keys]
    for a in aggs:
        for state, (how, i) in zip(a.states, a.arrow_first, strict=True):
            kind = types[a.values[i]]
            widened = T.LongType() if how == "count" or how == "sum" and isinstance(kind, T.IntegralType) else T.DoubleType() if how == "sum" and isinstance(kind, T.FloatType) else kind
            fields.append(T.StructField(state, widened))
    schema = T.StructType(fields)
    first = [(a.values[i], how, s) for a in aggs for s, (how, i) in zip(a.states, a.arrow_first, strict=True)]
    again = [(s, how, s) for a in aggs for s, how in zip(a.states, a.arrow, strict=True)]

    def grouped(table: pa.Table, plan: list[tuple[str, str, str]]) -> pa.Table:
        out = table.group_by(keys, use_threads=False).aggregate([(c, how) for c, how, _ in plan])
        return out.select([*keys, *(f"{c}_{how}" for c, how, _ in plan)]).rename_columns([*keys, *(s for _, _, s in plan)])

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        from pyspark.sql.pandas.types import to_arrow_schema

        target = to_arrow_schema(schema)
        held: pa.Table | None = None
        for batch in batches:
            if not batch.num_rows:
                continue
            part = grouped(pa.Table.from_batches([batch]), first).cast(target)
            held = part if held is None else grouped(pa.concat_tables([held, part]), again).cast(target)
            if held.num_rows >= max_groups:
                yield from held.to_batches()
                held = None
        if held is not None:
            yield from held.to_batches()

    return df.mapInArrow(run, schema)
