"""Copies of records at several levels, and the marks of aggregated columns."""

from __future__ import annotations

from dataclasses import dataclass

from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

from tierfold.hierarchy import Hierarchy

SIDE, IDENTITY = "_side", "_identity"


@dataclass(frozen=True)
class Copy:
    """One copy of each record: its level, the levels computed from it, and the level it is routed by."""

    level: int
    covers: tuple[int, ...]
    route: int


def route_names(h: Hierarchy, copies: list[Copy]) -> list[str]:
    return [f"_r{i}" for i in range(max(len(h.cols(c.route)) for c in copies))]


def _types(df: DataFrame) -> dict[str, str]:
    return {f.name: f.dataType.simpleString() for f in df.schema.fields}


def masked(df: DataFrame, h: Hierarchy, level: int) -> list[Column]:
    """The hierarchy's columns with those that the level lacks set to null."""
    types, kept = _types(df), set(h.cols(level))
    return [F.col(c).alias(c) if c in kept else F.lit(None).cast(types[c]).alias(c) for c in h.columns]


def masked_like(df: DataFrame, like: DataFrame, h: Hierarchy, kept: list[str]) -> list[Column]:
    """The hierarchy's columns of ``df`` if ``kept``, else null in the type they have in ``like``."""
    types = _types(like)
    return [F.col(c) if c in kept else F.lit(None).cast(types[c]).alias(c) for c in h.columns]


def fan_levels(df: DataFrame, h: Hierarchy, levels: list[int]) -> DataFrame:
    """Each record once per level, with lvl and gid; only the levels asked for are made."""
    rest = [c for c in df.columns if c not in h.columns]
    copies = [F.struct(*masked(df, h, i), F.lit(i).alias("lvl"), F.lit(h.gid(i)).cast("long").alias("gid")) for i in levels]
    return df.select(*(F.col(c) for c in rest), F.inline(F.array(*copies))).select(*h.columns, "lvl", "gid", *rest)


def routed_copies(df: DataFrame, h: Hierarchy, copies: list[Copy], payload: list[str]) -> DataFrame:
    """Copies with their side and route columns. A single copy is a projection; more are exploded."""
    types, names = _types(df), route_names(h, copies)

    def route(c: Copy) -> list[Column]:
        cols = h.cols(c.route)
        return [F.col(cols[i]).alias(r) if i < len(cols) else F.lit(None).cast(types[h.columns[i]]).alias(r) for i, r in enumerate(names)]

    if len(copies) == 1:
        return df.select(F.lit(0).alias(SIDE), F.lit(False).alias(IDENTITY), *route(copies[0]), *masked(df, h, copies[0].level), *payload)
    made = [F.struct(F.lit(k).alias(SIDE), *route(c), *masked(df, h, c.level)) for k, c in enumerate(copies)]
    return df.select(*payload, F.inline(F.array(*made))).select(SIDE, F.lit(False).alias(IDENTITY), *names, *h.columns, *payload)


def identity_row(like: DataFrame, side: int) -> DataFrame:
    """One row of nulls on a side; it makes the grand total exist and changes nothing in it."""
    types = _types(like)
    fixed = {SIDE: F.lit(side), IDENTITY: F.lit(True)}
    return like.sparkSession.range(1, numPartitions=1).select(*(fixed.get(c, F.lit(None).cast(types[c])).alias(c) for c in like.columns))


def mark_all(df: DataFrame, h: Hierarchy, style: str = "null") -> DataFrame:
    """Aggregated-away columns as null (told from null data by gid), or as ``*`` in strings for display."""
    if style == "null":
        return df
    bits = [F.col("gid").bitwiseAND(1 << (len(h.columns) - 1 - i)) != 0 for i in range(len(h.columns))]
    shown = {c: F.when(b, F.lit("*")).otherwise(F.coalesce(F.col(c).cast("string"), F.lit("NULL"))) for c, b in zip(h.columns, bits, strict=True)}
    return df.withColumns(shown)


def hierarchical_order(df: DataFrame, h: Hierarchy) -> DataFrame:
    """Children before their total, as a report prints them."""
    keys: list[Column] = []
    for i, c in enumerate(h.columns):
        keys += [F.col("gid").bitwiseAND(1 << (len(h.columns) - 1 - i)), F.col(c).asc_nulls_first()]
    return df.orderBy(*keys)
