"""CUBE and arbitrary grouping sets through rollups: chains that cover the sets, each run as a hierarchy."""

from __future__ import annotations

from collections.abc import Callable
from dataclasses import replace
from itertools import combinations

from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from tierfold.functions.aggregates import AggSpec, HolisticAggregateError
from tierfold.hierarchy import Hierarchy
from tierfold.operators import rollup


def minimal_chains(sets: list[frozenset[str]]) -> list[list[frozenset[str]]]:
    """As few strictly nested chains as cover the sets: a maximum matching on strict inclusion."""
    sets = sorted(set(sets), key=lambda s: (len(s), sorted(s)))
    above = {a: [b for b in sets if a < b] for a in sets}
    next_of: dict[frozenset[str], frozenset[str]] = {}
    before: dict[frozenset[str], frozenset[str]] = {}

    def augment(a: frozenset[str], seen: set[frozenset[str]]) -> bool:
        for b in above[a]:
            if b not in seen:
                seen.add(b)
                if b not in before or augment(before[b], seen):
                    next_of[a], before[b] = b, a
                    return True
        return False

    for a in sets:
        augment(a, set())
    chains = []
    for a in sets:
        if a not in before:
            chain = [a]
            while chain[-1] in next_of:
                chain.append(next_of[chain[-1]])
            chains.append(chain)
    return chains


def over_states(a: AggSpec) -> AggSpec:
    """The same aggregate for a table that holds its states in place of raw values."""
    if a.merge is None:
        raise HolisticAggregateError(f"{a.name} is holistic: it has no states to start from")
    return replace(a, inputs=tuple(F.col(s) for s in a.states), initial=a.merge, arrow_first=())


def chained(df: DataFrame, h: Hierarchy, aggs: list[AggSpec], **options) -> DataFrame:
    """The default method of a chain of sets: two rounds, so that a total gets partial results only."""
    return rollup.pivot_chain(df, h, aggs, min(2, h.n), **options)


def grouping_sets_by_rollups(df: DataFrame, sets: list[set[str] | frozenset[str]], aggs: list[AggSpec], method: Callable = chained, columns: list[str] | None = None, **options) -> DataFrame:
    """columns, gid and aggregates of every set; each set is computed in exactly one chain.

    Where all aggregates can be merged, the table is read once: all chains start from one aggregate over
    the columns of all sets, whose exchange Spark reuses. Otherwise each chain reads the raw rows.
    """
    wanted = [frozenset(s) for s in sets]
    columns = columns or sorted({c for s in wanted for c in s})
    types = {f.name: f.dataType.simpleString() for f in df.schema.fields}
    if all(a.mergeable for a in aggs):
        lifted = df.select(*columns, *(c for a in aggs for c in a.lifted()))
        df = lifted.groupBy(*columns).agg(*(c for a in aggs for c in a.initials()))
        aggs = [over_states(a) for a in aggs]
    elif method is chained:
        method = rollup.fanout
    out = None
    for chain in minimal_chains(wanted):
        h = Hierarchy(((),)) if chain == [frozenset()] else Hierarchy.nested(*chain)
        done = method(df, h, aggs, **options)
        gid = F.lit(None).cast("long")
        for i, s in enumerate(chain, 1):
            bits = sum((c not in s) << (len(columns) - 1 - k) for k, c in enumerate(columns))
            gid = F.when(F.col("lvl") == i, F.lit(bits).cast("long")).otherwise(gid)
        part = done.select(*(F.col(c) if c in h.columns else F.lit(None).cast(types[c]).alias(c) for c in columns), gid.alias("gid"), *(a.name for a in aggs))
        out = part if out is None else out.unionByName(part)
    return out


def cube_by_rollups(df: DataFrame, dims: list[str], aggs: list[AggSpec], method: Callable = chained, **options) -> DataFrame:
    """All subsets of ``dims`` in the least number of rollups: the widest layer of the lattice."""
    subsets = [frozenset(c) for k in range(len(dims) + 1) for c in combinations(dims, k)]
    return grouping_sets_by_rollups(df, subsets, aggs, method, list(dims), **options)
