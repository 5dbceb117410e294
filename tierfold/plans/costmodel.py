"""Bounds on replication and parallelism, and what each method copies and updates. Pure arithmetic."""

from __future__ import annotations

from collections.abc import Mapping, Sequence
from dataclasses import dataclass
from math import prod

from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from tierfold.hierarchy import Hierarchy


@dataclass(frozen=True)
class Domain:
    """How many values each column can take; measure columns count too."""

    sizes: Mapping[str, int]

    @property
    def n_inputs(self) -> int:
        """All possible records: the product over every column."""
        return prod(self.sizes.values())

    def n_keys(self, h: Hierarchy, level: int) -> int:
        return prod(self.sizes[c] for c in h.cols(level))

    def keys(self, h: Hierarchy) -> list[int]:
        return [self.n_keys(h, i) for i in range(1, h.n + 1)]

    def n_outputs(self, h: Hierarchy, results: Sequence[int] | int = 1) -> int:
        """Possible outputs: keys times the values an aggregate can take, over all levels."""
        return sum(k * r for k, r in zip(self.keys(h), _per_level(results, h), strict=True))

    def coverage(self, q: int, h: Hierarchy, results: Sequence[int] | int = 1) -> int:
        """Outputs that a reducer with q inputs can cover."""
        return sum(r * (q * k // self.n_inputs) for k, r in zip(self.keys(h), _per_level(results, h), strict=True))

    def covers_all(self, loads: Sequence[int], h: Hierarchy, results: Sequence[int] | int = 1) -> bool:
        return sum(self.coverage(q, h, results) for q in loads) >= self.n_outputs(h, results)

    def replication(self, loads: Sequence[int]) -> float:
        return sum(loads) / self.n_inputs

    def min_reducer_input(self, h: Hierarchy) -> int:
        """What some reducer must receive for the coarsest level to be covered at all."""
        return -(-self.n_inputs // self.n_keys(h, 1))


def _per_level(results: Sequence[int] | int, h: Hierarchy) -> Sequence[int]:
    return [results] * h.n if isinstance(results, int) else results


REPLICATION_BOUND = 1


def replication_model(method: str, n: int, p: int | None = None, rows: int | None = None, n_p: int | None = None) -> float:
    """Copies per record before any combining."""
    if method == "fanout":
        return n
    if method == "prefix_pass":
        return 1
    if method == "pivot_fanout":
        return p
    if method == "pivot_dual":
        return 1 if p == 1 else 2
    if method == "pivot_chain":
        return 1 if p == 1 else 1 + n_p / rows
    raise ValueError(f"unknown method {method}")


def max_reducers(method: str, keys: Sequence[int], p: int | None = None) -> int:
    """Reducers that can share the work, from the number of keys per level, coarse to fine."""
    if method == "fanout":
        return sum(keys)
    if method == "prefix_pass":
        return keys[0]
    if method == "pivot_fanout":
        return keys[p - 1] + sum(keys[: p - 1])
    if method == "pivot_dual":
        return keys[p - 1] + (keys[0] if p > 1 else 0)
    if method == "pivot_chain":
        return keys[p - 1]
    raise ValueError(f"unknown method {method}")


def updates_model(method: str, rows: int, keys: Sequence[int], p: int | None = None) -> int:
    """Accumulator updates: copies are aggregated at each level anew, passes reuse the finer level."""
    n = len(keys)
    reuse = lambda low, high: sum(keys[i] for i in range(low, high))  # noqa: E731  groups of levels low + 1..high
    if method == "fanout":
        return n * rows
    if method == "prefix_pass":
        return rows + reuse(1, n)
    if method == "pivot_fanout":
        return rows + reuse(p, n) + (p - 1) * rows
    if method == "pivot_dual":
        return rows + reuse(p, n) + ((rows + reuse(1, p - 1)) if p > 1 else 0)
    if method == "pivot_chain":
        return rows + reuse(p, n) + reuse(1, p)
    raise ValueError(f"unknown method {method}")


def level_counts(df: DataFrame, h: Hierarchy) -> DataFrame:
    """(lvl, n_keys): the groups that occur at each level, from one aggregate at the finest level."""
    groups = df.select(*h.columns).groupBy(*h.columns).agg(F.count("*").alias("rows"))
    out = None
    for i in range(1, h.n + 1):
        one = groups.select(*h.cols(i)).distinct().agg(F.count("*").alias("n_keys")) if h.cols(i) else groups.limit(1).agg(F.count("*").alias("n_keys"))
        one = one.select(F.lit(i).alias("lvl"), "n_keys")
        out = one if out is None else out.unionByName(one)
    return out


@dataclass(frozen=True)
class Stats:
    """What the planner knows of a table: rows, keys per level, and the largest share of a level's key."""

    rows: int
    keys: tuple[int, ...]
    largest: tuple[int, ...] | None = None


def observed(df: DataFrame, h: Hierarchy, exact: bool = False, skew: bool = False) -> Stats:
    """Statistics in one pass of approximate distinct counts, or exactly; ``skew`` adds the largest groups."""
    if exact:
        counts = {r["lvl"]: r["n_keys"] for r in level_counts(df, h).collect()}
        rows, keys = df.count(), tuple(counts[i] for i in range(1, h.n + 1))
    else:
        marks = [F.approx_count_distinct(F.struct(*h.cols(i)), 0.02).alias(f"n{i}") for i in range(1, h.n + 1) if h.cols(i)]
        r = df.agg(F.count("*").alias("rows"), *marks).first()
        rows, keys = r["rows"], tuple(r[f"n{i}"] if h.cols(i) else min(1, r["rows"]) for i in range(1, h.n + 1))
    largest = None
    if skew:
        found = []
        for i in range(1, h.n + 1):
            top = df.groupBy(*h.cols(i)).count().agg(F.max("count")).first()[0] if h.cols(i) else rows
            found.append(top or 0)
        largest = tuple(found)
    return Stats(rows, keys, largest)
