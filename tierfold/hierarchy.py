"""Nested grouping levels: level 1 is the coarsest, level n the finest."""

from __future__ import annotations

from dataclasses import dataclass

from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F
from pyspark.sql import types as T


@dataclass(frozen=True)
class Hierarchy:
    """Level i groups by the columns of ``levels[i - 1]``; each level strictly contains the one before."""

    levels: tuple[tuple[str, ...], ...]

    def __post_init__(self) -> None:
        if not self.levels:
            raise ValueError("a hierarchy needs a level")
        for coarse, fine in zip(self.levels, self.levels[1:]):
            if not set(coarse) < set(fine):
                raise ValueError(f"{fine} does not strictly contain {coarse}")
            if fine[: len(coarse)] != coarse:
                raise ValueError(f"{fine} does not begin with the columns of {coarse}")
        if len(set(self.columns)) != len(self.columns):
            raise ValueError("a column stands twice")

    @classmethod
    def of(cls, *steps: str | tuple[str, ...], grand_total: bool = True) -> Hierarchy:
        """From the columns that each level adds; with ``grand_total`` level 1 has no columns."""
        levels: list[tuple[str, ...]] = [()] if grand_total else []
        reach: tuple[str, ...] = ()
        for step in steps:
            reach += (step,) if isinstance(step, str) else tuple(step)
            levels.append(reach)
        return cls(tuple(levels))

    @classmethod
    def nested(cls, *sets: set[str] | frozenset[str]) -> Hierarchy:
        """From sets given in any column order, coarse to fine."""
        levels: list[tuple[str, ...]] = []
        reach: tuple[str, ...] = ()
        for i, s in enumerate(sets):
            if i and not set(reach) < set(s):
                raise ValueError(f"{sorted(s)} does not strictly contain {list(reach)}")
            reach += tuple(sorted(set(s) - set(reach)))
            levels.append(reach)
        return cls(tuple(levels))

    @property
    def n(self) -> int:
        return len(self.levels)

    @property
    def columns(self) -> tuple[str, ...]:
        return self.levels[-1]

    @property
    def grand_total(self) -> bool:
        return not self.levels[0]

    def cols(self, level: int) -> tuple[str, ...]:
        return self.levels[level - 1]

    def gid(self, level: int) -> int:
        """Bit per column, first column highest, set where the level aggregates it away."""
        kept, out = len(self.cols(level)), 0
        for i in range(len(self.columns)):
            out = out * 2 + (i >= kept)
        return out

    def gid_of(self, lvl: Column) -> Column:
        """The gid that belongs to a level column."""
        return F.array(*(F.lit(self.gid(i)).cast("long") for i in range(1, self.n + 1)))[lvl - 1]

    def check(self, df: DataFrame) -> None:
        known = {f.name: f.dataType for f in df.schema.fields}
        for c in self.columns:
            if c not in known:
                raise ValueError(f"unknown column {c}")
            if isinstance(known[c], T.MapType):
                raise TypeError(f"{c} is a map, which has no order and no equality to group by")

    def pivot(self, p: int) -> int:
        if not 1 <= p <= self.n:
            raise ValueError(f"the pivot must lie in 1..{self.n}")
        return p


def clock(*, grand_total: bool = True) -> Hierarchy:
    return Hierarchy.of("year", "month", "day", "hour", "minute", "second", grand_total=grand_total)


def days(*, grand_total: bool = True) -> Hierarchy:
    return Hierarchy.of("year", "month", "day", grand_total=grand_total)
