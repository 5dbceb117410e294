"""Aggregates as states: ``initial`` over raw values, ``merge`` over states, ``finish`` to a result.

Distributive and algebraic aggregates have states of constant size and can be merged; holistic ones
cannot. Every ``initial`` ignores null inputs, so a row of nulls changes no group it falls into: that
row carries the grand total of an empty table.
"""

from __future__ import annotations

from collections.abc import Callable
from dataclasses import dataclass, field

from pyspark.sql import Column
from pyspark.sql import functions as F

DISTRIBUTIVE, ALGEBRAIC, HOLISTIC = "distributive", "algebraic", "holistic"


class HolisticAggregateError(TypeError):
    """A method that merges partial results was asked for a holistic aggregate."""


@dataclass(frozen=True)
class AggSpec:
    name: str
    kind: str
    inputs: tuple[Column, ...]
    #: aggregates over the lifted inputs, one per state
    initial: Callable[[list[Column]], list[Column]]
    #: aggregates over the states; None for holistic
    merge: Callable[[list[Column]], list[Column]] | None
    finish: Callable[[list[Column]], Column]
    n_states: int = 1
    #: per state, "sum", "min" or "max" if Arrow and the ordered pass can merge it by that alone
    arrow: tuple[str, ...] | None = None
    #: per state, "sum", "count", "min" or "max" of which input
    arrow_first: tuple[tuple[str, int], ...] = field(default=())

    @property
    def mergeable(self) -> bool:
        return self.merge is not None

    @property
    def values(self) -> list[str]:
        return [f"_v_{self.name}_{i}" for i in range(len(self.inputs))]

    @property
    def states(self) -> list[str]:
        return [f"_s_{self.name}_{i}" for i in range(self.n_states)]

    def lifted(self) -> list[Column]:
        return [c.alias(v) for c, v in zip(self.inputs, self.values, strict=True)]

    def initials(self) -> list[Column]:
        return [c.alias(s) for c, s in zip(self.initial([F.col(v) for v in self.values]), self.states, strict=True)]

    def merges(self) -> list[Column]:
        if self.merge is None:
            raise HolisticAggregateError(f"{self.name} is holistic: its partial results cannot be merged")
        return [c.alias(s) for c, s in zip(self.merge([F.col(s) for s in self.states]), self.states, strict=True)]

    def result(self) -> Column:
        return self.finish([F.col(s) for s in self.states]).alias(self.name)


def _col(c: str | Column) -> Column:
    return F.col(c) if isinstance(c, str) else c


def _same(x: list[Column]) -> Column:
    return x[0]


def _simple(name: str, column: str | Column, how: str) -> AggSpec:
    f = getattr(F, how)
    return AggSpec(name, DISTRIBUTIVE, (_col(column),), lambda v: [f(v[0])], lambda s: [f(s[0])], _same, arrow=(how,), arrow_first=((how, 0),))


def sum_(name: str, column: str | Column, wide: bool = False, scale: int = 0) -> AggSpec:
    """SUM; ``wide`` keeps the state in DECIMAL(38, scale) so that sums over 100 TB do not overflow."""
    if not wide:
        return _simple(name, column, "sum")
    return AggSpec(name, DISTRIBUTIVE, (_col(column).cast(f"decimal(28,{scale})"),), lambda v: [F.sum(v[0]).cast(f"decimal(38,{scale})")], lambda s: [F.sum(s[0]).cast(f"decimal(38,{scale})")], _same)


def min_(name: str, column: str | Column) -> AggSpec:
    return _simple(name, column, "min")


def max_(name: str, column: str | Column) -> AggSpec:
    return _simple(name, column, "max")


def count(name: str, column: str | Column | None = None) -> AggSpec:
    """COUNT(*) without a column, else of the column's non-null values."""
    value = F.lit(1) if column is None else F.when(_col(column).isNotNull(), 1)
    return AggSpec(name, DISTRIBUTIVE, (value,), lambda v: [F.count(v[0])], lambda s: [F.sum(s[0])], lambda s: F.coalesce(s[0], F.lit(0)).cast("long"), arrow=("sum",), arrow_first=(("count", 0),))


def avg(name: str, column: str | Column) -> AggSpec:
    c = _col(column)
    return AggSpec(
        name, ALGEBRAIC, (c,), lambda v: [F.sum(v[0]), F.count(v[0])], lambda s: [F.sum(s[0]), F.sum(s[1])],
        lambda s: s[0].cast("double") / F.nullif(s[1], F.lit(0)).cast("double"), 2, ("sum", "sum"), (("sum", 0), ("count", 0)),
    )


def fixed_point(c: Column, scale: int) -> Column:
    """The value as decimal(18, scale), whose squares and sums are exact; an error where it has more digits.

    A double counts as the decimal that it is as near to as doubles can be.
    """
    d = c.cast(f"decimal(18,{scale})")
    near = F.abs(c.cast("double") - d.cast("double")) <= F.abs(c.cast("double")) * 4e-15
    wrong = F.raise_error(F.concat(F.lit("not exact at scale "), F.lit(str(scale)), F.lit(": "), c.cast("string")))
    return F.when(c.isNull() | near, d).otherwise(wrong.cast(f"decimal(18,{scale})"))


def _measure(c: Column, scale: int | None, about: float) -> Column:
    return c.cast("double") - F.lit(float(about)) if scale is None else fixed_point(c, scale)


def _spread(n: Column, total: Column, squares: Column) -> Column:
    """The sum of squared deviations, zero where it is no more than what doubles leave of the cancellation."""
    ss = squares - total * total / n
    return F.when(ss > squares * 1e-14, ss).otherwise(0.0)


def moments(name: str, column: str | Column, what: str = "var_pop", scale: int | None = None, about: float = 0.0) -> AggSpec:
    """var_pop, var_samp, stddev_pop or stddev_samp from (n, sum, sum of squares).

    With ``scale`` sums are exact decimals of that many places (0 for integers), and a value of more
    places is an error. Without, they are doubles of the distance from ``about``, which should be near
    the mean where the mean is large beside the deviation.
    """

    def finish(s: list[Column]) -> Column:
        n, total, squares = (x.cast("double") for x in s)
        n = F.nullif(n, F.lit(0.0))
        out = _spread(n, total, squares) / F.nullif(n - (1 if what.endswith("samp") else 0), F.lit(0.0))
        return F.sqrt(out) if what.startswith("stddev") else out

    return AggSpec(name, ALGEBRAIC, (_measure(_col(column), scale, about),), lambda v: [F.count(v[0]), F.sum(v[0]), F.sum(v[0] * v[0])], lambda s: [F.sum(x) for x in s], finish, 3)


def _pairwise(x: str | Column, y: str | Column, scale: int | None, about: tuple[float, float]) -> tuple[Column, Column]:
    a, b = _col(x), _col(y)
    both = a.isNotNull() & b.isNotNull()
    return F.when(both, _measure(a, scale, about[0])), F.when(both, _measure(b, scale, about[1]))


def covar_pop(name: str, x: str | Column, y: str | Column, scale: int | None = None, about: tuple[float, float] = (0.0, 0.0)) -> AggSpec:
    """The covariance of the pairs without nulls; ``scale`` and ``about`` as in ``moments``."""

    def finish(s: list[Column]) -> Column:
        n = F.nullif(s[0], F.lit(0)).cast("double")
        return (s[3].cast("double") - s[1].cast("double") * s[2].cast("double") / n) / n

    inputs = _pairwise(x, y, scale, about)
    return AggSpec(name, ALGEBRAIC, inputs, lambda v: [F.count(v[0]), F.sum(v[0]), F.sum(v[1]), F.sum(v[0] * v[1])], lambda s: [F.sum(c) for c in s], finish, 4)


def corr(name: str, x: str | Column, y: str | Column, scale: int | None = None, about: tuple[float, float] = (0.0, 0.0)) -> AggSpec:
    """Pearson's coefficient within [-1, 1]; null where either has no variance; ``scale`` and ``about`` as in ``moments``."""

    def finish(s: list[Column]) -> Column:
        n, sx, sy, sxx, syy, sxy = (c.cast("double") for c in s)
        n = F.nullif(n, F.lit(0.0))
        both = F.sqrt(_spread(n, sx, sxx)) * F.sqrt(_spread(n, sy, syy))
        r = (sxy - sx * sy / n) / F.nullif(both, F.lit(0.0))
        return F.when(r.isNotNull(), F.greatest(F.lit(-1.0), F.least(F.lit(1.0), r)))

    return AggSpec(
        name, ALGEBRAIC, _pairwise(x, y, scale, about),
        lambda v: [F.count(v[0]), F.sum(v[0]), F.sum(v[1]), F.sum(v[0] * v[0]), F.sum(v[1] * v[1]), F.sum(v[0] * v[1])], lambda s: [F.sum(c) for c in s], finish, 6,
    )


def bool_and(name: str, column: str | Column) -> AggSpec:
    return _simple(name, column, "min")


def bool_or(name: str, column: str | Column) -> AggSpec:
    return _simple(name, column, "max")


def _by(name: str, column: str | Column, order: str | Column, f: Callable) -> AggSpec:
    pair = F.when(_col(order).isNotNull(), F.struct(_col(order).alias("o"), _col(column).alias("v")))
    return AggSpec(name, ALGEBRAIC, (pair,), lambda v: [f(v[0])], lambda s: [f(s[0])], lambda s: s[0]["v"])


def min_by(name: str, column: str | Column, order: str | Column) -> AggSpec:
    return _by(name, column, order, F.min)


def max_by(name: str, column: str | Column, order: str | Column) -> AggSpec:
    return _by(name, column, order, F.max)


def vector_sum(name: str, column: str, width: int) -> AggSpec:
    """Element-wise sum of arrays of a fixed width: a state per element."""
    return AggSpec(name, ALGEBRAIC, tuple(F.get(F.col(column), i).cast("double") for i in range(width)), lambda v: [F.sum(x) for x in v], lambda s: [F.sum(x) for x in s], lambda s: F.array(*s), width)


def rank_of(name: str, column: str | Column, value: int) -> AggSpec:
    """Rank that a constant would have in the group: one more than the smaller values."""
    below = F.when(_col(column) < value, 1)
    return AggSpec(name, ALGEBRAIC, (below,), lambda v: [F.count(v[0])], lambda s: [F.sum(s[0])], lambda s: (F.coalesce(s[0], F.lit(0)) + 1).cast("long"), arrow=("sum",), arrow_first=(("count", 0),))


def approx_distinct(name: str, column: str | Column) -> AggSpec:
    """HyperLogLog sketches as states: a holistic question answered in constant space."""
    return AggSpec(name, ALGEBRAIC, (_col(column),), lambda v: [F.hll_sketch_agg(v[0])], lambda s: [F.hll_union_agg(s[0])], lambda s: F.coalesce(F.hll_sketch_estimate(s[0]), F.lit(0)).cast("long"))


def approx_median(name: str, column: str | Column) -> AggSpec:
    """Quantile sketches as states."""
    return AggSpec(
        name, ALGEBRAIC, (_col(column).cast("double"),), lambda v: [F.kll_sketch_agg_double(v[0])], lambda s: [F.kll_merge_agg_double(s[0])], lambda s: F.kll_sketch_get_quantile_double(s[0], F.lit(0.5))
    )


def median(name: str, column: str | Column) -> AggSpec:
    return AggSpec(name, HOLISTIC, (_col(column),), lambda v: [F.median(v[0])], None, _same)


def percentile(name: str, column: str | Column, p: float) -> AggSpec:
    return AggSpec(name, HOLISTIC, (_col(column),), lambda v: [F.percentile(v[0], F.lit(p))], None, _same)


def mode(name: str, column: str | Column) -> AggSpec:
    """The most frequent value, of several the smallest."""
    return AggSpec(name, HOLISTIC, (_col(column),), lambda v: [F.mode(v[0], True)], None, _same)


def count_distinct(name: str, column: str | Column) -> AggSpec:
    return AggSpec(name, HOLISTIC, (_col(column),), lambda v: [F.count_distinct(v[0])], None, _same)


def custom(name: str, kind: str, inputs: list[Column], initial: Callable, merge: Callable | None, finish: Callable, n_states: int) -> AggSpec:
    """A user's own aggregate, built of column expressions."""
    if kind not in (DISTRIBUTIVE, ALGEBRAIC, HOLISTIC) or (kind == HOLISTIC) != (merge is None):
        raise ValueError("a holistic aggregate has no merge, the other kinds have one")
    return AggSpec(name, kind, tuple(inputs), initial, merge, finish, n_states)
