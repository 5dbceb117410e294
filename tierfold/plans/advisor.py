"""Which pivot, and which method: rules of experience, and a modelled cost."""

from __future__ import annotations

from dataclasses import dataclass, field

from pyspark.sql import DataFrame

from tierfold.functions.aggregates import AggSpec
from tierfold.hierarchy import Hierarchy
from tierfold.operators import rollup
from tierfold.plans.costmodel import Stats, replication_model, updates_model

#: A second round on one task with more rows than this is worth a warning.
ROUND_TWO_ROWS = 5_000_000
#: A prefix pass with a grand total puts all rows in one task; beyond this it is advised against.
ONE_TASK_ROWS = 50_000_000
#: Modelled costs, in units of one accumulator update: to move a record, and to start a second round.
MOVE, ROUND = 4.0, 2e5


def choose_pivot(stats: Stats, h: Hierarchy, reducers: int, method: str = "pivot_fanout", combine: bool = True, mode: str = "rule", skew: bool = False) -> int:
    """Rule: the coarsest level with more groups than reducers; with ``skew``, whose largest group is also
    no more than twice a fair share. Methods that pay little for a finer pivot go on from there while
    their coarse part stays small: ``pivot_dual`` to the middle of the levels whose combined coarse copy is
    no more than a reducer's fair share, ``pivot_chain`` to the finest level whose groups are no more
    than a twentieth of one. Without a combiner the hybrids that copy fall back to level 1. Mode "cost"
    takes the level of least modelled cost.
    """
    if not combine and method in ("pivot_fanout", "pivot_dual"):
        return 1
    if mode == "cost":
        return min(range(1, h.n + 1), key=lambda p: (modelled_cost(stats, method, p, reducers), p))
    if mode != "rule":
        raise ValueError("mode is rule or cost")
    coarsest = next((p for p in range(1, h.n + 1) if stats.keys[p - 1] > reducers and _fair(stats, p, reducers, skew)), h.n)
    share = stats.rows / reducers
    if method == "pivot_dual":
        light = [p for p in range(coarsest, h.n + 1) if p < 2 or reducers * stats.keys[p - 2] <= share]
        return (coarsest + max(light, default=coarsest) + 1) // 2
    if method == "pivot_chain":
        return max((p for p in range(coarsest, h.n + 1) if stats.keys[p - 1] * 20 <= share), default=coarsest)
    return coarsest


def _fair(stats: Stats, p: int, reducers: int, skew: bool) -> bool:
    """Whether the largest group of level p is known to be no more than twice a reducer's fair share."""
    return not skew or stats.largest is None or stats.largest[p - 1] * reducers <= 2 * max(1, stats.rows)


def modelled_cost(stats: Stats, method: str, p: int, reducers: int, map_tasks: int | None = None) -> float:
    """Time of the slowest path: the share of moving and updating a reducer gets, and a second round's start."""
    tasks = map_tasks or reducers
    keys, rows = stats.keys, stats.rows
    useful = max(1, min(reducers, keys[p - 1]))
    busiest = max(rows / useful, stats.largest[p - 1] if stats.largest else 0)
    fine = busiest * (1 + MOVE)
    made = updates_model(method, rows, keys, p) / max(1, tasks)
    coarse = 0.0
    if p > 1 and method == "pivot_fanout":
        coarse = sum(min(rows, tasks * keys[i]) for i in range(p - 1)) / max(1, min(reducers, sum(keys[: p - 1]))) * (1 + MOVE)
    elif p > 1 and method == "pivot_dual":
        coarse = min(rows, tasks * keys[p - 2]) * (1 + MOVE)
    elif p > 1 and method == "pivot_chain":
        coarse = keys[p - 1] * (1 + MOVE) + ROUND
    return made + fine + coarse


@dataclass(frozen=True)
class Plan:
    method: str
    pivot: int | None
    combine: str
    reasons: tuple[str, ...] = field(default=())
    warnings: tuple[str, ...] = field(default=())

    def run(self, df: DataFrame, h: Hierarchy, aggs: list[AggSpec], parts: int | None = None) -> DataFrame:
        args = {"combine": self.combine, "parts": parts}
        if self.method in ("fanout", "prefix_pass"):
            return getattr(rollup, self.method)(df, h, aggs, **args)
        return getattr(rollup, self.method)(df, h, aggs, self.pivot, **args)


def advise(stats: Stats, h: Hierarchy, aggs: list[AggSpec], reducers: int, objective: str = "runtime", busy: bool = False, combiner: bool = True, skew: bool = False) -> Plan:
    """A method and pivot for an objective: "runtime" or "work", on an idle or a busy cluster."""
    if objective not in ("runtime", "work"):
        raise ValueError("the objective is runtime or work")
    warnings: list[str] = []
    holistic = [a.name for a in aggs if not a.mergeable]
    if holistic or not combiner:
        why = f"{', '.join(holistic)} cannot be combined" if holistic else "there is no combiner, so copies would all travel"
        if h.grand_total and stats.rows > ONE_TASK_ROWS:
            warnings.append("the grand total puts all rows in one task; use a histogram or a sketch, or leave the total out")
        return Plan("prefix_pass", None, "off", (why, "each record then travels once"), tuple(warnings))
    if objective == "work":
        if h.grand_total and stats.rows > ONE_TASK_ROWS:
            p = choose_pivot(stats, h, reducers, "pivot_chain", skew=skew)
            return Plan("pivot_chain", p, "off", ("total work is nearly that of a prefix pass, without its single task",))
        return Plan("prefix_pass", None, "off", ("least total work: one copy, finer results reused",))
    if busy:
        p = choose_pivot(stats, h, reducers, "pivot_dual", skew=skew)
        return Plan("pivot_dual", p, "auto", ("a second round could wait for slots; two copies need one round",))
    p = choose_pivot(stats, h, reducers, "pivot_chain", skew=skew)
    if stats.keys[p - 1] > ROUND_TWO_ROWS:
        warnings.append(f"round 2 starts from {stats.keys[p - 1]} partial results in one task")
    return Plan("pivot_chain", p, "off", ("fastest where the second round can start at once", f"level {p} has {stats.keys[p - 1]} groups for {reducers} reducers"), tuple(warnings))


def expected_copies(plan: Plan, h: Hierarchy, stats: Stats) -> float:
    p = plan.pivot
    return replication_model(plan.method, h.n, p, stats.rows, stats.keys[p - 1] if p else None)
