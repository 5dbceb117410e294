"""A SQL-like entry: options in, a rollup out. No user string becomes part of a statement."""

from __future__ import annotations

from pyspark.sql import DataFrame, SparkSession

from tierfold.functions import aggregates as A
from tierfold.hierarchy import Hierarchy
from tierfold.operators import rollup
from tierfold.plans.advisor import advise
from tierfold.plans.costmodel import observed

FUNCTIONS = {"sum": A.sum_, "min": A.min_, "max": A.max_, "avg": A.avg, "count": A.count, "median": A.median, "mode": A.mode, "count_distinct": A.count_distinct}


def rollup_sql(spark: SparkSession, table: str, by: list[str | tuple[str, ...]], aggregates: dict[str, tuple[str, str]], method: str = "advised", pivot: int | None = None, grand_total: bool = True, view: str | None = None, reducers: int | None = None) -> DataFrame:
    """Roll up a table or view. ``aggregates`` maps result names to (function, column)."""
    df = spark.table(table)
    h = Hierarchy.of(*by, grand_total=grand_total)
    h.check(df)
    for name, (function, column) in aggregates.items():
        if function not in FUNCTIONS:
            raise ValueError(f"{function} is none of {sorted(FUNCTIONS)}")
        if column not in df.columns:
            raise ValueError(f"unknown column {column}")
        if name in df.columns and name in h.columns:
            raise ValueError(f"{name} names both a key and a result")
    aggs = [FUNCTIONS[f](name, column) for name, (f, column) in aggregates.items()]
    if method == "advised":
        stats = observed(df, h)
        out = advise(stats, h, aggs, reducers or int(spark.conf.get("spark.sql.shuffle.partitions"))).run(df, h, aggs)
    elif method in ("fanout", "prefix_pass"):
        out = getattr(rollup, method)(df, h, aggs)
    elif method in rollup.METHODS:
        out = getattr(rollup, method)(df, h, aggs, pivot or 1)
    else:
        raise ValueError(f"method is advised or one of {rollup.METHODS}")
    if view:
        out.createOrReplaceTempView(view)
    return out
