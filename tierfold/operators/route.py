"""Routing by a prefix of the keys, and the order within partitions."""

from __future__ import annotations

from pyspark.sql import DataFrame, SparkSession

from tierfold.hierarchy import Hierarchy


def default_parts(spark: SparkSession) -> int:
    return int(spark.conf.get("spark.sql.shuffle.partitions"))


def route(df: DataFrame, columns: list[str], parts: int | None = None) -> DataFrame:
    """Hash by a prefix, which later aggregates on longer keys accept as it is; one partition without columns."""
    return df.repartition(parts or default_parts(df.sparkSession), *columns) if columns else df.repartition(1)


def order_keys(df: DataFrame, h: Hierarchy) -> DataFrame:
    return df.sortWithinPartitions(*h.columns)
