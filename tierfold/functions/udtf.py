"""Level copies for SQL users: one row in, a row per level out."""

from __future__ import annotations

from pyspark.sql import SparkSession
from pyspark.sql import functions as F


def register_levels(spark: SparkSession, name: str = "date_levels") -> None:
    """``name(year, month, day)`` gives (lvl, year, month, day) for the total, year, month and day."""

    class DateLevels:
        def eval(self, year: int, month: int, day: int):
            given = (year, month, day)
            for lvl in range(1, 5):
                yield (lvl, *given[: lvl - 1], *[None] * (4 - lvl))

    spark.udtf.register(name, F.udtf(DateLevels, returnType="lvl int, year int, month int, day int"))
