"""Rollups over streams: updated levels, the two-round method on windows, sessions and late data."""

from __future__ import annotations

from pyspark.sql import DataFrame
from pyspark.sql import functions as F
from pyspark.sql import types as T

from tierfold.functions.aggregates import AggSpec
from tierfold.hierarchy import Hierarchy
from tierfold.operators import levels


def rollup_update(stream: DataFrame, h: Hierarchy, aggs: list[AggSpec]) -> DataFrame:
    """All levels of a stream, for update or complete mode: copies per level, one stateful aggregate."""
    lifted = stream.select(*h.columns, *(c for a in aggs for c in a.lifted()))
    spread = levels.fan_levels(lifted, h, list(range(1, h.n + 1)))
    grouped = spread.groupBy(*h.columns, "lvl", "gid").agg(*(c for a in aggs for c in a.initials()))
    return grouped.select(*h.columns, F.col("lvl").cast("int").alias("lvl"), "gid", *(a.result() for a in aggs))


def chain_hour_day(stream: DataFrame, time: str, value: str, late: str = "1 hour") -> tuple[DataFrame, DataFrame]:
    """Hourly sums, and daily sums made of the hourly ones: the chained method in append mode."""
    at = stream.select(F.col(time).cast("timestamp").alias("_at"), F.col(value).alias("_v")).withWatermark("_at", late)
    hours = at.groupBy(F.window("_at", "1 hour").alias("w")).agg(F.sum("_v").alias("total"), F.count("*").alias("n"))
    days = hours.groupBy(F.window(F.window_time("w"), "1 day").alias("d")).agg(F.sum("total").alias("total"), F.sum("n").alias("n"))
    return hours.select(F.col("w.start").alias("hour"), "total", "n"), days.select(F.col("d.start").alias("day"), "total", "n")


def sliding(stream: DataFrame, time: str, value: str, width: str = "2 hours", step: str = "1 hour", late: str = "1 hour") -> DataFrame:
    at = stream.select(F.col(time).cast("timestamp").alias("_at"), F.col(value).alias("_v")).withWatermark("_at", late)
    return at.groupBy(F.window("_at", width, step).alias("w")).agg(F.sum("_v").alias("total"), F.count("*").alias("n")).select(F.col("w.start").alias("start"), "total", "n")


def sessions(stream: DataFrame, time: str, key: str, gap: str = "30 minutes", late: str = "1 hour") -> DataFrame:
    at = stream.select(F.col(time).cast("timestamp").alias("_at"), key).withWatermark("_at", late)
    return at.groupBy(key, F.session_window("_at", gap).alias("w")).agg(F.count("*").alias("n")).select(key, F.col("w.start").alias("start"), F.col("w.end").alias("end"), "n")


def deduplicated(stream: DataFrame, time: str, keys: list[str], late: str = "1 hour") -> DataFrame:
    at = stream.withColumn(time, F.col(time).cast("timestamp")).withWatermark(time, late)
    return at.dropDuplicatesWithinWatermark(keys)


#: Micros since 1970 of the row that ends a bounded stream: later than any time that tables hold, 9999-12-31 too.
END_OF_TIME = 100_000 * 366 * 86_400 * 1_000_000


def ended(stream: DataFrame, time: str) -> DataFrame:
    """A bounded stream of files and a last row beyond all times, null elsewhere, for windows in append mode.

    The row moves the watermark past every window of the stream, so all are emitted; its own windows
    stay open, so no result holds it. Rows must come in a single trigger, as the row's batch may be the first.
    """
    from tierfold.sources.io import shared_path, write_and_read

    spark = stream.sparkSession
    at = F.timestamp_micros(F.lit(END_OF_TIME)).cast(stream.schema[time].dataType)
    path = shared_path(spark, "end")
    write_and_read(spark.range(1).select(at.alias(time)), path)
    last = spark.readStream.schema(T.StructType([stream.schema[time]])).parquet(path)
    return stream.unionByName(last, allowMissingColumns=True)


def running_totals(stream: DataFrame, key: str, value: str) -> DataFrame:
    """(key, n, total) so far, in custom state: two numbers a key, whatever comes; for update mode."""
    kept = stream.select(F.col(key).cast("string").alias(key), F.col(value).cast("long").alias("_v"))

    def fold(found: tuple, frames, state):
        import pandas as pd

        n, total = state.get if state.exists else (0, 0)
        for frame in frames:
            n, total = n + len(frame), total + int(frame["_v"].sum())
        state.update((n, total))
        yield pd.DataFrame({key: [found[0]], "n": [n], "total": [total]})

    return kept.groupBy(key).applyInPandasWithState(fold, f"{key} string, n long, total long", "n long, total long", "update", "NoTimeout")


def batch_sink(path: str, numbers: list[int]):
    """For foreachBatch: each batch as Parquet in a folder of its number, written over if it is repeated."""

    def write(batch: DataFrame, number: int) -> None:
        batch.write.mode("overwrite").parquet(f"{path}/batch={number}")
        numbers.append(number)

    return write


def drained(stream: DataFrame, name: str, mode: str) -> DataFrame:
    """Run a bounded stream to its end into Parquet in the shared folder: nothing gathers on the driver.

    Append and update modes return the rows of all batches, complete mode those of the last. In append
    mode windows come whole only of a stream that is ``ended`` and read in a single trigger.
    """
    from tierfold.sources.io import shared_path

    spark = stream.sparkSession
    path, numbers = shared_path(spark, name), []
    writer = stream.writeStream.foreachBatch(batch_sink(path, numbers)).outputMode(mode)
    writer.option("checkpointLocation", shared_path(spark, "stream")).trigger(availableNow=True).start().awaitTermination()
    if not numbers:
        return spark.createDataFrame([], stream.schema)
    last = [max(numbers)] if mode == "complete" else sorted(set(numbers))
    return spark.read.schema(stream.schema).parquet(*(f"{path}/batch={k}" for k in last))
