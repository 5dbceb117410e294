"""Readers and writers around the rollups."""

from __future__ import annotations

import tempfile
import uuid

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F
from pyspark.sql import types as T

FORMATS = ("parquet", "csv", "json", "orc")
_scratch: list[str] = []


def read(spark: SparkSession, path: str, kind: str = "parquet", schema: T.StructType | str | None = None) -> DataFrame:
    if kind not in FORMATS:
        raise ValueError(f"kind is one of {FORMATS}")
    reader = spark.read.schema(schema) if schema else spark.read
    return (reader.option("header", True) if kind == "csv" else reader).format(kind).load(path)


def trace(spark: SparkSession, rows: int, years: int = 40, seed: int = 7) -> DataFrame:
    """A uniform event trace over ``years`` years: six time fields and a positive payload, from hashes of a range."""
    h = lambda k, m: F.pmod(F.xxhash64("id", F.lit(seed), F.lit(k)), F.lit(m)).cast("int")
    day = F.date_add(F.lit("1981-01-01").cast("date"), h(0, int(365.25 * years)))
    base = spark.range(rows).select("id", day.alias("_d"))
    return base.select(
        F.year("_d").alias("year"), F.month("_d").alias("month"), F.dayofmonth("_d").alias("day"), h(1, 24).alias("hour"), h(2, 60).alias("minute"), h(3, 60).alias("second"), (h(4, 1000) + 1).cast("long").alias("payload")
    )


def shared_path(spark: SparkSession, name: str) -> str:
    """A fresh path in the folder that the session names in spark.checkpoint.dir; a local session may lack it."""
    root = spark.sparkContext.getConf().get("spark.checkpoint.dir")
    if not root:
        if not spark.sparkContext.master.startswith("local") or spark.sparkContext.master.startswith("local-cluster"):
            raise RuntimeError("set spark.checkpoint.dir to a folder that driver and executors share")
        if not _scratch:
            _scratch.append("file://" + tempfile.mkdtemp(prefix="tierfold-"))
        root = _scratch[0]
    return f"{root.rstrip('/')}/{name}-{uuid.uuid4().hex}"


def write_and_read(df: DataFrame, path: str | None = None) -> DataFrame:
    """Parquet in the shared folder, read back: the boundary between two jobs."""
    path = path or shared_path(df.sparkSession, "boundary")
    df.write.parquet(path)
    return df.sparkSession.read.schema(df.schema).parquet(path)


def write_levels(result: DataFrame, path: str, kind: str = "parquet") -> None:
    """A rollup partitioned by level, so that readers of one level touch only its files."""
    result.write.partitionBy("lvl").format(kind).mode("overwrite").save(path)


def write_bucketed(df: DataFrame, name: str, prefix: list[str], buckets: int) -> None:
    """A table laid out by a prefix: recurring rollups routed by that prefix then need no exchange."""
    df.write.bucketBy(buckets, *prefix).sortBy(*prefix).format("parquet").mode("overwrite").saveAsTable(name)


def file_stream(spark: SparkSession, path: str, schema: T.StructType, files_per_trigger: int = 1) -> DataFrame:
    return spark.readStream.schema(schema).option("maxFilesPerTrigger", files_per_trigger).parquet(path)
