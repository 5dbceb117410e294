"""Sharding by longest processing time: equal texts stay together, shards get near equal bytes.

Groups of equal texts, largest first, go to the least loaded shard through a heap. Groups of the same
size are interchangeable, so the heap runs over the table of sizes and their counts, and whole rounds
of equal groups over evenly loaded shards are dealt at once. That table has at most sqrt(2 * bytes)
rows, since its sizes are distinct and sum to no more than the data. Each group then finds its shard
by its rank among the groups of its size. Ranks and slots are numbered in two levels: counts per
bucket, running sums of these, numbers within a bucket; no task gets a whole size or shard.

A group larger than a shard's fair part makes its shard that large: the law of bytes is then as near
equal as whole groups allow. Null text counts as empty. Repeated rows each get a slot of their own;
extra columns are ignored; an empty table gives no rows.
"""

from __future__ import annotations

import heapq
from collections.abc import Iterable

from pyspark.sql import DataFrame, SparkSession, Window
from pyspark.sql import functions as F

from tierfold.llm import common

SHARDS = 24
OVERHEAD = 8
BUCKETS = 256
PLAN = "group_bytes long, starts array<long>, deals array<array<int>>"


def schedule(sizes: Iterable[tuple[int, int]], shards: int = SHARDS) -> tuple[list[tuple[int, list[int], list[list[int]]]], list[int]]:
    """Longest processing time over (size, count) pairs, largest size first.

    For each size: ``starts`` and ``deals``; the group of rank r falls in the last start not above r,
    and gets that deal's shard number (r - start) modulo the deal's length. Also the final loads.
    """
    heap = [(0, s) for s in range(shards)]
    plan = []
    for size, count in sizes:
        starts: list[int] = []
        deals: list[list[int]] = []
        done, single = 0, False
        while done < count:
            rounds = 0
            if count - done > 1:
                order = sorted(heap)
                even = [x for x in order if x[0] <= order[0][0] + size]
                room = (order[len(even)][0] - even[-1][0]) // size if len(even) < shards else count
                rounds = min((count - done) // len(even), room)
            if rounds > 1:
                starts.append(done)
                deals.append([s for _, s in even])
                heap = [(load + rounds * size, s) for load, s in even] + order[len(even) :]
                heapq.heapify(heap)
                done += rounds * len(even)
                single = False
                continue
            load, s = heapq.heappop(heap)
            heapq.heappush(heap, (load + size, s))
            if single:
                deals[-1].append(s)
            else:
                starts.append(done)
                deals.append([s])
            done, single = done + 1, True
        plan.append((size, starts, deals))
    loads = [0] * shards
    for load, s in heap:
        loads[s] = load
    return plan, loads


def numbered(df: DataFrame, by: str, bucket: str, order: list[str], name: str) -> DataFrame:
    """A gapless number from 0 within each value of ``by``, in two levels over the buckets."""
    counts = df.groupBy(by, bucket).agg(F.count("*").alias("_n"))
    before = Window.partitionBy(by).orderBy(bucket).rowsBetween(Window.unboundedPreceding, -1)
    offsets = counts.select(F.col(by).alias("_by"), F.col(bucket).alias("_bucket"), F.coalesce(F.sum("_n").over(before), F.lit(0)).alias("_offset"))
    within = df.withColumn("_rank", F.row_number().over(Window.partitionBy(by, bucket).orderBy(*order)) - 1)
    joined = within.join(offsets, (F.col(by) == F.col("_by")) & (F.col(bucket) == F.col("_bucket")))
    return joined.withColumn(name, (F.col("_offset") + F.col("_rank")).cast("long")).drop("_by", "_bucket", "_offset", "_rank")


def assign(docs: DataFrame, shards: int = SHARDS) -> DataFrame:
    """Per row: doc_id, size, text_crc32, shard and slot."""
    spark = docs.sparkSession
    text = F.coalesce(F.col("text"), F.lit(""))
    rows = common.written(
        docs.select(
            F.col("doc_id").cast("long").alias("doc_id"),
            (F.octet_length(text) + OVERHEAD).cast("long").alias("size"),
            F.crc32(text.cast("binary")).alias("text_crc32"),
            F.unhex(F.md5(text.cast("binary"))).alias("key"),
            F.monotonically_increasing_id().alias("row"),
        ),
        "rows",
    )
    groups = common.written(
        rows.groupBy("key", "size").agg(F.count("*").alias("n")).select("key", "size", (F.col("n") * F.col("size")).alias("group_bytes"), F.pmod(F.xxhash64("key", "size"), F.lit(BUCKETS)).alias("bucket")),
        "groups",
    )
    sizes = groups.groupBy("group_bytes").count().orderBy(F.desc("group_bytes")).toArrow()
    plan, _ = schedule(zip(sizes.column(0).to_pylist(), sizes.column(1).to_pylist(), strict=True), shards)
    deals = spark.createDataFrame(plan, PLAN).withColumnRenamed("group_bytes", "of")
    ranked = numbered(groups, "group_bytes", "bucket", ["key", "size"], "rank").join(deals, F.col("group_bytes") == F.col("of"))
    step = F.size(F.filter("starts", lambda s: s <= F.col("rank"))) - 1
    deal = F.col("deals")[step]
    placed = ranked.select(F.col("key").alias("_key"), F.col("size").alias("_size"), deal[F.pmod(F.col("rank") - F.col("starts")[step], F.size(deal)).cast("int")].alias("shard"))
    sharded = common.written(rows.join(placed, (F.col("key") == F.col("_key")) & (F.col("size") == F.col("_size"))).select("doc_id", "size", "text_crc32", "shard", "row", F.pmod(F.xxhash64("row"), F.lit(BUCKETS)).alias("bucket")), "sharded")
    common.discard(rows)
    common.discard(groups)
    return numbered(sharded, "shard", "bucket", ["row"], "slot").select("doc_id", "size", "text_crc32", "shard", "slot")


def op6_sharding(spark: SparkSession, sf_dir: str) -> DataFrame:
    """All documents in 24 shards of near equal bytes."""
    placed = assign(common.table(spark, sf_dir, "documents", "doc_id", "text"))
    return placed.select("doc_id", "size", "text_crc32", F.lit("bytes").alias("law"), "shard", "slot", F.lit(None).cast("int").alias("grown_shard"))
