"""What a run did: time, task time, shuffled records and bytes, spill, phases; and reducer loads."""

from __future__ import annotations

import time
import uuid
from collections.abc import Callable
from dataclasses import dataclass, field
from statistics import mean, pstdev

from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from tierfold.hierarchy import Hierarchy
from tierfold.operators import levels


@dataclass
class RunMetrics:
    seconds: float = 0.0
    task_seconds: float = 0.0
    shuffle_records: int = 0
    shuffle_bytes: int = 0
    #: the same spills, as they were in memory and as they were written
    memory_spill_bytes: int = 0
    disk_spill_bytes: int = 0
    input_records: int = 0
    stages: int = 0
    #: task seconds of writing and fetching shuffles, and of the rest: in stages that read input only ("map"),
    #: that read and write shuffles ("middle"), and that end a job on a shuffle ("reduce")
    phases: dict[str, float] = field(default_factory=dict)
    #: records sent per input record before any combining, counted; None unless asked for
    copies: float | None = None
    #: accumulators open at once in an ordered pass; None for other plans
    open_groups: int | None = None


def measured(df: DataFrame) -> RunMetrics:
    """Run the plan into nowhere and read its stages' figures from the status store (no UI needed)."""
    sc = df.sparkSession.sparkContext
    group = f"tierfold-{uuid.uuid4().hex}"
    sc.setJobGroup(group, "measured")
    began = time.perf_counter()
    df.write.format("noop").mode("overwrite").save()
    out = RunMetrics(seconds=time.perf_counter() - began)
    jsc, jvm = sc._jsc.sc(), sc._jvm
    jsc.listenerBus().waitUntilEmpty(10_000)
    store = jsc.statusStore()
    ids = sorted({s for j in sc.statusTracker().getJobIdsForGroup(group) for s in (sc.statusTracker().getJobInfo(j).stageIds or [])})
    sc.setLocalProperty("spark.jobGroup.id", None)
    phases = {"map": 0.0, "shuffle": 0.0, "middle": 0.0, "reduce": 0.0}
    for i in ids:
        data = store.stageData(i, False, jvm.java.util.ArrayList(), False, sc._gateway.new_array(jvm.double, 0))
        for k in range(data.size()):
            s = data.apply(k)
            if s.status().toString() != "COMPLETE":
                continue
            out.stages += 1
            run = s.executorRunTime() / 1000
            out.task_seconds += run
            out.shuffle_records += s.shuffleWriteRecords()
            out.shuffle_bytes += s.shuffleWriteBytes()
            out.memory_spill_bytes += s.memoryBytesSpilled()
            out.disk_spill_bytes += s.diskBytesSpilled()
            out.input_records += s.inputRecords()
            moving = min(run, s.shuffleWriteTime() / 1e9 + s.shuffleFetchWaitTime() / 1e3)
            phases["shuffle"] += moving
            kind = "map" if not s.shuffleReadRecords() else "middle" if s.shuffleWriteRecords() else "reduce"
            phases[kind] += run - moving
    out.phases = phases
    return out


def repeated(make: Callable[[], DataFrame], runs: int = 5) -> tuple[float, float, RunMetrics]:
    """Mean and deviation of the seconds of ``runs`` runs after a warm-up; the last run's figures."""
    measured(make())
    found = [measured(make()) for _ in range(runs)]
    return mean(m.seconds for m in found), pstdev(m.seconds for m in found), found[-1]


def raw_replication(df: DataFrame, h: Hierarchy, copies: list[levels.Copy]) -> float:
    """Copies per record before combining, counted on the rows themselves."""
    n = df.count()
    return levels.routed_copies(df.select(*h.columns), h, copies, []).count() / n if n else 0.0


def replication(df: DataFrame, h: Hierarchy, method: str, p: int | None = None) -> float:
    """Records that travel per input record before combining, in all rounds, counted on the rows themselves."""
    from tierfold.operators.rollup import copies_of

    sent = raw_replication(df, h, copies_of(method, h, p))
    if method == "pivot_chain" and p is not None and p > 1:
        n = df.count()
        sent += df.select(*h.cols(p)).distinct().count() / n if n else 0.0
    return sent


def reducer_loads(routed: DataFrame) -> DataFrame:
    """(part, records) of the partitions that hold rows."""
    return routed.groupBy(F.spark_partition_id().alias("part")).agg(F.count("*").alias("records"))


def balance(loads: DataFrame) -> float:
    """Largest load over the mean of the loaded partitions; 1 is even."""
    r = loads.agg(F.max("records").alias("m"), F.avg("records").alias("a")).first()
    return float(r["m"] / r["a"]) if r["a"] else 0.0


def difference(a: DataFrame, b: DataFrame) -> DataFrame:
    """Rows of either that the other lacks, counted with their repeats; empty where both are equal."""
    return a.exceptAll(b).withColumn("side", F.lit("left")).unionByName(b.exceptAll(a).withColumn("side", F.lit("right")))


def relative_error(estimate: float, truth: float) -> float:
    return abs(estimate - truth) / abs(truth) if truth else float(estimate != truth)
