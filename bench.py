"""Headline queries at $BENCH_SF_DIR on local[$BENCH_CPUS]; prints one JSON line.

``queries`` holds mean seconds of $BENCH_RUNS runs after a warm-up run, ``measures`` copies per record
(counted on the rows), shuffled records and bytes, task seconds by phase, spill and busiest-over-mean
reducer load of each. ``--figures`` runs the larger study instead: every method, pivot and span on a
generated trace ($BENCH_ROWS rows, 2e7 by default), with combiners on and off, and prints a JSON line per
run, and per span the pivots that the advisor's rule and its cost model choose beside the best measured.
"""

from __future__ import annotations

import json
import os
import sys
import tempfile

from pyspark.sql import SparkSession

from tierfold.functions import aggregates as A
from tierfold.operators import rollup, route
from tierfold.plans import metrics
from tierfold.plans.advisor import choose_pivot
from tierfold.plans.costmodel import Stats
from tierfold.sources import io
from tierfold.sources import workloads as W

SF_DIR = os.environ.get("BENCH_SF_DIR", "/root/testdata/sf0.1")
CPUS = os.environ.get("BENCH_CPUS", "4")
RUNS = int(os.environ.get("BENCH_RUNS", "5"))


def session() -> SparkSession:
    spark = (
        SparkSession.builder.master(f"local[{CPUS}]")
        .config("spark.ui.enabled", "false")
        .config("spark.ui.showConsoleProgress", "false")
        .config("spark.sql.session.timeZone", "UTC")
        .config("spark.sql.shuffle.partitions", "8")
        .config("spark.sql.files.maxPartitionBytes", "2m")  # as many map tasks as a cluster would have per core
        .config("spark.driver.memory", "6g")
        .config("spark.checkpoint.dir", "file://" + tempfile.mkdtemp(prefix="bench-"))
        .getOrCreate()
    )
    spark.sparkContext.setLogLevel("ERROR")
    return spark


def plans(p_range) -> dict:
    out = {
        "rollup_native": lambda df, h, a: rollup.rollup_native(df, h, a),
        "fanout_on": lambda df, h, a: rollup.fanout(df, h, a, "catalyst"),
        "fanout_off": lambda df, h, a: rollup.fanout(df, h, a, "off"),
        "prefix_pass_off": lambda df, h, a: rollup.prefix_pass(df, h, a, "off"),
        "prefix_pass_on": lambda df, h, a: rollup.prefix_pass(df, h, a, "catalyst"),
        "prefix_pass_arrow": lambda df, h, a: rollup.prefix_pass(df, h, a, "arrow"),
    }
    for p in p_range:
        out[f"pivot_fanout_p{p}"] = lambda df, h, a, p=p: rollup.pivot_fanout(df, h, a, p)
        out[f"pivot_dual_p{p}"] = lambda df, h, a, p=p: rollup.pivot_dual(df, h, a, p)
        out[f"pivot_chain_p{p}"] = lambda df, h, a, p=p: rollup.pivot_chain(df, h, a, p)
    return out


def figure(name: str, plan, df, h, aggs) -> dict:
    mean, spread, m = metrics.repeated(lambda: plan(df, h, aggs), RUNS)
    method, _, p = name.partition("_p") if name.startswith("pivot") else (name.split("_o")[0].removesuffix("_arrow"), "", "")
    m.copies = metrics.replication(df, h, {"rollup_native": "fanout"}.get(method, method), int(p) if p else None)
    out = {"seconds": round(mean, 3), "deviation": round(spread, 3), "copies": round(m.copies, 4), "shuffle_records": m.shuffle_records, "shuffle_mb": round(m.shuffle_bytes / 1e6, 2), "task_seconds": round(m.task_seconds, 2)}
    out |= {f"{phase}_seconds": round(s, 2) for phase, s in m.phases.items()}
    return out | {"memory_spill_mb": round(m.memory_spill_bytes / 1e6, 1), "disk_spill_mb": round(m.disk_spill_bytes / 1e6, 1)}


def level_keys(df, h) -> list[int]:
    """The groups of every level, counted."""
    return [df.select(*h.cols(i)).distinct().count() if h.cols(i) else 1 for i in range(1, h.n + 1)]


def headline() -> None:
    spark = session()
    w = W.clock(40)
    df, h, aggs = w.frame(spark, SF_DIR), w.hierarchy(), [A.sum_("total", "qty")]
    rows = df.count()
    keys = level_keys(df, h)
    seconds, measures = {}, {}
    for name, plan in plans((2, 3, 5)).items():
        measures[name] = figure(name, plan, df, h, aggs)
        seconds[name] = measures[name]["seconds"]
    for name, other in (("geo_supplier_chain", W.GEO_SUPPLIER), ("events_chain", W.EVENTS)):
        frame = other.frame(spark, SF_DIR)
        measure = [A.sum_("total", next(iter(other.measures)))]
        mean, _, _ = metrics.repeated(lambda f=frame, o=other, a=measure: rollup.pivot_chain(f, o.hierarchy(), a, 3), RUNS)
        seconds[name] = round(mean, 3)
    load = metrics.balance(metrics.reducer_loads(route.route(df, list(h.cols(2)), 20)))
    print(json.dumps({"metric": "rollup_total_seconds", "value": round(sum(seconds.values()), 3), "unit": "sec", "queries": seconds, "sf": SF_DIR.rsplit("sf", 1)[-1], "rows": rows, "keys": keys, "balance_p2": round(load, 2), "measures": measures}))


def figures() -> None:
    spark = session()
    rows = int(float(os.environ.get("BENCH_ROWS", "2e7")))
    for years in (1, 10, 40):
        trace = io.write_and_read(io.trace(spark, rows, years))
        from tierfold.hierarchy import clock

        h, aggs = clock(), [A.sum_("total", "payload")]
        stats, seconds = Stats(rows, tuple(level_keys(trace, h))), {}
        for name, plan in plans(range(1, 8)).items():
            found = figure(name, plan, trace, h, aggs)
            seconds[name] = found["seconds"]
            print(json.dumps({"years": years, "rows": rows, "plan": name, **found}), flush=True)
        for method in ("pivot_fanout", "pivot_dual", "pivot_chain"):
            best = min(range(1, 8), key=lambda p, m=method: seconds[f"{m}_p{p}"])
            chosen = {mode: choose_pivot(stats, h, int(CPUS), method, mode=mode) for mode in ("rule", "cost")}
            costs = {mode: seconds[f"{method}_p{p}"] for mode, p in chosen.items()}
            print(json.dumps({"years": years, "method": method, "keys": stats.keys, "best_pivot": best, "best_seconds": seconds[f"{method}_p{best}"], **{f"{m}_pivot": p for m, p in chosen.items()}, **{f"{m}_seconds": s for m, s in costs.items()}}), flush=True)


if __name__ == "__main__":
    figures() if "--figures" in sys.argv else headline()
