"""The worked example, walk-throughs, identities, plan shapes and refusals of the rollup methods."""

import itertools

import pytest
from pyspark.sql import functions as F

from tierfold.functions import aggregates as A
from tierfold.hierarchy import Hierarchy
from tierfold.operators import cascade, lattice, levels, rollup, route
from tierfold.operators.levels import Copy
from tierfold.plans import metrics

H = Hierarchy.of("year", "month", "day")
ROWS = [(2012, 3, 14, 1), (2012, 12, 5, 2), (2012, 12, 30, 3), (2013, 5, 24, 4)]
GOLDEN = {
    (2012, 3, 14, 4, 0, 1), (2012, 12, 5, 4, 0, 2), (2012, 12, 30, 4, 0, 3), (2013, 5, 24, 4, 0, 4), (2012, 3, None, 3, 1, 1), (2012, 12, None, 3, 1, 5),
    (2013, 5, None, 3, 1, 4), (2012, None, None, 2, 3, 6), (2013, None, None, 2, 3, 4), (None, None, None, 1, 7, 10),
}
SCHEMA = "year int, month int, day int, payload long"


@pytest.fixture(scope="module")
def example(spark):
    return spark.createDataFrame(ROWS, SCHEMA)


def total():
    return [A.sum_("total", "payload")]


def rows(df):
    out = [tuple(r) for r in df.collect()]
    assert len(out) == len(set(out))
    return set(out)


CASES = {
    "reference": lambda d: rollup.rollup_reference(d, H, total()),
    "native": lambda d: rollup.rollup_native(d, H, total()),
    "branches": lambda d: rollup.prefix_pass(d, H, total(), engine="branches"),
    "window": lambda d: rollup.prefix_pass(d, H, total(), engine="window"),
    "window combined": lambda d: rollup.prefix_pass(d, H, total(), combine="catalyst", engine="window"),
    "stream": lambda d: rollup.prefix_stream(d, H, [cascade.stream_sum("total", "payload")]),
    "multichain": lambda d: rollup.pivot_multichain(d, H, total(), [4, 3, 2]),
    "parquet": lambda d: rollup.pivot_chain(d, H, total(), 3, materialize="parquet"),
    "persist": lambda d: rollup.pivot_chain(d, H, total(), 2, materialize="persist"),
}
for _c in ("off", "auto", "coarse", "catalyst", "arrow"):
    CASES[f"fanout {_c}"] = lambda d, c=_c: rollup.fanout(d, H, total(), c)
    CASES[f"prefix {_c}"] = lambda d, c=_c: rollup.prefix_pass(d, H, total(), c)
    for _p in (1, 2, 3, 4):
        for _m in ("pivot_fanout", "pivot_dual", "pivot_chain"):
            CASES[f"{_m} {_p} {_c}"] = lambda d, m=_m, p=_p, c=_c: getattr(rollup, m)(d, H, total(), p, c)


@pytest.mark.parametrize("case", CASES)
def test_worked_example(example, case):
    assert rows(CASES[case](example)) == GOLDEN


def test_copies_of_the_first_record(spark):
    one = spark.createDataFrame(ROWS[:1], SCHEMA)
    level = lambda method, p=None: sorted(c.level for c in rollup.copies_of(method, H, p))
    assert level("fanout") == [1, 2, 3, 4]
    assert level("pivot_fanout", 3) == [1, 2, 4]
    assert level("pivot_dual", 3) == [2, 4]
    assert level("prefix_pass") == level("pivot_chain", 3) == [4]
    made = levels.routed_copies(one, H, rollup.copies_of("pivot_dual", H, 3), ["payload"])
    assert {tuple(r[c] for c in ("year", "month", "day")) for r in made.collect()} == {(2012, 3, 14), (2012, None, None)}
    fanned = levels.fan_levels(one, H, [1, 2, 3, 4]).collect()
    assert {(r["lvl"], r["gid"], r["day"]) for r in fanned} == {(1, 7, None), (2, 3, None), (3, 1, None), (4, 0, 14)}


def test_identities():
    assert rollup.copies_of("pivot_fanout", H, 1) == rollup.copies_of("prefix_pass", H)
    assert {c.level for c in rollup.copies_of("pivot_fanout", H, 4)} == {c.level for c in rollup.copies_of("fanout", H)}
    assert rollup.copies_of("pivot_dual", H, 2) == rollup.copies_of("pivot_fanout", H, 2)
    assert rollup.copies_of("pivot_dual", H, 1) == [Copy(4, (1, 2, 3, 4), 1)]


def test_null_keys_stay_apart_from_totals(spark, example):
    more = example.unionByName(spark.createDataFrame([(None, 3, 1, 5), (2012, None, 2, 6), (2012, 12, None, 7)], SCHEMA))
    want = rows(rollup.rollup_native(more, H, total()))
    assert (2012, None, None, 2, 3, 19) in want and (2012, None, None, 3, 1, 6) in want
    for name in ("fanout catalyst", "prefix off", "branches", "window", "stream", "pivot_fanout 3 off", "pivot_dual 3 arrow", "pivot_chain 3 off"):
        assert rows(CASES[name](more)) == want, name


def test_signs_and_null_measures(spark):
    df = spark.createDataFrame([(1, 1, 1, -3), (1, 1, 1, 0), (1, 1, 2, 4), (1, 2, 1, None), (1, 2, 1, None)], SCHEMA)
    aggs = [*total(), A.count("n"), A.count("some", "payload"), A.avg("mean", "payload"), A.min_("least", "payload"), A.max_("most", "payload")]
    want = rows(rollup.rollup_reference(df, H, aggs))
    assert (1, 2, None, 3, 1, None, 2, 0, None, None, None) in want
    for p, c in itertools.product((1, 3, 4), ("off", "catalyst", "arrow")):
        assert rows(rollup.pivot_dual(df, H, aggs, p, c)) == want


@pytest.mark.parametrize("case", [c for c in CASES if c not in ("reference", "stream")])
def test_empty_table_has_a_total(example, case):
    assert rows(CASES[case](example.limit(0))) == {(None, None, None, 1, 7, None)}


def test_empty_table_otherwise(example):
    none = example.limit(0)
    assert rows(rollup.pivot_chain(none, H, total(), 3, empty_total="spark")) == set()
    days = Hierarchy.of("year", "month", "day", grand_total=False)
    for method in (rollup.fanout, rollup.prefix_pass, lambda *a: rollup.pivot_dual(*a, 2)):
        assert rows(method(none, days, total())) == set()
    assert rows(rollup.fanout(none, H, [A.count("n")])) == {(None, None, None, 1, 7, 0)}


def test_single_levels(example):
    assert rows(rollup.prefix_pass(example, Hierarchy(((),)), total())) == {(1, 0, 10)}
    only = Hierarchy.of("year", grand_total=False)
    for p in (1,):
        assert rows(rollup.pivot_chain(example, only, total(), p)) == {(2012, 1, 0, 6), (2013, 1, 0, 4)}


def test_several_columns_in_a_level(example):
    h = Hierarchy.of("year", ("month", "day"))
    want = rows(rollup.rollup_native(example, h, total()))
    for method in (rollup.prefix_pass, lambda *a: rollup.pivot_dual(*a, 3), lambda *a: rollup.pivot_chain(*a, 2)):
        assert rows(method(example, h, total())) == want


def test_holistic(spark):
    df = spark.createDataFrame([(1, 1, 1, v) for v in (1, 1, 2, 9)] + [(1, 2, 1, v) for v in (5, 6)] + [(2, 1, 1, 7)], SCHEMA)
    aggs = [A.median("mid", "payload"), A.mode("often", "payload"), A.count_distinct("kinds", "payload")]
    want = rows(rollup.rollup_reference(df, H, aggs))
    assert {(1, 1, None, 3, 1, 1.5, 1, 3), (1, 2, None, 3, 1, 5.5, 5, 2), (2, 1, None, 3, 1, 7.0, 7, 1)} <= want
    for out in (rollup.prefix_pass(df, H, aggs), rollup.fanout(df, H, aggs), rollup.pivot_fanout(df, H, aggs, 3), rollup.pivot_dual(df, H, aggs, 3)):
        assert rows(out) == want
    hist = rollup.rollup_histogram(df, H, "payload", {"mid": lambda v, n: F.percentile(v, F.lit(0.5), n)})
    assert {tuple(r) for r in hist.collect()} == {r[:6] for r in want}
    with pytest.raises(A.HolisticAggregateError):
        rollup.pivot_chain(df, H, aggs, 2)
    with pytest.raises(A.HolisticAggregateError):
        rollup.prefix_pass(df, H, aggs, combine="catalyst")


def test_correlation(spark):
    df = spark.createDataFrame([(1, x, 2 * x, 1) for x in range(5)] + [(2, 3, x, 1) for x in range(4)] + [(3, 1, 1, 1)], "k int, x int, y int, w int")
    out = {r["k"]: r["r"] for r in rollup.pivot_chain(df, Hierarchy.of("k", grand_total=False), [A.corr("r", "x", "y")], 1).collect()}
    assert out[1] == pytest.approx(1.0) and out[2] is None and out[3] is None


@pytest.mark.parametrize("size", [1, 2, 7, 10_000])
def test_open_groups_survive_batches(spark, size):
    df = spark.range(2000).select((F.col("id") % 3).cast("int").alias("year"), (F.col("id") % 5).cast("int").alias("month"), (F.col("id") % 7).cast("int").alias("day"), F.col("id").alias("payload"))
    before = spark.conf.get("spark.sql.execution.arrow.maxRecordsPerBatch")
    spark.conf.set("spark.sql.execution.arrow.maxRecordsPerBatch", size)
    try:
        out = rows(rollup.prefix_stream(df, H, [cascade.stream_sum("total", "payload"), cascade.stream_count("n", "payload")]))
    finally:
        spark.conf.set("spark.sql.execution.arrow.maxRecordsPerBatch", before)
    assert out == rows(rollup.rollup_reference(df, H, [*total(), A.count("n", "payload")]))


def test_open_accumulators_are_bounded_by_levels():
    import pyarrow as pa

    rows = sorted((i % 3, i % 5, i % 7, i) for i in range(500))
    batches = [pa.RecordBatch.from_arrays([pa.array(c) for c in zip(*rows[k : k + 13])], ["year", "month", "day", "payload"]) for k in range(0, 500, 13)]
    stats = cascade.StreamStats()
    out = [r for rows_ in cascade.ordered_pass(iter(batches), ["year", "month", "day"], [0, 1, 2, 3], 1, [cascade.stream_sum("t", "payload")], stats, chunk=10) for r in rows_]
    assert stats.open_groups <= 4 and out[-1] == (None, None, None, 1, sum(range(500)))
    assert len(out) == len(set(out)) == 1 + 3 + 15 + 105


def _plan(df):
    return df._jdf.queryExecution().executedPlan().toString()


def test_plan_shapes(example):
    prefix = _plan(rollup.prefix_pass(example, H, total(), "off", empty_total="spark"))
    assert prefix.count("Exchange") == 1 and "Expand" not in prefix
    dual = _plan(rollup.pivot_dual(example, H, total(), 3, "off"))
    assert dual.count("Exchange") == 1
    fan = _plan(rollup.pivot_fanout(example, H, total(), 3, "off"))
    assert fan.count("Exchange") == 1
    assert _plan(rollup.pivot_dual(example, H, total(), 3, "catalyst")).count("Exchange") == 2
    assert _plan(rollup.fanout(example, H, total(), "catalyst")).count("Exchange") == 1
    assert _plan(rollup.pivot_dual(example, H, total(), 3, "arrow")).count("Exchange") == 1


def test_copies_apart_send_each_record_once(spark):
    """Only the finest copy travels row by row; the coarse ones send a row per key and task."""
    df = spark.range(20_000, numPartitions=4).select((F.col("id") % 3).cast("int").alias("year"), (F.col("id") % 12).cast("int").alias("month"), (F.col("id") % 28).cast("int").alias("day"), F.col("id").alias("payload"))
    for method, p in ((rollup.pivot_dual, 3), (rollup.pivot_dual, 4), (rollup.pivot_fanout, 3)):
        plan = method(df, H, total(), p)
        assert rows(plan) == rows(rollup.rollup_native(df, H, total()))
        sent = metrics.measured(method(df, H, total(), p)).shuffle_records
        assert 20_000 <= sent < 21_500, (method, p, sent)
    text = _plan(rollup.pivot_dual(df, H, total(), 3, empty_total="spark"))
    assert text.count("Exchange hashpartitioning(_r0") == 1 and "Expand" not in text


def test_scan_is_pruned(spark, sf_dir):
    from tierfold.sources import workloads as W

    plan = _plan(rollup.pivot_chain(W.LINEITEM.frame(spark, sf_dir), W.LINEITEM.hierarchy(), [A.sum_("total", "qty")], 3))
    assert "ReadSchema: struct<l_quantity:double,l_shipdate:timestamp_ntz>" in plan


def test_prefix_groups_share_a_partition(example):
    at = route.route(example, ["year", "month"], 8).select("year", "month", F.spark_partition_id().alias("p")).distinct()
    assert at.groupBy("year", "month").count().where("count > 1").isEmpty()
    assert metrics.reducer_loads(route.route(example, [], 8)).count() == 1


def test_replication_and_measures(example):
    assert metrics.raw_replication(example, H, rollup.copies_of("fanout", H)) == 4
    assert metrics.raw_replication(example, H, rollup.copies_of("pivot_fanout", H, 3)) == 3
    assert metrics.raw_replication(example, H, rollup.copies_of("pivot_dual", H, 4)) == 2
    assert metrics.raw_replication(example, H, rollup.copies_of("prefix_pass", H)) == 1
    m = metrics.measured(rollup.fanout(example, H, total(), "off"))
    assert m.shuffle_records == 17 and m.task_seconds >= 0 and m.stages >= 2  # 4 copies of 4 records and the identity row


    assert [metrics.replication(example, H, *a) for a in (("fanout",), ("pivot_dual", 3), ("pivot_chain", 3))] == [4, 2, 1.75]
    assert sum(m.phases.values()) == pytest.approx(m.task_seconds) and set(m.phases) == {"map", "shuffle", "middle", "reduce"}


def test_open_accumulators_of_a_spark_run(spark, example):
    watch = spark.sparkContext.accumulator(0, cascade.Largest())
    assert rows(rollup.prefix_stream(example, H, [cascade.stream_sum("total", "payload")], watch=watch)) == GOLDEN
    assert 1 <= watch.value <= 4


def test_subtree_pivots(spark, example, monkeypatch):
    heavy = spark.createDataFrame([(2012,)], "year int")
    assert rows(rollup.pivot_by_subtree(example, H, total(), 2, heavy)) == GOLDEN
    monkeypatch.setattr(rollup, "HEAVY_KEYS", 0)
    assert rows(rollup.pivot_by_subtree(example, H, total(), 2, heavy)) == GOLDEN
    assert rows(rollup.pivot_by_subtree(example, H, total(), 3, spark.createDataFrame([(2012, 12)], "year int, month int"))) == GOLDEN


def test_ranks_by_ranges(spark):
    df = spark.range(3000).select((F.col("id") % 4).alias("k"), F.when(F.col("id") % 5 > 0, F.col("id") * 7919 % 101).alias("v"), "id")
    got = {r["id"]: (r["rank_1"], r["rank_2"]) for r in rollup.rank_by_level(df, Hierarchy.of("k"), "v", ["id"]).collect()}
    data = {r["id"]: (r["k"], r["v"]) for r in df.collect()}
    for i in range(0, 3000, 97):
        k, v = data[i]
        below = [x for x in data.values() if v is not None and x[1] is not None and x[1] < v]
        assert got[i] == ((None, None) if v is None else (1 + len(below), 1 + sum(x[0] == k for x in below)))


def test_cube_and_sets(example):
    sets = [frozenset(c) for k in range(4) for c in itertools.combinations(("year", "month", "day"), k)]
    chains = lattice.minimal_chains(sets)
    assert len(chains) == 3 and sorted(map(sorted, itertools.chain(*chains))) == sorted(map(sorted, sets))
    cube = example.cube("year", "month", "day").agg(F.grouping_id().cast("long").alias("gid"), F.sum("payload").alias("total"))
    assert rows(lattice.cube_by_rollups(example, ["year", "month", "day"], total())) == rows(cube)
    assert rows(lattice.cube_by_rollups(example, ["year", "month", "day"], total(), rollup.prefix_pass)) == rows(cube)
    medians = example.cube("year", "month").agg(F.grouping_id().cast("long").alias("gid"), F.median("payload").alias("mid"))
    assert rows(lattice.cube_by_rollups(example, ["year", "month"], [A.median("mid", "payload")])) == rows(medians)


def test_marks_and_order(example):
    out = rollup.fanout(example, H, total())
    ordered = [r["total"] for r in levels.hierarchical_order(out, H).collect()]
    assert ordered == [1, 1, 2, 3, 5, 6, 4, 4, 4, 10]
    assert ("*", "*", "*", 1, 7, 10) in rows(levels.mark_all(out, H, "star"))


def test_refusals(example):
    with pytest.raises(ValueError):
        Hierarchy((("a",), ("b", "c")))
    with pytest.raises(ValueError):
        Hierarchy(((), ()))
    with pytest.raises(ValueError):
        rollup.pivot_dual(example, H, total(), 5)
    with pytest.raises(ValueError):
        rollup.fanout(example, Hierarchy.of("nowhere"), total())
    with pytest.raises(TypeError):
        rollup.fanout(example.withColumn("year", F.create_map("year", "month")), H, total())
    with pytest.raises(ValueError):
        rollup.fanout(example, H, total(), combine="sometimes")
