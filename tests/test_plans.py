"""Cost model on a hand-computed domain, pivot rules, advice, aggregates' laws, sketches, streams, I/O."""

import numpy as np
import pytest
from pyspark.sql import functions as F

from tierfold.functions import aggregates as A
from tierfold.hierarchy import Hierarchy, clock
from tierfold.operators import rollup
from tierfold.plans import metrics
from tierfold.plans.advisor import advise, choose_pivot
from tierfold.plans.costmodel import Domain, Stats, max_reducers, observed, replication_model, updates_model
from tierfold.sources import io
from tierfold.sql import rollup_sql
from tierfold.streaming import rollups as S

H3 = Hierarchy.of("a", "b", "c")
DOMAIN = Domain({"a": 2, "b": 3, "c": 4, "m": 10})


def test_domain():
    assert DOMAIN.n_inputs == 240 and DOMAIN.keys(H3) == [1, 2, 6, 24]
    assert [DOMAIN.coverage(q, H3) for q in (240, 239, 10, 9)] == [33, 29, 1, 0]
    assert DOMAIN.n_outputs(H3) == 33 and DOMAIN.covers_all([240], H3) and not DOMAIN.covers_all([120, 120], H3)
    assert DOMAIN.min_reducer_input(H3) == 240 and DOMAIN.replication([240, 240]) == 2
    assert DOMAIN.min_reducer_input(Hierarchy.of("a", "b", grand_total=False)) == 120


def test_models():
    keys = [1, 40, 480]
    assert [replication_model(m, 3, 2, 1000, 40) for m in rollup.METHODS] == [3, 1, 2, 2, 1.04]
    assert [max_reducers(m, keys, 2) for m in rollup.METHODS] == [521, 1, 41, 41, 40]
    assert updates_model("fanout", 1000, keys) == 3000 and updates_model("prefix_pass", 1000, keys) == 1000 + 480 + 40
    assert updates_model("pivot_chain", 1000, keys, 2) == updates_model("prefix_pass", 1000, keys)


def _stats(years):
    days = round(365.25 * years)
    return Stats(10**9, (1, years, 12 * years, days, 24 * days, 1440 * days, 10**9))


def test_pivot_rule():
    h = clock()
    assert [choose_pivot(_stats(y), h, 20) for y in (40, 10, 1)] == [2, 3, 4]
    assert choose_pivot(_stats(40), h, 20, combine=False) == 1
    skewed = Stats(10**6, (1, 40, 480, 14640, 10**5, 10**6, 10**6), (10**6, 400_000, 40_000, 2_000, 200, 20, 2))
    assert choose_pivot(skewed, h, 20, skew=True) == 3
    # the methods' own ranges: the middle for two copies, finer for two rounds while the second stays small
    big = Stats(1_500_000_000, (1, 40, 480, 14_610, 350_640, 21_038_400, 800_000_000))
    assert [choose_pivot(big, h, 20, m) for m in ("pivot_fanout", "pivot_dual", "pivot_chain")] == [2, 4, 5]
    assert choose_pivot(Stats(1000, (1, 4, 9, 9, 9, 9, 9)), h, 20, "pivot_chain") == 7
    assert 2 <= choose_pivot(_stats(40), h, 20, "pivot_chain", mode="cost") <= 4


def test_advice(spark):  # columns need a session
    h, total = clock(), [A.sum_("t", "x")]
    assert advise(_stats(40), h, total, 20).method == "pivot_chain"
    assert advise(_stats(40), h, total, 20, busy=True).method == "pivot_dual"
    assert advise(Stats(1000, (1, 4, 9, 9, 9, 9, 9)), h, total, 20, "work").method == "prefix_pass"
    plan = advise(_stats(40), h, [A.median("m", "x")], 20)
    assert plan.method == "prefix_pass" and plan.warnings
    assert advise(_stats(40), h, total, 20, combiner=False).method == "prefix_pass"


def test_observed(spark):
    df = spark.range(1000).select((F.col("id") % 2).alias("a"), (F.col("id") % 6).alias("b"), (F.col("id") % 24).alias("c"))
    assert observed(df, H3, exact=True).keys == (1, 2, 6, 24)
    s = observed(df, H3, skew=True)
    assert s.rows == 1000 and s.keys == (1, 2, 6, 24) and s.largest[:2] == (1000, 500)


def test_merge_laws(spark):
    df = spark.range(200).select((F.col("id") % 4).alias("k"), (F.col("id") * 7 % 31).alias("x"), (F.col("id") * 3 % 17).alias("y"))
    h = Hierarchy.of("k")
    for spec in (A.moments("v", "x"), A.moments("v", "x", "stddev_samp"), A.corr("v", "x", "y"), A.covar_pop("v", "x", "y"), A.avg("v", "x"), A.sum_("v", "x", wide=True), A.min_by("v", "y", "x"), A.rank_of("v", "x", 10)):
        whole = {r["k"]: r["v"] for r in rollup.rollup_reference(df, h, [spec]).collect()}
        split = {r["k"]: r["v"] for r in rollup.pivot_chain(df, h, [spec], 2).collect()}
        for k, v in whole.items():
            assert split[k] == (pytest.approx(float(v)) if isinstance(v, float) else v), spec.name


X, Y = (0.1, 0.2, 0.4, 1.4), (1.1, 1.4, 1.2, 2.6)


@pytest.mark.parametrize("scale", [None, 1, 6])
def test_fractions_keep_their_digits(spark, scale):
    df = spark.createDataFrame([(1, x, y) for x, y in zip(X, Y)] + [(2, 0.1, 5.0), (2, 0.1, 7.5), (3, 1.0, 2.0)], "k int, x double, y double")
    aggs = [A.corr("r", "x", "y", scale), A.covar_pop("cv", "x", "y", scale), A.moments("vp", "x", scale=scale), A.moments("ss", "x", "stddev_samp", scale)]
    for out in (rollup.pivot_chain(df, Hierarchy.of("k"), aggs, 2), rollup.fanout(df, Hierarchy.of("k"), aggs), rollup.prefix_pass(df, Hierarchy.of("k"), aggs)):
        got = {r["k"]: r for r in out.collect()}
        assert got[1]["r"] == pytest.approx(np.corrcoef(X, Y)[0, 1]) and got[1]["cv"] == pytest.approx(0.300625) and got[1]["vp"] == pytest.approx(0.266875)
        assert got[1]["ss"] == pytest.approx((0.266875 * 4 / 3) ** 0.5)
        assert got[2]["r"] is None and got[2]["vp"] == 0.0 and got[3]["r"] is None and got[3]["ss"] is None


def test_moments_about_a_far_mean(spark):
    df = spark.range(1000).select((F.lit(1e9) + (F.col("id") % 10)).alias("x"))
    h = Hierarchy(((),))
    assert rollup.fanout(df, h, [A.moments("v", "x", about=1e9)]).first()["v"] == pytest.approx(8.25)
    assert rollup.fanout(df, h, [A.moments("v", "x", scale=0)]).first()["v"] >= 0
    with pytest.raises(Exception, match="not exact at scale 0"):
        rollup.fanout(spark.createDataFrame([(0.5,)], "x double"), h, [A.moments("v", "x", scale=0)]).collect()


def test_user_aggregates_over_large_groups(spark, monkeypatch):
    from tierfold.functions import udf

    monkeypatch.setattr(udf, "HELD_GROUPS", 3)
    df = spark.range(5000).select((F.col("id") % 7).alias("k"), F.when(F.col("id") % 11 > 0, F.col("id") % 3).alias("j"), F.col("id").alias("v")).repartition(5)
    start = lambda b: b.column("v").to_pylist()
    out = udf.reduced(df, ["k", "j"], ["v"], lambda b: (b.num_rows, sum(start(b))), lambda a, b: (a[0] + b[0], a[1] + b[1]), lambda s: s, "n long, total long")
    assert metrics.difference(out, df.groupBy("k", "j").agg(F.count("*").alias("n"), F.sum("v").alias("total"))).isEmpty()
    assert udf.reduced(df, [], ["v"], lambda b: b.num_rows, lambda a, b: a + b, lambda s: (s,), "n long").first()["n"] == 5000
    assert udf.reduced(df.limit(0), ["k"], ["v"], lambda b: b.num_rows, lambda a, b: a + b, lambda s: (s,), "n long").count() == 0


def test_sketches(spark):
    df = spark.range(20_000).select((F.col("id") % 2).alias("k"), (F.col("id") % 5000).alias("x"))
    out = {r["lvl"]: r for r in rollup.pivot_chain(df, Hierarchy.of("k"), [A.approx_distinct("d", "x"), A.approx_median("m", "x")], 2).where("k IS NULL OR k = 0").collect()}
    assert metrics.relative_error(out[1]["d"], 5000) < 0.05 and metrics.relative_error(out[1]["m"], 2500) < 0.05


def test_sql_entry(spark):
    spark.createDataFrame([(1, 2, 3), (1, 2, 4)], "a int, b int, x int").createOrReplaceTempView("t_sql")
    out = rollup_sql(spark, "t_sql", ["a", "b"], {"s": ("sum", "x")}, view="t_out")
    assert {tuple(r) for r in out.collect()} == {tuple(r) for r in spark.table("t_out").collect()} == {(1, 2, 3, 0, 7), (1, None, 2, 1, 7), (None, None, 1, 3, 7)}
    for bad in ({"s": ("drop", "x")}, {"s": ("sum", "x; --")}):
        with pytest.raises(ValueError):
            rollup_sql(spark, "t_sql", ["a"], bad)


def test_sources_and_sinks(spark, tmp_path):
    df = io.trace(spark, 500, 10)
    assert df.agg(F.min("payload"), F.max("year") - F.min("year")).first()[0] >= 1
    out = rollup.fanout(df, Hierarchy.of("year", "month"), [A.sum_("t", "payload")])
    io.write_levels(out, str(tmp_path / "levels"))
    assert spark.read.parquet(str(tmp_path / "levels")).where("lvl = 1").count() == 1
    for kind in io.FORMATS:
        out.write.format(kind).option("header", True).save(str(tmp_path / kind))
        assert io.read(spark, str(tmp_path / kind), kind).count() == out.count()
    io.write_bucketed(df, "bucketed_trace", ["year"], 4)
    plan = spark.table("bucketed_trace").groupBy("year", "month").agg(F.sum("payload"))._jdf.queryExecution().executedPlan().toString()
    assert "Exchange" not in plan


def test_stream_equals_batch(spark, sf_dir, tmp_path):
    events = spark.read.parquet(f"{sf_dir}/events.parquet").withColumn("cents", F.round(F.col("value") * 100).cast("long"))
    events.repartition(4).write.parquet(str(tmp_path / "events"))
    stream = io.file_stream(spark, str(tmp_path / "events"), events.schema)
    h, aggs = Hierarchy.of("event_type"), [A.sum_("t", "cents"), A.count("n")]
    got = S.drained(S.rollup_update(stream, h, aggs), "st_rollup", "complete")
    assert metrics.difference(got, rollup.rollup_reference(events, h, aggs)).isEmpty()


def test_late_rows_are_dropped(spark, tmp_path):
    rows = [[("2024-01-01 00:10:00", 1)], [("2024-01-01 05:00:00", 2)], [("2024-01-01 06:00:00", 4)], [("2024-01-01 00:20:00", 100)], [("2024-01-01 09:00:00", 3)]]
    for i, r in enumerate(rows):
        df = spark.createDataFrame(r, "at string, v long").select(F.col("at").cast("timestamp").alias("at"), "v")
        df.coalesce(1).write.mode("append").parquet(str(tmp_path / "late"))
        __import__("time").sleep(1.1)  # files are taken in order of their time; rows are late by the batch before's watermark
    hours, _ = S.chain_hour_day(io.file_stream(spark, str(tmp_path / "late"), df.schema), "at", "v")
    got = {r["hour"].hour: r["total"] for r in S.drained(hours, "st_late", "append").collect()}
    assert got[0] == 1 and got[5] == 2
