"""Streams over bounded tables hold every event, whatever files they come in and in whatever order."""

import duckdb
import pytest
from pyspark.sql import functions as F

from tierfold import workloads


@pytest.fixture(scope="module")
def scattered(spark, sf_dir, tmp_path_factory):
    """The smallest events table dealt by time into a folder of four files, the latest written first."""
    home = tmp_path_factory.mktemp("scattered")
    events = spark.read.parquet(f"{sf_dir}/events.parquet")
    ranked = events.select("*", F.expr("ntile(4) over (order by ts)").alias("_q"))
    for q in (4, 2, 3, 1):
        ranked.where(f"_q = {q}").drop("_q").coalesce(1).write.mode("append").parquet(f"{home}/events.parquet")
    return str(home)


@pytest.mark.parametrize("name", ["s_chain_hour_day", "s_session", "s_sliding", "s_late", "s_rollup_update"])
def test_every_event_counts(spark, scattered, name):
    con = duckdb.connect()
    con.execute(f"create view events as select * from '{scattered}/events.parquet/*.parquet'")
    df = workloads.QUERIES[name](spark, scattered)
    cur = con.execute(workloads.ORACLES[name])
    names = [d[0] for d in cur.description]
    assert sorted(names) == sorted(df.columns)
    want = sorted((str(dict(sorted(zip(names, r, strict=True)))) for r in cur.fetchall()))
    assert sorted(str(dict(sorted(r.asDict().items()))) for r in df.collect()) == want


def test_windows_cover_all_events(spark, scattered):
    n = spark.read.parquet(f"{scattered}/events.parquet").count()
    total = lambda name: workloads.QUERIES[name](spark, scattered).agg(F.sum("n")).first()[0]
    assert (total("s_chain_hour_day"), total("s_session"), total("s_sliding")) == (n, n, 2 * n)
