"""Queries that take whole tables and return whole results, against brute force in Python."""

from collections import Counter

from tierfold import workloads


def test_band_join_meets_every_band(spark, sf_dir):
    prices = sorted(round(r[0] * 100) for r in spark.read.parquet(f"{sf_dir}/orders.parquet").select("o_totalprice").collect())
    want = Counter()
    for brand, price in spark.read.parquet(f"{sf_dir}/part.parquet").select("p_brand", "p_retailprice").collect():
        low = round(price * 5000)
        want[brand] += sum(low <= p <= low + 20000 for p in prices)
    got = {r["p_brand"]: r["n"] for r in workloads.QUERIES["q_band_join"](spark, sf_dir).collect()}
    assert got == {b: n for b, n in want.items() if n}


def test_vector_sum_returns_every_element(spark, sf_dir):
    df = workloads.QUERIES["q_vector_sum"](spark, sf_dir)
    total = df.where("lvl = 1").first()
    vectors = [r[0] for r in spark.read.parquet(f"{sf_dir}/embeddings.parquet").select("embedding").collect()]
    assert all(len(v) == 64 for v in vectors)
    assert all(abs(total[f"v{i}"] - sum(v[i] for v in vectors)) < 1e-5 for i in range(64))
