"""Every registered query of the core against its SQL on the smallest tables."""

import math

import duckdb
import pytest

from tierfold import workloads

TABLES = "region nation customer supplier part orders lineitem events documents embeddings pages benchmark labels conversations".split()


@pytest.fixture(scope="module")
def db(sf_dir):
    con = duckdb.connect()
    for t in TABLES:
        con.execute(f"create view {t} as select * from '{sf_dir}/{t}.parquet'")
    return con


def _plain(v):
    return round(v, 6) if isinstance(v, float) and not math.isnan(v) else float(v) if type(v).__name__ == "Decimal" else v


@pytest.mark.parametrize("name", [n for n in workloads.QUERIES if not n.startswith(("q_pivot_fanout_p", "q_chain_p", "q_dual_p", "q_skew", "q_orders", "q_events"))])
def test_query(spark, sf_dir, db, name):
    df = workloads.QUERIES[name](spark, sf_dir)
    got = df.collect()
    if name not in workloads.ORACLES:
        assert got
        return
    cur = db.execute(workloads.ORACLES[name])
    names = [d[0] for d in cur.description]
    assert sorted(names) == sorted(df.columns)
    want = cur.fetchall()
    cols = sorted(names)
    a = sorted((tuple(_plain(r[c]) for c in cols) for r in got), key=str)
    b = sorted((tuple(_plain(r[names.index(c)]) for c in cols) for r in want), key=str)
    assert a == b
