"""The queries that tests/test_queries.py leaves out, against their SQL."""

import pytest

from tests.test_queries import _plain, db  # noqa: F401
from tierfold import workloads


@pytest.mark.parametrize("name", [n for n in workloads.QUERIES if n.startswith(("q_pivot_fanout_p", "q_chain_p", "q_dual_p", "q_skew", "q_orders_", "q_events"))])
def test_query(spark, sf_dir, db, name):  # noqa: F811
    df = workloads.QUERIES[name](spark, sf_dir)
    cur = db.execute(workloads.ORACLES[name])
    names = [d[0] for d in cur.description]
    assert sorted(names) == sorted(df.columns)
    a = sorted((tuple(_plain(r[c]) for c in sorted(names)) for r in df.collect()), key=str)
    assert a == sorted((tuple(_plain(r[names.index(c)]) for c in sorted(names)) for r in cur.fetchall()), key=str)
