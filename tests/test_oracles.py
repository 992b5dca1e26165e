"""Every query that SQL can say is compared with it; the others must run and give rows."""

from __future__ import annotations

import pytest

from peerplan.workloads import QUERIES, SQL
from tests.conftest import SMALL, canonical

# Their values are checked in other tests; here they are only slow.
LONG = {"exp3_kmeans", "exp3_apriori", "heartbeat_stop_rules"}


@pytest.mark.parametrize("name", sorted(set(QUERIES) - LONG))
def test_query(spark, duck, name):
    got = QUERIES[name](spark, SMALL)
    rows = [tuple(r) for r in got.collect()]
    if name in SQL:
        want = duck.sql(SQL[name])
        assert sorted(got.columns) == sorted(want.columns)
        assert canonical(rows, got.columns) == canonical(want.fetchall(), want.columns)
    else:
        assert rows
