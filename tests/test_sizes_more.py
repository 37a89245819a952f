"""More queries at the largest given size: against their twins, or plain loops where the twin takes too long."""

import os

import numpy as np
import pytest
from test_sizes import SF, test_query_at_sf01 as agrees

from ringjoin.model import HOUR
from ringjoin.registry import QUERIES

pytestmark = pytest.mark.skipif(not os.path.isdir(SF), reason="needs the given tables")


@pytest.mark.parametrize("copies", range(3, 9))
def test_memory_of_covers(spark, copies):
    agrees(spark, f"e2_ctr_memory_{copies}")


def test_three_ways_at_a_tenth(spark):
    import duckdb

    w, sides = 6 * HOUR, []
    for kind in ("click", "view", "purchase"):
        got = duckdb.connect().execute(f"SELECT event_id, epoch_us(ts) AS us FROM '{SF}/events.parquet' WHERE event_type = '{kind}' ORDER BY us").fetchnumpy()
        sides.append((got["event_id"].astype(np.int64), got["us"].astype(np.int64)))
    (a, ua), (b, ub), (p, up) = sides
    rows = ids = times = 0
    for x, u in zip(b, ub):
        i = np.arange(np.searchsorted(ua, u - w, "right"), np.searchsorted(ua, u + w))
        j = np.arange(np.searchsorted(up, u - w, "right"), np.searchsorted(up, u + w))
        i, j = i[(a[i] * 7919 + x * 104729 + 17) % 1000003 < 0.1 * 1000003], j[(x * 7919 + p[j] * 104729 + 17) % 1000003 < 0.1 * 1000003]
        m, k = np.nonzero(np.abs(ua[i][:, None] - up[j][None, :]) < w)
        out = np.maximum(np.maximum(ua[i][m], up[j][k]), u)
        rows, ids, times = rows + len(m), ids + int((a[i][m] * 31 + x * 7 + p[j][k]).sum()), times + int((out % 1000003).sum())
    found = QUERIES["e1_ring3_s01"](spark, SF).selectExpr("count(*)", "sum(id_0 * 31 + id_1 * 7 + id_2)", "sum(out_us % 1000003)").first()
    assert tuple(found) == (rows, ids, times)
