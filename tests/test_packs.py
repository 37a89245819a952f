"""Partial results that share what the next condition reads travel as one pack; what comes out are the same rows."""

import math
from itertools import product

import pytest
from pyspark.sql import functions as F

from ringjoin.model import Edge, JoinGraph, Stream
from ringjoin.ring_join import pack, ring_join


def test_partials_of_one_row_are_one_pack(spark):
    rows = [(i, 100 + i % 7, 1, 90, -0.0) for i in range(40)] + [(50, 103, 2, 91, 5.0)]
    partial = spark.createDataFrame(rows, "s0_id long, s0_us long, s1_id long, s1_us long, s1_value double")
    got = {r.s1_id: r for r in pack(partial, [1], "s0_us - 9L", "s0_us", 1000).collect()}
    assert {k: sorted((x.s0_id, x.s0_us) for x in r.rest) for k, r in got.items()} == {1: sorted(r[:2] for r in rows[:40]), 2: [(50, 103)]}
    assert (got[1].lo, got[1].hi, got[2].lo, got[2].hi) == (91, 106, 94, 103) and math.copysign(1, got[1].s1_value) == -1
    assert pack(partial.withColumn("s1_m", F.create_map(F.lit(1), "s1_id")), [1], "s0_us - 9L", "s0_us", 1000) is None


@pytest.mark.parametrize("graph", [JoinGraph(), JoinGraph((Edge(0, 1, "({i}id + {j}id) % 3 < 2"), Edge(1, 2, "abs({i}v - {j}v) < 5"))), JoinGraph((Edge(2, 0, make=lambda a, b: (F.col(f"{a}id") + F.col(f"{b}id")) % 2 == 0),))])
def test_packs_lose_and_repeat_nothing(spark, graph):
    """A chain, one condition and none; repeated rows, equal times, times below zero, windows of three lengths; conditions are checked on packs."""
    windows, sides = (70, 30, 110), [[(i // 2 + 100 * k, (i * i * 13 + 50 * k) % 400 - 150, float(i * 7 % 11) - 0.0) for i in range(24)] for k in range(3)]
    sides[0].append(sides[0][0])
    streams = [Stream(str(k), spark.createDataFrame(side, "id long, us long, v double"), w) for k, (side, w) in enumerate(zip(sides, windows))]
    found = ring_join(streams, graph, 4, keep=["s1_v"])

    def holds(*x):
        t = max(r[1] for r in x)
        if any(t - r[1] >= w for r, w in zip(x, windows)):
            return False
        if not graph.edges:
            return True
        if graph.edges[0].make:
            return (x[0][0] + x[2][0]) % 2 == 0
        return (x[0][0] + x[1][0]) % 3 < 2 and abs(x[1][2] - x[2][2]) < 5

    want = sorted((*(r[0] for r in x), max(r[1] for r in x), x[1][2]) for x in product(*sides) if holds(*x))
    assert sorted(map(tuple, found.collect())) == want and want
    assert ("collect_list" in found._jdf.queryExecution().optimizedPlan().toString()) == bool(graph.edges)
