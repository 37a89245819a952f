"""Queries agree with their twins at the largest given size too: windows and conditions don't follow the size of the table."""

import glob
import os

import pytest

from ringjoin.model import HOUR
from ringjoin.registry import ORACLES, QUERIES

SF = "/root/testdata/sf0.1"
SAME = ("pair_selectivity", "theta_calls", "hops", "e2_ctr_memory_2", "e2_ctr_memory_9", "e3_ring_load")


@pytest.mark.parametrize("name", SAME)
@pytest.mark.skipif(not os.path.isdir(SF), reason="needs the given tables")
def test_query_at_sf01(spark, name):
    import duckdb

    c = duckdb.connect()
    for p in glob.glob(f"{SF}/*.parquet"):
        c.execute(f"create view {os.path.basename(p)[:-8]} as select * from '{p}'")
    df = QUERIES[name](spark, SF)
    cols = sorted(df.columns)
    want = sorted(str(list(r)) for r in c.execute(f"select {', '.join(cols)} from ({ORACLES[name]})").fetchall())
    assert sorted(str([r[k] for k in cols]) for r in df.collect()) == want


def test_windows_do_not_follow_the_table(spark, tmp_path):
    from ringjoin.workloads import many, three

    spark.sql("SELECT id AS event_id, element_at(array('click', 'view', 'purchase', 'signup', 'error'), CAST(id % 5 + 1 AS INT)) AS event_type, id % 9 AS user_id, 1.0D AS value, timestamp_ntz'2024-01-01 00:00:00' AS ts FROM range(40000)").write.parquet(str(tmp_path / "events.parquet"))
    assert {s.window for s in [*three(spark, str(tmp_path), HOUR), *many(spark, str(tmp_path), 5, HOUR)]} == {HOUR}


@pytest.mark.skipif(not os.path.isdir(SF), reason="needs the given tables")
def test_plans_look_through_no_pair_of_tables(spark):
    """The definition, the broadcast of probes and what compares them meet by cell: no loop over all pairs of rows."""
    from ringjoin.baselines.methods import broadcast_probe
    from ringjoin.plans.audit import audit
    from ringjoin.window_join import exact, missing_and_extra
    from ringjoin.workloads import VALUE5, three

    streams = three(spark, SF, HOUR)
    truth, found = exact(streams, VALUE5), broadcast_probe(streams, VALUE5)
    assert audit(truth).all_pairs == audit(found).all_pairs == 0
    assert audit(missing_and_extra(found, truth)).scans == audit(truth).scans + audit(found).scans


def test_differences_are_counted(spark):
    from ringjoin.window_join import missing_and_extra

    made = lambda *v: spark.createDataFrame([(x,) for x in v], "id_0 long")
    assert tuple(missing_and_extra(made(1, 1, 2, 5, 5), made(1, 2, 2, 3)).first()) == (2, 1, 2)
    assert tuple(missing_and_extra(made().limit(0), made().limit(0)).first()) == (0, 0, 0)


@pytest.mark.skipif(not os.path.isdir(SF), reason="needs the given tables")
@pytest.mark.parametrize("name", ["bandwidth_grid", "cost_grid", "cost_network", "e1_latency_grid", "e1_optimal_length", "e2_latency", "e3_relocation", "e3_removal"])
def test_the_model_reads_its_state_from_the_events(spark, name):
    small, large = (QUERIES[name](spark, f"/root/testdata/{sf}") for sf in ("sf0.01", "sf0.1"))
    assert any(f.endswith("events.parquet") for f in large.inputFiles())
    assert sorted(map(str, small.collect())) != sorted(map(str, large.collect()))


def test_packs_hold_every_row_once(spark):
    """A batch's rows of a kind and cell are one row of state, not one each."""
    from ringjoin.streaming.stream_ring import packs

    rows = [(i, i * 7 - 300, "ab"[i % 2]) for i in range(200)] + [(999, 5, "other")]
    got = packs(spark.createDataFrame(rows, "id long, us long, kind string").coalesce(1), ("a", "b"), 100).collect()
    assert len(got) == len({(r.kind, r.cell) for r in got}) == len({(k, u // 100) for _, u, k in rows[:200]})
    assert sorted((x.id, x.us, r.kind) for r in got for x in r.rows) == sorted(rows[:200])
    assert all(x.us // 100 == r.cell and x.us <= r.us for r in got for x in r.rows)
