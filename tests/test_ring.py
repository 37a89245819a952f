"""The ring against its definition: worked examples, equality of methods, ties, edges, simulator claims, plans."""

import random
from fractions import Fraction

import pytest

from ringjoin import adapt, balance, cost, metrics, tuning
from ringjoin.baselines import methods as B
from ringjoin.model import Edge, JoinGraph, RingSpec, Stream, default_orders, validate_stream
from ringjoin.predicates import coin, near
from ringjoin.ring_join import ring_join
from ringjoin.ring_sim import Ring
from ringjoin.slicing import equal_ranges, same_slice_only, state_at
from ringjoin.window_join import by_driver, count_windows, exact, missing_and_extra

FREE = JoinGraph()


def made(spark, m, n, windows, seed=1, ties=False):
    r = random.Random(seed)
    out = []
    for i in range(m):
        rows = [(j, r.randint(-50, 250) // (10 if ties else 1) * (10 if ties else 1), float(r.randint(0, 20))) for j in range(n)]
        out.append(Stream(f"s{i}", spark.createDataFrame(rows, "id long, us long, value double"), windows[i]))
    return out


def rows(df):
    return sorted(tuple(r) for r in df.collect())


@pytest.mark.parametrize("m,n,windows", [(2, 1, (40, 40)), (3, 4, (40, 40, 40)), (3, 7, (40, 15, 60)), (4, 2, (30, 20, 25, 35))])
def test_ring_equals_definition(spark, m, n, windows):
    streams = made(spark, m, 25, windows, ties=True)
    graph = JoinGraph(tuple(near(i, i + 1, "value", 6) for i in range(m - 1)))
    assert rows(ring_join(streams, graph, n)) == rows(exact(streams, graph))


def test_methods_agree_on_ties(spark):
    streams = made(spark, 3, 30, (40, 40, 40), ties=True)
    graph = JoinGraph((coin(0, 1, 0.4), coin(1, 2, 0.4)))
    truth = rows(exact(streams, graph))
    assert truth and len(truth) == len(set(truth))
    for found in (by_driver(streams, graph).drop("driver"), B.centralised(streams, graph), B.binary_tree(streams, graph, (2, 0, 1)), B.slice_chain(streams, graph, 3).drop("forced_order"), B.broadcast_probe(streams, graph), B.broadcast_probe(streams, graph, 1), B.master_segment(streams, graph, 70), B.cover_routing(streams, graph, 40, 2, 4)):
        assert rows(found) == truth


def test_unequal_lengths_and_orders(spark):
    streams = made(spark, 3, 30, (60, 25, 40))
    graph = JoinGraph((near(0, 1, "value", 8),))
    for orders in (None, {0: [2, 1], 1: [0, 2], 2: [1, 0]}):
        assert rows(ring_join(streams, graph, RingSpec((5, 1, 3)), orders)) == rows(exact(streams, graph))


def test_a_member_as_old_as_its_window_is_out(spark):
    a = Stream("a", spark.createDataFrame([(1, 0), (2, 1)], "id long, us long"), 10)
    b = Stream("b", spark.createDataFrame([(1, 10)], "id long, us long"), 10)
    assert rows(ring_join([a, b], FREE, 3)) == [(2, 1, 10)]


def test_empty_and_single(spark):
    none = Stream("n", spark.createDataFrame([], "id long, us long"), 10)
    one = Stream("o", spark.createDataFrame([(1, 5)], "id long, us long"), 10)
    assert rows(ring_join([one, none], FREE, 4)) == []
    assert rows(ring_join([one, one], FREE, 100)) == [(1, 1, 5)]
    assert metrics.state_tuples([none], 5).collect() == []


def test_null_payload_never_matches(spark):
    a = Stream("a", spark.createDataFrame([(1, 0, None), (2, 0, 1.0)], "id long, us long, value double"), 10)
    assert rows(ring_join([a, a], JoinGraph((near(0, 1, "value", 1),)), 2)) == [(2, 2, 0)]


def test_validation(spark):
    with pytest.raises(ValueError):
        validate_stream(Stream("x", spark.createDataFrame([(1, 0)], "id int, us long"), 5))
    with pytest.raises(ValueError):
        validate_stream(Stream("x", spark.createDataFrame([(1, 0)], "id long, us long"), 0))


def test_slices_alone_miss_results(spark):
    streams = made(spark, 3, 40, (60, 60, 60))
    whole, part = set(rows(exact(streams, FREE))), set(rows(same_slice_only(streams, 6, FREE)))
    assert part < whole


def test_past_only_overlap_misses_results(spark):
    streams = made(spark, 3, 40, (60, 60, 60))
    assert B.master_segment(streams, FREE, 60, past_only=True).count() < exact(streams, FREE).count()


def test_measures_of_differences(spark):
    streams = made(spark, 2, 20, (30, 30))
    truth = exact(streams, FREE)
    r = missing_and_extra(ring_join(streams, FREE, 3), truth).first()
    assert (r.missing, r.extra, r.redundant) == (0, 0, 0)
    assert missing_and_extra(truth.union(truth), truth).first().redundant == truth.count()


def test_duplication(spark):
    streams = made(spark, 3, 30, (40, 40, 40))
    factor = lambda *a, **k: metrics.duplication(streams, *a, **k).first().factor
    assert factor() == factor(ring=RingSpec.equal(7, 3)) == 1.0 and factor("cover_routing", length=40, copies=3, nodes=6) == 3.0
    copies = [factor("master_segment", length=k * 40) for k in (1, 2, 5)]
    assert copies[0] > copies[1] > copies[2] > 1


def test_slices_hold_their_ranges(spark):
    s = made(spark, 1, 200, (100,))[0]
    bounds = equal_ranges(100, 4)
    for r in state_at(s, 200, bounds).collect():
        assert bounds[r.slice_no] <= r.age < bounds[r.slice_no + 1]


def test_count_windows_match_plain_loops(spark):
    streams = made(spark, 3, 15, (1, 1, 1), ties=True)
    data = sorted((r.us, i, r.id) for i, s in enumerate(streams) for r in s.rows.collect())
    last, want = (3, 2, 4), []
    for at, d in enumerate(data):
        seen = [[x for x in data[: at + 1] if x[1] == i][-last[i] :] for i in range(3)]
        seen[d[1]] = [d]
        want += [(a[2], b[2], c[2], d[0]) for a in seen[0] for b in seen[1] for c in seen[2]]
    assert rows(count_windows(streams, last, FREE)) == sorted(want)


@pytest.mark.parametrize("n,cap", [(1, 1), (2, 1), (4, 1), (4, 6)])
def test_simulator(n, cap):
    r = random.Random(n + cap)
    arrivals = sorted((r.randint(0, 300), r.randint(0, 2), i) for i in range(120))
    windows = (40, 30, 50)
    log = Ring(n, windows, {0: [1, 2], 1: [0, 2], 2: [1, 0]}, lambda *a: True, cap).run(arrivals)
    of = [[x for x in arrivals if x[1] == i] for i in range(3)]
    want = [(a, b, c) for a in of[0] for b in of[1] for c in of[2] if all(max(a, b, c)[0] - x[0] < windows[x[1]] for x in (a, b, c))]
    assert sorted(log.results) == sorted(want)
    assert set(log.ends.values()) == {2}  # one END mark for each of the M - 1 probes
    if cap == 1:
        assert log.most_copies == 1
        bounds = [[-(-w * k // n) for k in range(n)] + [w] for w in windows]
        for t, i, states in log.states:
            for s, held in enumerate(states):
                assert all(bounds[s][i] <= t[0] - x[0] < bounds[s][i + 1] for x in held)
        last = {}
        for driver, schema, end in log.head_order:
            assert not last.get((driver, schema))  # nothing of a schema after its END
            last[driver, schema] = end


def test_cost_model():
    k, s = [500.0] * 3, [0.1] * 3
    assert cost.partials(k, s) == [1.0, 50.0, 2500.0]
    t = cost.Times(insert=0, purge=0)
    assert cost.ring(k, s, 7, t) / cost.central(k, s, t) == pytest.approx(cost.ratio_equal(500.0, 7, t))
    assert cost.ratio_equal(500.0, 7) == pytest.approx(1.14)
    assert cost.pairs(k, s, "printed") < cost.pairs(k, s)
    assert cost.pipelined_rate(k, s, 5) == pytest.approx(5 * cost.service_rate(k, s, 5))
    assert cost.network(500, 0.1, 3, 5)["ratio"] == pytest.approx(0.1)


def test_tuning():
    rates = [tuning.output_rate(1.0, n, 500.0) for n in range(1, 50)]
    assert rates == sorted(rates) and rates[-1] < tuning.output_limit(1.0, 500.0)
    r = random.Random(3)
    for _ in range(300):
        load, size, m = r.uniform(1e-3, 5), r.uniform(10, 2000), r.randint(2, 9)
        best = min(range(1, 400), key=lambda n: tuning.latency(n, load, size, m))
        assert abs(best - min(tuning.turning_points(load, size, m))) < 1
        assert tuning.latency(tuning.optimal_length(load, size, m), load, size, m) == pytest.approx(tuning.latency(best, load, size, m))
    points = [min(tuning.turning_points(tuning.load_of(500.0, c, 3), 500.0, 3)) for c in (0.05, 0.1, 0.5)]
    assert [round(p, 1) for p in points] == [7.0, 10.1, 25.1]
    assert tuning.initial_lengths([500.0, 500.0], [[0, 0.1], [0.1, 0]]) == [tuning.initial_lengths([500.0, 500.0], [[0, 0.1], [0.1, 0]])[0]] * 2


def test_adaptation_plans():
    third = Fraction(1, 3)
    assert adapt.relocation_moves(3, 1) == [(1, 2, third), (2, 3, 2 * third), (3, "new1", Fraction(1))]
    assert adapt.relocation_moves(3, 2) == [(1, 2, 2 * third), (2, "new1", Fraction(1)), (2, 3, third), (3, "new2", Fraction(1))]
    assert adapt.removal_plan(4, 1)[0] == (2, 1, third)


def test_balance_and_queue(spark):
    s = made(spark, 1, 101, (100,))[0]
    parts = balance.exact_parts(s.rows, 4).groupBy("node").count().collect()
    assert max(p["count"] for p in parts) - min(p["count"] for p in parts) <= 1
    smooth = {r.node: r["count"] for r in balance.smooth(s.rows, 20, 3).groupBy("node").count().collect()}
    assert smooth == {0: 20, 1: 20, 2: 61}
    got = {r.id: r.latency_s for r in metrics.queue_latency(s.rows, 2e-6).collect()}
    end, low = 0.0, None
    for r in sorted(s.rows.collect(), key=lambda r: (r.us, r.id)):
        low = r.us if low is None else low
        end = max(end, (r.us - low) / 1e6) + 2e-6
        assert got[r.id] == pytest.approx(end - (r.us - low) / 1e6, abs=1e-9)


def test_plan_has_cells_not_loops(spark):
    streams = made(spark, 3, 10, (40, 40, 40))
    text = ring_join(streams, JoinGraph((near(0, 1, "value", 5),)), 4)._jdf.queryExecution().toString()
    assert "CartesianProduct" not in text and "BroadcastNestedLoopJoin" not in text


def test_default_orders_follow_the_graph():
    graph = JoinGraph((Edge(0, 2, "true"), Edge(2, 1, "true")))
    assert default_orders(graph, [10, 1, 5])[0] == [2, 1]


def test_greedy_cover():
    assert B.greedy_cover({1: [0, 1], 2: [1, 2], 3: [1, 3]}, {}) == {1: 1, 2: 1, 3: 1}
    load = {1: 50}
    assert B.greedy_cover({1: [0, 1], 2: [1, 2], 3: [1, 3]}, load) == {1: 0, 2: 2, 3: 3} and load == {0: 1, 1: 50, 2: 1, 3: 1}


def test_covers_carry_load_and_collapse_where_rows_follow_them():
    kept = list(B.covers(0, 60, 3, 2, 8))
    assert all(set(c) == set(range(d - 3, d + 1)) and all(n in B.placement(s, 2, 8) for s, n in c.items()) for d, _, c in kept)
    answers = [n for _, _, c in kept for n in c.values()]
    assert max(map(answers.count, range(8))) < 2 * min(map(answers.count, range(8)))
    nodes = [set(held) for _, held, _ in B.covers(0, 60, 3, 2, 8, enforce=False)]
    assert len(set().union(*nodes[:4])) > 1 and set().union(*nodes[-20:]) == nodes[-1] and len(nodes[-1]) == 1


@pytest.mark.parametrize("relocate", [False, True])
@pytest.mark.parametrize("cap", [None, 1, 3])
def test_the_ring_over_changing_layouts_is_exact(spark, relocate, cap):
    streams = made(spark, 3, 25, (30, 47, 20), ties=True)
    layouts = [adapt.layout(s.rows, s.window, 17, 3, cap) for s in streams]
    found = adapt.adaptive_ring(streams, FREE, 17, layouts, relocate)
    assert rows(found) == rows(exact(streams, FREE))
    held = adapt.stored(streams[1].rows, "us", 47, 17, layouts[1], relocate).collect()
    per = {}
    for r in held:
        per.setdefault(r.version, []).append(r.id)
    assert all(len(v) == len(set(v)) for v in per.values())  # one place in a layout
    of = {r.version: (r.cells, r.width) for r in layouts[1].collect()}
    moved = 0
    for r in streams[1].rows.collect():
        versions = range(r.us // 17, ((r.us + 46) // 17 if relocate else r.us // 17) + 1)
        nodes = [(r.us // of[v][1]) % (of[v][0] + 1) for v in versions]
        moved += sum(a != b for a, b in zip(nodes, nodes[1:]))
    assert moved == sum(r.moved for r in held) and (not relocate or cap is None or moved)


def test_a_rate_step_narrows_cells(spark):
    arrivals = [(i, 10 * i) for i in range(40)] + [(40 + i, 400 + 2 * i) for i in range(100)]
    rows_ = spark.createDataFrame(arrivals, "id long, us long")
    largest = {}
    for cap in (None, 3):
        versions = adapt.layout(rows_, 60, 100, 2, cap)
        held = adapt.stored(rows_, "us", 60, 100, versions, False).where("us >= 500").groupBy("version", "cell").count()
        largest[cap] = max(r["count"] for r in held.collect())
    assert largest[3] <= 3 < largest[None]


def test_hot_cells_are_split_and_wide_columns_travel_last(spark):
    from pyspark.sql import functions as F

    streams = made(spark, 3, 30, (40, 40, 40), ties=True)
    graph = JoinGraph((near(0, 1, "value", 5),))
    assert rows(ring_join(streams, graph, 2, most=2)) == rows(ring_join(streams, graph, 2)) == rows(exact(streams, graph))
    streams = [Stream(s.name, s.rows.withColumn("note", F.concat(F.lit(f"{i}:"), F.col("id").cast("string"))), s.window) for i, s in enumerate(streams)]
    got = ring_join(streams, graph, 3, keep=["s0_value", "s1_note"])
    assert got.columns == ["id_0", "id_1", "id_2", "out_us", "s0_value", "s1_note"] and all(r.s1_note == f"1:{r.id_1}" for r in got.collect())
    plan = got._jdf.queryExecution().optimizedPlan().toString()
    above, below = plan.split("Union", 1)
    assert "note" in above.split("Join", 1)[0] and "note" not in below.split("\n:  +- LogicalRDD")[0].split("Generate")[1]


def test_alike_sets_match_all_pairs(spark):
    from ringjoin.workloads import alike_sets

    r = random.Random(8)
    base = [[f"w{r.randint(0, 300)}" for _ in range(r.randint(1, 30))] for _ in range(15)]
    sets = [sorted(set(w)) for w in base]
    sets += [sorted({*s[: max(1, len(s) - r.randint(0, 3))], *[f"x{r.randint(0, 9)}" for _ in range(r.randint(0, 2))]}) for s in sets for _ in range(5)] + [[""], [""], sets[0]]
    got = {tuple(x) for x in alike_sets(spark.createDataFrame(list(enumerate(sets)), "id long, words array<string>")).collect()}
    first = {}
    for i, s in enumerate(sets):
        first.setdefault(tuple(s), i)
    want = {("same", first[tuple(s)], i) for i, s in enumerate(sets) if first[tuple(s)] != i}
    reps = sorted(first.values())
    want |= {("alike", a, b) for a in reps for b in reps if a < b and len({*sets[a]} & {*sets[b]}) / len({*sets[a]} | {*sets[b]}) >= 0.8}
    assert got == want and any(x[0] == "alike" for x in want)


def test_benchmark_passages_of_any_length_are_found(spark, tmp_path):
    from ringjoin.workloads import QUERIES

    passages = ["one", "one two", "alpha beta gamma", "a b c d e f g h", "five words are in here", None, "tail word", ""]
    texts = ["xone two", "see alpha beta gammaray now", "a b c d e f g hx", "pre a b c d e f g h post", "five words are in\nhere", "five words are in here.", None, "", "alpha  beta gamma"]
    spark.createDataFrame(list(enumerate(passages)), "item_id long, text string").write.parquet(f"{tmp_path}/benchmark.parquet")
    spark.createDataFrame(list(enumerate(texts)), "doc_id long, text string").write.parquet(f"{tmp_path}/documents.parquet")
    want = {i: n for i, p in enumerate(passages) if p is not None and (n := sum(p in t for t in texts if t is not None))}
    assert {r.item_id: r.documents for r in QUERIES["bench_overlap"](spark, str(tmp_path)).collect()} == want


def test_balance_of_nothing(spark):
    none = spark.createDataFrame([], "id long, us long")
    assert balance.rate_step(none).count() == balance.smooth(none, 3, 2).count() == balance.exact_parts(none, 3).count() == 0
    assert adapt.layout(none, 10, 5, 3, 2).count() == 0


def test_audit_counts_what_a_plan_does(spark, tmp_path):
    from ringjoin.plans.audit import audit

    spark.range(50).selectExpr("id", "id % 3 AS k", "id * 2 AS v", "'x' AS w").write.parquet(f"{tmp_path}/t")
    t = spark.read.parquet(f"{tmp_path}/t")
    a = audit(t.where("k = 1").groupBy("v").count())
    assert (a.shuffles, a.all_pairs, a.python, a.scans, a.unpushed, a.columns) == (1, 0, 0, 1, 0, 2)
    assert audit(t.crossJoin(t.withColumnRenamed("id", "other"))).all_pairs == 1


def test_functions_of_sql_agree_with_columns(spark):
    from ringjoin.functions import native
    from ringjoin.predicates import jaccard, pixel_l1
    from pyspark.sql import functions as F

    native.register(spark)
    rows_ = [([1, 2, 300], [3, 0, -300], ["a", "b"], ["b", "c"], -7), ([], [], [], [], 0), ([5], [5], ["x"], ["x"], 7), (None, None, None, None, None)]
    df = spark.createDataFrame(rows_, "a array<smallint>, b array<smallint>, s array<string>, t array<string>, us long")
    got = df.select(F.expr("pixel_distance(a, b)"), pixel_l1("a", "b"), F.expr("token_overlap(s, t)"), jaccard("s", "t"), F.expr("cell_of(us, 5)"), F.floor(F.col("us") / 5)).collect()
    assert all((r[0], r[2], r[4]) == (r[1], r[3] or 0.0, r[5]) for r in got)
    # the plan of a call holds plain expressions, no call
    assert "cell_of" not in df.select(F.expr("cell_of(us, 5) AS c"))._jdf.queryExecution().optimizedPlan().toString()


def test_partials_in_the_air_stay_within_the_bound():
    """A driver's own tuple and each of its partial results travel at most once around the ring."""
    from ringjoin.analysis import ARRIVALS, _example

    log = _example(1)
    made_ = {d: sum(1 for t in log.results if max(t) == x) for d, x in enumerate(ARRIVALS)}
    assert set(log.hops) == set(range(len(ARRIVALS)))
    assert all(log.ends[d] == 2 for d in made_)
