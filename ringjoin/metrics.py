"""Measures: state tuples, latency by a queue model, evaluated pairs, traffic, balance, and differences from the definition."""

from __future__ import annotations

from collections.abc import Sequence
from functools import reduce

from pyspark.sql import DataFrame, Window as W, functions as F

from ringjoin.baselines.methods import cover_plan, segment_span, slave_segments, stored_segments
from ringjoin.model import JoinGraph, RingSpec, Stream, default_orders, floor_div
from ringjoin.ring_join import extend, fan_out, in_band, partials_by_step, with_cell


def time_grid(streams: Sequence[Stream], step: int) -> DataFrame:
    span = reduce(DataFrame.unionByName, [s.rows.select("us") for s in streams]).agg(F.min("us").alias("lo"), F.max("us").alias("hi")).first()
    lo, hi = (span.lo, span.hi) if span.lo is not None else (0, -1)
    return streams[0].rows.sparkSession.range(lo, hi + 1, step).select(F.col("id").alias("t"))


def stored_rows(streams: Sequence[Stream], method: str = "ring", length: int = 0, copies: int = 1, nodes: int = 0, master: int = 0, ring: RingSpec | None = None, enforce: bool = True) -> DataFrame:
    """``(no, id, us, unit, node)``: a row for every tuple and place that a method stores it at, taken from what the method itself joins.
    The unit is what is placed as a whole: a cell of a stream, a segment of all streams, a segment of a stream."""
    parts = []
    lo, hi = segment_span(streams, length) if method == "cover_routing" else (0, 0)
    for i, s in enumerate(streams):
        if method == "ring":
            spec = ring or RingSpec.equal(1, len(streams))
            rows = with_cell(s.prefixed(i), f"s{i}_us", spec.cell_width(i, s.window), "unit").withColumn("node", F.pmod("unit", F.lit(spec.lengths[i] + 1)))
        elif method == "master_segment":
            rows = slave_segments(s, i, streams[master].window, length) if i != master else with_cell(s.prefixed(i), f"s{i}_us", length, "segment")
            rows = rows.withColumnRenamed("segment", "unit").withColumn("node", F.pmod("unit", F.lit(max(nodes, 1))))
        else:
            held, _ = cover_plan(s.rows.sparkSession, lo, hi, -(-s.window // length), copies, nodes, enforce)
            rows = stored_segments(s, i, held, length).withColumnRenamed("segment", "unit")
        parts.append(rows.select(F.lit(i).alias("no"), F.col(f"s{i}_id").alias("id"), F.col(f"s{i}_us").alias("us"), "unit", F.col("node").cast("int").alias("node")))
    return reduce(DataFrame.unionByName, parts)


def state_tuples(streams: Sequence[Stream], step: int, method: str = "ring", **kw) -> DataFrame:
    """``(t, state)``: tuples held at sample times, as stored. The grid points that hold a row follow by arithmetic: rows are
    spread over their own grid points only."""
    grid = time_grid(streams, step)
    lo = grid.agg(F.min("t").alias("lo"), F.max("t").alias("hi")).first()
    if lo.lo is None:
        return grid.select("t", F.lit(0).cast("long").alias("state"))
    until = F.element_at(F.array(*[F.lit(s.window) for s in streams]), F.col("no") + 1)
    rows = stored_rows(streams, method, **kw)
    first = F.expr(f"({lo.lo}L + ((us - {lo.lo}L + {step - 1}L) div {step}L) * {step}L)")
    rows = rows.withColumn("first", first).withColumn("last", F.least(F.col("us") + until - 1, F.lit(lo.hi))).where("first <= last")
    per = rows.select(F.explode(F.sequence("first", "last", F.lit(step))).alias("t")).groupBy("t").agg(F.count("*").alias("state"))
    return grid.join(per, "t", "left").select("t", F.coalesce("state", F.lit(0)).cast("long").alias("state"))


def duplication(streams: Sequence[Stream], method: str = "ring", **kw) -> DataFrame:
    """``(stored, tuples, factor)``: stored over different tuples."""
    per = stored_rows(streams, method, **kw).groupBy("no", "id").agg(F.count("*").alias("w"))
    return per.agg(F.sum("w").alias("stored"), F.count("*").alias("tuples")).select("stored", "tuples", (F.col("stored") / F.col("tuples")).alias("factor"))


def placed_load(streams: Sequence[Stream], method: str = "ring", **kw) -> DataFrame:
    """``(node, rows)`` as stored."""
    return stored_rows(streams, method, **kw).groupBy("node").agg(F.count("*").alias("rows"))


def theta_calls(streams: Sequence[Stream], driver: int, other: int, ring: RingSpec) -> DataFrame:
    """Pairs within the band that a driver stream's first probe evaluates: ``(drivers, calls, mean)``."""
    s = streams[other]
    width = ring.cell_width(other, s.window)
    left = fan_out(streams[driver].prefixed(driver), f"s{driver}_us", s.window, width)
    right = with_cell(s.prefixed(other), f"s{other}_us", width)
    calls = left.join(right, (left["cell"] == right["cell"]) & in_band(driver, other, s.window)).agg(F.count("*").alias("calls"))
    return streams[driver].rows.agg(F.count("*").alias("drivers")).crossJoin(calls).select("drivers", "calls", (F.col("calls") / F.col("drivers")).alias("mean"))


def queue_latency(arrivals: DataFrame, service_s: float, fixed_s: float = 0.0, block_rows_span: int = 64) -> DataFrame:
    """``(id, us, latency_s)`` of a queue with one server and constant service, in arrival order.

    A driver ends at the largest over earlier arrivals of arrival plus the services since. That is a running sum and a running maximum;
    both are taken inside time blocks and carried over by one row for each block, so no task sees all drivers.
    """
    span = arrivals.agg(F.min("us").alias("lo"), F.max("us").alias("hi")).first()
    if span.lo is None:
        return arrivals.select("id", "us", F.lit(0.0).alias("latency_s"))
    width = (span.hi - span.lo) // block_rows_span + 1
    rows = arrivals.select("id", "us", F.expr(f"(us - {span.lo}L) div {width}L").alias("block"), ((F.col("us") - span.lo) / 1e6).alias("a"))
    inside = W.partitionBy("block").orderBy("us", "id")
    rows = rows.withColumn("k", F.row_number().over(inside)).withColumn("free", F.max(F.col("a") - (F.col("k") - 1) * service_s).over(inside.rowsBetween(W.unboundedPreceding, 0)))
    per = rows.groupBy("block").agg(F.max("k").alias("n"), F.max("free").alias("free_all"))
    before = W.orderBy("block").rowsBetween(W.unboundedPreceding, -1)
    per = per.withColumn("served", F.coalesce(F.sum("n").over(before), F.lit(0)))
    per = per.withColumn("carried", F.max(F.col("free_all") - F.col("served") * service_s).over(before))
    out = rows.join(per.select("block", "served", "carried"), "block")
    start = F.greatest(F.col("free"), F.col("carried") + F.col("served") * service_s)
    return out.select("id", "us", (start + F.col("k") * service_s - F.col("a") + fixed_s).alias("latency_s"))


def hops(partials: DataFrame, n: int, streams: int) -> DataFrame:
    """Network hops of drivers and partials, from ``ring_join.partials_by_step`` over so many streams: each circulates once, the results (its
    last step, which is left out of the plan and not joined to be told so) don't."""
    return partials.where(F.col("step") < streams - 1).agg((F.sum("partials") * n).alias("hops"))


def summary(found: DataFrame) -> DataFrame:
    """``(rows, different, redundant)``."""
    return found.agg(F.count("*").alias("rows")).crossJoin(found.distinct().agg(F.count("*").alias("different"))).select("rows", "different", (F.col("rows") - F.col("different")).alias("redundant"))


def cover_messages(streams: Sequence[Stream], graph: JoinGraph, length: int, copies: int, nodes: int) -> DataFrame:
    """``(messages)``: every driver and partial goes to each different node of its cover once."""
    orders = default_orders(graph, [s.window for s in streams])
    lo, hi = segment_span(streams, length)
    out, ring = [], RingSpec.equal(1, len(streams))
    for d in range(len(streams)):
        rows, present = streams[d].prefixed(d), [d]
        for i in orders[d]:
            _, routes = cover_plan(streams[0].rows.sparkSession, lo, hi, -(-streams[i].window // length), copies, nodes)
            visits = routes.groupBy("driver_segment").agg(F.countDistinct("node").alias("visits"))
            out.append(with_cell(rows, f"s{d}_us", length, "driver_segment").groupBy("driver_segment").count().join(visits, "driver_segment").agg(F.sum(F.col("count") * F.col("visits")).alias("messages")))
            rows = extend(rows, streams[i], i, d, present, graph, ring)
            present.append(i)
    return reduce(DataFrame.unionByName, out).agg(F.sum("messages").alias("messages"))


def counters(streams: Sequence[Stream], graph: JoinGraph, n: int, length: int, copies: int, nodes: int) -> DataFrame:
    """The qualitative comparison of the three methods, one row each, with a counted number behind every property: messages, rows of routing
    metadata, copies of state, stored copies that must not answer (suppressed), the largest unit of placement, and rows that change node when a
    node is added (of the ring at half time; the others name no way)."""
    from ringjoin.adapt import moved_rows

    lo, hi = segment_span(streams, length)
    held, routes = cover_plan(streams[0].rows.sparkSession, lo, hi, -(-streams[0].window // length), copies, nodes)
    methods = {"ring": {"ring": RingSpec.equal(n, len(streams))}, "master_segment": {"length": length}, "cover_routing": {"length": length, "copies": copies, "nodes": nodes}}
    messages = {"ring": partials_by_step(streams, graph, n).agg(F.sum("carried").alias("messages")), "cover_routing": cover_messages(streams, graph, length, copies, nodes)}
    none = streams[0].rows.sparkSession.range(1).select(F.lit(0).cast("long").alias("x"))
    metadata = {"cover_routing": held.agg((F.count("*") * len(streams)).alias("h")).crossJoin(routes.agg((F.count("*") * len(streams)).alias("r"))).select((F.col("h") + F.col("r")).alias("x"))}
    at = (lo + hi) // 2 * length
    moved = reduce(DataFrame.unionByName, [moved_rows(s.rows, s.window, n, n + 1, at) for s in streams]).agg(F.sum("moves").alias("rows_moved"))
    out = []
    for name, kw in methods.items():
        rows = stored_rows(streams, name, **kw)
        per = rows.groupBy("no", "id").agg(F.count("*").alias("w")).agg(F.sum("w").alias("stored"), F.count("*").alias("tuples"))
        unit = rows.groupBy(*(["unit"] if name == "master_segment" else ["no", "unit"]), "node").count().agg(F.max("count").alias("largest_unit"))
        one = per.crossJoin(unit).crossJoin(metadata.get(name, none).withColumnRenamed("x", "metadata_rows"))
        one = one.crossJoin(messages[name]) if name in messages else one.withColumn("messages", F.col("stored"))
        one = one.crossJoin(moved) if name == "ring" else one.withColumn("rows_moved", F.lit(None).cast("long"))
        suppressed = F.col("stored") - F.col("tuples") if name == "cover_routing" else F.lit(0)
        out.append(one.select(F.lit(name).alias("method"), "messages", "metadata_rows", F.round(F.col("stored") / F.col("tuples"), 6).alias("state_copies"), suppressed.cast("long").alias("suppressed"), "largest_unit", "rows_moved"))
    return reduce(DataFrame.unionByName, out)


__all__ = ["counters", "cover_messages", "duplication", "floor_div", "hops", "placed_load", "queue_latency", "state_tuples", "stored_rows", "summary", "theta_calls", "time_grid"]
