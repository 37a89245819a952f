"""The methods that the ring is compared with; all give the same rows."""

from __future__ import annotations

from collections.abc import Sequence
from functools import reduce
from itertools import permutations

from pyspark.sql import DataFrame, functions as F

from ringjoin.model import JoinGraph, Stream, default_orders, floor_div
from ringjoin.ring_join import RingSpec, extend, fan_out, finish, in_band, with_cell
from ringjoin.window_join import by_driver, pair_band

BROADCAST_BYTES = 8 << 20  # of fixed-width rows
SPREAD = 7919  # fixed value: deals segments to nodes


def _all(conditions):
    return reduce(lambda a, b: a & b, conditions)


def centralised(streams: Sequence[Stream], graph: JoinGraph) -> DataFrame:
    """One worker holds all state."""
    whole = [Stream(s.name, s.rows.coalesce(1), s.window) for s in streams]
    return by_driver(whole, graph).drop("driver").coalesce(1)


def binary_tree(streams: Sequence[Stream], graph: JoinGraph, order: Sequence[int] | None = None) -> DataFrame:
    """A left-deep tree with one order for every driver; intermediate results are state. At most M - 1 joins work at a time."""
    order = list(order or range(len(streams)))
    first = order[0]
    rows, present = streams[first].prefixed(first), [first]
    for i in order[1:]:
        width = max(streams[first].window, streams[i].window)
        reach = f"s{first}_us"
        left = rows.withColumn("cell", F.explode(F.sequence(floor_div(f"{reach} - {streams[i].window - 1}L", width), floor_div(f"{reach} + {streams[first].window - 1}L", width))))
        right = with_cell(streams[i].prefixed(i), f"s{i}_us", width)
        on = [left["cell"] == right["cell"], *[pair_band(j, streams[j].window, i, streams[i].window) for j in present], *graph.between(i, present)]
        rows = left.join(right, _all(on)).drop("cell")
        present.append(i)
    return finish(rows, len(streams), graph)


def hash_partitioned(streams: Sequence[Stream], graph: JoinGraph, key: str) -> DataFrame:
    """Partitions by a join value: only for conditions that imply equality of ``key`` (it is added to every pair)."""
    if key not in streams[0].rows.columns:
        raise ValueError(f"no column {key}: partitioning by value needs an equality")
    rows = streams[0].prefixed(0)
    for i in range(1, len(streams)):
        on = [F.col(f"s0_{key}") == F.col(f"s{i}_{key}"), *[pair_band(j, streams[j].window, i, streams[i].window) for j in range(i)], *graph.between(i, range(i))]
        rows = rows.join(streams[i].prefixed(i), _all(on))
    return finish(rows, len(streams), graph)


def slice_chain(streams: Sequence[Stream], graph: JoinGraph, n: int) -> DataFrame:
    """Slices in a chain: a driver meets the others in the order of their slices, youngest first, whatever order would be good.

    Each permutation of the others is a branch for the combinations whose slice numbers ascend that way; ``forced_order`` names it."""
    m, out = len(streams), []
    widths = [RingSpec.equal(n, m).cell_width(i, s.window) for i, s in enumerate(streams)]
    for d in range(m):
        for order in permutations(i for i in range(m) if i != d):
            rows, present = streams[d].prefixed(d), [d]
            for i in order:
                rows = extend(rows, streams[i], i, d, present, graph, RingSpec.equal(n, m))
                if len(present) > 1:
                    a = present[-1]
                    age = lambda k: floor_div(f"s{d}_us - s{k}_us", widths[k])  # noqa: E731, B023
                    rows = rows.where((age(a) < age(i)) | ((age(a) == age(i)) & F.lit(a < i)))
                present.append(i)
            out.append(rows.withColumn("forced_order", F.lit(">".join(map(str, [d, *order])))))
    names = [c for i, s in enumerate(streams) for c in s.prefixed(i).columns] + ["forced_order"]
    return finish(reduce(DataFrame.unionByName, [o.select(*names) for o in out]), m, graph, ["forced_order"])


def broadcast_probe(streams: Sequence[Stream], graph: JoinGraph, most_bytes: int = BROADCAST_BYTES) -> DataFrame:
    """Drivers, and after each step their partials, go to all nodes at once; a step begins when the last one has ended (its rows are
    counted, which is the barrier). Only while what goes round is small: its rows times the width of a row are checked before each step,
    beyond the bound the step falls back to cells. A node looks among what came in by cell, not through all of it."""
    m, out = len(streams), []
    orders = default_orders(graph, [s.window for s in streams])
    for d in range(m):
        rows, present = streams[d].prefixed(d), [d]
        for i in orders[d]:
            sent = fan_out(rows, f"s{d}_us", streams[i].window, streams[i].window)
            fields = sent.schema.jsonValue()["fields"]
            wide = [f for f in fields if not isinstance(f["type"], str) or f["type"] in ("string", "binary")]
            most = most_bytes // (16 * len(fields))
            few = not wide and sent.limit(most + 1).count() <= most
            if few:
                state = with_cell(streams[i].prefixed(i), f"s{i}_us", streams[i].window)
                rows = state.join(F.broadcast(sent), _all([state["cell"] == sent["cell"], in_band(d, i, streams[i].window), *graph.between(i, present)])).drop("cell")
            else:
                rows = extend(rows, streams[i], i, d, present, graph, RingSpec.equal(1, m))
            present.append(i)
        out.append(rows)
    names = [c for i, s in enumerate(streams) for c in s.prefixed(i).columns]
    return finish(reduce(DataFrame.unionByName, [o.select(*names) for o in out]), m, graph)


def slave_segments(stream: Stream, i: int, master_window: int, length: int, past_only: bool = False) -> DataFrame:
    """Copies of a slave's rows, one for each master segment whose range, widened by the windows, holds them."""
    ahead = 0 if past_only else master_window
    lo, hi = floor_div(f"s{i}_us - {ahead}L", length), floor_div(f"s{i}_us + {stream.window - 1}L", length)
    return stream.prefixed(i).withColumn("segment", F.explode(F.sequence(lo, hi)))


def master_segment(streams: Sequence[Stream], graph: JoinGraph, length: int, master: int = 0, past_only: bool = False) -> DataFrame:
    """Replication by master segments: the master is cut into segments of ``length``, the others are copied with overlap, and each
    segment is joined wholly by one task. ``past_only`` leaves out the overlap ahead (incomplete, for the negative test)."""
    m = len(streams)
    rows, present = with_cell(streams[master].prefixed(master), f"s{master}_us", length, "segment"), [master]
    for i in (i for i in range(m) if i != master):
        right = slave_segments(streams[i], i, streams[master].window, length, past_only)
        on = [rows["segment"] == right["segment"], *[pair_band(j, streams[j].window, i, streams[i].window) for j in present], *graph.between(i, present)]
        rows = rows.join(right, _all(on)).drop(right["segment"])
        present.append(i)
    return finish(rows, m, graph)


def placement(segment: int, copies: int, nodes: int) -> list[int]:
    """Nodes that hold a segment: ``copies`` successive ones from a hash of its number."""
    return [(segment * SPREAD + k) % nodes for k in range(copies)]


def greedy_cover(needed: dict[int, list[int]], load: dict[int, int]) -> dict[int, int]:
    """Segment -> node: nodes are taken by most uncovered segments for their load, ties to the smaller number. Adds to ``load``."""
    left, chosen = dict(needed), {}
    while left:
        gain: dict[int, list[int]] = {}
        for segment, nodes in left.items():
            for node in nodes:
                gain.setdefault(node, []).append(segment)
        node = min(gain, key=lambda k: ((1 + load.get(k, 0)) / len(gain[k]), k))
        for segment in gain[node]:
            chosen[segment] = node
            del left[segment]
        load[node] = load.get(node, 0) + len(gain[node])
    return chosen


def covers(lo: int, hi: int, back: int, copies: int, nodes: int, enforce: bool = True):
    """Segments in order of time, the nodes' load carried along: yields ``(segment, nodes that store it, {live segment: node that answers})``.

    With ``enforce`` a segment has its copies by hash. Else its rows stay where their own probes go, on the nodes of the cover before: then
    fewer and fewer nodes hold anything that later covers may choose from."""
    load: dict[int, int] = {}
    held = {s: placement(s, copies, nodes) for s in range(lo - back, lo + 1)}
    last: list[int] = []
    for d in range(lo, hi + 1):
        held[d] = placement(d, copies, nodes) if enforce or not last else last
        chosen = greedy_cover({s: held[s] for s in range(d - back, d + 1)}, load)
        last = sorted(set(chosen.values()))
        yield d, held[d], chosen
        del held[d - back]


def cover_plan(spark, lo: int, hi: int, back: int, copies: int, nodes: int, enforce: bool = True) -> tuple[DataFrame, DataFrame]:
    """``(segment, node)`` of what is stored where, and ``(driver_segment, segment, node)``: for every driver segment the one node that
    answers for each live segment. Metadata only, made in one pass in order of time: a row for each segment and copy."""

    def plan(batches):
        import pandas as pd

        for _ in batches:
            out = []
            for d, held, chosen in covers(lo, hi, back, copies, nodes, enforce):
                out += [(-1, d, n) for n in held]
                out += [(d - lo, s, n) for s, n in chosen.items()]
                if len(out) >= 10_000:
                    yield pd.DataFrame(out, columns=["turn", "segment", "node"])
                    out = []
            yield pd.DataFrame(out, columns=["turn", "segment", "node"])

    every = spark.range(1).coalesce(1).mapInPandas(plan, "turn long, segment long, node int")
    return every.where("turn < 0").select("segment", "node"), every.where("turn >= 0").select((F.col("turn") + lo).alias("driver_segment"), "segment", "node")


def segment_span(streams: Sequence[Stream], length: int) -> tuple[int, int]:
    span = reduce(DataFrame.unionByName, [s.rows.select("us") for s in streams]).agg(F.min("us").alias("lo"), F.max("us").alias("hi")).first()
    return (span.lo // length, span.hi // length) if span.lo is not None else (0, -1)


def stored_segments(stream: Stream, i: int, held: DataFrame, length: int) -> DataFrame:
    """A stream's rows, one for each node that stores their segment."""
    return with_cell(stream.prefixed(i), f"s{i}_us", length, "segment").join(held, "segment")


def cover_routing(streams: Sequence[Stream], graph: JoinGraph, length: int, copies: int, nodes: int, enforce: bool = True) -> DataFrame:
    """Replication with covers: each segment of each stream lies on ``copies`` nodes; each hop goes to the nodes of a greedy cover, and
    every stored segment answers on exactly one of them (else results would come several times)."""
    if nodes < 2 * copies:
        raise ValueError("needs at least twice as many nodes as copies")
    spark, m = streams[0].rows.sparkSession, len(streams)
    lo, hi = segment_span(streams, length)
    orders = default_orders(graph, [s.window for s in streams])
    plans = [cover_plan(spark, lo, hi, -(-s.window // length), copies, nodes, enforce) for s in streams]
    stored = [stored_segments(s, i, plans[i][0], length) for i, s in enumerate(streams)]
    out = []
    for d in range(m):
        rows, present = with_cell(streams[d].prefixed(d), f"s{d}_us", length, "driver_segment"), [d]
        for i in orders[d]:
            sent = rows.join(plans[i][1], "driver_segment")
            on = [sent["segment"] == stored[i]["segment"], sent["node"] == stored[i]["node"], in_band(d, i, streams[i].window), *graph.between(i, present)]
            rows = sent.join(stored[i], _all(on)).drop("segment", "node")
            present.append(i)
        out.append(rows)
    names = [c for i, s in enumerate(streams) for c in s.prefixed(i).columns]
    return finish(reduce(DataFrame.unionByName, [o.select(*names) for o in out]), m, graph)


__all__ = ["binary_tree", "broadcast_probe", "centralised", "cover_plan", "cover_routing", "covers", "fan_out", "hash_partitioned", "master_segment", "slice_chain"]
