"""Slices of a stream's window by age, the state at a time, and the single sliced operator."""

from __future__ import annotations

from collections.abc import Sequence
from functools import reduce

from pyspark.sql import DataFrame, functions as F

from ringjoin.model import JoinGraph, Stream
from ringjoin.ring_join import finish, in_band


def equal_ranges(window: int, n: int) -> list[int]:
    """n + 1 boundaries of abutting, half-open age ranges."""
    width = -(-window // n)
    return [min(i * width, window) for i in range(n)] + [window]


def state_at(stream: Stream, at: int, boundaries: Sequence[int]) -> DataFrame:
    """The rows in the window at a time, each with its one slice: ``(id, us, age, slice_no)``."""
    rows = stream.rows.where((F.col("us") <= at) & (F.lit(at) - F.col("us") < boundaries[-1])).withColumn("age", F.lit(at) - F.col("us"))
    no = reduce(lambda acc, i: F.when(F.col("age") >= boundaries[i], i).otherwise(acc), range(1, len(boundaries) - 1), F.lit(0))
    return rows.select("id", "us", "age", no.alias("slice_no"))


def sliced_operator(streams: Sequence[Stream], ranges: Sequence[tuple[int, int]], graph: JoinGraph) -> DataFrame:
    """What one node would find if partial results did not travel: every other member's age within this node's range. The union over
    nodes misses every combination that spans slices; that is what the ring is for."""
    m, out = len(streams), []
    for d in range(m):
        rows, present = streams[d].prefixed(d), [d]
        for i in (i for i in range(m) if i != d):
            lo, hi = ranges[i]
            width = hi - lo
            cell = lambda us: F.expr(f"(({us}) - pmod(({us}), {width}L)) div {width}L")  # noqa: E731, B023
            left = rows.withColumn("cell", F.explode(F.sequence(cell(f"s{d}_us - {hi - 1}L"), cell(f"s{d}_us - {lo}L"))))
            right = streams[i].prefixed(i).withColumn("cell", cell(f"s{i}_us"))
            age = F.col(f"s{d}_us") - F.col(f"s{i}_us")
            on = [left["cell"] == right["cell"], in_band(d, i, streams[i].window), age >= lo, age < hi, *graph.between(i, present)]
            rows = left.join(right, reduce(lambda a, b: a & b, on)).drop("cell")
            present.append(i)
        out.append(rows)
    names = [c for i, s in enumerate(streams) for c in s.prefixed(i).columns]
    return finish(reduce(DataFrame.unionByName, [o.select(*names) for o in out]), m, graph)


def same_slice_only(streams: Sequence[Stream], n: int, graph: JoinGraph) -> DataFrame:
    bounds = [equal_ranges(s.window, n) for s in streams]
    return reduce(DataFrame.unionByName, [sliced_operator(streams, [(b[k], b[k + 1]) for b in bounds], graph) for k in range(n)])
