"""The ring join: window state cut along time into disjoint cells that never move and are never copied.

A driver at time t meets the states of the others in the cells that its windows cover; what circulates is the probe side, once
for each cell, and after each step the partial results go on to the cells of the next stream. On Spark a cell is the shuffle key
of an equi-join, the window band and the join condition are its residual. One branch for each driver stream, each with its own
probe order; the branches are disjoint, their union is the result.

What goes round is ids, times and what conditions read: wide columns (texts, bytes, arrays) that are only wanted in the result are joined to it
last. Partial results that share the members which the next step's conditions read travel as one pack, so a condition is checked once for
all of them. A cell with more rows than ``most`` is split disjointly; only its probes are copied, to each part.
"""

from __future__ import annotations

from collections.abc import Sequence
from functools import reduce

from pyspark.sql import Column, DataFrame, functions as F

from ringjoin.model import JoinGraph, ProbeOrders, RingSpec, Stream, default_orders, floor_div


def with_cell(rows: DataFrame, us: str, width: int, name: str = "cell") -> DataFrame:
    return rows.withColumn(name, floor_div(us, width))


def fan_out(probe: DataFrame, us: str, window: int, width: int, name: str = "cell") -> DataFrame:
    """One row of the probe side for each cell that may hold members not older than the window."""
    return probe.withColumn(name, F.explode(F.sequence(floor_div(f"{us} - {window - 1}L", width), floor_div(us, width))))


def in_band(driver: int, other: int, window: int) -> Column:
    """``other`` is before the driver in the total order and younger than its window."""
    t, u = F.col(f"s{driver}_us"), F.col(f"s{other}_us")
    before = (u <= t) if other < driver else (u < t)
    return before & (t - u < window)


def split_cells(left: DataFrame, right: DataFrame, row_id: str, most: int) -> tuple[DataFrame, DataFrame, list[str]]:
    """Both sides with a ``part``: cells of the state with more than ``most`` rows are dealt over parts, a probe visits all of its cell's."""
    hot = right.groupBy("cell").count().where(F.col("count") > most).select("cell", F.ceil(F.col("count") / most).cast("int").alias("parts"))
    parts = F.coalesce("parts", F.lit(1))
    left = left.join(hot, "cell", "left").withColumn("part", F.explode(F.sequence(F.lit(0), parts - 1))).drop("parts")
    right = right.join(hot, "cell", "left").withColumn("part", F.pmod(F.xxhash64(row_id), parts).cast("int")).drop("parts")
    return left, right, ["cell", "part"]


PLAIN = ("byte", "short", "integer", "long", "boolean", "float", "double", "string", "binary", "date", "timestamp", "timestamp_ntz", "decimal")  # what packs may be grouped by


def pack(partial: DataFrame, head: Sequence[int], lo: str, hi: str, window: int) -> DataFrame | None:
    """Partials with the same members ``head`` as one row with what else they have in its list ``rest``; ``lo`` and ``hi`` bound the times that any
    of them may meet, those of a pack begin in one span as long as the window. None if a column of ``head`` can't be grouped by."""
    mine = [f for f in partial.schema.fields if f.name.startswith(tuple(f"s{j}_" for j in head))]
    rest = [c for c in partial.columns if c not in {f.name for f in mine}]
    if any(f.dataType.typeName() not in PLAIN for f in mine):
        return None
    floats = [f.name for f in mine if f.dataType.typeName() in ("float", "double")]  # grouping by them changes -0.0
    keys = [F.col(f.name).alias(f"key_{f.name}" if f.name in floats else f.name) for f in mine]
    packed = partial.groupBy(*keys, floor_div(lo, window).alias("first")).agg(F.min(F.expr(lo)).alias("lo"), F.max(F.expr(hi)).alias("hi"), F.collect_list(F.struct(*rest)).alias("rest"), *[F.first(c).alias(c) for c in floats])
    return packed.select("lo", "hi", "rest", *[f.name for f in mine])


def meet(partial: DataFrame, state: Stream, i: int, present: Sequence[int], lo: str, hi: str, width: int, bands: dict[int, Column], graph: JoinGraph, most: int | None = None) -> DataFrame:
    """Partials and the state of stream ``i`` in the cells between the partials' ``lo`` and ``hi``; ``bands`` says by member when the two are in
    time. Partials are packed where a condition reads some of their members; a pack lists rows of one stream, so it has no more than that has in
    some windows."""
    read = [j for j in present if graph.connected(i, [j])]
    listed = next((j for j in reversed(present) if j not in read), None) if read else None
    head = [j for j in present if j != listed]
    packed = None if listed is None else pack(partial, head, lo, hi, state.window)
    left = partial if packed is None else packed
    lo, hi = (lo, hi) if packed is None else ("lo", "hi")
    left = left.withColumn("cell", F.explode(F.sequence(floor_div(lo, width), floor_div(hi, width))))
    right = with_cell(state.prefixed(i), f"s{i}_us", width)
    keys = ["cell"]
    if most:
        left, right, keys = split_cells(left, right, f"s{i}_id", most)
    timed = list(bands.values()) if packed is None else [F.col(f"s{i}_us").between(F.col("lo"), F.col("hi")), *[on for j, on in bands.items() if j in head]]
    residual = reduce(lambda a, b: a & b, [*[left[k] == right[k] for k in keys], *timed, *graph.between(i, present)])
    out = left.join(right, residual).drop(*keys)
    if packed is None:
        return out
    out = out.select(*[c for c in out.columns if c not in ("lo", "hi", "rest")], F.inline("rest"))
    late = [on for j, on in bands.items() if j not in head]
    return out.where(reduce(lambda a, b: a & b, late)) if late else out


def extend(partial: DataFrame, state: Stream, i: int, driver: int, present: Sequence[int], graph: JoinGraph, ring: RingSpec, most: int | None = None) -> DataFrame:
    """One probe step: partials meet the state of stream ``i`` in its cells."""
    t = f"s{driver}_us"
    return meet(partial, state, i, present, f"{t} - {state.window - 1}L", t, ring.cell_width(i, state.window), {driver: in_band(driver, i, state.window)}, graph, most)


def read_later(streams: Sequence[Stream], graph: JoinGraph, keep: Sequence[str], done: Sequence[int] = ()) -> list[str]:
    """Prefixed columns that are wanted in the result or read by a condition that waits for a stream not in ``done`` (functions may read anything)."""
    left = [e for e in graph.edges if e.i not in done or e.j not in done]
    out = []
    for i, s in enumerate(streams):
        for c in s.rows.columns:
            read = any(i in (e.i, e.j) and (e.make or f"{{{'i' if e.i == i else 'j'}}}{c}" in e.text) for e in left)
            if c in ("id", "us") or graph.whole or read or f"s{i}_{c}" in keep:
                out.append(f"s{i}_{c}")
    return out


def branch(streams: Sequence[Stream], driver: int, order: Sequence[int], graph: JoinGraph, ring: RingSpec, most: int | None = None, keep: Sequence[str] | None = None) -> DataFrame:
    """A driver's results, with the columns ``keep`` besides ids and times (all if that is None)."""
    out, present = streams[driver].prefixed(driver), [driver]
    for i in order:
        out = extend(out, streams[i], i, driver, present, graph, ring, most)
        present.append(i)
        if keep is not None:
            wanted = read_later(streams, graph, keep, present)
            out = out.select(*[c for c in out.columns if c in wanted])
    return out


def wide_and_unread(streams: Sequence[Stream], graph: JoinGraph, keep: Sequence[str]) -> dict[int, list[str]]:
    """Columns of ``keep`` by stream that need not go round: not of a fixed width, and read by no condition (conditions that are functions may
    read anything)."""
    if graph.whole or any(e.make for e in graph.edges):
        return {}
    out: dict[int, list[str]] = {}
    for i, s in enumerate(streams):
        for f in s.rows.schema.fields:
            wide = f.dataType.typeName() in ("string", "binary", "array", "map", "struct", "variant")
            read = any((e.i == i and f"{{i}}{f.name}" in e.text) or (e.j == i and f"{{j}}{f.name}" in e.text) for e in graph.edges)
            if wide and not read and f"s{i}_{f.name}" in keep:
                out.setdefault(i, []).append(f.name)
    return out


def finish(rows: DataFrame, m: int, graph: JoinGraph, keep: Sequence[str] = ()) -> DataFrame:
    if graph.whole:
        rows = rows.where(graph.whole())
    out = F.greatest(*[F.col(f"s{i}_us") for i in range(m)]) if m > 1 else F.col("s0_us")
    return rows.select(*[F.col(f"s{i}_id").alias(f"id_{i}") for i in range(m)], out.alias("out_us"), *keep)


def ring_join(streams: Sequence[Stream], graph: JoinGraph, ring: RingSpec | int, orders: ProbeOrders | None = None, keep: Sequence[str] = (), drivers: Sequence[int] | None = None, most: int | None = None) -> DataFrame:
    """All combinations whose members are younger than their windows at the time of the last one and satisfy the graph:
    ``(id_0 .. id_m, out_us, *keep)``; ``keep`` names prefixed payload columns, ``drivers`` restricts to their branches, ``most`` splits
    larger cells. Ids of a stream with late columns must be its own (one row for each)."""
    m = len(streams)
    ring = RingSpec.equal(ring, m) if isinstance(ring, int) else ring
    orders = orders or default_orders(graph, [s.window for s in streams])
    late = wide_and_unread(streams, graph, keep)
    whole = list(streams)
    streams = [Stream(s.name, s.rows.drop(*late.get(i, [])), s.window) for i, s in enumerate(streams)]
    columns = read_later(streams, graph, keep, range(m))
    branches = [branch(streams, d, orders[d], graph, ring, most, keep).select(*columns) for d in (range(m) if drivers is None else drivers)]
    now = [c for c in keep if c in columns]
    out = finish(reduce(DataFrame.unionByName, branches), m, graph, now)
    for i, names in late.items():
        out = out.join(whole[i].rows.select(F.col("id").alias(f"id_{i}"), *[F.col(c).alias(f"s{i}_{c}") for c in names]), f"id_{i}")
    return out.select(*[f"id_{i}" for i in range(m)], "out_us", *keep)


def partials_by_step(streams: Sequence[Stream], graph: JoinGraph, ring: RingSpec | int, orders: ProbeOrders | None = None) -> DataFrame:
    """``(driver, step, mask, partials, carried)``: partial results after each step, their schema mask, and the rows that the fan-out
    ships for them."""
    m = len(streams)
    ring = RingSpec.equal(ring, m) if isinstance(ring, int) else ring
    orders = orders or default_orders(graph, [s.window for s in streams])
    out = []
    for d in range(m):
        rows, present, mask = streams[d].prefixed(d), [d], 1 << d
        for step, i in enumerate([None, *orders[d]]):
            if i is not None:
                rows, mask = extend(rows, streams[i], i, d, present, graph, ring), mask | 1 << i
                present.append(i)
            last = step == m - 1
            ships = F.lit(0) if last else F.lit(ring.lengths[orders[d][step]])
            out.append(rows.agg(F.count("*").alias("partials")).select(F.lit(d).alias("driver"), F.lit(step).alias("step"), F.lit(mask).alias("mask"), "partials", (F.col("partials") * ships).cast("long").alias("carried")))
    return reduce(DataFrame.unionByName, out)
