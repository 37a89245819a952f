"""Adaptation at run time: caps reset by interval, passive and aggressive change of the number of nodes, what it moves, and the ring join
over layouts that change."""

from __future__ import annotations

from collections.abc import Sequence
from fractions import Fraction
from functools import reduce

from pyspark.sql import DataFrame, functions as F

from ringjoin.model import JoinGraph, Stream, default_orders
from ringjoin.ring_join import finish, in_band


def caps_by_interval(rows: DataFrame, window: int, interval: int, n: int) -> DataFrame:
    """``(interval_no, state, cap)``: the cap of an interval is last interval's state, split evenly and rounded up."""
    per = rows.groupBy(F.expr(f"(us - pmod(us, {interval}L)) div {interval}L").alias("interval_no")).count()
    state = F.round(F.col("count") * window / interval).cast("long")
    return per.select((F.col("interval_no") + 1).alias("interval_no"), state.alias("state"), F.ceil(state / n).cast("long").alias("cap"))


def relocation_moves(n: int, added: int) -> list[tuple[int, int | str, Fraction]]:
    """From n to n + added nodes: all moves (from, to, new-slice units); new nodes are called 'new1', 'new2' and so on, put after their hosts."""
    chain: list = []
    hosts = [next(k for k in range(1, n + 1) if Fraction(added * k, n) >= j) for j in range(1, added + 1)]
    for i in range(1, n + 1):
        chain.append(i)
        chain += [f"new{j}" for j, h in enumerate(hosts, 1) if h == i]
    size = Fraction(n + added, n)  # of an old slice in new ones
    held = {i: (size * (i - 1), size * i) for i in range(1, n + 1)}
    moves = []
    for at, node in enumerate(chain):
        lo, hi = Fraction(at), Fraction(at + 1)
        for i, (a, b) in held.items():
            share = min(hi, b) - max(lo, a)
            if share > 0 and i != node:
                moves.append((i, node, share))
    return moves


def removal_plan(n: int, removed: int) -> list[tuple[int | str, int, Fraction]]:
    """From n to n - removed nodes: the moves of the opposite plan, turned round."""
    return [(to, frm, share) for frm, to, share in relocation_moves(n - removed, removed)]


def chain_of(n: int, added: int) -> list[str]:
    """Nodes in the order of their new slices: new node j comes after the first old one up to which its share of the added ones is reached."""
    hosts = [-(-j * n // added) for j in range(1, added + 1)]
    return [name for i in range(1, n + 1) for name in (str(i), *[f"new{j}" for j, h in enumerate(hosts, 1) if h == i])]


def counted_moves(rows: DataFrame, window: int, n: int, added: int, at: int) -> DataFrame:
    """``(source, target, rows)``: live rows that each move of ``relocation_moves`` carries, by the slices that their ages have before and after."""
    age = f"({at}L - us)"
    live = rows.where((F.col("us") <= at) & (F.lit(at) - F.col("us") < window))
    names = F.array(*map(F.lit, chain_of(n, added)))
    both = live.select(F.expr(f"{age} * {n}L div {window}L + 1").cast("string").alias("source"), F.element_at(names, F.expr(f"CAST({age} * {n + added}L div {window}L AS INT) + 1")).alias("target"))
    return both.where("source <> target").groupBy("source", "target").agg(F.count("*").alias("rows"))


def passive_occupancy(rows: DataFrame, window: int, old: int, new: int, changed: int, at: int) -> DataFrame:
    """State at a time after ranges change from window/old to window/new: rows stored before the change keep their old slice until they
    expire, so the new layout holds alone after one window. ``(layout, slice_no, rows)``."""
    age = F.lit(at) - F.col("us")
    live = rows.where((F.col("us") <= at) & (age < window))
    wide, narrow = -(-window // old), -(-window // new)
    before = F.col("us") <= changed
    return live.select(F.when(before, "old").otherwise("new").alias("layout"), F.when(before, F.expr(f"({at}L - us) div {wide}L")).otherwise(F.expr(f"({at}L - us) div {narrow}L")).alias("slice_no")).groupBy("layout", "slice_no").agg(F.count("*").alias("rows"))


def moved_rows(rows: DataFrame, window: int, old: int, new: int, at: int) -> DataFrame:
    """``(stays, moves)``: live rows whose node differs when the ranges change at once."""
    age = F.expr(f"{at}L - us")
    live = rows.where((F.col("us") <= at) & (age < window))
    differs = F.expr(f"({at}L - us) div {-(-window // old)}L <> ({at}L - us) div {-(-window // new)}L")
    return live.agg(F.count(F.when(~differs, 1)).alias("stays"), F.count(F.when(differs, 1)).alias("moves"))


# --- the adaptive ring as a join: a version of the layout for each interval


def _floor(x: str, by: str | int) -> str:
    """SQL text of an exact floor division."""
    by = f"{by}L" if isinstance(by, int) else by
    return f"((({x}) - pmod({x}, {by})) div {by})"


def layout(rows: DataFrame, window: int, interval: int, n: int, cap: int | None = None) -> DataFrame:
    """``(version, cells, width)`` of a stream by interval: cells that a window is cut into. An interval after a counted one has so many
    that none holds more than ``cap`` rows at the rate counted; without a cap, or a count, there are ``n``. One row for each interval."""
    span = rows.agg(F.expr(_floor("min(us)", interval)).alias("lo"), F.expr(_floor(f"max(us) + {window}L", interval)).alias("hi"))
    known = span.where("lo is not null").select(F.explode(F.sequence("lo", "hi")).alias("version"))
    if cap is None:
        known = known.select("version", F.lit(None).cast("long").alias("state"))
    else:
        known = known.join(caps_by_interval(rows, window, interval, n).select(F.col("interval_no").alias("version"), "state"), "version", "left")
    cells = F.greatest(F.coalesce(F.ceil(F.col("state") / (cap or 1)), F.lit(n)), F.lit(1)).cast("long")
    return known.select("version", cells.alias("cells")).withColumn("width", F.expr(f"greatest(({window}L + cells - 1) div cells, 1L)"))


def stored(rows: DataFrame, us: str, window: int, interval: int, versions: DataFrame, relocate: bool) -> DataFrame:
    """State rows with ``version, cell, node, moved``. Passive: the layout at a row's arrival holds until it expires. With relocation a row
    is moved into every later layout that begins while it lives (``moved``: to another node than before)."""
    own = F.expr(_floor(us, interval))
    until = F.expr(_floor(f"{us} + {window - 1}L", interval)) if relocate else own
    out = rows.withColumn("version", F.explode(F.sequence(own, until))).withColumn("_own", own).join(versions, "version")
    out = out.withColumn("cell", F.expr(_floor(us, "width"))).withColumn("node", F.pmod("cell", F.col("cells") + 1))
    if not relocate:
        return out.withColumn("moved", F.lit(False)).drop("_own", "cells", "width")
    before = versions.select((F.col("version") + 1).alias("version"), F.col("cells").alias("_c"), F.col("width").alias("_w"))
    out = out.join(before, "version", "left")
    gone = (F.col("version") > F.col("_own")) & (F.pmod(F.expr(_floor(us, "_w")), F.col("_c") + 1) != F.col("node"))
    return out.withColumn("moved", F.coalesce(gone, F.lit(False))).drop("_own", "_c", "_w", "cells", "width")


def asked(probe: DataFrame, us: str, window: int, interval: int, versions: DataFrame, relocate: bool) -> DataFrame:
    """The probe side, once for each cell of each version that may hold what it meets: the versions of its whole window, or after
    relocation only the one in force."""
    first, last = F.expr(_floor(f"{us} - {window - 1}L", interval)), F.expr(_floor(us, interval))
    out = probe.withColumn("version", last) if relocate else probe.withColumn("version", F.explode(F.sequence(first, last)))
    out = out.join(versions, "version")
    lo, hi = f"{us} - {window - 1}L", us
    if not relocate:
        lo, hi = f"greatest({lo}, version * {interval}L)", f"least({us}, version * {interval}L + {interval - 1}L)"
    return out.withColumn("cell", F.explode(F.sequence(F.expr(_floor(lo, "width")), F.expr(_floor(hi, "width"))))).drop("cells", "width")


def adaptive_ring(streams: Sequence[Stream], graph: JoinGraph, interval: int, layouts: Sequence[DataFrame], relocate: bool = False) -> DataFrame:
    """The ring join over layouts that change at interval bounds. Every state row is met once: passively it has one
    cell in the version of its arrival, which every probe of its life consults; after relocation it has one cell in each version."""
    m = len(streams)
    orders = default_orders(graph, [s.window for s in streams])
    names = [c for i, s in enumerate(streams) for c in s.prefixed(i).columns]
    out = []
    for d in range(m):
        rows, present = streams[d].prefixed(d), [d]
        for i in orders[d]:
            s = streams[i]
            left = asked(rows, f"s{d}_us", s.window, interval, layouts[i], relocate)
            right = stored(s.prefixed(i), f"s{i}_us", s.window, interval, layouts[i], relocate).drop("node", "moved")
            on = [left["version"] == right["version"], left["cell"] == right["cell"], in_band(d, i, s.window), *graph.between(i, present)]
            rows = left.join(right, reduce(lambda a, b: a & b, on)).drop("version", "cell")
            present.append(i)
        out.append(rows.select(*names))
    return finish(reduce(DataFrame.unionByName, out), m, graph)
