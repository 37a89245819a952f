"""Reference semantics of the multi-way window join, plain and split by driver, and count windows."""

from __future__ import annotations

from collections.abc import Sequence
from functools import reduce

from pyspark.sql import Column, DataFrame, Window as W, functions as F

from ringjoin.model import JoinGraph, ProbeOrders, Stream, default_orders, floor_div
from ringjoin.ring_join import branch, finish
from ringjoin.model import RingSpec


def pair_band(i: int, wi: int, j: int, wj: int) -> Column:
    """What being younger than the windows at the last member's time says about two members."""
    a, b = F.col(f"s{i}_us"), F.col(f"s{j}_us")
    return (b - a < wi) & (a - b < wj)


def exact(streams: Sequence[Stream], graph: JoinGraph) -> DataFrame:
    """The definition, as a chain of range joins: the answer that every method must give. Rows meet where their times may: a later stream's
    row has one cell, what is joined so far is sent to the cells that all its members' windows leave open."""
    rows = streams[0].prefixed(0)
    for i in range(1, len(streams)):
        width = max(s.window for s in streams)
        lo = ", ".join(f"s{j}_us - {streams[i].window - 1}L" for j in range(i))
        hi = ", ".join(f"s{j}_us + {streams[j].window - 1}L" for j in range(i))
        lo, hi = (f"greatest({lo})", f"least({hi})") if i > 1 else (lo, hi)
        left = rows.withColumn("cell", F.explode(F.sequence(floor_div(lo, width), floor_div(hi, width))))
        right = streams[i].prefixed(i).withColumn("cell", floor_div(f"s{i}_us", width))
        on = [left["cell"] == right["cell"], *[pair_band(j, streams[j].window, i, streams[i].window) for j in range(i)], *graph.between(i, range(i))]
        rows = left.join(right, reduce(lambda a, b: a & b, on)).drop("cell")
    return finish(rows, len(streams), graph)


def by_driver(streams: Sequence[Stream], graph: JoinGraph, orders: ProbeOrders | None = None) -> DataFrame:
    """Branches by the stream of the last member; each has its own probe order. One cell as wide as the window."""
    m = len(streams)
    orders = orders or default_orders(graph, [s.window for s in streams])
    out = [branch(streams, d, orders[d], graph, RingSpec.equal(1, m)).withColumn("driver", F.lit(d)) for d in range(m)]
    names = out[0].columns
    return finish(reduce(DataFrame.unionByName, [o.select(*names) for o in out]), m, graph, ["driver"])


def mwj_sql(tables: Sequence[str], windows: Sequence[int], graph: JoinGraph, extra: Sequence[str] = ()) -> str:
    """The definition as SQL for DuckDB; each table is a SELECT with columns ``s<i>_id, s<i>_us, ...``."""
    m = len(tables)
    text = f"SELECT {', '.join(f's{i}_id AS id_{i}' for i in range(m))}, greatest({', '.join(f's{i}_us' for i in range(m))}) AS out_us"
    text += "".join(f", {e}" for e in extra) + f" FROM ({tables[0]}) t0"
    for i in range(1, m):
        on = []
        for j in range(i):
            on += [f"abs(s{j}_us - s{i}_us) < {windows[i]}"] if windows[i] == windows[j] else [f"s{i}_us - s{j}_us < {windows[j]}", f"s{j}_us - s{i}_us < {windows[i]}"]
        on += [e.sql() for e in graph.edges if max(e.i, e.j) == i]
        text += f" JOIN ({tables[i]}) t{i} ON {' AND '.join(on)}"
    return text


def count_windows(streams: Sequence[Stream], last: Sequence[int], graph: JoinGraph) -> DataFrame:
    """Windows of the ``last[j]`` latest tuples of each stream instead of time.

    Every tuple carries how many tuples of each stream came up to it in the total order. Blocks of time are counted first and their
    offsets added, so no window runs over the whole table in one task beyond one row for each block.
    """
    m = len(streams)
    every = reduce(DataFrame.unionByName, [s.rows.select(F.lit(i).alias("no"), "id", "us") for i, s in enumerate(streams)])
    span = every.agg(F.min("us").alias("lo"), F.max("us").alias("hi")).first()
    if span.lo is None:
        return exact(streams, graph)
    width = max(1, (span.hi - span.lo) // 256 + 1)
    blocks = every.withColumn("block", F.expr(f"(us - {span.lo}L) div {width}L"))
    own = [F.count(F.when(F.col("no") == j, 1)) for j in range(m)]
    totals = blocks.groupBy("block").agg(*[own[j].alias(f"b{j}") for j in range(m)])
    before = W.orderBy("block").rowsBetween(W.unboundedPreceding, -1)
    offsets = totals.select("block", *[F.coalesce(F.sum(f"b{j}").over(before), F.lit(0)).alias(f"o{j}") for j in range(m)])
    inside = W.partitionBy("block").orderBy("us", "no", "id").rowsBetween(W.unboundedPreceding, W.currentRow)
    seen = blocks.join(offsets, "block").select("no", "id", *[(F.col(f"o{j}") + own[j].over(inside)).alias(f"c{j}") for j in range(m)])
    clocked = []
    for i, s in enumerate(streams):
        mine = seen.where(F.col("no") == i).drop("no")
        clocked.append(s.rows.join(mine, "id"))
    out = []
    orders = default_orders(graph, list(last))
    for d in range(m):
        rows, present = clocked[d].select(*[F.col(c).alias(f"s{d}_{c}") for c in clocked[d].columns]), [d]
        for i in orders[d]:
            right = clocked[i].select(*[F.col(c).alias(f"s{i}_{c}") for c in clocked[i].columns]).withColumn("cell", F.expr(f"s{i}_c{i} div {last[i]}L"))
            clock = F.col(f"s{d}_c{i}")
            left = rows.withColumn("cell", F.explode(F.sequence(F.expr(f"greatest(s{d}_c{i} - {last[i] - 1}L, 0L) div {last[i]}L"), F.expr(f"s{d}_c{i} div {last[i]}L"))))
            on = [left["cell"] == right["cell"], right[f"s{i}_c{i}"] <= clock, right[f"s{i}_c{i}"] > clock - last[i], *graph.between(i, present)]
            rows = left.join(right, reduce(lambda a, b: a & b, on)).drop("cell")
            present.append(i)
        out.append(rows)
    names = [c for i, s in enumerate(clocked) for c in [f"s{i}_{x}" for x in s.columns]]
    return finish(reduce(DataFrame.unionByName, [o.select(*names) for o in out]), m, graph)


def missing_and_extra(found: DataFrame, truth: DataFrame) -> DataFrame:
    """``(missing, extra, redundant)`` of a method's rows against the definition's; each side is computed once."""
    cols = truth.columns
    tagged = lambda d, f, t: d.select(*cols, F.lit(f).cast("long").alias("_f"), F.lit(t).cast("long").alias("_t"))
    per = tagged(found, 1, 0).unionByName(tagged(truth, 0, 1)).groupBy(*cols).agg(F.sum("_f").alias("f"), F.sum("_t").alias("t"))
    total = lambda x, name: F.coalesce(F.sum(x), F.lit(0)).cast("long").alias(name)
    return per.agg(total(F.greatest(F.col("t") - F.col("f"), F.lit(0)), "missing"), F.count(F.when((F.col("f") > 0) & (F.col("t") == 0), 1)).alias("extra"), total(F.greatest(F.col("f") - 1, F.lit(0)), "redundant"))
