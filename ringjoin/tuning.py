"""Ring length for rate or latency, bandwidth floor, and initial lengths of unequal streams."""

from __future__ import annotations

import math
from collections.abc import Sequence
from functools import reduce

from pyspark.sql import DataFrame, functions as F

from ringjoin.cost import Times, central, partials
from ringjoin.model import JoinGraph, Stream, floor_div
from ringjoin.window_join import pair_band


def output_rate(single: float, n: float, size: float, t: Times = Times()) -> float:
    """Output rate of n saturated nodes from that of one."""
    return single / (1 / n + t.xfer / (size * t.join))


def output_limit(single: float, size: float, t: Times = Times()) -> float:
    return single * size * t.join / t.xfer


def latency(n: float, load: float, size: float, m: int, t: Times = Times()) -> float:
    """Mean response latency: waiting for the way to the node, then the slower of its work and the partials' rounds."""
    return (n - 1) / 2 * t.hop + max(load / n + t.xfer * load / (size * t.join), m * n * t.hop)


def turning_points(load: float, size: float, m: int, t: Times = Times()) -> tuple[float, float]:
    """Where the two terms of the maximum meet, and where way and work balance."""
    c = t.xfer * load / (size * t.join)
    n1 = (c + math.sqrt(c * c + 4 * m * t.hop * load)) / (2 * m * t.hop)
    n2 = (1 + math.sqrt(1 + 8 * load / t.hop)) / 2
    return n1, n2


def optimal_length(load: float, size: float, m: int, t: Times = Times(), most: int = 10_000) -> int:
    """Integer length of least latency: the better neighbour of the smaller turning point."""
    at = min(turning_points(load, size, m, t))
    near = {min(max(1, int(at) + d), most) for d in (-2, -1, 0, 1, 2)}
    return min(sorted(near), key=lambda n: latency(n, load, size, m, t))


def bandwidth_floor(tuple_bytes: float, sizes: Sequence[float], n: int, t: Times = Times()) -> float:
    """Bytes a second that keep the slowest slice's work from waiting for the network."""
    return tuple_bytes / (t.join * min(sizes) / n)


def initial_lengths(sizes: Sequence[float], selectivity: Sequence[Sequence[float]], t: Times = Times(), most: int = 64) -> list[int]:
    """Lengths of unequal streams, in ascending order of state size times mean selectivity; lengths not yet known count as the one tried."""
    m = len(sizes)
    key = [sizes[i] * sum(selectivity[i][j] for j in range(m) if j != i) / max(m - 1, 1) for i in range(m)]
    lengths: dict[int, int] = {}
    for i in sorted(range(m), key=lambda i: (key[i], i)):
        def cost(n: int, i: int = i) -> float:
            total = 0.0
            for d in range(m):
                k = [sizes[d], *[sizes[j] for j in range(m) if j != d]]
                s = [1.0, *[selectivity[d][j] for j in range(m) if j != d]]
                others = [lengths.get(j, n) for j in range(m) if j != d]
                work = sum(t.join * a * b / c for a, b, c in zip(partials(k, s)[:-1], k[1:], others, strict=True))
                send = t.xfer * sum(a * c for a, c in zip(partials(k, s)[:-1], others, strict=True))
                total += max(work + send / max(others), m * max(others) * t.hop) + (max(others) - 1) / 2 * t.hop
            return total

        lengths[i] = min(range(1, most + 1), key=cost)
    return [lengths[i] for i in range(m)]


def collect_stats(streams: Sequence[Stream]) -> DataFrame:
    """``(stream_no, rows, rate, state)``: one aggregate a stream; rate in tuples a second, state in tuples within the window."""
    out = None
    for i, s in enumerate(streams):
        one = s.rows.agg(F.count("*").alias("rows"), ((F.max("us") - F.min("us")) / 1e6).alias("span"))
        rate = F.when(F.col("span") > 0, F.col("rows") / F.col("span")).otherwise(0.0)
        one = one.select(F.lit(i).alias("stream_no"), "rows", rate.alias("rate"), (rate * s.window / 1e6).alias("state"))
        out = one if out is None else out.union(one)
    return out


def pair_selectivity(streams: Sequence[Stream], graph: JoinGraph, every: int = 1) -> DataFrame:
    """``(i, j, pairs, passed)`` of each pair of streams with a condition: pairs within both windows, and those that pass. Sampled by whole cells
    (as wide as the window) of the second stream, one in ``every``, so that a sampled row has all its partners."""
    out = []
    for i, j in sorted({(min(e.i, e.j), max(e.i, e.j)) for e in graph.edges}):
        a, b = streams[i], streams[j]
        width = max(a.window, b.window)
        left = a.prefixed(i).withColumn("cell", F.explode(F.sequence(floor_div(f"s{i}_us - {a.window - 1}L", width), floor_div(f"s{i}_us + {b.window - 1}L", width))))
        right = b.prefixed(j).withColumn("cell", floor_div(f"s{j}_us", width)).where(F.pmod("cell", F.lit(every)) == 0)
        ok = reduce(lambda x, y: x & y, graph.between(j, [i]))
        met = left.join(right, "cell").where(pair_band(i, a.window, j, b.window))
        out.append(met.agg(F.count("*").alias("pairs"), F.count(F.when(ok, 1)).alias("passed")).select(F.lit(i).alias("i"), F.lit(j).alias("j"), "pairs", "passed"))
    return reduce(DataFrame.unionByName, out)


def measure_times(streams: Sequence[Stream], graph: JoinGraph) -> Times:
    """Terms of the model as this cluster shows them: the first condition over all pairs in the window, less the same without it; a row's
    shuffle, less its scan; a stage with nothing to do. Each job runs once before it is timed."""
    import time

    def seconds(df: DataFrame) -> float:
        run = lambda: df.write.format("noop").mode("overwrite").save()
        run()
        began = time.perf_counter()
        run()
        return time.perf_counter() - began

    spark = streams[0].rows.sparkSession
    met = pair_selectivity(streams, graph)
    pairs = met.agg(F.sum("pairs").alias("n")).first().n or 0
    rows = reduce(DataFrame.unionByName, [s.rows.select("id", "us") for s in streams])
    n = rows.count()
    empty = seconds(spark.range(1))
    scan = seconds(rows)
    sent = seconds(rows.repartition("id"))
    joined = seconds(met)
    return Times(join=max(joined - sent, 1e-9) / max(pairs, 1), xfer=max(sent - scan, 1e-9) / max(n, 1), hop=empty)


def grid(spark, load: float, size: float, m: int, longest: int, t: Times = Times()) -> DataFrame:
    """``(n, latency, rate_gain)`` for all lengths, as SQL columns."""
    n = F.col("n")
    lat = (n - 1) / 2 * t.hop + F.greatest(load / n + t.xfer * load / (size * t.join), m * n * t.hop)
    return spark.range(1, longest + 1).select(F.col("id").alias("n")).select("n", lat.alias("latency"), (1 / (1 / n + t.xfer / (size * t.join))).alias("rate_gain"))


def load_of(size: float, chance: float, m: int, t: Times = Times()) -> float:
    return central([size] * m, [chance] * m, t)


def counted_state(rows: DataFrame, streams: int, window: int) -> DataFrame:
    """``rows(us)`` of so many streams -> ``(state double)``: tuples of a stream within the window, counted over the whole table."""
    span = F.expr("nullif(max(us) - min(us), 0)")
    return rows.agg((F.count("*") * F.lit(window) / (F.lit(float(streams)) * span)).alias("state"))


def load_column(size, chance, t: Times = Times()):
    """``load_of`` of three streams as a column."""
    return t.insert + t.purge + t.join * (size + size * chance * size)


def latency_column(n, load, size, m: int, t: Times = Times()):
    """``latency`` as a column."""
    return (n - 1) / 2 * t.hop + F.greatest(load / n + t.xfer * load / (size * t.join), m * n * t.hop)
