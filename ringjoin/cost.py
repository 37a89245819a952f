"""Cost model of the ring: pairs, workloads, service and network. Pure functions over a few numbers, and grids as DataFrames.

``k``: state sizes met by a driver along its order (its own first), ``s``: selectivity of each probe. Times in seconds.
"""

from __future__ import annotations

from collections.abc import Sequence
from dataclasses import dataclass


@dataclass(frozen=True)
class Times:
    join: float = 10e-6
    purge: float = 1e-6
    insert: float = 1e-6
    xfer: float = 100e-6
    hop: float = 1e-3


def partials(k: Sequence[float], s: Sequence[float]) -> list[float]:
    """Partial results after each step: 1 (the driver), then growing by state size and selectivity; the last entry is results."""
    out = [1.0]
    for size, chance in zip(k[1:], s[1:], strict=True):
        out.append(out[-1] * size * chance)
    return out


def pairs(k: Sequence[float], s: Sequence[float], mode: str = "nested_loop") -> float:
    """Pairs that a driver's probes evaluate. ``printed`` multiplies in the selectivity of the step itself and counts state from the driver's on."""
    if mode == "printed":
        total, product = 0.0, 1.0
        for size, chance in zip(k[:-1], s[:-1], strict=True):
            product *= size * chance
            total += product
        return total
    return sum(i * size for i, size in zip(partials(k, s)[:-1], k[1:], strict=True))


def central(k, s, t: Times = Times(), mode: str = "nested_loop") -> float:
    return t.insert + t.purge + t.join * pairs(k, s, mode)


def ring(k, s, n: int, t: Times = Times(), mode: str = "nested_loop") -> float:
    return central(k, s, t, mode) + t.xfer * n * sum(partials(k, s)[:-1])


def ratio_equal(size: float, n: int, t: Times = Times()) -> float:
    """Workload of the ring over the central one for equal streams."""
    return 1 + t.xfer * n / (size * t.join)


def service_rate(k, s, n: int, t: Times = Times()) -> float:
    return 1 / ring(k, s, n, t)


def pipelined_rate(k, s, n: int, t: Times = Times()) -> float:
    return n * service_rate(k, s, n, t)


def network(size: float, chance: float, m: int, n: int) -> dict[str, float]:
    """Partial results, their traffic on n hops, and that traffic over the final results' (equal streams, unit rate)."""
    x = size * chance
    inner = sum(x**i for i in range(1, m - 1)) if m > 2 else 0.0
    return {"partials": 1 + inner, "traffic": n * (1 + inner), "results": x ** (m - 1), "ratio": n / x}


def grid(states, chances: Sequence[float], longest: int, t: Times = Times()):
    """``states(state)`` -> ``(s, n, central_us, ring_us, ratio, ratio_equal, service, pipelined)`` of three equal streams as SQL columns;
    workloads in microseconds."""
    from pyspark.sql import functions as F

    s, n, size = F.col("s"), F.col("n"), F.col("state")
    rows = states.select("state", F.explode(F.array(*map(F.lit, chances))).alias("s")).select("state", "s", F.explode(F.sequence(F.lit(1).cast("long"), F.lit(longest).cast("long"))).alias("n"))
    central_s = t.insert + t.purge + t.join * (size + size * s * size)
    ring_s = central_s + t.xfer * n * (1 + size * s)
    return rows.select("s", "n", (central_s * 1e6).alias("central_us"), (ring_s * 1e6).alias("ring_us"), (ring_s / central_s).alias("ratio"), (1 + t.xfer * n / (size * t.join)).alias("ratio_equal"), (1 / ring_s).alias("service"), (n / ring_s).alias("pipelined"))
