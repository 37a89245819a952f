"""Streams, windows, rings and join graphs.

A stream is a DataFrame with ``id`` (long), ``us`` (long, microseconds since the epoch or a logical clock) and payload columns. Inside
a join the columns of stream number i carry the prefix ``s<i>_``. All results are ordered by (us, stream number, id): the last member
of a combination in that order is its driver, so equal timestamps (day-granular tables have many) give each result once.
"""

from __future__ import annotations

from collections.abc import Callable, Sequence
from dataclasses import dataclass, field

from pyspark.sql import Column, DataFrame, functions as F

HOUR = 3_600_000_000


@dataclass(frozen=True)
class Stream:
    name: str
    rows: DataFrame
    window: int

    def prefixed(self, i: int) -> DataFrame:
        return self.rows.select(*[F.col(c).alias(f"s{i}_{c}") for c in self.rows.columns])


def validate_stream(stream: Stream) -> Stream:
    """Fails early on a missing or mistyped column or an empty window."""
    kinds = dict(stream.rows.dtypes)
    for c in ("id", "us"):
        if kinds.get(c) != "bigint":
            raise ValueError(f"stream {stream.name}: column {c} must be bigint, is {kinds.get(c)}")
    if stream.window <= 0:
        raise ValueError(f"stream {stream.name}: the window must be positive")
    return stream


@dataclass(frozen=True)
class Edge:
    """A condition between streams ``i`` and ``j``: SQL text over ``{i}`` and ``{j}`` as column prefixes (one text for Spark and for the
    oracle), or a function of the two prefixes that gives a column."""

    i: int
    j: int
    text: str = ""
    make: Callable[[str, str], Column] | None = None

    def column(self) -> Column:
        a, b = f"s{self.i}_", f"s{self.j}_"
        return self.make(a, b) if self.make else F.expr(self.text.format(i=a, j=b))

    def sql(self) -> str:
        return self.text.format(i=f"s{self.i}_", j=f"s{self.j}_")


@dataclass(frozen=True)
class JoinGraph:
    """Pairwise conditions, and one condition over whole tuples that is checked last."""

    edges: tuple[Edge, ...] = ()
    whole: Callable[[], Column] | None = None

    def between(self, new: int, present: Sequence[int]) -> list[Column]:
        return [e.column() for e in self.edges if (e.i == new and e.j in present) or (e.j == new and e.i in present)]

    def connected(self, new: int, present: Sequence[int]) -> bool:
        return any((e.i == new and e.j in present) or (e.j == new and e.i in present) for e in self.edges)


@dataclass(frozen=True)
class RingSpec:
    """Ring length of each stream: its window is cut into that many slices."""

    lengths: tuple[int, ...]

    @staticmethod
    def equal(n: int, streams: int) -> RingSpec:
        return RingSpec((n,) * streams)

    def cell_width(self, i: int, window: int) -> int:
        return max(1, -(-window // self.lengths[i]))


@dataclass(frozen=True)
class StreamStats:
    """Arrival rate (tuples a second), window (seconds) and join selectivity of each stream."""

    rate: tuple[float, ...]
    window: tuple[float, ...]
    selectivity: tuple[float, ...]
    sizes: tuple[float, ...] = field(init=False)

    def __post_init__(self):
        object.__setattr__(self, "sizes", tuple(r * w for r, w in zip(self.rate, self.window, strict=True)))


ProbeOrders = dict[int, list[int]]


def default_orders(graph: JoinGraph, sizes: Sequence[float]) -> ProbeOrders:
    """For each driver: next the stream with the least state, those with a condition on what is present first."""
    orders: ProbeOrders = {}
    for d in range(len(sizes)):
        present, rest = [d], [i for i in range(len(sizes)) if i != d]
        while rest:
            nxt = min(rest, key=lambda i: (not graph.connected(i, present), sizes[i], i))
            present.append(nxt)
            rest.remove(nxt)
        orders[d] = present[1:]
    return orders


def floor_div(x: str, by: int) -> Column:
    """Exact integer floor division of a long SQL expression, below zero too."""
    return F.expr(f"(({x}) - pmod(({x}), {by}L)) div {by}L")
