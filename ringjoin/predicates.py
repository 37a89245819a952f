"""Join conditions: value bands, a coin with a settable selectivity, image distance (native and Arrow), token-set similarity."""

from __future__ import annotations

import numpy as np
import pyarrow as pa
from pyspark.sql import Column, functions as F, types as T

from ringjoin.model import Edge

# Multipliers and modulus of the coin (the same integer arithmetic in Spark and DuckDB).
P1, P2, SEED, MODULUS = 7919, 104729, 17, 1000003


def near(i: int, j: int, column: str, below: float) -> Edge:
    return Edge(i, j, f"abs({{i}}{column} - {{j}}{column}) < {below}")


def coin(i: int, j: int, chance: float) -> Edge:
    """Accepts a pair of ids with the given chance, always the same way."""
    return Edge(i, j, f"(({{i}}id * {P1} + {{j}}id * {P2} + {SEED}) % {MODULUS}) < {chance} * {MODULUS}")


def equal(i: int, j: int, column: str) -> Edge:
    return Edge(i, j, f"{{i}}{column} = {{j}}{column}")


def pixel_l1(a: Column | str, b: Column | str) -> Column:
    """Sum of absolute differences of two arrays of small integers, inside the JVM."""
    return F.aggregate(F.zip_with(a, b, lambda x, y: F.abs(x.cast("int") - y.cast("int"))), F.lit(0).cast("long"), lambda s, x: s + x)


@F.arrow_udf(T.LongType())
def pixel_l1_arrow(a: pa.Array, b: pa.Array) -> pa.Array:
    """The same by Arrow batches; rows of equal length."""
    n = len(a)
    if not n:
        return pa.array([], pa.int64())
    x, y = (v.flatten().to_numpy().astype(np.int64).reshape(n, -1) for v in (a, b))
    return pa.array(np.abs(x - y).sum(axis=1), pa.int64())


def tiled_l1(tiles: int, at_once: int = 1 << 25):
    """Distance of two images that are bases repeated ``tiles`` times, at full size: a batch is unrolled a bounded number of bytes at a time."""

    @F.arrow_udf(T.LongType())
    def distance(a: pa.Array, b: pa.Array) -> pa.Array:
        n = len(a)
        if not n:
            return pa.array([], pa.int64())
        x, y = (v.flatten().to_numpy().astype(np.int16).reshape(n, -1) for v in (a, b))
        rows = max(1, at_once // max(x.shape[1] * tiles, 1))
        out = [np.abs(np.tile(x[i : i + rows], tiles) - np.tile(y[i : i + rows], tiles)).sum(axis=1, dtype=np.int64) for i in range(0, n, rows)]
        return pa.array(np.concatenate(out), pa.int64())

    return distance


def jaccard(a: Column | str, b: Column | str) -> Column:
    shared = F.size(F.array_intersect(a, b))
    whole = F.size(F.array_union(a, b))
    return F.when(whole > 0, shared / whole).otherwise(F.lit(0.0))
