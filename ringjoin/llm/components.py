"""Distributed connected components by alternating star contractions.

Every round replaces each edge by edges to the smallest neighbour, first among larger neighbours and then among smaller
ones; the edge set turns into one star per component in a logarithmic number of rounds. Only minima are gathered per
node (combined before the shuffle), never a neighbour list, so a hub with many links costs no task its memory.
"""

from __future__ import annotations

from pyspark.sql import DataFrame, functions as F

from ringjoin.llm.scratch import Scratch


def _minimum(both: DataFrame) -> DataFrame:
    return both.groupBy("u").agg(F.least(F.min("v"), F.first("u")).alias("m"))


def _large_star(edges: DataFrame) -> DataFrame:
    both = edges.select("u", "v").union(edges.select(F.col("v").alias("u"), F.col("u").alias("v")))
    out = both.join(_minimum(both), "u").where("v > u").select(F.col("v").alias("u"), F.col("m").alias("v"))
    return out.where("u <> v").distinct()


def _small_star(edges: DataFrame) -> DataFrame:
    down = edges.select(F.greatest("u", "v").alias("u"), F.least("u", "v").alias("v"))
    low = down.groupBy("u").agg(F.min("v").alias("m"))
    links = down.join(low, "u").select(F.col("v").alias("u"), F.col("m").alias("v")).union(low.select("u", F.col("m").alias("v")))
    return links.where("u <> v").distinct()


def connected_components(edges: DataFrame, scratch: Scratch, name: str = "cc") -> DataFrame:
    """``edges(u, v)`` of longs -> ``(node, component)`` with the smallest node as component; only nodes that have an edge.

    Self loops and repeated edges are ignored. No edges give no rows.
    """
    now = scratch.keep(edges.where("u <> v").select(F.greatest("u", "v").alias("u"), F.least("u", "v").alias("v")).distinct(), f"{name}0")
    mark, k = None, 0
    while True:
        seen = now.agg(F.count("*").alias("n"), F.coalesce(F.sum(F.xxhash64("u", "v").cast("decimal(38,0)")), F.lit(0)).alias("h")).first()
        if mark == (seen.n, seen.h) or not seen.n:
            return now.select(F.col("u").alias("node"), F.col("v").alias("component")).union(now.select("v", "v").distinct())
        mark, k = (seen.n, seen.h), k + 1
        now = scratch.keep(_small_star(_large_star(now)), f"{name}{k}")
        scratch.drop(f"{name}{k - 1}")
