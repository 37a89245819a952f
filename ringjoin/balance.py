"""Balance of state over nodes: boundaries by count, count-capped slices, stepped loads."""

from __future__ import annotations

from pyspark.sql import DataFrame, Window as W, functions as F

BUCKETS = 4096


def count_boundaries(rows: DataFrame, n: int, accuracy: int = 10_000) -> list[int]:
    """n - 1 inner time boundaries that leave about equally many rows in each part; one aggregate, no sort."""
    shares = [i / n for i in range(1, n)]
    if not shares:
        return []
    got = rows.agg(F.percentile_approx("us", F.array(*map(F.lit, shares)), accuracy).alias("q")).first().q
    return list(got or [])


def exact_parts(rows: DataFrame, n: int) -> DataFrame:
    """``(id, us, node)`` by exact rank. Ranks come from counts of time buckets, so no task sees more than a bucket."""
    span = rows.agg(F.min("us").alias("lo"), F.max("us").alias("hi"), F.count("*").alias("n")).first()
    if not span.n:
        return rows.select("id", "us", F.lit(0).alias("node"))
    width = (span.hi - span.lo) // BUCKETS + 1
    b = rows.select("id", "us", F.expr(f"(us - {span.lo}L) div {width}L").alias("bucket"))
    before = b.groupBy("bucket").count().withColumn("before", F.coalesce(F.sum("count").over(W.orderBy("bucket").rowsBetween(W.unboundedPreceding, -1)), F.lit(0))).drop("count")
    rank = F.col("before") + F.row_number().over(W.partitionBy("bucket").orderBy("us", "id")) - 1
    return b.join(before, "bucket").select("id", "us", F.floor(rank * n / span.n).cast("int").alias("node"))


def smooth(state: DataFrame, cap: int, n: int) -> DataFrame:
    """State at a time ``(id, us)`` -> node by count: the youngest ``cap`` rows stay at the head, overflow is pushed on, the tail takes
    the rest (it is bounded by time only). Ranks come from counts of time buckets, so no task sees more than a bucket."""
    span = state.agg(F.min("us").alias("lo"), F.max("us").alias("hi")).first()
    if span.lo is None:
        return state.select("id", "us", F.lit(0).alias("node"))
    width = (span.hi - span.lo) // BUCKETS + 1
    b = state.select("id", "us", F.expr(f"({span.hi}L - us) div {width}L").alias("bucket"))
    before = b.groupBy("bucket").count().withColumn("before", F.coalesce(F.sum("count").over(W.orderBy("bucket").rowsBetween(W.unboundedPreceding, -1)), F.lit(0))).drop("count")
    rank = F.col("before") + F.row_number().over(W.partitionBy("bucket").orderBy(F.col("us").desc(), F.col("id").desc())) - 1
    return b.join(before, "bucket").select("id", "us", F.least(F.floor(rank / cap), F.lit(n - 1)).cast("int").alias("node"))


def spread(placed: DataFrame, node: str = "node") -> DataFrame:
    """``(nodes, rows, most, mean, skew, deviation)`` of rows by node."""
    per = placed.groupBy(node).count()
    return per.agg(F.count("*").alias("nodes"), F.sum("count").alias("rows"), F.max("count").alias("most"), F.avg("count").alias("mean"), (F.max("count") / F.avg("count")).alias("skew"), F.stddev_pop("count").alias("deviation"))


def rate_step(rows: DataFrame, factor: int = 2) -> DataFrame:
    """The second half of the time span runs ``factor`` times faster."""
    span = rows.agg(F.min("us").alias("lo"), F.max("us").alias("hi")).first()
    return rows if span.lo is None else step_at(rows, (span.lo + span.hi) // 2, factor)


def step_at(rows: DataFrame, mid: int, factor: int = 2) -> DataFrame:
    return rows.withColumn("us", F.when(F.col("us") > mid, F.lit(mid) + F.expr(f"(us - {mid}L) div {factor}L")).otherwise(F.col("us")))
