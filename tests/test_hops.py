"""Hops are counted without joining the step whose results don't circulate."""

from functools import reduce

from pyspark.sql import DataFrame, functions as F


def test_the_last_step_is_not_run(spark):
    from ringjoin.metrics import hops

    step = lambda no, rows, x: rows.agg(F.count(x).alias("partials")).select(F.lit(0).alias("driver"), F.lit(no).alias("step"), "partials")
    run = F.when(F.col("id") >= 0, F.raise_error(F.concat(F.lit("joined the results "), F.col("id").cast("string"))))
    parts = [step(0, spark.range(7), F.lit(1)), step(1, spark.range(4), F.lit(1)), step(2, spark.range(3), run)]
    assert hops(reduce(DataFrame.unionByName, parts), 5, 3).first().hops == (7 + 4) * 5
