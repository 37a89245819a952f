"""The engine's conditions as functions of SQL: bodies are SQL themselves, so the optimiser sees through them."""

from __future__ import annotations

from pyspark.sql import SparkSession

from ringjoin.predicates import MODULUS, P1, P2, SEED

FUNCTIONS = {
    "pair_coin": ("a BIGINT, b BIGINT, chance DOUBLE", "BOOLEAN", f"((a * {P1} + b * {P2} + {SEED}) % {MODULUS}) < chance * {MODULUS}"),
    "cell_of": ("us BIGINT, width BIGINT", "BIGINT", "(us - pmod(us, width)) div width"),
    "in_window": ("driver_us BIGINT, other_us BIGINT, window_us BIGINT", "BOOLEAN", "other_us <= driver_us AND driver_us - other_us < window_us"),
    "pixel_distance": ("a ARRAY<SMALLINT>, b ARRAY<SMALLINT>", "BIGINT", "aggregate(zip_with(a, b, (x, y) -> abs(CAST(x AS INT) - CAST(y AS INT))), 0L, (s, x) -> s + x)"),
    "token_overlap": ("a ARRAY<STRING>, b ARRAY<STRING>", "DOUBLE", "coalesce(try_divide(size(array_intersect(a, b)), size(array_union(a, b))), 0D)"),
}


def register(spark: SparkSession) -> list[str]:
    """Makes the functions known to the session and returns their names."""
    for name, (takes, gives, body) in FUNCTIONS.items():
        spark.sql(f"CREATE OR REPLACE TEMPORARY FUNCTION {name}({takes}) RETURNS {gives} RETURN {body}")
    return list(FUNCTIONS)
