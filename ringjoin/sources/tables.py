"""The given tables as streams; timestamps without zone become microseconds by plain arithmetic, whatever the session's zone."""

from __future__ import annotations

from collections.abc import Sequence

from pyspark.sql import Column, DataFrame, SparkSession, functions as F

from ringjoin.model import Stream

KINDS = ("click", "view", "purchase")


def micros(ts: str) -> Column:
    return F.expr(f"timestampdiff(MICROSECOND, TIMESTAMP_NTZ'1970-01-01 00:00:00', CAST({ts} AS TIMESTAMP_NTZ))")


def events(spark: SparkSession, sf_dir: str) -> DataFrame:
    return spark.read.parquet(f"{sf_dir}/events.parquet")


def event_stream(spark: SparkSession, sf_dir: str, kind: str, window: int, payload: Sequence[str] = ("value",), parity: int | None = None) -> Stream:
    """Events of one type (and of one user parity); only the columns asked for are read and the type is filtered in the scan."""
    rows = events(spark, sf_dir).where(F.col("event_type") == kind)
    if parity is not None:
        rows = rows.where(F.col("user_id") % 2 == parity)
    return Stream(kind if parity is None else f"{kind}{parity}", rows.select(F.col("event_id").alias("id"), micros("ts").alias("us"), *payload), window)


def event_sql(i: int, kind: str, payload: Sequence[str] = ("value",), parity: int | None = None) -> str:
    extra = "".join(f", {p} AS s{i}_{p}" for p in payload)
    return f"SELECT event_id AS s{i}_id, epoch_us(ts) AS s{i}_us{extra} FROM events WHERE event_type = '{kind}'" + ("" if parity is None else f" AND user_id % 2 = {parity}")
