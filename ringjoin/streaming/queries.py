"""Streaming queries over the event table: each runs its stream to the end of the input and returns what the sink got."""

from __future__ import annotations

import time
from contextlib import contextmanager
from functools import reduce

from pyspark.sql import DataFrame, SparkSession, Window as W, functions as F, types as T

from ringjoin import adapt, balance
from ringjoin.baselines import methods as B
from ringjoin.model import HOUR, JoinGraph, RingSpec, Stream
from ringjoin.operators.surface import shared
from ringjoin.ring_join import ring_join
from ringjoin.sources.poisson import PoissonSource
from ringjoin.sources.tables import KINDS, micros
from ringjoin.streaming.stream_ring import batch_state, chain, replay, slice_state, split
from ringjoin.window_join import mwj_sql
from ringjoin.sources.tables import event_sql
from ringjoin.workloads import E2

QUERIES: dict = {}
ORACLES: dict[str, str] = {}
PARTITIONS = 8


def query(name: str, sql: str | None = None):
    def put(f):
        QUERIES[name] = f
        if sql:
            ORACLES[name] = sql
        return f

    return put


@contextmanager
def settings(spark: SparkSession, **values: str):
    """Runtime settings for one stream, put back afterwards."""
    names = {k: k.replace("__", ".") for k in values}
    old = {n: spark.conf.get(n, None) for n in names.values()}
    try:
        for k, v in values.items():
            spark.conf.set(names[k], v)
        yield
    finally:
        for n, v in old.items():
            spark.conf.unset(n) if v is None else spark.conf.set(n, v)


def drain(rows: DataFrame, mode: str = "append") -> DataFrame:
    """Runs a stream over all its input into Parquet, a folder for each batch (a batch that runs again replaces its own); of a stream that gives
    its complete result each time, the last one."""
    spark, out, last = rows.sparkSession, shared(rows.sparkSession, "sink"), []

    def handle(batch: DataFrame, no: int) -> None:
        batch.write.mode("overwrite").parquet(f"{out}/batch={no}")
        last[:] = [no]

    with settings(spark, spark__sql__shuffle__partitions=str(PARTITIONS)):
        rows.writeStream.foreachBatch(handle).outputMode(mode).option("checkpointLocation", shared(spark, "offsets")).trigger(availableNow=True).start().awaitTermination()
    if not last:
        return spark.createDataFrame([], rows.schema)
    if mode == "complete":
        return spark.read.schema(rows.schema).parquet(f"{out}/batch={last[0]}")
    return spark.read.schema(rows.schema).option("basePath", out).parquet(f"{out}/batch=*").select(*rows.columns)


def event_rows(spark: SparkSession, sf_dir: str) -> DataFrame:
    e = spark.read.parquet(f"{sf_dir}/events.parquet")
    return e.select(F.col("event_id").alias("id"), micros("ts").alias("us"), F.expr("timestamp_micros(timestampdiff(MICROSECOND, TIMESTAMP_NTZ'1970-01-01 00:00:00', ts))").alias("ts"), F.col("event_type").alias("kind"), "user_id", "value")


def event_replay(spark: SparkSession, sf_dir: str, files: int = 6, per_batch: int = 1) -> DataFrame:
    rows, at = event_rows(spark, sf_dir), shared(spark, "replay")
    split(rows, files, at)
    return replay(spark, at, per_batch, rows.schema)


query("stream_replay", "SELECT event_id AS id, epoch_us(ts) AS us, event_type AS kind FROM events")(lambda s, d: drain(event_replay(s, d).select("id", "us", "kind")))
DAY = 24 * HOUR
query("st_tumbling", f"SELECT epoch_us(ts) // {DAY} * {DAY} AS start_us, event_type AS kind, count(*) AS n FROM events GROUP BY 1, 2")(
    lambda s, d: drain(event_replay(s, d).withWatermark("ts", "1 hour").groupBy(F.window("ts", "1 day"), "kind").count(), "complete").select(F.unix_micros("window.start").alias("start_us"), "kind", F.col("count").alias("n")))
query("st_sliding", f"SELECT w * {12 * HOUR} AS start_us, count(*) AS n FROM (SELECT epoch_us(ts) AS us FROM events), LATERAL (SELECT unnest([us // {12 * HOUR}, us // {12 * HOUR} - 1]) AS w) GROUP BY 1")(
    lambda s, d: drain(event_replay(s, d).withWatermark("ts", "1 hour").groupBy(F.window("ts", "1 day", "12 hours")).count(), "complete").select(F.unix_micros("window.start").alias("start_us"), F.col("count").alias("n")))
query("st_session", f"SELECT user_id, count(*) AS sessions FROM (SELECT user_id, epoch_us(ts) - lag(epoch_us(ts)) OVER (PARTITION BY user_id ORDER BY ts) AS gap FROM events) WHERE gap IS NULL OR gap >= {12 * HOUR} GROUP BY 1")(
    lambda s, d: drain(event_replay(s, d).withWatermark("ts", "1 hour").groupBy(F.session_window("ts", "12 hours"), "user_id").count(), "complete").groupBy("user_id").agg(F.count("*").alias("sessions")))


@query("st_watermark")
def st_watermark(spark, sf_dir):
    """A file that comes three batches late, without and with patience: rows that a daily count keeps."""
    rows, at = event_rows(spark, sf_dir), shared(spark, "late")
    split(rows, 6, at, (0, 2, 3, 4, 1, 5))
    out = []
    for delay in ("0 seconds", "40 days"):
        counted = replay(spark, at, 1, rows.schema).withWatermark("ts", delay).groupBy(F.window("ts", "1 day")).count()
        out.append(drain(counted, "update").groupBy("window").agg(F.max("count").alias("n")).agg(F.sum("n").alias("rows")).select(F.lit(delay).alias("delay"), "rows"))
    return out[0].union(out[1])


@query("st_dedup", "SELECT count(*) AS n FROM events")
def st_dedup(spark, sf_dir):
    """Every file twice; ids are kept apart within the watermark."""
    rows, at = event_rows(spark, sf_dir), shared(spark, "twice")
    split(rows, 3, at)
    split(rows, 3, at)
    once = replay(spark, at, 6, rows.schema).withWatermark("ts", "40 days").dropDuplicatesWithinWatermark(["id"])
    return drain(once.select("id")).agg(F.count("*").alias("n"))


RING_SQL = f"SELECT id_0, id_1, id_2 FROM ({mwj_sql([event_sql(i, k) for i, k in enumerate(KINDS)], (HOUR,) * 3, JoinGraph())})"
query("st_ring3", RING_SQL)(lambda s, d: drain(chain(event_replay(s, d).select("id", "us", "kind"), KINDS, HOUR)))


@query("st_ring3_state", RING_SQL)
def st_ring3_state(spark, sf_dir):
    """The ring join in foreachBatch against a state table by cell."""
    state, out = shared(spark, "state"), shared(spark, "results")
    rows = event_replay(spark, sf_dir, 4).select("id", "us", "kind")
    handle = batch_state(spark, state, out, KINDS, HOUR, JoinGraph(), RingSpec.equal(2, 3))
    with settings(spark, spark__sql__shuffle__partitions=str(PARTITIONS)):
        rows.writeStream.foreachBatch(handle).option("checkpointLocation", shared(spark, "offsets")).trigger(availableNow=True).start().awaitTermination()
    return spark.read.parquet(out).select("id_0", "id_1", "id_2")


@query("st_slice_state", f"SELECT a.event_id AS id_0, b.event_id AS id_1 FROM events a JOIN events b ON a.event_type = 'click' AND b.event_type = 'view' AND abs(epoch_us(a.ts) - epoch_us(b.ts)) < {HOUR}")
def st_slice_state(spark, sf_dir):
    """One hop with own state and timers."""
    with settings(spark, spark__sql__streaming__stateStore__providerClass="org.apache.spark.sql.execution.streaming.state.RocksDBStateStoreProvider"):
        return drain(slice_state(event_replay(spark, sf_dir, 3).select("id", "us", "ts", "kind"), KINDS, HOUR))


# --- response latency as measured: results leave (are written) so long after their drivers were read

METHODS = {
    "ring_2": lambda x: ring_join(x, E2, 2),
    "ring_6": lambda x: ring_join(x, E2, 6),
    "master_segment": lambda x: B.master_segment(x, E2, x[0].window),
    "cover_routing_2": lambda x: B.cover_routing(x, E2, x[0].window, 2, 4),
    "cover_routing_4": lambda x: B.cover_routing(x, E2, x[0].window, 4, 8),
    "adaptive_off": lambda x: adapt.adaptive_ring(x, E2, 4 * x[0].window, [adapt.layout(s.rows, s.window, 4 * s.window, 4) for s in x]),
    "adaptive_on": lambda x: adapt.adaptive_ring(x, E2, 4 * x[0].window, [adapt.layout(s.rows, s.window, 4 * s.window, 4, 2) for s in x]),
}


def timed(spark: SparkSession, sf_dir: str, name: str, batches: int = 3, window: int = HOUR, step: bool = False) -> DataFrame:
    """``(batch, read_us, sent_us, drivers, results)`` of a method run by micro-batches: a batch's rows are drivers, what it meets is read from
    the rows of the batches before. ``step`` doubles the rates half way."""
    rows = event_rows(spark, sf_dir).where(F.col("kind").isin(*KINDS)).select("id", "us", "kind")
    at, state, log = (shared(spark, x) for x in ("replay", "state", "log"))
    split(balance.rate_step(rows) if step else rows, batches, at)

    def handle(batch: DataFrame, no: int) -> None:
        read = time.time_ns() // 1000
        batch.write.mode("overwrite").parquet(f"{state}/batch={no}")
        span = batch.agg(F.min("us").alias("lo"), F.count("*").alias("n")).first()
        if not span.n:
            return
        live = spark.read.schema(T.StructType([*rows.schema.fields, T.StructField("batch", T.IntegerType())])).option("basePath", state).parquet(state).where((F.col("batch") <= no) & (F.col("us") > span.lo - window))
        streams = [Stream(k, live.where(F.col("kind") == k).select("id", "us"), window) for k in KINDS]
        found = METHODS[name](streams).where(F.col("out_us") >= span.lo)
        found.write.mode("overwrite").parquet(f"{log}/results/batch={no}")
        results = spark.read.parquet(f"{log}/results/batch={no}").count()
        done = spark.createDataFrame([(no, read, time.time_ns() // 1000, span.n, results)], "batch long, read_us long, sent_us long, drivers long, results long")
        done.write.mode("overwrite").parquet(f"{log}/times/no={no}")

    with settings(spark, spark__sql__shuffle__partitions=str(PARTITIONS)):
        replay(spark, at, 1, rows.schema).writeStream.foreachBatch(handle).option("checkpointLocation", shared(spark, "offsets")).trigger(availableNow=True).start().awaitTermination()
    return spark.read.parquet(f"{log}/times").drop("no")


def _timed_all(spark, sf_dir, names, **kw) -> DataFrame:
    return reduce(DataFrame.unionByName, [timed(spark, sf_dir, n, **kw).withColumn("method", F.lit(n)) for n in names])


def _latency(times: DataFrame) -> DataFrame:
    spent = (F.col("sent_us") - F.col("read_us")) / 1e6
    return times.groupBy("method").agg(F.count("*").alias("batches"), F.sum("drivers").alias("drivers"), F.sum("results").alias("results"), (F.sum(spent * F.col("results")) / F.sum("results")).alias("mean_s"), F.max(spent).alias("most_s"), F.stddev_pop(spent).alias("deviation_s"), (F.sum("results") / F.sum(spent)).alias("results_per_s"))


E12 = ("ring_2", "ring_6", "master_segment", "cover_routing_2", "cover_routing_4")


@query("measured_latency")
def measured_latency(spark, sf_dir):
    """Experiments 1 and 2: response latency and output rate by method, measured on micro-batches (batch barriers included)."""
    return _latency(_timed_all(spark, sf_dir, E12))


@query("measured_step_latency")
def measured_step_latency(spark, sf_dir):
    """Experiment 3: the same under a step of the rates, with layouts that stay and layouts that change."""
    return _latency(_timed_all(spark, sf_dir, ("adaptive_off", "adaptive_on"), batches=4, step=True))


@query("measured_results", f"SELECT m AS method, 3 AS batches, (SELECT count(*) FROM events WHERE event_type IN ('click', 'view', 'purchase')) AS drivers, (SELECT count(*) FROM ({mwj_sql([event_sql(i, k) for i, k in enumerate(KINDS)], (HOUR,) * 3, E2)})) AS results, TRUE AS sent_after_read FROM (VALUES ('ring_6'), ('cover_routing_2')) t(m)")
def measured_results(spark, sf_dir):
    """What the timed runs send is the definition's rows, each batch after it was read."""
    times = _timed_all(spark, sf_dir, ("ring_6", "cover_routing_2"))
    return times.groupBy("method").agg(F.count("*").alias("batches"), F.sum("drivers").alias("drivers"), F.sum("results").alias("results"), F.bool_and(F.col("sent_us") > F.col("read_us")).alias("sent_after_read"))


@query("poisson_source")
def poisson_source(spark, sf_dir):
    spark.dataSource.register(PoissonSource)
    return spark.read.format("poisson_arrivals").option("rows", 5000).option("gap_us", 20000).load()


@query("poisson_gaps", "SELECT k AS spans, TRUE AS count_close, TRUE AS mean_close, TRUE AS spread_close, TRUE AS ids_differ FROM (VALUES (1), (4)) t(k)")
def poisson_gaps(spark, sf_dir):
    """Gaps of the source are exponential: their mean and their deviation are both the set mean, whatever the number of partitions."""
    spark.dataSource.register(PoissonSource)
    out = []
    for spans in (1, 4):
        rows = spark.read.format("poisson_arrivals").option("rows", 8000).option("gap_us", 20000).option("spans", spans).load()
        gaps = rows.select("id", (F.col("us") - F.lag("us").over(W.partitionBy(F.shiftright("id", 32)).orderBy("us"))).alias("gap"))
        close = lambda c, to, by: F.abs(c / to - 1) < by
        out.append(gaps.agg(close(F.count("*"), 8000, 0.05).alias("count_close"), close(F.avg("gap"), 20000, 0.05).alias("mean_close"), close(F.stddev_pop("gap"), 20000, 0.05).alias("spread_close"), (F.countDistinct("id") == F.count("*")).alias("ids_differ")).withColumn("spans", F.lit(spans)))
    return out[0].unionByName(out[1])


__all__ = ["ORACLES", "QUERIES"]
