"""Operators around the window join: sources and sinks, projections, filters, joins, aggregates, windows, sets, scalars and SQL.

Each is one query over the given tables with its SQL twin.
"""

from __future__ import annotations

import tempfile

import pandas as pd
import pyarrow as pa
from pyspark.sql import DataFrame, SparkSession, Window as W, functions as F, types as T

from ringjoin.model import HOUR
from ringjoin.sources.tables import micros

QUERIES: dict = {}
ORACLES: dict[str, str] = {}


def query(name: str, sql: str | None = None):
    def put(f):
        QUERIES[name] = f
        if sql:
            ORACLES[name] = sql
        return f

    return put


def table(spark: SparkSession, sf_dir: str, name: str) -> DataFrame:
    return spark.read.parquet(f"{sf_dir}/{name}.parquet")


def shared(spark: SparkSession, label: str) -> str:
    """A folder that all executors see (their own only where the session names none, as in tests)."""
    import uuid

    base = spark.sparkContext.getConf().get("spark.checkpoint.dir") or tempfile.mkdtemp(prefix="ringjoin-")
    return f"{base.rstrip('/')}/{label}-{uuid.uuid4().hex}"


# --- sources and sinks
query("scan_events_click", "SELECT event_id, value FROM events WHERE event_type = 'click' AND value > 50")(lambda s, d: table(s, d, "events").select("event_id", "event_type", "value").where("event_type = 'click' AND value > 50").select("event_id", "value"))


@query("io_roundtrip_json", "SELECT n_nationkey, n_name, n_regionkey FROM nation")
def io_roundtrip_json(spark, sf_dir):
    at = shared(spark, "json")
    nation = table(spark, sf_dir, "nation").select("n_nationkey", "n_name", "n_regionkey")
    nation.write.json(at)
    return spark.read.schema(nation.schema).json(at)


@query("io_roundtrip_csv", "SELECT r_regionkey, r_name FROM region")
def io_roundtrip_csv(spark, sf_dir):
    at = shared(spark, "csv")
    region = table(spark, sf_dir, "region").select("r_regionkey", "r_name")
    region.write.option("header", True).csv(at)
    return spark.read.schema(region.schema).option("header", True).csv(at)


@query("io_roundtrip_orc", "SELECT s_suppkey, s_name FROM supplier")
def io_roundtrip_orc(spark, sf_dir):
    at = shared(spark, "orc")
    table(spark, sf_dir, "supplier").select("s_suppkey", "s_name").write.orc(at)
    return spark.read.orc(at)


@query("io_roundtrip_text", "SELECT n_name AS value FROM nation")
def io_roundtrip_text(spark, sf_dir):
    at = shared(spark, "text")
    table(spark, sf_dir, "nation").select("n_name").write.text(at)
    return spark.read.text(at)


@query("sink_cells", f"SELECT epoch_us(ts) // {24 * HOUR} AS cell, count(*) AS n FROM events WHERE epoch_us(ts) // {24 * HOUR} BETWEEN 19725 AND 19730 GROUP BY 1")
def sink_cells(spark, sf_dir):
    """A state table laid out by cell; reading back prunes to the live cells."""
    at = shared(spark, "cells")
    table(spark, sf_dir, "events").withColumn("cell", F.expr(f"{_us()} div {24 * HOUR}L")).write.partitionBy("cell").parquet(at)
    return spark.read.parquet(at).where("cell BETWEEN 19725 AND 19730").groupBy(F.col("cell").cast("long").alias("cell")).agg(F.count("*").alias("n"))


def _us(ts: str = "ts") -> str:
    return f"timestampdiff(MICROSECOND, TIMESTAMP_NTZ'1970-01-01 00:00:00', {ts})"


# --- project, filter
query("project_envelope", "SELECT event_id AS tuple_id, epoch_us(ts) AS ts_us, value, user_id FROM events")(lambda s, d: table(s, d, "events").select(F.col("event_id").alias("tuple_id"), micros("ts").alias("ts_us"), F.struct("value", "user_id").alias("payload")).select("tuple_id", "ts_us", "payload.*"))
query("filter_mix", "SELECT o_orderkey FROM orders WHERE o_totalprice BETWEEN 1000 AND 100000 AND o_orderpriority IN ('1-URGENT', '2-HIGH') AND o_orderstatus LIKE 'O%' AND NOT (o_custkey IS NOT DISTINCT FROM 7) AND regexp_matches(o_orderpriority, '^[12]')")(
    lambda s, d: table(s, d, "orders").where(F.col("o_totalprice").between(1000, 100000) & F.col("o_orderpriority").isin("1-URGENT", "2-HIGH") & F.col("o_orderstatus").like("O%") & ~F.col("o_custkey").eqNullSafe(7) & F.col("o_orderpriority").rlike("^[12]")).select("o_orderkey"))

# --- joins
EQUI = "SELECT n_name, count(*) AS n FROM customer JOIN nation ON c_nationkey = n_nationkey GROUP BY 1"
for hint, label in (("broadcast", "bhj"), ("shuffle_hash", "shj"), ("merge", "smj")):
    query(f"join_equi_{label}", EQUI)(lambda s, d, h=hint: table(s, d, "customer").join(table(s, d, "nation").hint(h), F.col("c_nationkey") == F.col("n_nationkey")).groupBy("n_name").agg(F.count("*").alias("n")))
query("join_theta", "SELECT a.n_nationkey AS a, b.n_nationkey AS b FROM nation a JOIN nation b ON a.n_nationkey < b.n_nationkey AND a.n_regionkey <> b.n_regionkey")(
    lambda s, d: table(s, d, "nation").select(F.col("n_nationkey").alias("a"), F.col("n_regionkey").alias("ra")).join(table(s, d, "nation").select(F.col("n_nationkey").alias("b"), F.col("n_regionkey").alias("rb")), F.expr("a < b AND ra <> rb")).select("a", "b"))
BAND = f"FROM (SELECT event_id AS i, epoch_us(ts) AS u FROM events WHERE event_type = 'click') a {{how}} JOIN (SELECT event_id AS j, epoch_us(ts) AS v FROM events WHERE event_type = 'purchase') b ON abs(u - v) < {HOUR // 12}"


def banded(spark, sf_dir, how: str) -> DataFrame:
    """Rows of one stream and those of another within a band: an equi-join on cells, every left row in the cells it may meet."""
    w = HOUR // 12
    e = table(spark, sf_dir, "events").select("event_id", "event_type", micros("ts").alias("u"))
    left = e.where("event_type = 'click'").select(F.col("event_id").alias("i"), "u")
    right = e.where("event_type = 'purchase'").select(F.col("event_id").alias("j"), F.col("u").alias("v"), F.expr(f"u div {w}L").alias("cell"))
    wide = left.withColumn("at", F.explode(F.sequence(F.expr(f"(u - {w - 1}L) div {w}L"), F.expr(f"(u + {w - 1}L) div {w}L"))))
    met = wide.join(right, (F.col("at") == F.col("cell")) & (F.abs(F.col("u") - F.col("v")) < w))
    if how == "inner":
        return met.select("i", "j")
    if how == "left":
        return left.join(met.select("i", "j"), "i", "left").select("i", "j")
    if how == "full":
        have = met.select("i", "j")
        return have.union(left.join(have, "i", "left_anti").select("i", F.lit(None).cast("long"))).union(right.join(have, "j", "left_anti").select(F.lit(None).cast("long"), "j"))
    return left.join(met.select("i").distinct(), "i", "left_semi" if how == "semi" else "left_anti").select("i")


query("join_band", f"SELECT i, j {BAND.format(how='')}")(lambda s, d: banded(s, d, "inner"))
query("join_left_window", f"SELECT i, j {BAND.format(how='LEFT')}")(lambda s, d: banded(s, d, "left"))
query("join_full_window", f"SELECT i, j {BAND.format(how='FULL')}")(lambda s, d: banded(s, d, "full"))
query("join_semi_window", f"SELECT DISTINCT i {BAND.format(how='')}")(lambda s, d: banded(s, d, "semi"))
query("join_anti_window", f"SELECT i {BAND.format(how='LEFT')} WHERE j IS NULL")(lambda s, d: banded(s, d, "anti"))


PURCHASES = "(SELECT event_id, user_id, ts FROM events WHERE event_type = 'purchase') a"
CLICKS = "(SELECT event_id, user_id, ts FROM events WHERE event_type = 'click')"


def as_of(spark, sf_dir, side: str) -> DataFrame:
    """The user's last click up to each purchase, the next one from it on, or the nearer of the two (ties: the earlier): one sorted pass."""
    e = table(spark, sf_dir, "events").where("event_type IN ('click', 'purchase')").select("event_id", "user_id", "event_type", micros("ts").alias("us"))
    click = F.when(F.col("event_type") == "click", F.struct("event_id", "us"))
    kind = F.when(F.col("event_type") == "click", 0).otherwise(1)
    upto = W.partitionBy("user_id").orderBy("us", kind, "event_id").rowsBetween(W.unboundedPreceding, W.currentRow)
    onward = W.partitionBy("user_id").orderBy("us", kind.desc(), "event_id").rowsBetween(W.currentRow, W.unboundedFollowing)
    e = e.withColumns({"b": F.last(click, ignorenulls=True).over(upto), "f": F.first(click, ignorenulls=True).over(onward)}).where("event_type = 'purchase'")
    nearer = F.when(F.col("b").isNull() | (F.col("f.us") - F.col("us") < F.col("us") - F.col("b.us")), F.col("f")).otherwise(F.col("b"))
    return e.select(F.col("event_id").alias("i"), {"backward": F.col("b"), "forward": F.col("f"), "nearest": nearer}[side]["event_id"].alias("j"))


query("join_asof", f"SELECT a.event_id AS i, b.event_id AS j FROM {PURCHASES} ASOF LEFT JOIN {CLICKS} b ON a.user_id = b.user_id AND a.ts >= b.ts")(lambda s, d: as_of(s, d, "backward"))
query("join_asof_forward", f"SELECT a.event_id AS i, b.event_id AS j FROM {PURCHASES} ASOF LEFT JOIN {CLICKS} b ON a.user_id = b.user_id AND a.ts <= b.ts")(lambda s, d: as_of(s, d, "forward"))
query("join_asof_nearest", f"SELECT x.i, CASE WHEN x.j IS NULL OR y.us - x.t0 < x.t0 - x.us THEN y.j ELSE x.j END AS j FROM (SELECT a.event_id AS i, epoch_us(a.ts) AS t0, b.event_id AS j, epoch_us(b.ts) AS us FROM {PURCHASES} ASOF LEFT JOIN {CLICKS} b ON a.user_id = b.user_id AND a.ts >= b.ts) x JOIN (SELECT a.event_id AS i, b.event_id AS j, epoch_us(b.ts) AS us FROM {PURCHASES} ASOF LEFT JOIN {CLICKS} b ON a.user_id = b.user_id AND a.ts <= b.ts) y ON x.i = y.i")(lambda s, d: as_of(s, d, "nearest"))


query("join_self", "SELECT a.s_suppkey AS a, b.s_suppkey AS b FROM supplier a JOIN supplier b ON a.s_nationkey = b.s_nationkey AND a.s_suppkey < b.s_suppkey")(
    lambda s, d: table(s, d, "supplier").alias("a").join(table(s, d, "supplier").alias("b"), F.expr("a.s_nationkey = b.s_nationkey AND a.s_suppkey < b.s_suppkey")).select(F.col("a.s_suppkey").alias("a"), F.col("b.s_suppkey").alias("b")))
query("join_star", "SELECT r_name, count(*) AS n FROM lineitem JOIN orders ON l_orderkey = o_orderkey JOIN customer ON o_custkey = c_custkey JOIN nation ON c_nationkey = n_nationkey JOIN region ON n_regionkey = r_regionkey GROUP BY 1")(
    lambda s, d: table(s, d, "lineitem").select("l_orderkey").join(table(s, d, "orders").select("o_orderkey", "o_custkey"), F.expr("l_orderkey = o_orderkey")).join(table(s, d, "customer").select("c_custkey", "c_nationkey"), F.expr("o_custkey = c_custkey")).join(table(s, d, "nation"), F.expr("c_nationkey = n_nationkey")).join(table(s, d, "region"), F.expr("n_regionkey = r_regionkey")).groupBy("r_name").agg(F.count("*").alias("n")))

# --- aggregates
query("agg_basic", "SELECT event_type, count(*) AS n, round(avg(value), 6) AS mean, min(value) AS low, max(value) AS high, round(stddev_samp(value), 6) AS dev FROM events GROUP BY 1")(
    lambda s, d: table(s, d, "events").groupBy("event_type").agg(F.count("*").alias("n"), F.round(F.avg("value"), 6).alias("mean"), F.min("value").alias("low"), F.max("value").alias("high"), F.round(F.stddev_samp("value"), 6).alias("dev")))
query("agg_money", "SELECT l_returnflag, CAST(sum(CAST(l_extendedprice AS DECIMAL(18, 2))) AS DOUBLE) AS total FROM lineitem GROUP BY 1")(lambda s, d: table(s, d, "lineitem").groupBy("l_returnflag").agg(F.sum(F.col("l_extendedprice").cast("decimal(18,2)")).cast("double").alias("total")))
query("agg_distinct", "SELECT event_type, count(DISTINCT user_id) AS users, count(DISTINCT props) AS props FROM events GROUP BY 1")(lambda s, d: table(s, d, "events").groupBy("event_type").agg(F.count_distinct("user_id").alias("users"), F.count_distinct("props").alias("props")))
query("agg_approx")(lambda s, d: table(s, d, "events").groupBy("event_type").agg(F.approx_count_distinct("user_id").alias("users")))
ROLL = "SELECT o_orderstatus, o_orderpriority, count(*) AS n FROM orders GROUP BY {}"
query("agg_rollup", ROLL.format("ROLLUP (o_orderstatus, o_orderpriority)"))(lambda s, d: table(s, d, "orders").rollup("o_orderstatus", "o_orderpriority").agg(F.count("*").alias("n")))
query("agg_cube", ROLL.format("CUBE (o_orderstatus, o_orderpriority)"))(lambda s, d: table(s, d, "orders").cube("o_orderstatus", "o_orderpriority").agg(F.count("*").alias("n")))


@query("agg_gsets", ROLL.format("GROUPING SETS ((o_orderstatus), (o_orderpriority), ())"))
def agg_gsets(spark, sf_dir):
    return spark.sql("SELECT o_orderstatus, o_orderpriority, count(*) AS n FROM {o} GROUP BY GROUPING SETS ((o_orderstatus), (o_orderpriority), ())", o=table(spark, sf_dir, "orders"))


query("agg_pivot", "SELECT user_id, count(*) FILTER (event_type = 'click') AS click, count(*) FILTER (event_type = 'view') AS view FROM events WHERE event_type IN ('click', 'view') GROUP BY 1")(
    lambda s, d: table(s, d, "events").where("event_type IN ('click', 'view')").groupBy("user_id").pivot("event_type", ["click", "view"]).agg(F.count(F.lit(1))).fillna(0))
query("agg_pct", "SELECT event_type, round(quantile_cont(value, 0.5), 6) AS median, round(quantile_cont(value, 0.9), 6) AS p90, arg_max(event_id, value) AS top FROM events GROUP BY 1")(
    lambda s, d: table(s, d, "events").groupBy("event_type").agg(F.round(F.percentile("value", 0.5), 6).alias("median"), F.round(F.percentile("value", 0.9), 6).alias("p90"), F.max_by("event_id", "value").alias("top")))
query("agg_collect", "SELECT n_regionkey, array_to_string(list_sort(list(n_name)), ',') AS names, bool_and(n_nationkey >= 0) AS every FROM nation GROUP BY 1")(
    lambda s, d: table(s, d, "nation").groupBy("n_regionkey").agg(F.array_join(F.sort_array(F.collect_set("n_name")), ",").alias("names"), F.every(F.col("n_nationkey") >= 0).alias("every")))

# --- windows
def _user():
    return W.partitionBy("user_id").orderBy("ts", "event_id")


query("win_rank", "SELECT s_suppkey, row_number() OVER (PARTITION BY s_nationkey ORDER BY s_suppkey) AS rn, rank() OVER (PARTITION BY s_nationkey ORDER BY s_suppkey) AS rk, dense_rank() OVER (PARTITION BY s_nationkey ORDER BY s_suppkey) AS dr, ntile(3) OVER (PARTITION BY s_nationkey ORDER BY s_suppkey) AS nt, round(percent_rank() OVER (PARTITION BY s_nationkey ORDER BY s_suppkey), 6) AS pr FROM supplier")(
    lambda s, d: (lambda w: table(s, d, "supplier").select("s_suppkey", F.row_number().over(w).alias("rn"), F.rank().over(w).alias("rk"), F.dense_rank().over(w).alias("dr"), F.ntile(3).over(w).alias("nt"), F.round(F.percent_rank().over(w), 6).alias("pr")))(W.partitionBy("s_nationkey").orderBy("s_suppkey")))
query("win_lag", "SELECT event_id, lag(event_id) OVER w AS before, lead(event_id) OVER w AS after, first_value(event_id) OVER w AS opening FROM events WINDOW w AS (PARTITION BY user_id ORDER BY ts, event_id)")(
    lambda s, d: table(s, d, "events").select("event_id", F.lag("event_id").over(_user()).alias("before"), F.lead("event_id").over(_user()).alias("after"), F.first("event_id").over(_user()).alias("opening")))
query("win_rows", "SELECT event_id, count(*) OVER (PARTITION BY user_id ORDER BY ts, event_id ROWS BETWEEN 2 PRECEDING AND CURRENT ROW) AS n, max(value) OVER (PARTITION BY user_id ORDER BY ts, event_id ROWS BETWEEN 2 PRECEDING AND CURRENT ROW) AS top FROM events")(
    lambda s, d: table(s, d, "events").select("event_id", F.count("*").over(_user().rowsBetween(-2, 0)).alias("n"), F.max("value").over(_user().rowsBetween(-2, 0)).alias("top")))
query("win_range", f"SELECT event_id, count(*) OVER (PARTITION BY user_id ORDER BY epoch_us(ts) RANGE BETWEEN {6 * HOUR} PRECEDING AND CURRENT ROW) AS n FROM events")(
    lambda s, d: table(s, d, "events").withColumn("u", micros("ts")).select("event_id", F.count("*").over(W.partitionBy("user_id").orderBy("u").rangeBetween(-6 * HOUR, 0)).alias("n")))
query("win_running_max", "SELECT event_id, max(value) OVER (PARTITION BY user_id ORDER BY ts, event_id ROWS UNBOUNDED PRECEDING) AS top FROM events")(lambda s, d: table(s, d, "events").select("event_id", F.max("value").over(_user().rowsBetween(W.unboundedPreceding, 0)).alias("top")))

# --- order, sets
query("topk_results", "SELECT event_type, event_id, value FROM (SELECT *, row_number() OVER (PARTITION BY event_type ORDER BY value DESC, event_id) AS rn FROM events) WHERE rn <= 3")(
    lambda s, d: table(s, d, "events").withColumn("rn", F.row_number().over(W.partitionBy("event_type").orderBy(F.desc("value"), "event_id"))).where("rn <= 3").select("event_type", "event_id", "value"))
query("sort_limit", "SELECT o_orderkey, o_totalprice FROM orders ORDER BY o_totalprice DESC, o_orderkey LIMIT 10 OFFSET 5")(lambda s, d: table(s, d, "orders").select("o_orderkey", "o_totalprice").orderBy(F.desc("o_totalprice"), "o_orderkey").offset(5).limit(10))
A, Z = "SELECT user_id FROM events WHERE event_type = 'click'", "SELECT user_id FROM events WHERE event_type = 'view'"
_users = lambda s, d, k: table(s, d, "events").where(F.col("event_type") == k).select("user_id")
query("set_union", f"SELECT user_id, count(*) AS n FROM ({A} UNION ALL {Z}) GROUP BY 1")(lambda s, d: _users(s, d, "click").unionByName(_users(s, d, "view")).groupBy("user_id").agg(F.count("*").alias("n")))
query("set_intersect", f"SELECT user_id, count(*) AS n FROM ({A} INTERSECT ALL {Z}) GROUP BY 1")(lambda s, d: _users(s, d, "click").intersectAll(_users(s, d, "view")).groupBy("user_id").agg(F.count("*").alias("n")))
query("set_except", f"SELECT user_id, count(*) AS n FROM ({A} EXCEPT ALL {Z}) GROUP BY 1")(lambda s, d: _users(s, d, "click").exceptAll(_users(s, d, "view")).groupBy("user_id").agg(F.count("*").alias("n")))

# --- scalars
query("fn_string", "SELECT n_nationkey, lower(n_name) AS lo, trim(concat('  ', n_name, ' ')) AS tr, regexp_replace(n_name, '[AEIOU]', '*', 'g') AS rr, regexp_extract(n_name, '^([A-Z])', 1) AS rx, string_split(n_name, 'A')[1] AS sp, substring(n_name, 2, 3) AS su, concat_ws('-', n_name, CAST(n_regionkey AS VARCHAR)) AS cw, length(n_name) AS le, md5(n_name) AS md, levenshtein(n_name, 'CHINA') AS lv FROM nation")(
    lambda s, d: table(s, d, "nation").select("n_nationkey", F.lower("n_name").alias("lo"), F.trim(F.concat(F.lit("  "), "n_name", F.lit(" "))).alias("tr"), F.regexp_replace("n_name", "[AEIOU]", "*").alias("rr"), F.regexp_extract("n_name", "^([A-Z])", 1).alias("rx"), F.split("n_name", "A")[0].alias("sp"), F.substring("n_name", 2, 3).alias("su"), F.concat_ws("-", "n_name", F.col("n_regionkey").cast("string")).alias("cw"), F.length("n_name").alias("le"), F.md5(F.col("n_name").cast("binary")).alias("md"), F.levenshtein("n_name", F.lit("CHINA")).alias("lv")))
query("fn_date", "SELECT o_orderkey, epoch_us(date_trunc('month', o_orderdate)) AS mo, year(o_orderdate) AS y, month(o_orderdate) AS m, day(o_orderdate) AS dd, epoch_us(o_orderdate + INTERVAL 10 DAY) AS later, date_diff('day', TIMESTAMP '1992-01-01', o_orderdate) AS days FROM orders")(
    lambda s, d: table(s, d, "orders").select("o_orderkey", F.expr(_us("CAST(date_trunc('month', o_orderdate) AS TIMESTAMP_NTZ)")).alias("mo"), F.year("o_orderdate").cast("long").alias("y"), F.month("o_orderdate").cast("long").alias("m"), F.dayofmonth("o_orderdate").cast("long").alias("dd"), F.expr(_us("o_orderdate + INTERVAL 10 DAY")).alias("later"), F.datediff("o_orderdate", F.lit("1992-01-01").cast("date")).cast("long").alias("days")))
query("fn_math", "SELECT l_orderkey, l_linenumber, CAST(floor(l_quantity / 3) AS BIGINT) AS fl, CAST(ceil(l_quantity / 3) AS BIGINT) AS ce, round(pow(l_quantity, 2), 3) AS po, round(sqrt(l_quantity), 6) AS sq, round(ln(l_quantity), 6) AS lg, abs(l_orderkey - 1000) AS ab, greatest(l_orderkey, l_partkey) AS gr, least(l_orderkey, l_partkey) AS le, l_orderkey & 7 AS an, xor(l_orderkey, 5) AS xo FROM lineitem")(
    lambda s, d: table(s, d, "lineitem").select("l_orderkey", "l_linenumber", F.floor(F.col("l_quantity") / 3).alias("fl"), F.ceil(F.col("l_quantity") / 3).alias("ce"), F.round(F.pow("l_quantity", F.lit(2)), 3).alias("po"), F.round(F.sqrt("l_quantity"), 6).alias("sq"), F.round(F.log("l_quantity"), 6).alias("lg"), F.abs(F.col("l_orderkey") - 1000).alias("ab"), F.greatest("l_orderkey", "l_partkey").alias("gr"), F.least("l_orderkey", "l_partkey").alias("le"), F.col("l_orderkey").bitwiseAND(7).alias("an"), F.col("l_orderkey").bitwiseXOR(5).alias("xo")))
VEC = "list_transform(embedding, lambda x: CAST(floor(CAST(x AS DOUBLE) * 128) AS BIGINT))"


@query("fn_array", f"SELECT vec_id, CAST(list_sum({VEC}) AS BIGINT) AS total, len(list_filter({VEC}, lambda x: x > 0)) AS positive, list_sort({VEC})[1] AS least_of, len(list_distinct({VEC})) AS different, CAST(list_sum(list_slice({VEC}, 1, 8)) AS BIGINT) AS head FROM embeddings")
def fn_array(spark, sf_dir):
    v = table(spark, sf_dir, "embeddings").select("vec_id", F.transform("embedding", lambda x: F.floor(x.cast("double") * 128)).alias("v"))
    add = lambda a: F.aggregate(a, F.lit(0).cast("long"), lambda s, x: s + x)
    return v.select("vec_id", add("v").alias("total"), F.size(F.filter("v", lambda x: x > 0)).cast("long").alias("positive"), F.sort_array("v")[0].alias("least_of"), F.size(F.array_distinct("v")).cast("long").alias("different"), add(F.slice("v", 1, 8)).alias("head"))


query("fn_json", "SELECT event_id, CAST(json_extract_string(props, '$.k') AS INTEGER) AS k FROM events")(lambda s, d: table(s, d, "events").select("event_id", F.from_json("props", "k int")["k"].alias("k")))
query("fn_map", "SELECT event_id, event_type AS one, event_id % 7 AS two FROM events")(lambda s, d: table(s, d, "events").select("event_id", F.map_from_arrays(F.array(F.lit("a"), F.lit("b")), F.array("event_type", (F.col("event_id") % 7).cast("string"))).alias("m")).select("event_id", F.col("m")["a"].alias("one"), F.map_values(F.map_filter("m", lambda k, v: k == "b"))[0].cast("long").alias("two")))
query("fn_cond", "SELECT event_id, CASE WHEN value > 60 THEN 'high' WHEN value > 40 THEN 'mid' ELSE 'low' END AS band, coalesce(try_cast(event_type AS INTEGER), -1) AS t, CAST(value AS BIGINT) >= 0 AS ok FROM events")(
    lambda s, d: table(s, d, "events").select("event_id", F.when(F.col("value") > 60, "high").when(F.col("value") > 40, "mid").otherwise("low").alias("band"), F.coalesce(F.expr("try_cast(event_type AS int)"), F.lit(-1)).alias("t"), (F.col("value").cast("long") >= 0).alias("ok")))

# --- functions of one's own


@F.udf(T.LongType())
def cells_of(us: int) -> int:
    return us // HOUR


@F.pandas_udf(T.DoubleType())
def geometric_mean(v: pd.Series) -> float:
    import numpy as np

    v = v[v > 0]
    return float(np.exp(np.log(v).mean())) if len(v) else float("nan")


@F.arrow_udf(T.DoubleType())
def squared(v: pa.Array) -> pa.Array:
    import pyarrow.compute as pc

    return pc.multiply(v, v)


@F.udtf(returnType=T.StructType([T.StructField("cell", T.LongType())]))
class WindowCells:
    """The cells that a window ending at a time covers."""

    def eval(self, us: int, window: int, width: int):
        for c in range((us - window + 1) // width, us // width + 1):
            yield (c,)


query("udf_python", f"SELECT event_id, epoch_us(ts) // {HOUR} AS cell FROM events")(lambda s, d: table(s, d, "events").select("event_id", cells_of(micros("ts")).alias("cell")))
query("udf_arrow", "SELECT event_id, round(value * value, 6) AS v FROM events")(lambda s, d: table(s, d, "events").select("event_id", F.round(squared("value"), 6).alias("v")))
query("udaf_geomean", "SELECT event_type, round(exp(avg(ln(value))), 6) AS g FROM events WHERE value > 0 GROUP BY 1")(lambda s, d: table(s, d, "events").groupBy("event_type").agg(F.round(geometric_mean("value"), 6).alias("g")))


@query("udtf_cells", f"SELECT event_id, unnest(range((epoch_us(ts) - {2 * HOUR} + 1) // {HOUR}, epoch_us(ts) // {HOUR} + 1)) AS cell FROM events WHERE event_type = 'click'")
def udtf_cells(spark, sf_dir):
    spark.udtf.register("window_cells", WindowCells)
    e = table(spark, sf_dir, "events").where("event_type = 'click'").select("event_id", micros("ts").alias("us"))
    return spark.sql(f"SELECT e.event_id, c.cell FROM {{e}} e, LATERAL window_cells(e.us, {2 * HOUR}L, {HOUR}L) c", e=e)


@query("udf_pixel", "SELECT a.vec_id AS a, b.vec_id AS b, CAST(list_sum(list_transform(range(1, 65), lambda i: abs(floor(CAST(a.embedding[i] AS DOUBLE) * 128 + 128) - floor(CAST(b.embedding[i] AS DOUBLE) * 128 + 128)))) AS BIGINT) AS distance FROM embeddings a JOIN embeddings b ON b.vec_id = a.vec_id + 1")
def udf_pixel(spark, sf_dir):
    from ringjoin.predicates import pixel_l1_arrow
    from ringjoin.workloads import images

    p = images(spark, sf_dir)
    both = p.select(F.col("vec_id").alias("a"), F.col("base").alias("pa")).join(p.select((F.col("vec_id") - 1).alias("a"), F.col("vec_id").alias("b"), F.col("base").alias("pb")), "a")
    return both.select("a", "b", pixel_l1_arrow("pa", "pb").alias("distance"))


@query("udf_grouped", "SELECT user_id, count(*) AS n, round(max(value) - min(value), 6) AS reach FROM events GROUP BY 1")
def udf_grouped(spark, sf_dir):
    def reach(t: pa.Table) -> pa.Table:
        import pyarrow.compute as pc

        m = pc.min_max(t["value"]).as_py()
        return pa.table({"user_id": [t["user_id"][0].as_py()], "n": [t.num_rows], "reach": [round(m["max"] - m["min"], 6)]})

    return table(spark, sf_dir, "events").select("user_id", "value").groupBy("user_id").applyInArrow(reach, "user_id long, n long, reach double")


@query("udf_cogrouped", "SELECT coalesce(a.user_id, b.user_id) AS user_id, coalesce(a.n, 0) AS clicks, coalesce(b.n, 0) AS views FROM (SELECT user_id, count(*) n FROM events WHERE event_type = 'click' GROUP BY 1) a FULL JOIN (SELECT user_id, count(*) n FROM events WHERE event_type = 'view' GROUP BY 1) b ON a.user_id = b.user_id")
def udf_cogrouped(spark, sf_dir):
    def both(a: pa.Table, b: pa.Table) -> pa.Table:
        user = (a if a.num_rows else b)["user_id"][0].as_py()
        return pa.table({"user_id": [user], "clicks": [a.num_rows], "views": [b.num_rows]})

    return _users(spark, sf_dir, "click").groupBy("user_id").cogroup(_users(spark, sf_dir, "view").groupBy("user_id")).applyInArrow(both, "user_id long, clicks long, views long")


# --- SQL


@query("sql_cte", "WITH t AS (SELECT user_id, count(*) AS n FROM events GROUP BY 1) SELECT user_id, n FROM t WHERE n > (SELECT avg(n) FROM t)")
def sql_cte(spark, sf_dir):
    return spark.sql("WITH t AS (SELECT user_id, count(*) AS n FROM {e} GROUP BY 1) SELECT user_id, n FROM t WHERE n > (SELECT avg(n) FROM t)", e=table(spark, sf_dir, "events"))


@query("sql_exists", "SELECT c_custkey FROM customer WHERE EXISTS (SELECT 1 FROM orders WHERE o_custkey = c_custkey AND o_totalprice > 200000) AND c_custkey NOT IN (SELECT o_custkey FROM orders WHERE o_orderstatus = 'F')")
def sql_exists(spark, sf_dir):
    return spark.sql("SELECT c_custkey FROM {c} WHERE EXISTS (SELECT 1 FROM {o} WHERE o_custkey = c_custkey AND o_totalprice > :most) AND c_custkey NOT IN (SELECT o_custkey FROM {o} WHERE o_orderstatus = 'F')", args={"most": 200000}, c=table(spark, sf_dir, "customer"), o=table(spark, sf_dir, "orders"))


@query("sql_lateral", "SELECT n_name, k FROM nation, LATERAL (SELECT max(s_suppkey) AS k FROM supplier WHERE s_nationkey = n_nationkey) WHERE k IS NOT NULL")
def sql_lateral(spark, sf_dir):
    return spark.sql("SELECT n_name, k FROM {n}, LATERAL (SELECT max(s_suppkey) AS k FROM {s} WHERE s_nationkey = n_nationkey) WHERE k IS NOT NULL", n=table(spark, sf_dir, "nation"), s=table(spark, sf_dir, "supplier"))
