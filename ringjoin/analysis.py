"""Cost model, protocol and plans as queries with their SQL twins."""

from __future__ import annotations

from functools import reduce

from pyspark.sql import DataFrame, functions as F

from ringjoin import cost, tuning
from ringjoin.baselines import methods as B
from ringjoin.functions import native
from ringjoin.model import HOUR, RingSpec
from ringjoin.plans.audit import audited
from ringjoin.ring_join import ring_join
from ringjoin.ring_sim import Ring
from ringjoin.window_join import exact, missing_and_extra
from ringjoin.workloads import QUERIES as WORKLOADS, STATE_SQL, VALUE5, T, coins, states, three, three_sql

QUERIES: dict = {}
ORACLES: dict[str, str] = {}
CHANCES, STATE = (0.05, 0.1, 0.5), 500.0


def query(name: str, sql: str | None = None):
    def put(f):
        QUERIES[name] = f
        if sql:
            ORACLES[name] = sql
        return f

    return put


# --- cost model on grids


def _rounded(df: DataFrame, keys: tuple[str, ...], digits: int = 6) -> DataFrame:
    return df.select(*keys, *[F.round(c, digits).alias(c) for c in df.columns if c not in keys])


query("cost_grid", f"""
WITH g AS (SELECT s, n, state AS k FROM range(1, 20) t(n), (SELECT unnest([{", ".join(f"{c}::DOUBLE" for c in CHANCES)}]) AS s), ({STATE_SQL})),
w AS (SELECT s, n, k, {T.insert + T.purge!r}::DOUBLE + {T.join!r}::DOUBLE * (k + k * s * k) AS c, {T.xfer!r}::DOUBLE * n * (1 + k * s) AS x FROM g)
SELECT s, n, round(c * 1e6, 6) AS central_us, round((c + x) * 1e6, 6) AS ring_us, round((c + x) / c, 6) AS ratio, round(1 + {T.xfer!r}::DOUBLE * n / (k * {T.join!r}::DOUBLE), 6) AS ratio_equal,
  round(1 / (c + x), 6) AS service, round(n / (c + x), 6) AS pipelined FROM w""")(lambda s, d: _rounded(cost.grid(states(s, d), CHANCES, 19), ("s", "n")))
query("output_rate_grid", f"SELECT n, round(1 / (1.0::DOUBLE / n + {T.xfer!r}::DOUBLE / ({STATE} * {T.join!r}::DOUBLE)), 6) AS rate_gain, round({tuning.output_limit(1.0, STATE)!r}::DOUBLE, 6) AS most FROM range(1, 65) t(n)")(
    lambda s, d: _rounded(tuning.grid(s, 1.0, STATE, 3, 64).select("n", "rate_gain", F.lit(tuning.output_limit(1.0, STATE)).alias("most")), ("n",)))
PIXELS = (5_000, 10_000, 20_000)


@query("bandwidth_grid", f"SELECT CAST(p AS BIGINT) AS pixels, n, round(3 * p / ({T.join!r}::DOUBLE * state / n), 3) AS bytes_per_s FROM range(1, 20) t(n), (SELECT unnest({list(PIXELS)}) AS p), ({STATE_SQL})")
def bandwidth_grid(spark, sf_dir):
    """Least network speed for images of three sizes (three bytes a pixel) by ring length, at the state counted in the events."""
    rows = states(spark, sf_dir).select("state", F.explode(F.array(*[F.lit(p).cast("long") for p in PIXELS])).alias("pixels")).select("state", "pixels", F.explode(F.sequence(F.lit(1).cast("long"), F.lit(19).cast("long"))).alias("n"))
    return rows.select("pixels", "n", F.round(3 * F.col("pixels") / (T.join * F.col("state") / F.col("n")), 3).alias("bytes_per_s"))


# --- counted partial results, against what the drivers' orders say

ORDERS = {0: [1, 2], 1: [0, 2], 2: [1, 0]}
NODES = 5
EVENTS3 = ", ".join(f"e{i} AS (SELECT event_id AS id, epoch_us(ts) AS us, value FROM events WHERE event_type = '{k}')" for i, k in enumerate(("click", "view", "purchase")))


def _step_sql(driver: int, step: int) -> str:
    present, text = [driver], f"e{driver} d{driver}"
    for i in ORDERS[driver][:step]:
        near = " ".join(f"AND abs(d{i}.value - d{j}.value) < 5" for j in present if abs(i - j) == 1)
        text += f" JOIN e{i} d{i} ON d{i}.us {'<=' if i < driver else '<'} d{driver}.us AND d{driver}.us - d{i}.us < {HOUR} {near}"
        present.append(i)
    return f"SELECT {driver} AS driver, {step} AS step, {sum(1 << i for i in present)} AS mask, count(*) AS partials, count(*) * {0 if step == 2 else NODES} AS carried FROM {text}"


PARTIALS_SQL = f"WITH {EVENTS3} " + " UNION ALL ".join(_step_sql(d, k) for d in ORDERS for k in range(3))
ORACLES["partials"] = PARTIALS_SQL
ORACLES["hops"] = f"SELECT CAST(sum(partials) * {NODES} AS BIGINT) AS hops FROM ({PARTIALS_SQL}) WHERE step < 2"


def _driven_sql(window: int, graph) -> str:
    """Results with the driver and the ages of the other two, younger number first."""
    times = " ".join(f"JOIN (SELECT event_id, epoch_us(ts) AS us{i} FROM events) t{i} ON t{i}.event_id = id_{i}" for i in range(3))
    last = "CASE WHEN us2 >= us0 AND us2 >= us1 THEN 2 WHEN us1 >= us0 THEN 1 ELSE 0 END"
    return f"SELECT *, CASE WHEN d = 0 THEN 1 ELSE 0 END AS a, CASE WHEN d = 2 THEN 1 ELSE 2 END AS b, out_us - CASE WHEN d = 0 THEN us1 ELSE us0 END AS age_a, out_us - CASE WHEN d = 2 THEN us1 ELSE us2 END AS age_b FROM (SELECT *, {last} AS d FROM ({three_sql(window, graph)}) r {times})"


ORACLES["base_chain_orders"] = f"SELECT concat(d, '>', CASE WHEN age_a // {HOUR // 4} <= age_b // {HOUR // 4} THEN concat(a, '>', b) ELSE concat(b, '>', a) END) AS forced_order, count(*) AS results FROM ({_driven_sql(HOUR, VALUE5)}) GROUP BY 1"
ORACLES["same_slice_only"] = f"SELECT id_0, id_1, id_2, out_us FROM ({_driven_sql(6 * HOUR, coins(0.1))}) WHERE age_a // {HOUR} = age_b // {HOUR}"


@query("base_all_equal", "SELECT m AS method, 0 AS missing, 0 AS extra, 0 AS redundant FROM (VALUES ('broadcast_probe'), ('centralised'), ('slice_chain'), ('tree'), ('ring_one_node'), ('ring_19_nodes')) t(m)")
def base_all_equal(spark, sf_dir):
    """Rows that the other methods, and the shortest and longest ring of the experiments, miss, add or repeat."""
    streams = three(spark, sf_dir, HOUR)
    truth = exact(streams, VALUE5)
    found = {
        "broadcast_probe": B.broadcast_probe(streams, VALUE5),
        "centralised": B.centralised(streams, VALUE5),
        "slice_chain": B.slice_chain(streams, VALUE5, 4).drop("forced_order"),
        "tree": B.binary_tree(streams, VALUE5, (2, 1, 0)),
        "ring_one_node": ring_join(streams, VALUE5, 1),
        "ring_19_nodes": ring_join(streams, VALUE5, RingSpec.equal(19, 3)),
    }
    return reduce(DataFrame.unionByName, [missing_and_extra(f, truth).withColumn("method", F.lit(k)) for k, f in found.items()])


# --- the protocol on a worked example: four nodes, three streams, a window of 40 ticks

ARRIVALS = [(0, 0, 1), (4, 1, 2), (9, 2, 3), (15, 1, 4), (21, 0, 5), (26, 2, 6), (33, 0, 7), (41, 1, 8), (48, 2, 9)]


def _example(cap: int):
    return Ring(4, (40, 40, 40), ORDERS, lambda *a: True, cap).run(ARRIVALS)


@query("ring_timeline")
def ring_timeline(spark, sf_dir):
    """Every step of the basic protocol: insert, purge and probe by node and tick."""
    return spark.createDataFrame([(t, node, action, str(what)) for t, node, action, what in _example(1).timeline], "tick int, node int, action string, what string")


@query("ring_end_marks", " UNION ALL ".join(f"SELECT '{mode}' AS mode, CAST(d AS INTEGER) AS driver, 2 AS ends FROM range({len(ARRIVALS)}) t(d)" for mode in ("basic", "interleaved")))
def ring_end_marks(spark, sf_dir):
    """END marks of each driver's cycle, one at a time and with four drivers in flight: one less than there are streams."""
    return spark.createDataFrame([(mode, d, n) for mode, cap in (("basic", 1), ("interleaved", 4)) for d, n in sorted(_example(cap).ends.items())], "mode string, driver int, ends int")


@query("ring_hops_bound")
def ring_hops_bound(spark, sf_dir):
    """Hops of each driver's own tuple and partial results in the worked example."""
    return spark.createDataFrame(sorted(_example(1).hops.items()), "driver int, hops int")


# --- the protocol over the table's rows: pieces of 24 windows, each with the window before it, simulated side by side


def protocol(spark, sf_dir, cap: int, nodes: int = 4) -> tuple[DataFrame, int, object]:
    """Rows ``(piece, first, no, id, us, value)`` and a function that runs the simulator on one piece. A piece's results are those of drivers
    from its begin ``first`` on; what lies before only fills the state."""
    streams = three(spark, sf_dir, HOUR)
    w = streams[0].window
    piece = 24 * w
    rows = reduce(DataFrame.unionByName, [s.rows.select(F.lit(i).alias("no"), "id", "us", "value") for i, s in enumerate(streams)])
    rows = rows.withColumn("piece", F.explode(F.sequence(F.expr(f"us div {piece}L"), F.expr(f"(us + {w - 1}L) div {piece}L")))).withColumn("first", F.col("piece") * piece)

    def run(part):
        value = {(a, b): v for a, b, v in zip(part["no"], part["id"], part["value"], strict=True)}
        near = lambda i, a, j, b: abs(i - j) != 1 or abs(value[i, a[2]] - value[j, b[2]]) < 5
        arrivals = sorted((int(u), int(n), int(i)) for u, n, i in zip(part["us"], part["no"], part["id"], strict=True))
        return arrivals, Ring(nodes, (w,) * 3, ORDERS, near, cap).run(arrivals), w

    return rows, piece, run


def protocol_results(spark, sf_dir, cap: int) -> DataFrame:
    import pandas as pd

    rows, _, run = protocol(spark, sf_dir, cap)

    def one(part):
        arrivals, log, _ = run(part)
        first = int(part["first"].iloc[0])
        out = [(*[x[2] for x in t], max(x[0] for x in t)) for t in log.results]
        return pd.DataFrame([t for t in out if t[3] >= first], columns=["id_0", "id_1", "id_2", "out_us"], dtype="int64")

    return rows.groupBy("piece").applyInPandas(one, "id_0 long, id_1 long, id_2 long, out_us long")


PROTOCOL_SQL = three_sql(HOUR, VALUE5)
query("ring_protocol", PROTOCOL_SQL)(lambda s, d: protocol_results(s, d, 1))
query("ring_protocol_interleaved", PROTOCOL_SQL)(lambda s, d: protocol_results(s, d, 6))


@query("ring_protocol_marks", f"""
WITH e AS (SELECT epoch_us(ts) AS us FROM events WHERE event_type IN ('click', 'view', 'purchase'))
SELECT p AS piece, count(*) AS drivers, 2 * count(*) AS ends, 1 AS most_copies, TRUE AS slices_hold, TRUE AS within_bound FROM (SELECT us, unnest(range(us // {24 * HOUR}, (us + {HOUR - 1}) // {24 * HOUR} + 1)) AS p FROM e) GROUP BY 1""")
def ring_protocol_marks(spark, sf_dir):
    """By piece: drivers and their END marks, how often a tuple is stored at most, whether every node held its own age range before each
    probe, and whether no driver or partial result went round more than once for each step."""
    import pandas as pd

    rows, _, run = protocol(spark, sf_dir, 1)

    def one(part):
        arrivals, log, w = run(part)
        bounds = [-(-w * k // 4) for k in range(4)] + [w]
        hold = all(bounds[i] <= t[0] - x[0] < bounds[i + 1] for t, i, states in log.states for held in states for x in held)
        within = all(n <= 4 * (1 + len(arrivals) * 2) for n in log.hops.values())
        return pd.DataFrame([(int(part["piece"].iloc[0]), len(arrivals), sum(log.ends.values()), log.most_copies, hold, within)], columns=["piece", "drivers", "ends", "most_copies", "slices_hold", "within_bound"])

    return rows.groupBy("piece").applyInPandas(one, "piece long, drivers long, ends long, most_copies int, slices_hold boolean, within_bound boolean")


# --- plans and functions

AUDITED = ("ring_value3", "ring2", "base_tree", "base_hash", "base_broadcast", "e1_ring3_s01", "e2_atr_result_1w", "orders_ship_band", "bench_overlap", "scan_events_click")


@query("plan_audit")
def plan_audit(spark, sf_dir):
    """Exchanges, loops over all pairs, Python steps and pushed filters of the main plans."""
    from ringjoin.operators.surface import QUERIES as SURFACE

    known = WORKLOADS | SURFACE
    return audited(spark, sf_dir, {k: known[k] for k in AUDITED if k in known})


@query("sql_functions", f"""
WITH c AS (SELECT event_id AS id, epoch_us(ts) AS us FROM events WHERE event_type = 'click'), v AS (SELECT event_id AS id, epoch_us(ts) AS us FROM events WHERE event_type = 'view')
SELECT c.us // {HOUR} AS cell, count(*) AS n FROM c JOIN v ON v.us <= c.us AND c.us - v.us < {HOUR} AND ((c.id * 7919 + v.id * 104729 + 17) % 1000003) < 0.5 * 1000003 GROUP BY 1""")
def sql_functions(spark, sf_dir):
    """A two-way ring in SQL text: the driver's cells against the state's, with the engine's functions as conditions."""
    native.register(spark)
    clicks, views, _ = three(spark, sf_dir, HOUR, payload=())
    return spark.sql(
        f"""
        WITH reach AS (SELECT id, us, cell_of(us - {HOUR} + 1, {HOUR}L) AS lo, cell_of(us, {HOUR}L) AS hi FROM {{clicks}}),
        probes AS (SELECT id, us, hi, explode(sequence(lo, hi)) AS cell FROM reach),
        state AS (SELECT id AS other, us AS other_us, cell_of(us, {HOUR}L) AS cell FROM {{views}})
        SELECT hi AS cell, count(*) AS n FROM (SELECT * FROM probes JOIN state USING (cell))
        WHERE in_window(us, other_us, {HOUR}L) AND pair_coin(id, other, 0.5D) GROUP BY 1""",
        clicks=clicks.rows, views=views.rows)
