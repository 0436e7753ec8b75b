"""Queries of the streaming operators: each runs its stream over the whole table, and its SQL twin is the batch form."""

from __future__ import annotations

from pyspark.sql import functions as F

from tessera.functions.field import nodes, primes
from tessera.functions.scratch import folder
from tessera.operator_queries import b_cells
from tessera.operators.coded import encode, run_tasks
from tessera.plans import code
from tessera.queries import EV, EVENT_MICROS, K_DUAL, SHAPES, cells_sql, pair, product_sql, query
from tessera.sources.matrix import table
from tessera.streaming.arrivals import decoded_on_arrival, drained, first_k_states, read_arrivals, running_products


def stream(spark, d):
    # As a glob, a single file will do where the source expects a folder.
    return read_arrivals(spark, f"{d}/events.parque[t]")


def micros(column):
    return F.unix_micros(F.col(column))


def by_window(length, slide=None):
    def run(spark, d):
        w = F.window("ts", length, slide) if slide else F.window("ts", length)
        counts = stream(spark, d).withWatermark("ts", "2 hours").groupBy(w.alias("w"), "job").agg(F.count(F.lit(1)).alias("n"), F.sum("cents").alias("cents"))
        return drained(counts, "complete").select(micros("w.start").alias("start"), "job", "n", "cents")

    return run


query("r_tumbling", f"WITH {EV} SELECT ts // 86400000000 * 86400000000 AS start, event_type AS job, count(*) AS n, CAST(sum(cents) AS BIGINT) AS cents FROM ev GROUP BY ALL")(by_window("1 day"))
query("r_sliding", f"WITH {EV} SELECT (ts // 21600000000 - k) * 21600000000 AS start, event_type AS job, count(*) AS n, CAST(sum(cents) AS BIGINT) AS cents FROM ev, range(0, 2) r(k) GROUP BY ALL")(by_window("12 hours", "6 hours"))


@query(
    "r_session",
    f"WITH {EV}, g AS (SELECT worker, ts, CASE WHEN ts - lag(ts) OVER (PARTITION BY worker ORDER BY ts, event_id) < 3600000000 THEN 0 ELSE 1 END AS fresh FROM ev), s AS (SELECT worker, ts, sum(fresh) OVER (PARTITION BY worker ORDER BY ts ROWS UNBOUNDED PRECEDING) AS part FROM g) SELECT worker, min(ts) AS start, count(*) AS n FROM s GROUP BY worker, part",
)
def r_session(spark, d):
    sessions = stream(spark, d).withWatermark("ts", "1 hour").groupBy(F.session_window("ts", "1 hour").alias("w"), "worker").agg(F.count(F.lit(1)).alias("n"))
    return drained(sessions, "complete").select("worker", micros("w.start").alias("start"), "n")


@query("r_dedup", "SELECT DISTINCT CAST(user_id % 24 AS INTEGER) AS worker, event_type AS job FROM events")
def r_dedup(spark, d):
    return drained(stream(spark, d).select("worker", "job").dropDuplicates(["worker", "job"]))


@query("r_watermark", f"WITH {EV} SELECT event_type AS job, count(*) AS n FROM ev GROUP BY 1")
def r_watermark(spark, d):
    """Nothing is late when events come in order, whatever the deadline."""
    return drained(stream(spark, d).withWatermark("ts", "10 minutes").groupBy("job").agg(F.count(F.lit(1)).alias("n")), "complete")


@query("r_first_k", f"WITH {EV}, f AS (SELECT event_type AS job, worker, min(ts) AS ts FROM ev GROUP BY ALL), r AS (SELECT *, row_number() OVER (PARTITION BY job ORDER BY ts, worker) AS n FROM f) SELECT job, ts AS finish_at, CAST({K_DUAL} AS INTEGER) AS n FROM r WHERE n = {K_DUAL}")
def r_first_k(spark, d):
    ready = drained(first_k_states(stream(spark, d).withColumn("ts", micros("ts")), K_DUAL))
    return ready.select("job", "finish_at", F.size("workers").alias("n"))


HOUR = 3_600_000_000


@query(
    "r_deadline",
    f"WITH {EV}, f AS (SELECT event_type AS job, worker, min(ts) AS ts FROM ev GROUP BY ALL), t AS (SELECT *, min(ts) OVER (PARTITION BY job) AS t0, row_number() OVER (PARTITION BY job ORDER BY ts, worker) AS n FROM f) SELECT job, max(CASE WHEN n = {K_DUAL} THEN ts END) AS finish_at, CAST(least(count(*), {K_DUAL}) AS INTEGER) AS n FROM t WHERE ts <= t0 + {{}} GROUP BY job".replace("{}", str(4 * HOUR)),
)
def r_deadline(spark, d):
    """Jobs that are ready within a deadline with the time of the last result needed, the others without one."""
    arrivals = stream(spark, d).withColumn("at", F.col("ts")).withWatermark("at", "10 minutes").withColumn("ts", micros("ts"))
    ready = drained(first_k_states(arrivals, K_DUAL, 4 * HOUR))
    return ready.select("job", "finish_at", F.size("workers").alias("n"))


@query("r_late_rows", f"WITH {EV}, m AS (SELECT (min(ts) + max(ts)) // 2 // 86400000000 * 86400000000 AS noon FROM ev) SELECT ts // 86400000000 * 86400000000 AS start, count(*) AS n FROM ev, m WHERE ts >= noon AND (ts // 86400000000 + 1) * 86400000000 <= (SELECT max(ts) FROM ev WHERE event_id % 2 = 1) GROUP BY 1")
def r_late_rows(spark, d):
    """Rows that come after the watermark has passed their window are dropped: the later half of all events comes first.

    It comes in two batches, since a batch is judged by the watermark under which the one before it was closed. The day that
    the watermark has not passed in the end isn't written.
    """
    e = table(spark, d, "events").withColumn("t", F.expr(EVENT_MICROS))
    noon = e.agg((F.floor((F.min("t") + F.max("t")) / 2 / 86_400_000_000) * 86_400_000_000).alias("noon"))
    marked, path = e.crossJoin(F.broadcast(noon)), folder(spark)
    late, odd = F.col("t") >= F.col("noon"), F.col("event_id") % 2 == 1
    for number, part in enumerate((late & odd, late & ~odd, ~late)):
        rows = marked.filter(part).drop("t", "noon").withColumn("ts", F.col("ts").cast("timestamp_ntz"))
        rows.coalesce(1).write.parquet(f"{path}/{number}")
    counts = read_arrivals(spark, f"{path}/*", 1).withWatermark("ts", "0 seconds").groupBy(F.window("ts", "1 day").alias("w")).agg(F.count(F.lit(1)).alias("n"))
    return drained(counts).select(micros("w.start").alias("start"), "n")


@query("r_decode_on_arrival", product_sql("w1"))
def r_decode_on_arrival(spark, d):
    """Results come as files, one a batch, in another order than their numbers; the third one decodes."""
    a, b = pair(spark, d, "w1")
    plan, moduli, path = code.dual_fold(2, 1, 2), primes(2), folder(spark)
    points = nodes(5, "exact")
    for t in (4, 1, 3, 0):
        run_tasks(encode(a, plan, [t], points, "a", moduli), encode(b, plan, [t], points, "b", moduli), moduli).coalesce(1).write.parquet(f"{path}/{t}")
    results = spark.readStream.schema("task int, prime int, r bigint, c bigint, val bigint").option("maxFilesPerTrigger", 1).parquet(f"{path}/*")
    return decoded_on_arrival(results, plan, 5, moduli, (a.rows, b.cols)).cells


@query("r_running_sum", f'WITH {cells_sql(*SHAPES["w12"])}, {EV}, u AS (SELECT CAST(worker AS BIGINT) AS "row", user_id % 60 AS col, cents % 10 AS val FROM ev) SELECT u."row" AS "row", b.col AS col, CAST(sum(u.val * b.val) AS BIGINT) AS val FROM u JOIN b ON u.col = b."row" GROUP BY ALL')
def r_running_sum(spark, d):
    updates = stream(spark, d).select(F.col("worker").cast("long").alias("row"), (F.col("user_id") % 60).alias("col"), (F.col("cents") % 10).alias("val"))
    return drained(running_products(updates, b_cells(spark, d)), "complete")


@query("r_interval", f"WITH {EV} SELECT x.event_id AS sent, y.event_id AS received FROM ev x JOIN ev y ON x.worker = y.worker AND x.event_id % 2 = 0 AND y.event_id % 2 = 1 AND y.ts >= x.ts AND y.ts <= x.ts + 1800000000")
def r_interval(spark, d):
    return drained(answered(stream(spark, d)))


def answered(events):
    """Dispatches with the results that the same worker sends within half an hour: two streams, each with a watermark.

    They meet by worker and half hour, a result in its own and in the one before, so that a row is compared with those of
    an hour, not with all of its worker's.
    """
    half = micros("ts") - F.pmod(micros("ts"), F.lit(HOUR // 2))
    sent = events.filter("event_id % 2 = 0").select(F.col("event_id").alias("sent"), F.col("worker").alias("w"), F.col("ts").alias("sent_at"), half.alias("sent_half")).withWatermark("sent_at", "1 hour")
    received = events.filter("event_id % 2 = 1").select(F.col("event_id").alias("received"), "worker", "ts", F.explode(F.array(half - HOUR // 2, half)).alias("half")).withWatermark("ts", "1 hour")
    joined = sent.join(received, F.expr("w = worker and sent_half = half and ts >= sent_at and ts <= sent_at + interval 30 minutes"))
    return joined.select("sent", "received")


@query("r_static", f"WITH {EV} SELECT event_id, CAST(worker // 8 AS INTEGER) AS part FROM ev WHERE worker < 16")
def r_static(spark, d):
    plan = spark.createDataFrame([(w, w // 8) for w in range(16)], "worker int, part int")
    return drained(stream(spark, d).join(F.broadcast(plan), "worker").select("event_id", "part"))
