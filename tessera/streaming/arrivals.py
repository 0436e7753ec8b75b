"""The polling master as a stream: results arrive, the first ones that are enough are taken, later ones are ignored."""

from __future__ import annotations

from collections.abc import Iterator

import pandas as pd
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from tessera.functions.field import nodes, task_count
from tessera.functions.scratch import folder
from tessera.operators.coded import decode
from tessera.plans.code import CodePlan
from tessera.plans.verify import NotEnoughResults
from tessera.sources.matrix import CELLS, MatrixFrame

EVENTS = "event_id bigint, ts timestamp_ntz, user_id bigint, event_type string, value double, props string"
STATE = "first array<struct<worker:int,ts:bigint>>, done boolean"
READY = "job string, finish_at bigint, workers array<int>"


def read_arrivals(spark: SparkSession, path: str, files_per_batch: int = 100) -> DataFrame:
    """Results in the order in which their files come, with worker and job columns; ts is taken as UTC. The path may be a glob."""
    rows = spark.readStream.schema(EVENTS).option("maxFilesPerTrigger", files_per_batch).parquet(path)
    instant = F.expr("timestamp_micros(timestampdiff(MICROSECOND, TIMESTAMP_NTZ'1970-01-01 00:00:00', ts))")
    return rows.select("event_id", instant.alias("ts"), "user_id", F.col("event_type").alias("job"), F.floor(F.col("value") * 100 + 0.5).cast("long").alias("cents"), (F.col("user_id") % 24).cast("int").alias("worker"))


def drained(stream: DataFrame, mode: str = "append", checkpoint: str | None = None) -> DataFrame:
    """Run a stream over all there is and return what it has written; only shared folders are used."""
    spark, path = stream.sparkSession, folder(stream.sparkSession)
    schema = stream.schema

    def put(batch: DataFrame, number: int) -> None:
        # A batch that is tried again after a lost driver replaces what it has written before.
        batch.write.mode("overwrite").parquet(path if mode == "complete" else f"{path}/batch={number}")

    query = stream.writeStream.outputMode(mode).foreachBatch(put).option("checkpointLocation", checkpoint or folder(spark)).trigger(availableNow=True).start()
    query.awaitTermination()
    return spark.read.schema(schema).parquet(path).select(schema.names) if exists(spark, path) else spark.createDataFrame([], schema)


def exists(spark: SparkSession, path: str) -> bool:
    jvm = spark.sparkContext._jvm
    where = jvm.org.apache.hadoop.fs.Path(path)
    return where.getFileSystem(spark.sparkContext._jsc.hadoopConfiguration()).exists(where)


def first_k_states(arrivals: DataFrame, k: int, deadline: int | None = None) -> DataFrame:
    """One row for each job as soon as k workers have reported: the time of the k-th and the workers by arrival.

    State holds a job's first results until then and a mark after it; a worker's later results and all that come after
    the k-th change nothing. Arrivals have job, worker and ts (micros).

    With a ``deadline`` in microseconds after a job's first result, later results don't count, and a job that isn't ready
    when the watermark has passed it gives a row without a time, so that no state is kept for ever; arrivals then have an
    event time ``at`` with a watermark, of the same instant as ts.
    """

    def step(key: tuple, frames: Iterator[pd.DataFrame], state) -> Iterator[pd.DataFrame]:
        first, done = ([(w, t) for w, t in state.get[0]], state.get[1]) if state.exists else ([], False)
        if state.hasTimedOut:
            state.remove()
            if not done:
                yield pd.DataFrame({"job": [key[0]], "finish_at": pd.Series([None], dtype="Int64"), "workers": [[w for w, _ in first]]})
            return
        known = dict(first)
        for pdf in frames:
            for w, t in zip(pdf.worker, pdf.ts, strict=True):
                known[int(w)] = min(int(t), known.get(int(w), int(t)))
        order = sorted(known.items(), key=lambda x: (x[1], x[0]))
        if deadline is not None and order:
            order = [x for x in order if x[1] <= order[0][1] + deadline]
            state.setTimeoutTimestamp(max((order[0][1] + deadline) // 1000 + 1, state.getCurrentWatermarkMs() + 1))
        if done:
            return
        if len(order) >= k:
            state.update(([order[0]] if deadline is not None else [], True))
            yield pd.DataFrame({"job": [key[0]], "finish_at": pd.Series([order[k - 1][1]], dtype="Int64"), "workers": [[w for w, _ in order[:k]]]})
        else:
            state.update((order, False))

    if deadline is None:
        return arrivals.select("job", "worker", "ts").groupBy("job").applyInPandasWithState(step, READY, STATE, "append", "NoTimeout")
    return arrivals.select("job", "worker", "ts", "at").groupBy("job").applyInPandasWithState(step, READY, STATE, "append", "EventTimeTimeout")


def decoded_on_arrival(results: DataFrame, plan: CodePlan, n: int, moduli: tuple[int, ...], shape: tuple[int, int], checkpoint: str | None = None, store: str | None = None) -> MatrixFrame:
    """The product, decoded in the micro-batch in which the last result that it needs arrives; later ones change nothing.

    ``results`` is a stream of (task, prime, r, c, val) that brings a task's result whole in one batch. Batches are kept by
    number in ``store``, so one that is tried again replaces itself, and the product is written over itself. With the same
    checkpoint and store, a query that was stopped goes on where it was.
    """
    spark = results.sparkSession
    store = store or folder(spark)
    points, g = nodes(task_count(plan, n), "exact"), plan.grid
    height, width = -(-shape[0] // g.x), -(-shape[1] // g.y)
    schema = results.schema

    def gather(batch: DataFrame, number: int) -> None:
        if exists(spark, f"{store}/product"):
            return
        batch.write.mode("overwrite").parquet(f"{store}/results/batch={number}")
        held = spark.read.schema(schema).parquet(f"{store}/results").select(schema.names)
        # As many rows as there are tasks.
        tasks = sorted(r.task for r in held.select("task").distinct().collect())
        if len(tasks) >= plan.threshold:
            tasks = tasks[: plan.threshold]
            decode(held.filter(F.col("task").isin(tasks)), plan, tasks, points, moduli, height, width).write.mode("overwrite").parquet(f"{store}/product")

    query = results.writeStream.foreachBatch(gather).option("checkpointLocation", checkpoint or folder(spark)).trigger(availableNow=True).start()
    query.awaitTermination()
    if not exists(spark, f"{store}/product"):
        raise NotEnoughResults("too few results have arrived")
    return MatrixFrame(spark.read.schema(CELLS).parquet(f"{store}/product").filter((F.col("row") < shape[0]) & (F.col("col") < shape[1])), *shape)


def running_products(updates: DataFrame, b: DataFrame) -> DataFrame:
    """Sums of the product of a growing left matrix with a fixed right one: cells (row, col, val) that come add up."""
    right = b.select(F.col("row").alias("col"), F.col("col").alias("j"), F.col("val").alias("v"))
    return updates.join(right, "col").groupBy("row", F.col("j").alias("col")).agg(F.sum(F.col("val") * F.col("v")).alias("val")).select("row", "col", "val")
