"""Which results arrive when, and the first ones that are enough."""

from __future__ import annotations

import functools
import threading
import time

from pyspark.sql import DataFrame
from pyspark.sql import functions as F
from pyspark.sql.window import Window

from tessera.functions.field import task_count
from tessera.functions.scratch import folder
from tessera.operators.jobs import load_coded, store_coded, stored
from tessera.operators.tiles import EDGE, TileFrame, Tiling, decode_stripes, exact_moduli, multiply_tiles, trimmed
from tessera.plans.code import CodePlan
from tessera.plans.verify import NotEnoughResults
from tessera.sources.matrix import MatrixFrame


def arrivals_of(events: DataFrame, n: int) -> DataFrame:
    """First result of each worker: worker_id, finish_at; ties go to the lower event."""
    worker = (F.col("user_id") % n).cast("int").alias("worker_id")
    return events.select(worker, "ts", "event_id").groupBy("worker_id").agg(F.min(F.struct("ts", "event_id")).alias("m")).select("worker_id", F.col("m.ts").alias("finish_at"), F.col("m.event_id").alias("event_id"))


def first_k(arrivals: DataFrame, k: int, by: str = "finish_at", task: str = "worker_id") -> DataFrame:
    """The k earliest rows with their rank; none at all if there are fewer, for then nothing can be decoded. A top-k, no full sort."""
    top = arrivals.orderBy(by, task).limit(k)
    ranked = top.withColumn("rank", F.row_number().over(Window.orderBy(by, task)))
    return ranked.join(F.broadcast(top.agg(F.count(F.lit(1)).alias("reached"))), F.col("reached") == k).drop("reached")


def simulated_finish(events: DataFrame, n: int, slow: list[int], factor: float = 5.0) -> DataFrame:
    """Mean latency of each worker, times ``factor`` for the slow ones."""
    worker = (F.col("user_id") % n).cast("int")
    cents = F.floor(F.col("value") * 100 + 0.5).cast("long")
    mean = events.groupBy(worker.alias("worker_id")).agg((F.sum(cents) / F.count(F.lit(1))).alias("mean"))
    return mean.select("worker_id", F.floor(F.col("mean") * F.when(F.col("worker_id").isin(slow), factor).otherwise(1.0)).cast("long").alias("finish_at"))


def run_racing(a: MatrixFrame | TileFrame, b: MatrixFrame | TileFrame, plan: CodePlan, n: int, bound: int | None = None, delay: dict[int, float] | None = None, edge: int = EDGE) -> tuple[MatrixFrame, dict]:
    """Every worker as Spark jobs of its own; the master takes the first results and cancels the rest by their tags.

    Coded operands are stored once, by task, and a worker's job reads its own. Each result is written to the shared scratch
    folder as it finishes, so the decoding reads it from there. ``delay`` holds workers back by seconds, as slow ones would
    be. Meant for tasks that fill a cluster's share each.
    """
    spark = (a.tiles if isinstance(a, TileFrame) else a.cells).sparkSession
    sc, per = spark.sparkContext, plan.tasks_per_worker
    total, wanted = task_count(plan, n), plan.threshold
    tiling, moduli, path = Tiling.of(a, b, plan.grid, edge), exact_moduli(a, b, "exact", bound), folder(spark)
    for m, side in ((a, "a"), (b, "b")):
        store_coded(m, plan, side, tiling, f"{path}/{side}", n, "exact", moduli)
    done: dict[int, DataFrame] = {}
    failed: list[Exception] = []
    enough, lock = threading.Event(), threading.Lock()

    def one(worker: int) -> None:
        try:
            sc.addJobTag(f"{path}-{worker}")
            if enough.wait((delay or {}).get(worker, 0.0)):
                return
            for task in range(per * worker, per * worker + per):
                coded = [load_coded(spark, f"{path}/{side}", [task]) for side in "ab"]
                result = stored(multiply_tiles(*coded, tiling, "exact", moduli), f"{path}/results/{task}")
                with lock:
                    if len(done) < wanted:
                        done[task] = result
                    if len(done) == wanted:
                        enough.set()
                        return
        except Exception as e:
            with lock:
                failed.append(e)
                if len(failed) > total // per - plan.workers_needed:
                    enough.set()

    from pyspark import InheritableThread

    began = time.perf_counter()
    threads = [InheritableThread(target=one, args=(w,)) for w in range(total // per)]
    for t in threads:
        t.start()
    enough.wait()
    waited = time.perf_counter() - began
    for w in range(total // per):
        sc.cancelJobsWithTag(f"{path}-{w}")
    for t in threads:
        t.join()
    if len(done) < wanted:
        raise NotEnoughResults(f"{len(done)} of {wanted} results") from failed[0]
    used = sorted(done)
    results = functools.reduce(DataFrame.unionAll, (done[t] for t in used))
    out = trimmed(decode_stripes(results, plan, used, tiling, "exact", n, moduli), a.rows, b.cols)
    return out.matrix(), {"used": used, "wait_s": waited}
