import itertools
import threading

import pytest
from pyspark.sql import functions as F

from tessera.functions.scratch import folder
from tessera.operators.arrivals import first_k, run_racing
from tessera.operators.coded import coded_multiply, direct, encode, run_tasks
from tessera.plans import code
from tessera.sources.matrix import CELLS, MatrixFrame, read_cells, read_dense_text, read_matrix_market, register_generated
from tessera.streaming.arrivals import drained, first_k_states


def small(spark, rows, cols, seed):
    data = [(i, j, (i * 7 + j * 3 + seed) % 11 - 5) for i, j in itertools.product(range(rows), range(cols))]
    return MatrixFrame(spark.createDataFrame([x for x in data if x[2]], CELLS), rows, cols)


def cells(m):
    return sorted(map(tuple, m.cells.collect()))


def test_first_k_over_restarts(spark, tmp_path):
    """The state machine fires once, also when files come in several batches and the query is started anew between them."""
    schema, src, mark = "job string, worker int, ts bigint", str(tmp_path / "in"), str(tmp_path / "mark")
    (tmp_path / "in").mkdir()
    got = []
    for n in range(4):
        spark.createDataFrame([("x", w, 10 * n + w) for w in (n, n, n + 1)], schema).coalesce(1).write.mode("append").parquet(src)
        stream = first_k_states(spark.readStream.schema(schema).parquet(src), 3)
        got += [tuple(r) for r in drained(stream, checkpoint=mark).collect()]
    assert got == [("x", 12, [0, 1, 2])]


def test_first_k_needs_enough(spark):
    arrivals = spark.createDataFrame([(w, 100 - w) for w in range(5)], "worker_id int, finish_at bigint")
    assert [r.worker_id for r in first_k(arrivals, 3).orderBy("rank").collect()] == [4, 3, 2]
    assert first_k(arrivals, 6).count() == 0


def test_racing_stops_at_the_threshold(spark):
    folder(spark)
    a, b = small(spark, 6, 4, 1), small(spark, 4, 6, 2)
    c, report = run_racing(a, b, code.dual_fold(2, 1, 2), 5, 10_000, {0: 60.0, 3: 60.0})
    assert cells(c) == cells(direct(a, b)) and report["used"] == [1, 2, 4] and report["wait_s"] < 50
    assert threading.active_count() < 50


def test_decode_in_batches(spark, tmp_path):
    """foreachBatch gathers results and decodes once there are enough."""
    from tessera.functions.field import nodes, primes
    from tessera.operators.coded import decode

    a, b = small(spark, 4, 4, 3), small(spark, 4, 2, 4)
    plan, moduli, points = code.dual_fold(2, 1, 2), primes(1), nodes(5, "exact")
    src = str(tmp_path / "results")
    for t in (4, 1, 3, 0):
        run_tasks(encode(a, plan, [t], points, "a", moduli), encode(b, plan, [t], points, "b", moduli), moduli).coalesce(1).write.mode("append").parquet(src)
    seen, out = {}, []

    def gather(batch, number):
        for t in [r.task for r in batch.select("task").distinct().collect()]:
            seen.setdefault(t, spark.createDataFrame(batch.filter(F.col("task") == t).collect(), batch.schema))
        if len(seen) >= plan.threshold and not out:
            tasks = sorted(seen)[: plan.threshold]
            union = seen[tasks[0]]
            for t in tasks[1:]:
                union = union.unionAll(seen[t])
            out.append(sorted(map(tuple, decode(union, plan, tasks, points, moduli, 2, 2).collect())))

    schema = "task int, prime int, r bigint, c bigint, val bigint"
    query = spark.readStream.schema(schema).option("maxFilesPerTrigger", 1).parquet(src).writeStream.foreachBatch(gather).option("checkpointLocation", str(tmp_path / "mark")).trigger(availableNow=True).start()
    query.awaitTermination()
    assert out == [cells(direct(a, b))]


def test_text_sources(spark, tmp_path):
    (tmp_path / "m.mtx").write_text("%%MatrixMarket matrix coordinate integer general\n% note\n3 3 2\n1 2 5\n3 3 -7\n")
    assert sorted(map(tuple, read_matrix_market(spark, str(tmp_path / "m.mtx")).collect())) == [(0, 1, 5), (2, 2, -7)]
    (tmp_path / "d.txt").write_text("0: 1 0 2\n1: 0 3 0\n")
    assert sorted(map(tuple, read_dense_text(spark, str(tmp_path / "d.txt")).collect())) == [(0, 0, 1), (0, 2, 2), (1, 1, 3)]
    (tmp_path / "c.csv").write_text("1,2,3\n")
    assert read_cells(spark, str(tmp_path / "c.csv"), "csv").first()[:] == (1, 2, 3)


def test_generated_matrix(spark):
    register_generated(spark)
    load = lambda kind, n: MatrixFrame(spark.read.format("generated_matrix").option("kind", kind).option("rows", n).load(), n, n)
    m = load("random", 9)
    assert cells(m) == cells(load("random", 9))
    assert cells(coded_multiply(m, load("identity", 9), code.dual_fold(2, 1, 2))[0]) == cells(m)


def test_nulls_are_refused(spark):
    from tessera.sources.matrix import cells as to_cells

    rows = spark.createDataFrame([(1, 1, None)], CELLS)
    with pytest.raises(Exception, match="null val"):
        to_cells(rows, F.col("row"), F.col("col"), F.col("val"), (2, 2)).cells.collect()


def test_a_batch_tried_again_replaces_itself(spark, tmp_path):
    """After a driver is lost between writing a batch and noting that it is done, the batch comes once more."""
    schema, src, mark = "x bigint", str(tmp_path / "in"), str(tmp_path / "mark")
    spark.range(5).toDF("x").coalesce(1).write.parquet(src)
    spark.range(5, 8).toDF("x").coalesce(1).write.mode("append").parquet(src)
    from tessera.functions import scratch
    from tessera.streaming import arrivals

    path = scratch.folder(spark)
    keep, arrivals.folder = arrivals.folder, lambda s: path
    try:
        stream = lambda: spark.readStream.schema(schema).option("maxFilesPerTrigger", 1).parquet(src)
        assert sorted(r.x for r in drained(stream(), checkpoint=mark).collect()) == list(range(8))
        for last in sorted((tmp_path / "mark" / "commits").glob("*1*")):
            last.unlink()
        assert sorted(r.x for r in drained(stream(), checkpoint=mark).collect()) == list(range(8))
    finally:
        arrivals.folder = keep


def test_deadline_gives_up_on_a_job(spark, tmp_path):
    """A job without enough workers in time gives a row without a time; one that is ready gives one row only."""
    schema, src = "job string, worker int, ts bigint", str(tmp_path / "in")
    minute = 60_000_000
    for rows in ([("ready", w, w * minute) for w in range(3)] + [("slow", 0, 0), ("slow", 1, 90 * minute)], [("ready", 9, 5 * minute), ("other", 1, 500 * minute)], [("other", 2, 501 * minute)], [("other", 3, 900 * minute)]):
        spark.createDataFrame([(j, w, 1000 * minute + t) for j, w, t in rows], schema).coalesce(1).write.mode("append").parquet(src)
    stream = spark.readStream.schema(schema).option("maxFilesPerTrigger", 1).parquet(src)
    stream = stream.withColumn("at", F.timestamp_micros("ts")).withWatermark("at", "0 seconds")
    got = sorted((r.job, r.finish_at, sorted(r.workers)) for r in drained(first_k_states(stream, 3, 60 * minute)).collect())
    assert got[0] == ("other", None, [1, 2]) and got[1:] == [("ready", 1002 * minute, [0, 1, 2]), ("slow", None, [0])]


def test_too_few_results_of_a_stream(spark, tmp_path):
    from tessera.functions.field import nodes, primes
    from tessera.plans.verify import NotEnoughResults
    from tessera.streaming.arrivals import decoded_on_arrival

    a, b, plan, q = small(spark, 4, 4, 3), small(spark, 4, 2, 4), code.dual_fold(2, 1, 2), primes(1)
    src, store, mark = (str(tmp_path / x) for x in ("results", "store", "mark"))
    send = lambda t: run_tasks(encode(a, plan, [t], nodes(5, "exact"), "a", q), encode(b, plan, [t], nodes(5, "exact"), "b", q), q).coalesce(1).write.mode("append").parquet(src)
    stream = lambda: spark.readStream.schema("task int, prime int, r bigint, c bigint, val bigint").parquet(src)
    send(4), send(1)
    with pytest.raises(NotEnoughResults):
        decoded_on_arrival(stream(), plan, 5, q, (4, 2), mark, store)
    send(2), send(0)
    assert cells(decoded_on_arrival(stream(), plan, 5, q, (4, 2), mark, store)) == cells(direct(a, b))


def test_answers_within_half_an_hour(spark, tmp_path):
    """Pairs over the edges of half hours; rows meet by half hour too, not by their worker alone."""
    from datetime import datetime, timedelta

    from tessera.streaming.arrivals import read_arrivals
    from tessera.streaming_queries import answered

    start, minutes = datetime(2024, 1, 1, 23), (0, 0, 29, 30, 30, 59, 60, 61, 89, 90, 91, 119, 120, 300)
    rows = [(2 * n + odd, start + timedelta(minutes=m), 24 * n + w, "x", 1.0, "") for n, m in enumerate(minutes) for odd in (0, 1) for w in (3,)]
    rows += [(1001, start + timedelta(minutes=10), 4, "x", 1.0, ""), (1003, start + timedelta(minutes=30, microseconds=1), 3, "x", 1.0, "")]
    spark.createDataFrame(rows, "event_id bigint, ts timestamp_ntz, user_id bigint, event_type string, value double, props string").coalesce(1).write.parquet(str(tmp_path / "in"))
    stream = answered(read_arrivals(spark, str(tmp_path / "in")))
    assert "sent_half" in next(line for line in stream._jdf.queryExecution().analyzed().toString().splitlines() if "Join Inner" in line)
    want = sorted((a[0], b[0]) for a in rows for b in rows if a[2] % 24 == b[2] % 24 and a[0] % 2 == 0 and b[0] % 2 == 1 and timedelta(0) <= b[1] - a[1] <= timedelta(minutes=30))
    assert sorted(map(tuple, drained(stream).collect())) == want
