"""Coded jobs that run at once and are measured: time by stage, what workers sent, what a task held.

Each stage is written to the shared scratch folder before the next begins, as workers hold coded operands and a master
receives results, so a stage's seconds are its own and a lost executor costs no earlier stage. Coded operands can be kept
and used again, for as many other jobs with the same plan as there are.
"""

from __future__ import annotations

import itertools
import statistics
from collections.abc import Iterable
from dataclasses import dataclass

import numpy as np
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from tessera.functions.measures import Stopwatch
from tessera.functions.scratch import folder, remove
from tessera.operators.coded import arrived_tasks
from tessera.operators.tiles import CODED, EDGE, TileFrame, Tiling, decode_stripes, encode_stripes, exact_moduli, kernels, multiply_tiles, trimmed
from tessera.plans.code import CodePlan
from tessera.plans.verify import check_plan
from tessera.sources.matrix import MatrixFrame


@dataclass(frozen=True)
class JobRun:
    """What one run took. Elements are of the matrices' own kind, whatever the number of primes that carry them."""

    scheme: str
    grid: tuple[int, int, int]
    n: int
    threshold: int
    workers_used: int
    upload_elements: int
    upload_bytes: int
    task_elements: int
    encode_s: float
    tasks_s: float
    decode_s: float

    @property
    def job_s(self) -> float:
        """From the coded operands' place on the workers to the product."""
        return self.tasks_s + self.decode_s


def stored(df: DataFrame, path: str, *by: str) -> DataFrame:
    writer = df.write.mode("overwrite").option("compression", "uncompressed")
    (writer.partitionBy(*by) if by else writer).parquet(path)
    return df.sparkSession.read.schema(df.schema).parquet(path)


def store_coded(m: MatrixFrame | TileFrame, plan: CodePlan, side: str, tiling: Tiling, path: str, n: int | None = None, domain: str = "complex", moduli: tuple[int, ...] = ()) -> DataFrame:
    """Coded tiles of all n workers' tasks, in a folder for each task, so that a job reads only those of the tasks it runs."""
    total, _ = arrived_tasks(plan, n)
    return stored(encode_stripes(m, plan, list(range(total)), side, tiling, domain, n, moduli), path, "task")


def load_coded(spark: SparkSession, path: str, tasks: list[int]) -> DataFrame:
    return spark.read.schema(CODED).parquet(path).filter(F.col("task").isin(tasks)).select(*(c.split()[0] for c in CODED.split(", ")))


class PlacedJob:
    """A job whose coded operands lie in the scratch folder, where any number of runs read them."""

    def __init__(self, a: MatrixFrame | TileFrame, b: MatrixFrame | TileFrame, plan: CodePlan, n: int, lost_workers: tuple[int, ...] = (), domain: str = "exact", edge: int = EDGE, bound: int | None = None):
        if not (checked := check_plan(plan)).ok:
            raise ValueError("; ".join(checked.problems))
        self.spark = (a.tiles if isinstance(a, TileFrame) else a.cells).sparkSession
        self.plan, self.n, self.domain, self.shape = plan, n, domain, (a.rows, b.cols)
        _, self.tasks = arrived_tasks(plan, n, (), lost_workers)
        self.tiling, self.moduli = Tiling.of(a, b, plan.grid, edge), exact_moduli(a, b, domain, bound)
        self.watch, self.paths = Stopwatch(), [folder(self.spark) for _ in "ab"]
        self.coded = [self.watch.time("encode", lambda m=m, s=s, p=p: stored(encode_stripes(m, plan, self.tasks, s, self.tiling, domain, n, self.moduli), p)) for m, s, p in ((a, "a", self.paths[0]), (b, "b", self.paths[1]))]
        held = [c.groupBy("task", "product").agg(F.sum(F.octet_length("vals")).alias("n")).agg(F.coalesce(F.max("n"), F.lit(0))).first()[0] for c in self.coded]
        self.input_elements = self.elements(sum(held))

    def elements(self, n_bytes: int) -> int:
        kind, _, _ = kernels(self.domain, self.moduli)
        return int(n_bytes) // (np.dtype(kind).itemsize * max(1, len(self.moduli)))

    def run(self, keep: bool = True) -> tuple[TileFrame | None, JobRun]:
        """The product, if it is to be kept, and what it took. The results that workers sent are removed."""
        spark, plan, watch, sent, out = self.spark, self.plan, Stopwatch(), folder(self.spark), folder(self.spark)
        results = watch.time("tasks", lambda: stored(multiply_tiles(*self.coded, self.tiling, self.domain, self.moduli), sent))
        product = decode_stripes(results, plan, self.tasks, self.tiling, self.domain, self.n, self.moduli)
        kept = watch.time("decode", lambda: stored(product.tiles, out) if keep else product.tiles.write.format("noop").mode("overwrite").save())
        of_task = results.groupBy("task").agg(F.sum(F.octet_length("vals")).alias("n")).agg(F.coalesce(F.max("n"), F.lit(0)).alias("most"), F.coalesce(F.sum("n"), F.lit(0)).alias("all")).first()
        remove(spark, sent)
        run = JobRun(
            plan.scheme, (plan.grid.x, plan.grid.y, plan.grid.z), self.n, plan.threshold, len({t // plan.tasks_per_worker for t in self.tasks}), self.elements(of_task["all"]), int(of_task["all"]), self.input_elements + self.elements(of_task["most"]),
            *(round(w.seconds[s], 4) for w, s in ((self.watch, "encode"), (watch, "tasks"), (watch, "decode"))),
        )
        return (trimmed(TileFrame(kept, product.rows, product.cols, product.height, product.width), *self.shape) if keep else None), run

    def remove(self) -> None:
        for path in self.paths:
            remove(self.spark, path)


def run_job(a: MatrixFrame | TileFrame, b: MatrixFrame | TileFrame, plan: CodePlan, n: int, **options) -> tuple[TileFrame, JobRun]:
    """One run: the product, which lies in the scratch folder until the driver exits, and what it took."""
    job = PlacedJob(a, b, plan, n, **options)
    out = job.run()
    job.remove()
    return out


def repeated(jobs: dict[str, PlacedJob], repeats: int) -> list[tuple[str, int, JobRun]]:
    """(name, round, run). Rounds are interleaved and each begins with another job, and one round before them isn't counted, so
    that neither order nor warming favours a job. Products are computed, not kept."""
    names, out = list(jobs), []
    for k in range(-1, repeats):
        for name in names[k % len(names) :] + names[: k % len(names)]:
            _, run = jobs[name].run(keep=False)
            if k >= 0:
                out.append((name, k, run))
    return out


def summary(runs: Iterable[tuple[str, int, JobRun]]) -> dict[str, dict]:
    """Of each job the mean and standard deviation of its seconds, and its counts."""
    out = {}
    for name, group in itertools.groupby(sorted(runs, key=lambda r: r[0]), key=lambda r: r[0]):
        rows = [r for _, _, r in group]
        mean = lambda f, rows=rows: round(statistics.mean(map(f, rows)), 4)
        spread = lambda f, rows=rows: round(statistics.pstdev(map(f, rows)), 4)
        job, decode, one = (lambda r: r.job_s), (lambda r: r.decode_s), rows[0]
        out[name] = {
            "scheme": one.scheme, "grid": one.grid, "runs": len(rows), "threshold": one.threshold, "workers": one.workers_used, "tolerable": one.n - one.workers_used, "upload_elements": one.upload_elements, "task_elements": one.task_elements,
            "job_s": mean(job), "job_sd": spread(job), "decode_s": mean(decode), "decode_sd": spread(decode), "encode_s": one.encode_s, "tasks_s": mean(lambda r: r.tasks_s),
        }
    return out
