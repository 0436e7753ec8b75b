"""Jobs on tiles that are measured, and what they refuse."""

import itertools

import numpy as np
import pytest
from pyspark.sql import functions as F

from tessera.functions import measures
from tessera.functions.field import mod_matmul, primes, primes_for
from tessera.operators.coded import coded_multiply, direct
from tessera.operators.jobs import PlacedJob, repeated, run_job, summary
from tessera.operators.tiles import TileFrame, Tiling, decode_stripes, encode_stripes, multiply_tiles, tiles_product, whole_numbers
from tessera.plans import code, planner
from tessera.plans.verify import NotEnoughResults, check_plan
from tessera.sources.matrix import CELLS, MatrixFrame, cells, extent, from_arrays, from_terms
from tests.test_coded import got, matrix, plain


def test_modular_product():
    r, q = np.random.default_rng(1), primes(3)[2]
    x, y = r.integers(0, q, (4, 300)), r.integers(0, q, (300, 5))
    assert mod_matmul(x, y, q).tolist() == [[sum(int(a) * int(b) for a, b in zip(u, v, strict=True)) % q for v in y.T] for u in x]


def test_whole_numbers():
    for count in (1, 2, 3):
        moduli = primes(count)
        top = (1 << 63) - 1 if count > 2 else int(np.prod(moduli, dtype=object)) // 2
        values = np.array([0, 1, -1, 12345, -98765, top, -top], dtype=np.int64)
        assert (whole_numbers([np.array([int(v) % q for v in values], np.int64) for q in moduli], moduli) == values).all()


PLANS = [code.single_fold(2, 1, 2), code.dual_fold(3, 2, 2), code.dual_fold(2, 2, 5, 1), code.single_fold_x2(2, 2, 3), code.spread_code(2, 1, 2), code.grid_parity(2, 2), code.replicated(2, 1, 2, 1), code.dual_fold(3, 1, 2, pad=True)]


@pytest.mark.parametrize("plan", PLANS, ids=lambda p: f"{p.scheme}{p.grid.x}{p.grid.y}{p.grid.z}")
def test_exact_tiles(spark, plan):
    """Small edges, so that there are several groups of output and inner tiles."""
    (a, da), (b, db) = matrix(spark, 23, 41, 1), matrix(spark, 41, 19, 2)
    n = None if plan.kind == "generator" else plan.workers_needed + 2
    product, report = tiles_product(a, b, plan, 2, n, lost_workers=(0,) if plan.kind == "generator" else (0, 2), domain="exact")
    assert got(product.matrix()) == plain(da, db) and 0 not in report.used and check_plan(plan).ok


def test_tiles_as_they_come(spark):
    (a, da), (b, db) = matrix(spark, 10, 12, 3, 10**6), matrix(spark, 12, 8, 4, 10**6)
    frames = TileFrame.of(a, 3, 2), TileFrame.of(b, 2, 4)
    product, report = tiles_product(*frames, code.dual_fold(2, 2, 2), domain="exact")
    assert got(product.matrix()) == plain(da, db) and len(report.moduli) == 2
    with pytest.raises(ValueError, match="inner edges"):
        tiles_product(frames[0], TileFrame.of(b, 3, 4), code.dual_fold(2, 2, 2))
    with pytest.raises(ValueError, match="both"):
        tiles_product(frames[0], b, code.dual_fold(2, 2, 2))
    with pytest.raises(OverflowError):
        tiles_product(*frames, code.dual_fold(2, 2, 2), domain="exact", bound=1 << 63)


def test_places_decode_from_their_own_results(spark):
    (a, da), (b, db) = matrix(spark, 8, 6, 5), matrix(spark, 6, 8, 6)
    plan, n, q = code.dual_fold(2, 1, 2), 5, primes(1)
    tiling, tasks = Tiling.of(a, b, plan.grid, 2), list(range(5))
    results = multiply_tiles(*(encode_stripes(m, plan, tasks, s, tiling, "exact", n, q) for m, s in ((a, "a"), (b, "b"))), tiling, "exact", q)
    some = results.filter("(task + pr + pc) % 5 < 3")
    assert got(decode_stripes(some, plan, tasks, tiling, "exact", n, q).matrix()) == plain(da, db)
    with pytest.raises(Exception, match="2 of 3 results"):
        decode_stripes(results.filter("task < 2"), plan, tasks, tiling, "exact", n, q).matrix().cells.collect()


def test_runs_send_and_hold_what_the_forms_say(spark):
    (a, da), (b, db) = matrix(spark, 24, 16, 7), matrix(spark, 16, 24, 8)
    shape = (24, 24, 16)
    jobs = {p.scheme: PlacedJob(a, b, p, 24) for p in (code.single_fold(2, 2, 4), code.dual_fold(2, 2, 4), code.single_fold_x2(2, 2, 4))}
    table = summary(repeated(jobs, 3))
    for name, job in jobs.items():
        assert table[name]["upload_elements"] == measures.upload_elements(job.plan, shape) and table[name]["task_elements"] == planner.task_elements(shape, (2, 2, 4))
        assert table[name]["runs"] == 3 and table[name]["job_s"] > table[name]["decode_s"] > 0 and table[name]["tolerable"] == measures.tolerable(job.plan, 24)
        job.remove()
    product, run = run_job(a, b, code.dual_fold(2, 2, 4), 24, lost_workers=(0, 5))
    assert got(product.matrix()) == plain(da, db) and run.workers_used == 13
    with pytest.raises(NotEnoughResults):
        run_job(a, b, code.dual_fold(2, 2, 4), 14, lost_workers=(0, 5))


def test_workers_of_two_tasks_go_as_one(spark):
    (a, da), (b, db) = matrix(spark, 4, 4, 9), matrix(spark, 4, 4, 10)
    plan = code.single_fold_x2(2, 1, 2)
    c, report = coded_multiply(a, b, plan, 4, lost_workers=(1,))
    assert got(c) == plain(da, db) and report.used == (0, 1, 4, 5, 6)
    with pytest.raises(NotEnoughResults):
        coded_multiply(a, b, plan, 4, lost_workers=(1, 2))


def test_more_than_two_primes(spark):
    (a, da), (b, db) = matrix(spark, 4, 5, 11, 10**12), matrix(spark, 5, 4, 12, 10**12)
    c, report = coded_multiply(a, b, code.dual_fold(2, 2, 2))
    assert len(report.moduli) == 3 and {k: int(v) for k, v in got(c).items()} == plain(da, db)
    assert len(primes_for((1 << 122))) == 4


def test_few_keys_are_cut(spark):
    from tessera.operators.coded import column_parts

    parts = int(spark.conf.get("spark.sql.shuffle.partitions")) * 4
    assert column_parts(spark, 1, 10_000) == parts and column_parts(spark, 10**6, 10_000) == 1 and column_parts(spark, 1, 3) == 3
    (a, da), (b, db) = matrix(spark, 9, 2, 13), matrix(spark, 2, 9, 14)
    assert got(coded_multiply(a, b, code.single_fold(1, 1, 1))[0]) == plain(da, db)


@pytest.mark.parametrize("row", [(4, 0, 1), (0, 3, 1), (-1, 0, 1), (None, 0, 1), (0, None, 1), (0, 0, None)])
def test_cells_outside_a_matrix_are_refused(spark, row):
    bad = MatrixFrame(spark.createDataFrame([row], CELLS), 4, 3)
    good, _ = matrix(spark, 3, 2, 1)
    for f in (lambda: direct(bad, good).cells.collect(), lambda: coded_multiply(bad, good, code.dual_fold(2, 1, 2), bound=100)[0].cells.collect(), lambda: tiles_product(bad, good, code.dual_fold(2, 1, 2))[0].tiles.collect(), lambda: cells(bad.cells, F.col("row"), F.col("col"), F.col("val"), (4, 3)).cells.collect()):
        with pytest.raises(Exception, match="matrix"):
            f()


def test_arrays_and_terms(spark):
    rows = spark.createDataFrame([(1, [0.5, 1.0]), (1, [0.25, 0.0]), (0, None)], "id bigint, v array<double>")
    assert got(from_arrays(rows, "id", "v", (2, 2), 4)) == {(1, 0): 3, (1, 1): 4}
    with pytest.raises(Exception, match="null val"):
        from_arrays(spark.createDataFrame([(1, [None])], "id bigint, v array<double>"), "id", "v", (2, 2)).cells.collect()
    with pytest.raises(Exception, match="no cell"):
        from_arrays(spark.createDataFrame([(10_000_000, [1.0])], "id bigint, v array<double>"), "id", "v", (1_000_000, 2)).cells.collect()
    texts = spark.createDataFrame([(0, "the cat, The"), (0, "the"), (1, None)], "id bigint, t string")
    assert got(from_terms(texts, "id", "t", ["the", "dog"], 2)) == {(0, 0): 3}
    assert extent(rows, "id") == 2 and extent(rows.limit(0), "id") == 1


def test_users_beyond_a_million(spark, sf_dir, tmp_path):
    """No user is left out, whatever the ids, and an empty table gives an empty product."""
    import __spark_entry__ as entry

    events = spark.read.parquet(f"{sf_dir}/events.parquet").withColumn("user_id", F.col("user_id") * 100_003 + 9_999_999)
    for name, rows in (("far", events), ("none", events.limit(0))):
        rows.write.parquet(f"{tmp_path}/{name}/events.parquet")
    q = entry.queries()["w10_cooccurrence"]
    assert got(MatrixFrame(q(spark, f"{tmp_path}/far"), 8, 8)) == got(MatrixFrame(q(spark, sf_dir), 8, 8)) and q(spark, f"{tmp_path}/none").count() == 0


def test_grids_of_large_prime_factors():
    x, y, z = planner.choose_grid(23 * 7, 23, 23, 40, 3, "single_fold")
    assert (x, y, z) == (23, 1, 1)
    best = min((planner.task_elements((6, 10, 12), g), g[2], g[0], g[1]) for g in itertools.product((1, 2, 3, 6), (1, 2, 5, 10), (2, 3, 4, 6, 12)) if g[0] * g[1] % 2 == 0 and planner.workers_needed("dual_fold", *g) <= 17)
    assert planner.choose_grid(6, 10, 12, 20, 3, "dual_fold") == (best[2], best[3], best[1])


def test_physical_choice_of_aggregates(spark):
    """Sums of numbers hash; a collected list uses the object hash, and sorts where that is switched off."""
    rows = spark.range(100).selectExpr("id % 7 as k", "id as v")
    text = lambda df: df._jdf.queryExecution().executedPlan().toString()
    assert "HashAggregate" in text(rows.groupBy("k").agg(F.sum("v"))) and "SortAggregate" not in text(rows.groupBy("k").agg(F.sum("v")))
    assert "ObjectHashAggregate" in text(rows.groupBy("k").agg(F.collect_list("v")))
    spark.conf.set("spark.sql.execution.useObjectHashAggregateExec", "false")
    try:
        assert "SortAggregate" in text(rows.groupBy("k").agg(F.collect_list("v")))
    finally:
        spark.conf.unset("spark.sql.execution.useObjectHashAggregateExec")

