import itertools
import random

import pytest

from tessera.functions.field import condition, nodes, primes, primes_for
from tessera.operators.coded import block_multiply, coded_multiply, direct, max_abs_error
from tessera.plans import code
from tessera.plans.verify import NotEnoughResults
from tessera.sources.matrix import CELLS, MatrixFrame


def matrix(spark, rows, cols, seed, top=9):
    rng = random.Random(seed)
    data = [(i, j, rng.randrange(-top, top + 1)) for i in range(rows) for j in range(cols)]
    return MatrixFrame(spark.createDataFrame([d for d in data if d[2]], CELLS), rows, cols), data


def plain(a, b):
    right = {}
    for k, j, v in b:
        right.setdefault(k, []).append((j, v))
    out = {}
    for i, k, v in a:
        for j, w in right.get(k, ()):
            out[i, j] = out.get((i, j), 0) + v * w
    return {p: v for p, v in out.items() if v}


def got(m):
    return {(r.row, r.col): r.val for r in m.cells.collect()}


@pytest.mark.parametrize(
    "plan", [code.single_fold(2, 1, 2), code.dual_fold(2, 1, 2), code.dual_fold(3, 2, 2), code.dual_fold(2, 2, 5, 1), code.dual_fold(3, 2, 3, 2), code.spread_code(2, 2, 2), code.grid_code(2, 3), code.row_code(3), code.single_fold_x2(2, 1, 2), code.uncoded(2, 2, 2), code.replicated(2, 1, 2, 1), code.grid_parity(2, 2), code.row_parity(2)], ids=lambda p: f"{p.scheme}{p.grid.x}{p.grid.y}{p.grid.z}"
)
def test_schemes_equal_the_product(spark, plan):
    (a, da), (b, db) = matrix(spark, 7, 8, 1), matrix(spark, 8, 5, 2)
    n = None if plan.kind == "generator" else -(-(plan.threshold + 2) // plan.tasks_per_worker)
    lost = (0,) if plan.kind == "generator" and plan.scheme != "uncoded" else () if plan.scheme == "uncoded" else (1, 3)
    c, report = coded_multiply(a, b, plan, n, lost)
    assert got(c) == plain(da, db) and not set(lost) & set(report.used)


def test_every_loss_of_the_worked_example(spark):
    (a, da), (b, db) = matrix(spark, 4, 4, 3), matrix(spark, 4, 2, 4)
    want, plan = plain(da, db), code.dual_fold(2, 1, 2)
    for lost in itertools.combinations(range(5), 2):
        assert got(coded_multiply(a, b, plan, 5, lost, bound=400)[0]) == want
    for lost in itertools.combinations(range(5), 3):
        with pytest.raises(NotEnoughResults):
            coded_multiply(a, b, plan, 5, lost, bound=400)


def test_losses_of_redundant_plans(spark):
    (a, da), (b, db) = matrix(spark, 4, 4, 5), matrix(spark, 4, 4, 6)
    want = plain(da, db)
    for plan in (code.grid_parity(2, 2), code.row_parity(2), code.replicated(2, 1, 1, 1)):
        for t in range(plan.n_tasks):
            assert got(coded_multiply(a, b, plan, lost=(t,), bound=400)[0]) == want
    with pytest.raises(NotEnoughResults):
        coded_multiply(a, b, code.replicated(2, 1, 1, 1), lost=(0, 2), bound=400)
    with pytest.raises(NotEnoughResults):
        coded_multiply(a, b, code.uncoded(2, 2, 1), lost=(1,), bound=400)


def test_large_values_take_two_primes(spark):
    (a, da), (b, db) = matrix(spark, 4, 6, 7, 10**6), matrix(spark, 6, 4, 8, 10**6)
    c, report = coded_multiply(a, b, code.dual_fold(2, 2, 3))
    assert len(report.moduli) == 2 and got(c) == plain(da, db)
    assert primes(2) == (2147483647, 2147483629)
    with pytest.raises(OverflowError):
        primes_for(1 << 124)


def test_direct_blocks_and_edges(spark):
    (a, da), (b, db) = matrix(spark, 5, 7, 9), matrix(spark, 7, 3, 10)
    want = plain(da, db)
    assert got(direct(a, b)) == got(block_multiply(a, b, code.GridSpec(2, 3, 4))) == want
    assert max_abs_error(direct(a, b), block_multiply(a, b, code.GridSpec(1, 1, 1))).first()[:] == (0, 0)
    empty = MatrixFrame(spark.createDataFrame([], CELLS), 5, 7)
    assert got(coded_multiply(empty, b, code.dual_fold(2, 1, 2))[0]) == {}
    one = MatrixFrame(spark.createDataFrame([(0, 0, 3)], CELLS), 1, 1)
    assert got(coded_multiply(one, one, code.single_fold(1, 1, 1))[0]) == {(0, 0): 9}
    with pytest.raises(ValueError):
        coded_multiply(a, a, code.single_fold(1, 1, 1))


def test_conditions():
    plan = code.dual_fold(2, 2, 4)
    tasks = list(range(13))
    circle, whole = condition(plan, tasks, 24, "complex"), condition(plan, tasks, 24, "exact")
    assert circle < 1e6 < whole and len(set(nodes(24, "real"))) == 24
