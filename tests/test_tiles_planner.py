import numpy as np
import pytest

from tessera.functions import measures
from tessera.operators.tiles import TileFrame, best_of_rows, coded_multiply_tiles, tiles_product, to_cells, to_tiles
from tessera.plans import code, planner
from tessera.sources.matrix import MatrixFrame


def real(spark, values):
    rows = [(int(i), int(j), float(values[i, j])) for i in range(values.shape[0]) for j in range(values.shape[1])]
    return MatrixFrame(spark.createDataFrame(rows, "row bigint, col bigint, val double"), *values.shape)


@pytest.mark.parametrize("plan", [code.dual_fold(2, 2, 4), code.single_fold(2, 1, 2), code.dual_fold(2, 2, 3), code.grid_parity(2, 2)], ids=lambda p: p.scheme + str(p.grid.z))
def test_tiles_equal_the_product(spark, plan):
    r = np.random.default_rng(3)
    a, b = r.normal(size=(9, 10)), r.normal(size=(10, 7))
    c = coded_multiply_tiles(real(spark, a), real(spark, b), plan, 2, None if plan.kind == "generator" else plan.threshold + 3, (1,))
    out = np.zeros((9, 7))
    for row in c.cells.collect():
        out[row.row, row.col] = row.val
    assert np.abs(out - a @ b).max() < 1e-9


def test_tiles_round_trip(spark):
    a = np.arange(35.0).reshape(5, 7)
    m = real(spark, a)
    assert sorted(map(tuple, to_cells(to_tiles(m, 3), 5, 7, 3).cells.collect())) == sorted((i, j, a[i, j]) for i in range(5) for j in range(7) if a[i, j])


def test_planner_and_measures(spark):
    assert [planner.task_elements(j.shape, j.single) for j in planner.JOBS] == [4_320_000, 26_000_000, 12_240_000]
    assert [planner.task_elements(j.shape, j.dual) for j in planner.JOBS] == [3_360_000, 13_625_000, 8_240_000]
    assert all(r.threshold == r.n - r.s for r in planner.compare_at_budget(spark).collect())
    assert planner.choose_grid(2400, 2400, 2400, 12, 3, "single_fold") == (2, 2, 2)
    assert planner.task_elements((10000, 300, 10000), planner.choose_grid(10000, 300, 10000, 17, 4, "dual_fold")) == 7_750_000
    assert planner.task_elements((200, 9600, 9600), planner.choose_grid(200, 9600, 9600, 24, 5, "dual_fold")) == 4_640_000
    stragglers = {g: tuple(24 - planner.workers_needed(s, *g) for s in ("single_fold", "dual_fold", "single_fold_x2")) for g in [(2, 2, 2), (3, 2, 2), (2, 2, 4), (4, 2, 2), (2, 1, 4)]}
    assert stragglers == {(2, 2, 2): (15, 18, 19), (3, 2, 2): (11, 15, 17), (2, 2, 4): (5, 11, 14), (4, 2, 2): (7, 12, 15), (2, 1, 4): (13, 17, 18)}
    assert planner.best_cut(2, 2, 10) == 5 and planner.best_cut(2, 2, 11) == 5 and planner.best_cut(3, 3, 4) == 0
    assert measures.saving(code.dual_fold(2, 1, 2), code.single_fold(2, 1, 2)) == pytest.approx(0.4)
    assert measures.saving(code.dual_fold(2, 2, 10), code.single_fold(2, 2, 10)) == pytest.approx(0.306, abs=5e-4)
    x2, dual = code.single_fold_x2(2, 2, 4), code.dual_fold(2, 2, 4)
    assert (measures.tolerable(x2, 24), measures.tolerable(dual, 24)) == (14, 11)
    shape = (3600, 3600, 200)
    assert measures.upload_elements(x2, shape) > measures.upload_elements(dual, shape) and measures.task_flops(dual, shape) == measures.task_flops(x2, shape)
    assert measures.overhead(code.replicated(2, 1, 1, 1), 4) == 2 and measures.decode_flops(dual, shape) < measures.decode_flops(code.single_fold(2, 2, 4), shape)
    with pytest.raises(ValueError):
        planner.choose_grid(10, 10, 10, 1, 0, "dual_fold")


def test_best_of_rows_counts_zeros_and_ties(spark):
    """Rows of ids 0, 3, 6 and 12 against columns of which some are missing; a tile is missing, and its entries are zero."""
    rng = np.random.default_rng(5)
    values = rng.integers(-2, 3, size=(5, 14))
    values[0:2, 4:8], values[4] = 0, -1
    m = MatrixFrame(spark.createDataFrame([(i, j, int(values[i, j])) for i in range(5) for j in range(14) if values[i, j]], "row bigint, col bigint, val bigint"), 5, 14)
    rows, cols = [0, 1, 2, 4], [0, 1, 2, 3, 4, 6, 7, 9, 12, 13]
    ids = lambda v: spark.createDataFrame([(i,) for i in v], "row bigint")
    found = best_of_rows(TileFrame.of(m, 2, 4), ids(rows), ids(cols), 3, 3)
    want = [(3 * i, j, int(values[i, j]), n + 1) for i in rows for n, j in enumerate(sorted((j for j in cols if j != 3 * i), key=lambda j: (-values[i, j], j))[:3])]
    assert sorted(map(tuple, found.select("id", "other", "score", "rank").collect())) == sorted(want)


def test_similarities_of_zero_are_ranked(spark, tmp_path):
    from tessera.queries import QUERIES

    one = lambda i: [float(j == i) for j in range(64)]
    spark.createDataFrame([(0, one(0)), (1, one(1)), (2, [-1.0] + [0.0] * 63), (20, one(0)), (21, [30.0] + [0.0] * 63)], "vec_id bigint, embedding array<float>").write.parquet(str(tmp_path / "embeddings.parquet"))
    got = sorted(tuple(r) for r in QUERIES["w10_similarity_topk"](spark, str(tmp_path)).select("id", "rank", "other", "score").collect())
    best = lambda i, other: [(i, 1, 21, 3 * 10**9), (i, 2, other, 10**8), (i, 3, 1, 0), (i, 4, 2, -(10**8))]
    assert got == best(0, 20) + best(20, 0)


def test_similarities_of_every_id_are_ranked(spark, tmp_path):
    """Ids that 20 doesn't divide have answers too, as in SQL; some are missing, and far apart."""
    import duckdb

    from tessera.queries import ORACLES, QUERIES

    rng = np.random.default_rng(7)
    ids = [*range(1, 300, 7), *range(600, 640), 5000]
    vectors = [(i, rng.integers(-2, 3, size=64).astype(float).tolist()) for i in ids] + [(20, [0.0] * 64)]
    path = str(tmp_path / "embeddings.parquet")
    spark.createDataFrame(vectors, "vec_id bigint, embedding array<float>").write.parquet(path)
    got = sorted(map(tuple, QUERIES["w10_similarity_topk"](spark, str(tmp_path)).select("id", "other", "score", "rank").collect()))
    con = duckdb.connect()
    con.execute(f"create view embeddings as select * from '{path}/*.parquet'")
    assert {r[0] for r in got} == {v[0] for v in vectors} and got == sorted(con.execute(ORACLES["w10_similarity_topk"]).fetchall())


@pytest.mark.parametrize("inner, top, held, primes", [(5, 3, 1, 1), (5, 10**9, 1 << 26, 3), (41, 10**5, 1, 2), (150, 10**5, 1 << 26, 2)])
def test_best_of_products_where_they_are_made(spark, monkeypatch, inner, top, held, primes):
    """Short and long inner dimensions, one prime and more, groups of one tile and of many; a block is zero, and so are rows."""
    monkeypatch.setattr("tessera.operators.tiles.HELD", held)
    monkeypatch.setattr("tessera.operators.tiles.GROUP", 100)
    rng = np.random.default_rng(inner)
    x, y = rng.integers(-top, top + 1, size=(23, inner)), rng.integers(-top, top + 1, size=(inner, 23))
    x[4:9], x[:, : inner // 2], y[:, 12:15] = 0, np.where(np.arange(23)[:, None] < 12, 0, x[:, : inner // 2]), 0
    frame = lambda v: MatrixFrame(spark.createDataFrame([(i, j, int(v[i, j])) for i, j in np.argwhere(v).tolist()], "row bigint, col bigint, val bigint"), *v.shape)
    product, report = tiles_product(frame(x), frame(y), code.dual_fold(2, 1, 2), 3 if inner < 150 else 2, 5, (1,), domain="exact")
    rows, cols = [i for i in range(23) if i % 5], [j for j in range(23) if j % 4]
    ids = lambda v: spark.createDataFrame([(i,) for i in v], "row bigint")
    found = best_of_rows(product, ids(rows), ids(cols), 3)
    values = x.astype(object) @ y.astype(object)
    want = [(i, j, int(values[i, j]), n + 1) for i in rows for n, j in enumerate(sorted((j for j in cols if j != i), key=lambda j: (-values[i, j], j))[:3])]
    assert product.made and len(report.moduli) == primes
    assert sorted(map(tuple, found.collect())) == sorted(want)
    plain = TileFrame(product.tiles, product.rows, product.cols, product.height, product.width)
    assert sorted(map(tuple, best_of_rows(plain, ids(rows), ids(cols), 3).collect())) == sorted(want)


def test_short_products_modulo_a_prime():
    """At the largest residues of either sign, and as many terms as are allowed."""
    from tessera.functions.field import SHORT_TERMS, centred, halves, primes, short_matmul

    for q in primes(3):
        edge = np.array([0, 1, q // 2, q // 2 + 1, q - 1, (1 << 15) * 3, (1 << 16) * 8191 + 32768], np.int64)
        x, y = np.repeat(edge[:, None], SHORT_TERMS, 1), np.repeat(edge[None, :], SHORT_TERMS, 0)
        rng = np.random.default_rng(q)
        x, y = np.concatenate([x, rng.integers(0, q, size=(9, SHORT_TERMS))]), np.concatenate([y, rng.integers(0, q, size=(SHORT_TERMS, 9))], 1)
        found = short_matmul(halves(x, q), centred(y.astype(float), q), q)
        assert (abs(found) <= q // 2 + 2).all() and ((found.astype(np.int64) - (x.astype(object) @ y.astype(object)) % q) % q == 0).all()
        assert (abs(centred(found, q)) <= q // 2).all()
