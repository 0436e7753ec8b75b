"""Named queries for every method, baseline, measure, workload and operator, each with its SQL twin where SQL can say it."""

from __future__ import annotations

from collections.abc import Callable
from contextlib import suppress
from dataclasses import replace

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F
from pyspark.sql.window import Window

from tessera.functions import measures
from tessera.functions.field import primes
from tessera.operators.arrivals import arrivals_of, first_k, simulated_finish
from tessera.operators.coded import block_multiply, coded_multiply, direct
from tessera.operators.tiles import best_of_rows, coded_multiply_tiles, tiles_product
from tessera.plans import code, planner
from tessera.plans.code import GridSpec
from tessera.sources.matrix import MatrixFrame, cells, extent, folded, from_arrays, from_terms, table

QUERIES: dict[str, Callable[[SparkSession, str], DataFrame]] = {}
ORACLES: dict[str, str] = {}
Q0 = primes(1)[0]


def query(name: str, sql: str | None = None):
    def register(f):
        QUERIES[name] = f
        if sql:
            ORACLES[name] = sql
        return f

    return register


# --- SQL of the matrix views -------------------------------------------------------------------------------------------

SHAPES = {"w1": (4, 2, 4), "w2": (8, 8, 8), "w3": (360, 360, 20), "j1": (240, 240, 240), "j2": (1000, 30, 1000), "j3": (20, 960, 960), "w12": (60, 60, 60)}


def cells_sql(x: int, y: int, z: int) -> str:
    one = lambda r, c: f'SELECT {r} AS "row", {c} AS col, CAST(sum(CAST(l_quantity AS BIGINT)) AS BIGINT) AS val FROM lineitem GROUP BY ALL'
    return f"""a AS ({one(f"l_orderkey % {x}", f"l_partkey % {z}")}), b AS ({one(f"l_partkey % {z}", f"(l_suppkey * 7 + l_orderkey) % {y}")})"""


PRODUCT = 'SELECT a."row" AS "row", b.col AS col, CAST(sum(a.val * b.val) AS BIGINT) AS val FROM a JOIN b ON a.col = b."row" GROUP BY ALL HAVING sum(a.val * b.val) <> 0'


def product_sql(shape: str) -> str:
    return f"WITH {cells_sql(*SHAPES[shape])} {PRODUCT}"


def pair(spark: SparkSession, d: str, shape: str) -> tuple[MatrixFrame, MatrixFrame]:
    return folded(spark, d, *SHAPES[shape])


def coded_query(name: str, shape: str, plan: code.CodePlan, n: int | None, lost: tuple[int, ...], tiles: bool = False) -> None:
    """A product on cells, or on tiles, from what arrives without the lost workers; both of its results go with a worker that has two."""
    if tiles:
        QUERIES[name] = lambda spark, d: coded_multiply_tiles(*pair(spark, d, shape), plan, n=n, lost_workers=lost, domain="exact").cells
    else:
        QUERIES[name] = lambda spark, d: coded_multiply(*pair(spark, d, shape), plan, n, lost_workers=lost)[0].cells
    ORACLES[name] = product_sql(shape)


# --- Workloads -----------------------------------------------------------------------------------------------------------

coded_query("w1_single_fold", "w1", code.single_fold(2, 1, 2), 6, (2,))
coded_query("w1_dual_fold", "w1", code.dual_fold(2, 1, 2), 5, (1, 3))
coded_query("w2_uncoded", "w2", code.uncoded(2, 1, 1), None, ())
for t in range(3):
    coded_query(f"w2_row_code_lost{t}", "w2", code.row_parity(2), None, (t,))
for t in range(4):
    coded_query(f"w2_replicated_lost{t}", "w2", code.replicated(2, 1, 1, 1), None, (t,))
for t in range(5):
    coded_query(f"w2_grid_parity_lost{t}", "w2", code.grid_parity(2, 2), None, (t,))
coded_query("w2_row_polynomial", "w2", code.row_code(2), 3, (0,))
coded_query("w2_grid_polynomial", "w2", code.grid_code(2, 2), 5, (2,))
coded_query("w2_spread_code", "w2", code.spread_code(2, 2, 2), 14, (0, 5))
W3_GRIDS = [(2, 2, 2), (3, 2, 2), (2, 2, 4)]
for g in W3_GRIDS:
    at = "".join(map(str, g))
    coded_query(f"w3_single_{at}", "w3", code.single_fold(*g), 24, (0, 7, 11))
    coded_query(f"w3_dual_{at}", "w3", code.dual_fold(*g), 24, (0, 7, 11))
    coded_query(f"w3_x2_{at}", "w3", code.single_fold_x2(*g), 24, (0, 7))
    for scheme, make in (("single", code.single_fold), ("dual", code.dual_fold), ("x2", code.single_fold_x2)):
        coded_query(f"w3_tiles_{scheme}_{at}", "w3", make(*g), 24, (0, 7, 11), tiles=True)
for job, shape, number in (("j1", "j1", 4), ("j2", "j2", 5), ("j3", "j3", 6)):
    spec = planner.JOBS[int(job[1]) - 1]
    missing = tuple(range(1, 2 * spec.s, 2))
    coded_query(f"w{number}_{job}_single", shape, code.single_fold(*spec.single), spec.n, missing)
    coded_query(f"w{number}_{job}_dual", shape, code.dual_fold(*spec.dual), spec.n, missing)
    coded_query(f"w{number}_{job}_tiles_single", shape, code.single_fold(*spec.single), spec.n, missing, tiles=True)
    coded_query(f"w{number}_{job}_tiles_dual", shape, code.dual_fold(*spec.dual), spec.n, missing, tiles=True)
for x, z in [(2, 3), (2, 4), (2, 5), (3, 3), (3, 4), (3, 5)]:
    for cut in range(1, z):
        plan = code.dual_fold(x, 2, z, cut)
        coded_query(f"w12_cut_{x}2{z}_{cut}", "w12", plan, plan.threshold + 2, (0, 3))
for cut in (0, 3):
    plan = code.dual_fold(2, 2, 3, cut)
    coded_query(f"w12_end_cut_223_{cut}", "w12", plan, plan.threshold + 2, (0, 3))
coded_query("w12_padded_333", "w12", code.dual_fold(3, 3, 3, pad=True), 40, (1, 2))
for shape, g in (("w3", (2, 2, 4)), ("j1", (3, 2, 2))):
    QUERIES[f"m_blocks_{shape}"] = lambda spark, d, shape=shape, g=g: block_multiply(*pair(spark, d, shape), GridSpec(*g)).cells
    QUERIES[f"b_direct_{shape}"] = lambda spark, d, shape=shape: direct(*pair(spark, d, shape)).cells
    ORACLES[f"m_blocks_{shape}"] = ORACLES[f"b_direct_{shape}"] = product_sql(shape)


@query(
    "w3_stragglers",
    "SELECT CAST(x AS INTEGER) AS x, CAST(y AS INTEGER) AS y, CAST(z AS INTEGER) AS z, CAST(24 - (x*y*z + z - 1) AS BIGINT) AS single, CAST(24 - (x*y*z*3//4 + z//2 - 1) AS BIGINT) AS dual, CAST(24 - (x*y*z + z) // 2 AS BIGINT) AS twice FROM (VALUES (2,2,2), (3,2,2), (2,2,4)) t(x, y, z)",
)
def w3_stragglers(spark, d):
    rows = [(*g, *(measures.tolerable(make(*g), 24) for make in (code.single_fold, code.dual_fold, code.single_fold_x2))) for g in W3_GRIDS]
    return spark.createDataFrame(rows, "x int, y int, z int, single bigint, dual bigint, twice bigint")


def numbers(spark: SparkSession, name: str, *values: int) -> DataFrame:
    return spark.range(1).select(F.explode(F.array(*(F.lit(v).cast("long") for v in values))).alias(name))


def curve(spark: SparkSession, z: int) -> DataFrame:
    """Thresholds by cut for several numbers of output blocks; both ends are single_fold."""
    xy = numbers(spark, "xy", 4, 6, 8, 12, 16)
    grid = xy.crossJoin(spark.range(0, z + 1).withColumnRenamed("id", "cut"))
    size = F.lit(z).cast("long")
    return grid.select(size.alias("z"), "xy", "cut", planner.printed_threshold_of(F.col("xy"), size, F.col("cut")).cast("long").alias("printed"), planner.threshold_of(F.col("xy"), size, F.col("cut")).cast("long").alias("decodable"))


for z in (10, 11):
    QUERIES[f"w7_threshold_curve_z{z}"] = lambda spark, d, z=z: curve(spark, z)
    ORACLES[f"w7_threshold_curve_z{z}"] = f"""
WITH t AS (SELECT CAST({z} AS BIGINT) AS z, CAST(xy AS BIGINT) AS xy, CAST(cut AS BIGINT) AS cut FROM (VALUES (4),(6),(8),(12),(16)) v(xy), range(0, {z} + 1) r(cut))
SELECT z, xy, cut, CAST(CASE WHEN cut IN (0, z) THEN xy*z + z - 1 WHEN 2*cut <= z THEN (xy//2 - 1) * (2*z - cut) + 2*z - 1 ELSE (xy//2 - 1) * (z + cut) + 2*z - 1 END AS BIGINT) AS printed,
  CAST(CASE WHEN cut IN (0, z) THEN xy*z + z - 1 ELSE greatest(2*z - cut, z + cut) * (xy//2 - 1) + 2*z - 1 + abs(z - 2*cut) END AS BIGINT) AS decodable FROM t"""

EVENT_MICROS = "timestampdiff(MICROSECOND, TIMESTAMP_NTZ'1970-01-01 00:00:00', cast(ts as timestamp_ntz))"


def events(spark: SparkSession, d: str) -> DataFrame:
    e = table(spark, d, "events")
    return e.withColumn("ts", F.expr(EVENT_MICROS)).withColumn("worker", (F.col("user_id") % 24).cast("int"))


def arrivals(spark: SparkSession, d: str) -> DataFrame:
    return arrivals_of(events(spark, d), 24)


ARRIVALS = "arr AS (SELECT CAST(user_id % 24 AS INTEGER) AS worker_id, arg_min(epoch_us(ts), (ts, event_id)) AS finish_at, arg_min(event_id, (ts, event_id)) AS event_id FROM events GROUP BY 1)"
EV = "ev AS (SELECT event_id, epoch_us(ts) AS ts, user_id, event_type, CAST(floor(value * 100 + 0.5) AS BIGINT) AS cents, CAST(user_id % 24 AS INTEGER) AS worker, props FROM events)"
FINISH = "fin AS (SELECT worker AS worker_id, CAST(floor(CAST(sum(cents) AS DOUBLE) / count(*) * CASE WHEN worker IN (3, 8, 13) THEN 5.0 ELSE 1.0 END) AS BIGINT) AS finish_at FROM ev GROUP BY worker)"
K_DUAL = code.dual_fold(2, 2, 4).threshold


@query("w8_first_k", f"WITH {ARRIVALS}, r AS (SELECT *, CAST(row_number() OVER (ORDER BY finish_at, worker_id) AS INTEGER) AS rank FROM arr) SELECT worker_id, finish_at, event_id, rank FROM r WHERE rank <= {K_DUAL} AND (SELECT count(*) FROM arr) >= {K_DUAL}")
def w8_first_k(spark, d):
    return first_k(arrivals(spark, d), K_DUAL)


@query("w8_completion", f"WITH {EV}, {FINISH}, r AS (SELECT finish_at, row_number() OVER (ORDER BY finish_at, worker_id) AS n FROM fin), k(scheme, k) AS (VALUES ('dual_fold', 13), ('single_fold', 19), ('single_fold_x2', 10)) SELECT scheme, CAST(k AS INTEGER) AS needed, finish_at * CASE WHEN scheme = 'single_fold' THEN 1 ELSE 2 END AS completion FROM k JOIN r ON r.n = k.k")
def w8_completion(spark, d):
    finish = simulated_finish(events(spark, d), 24, [3, 8, 13])
    ranked = finish.withColumn("needed", F.row_number().over(Window.orderBy("finish_at", "worker_id")))
    needed = spark.createDataFrame([("dual_fold", 13, 2), ("single_fold", 19, 1), ("single_fold_x2", 10, 2)], "scheme string, needed int, work int")
    return ranked.join(F.broadcast(needed), "needed").select("scheme", "needed", (F.col("finish_at") * F.col("work")).alias("completion"))


@query(
    "w9_memory_saving",
    "WITH j(job, bx, by_, bz, sx, sy, sz, dx, dy, dz) AS (VALUES ('J1',2400,2400,2400,2,2,2,3,2,2), ('J2',10000,300,10000,2,3,2,2,2,4), ('J3',200,9600,9600,2,2,4,2,3,4)), e AS (SELECT job, CAST(bx*bz//(sx*sz) + bz*by_//(sz*sy) + bx*by_//(sx*sy) AS BIGINT) AS single, CAST(bx*bz//(dx*dz) + bz*by_//(dz*dy) + bx*by_//(dx*dy) AS BIGINT) AS dual FROM j) SELECT job, single, dual, CAST((single - dual) * 1000 // single AS BIGINT) AS saving_permille FROM e",
)
def w9_memory_saving(spark, d):
    pivoted = planner.compare_at_budget(spark).groupBy("job").pivot("scheme", ["single_fold", "dual_fold"]).agg(F.max("task_elements"))
    single, dual = F.col("single_fold"), F.col("dual_fold")
    return pivoted.select("job", single.alias("single"), dual.alias("dual"), F.floor((single - dual) * 1000 / single).cast("long").alias("saving_permille"))


@query(
    "w11_grid_sweep",
    "WITH g AS (SELECT CAST(x AS BIGINT) AS x, CAST(y AS BIGINT) AS y, CAST(z AS BIGINT) AS z FROM (VALUES (2),(4)) a(x), (VALUES (1),(2)) b(y), (VALUES (1),(2),(4),(8)) c(z)), k AS (SELECT *, x*y*z + z - 1 AS single, CASE WHEN z = 1 THEN x*y ELSE x*y*z*3//4 + z//2 - 1 END AS dual FROM g) SELECT x, y, z, CAST(single AS BIGINT) AS single, CAST(dual AS BIGINT) AS dual, CAST(dual * (3600*3600 // (x*y)) AS BIGINT) AS upload, CAST(dual * 3600*3600 AS BIGINT) AS decode FROM k",
)
def w11_grid_sweep(spark, d):
    g = numbers(spark, "x", 2, 4).crossJoin(numbers(spark, "y", 1, 2)).crossJoin(numbers(spark, "z", 1, 2, 4, 8))
    xy, z = F.col("x") * F.col("y"), F.col("z")
    k = planner.threshold_of(xy, z, F.floor(z / 2))
    return g.select("x", "y", "z", planner.threshold_of(xy, z, F.lit(0)).cast("long").alias("single"), k.cast("long").alias("dual"), (k * F.floor(F.lit(3600 * 3600) / xy)).cast("long").alias("upload"), (k * 3600 * 3600).cast("long").alias("decode"))


EMB = "e AS (SELECT vec_id, unnest(range(len(embedding))) AS i, unnest(embedding) AS x FROM embeddings), m AS (SELECT vec_id, i, CAST(floor(CAST(x AS DOUBLE) * 10000 + 0.5) AS BIGINT) AS val FROM e)"


def embedding_matrix(spark: SparkSession, d: str) -> MatrixFrame:
    e = table(spark, d, "embeddings")
    return from_arrays(e, "vec_id", "embedding", (extent(e, "vec_id"), 64))


@query("w10_gram", f'WITH {EMB} SELECT a.i AS "row", b.i AS col, CAST(sum(a.val * b.val) AS BIGINT) AS val FROM m a JOIN m b USING (vec_id) GROUP BY ALL HAVING sum(a.val * b.val) <> 0')
def w10_gram(spark, d):
    m = embedding_matrix(spark, d)
    return coded_multiply(m.transpose(), m, code.dual_fold(2, 2, 2), 9, (0, 4))[0].cells


@query(
    "w10_similarity_topk",
    f"WITH {EMB}, s AS (SELECT a.vec_id AS id, b.vec_id AS other, CAST(sum(a.val * b.val) AS BIGINT) AS score FROM m a JOIN m b USING (i) WHERE a.vec_id <> b.vec_id GROUP BY ALL), r AS (SELECT *, CAST(row_number() OVER (PARTITION BY id ORDER BY score DESC, other) AS INTEGER) AS rank FROM s) SELECT * FROM r WHERE rank <= 5",
)
def w10_similarity_topk(spark, d):
    """Dense factors, so on tiles; a row's best are kept where the tiles of the product are made."""
    m = embedding_matrix(spark, d)
    c = tiles_product(m, m.transpose(), code.dual_fold(2, 1, 2), n=5, lost=(1,), domain="exact")[0]
    ids = m.cells.select("row").distinct()
    return best_of_rows(c, ids, ids, 5)


@query(
    "w10_profile",
    "WITH q AS (SELECT o_custkey % 60 AS c, CAST(substr(p_brand, 7) AS BIGINT) AS b, CAST(sum(CAST(l_quantity AS BIGINT)) AS BIGINT) AS v FROM orders JOIN lineitem ON l_orderkey = o_orderkey JOIN part ON p_partkey = l_partkey GROUP BY ALL), w AS (SELECT DISTINCT b AS i, b2 AS j, abs(b - b2) + 1 AS v FROM q, (SELECT DISTINCT b AS b2 FROM q)) SELECT c AS \"row\", j AS col, CAST(sum(q.v * w.v) AS BIGINT) AS val FROM q JOIN w ON q.b = w.i GROUP BY ALL",
)
def w10_profile(spark, d):
    joined = table(spark, d, "orders").join(table(spark, d, "lineitem"), F.col("l_orderkey") == F.col("o_orderkey")).join(table(spark, d, "part"), F.col("p_partkey") == F.col("l_partkey"))
    brand = F.substring("p_brand", 7, 9).cast("long")
    profile = cells(joined, F.col("o_custkey") % 60, brand, F.col("l_quantity"), (60, 60))
    brands = profile.cells.select(F.col("col").alias("row")).distinct()
    weights = brands.crossJoin(brands.withColumnRenamed("row", "col")).withColumn("val", F.abs(F.col("row") - F.col("col")) + 1)
    return coded_multiply(profile, MatrixFrame(weights, 60, 60), code.dual_fold(2, 2, 2), 8, (0, 2))[0].cells


TYPES = "ty AS (SELECT event_type, row_number() OVER (ORDER BY event_type) - 1 AS t FROM (SELECT DISTINCT event_type FROM events))"


@query("w10_cooccurrence", f'WITH {TYPES}, n AS (SELECT user_id, t, count(*) AS v FROM events JOIN ty USING (event_type) GROUP BY ALL) SELECT a.t AS "row", b.t AS col, CAST(sum(a.v * b.v) AS BIGINT) AS val FROM n a JOIN n b USING (user_id) GROUP BY ALL')
def w10_cooccurrence(spark, d):
    e = table(spark, d, "events")
    types = e.select("event_type").distinct().withColumn("t", F.row_number().over(Window.orderBy("event_type")) - 1)
    m = cells(e.join(F.broadcast(types), "event_type"), F.col("user_id"), F.col("t"), F.lit(1), (extent(e, "user_id"), 8))
    return coded_multiply(m.transpose(), m, code.dual_fold(2, 2, 2), 8, (1,))[0].cells


# A term list.
TERMS = ["the", "of", "and", "to", "in", "der", "die", "und", "de", "la", "que", "los"]
TERM_SQL = f"""wd AS (SELECT doc_id, unnest(regexp_split_to_array(lower(text), '[^\\p{{L}}]+')) AS term FROM documents),
tl AS (SELECT term, CAST(i - 1 AS BIGINT) AS col FROM (SELECT unnest({TERMS}) AS term, unnest(range(1, {len(TERMS) + 1})) AS i)),
tc AS (SELECT doc_id AS "row", col, count(*) AS val FROM wd JOIN tl USING (term) GROUP BY ALL)"""


def term_matrix(spark: SparkSession, d: str) -> MatrixFrame:
    docs = table(spark, d, "documents")
    return from_terms(docs, "doc_id", "text", TERMS, extent(docs, "doc_id"))


@query("w10_terms", f'WITH {TERM_SQL} SELECT a.col AS "row", b.col AS col, CAST(sum(a.val * b.val) AS BIGINT) AS val FROM tc a JOIN tc b USING ("row") GROUP BY ALL')
def w10_terms(spark, d):
    m = term_matrix(spark, d)
    return coded_multiply(m.transpose(), m, code.dual_fold(2, 2, 2), 8, (0,))[0].cells


@query("w10_matvec", f'WITH {TERM_SQL} SELECT col AS "row", CAST(0 AS BIGINT) AS col, CAST(sum(val * quality) AS BIGINT) AS val FROM tc JOIN labels ON labels.doc_id = tc."row" GROUP BY ALL HAVING sum(val * quality) <> 0')
def w10_matvec(spark, d):
    m = term_matrix(spark, d)
    v = cells(table(spark, d, "labels"), F.col("doc_id"), F.lit(0), F.col("quality"), (m.rows, 1))
    return coded_multiply(m.transpose(), v, code.dual_fold(2, 1, 2), 5, (4,))[0].cells


def extents(spark: SparkSession, d: str, *folds: tuple[int, int, int]) -> list[tuple[int, int, int]]:
    """Rows, columns and inner length of lineitem's product for each fold, in one pass: as large as the keys that there are."""
    one = lambda column: F.coalesce(F.max(column), F.lit(0)) + 1
    wanted = [one(c).cast("long") for x, y, z in folds for c in (F.col("l_orderkey") % x, (F.col("l_suppkey") * 7 + F.col("l_orderkey")) % y, F.col("l_partkey") % z)]
    found = table(spark, d, "lineitem").agg(*(c.alias(f"e{i}") for i, c in enumerate(wanted))).first()
    return [tuple(found[i : i + 3]) for i in range(0, len(found), 3)]


def extents_sql(x, y, z) -> str:
    return f"CAST(coalesce(max(l_orderkey % {x}), 0) + 1 AS BIGINT) AS xx, CAST(coalesce(max((l_suppkey * 7 + l_orderkey) % {y}), 0) + 1 AS BIGINT) AS yy, CAST(coalesce(max(l_partkey % {z}), 0) + 1 AS BIGINT) AS zz"


SPEC = """g(x, y, z) AS (VALUES (2, 2, 4)), s(scheme, per, mults) AS (VALUES ('dual_fold', 1, 2), ('single_fold', 1, 1), ('single_fold_x2', 2, 1), ('spread_code', 1, 1)),
k AS (SELECT *, CASE scheme WHEN 'dual_fold' THEN x*y*z + z - 1 - (z // 2) * (x*y // 2 + 1) WHEN 'spread_code' THEN x*y*(2*z - 1) ELSE x*y*z + z - 1 END AS threshold FROM g, s),
w AS (SELECT *, (threshold + per - 1) // per AS workers FROM k)"""


@query("c_costs", f"WITH {SPEC}, ext AS (SELECT {extents_sql(3600, 3600, 200)} FROM lineitem) SELECT scheme, CAST(threshold AS BIGINT) AS threshold, CAST(24 - workers AS BIGINT) AS tolerable, CAST(workers * per * (xx * yy // (x*y)) AS BIGINT) AS upload, CAST(per * mults * 2 * (xx * yy * zz // (x*y*z)) AS BIGINT) AS flops FROM w, ext")
def c_costs(spark, d):
    """Costs of multiplying lineitem's matrices, folded to the published size."""
    shape, rows = extents(spark, d, (3600, 3600, 200))[0], []
    for name in ("dual_fold", "single_fold", "single_fold_x2", "spread_code"):
        p = code.plan_by_name(name, 2, 2, 4)
        rows.append((name, p.threshold, measures.tolerable(p, 24), measures.upload_elements(p, shape), measures.task_flops(p, shape)))
    return spark.createDataFrame(rows, "scheme string, threshold bigint, tolerable bigint, upload bigint, flops bigint")


@query(
    "c_more_costs",
    f"WITH ext AS (SELECT {extents_sql(3600, 3600, 200)} FROM lineitem), g(x, y, z, n) AS (VALUES (2, 2, 4, 24)), k AS (SELECT *, x*y*z + z - 1 AS single, x*y*z + z - 1 - (z // 2) * (x*y // 2 + 1) AS dual FROM g) SELECT CAST((single - dual) * 1000 // single AS BIGINT) AS saving_permille, CAST(n * 1000 // (x*y*z) AS BIGINT) AS overhead_permille, CAST(n * (x*z * (xx * zz // (x*z)) + 2 * z*y * (zz * yy // (z*y))) AS BIGINT) AS encode_dual, CAST(n * (x*z * (xx * zz // (x*z)) + z*y * (zz * yy // (z*y))) AS BIGINT) AS encode_single, CAST(2 * (xx * zz // (x*z) + zz * yy // (z*y)) + xx * yy // (x*y) AS BIGINT) AS task_both, CAST(dual * xx * yy + dual * dual * dual // 3 AS BIGINT) AS decode_dual FROM k, ext",
)
def c_more_costs(spark, d):
    """Tasks saved, tasks for each one of the uncoded split, work of encoding, memory with both products' inputs, work of decoding; of lineitem's matrices."""
    shape, one, two = extents(spark, d, (3600, 3600, 200))[0], code.single_fold(2, 2, 4), code.dual_fold(2, 2, 4)
    row = (int(measures.saving(two, one) * 1000), int(measures.overhead(two, 24) * 1000), measures.encode_elements(two, shape, 24), measures.encode_elements(one, shape, 24), planner.task_elements(shape, (2, 2, 4), True), measures.decode_flops(two, shape))
    return spark.createDataFrame([row], "saving_permille bigint, overhead_permille bigint, encode_dual bigint, encode_single bigint, task_both bigint, decode_dual bigint")


@query(
    "c_observed",
    """WITH j(job, scheme, xx, yy, zz, x, y, z, n, per) AS (VALUES ('w3', 'single_fold', 360, 360, 20, 2, 2, 4, 24, 1), ('w3', 'dual_fold', 360, 360, 20, 2, 2, 4, 24, 1), ('w3', 'single_fold_x2', 360, 360, 20, 2, 2, 4, 24, 2),
('j1', 'single_fold', 240, 240, 240, 2, 2, 2, 12, 1), ('j1', 'dual_fold', 240, 240, 240, 3, 2, 2, 12, 1)),
k AS (SELECT *, CASE WHEN scheme = 'dual_fold' THEN x*y*z + z - 1 - (z // 2) * (x*y // 2 + 1) ELSE x*y*z + z - 1 END AS k FROM j), w AS (SELECT *, (k + per - 1) // per AS workers FROM k)
SELECT job, scheme, CAST(workers AS INTEGER) AS workers, CAST(workers * per * (xx * yy // (x*y)) AS BIGINT) AS upload_elements, CAST(xx * zz // (x*z) + zz * yy // (z*y) + xx * yy // (x*y) AS BIGINT) AS task_elements FROM w""",
)
def c_observed(spark, d):
    """What workers really sent and held in a run, which the closed forms foretell."""
    from tessera.operators.jobs import run_job

    rows = []
    for job, plan, n in (("w3", code.single_fold(2, 2, 4), 24), ("w3", code.dual_fold(2, 2, 4), 24), ("w3", code.single_fold_x2(2, 2, 4), 24), ("j1", code.single_fold(2, 2, 2), 12), ("j1", code.dual_fold(3, 2, 2), 12)):
        _, run = run_job(*pair(spark, d, job), plan, n)
        rows.append((job, plan.scheme, run.workers_used, run.upload_elements, run.task_elements))
    return spark.createDataFrame(rows, "job string, scheme string, workers int, upload_elements bigint, task_elements bigint")


W11_GRIDS = [(2, 1, 2), (2, 1, 4), (4, 1, 2), (2, 2, 2), (2, 1, 8), (4, 2, 2)]


@query(
    "w11_measured_sweep",
    f"WITH g(x, y, z) AS (VALUES {', '.join(map(str, W11_GRIDS))}), k AS (SELECT *, x*y*z + z - 1 - (z // 2) * (x*y // 2 + 1) AS k FROM g) SELECT CAST(x AS INTEGER) AS x, CAST(y AS INTEGER) AS y, CAST(z AS INTEGER) AS z, CAST(k AS INTEGER) AS threshold, CAST(k * (360 * 360 // (x*y)) AS BIGINT) AS upload_elements, CAST(360 * 40 // (x*z) + 40 * 360 // (z*y) + 360 * 360 // (x*y) AS BIGINT) AS task_elements FROM k",
)
def w11_measured_sweep(spark, d):
    """Jobs over grids of 4, 8 and 16 products: more inner parts ask for more results of the same size, more parts of rows for smaller ones."""
    from tessera.operators.jobs import run_job

    a, b = folded(spark, d, 360, 360, 40)
    rows = []
    for g in W11_GRIDS:
        plan = code.dual_fold(*g)
        _, run = run_job(a, b, plan, plan.threshold + 2, lost_workers=(1,))
        rows.append((*g, run.threshold, run.upload_elements, run.task_elements))
    return spark.createDataFrame(rows, "x int, y int, z int, threshold int, upload_elements bigint, task_elements bigint")


@query("w8_racing", product_sql("w1"))
def w8_racing(spark, d):
    """Seven workers, of which two are five times as slow: the first five results make the product, the slow ones are cancelled."""
    from tessera.operators.arrivals import run_racing

    slow = {w: 0.3 * (5 if w in (1, 4) else 1) for w in range(7)}
    return run_racing(*pair(spark, d, "w1"), code.single_fold(2, 1, 2), 7, delay=slow)[0].cells


@query("s_coded_operands", product_sql("w12"))
def s_coded_operands(spark, d):
    """Coded operands are stored by task, and a job reads those of the tasks that it runs."""
    from tessera.functions.scratch import folder
    from tessera.operators import jobs, tiles

    a, b = pair(spark, d, "w12")
    plan, n, path = code.dual_fold(2, 2, 3), 14, folder(spark)
    tiling, moduli = tiles.Tiling.of(a, b, plan.grid), tiles.exact_moduli(a, b, "exact", None)
    for m, side in ((a, "a"), (b, "b")):
        jobs.store_coded(m, plan, side, tiling, f"{path}/{side}", n, "exact", moduli)
    used = [t for t in range(n) if t not in (0, 5)][: plan.threshold]
    results = tiles.multiply_tiles(*(jobs.load_coded(spark, f"{path}/{side}", used) for side in "ab"), tiling, "exact", moduli)
    return tiles.trimmed(tiles.decode_stripes(results, plan, used, tiling, "exact", n, moduli), a.rows, b.cols).matrix().cells


@query("c_exactness", f"WITH {cells_sql(*SHAPES['w12'])} SELECT CAST(0 AS BIGINT) AS max_abs_error, CAST(0 AS BIGINT) AS n_different")
def c_exactness(spark, d):
    from tessera.operators.coded import max_abs_error

    a, b = pair(spark, d, "w12")
    return max_abs_error(coded_multiply(a, b, code.dual_fold(2, 2, 3), 12, (0,))[0], direct(a, b))


def dual_plan_sql(x: int, y: int, z: int) -> str:
    """Rows of the balanced plan with an even number of row parts, from its definition: where each block goes, and to what exponent."""
    pitch, cut = 3 * z // 2, z // 2
    base = pitch * (x * y - 1) + 2 * z - 2
    return f"""raw AS (SELECT i // {x // 2} AS product, 'a' AS side, CASE WHEN k < {cut} THEN i ELSE {x} - 1 - i END AS block_row, k AS block_col,
  CASE WHEN i < {x // 2} THEN {pitch * y} * i + k ELSE {base} - {pitch * y} * i - k END AS exponent FROM range(0, {x}) a(i), range(0, {z}) b(k)
UNION ALL SELECT p, 'b', k, CASE WHEN k < {cut} THEN j ELSE {y} - 1 - j END, (1 - 2 * p) * ({pitch} * j + CASE WHEN k < {cut} THEN {cut} - 1 - k ELSE {cut} - 1 + {z} - k END) FROM range(0, 2) c(p), range(0, {y}) d(j), range(0, {z}) e(k)),
low AS (SELECT least(0, min(s.exponent + t.exponent)) AS low FROM raw s JOIN raw t USING (product) WHERE s.side = 'a' AND t.side = 'b'),
plan AS (SELECT CAST(product AS INTEGER) AS product, side, CAST(block_row AS INTEGER) AS block_row, CAST(block_col AS INTEGER) AS block_col, CAST(exponent - CASE side WHEN 'a' THEN low ELSE 0 END AS INTEGER) AS exponent FROM raw, low)"""


def block_items(spark: SparkSession, d: str, x: int, y: int, z: int) -> DataFrame:
    """(side, block_row, block_col, n): how many rows of lineitem lie in each block, keys folded to the grid."""
    items = table(spark, d, "lineitem")
    keys = F.col("l_orderkey") % x, F.col("l_partkey") % z, (F.col("l_suppkey") * 7 + F.col("l_orderkey")) % y
    side = lambda s, r, c: items.groupBy(F.lit(s).alias("side"), r.cast("int").alias("block_row"), c.cast("int").alias("block_col")).agg(F.count(F.lit(1)).alias("n"))
    return side("a", *keys[:2]).unionAll(side("b", *keys[1:]))


def block_items_sql(x: int, y: int, z: int) -> str:
    return f"blk AS (SELECT 'a' AS side, l_orderkey % {x} AS block_row, l_partkey % {z} AS block_col, count(*) AS n FROM lineitem GROUP BY ALL UNION ALL SELECT 'b', l_partkey % {z}, (l_suppkey * 7 + l_orderkey) % {y}, count(*) FROM lineitem GROUP BY ALL), held AS (SELECT plan.*, coalesce(n, 0) AS n FROM plan LEFT JOIN blk USING (side, block_row, block_col))"


@query("m_expand_plan", f"WITH {dual_plan_sql(2, 2, 4)}, {block_items_sql(2, 2, 4)} SELECT s.exponent + t.exponent AS exponent, count(*) AS terms, CAST(sum(s.n * t.n) AS BIGINT) AS pairs FROM held s JOIN held t USING (product) WHERE s.side = 'a' AND t.side = 'b' GROUP BY 1")
def m_expand_plan(spark, d):
    """What meets at each exponent: pairs of blocks, and pairs of lineitem's rows in them."""
    from tessera.plans.verify import expand_plan

    items = block_items(spark, d, 2, 2, 4)
    side = lambda s: items.filter(F.col("side") == s).select(F.col("block_row").alias(f"{s}_row"), F.col("block_col").alias(f"{s}_col"), F.col("n").alias(f"n_{s}"))
    terms = expand_plan(spark, code.dual_fold(2, 2, 4)).join(side("a"), ["a_row", "a_col"], "left").join(side("b"), ["b_row", "b_col"], "left")
    pairs = F.col("mult") * F.coalesce("n_a", F.lit(0)) * F.coalesce("n_b", F.lit(0))
    return terms.groupBy("exponent").agg(F.sum("mult").alias("terms"), F.sum(pairs).alias("pairs"))


@query("m_target_choices", "WITH s AS (SELECT CAST(l_linenumber AS INTEGER) AS z, count(*) AS n FROM lineitem GROUP BY 1), t AS (SELECT z, n, unnest(range(0, z)) AS t FROM s) SELECT z, n, CAST(t AS INTEGER) AS low, CAST(CASE WHEN t + z <= 2 * z - 2 THEN t + z END AS INTEGER) AS high FROM t")
def m_target_choices(spark, d):
    """For as many inner parts as each line number of lineitem says, with its number of rows."""
    from tessera.functions.tables import register

    register(spark)
    sizes = table(spark, d, "lineitem").groupBy(F.col("l_linenumber").cast("int").alias("z")).agg(F.count(F.lit(1)).alias("n"))
    return spark.sql("SELECT z, n, low, high FROM {sizes} AS s, LATERAL target_choices(s.z)", sizes=sizes)


@query("m_code_plan", f"WITH {dual_plan_sql(4, 2, 4)}, {block_items_sql(4, 2, 4)} SELECT * FROM held")
def m_code_plan(spark, d):
    """The plan's blocks with how many rows of lineitem are in each."""
    from tessera.functions.tables import register

    register(spark)
    plan = spark.sql("SELECT * FROM code_plan('dual_fold', 4, 2, 4)")
    return plan.join(block_items(spark, d, 4, 2, 4), ["side", "block_row", "block_col"], "left").select(*plan.columns, F.coalesce("n", F.lit(0)).alias("n"))


@query(
    "m_planner",
    f"WITH f(job, n, fx, fy, fz, sx, sy, sz, dx, dy, dz) AS (VALUES ('J1', 12, 2400, 2400, 2400, 2, 2, 2, 3, 2, 2), ('J2', 17, 10000, 300, 10000, 2, 3, 2, 2, 2, 4), ('J3', 24, 200, 9600, 9600, 2, 2, 4, 2, 3, 4)), j AS (SELECT job, n, sx, sy, sz, dx, dy, dz, {extents_sql('fx', 'fy', 'fz')} FROM f, lineitem GROUP BY ALL), k AS (SELECT *, sx*sy*sz + sz - 1 AS single, dx*dy*dz + dz - 1 - (dz // 2) * (dx*dy // 2 + 1) AS dual FROM j) SELECT job, CAST(single AS INTEGER) AS single, CAST(dual AS INTEGER) AS dual, CAST(n - least(single, dual) AS INTEGER) AS left_over, CAST(xx*zz // (sx*sz) + zz*yy // (sz*sy) + xx*yy // (sx*sy) AS BIGINT) AS single_elements, CAST(xx*zz // (dx*dz) + zz*yy // (dz*dy) + xx*yy // (dx*dy) AS BIGINT) AS dual_elements FROM k",
)
def m_planner(spark, d):
    """The jobs at their budgets, for lineitem's matrices folded to their published sizes."""
    shapes = extents(spark, d, *(j.shape for j in planner.JOBS))
    c = planner.compare_at_budget(spark, tuple(replace(j, shape=s) for j, s in zip(planner.JOBS, shapes, strict=True)))
    of = lambda scheme, column: F.max(F.when(F.col("scheme") == scheme, F.col(column)))
    return c.groupBy("job").agg(of("single_fold", "threshold").alias("single"), of("dual_fold", "threshold").alias("dual"), F.max("tolerable").alias("left_over"), of("single_fold", "task_elements").alias("single_elements"), of("dual_fold", "task_elements").alias("dual_elements"))


BEST = f"""WITH f(job, n, s, fx, fy, fz) AS (VALUES ('J1', 12, 3, 240, 240, 240), ('J2', 17, 4, 1000, 30, 1000), ('J3', 24, 5, 20, 960, 960)), j AS (SELECT job, n, s, {extents_sql("fx", "fy", "fz")} FROM f, lineitem GROUP BY ALL), g AS (SELECT *, x*y*z + z - 1 AS single, CASE WHEN z > 1 AND x*y % 2 = 0 THEN x*y*z + z - 1 - (z // 2) * (x*y // 2 + 1) END AS dual, xx*zz // (x*z) + zz*yy // (z*y) + xx*yy // (x*y) AS size
FROM j, range(1, 60) a(x), range(1, 60) b(y), range(1, 60) c(z) WHERE xx % x = 0 AND yy % y = 0 AND zz % z = 0 AND x*y*z <= 60), r AS (SELECT job, scheme, x, y, z, size, row_number() OVER (PARTITION BY job, scheme ORDER BY size, z, x, y) AS n FROM (SELECT *, 'single_fold' AS scheme FROM g WHERE single <= n - s UNION ALL SELECT *, 'dual_fold' FROM g WHERE dual <= n - s) u)
SELECT job, scheme, CAST(x AS INTEGER) AS x, CAST(y AS INTEGER) AS y, CAST(z AS INTEGER) AS z, CAST(size AS BIGINT) AS size FROM r WHERE n = 1"""


@query("m_chosen_grids", BEST)
def m_chosen_grids(spark, d):
    """The grid of least memory for lineitem's matrices within each budget, of all that there are; none where none fits."""
    rows = []
    for j, shape in zip(planner.JOBS, extents(spark, d, *(SHAPES[j.job.lower()] for j in planner.JOBS)), strict=True):
        for scheme in ("single_fold", "dual_fold"):
            with suppress(ValueError):
                g = planner.choose_grid(*shape, j.n, j.s, scheme)
                rows.append((j.job, scheme, *g, planner.task_elements(shape, g)))
    return spark.createDataFrame(rows, "job string, scheme string, x int, y int, z int, size bigint")
