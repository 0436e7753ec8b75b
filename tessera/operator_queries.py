"""Named queries for the relational operators around the codes: sources and sinks, predicates, sorts, sets, joins,
aggregations, windows and scalar functions, on the matrix views and on arrivals. Each has its SQL twin."""

from __future__ import annotations

from pyspark.sql import functions as F
from pyspark.sql.window import Window

from tessera.operators.coded import block_multiply, direct, encode, run_tasks, split_blocks
from tessera.operators.tiles import to_cells, to_tiles
from tessera.functions.field import nodes
from tessera.functions.scratch import folder
from tessera.plans import code, planner
from tessera.plans.code import GridSpec
from tessera.queries import ARRIVALS, EV, PRODUCT, Q0, SHAPES, TERM_SQL, arrivals, block_items, block_items_sql, cells_sql, dual_plan_sql, embedding_matrix, events, pair, query, term_matrix
from tessera.sources.matrix import MatrixFrame, quantised, read_cells, table, write_blocks, write_cells

W = cells_sql(*SHAPES["w12"])


def a_cells(spark, d):
    return pair(spark, d, "w12")[0].cells


def b_cells(spark, d):
    return pair(spark, d, "w12")[1].cells


# --- Sources and sinks ---------------------------------------------------------------------------------------------------


@query("s_scan_lineitem", "SELECT l_returnflag, count(*) AS n, CAST(sum(CAST(l_quantity AS BIGINT)) AS BIGINT) AS quantity FROM lineitem WHERE l_shipdate >= TIMESTAMP '1995-01-01' GROUP BY 1")
def s_scan_lineitem(spark, d):
    rows = table(spark, d, "lineitem").filter(F.col("l_shipdate").cast("timestamp_ntz") >= F.expr("TIMESTAMP_NTZ'1995-01-01 00:00:00'"))
    return rows.groupBy("l_returnflag").agg(F.count(F.lit(1)).alias("n"), F.sum(F.col("l_quantity").cast("long")).alias("quantity"))


@query("s_cells", f"WITH {W} SELECT * FROM a")
def s_cells(spark, d):
    return a_cells(spark, d)


EMB_CELLS = "SELECT vec_id AS \"row\", CAST(i AS BIGINT) AS col, CAST(floor(CAST(x AS DOUBLE) * 10000 + 0.5) AS BIGINT) AS val FROM (SELECT vec_id, unnest(range(len(embedding))) AS i, unnest(embedding) AS x FROM embeddings)"


@query("s_embedding_cells", EMB_CELLS)
def s_embedding_cells(spark, d):
    return embedding_matrix(spark, d).cells


@query("s_terms", f"WITH {TERM_SQL} SELECT * FROM tc")
def s_terms(spark, d):
    return term_matrix(spark, d).cells


@query("s_tiles_roundtrip", f"WITH {W} SELECT * FROM a")
def s_tiles_roundtrip(spark, d):
    m = pair(spark, d, "w12")[0]
    back = to_cells(to_tiles(m, 16), 60, 60, 16).cells
    return back.select("row", "col", F.col("val").cast("long").alias("val"))


def roundtrip(fmt, **options):
    def run(spark, d):
        path = folder(spark)
        write_cells(a_cells(spark, d), path, fmt, **options)
        return read_cells(spark, path, fmt, **options)

    return run


for fmt in ("csv", "json", "orc", "parquet"):
    query(f"s_{fmt}_roundtrip", f"WITH {W} SELECT * FROM a")(roundtrip(fmt))


@query("s_block_pruning", f'WITH {W} SELECT "row" % 30 AS r, col % 20 AS k, val FROM a WHERE "row" // 30 = 1 AND col // 20 = 2')
def s_block_pruning(spark, d):
    path = folder(spark)
    write_blocks(split_blocks(pair(spark, d, "w12")[0], GridSpec(2, 1, 3), "a"), path)
    return spark.read.parquet(path).filter("bi = 1 and bl = 2").select("r", "k", "val")


# --- Projections, filters, sorts, sets -----------------------------------------------------------------------------------


@query("p_scale", f'WITH {W} SELECT "row", col, val * 3 + 1 AS val FROM a')
def p_scale(spark, d):
    return a_cells(spark, d).withColumn("val", F.col("val") * 3 + 1)


@query("p_transpose", f'WITH {W} SELECT col AS "row", "row" AS col, val FROM a')
def p_transpose(spark, d):
    return pair(spark, d, "w12")[0].transpose().cells


@query("p_slice", f'WITH {W} SELECT * FROM a WHERE "row" BETWEEN 10 AND 29 AND col < 15')
def p_slice(spark, d):
    return a_cells(spark, d).filter(F.col("row").between(10, 29) & (F.col("col") < 15))


@query("p_threshold", f'WITH {W} SELECT * FROM a WHERE val >= 300 AND col IN (1, 5, 9) AND "row" IS NOT DISTINCT FROM "row"')
def p_threshold(spark, d):
    return a_cells(spark, d).filter((F.col("val") >= 300) & F.col("col").isin(1, 5, 9) & F.col("row").eqNullSafe(F.col("row")))


@query("p_case", "SELECT p_partkey, CASE WHEN p_brand LIKE '%1' THEN 'one' WHEN p_size > 25 THEN 'large' ELSE 'small' END AS kind FROM part")
def p_case(spark, d):
    return table(spark, d, "part").select("p_partkey", F.when(F.col("p_brand").like("%1"), "one").when(F.col("p_size") > 25, "large").otherwise("small").alias("kind"))


@query("m_split_blocks", f'WITH {W} SELECT CAST("row" // 20 AS INTEGER) AS bi, CAST(col // 15 AS INTEGER) AS bl, "row" % 20 AS r, col % 15 AS k, val FROM a')
def m_split_blocks(spark, d):
    return split_blocks(pair(spark, d, "w12")[0], GridSpec(3, 1, 4), "a")


@query("p_quantise", "SELECT o_orderkey, CAST(floor(o_totalprice * 100 + 0.5) AS BIGINT) AS cents FROM orders")
def p_quantise(spark, d):
    return table(spark, d, "orders").select("o_orderkey", quantised("o_totalprice", 100).alias("cents"))


@query("p_pad", f'WITH {W} SELECT CAST("row" // 9 AS INTEGER) AS bi, CAST(col // 9 AS INTEGER) AS bl, count(*) AS n FROM a GROUP BY ALL')
def p_pad(spark, d):
    return split_blocks(pair(spark, d, "w12")[0], GridSpec(7, 1, 7), "a").groupBy("bi", "bl").agg(F.count(F.lit(1)).alias("n"))


@query("o_sorted", f'WITH {W} SELECT * FROM a ORDER BY "row", col')
def o_sorted(spark, d):
    return a_cells(spark, d).orderBy("row", "col")


@query("o_topk", f'WITH {W}, c AS ({PRODUCT}) SELECT * FROM c ORDER BY val DESC, "row", col LIMIT 20')
def o_topk(spark, d):
    return direct(*pair(spark, d, "w12")).cells.orderBy(F.desc("val"), "row", "col").limit(20)


@query("o_topk_per_row", f'WITH {W}, c AS ({PRODUCT}), r AS (SELECT *, CAST(row_number() OVER (PARTITION BY "row" ORDER BY val DESC, col) AS INTEGER) AS rank FROM c) SELECT * FROM r WHERE rank <= 3')
def o_topk_per_row(spark, d):
    rank = F.row_number().over(Window.partitionBy("row").orderBy(F.desc("val"), "col"))
    return direct(*pair(spark, d, "w12")).cells.withColumn("rank", rank).filter("rank <= 3")


@query("o_offset", f'WITH {W} SELECT * FROM a ORDER BY "row", col LIMIT 25 OFFSET 100')
def o_offset(spark, d):
    return a_cells(spark, d).orderBy("row", "col").offset(100).limit(25)


@query("t_add", f'WITH {W} SELECT "row", col, CAST(sum(val) AS BIGINT) AS val FROM (FROM a UNION ALL FROM b) GROUP BY ALL')
def t_add(spark, d):
    return a_cells(spark, d).unionByName(b_cells(spark, d)).groupBy("row", "col").agg(F.sum("val").alias("val"))


@query("t_subtract", f'WITH {W} SELECT "row", col, CAST(sum(val) AS BIGINT) AS val FROM (FROM a UNION ALL SELECT "row", col, -val FROM b) GROUP BY ALL HAVING sum(val) <> 0')
def t_subtract(spark, d):
    return a_cells(spark, d).unionByName(b_cells(spark, d).withColumn("val", -F.col("val"))).groupBy("row", "col").agg(F.sum("val").alias("val")).filter("val <> 0")


for name, f in (("union", lambda x, y: x.union(y).distinct()), ("union_all", lambda x, y: x.unionAll(y)), ("intersect", lambda x, y: x.intersect(y)), ("intersect_all", lambda x, y: x.intersectAll(y)), ("except", lambda x, y: x.subtract(y)), ("except_all", lambda x, y: x.exceptAll(y))):
    query(f"t_{name}", f'WITH {W} SELECT "row", val % 50 AS v FROM a {name.replace("_", " ").upper()} SELECT "row", val % 50 AS v FROM b')(
        lambda spark, d, f=f: f(*(x(spark, d).select("row", (F.col("val") % 50).alias("v")) for x in (a_cells, b_cells)))
    )


@query("t_missing_tasks", "WITH t AS (SELECT CAST(range AS INTEGER) AS worker_id FROM range(30)) SELECT worker_id FROM t EXCEPT ALL SELECT DISTINCT CAST(user_id % 24 AS INTEGER) FROM events")
def t_missing_tasks(spark, d):
    return spark.range(30).select(F.col("id").cast("int").alias("worker_id")).exceptAll(arrivals(spark, d).select("worker_id"))


# --- Joins ---------------------------------------------------------------------------------------------------------------

for hint in ("merge", "shuffle_hash"):
    query(f"j_product_{'merge' if hint == 'merge' else 'hash'}", f"WITH {W} {PRODUCT}")(
        lambda spark, d, hint=hint: a_cells(spark, d).select("row", F.col("col").alias("k"), F.col("val").alias("x")).join(b_cells(spark, d).select(F.col("row").alias("k"), "col", F.col("val").alias("y")).hint(hint), "k").groupBy("row", "col").agg(F.sum(F.col("x") * F.col("y")).alias("val"))
    )


@query("j_encode_broadcast", f'WITH {W}, w(bl, weight) AS (VALUES (0, 1), (1, 2), (2, 4)) SELECT "row" AS r, col % 20 AS k, CAST(sum(val * weight) AS BIGINT) AS val FROM a JOIN w ON col // 20 = bl GROUP BY ALL')
def j_encode_broadcast(spark, d):
    """The coded operand of one row part at node 2, before it is reduced."""
    plan, moduli = code.single_fold(1, 1, 3), (Q0,)
    coded = encode(pair(spark, d, "w12")[0], plan, [1], nodes(3, "exact"), "a", moduli)
    return coded.select("r", "k", "val")


@query("j_full_compare", f'WITH {W} SELECT coalesce(a."row", b."row") AS "row", coalesce(a.col, b.col) AS col, coalesce(a.val, 0) - coalesce(b.val, 0) AS gap FROM a FULL OUTER JOIN b ON a."row" = b."row" AND a.col = b.col')
def j_full_compare(spark, d):
    x, y = a_cells(spark, d).withColumnRenamed("val", "x"), b_cells(spark, d).withColumnRenamed("val", "y")
    return x.join(y, ["row", "col"], "full_outer").select("row", "col", (F.coalesce("x", F.lit(0)) - F.coalesce("y", F.lit(0))).alias("gap"))


@query("j_left_right", 'SELECT o_orderkey, count(l_orderkey) AS n FROM orders LEFT JOIN lineitem ON l_orderkey = o_orderkey AND l_quantity > 40 GROUP BY 1')
def j_left_right(spark, d):
    big = table(spark, d, "lineitem").filter("l_quantity > 40").select("l_orderkey")
    return big.join(table(spark, d, "orders").select("o_orderkey"), F.col("l_orderkey") == F.col("o_orderkey"), "right").groupBy("o_orderkey").agg(F.count("l_orderkey").alias("n"))


for how, word in (("left_semi", "IN"), ("left_anti", "NOT IN")):
    query(f"j_{how[5:]}", f"SELECT c_custkey FROM customer WHERE c_custkey {word} (SELECT o_custkey FROM orders)")(
        lambda spark, d, how=how: table(spark, d, "customer").select("c_custkey").join(table(spark, d, "orders"), F.col("c_custkey") == F.col("o_custkey"), how)
    )


@query("j_grid_cross", "SELECT CAST(x AS BIGINT) AS x, CAST(y AS BIGINT) AS y, CAST(z AS BIGINT) AS z, CAST(x*y*z + z - 1 AS BIGINT) AS k, least(nx, ny, nz) AS n FROM (SELECT l_orderkey % 4 + 1 AS x, count(*) AS nx FROM lineitem GROUP BY 1), (SELECT l_suppkey % 4 + 1 AS y, count(*) AS ny FROM lineitem GROUP BY 1), (SELECT l_partkey % 4 + 1 AS z, count(*) AS nz FROM lineitem GROUP BY 1) WHERE x*y*z + z - 1 <= 20")
def j_grid_cross(spark, d):
    """Grids of lineitem's keys folded to four along each dimension, with the rows of the part that has fewest."""
    items = table(spark, d, "lineitem")
    side = lambda n, key: items.groupBy((F.col(key) % 4 + 1).alias(n)).agg(F.count(F.lit(1)).alias(f"n{n}"))
    g = side("x", "l_orderkey").crossJoin(side("y", "l_suppkey")).crossJoin(side("z", "l_partkey"))
    return g.select("x", "y", "z", F.least("nx", "ny", "nz").alias("n")).withColumn("k", planner.threshold_of(F.col("x") * F.col("y"), F.col("z"), F.lit(0)).cast("long")).filter("k <= 20")


BANDS = "(VALUES (0, 0, 9), (1, 10, 24), (2, 25, 59))"


@query("j_range_blocks", f'WITH {W}, s(part, lo, hi) AS {BANDS} SELECT part, count(*) AS n, CAST(sum(val) AS BIGINT) AS total FROM a JOIN s ON "row" BETWEEN lo AND hi GROUP BY 1')
def j_range_blocks(spark, d):
    bands = spark.createDataFrame([(0, 0, 9), (1, 10, 24), (2, 25, 59)], "part int, lo int, hi int")
    return a_cells(spark, d).join(F.broadcast(bands), F.col("row").between(F.col("lo"), F.col("hi"))).groupBy("part").agg(F.count(F.lit(1)).alias("n"), F.sum("val").alias("total"))


STOP = "SELECT CAST(1704067200000000 + h * 86400000000 AS BIGINT) AS stop FROM range(1, 15) r(h)"


@query("j_asof_arrivals", f"WITH {EV}, s AS ({STOP}) SELECT stop, worker, max(ts) AS last_ts, arg_max(event_id, ts) AS event_id FROM s JOIN ev ON ts <= stop GROUP BY ALL")
def j_asof_arrivals(spark, d):
    """Last result of each worker before each stop, without pairing every stop with all before it: days first, then carried on."""
    e = events(spark, d)
    day = F.ceil((F.col("ts") - 1704067200000000) / 86_400_000_000).cast("long")
    lasts = e.groupBy("worker", day.alias("day")).agg(F.max(F.struct("ts", "event_id")).alias("last"))
    workers = lasts.select("worker").distinct()
    grid = workers.crossJoin(F.broadcast(spark.range(1, 15).withColumnRenamed("id", "day")))
    carried = F.max("last").over(Window.partitionBy("worker").orderBy("day"))
    days = grid.join(lasts.withColumn("day", F.greatest("day", F.lit(1))).filter("day <= 14").groupBy("worker", "day").agg(F.max("last").alias("last")), ["worker", "day"], "left")
    return days.withColumn("last", carried).filter("last is not null").select((F.lit(1704067200000000) + F.col("day") * 86_400_000_000).alias("stop"), "worker", F.col("last.ts").alias("last_ts"), F.col("last.event_id").alias("event_id"))


@query("j_interval_arrivals", f"WITH {EV}, s AS ({STOP}) SELECT stop, count(*) AS n FROM s JOIN ev ON ts >= stop AND ts < stop + 3600000000 GROUP BY 1")
def j_interval_arrivals(spark, d):
    starts = spark.range(1, 15).select((F.lit(1704067200000000) + F.col("id") * 86_400_000_000).alias("stop"), (F.lit(473352) + F.col("id") * 24).alias("hour"))
    e = events(spark, d).withColumn("hour", F.floor(F.col("ts") / 3_600_000_000))
    return e.join(F.broadcast(starts), "hour").groupBy("stop").agg(F.count(F.lit(1)).alias("n"))


@query("j_gram_upper", f'WITH {W} SELECT x.col AS i, y.col AS j, CAST(sum(x.val * y.val) AS BIGINT) AS val FROM a x JOIN a y ON x."row" = y."row" AND x.col <= y.col GROUP BY ALL')
def j_gram_upper(spark, d):
    x = a_cells(spark, d).select("row", F.col("col").alias("i"), F.col("val").alias("x"))
    y = a_cells(spark, d).select("row", F.col("col").alias("j"), F.col("val").alias("y"))
    return x.join(y, "row").filter("i <= j").groupBy("i", "j").agg(F.sum(F.col("x") * F.col("y")).alias("val"))


@query("j_chain3", f'WITH {W}, c AS ({PRODUCT}) SELECT c."row" AS "row", t."row" AS col, CAST(sum(c.val * (t.val % 7)) AS BIGINT) AS val FROM c JOIN a t ON c.col = t.col GROUP BY ALL HAVING sum(c.val * (t.val % 7)) <> 0')
def j_chain3(spark, d):
    """A times B times C, in the order of fewer products of cells, which one count by inner index tells."""
    a, b = pair(spark, d, "w12")
    c = MatrixFrame(a.cells.withColumn("val", F.col("val") % 7).filter("val <> 0"), 60, 60).transpose()
    return (direct(direct(a, b), c) if chain_left_first(a, b, c) else direct(a, direct(b, c))).cells


def chain_left_first(a, b, c):
    """Whether (AB)C takes fewer products of cells than A(BC): counted for the first product, and for the second one from the
    cells that the first can have at most."""
    sizes = lambda m, k: m.cells.groupBy(F.col(k).alias("k")).agg(F.count(F.lit(1)).alias("n"))
    pairs = lambda m, o: sizes(m, "col").join(sizes(o, "row").withColumnRenamed("n", "m"), "k").agg(F.coalesce(F.sum(F.col("n") * F.col("m")), F.lit(0))).first()[0]
    ab, bc = pairs(a, b), pairs(b, c)
    return ab + min(ab, a.rows * b.cols) * c.cells.count() / max(1, c.rows) <= bc + min(bc, b.rows * c.cols) * a.cells.count() / max(1, a.cols)


KEYS = "k AS (SELECT event_id, nullif(CAST(user_id % 24 AS INTEGER), 5) AS w, nullif(event_type, 'click') AS e FROM events), u AS (SELECT w, e, count(*) AS n FROM k GROUP BY ALL)"


@query("j_nullsafe", f"WITH {KEYS} SELECT event_id, n FROM k JOIN u ON k.w IS NOT DISTINCT FROM u.w AND k.e IS NOT DISTINCT FROM u.e")
def j_nullsafe(spark, d):
    """Results joined with counts by worker and type, where either may be null."""
    keys = events(spark, d).select("event_id", F.nullif("worker", F.lit(5)).alias("w"), F.nullif("event_type", F.lit("click")).alias("e"))
    counts = keys.groupBy(F.col("w").alias("w2"), F.col("e").alias("e2")).agg(F.count(F.lit(1)).alias("n"))
    return keys.join(counts, F.col("w").eqNullSafe(F.col("w2")) & F.col("e").eqNullSafe(F.col("e2"))).select("event_id", "n")


@query("j_lateral_first", f"WITH {ARRIVALS} SELECT worker_id, finish_at FROM arr")
def j_lateral_first(spark, d):
    """A subquery that depends on the row, over a table of workers; it scans the results once, as a grouped minimum."""
    return spark.sql("SELECT w.worker_id, f.finish_at FROM (SELECT CAST(id AS INT) AS worker_id FROM range(24)) w, LATERAL (SELECT min(ts) AS finish_at FROM {e} x WHERE x.worker = w.worker_id HAVING count(*) > 0) f", e=events(spark, d))


# --- Aggregations --------------------------------------------------------------------------------------------------------


@query("a_blocked_sum", f"WITH {W} {PRODUCT}")
def a_blocked_sum(spark, d):
    return block_multiply(*pair(spark, d, "w12"), GridSpec(2, 3, 4)).cells


@query("a_mod_sum", f'WITH {W} SELECT a."row" AS r, b.col AS c, CAST(sum(a.val * b.val) % {Q0} AS BIGINT) AS val FROM a JOIN b ON a.col = b."row" GROUP BY ALL')
def a_mod_sum(spark, d):
    a, b = pair(spark, d, "w12")
    named = lambda m, r, c: m.cells.select(F.lit(0).alias("task"), F.lit(0).alias("prime"), F.lit(0).alias("product"), F.col("row").alias(r), F.col("col").alias(c), "val")
    return run_tasks(named(a, "r", "k"), named(b, "k", "c"), (Q0,)).select("r", "c", "val")


@query("a_norms", f'WITH {W}, r AS (SELECT "row", sum(abs(val)) AS s FROM a GROUP BY 1), c AS (SELECT col, sum(abs(val)) AS s FROM a GROUP BY 1) SELECT CAST(sum(val * val) AS BIGINT) AS square, CAST((SELECT max(s) FROM c) AS BIGINT) AS one, CAST((SELECT max(s) FROM r) AS BIGINT) AS infinity, min(val) AS low, max(val) AS high, count(*) AS n FROM a')
def a_norms(spark, d):
    a = a_cells(spark, d)
    side = lambda c, n: a.groupBy(c).agg(F.sum(F.abs("val")).alias("s")).agg(F.max("s").alias(n))
    whole = a.agg(F.sum(F.col("val") * F.col("val")).alias("square"), F.min("val").alias("low"), F.max("val").alias("high"), F.count(F.lit(1)).alias("n"))
    return whole.crossJoin(side("col", "one")).crossJoin(side("row", "infinity"))


@query("a_trace", f'WITH {W} SELECT CAST(sum(val) AS BIGINT) AS trace FROM a WHERE "row" = col')
def a_trace(spark, d):
    return a_cells(spark, d).filter("row = col").agg(F.sum("val").alias("trace"))


@query("a_row_sums", f'WITH {W} SELECT "row", CAST(sum(val) AS BIGINT) AS total FROM a GROUP BY 1')
def a_row_sums(spark, d):
    return a_cells(spark, d).groupBy("row").agg(F.sum("val").alias("total"))


@query("a_distinct_workers", "SELECT event_type, count(DISTINCT user_id % 24) AS workers FROM events GROUP BY 1")
def a_distinct_workers(spark, d):
    return events(spark, d).groupBy("event_type").agg(F.countDistinct("worker").alias("workers"))


@query("a_approximate_users")
def a_approximate_users(spark, d):
    return events(spark, d).groupBy("event_type").agg(F.approx_count_distinct("user_id").alias("users"))


BLOCKED = f'WITH {W}, k AS (SELECT CAST("row" // 20 AS INTEGER) AS bi, CAST(col // 20 AS INTEGER) AS bl, val FROM a)'


def blocked(spark, d):
    return split_blocks(pair(spark, d, "w12")[0], GridSpec(3, 1, 3), "a")


def counted():
    return [F.count(F.lit(1)).alias("n"), F.sum("val").alias("total")]


@query("a_rollup_blocks", f"{BLOCKED} SELECT bi, bl, count(*) AS n, CAST(sum(val) AS BIGINT) AS total FROM k GROUP BY ROLLUP (bi, bl)")
def a_rollup_blocks(spark, d):
    return blocked(spark, d).rollup("bi", "bl").agg(*counted())


@query("a_cube_blocks", f"{BLOCKED} SELECT bi, bl, count(*) AS n, CAST(sum(val) AS BIGINT) AS total FROM k GROUP BY CUBE (bi, bl)")
def a_cube_blocks(spark, d):
    return blocked(spark, d).cube("bi", "bl").agg(*counted())


@query("a_grouping_sets", f"{BLOCKED} SELECT bi, bl, count(*) AS n FROM k GROUP BY GROUPING SETS ((bi), (bl))")
def a_grouping_sets(spark, d):
    return blocked(spark, d).groupingSets([["bi"], ["bl"]], "bi", "bl").agg(F.count(F.lit(1)).alias("n"))


@query("a_pivot_blocks", f"{BLOCKED} SELECT bi, CAST(sum(val) FILTER (bl = 0) AS BIGINT) AS l0, CAST(sum(val) FILTER (bl = 1) AS BIGINT) AS l1, CAST(sum(val) FILTER (bl = 2) AS BIGINT) AS l2 FROM k GROUP BY 1")
def a_pivot_blocks(spark, d):
    return blocked(spark, d).groupBy("bi").pivot("bl", [0, 1, 2]).agg(F.sum("val")).toDF("bi", "l0", "l1", "l2")


@query("a_having", f"{BLOCKED} SELECT bi, bl, CAST(sum(val) AS BIGINT) AS total FROM k GROUP BY ALL HAVING sum(val) > (SELECT sum(val) / 9 FROM k)")
def a_having(spark, d):
    k = blocked(spark, d).groupBy("bi", "bl").agg(F.sum("val").alias("total"))
    return k.crossJoin(F.broadcast(k.agg((F.sum("total") / 9).alias("mean")))).filter("total > mean").drop("mean")


@query("a_latency_percentile", f"WITH {EV} SELECT worker, CAST(quantile_cont(cents, 0.5) AS DOUBLE) AS median, CAST(quantile_cont(cents, 0.9) AS DOUBLE) AS p90 FROM ev GROUP BY 1")
def a_latency_percentile(spark, d):
    cents = F.floor(F.col("value") * 100 + 0.5).cast("long")
    return events(spark, d).groupBy("worker").agg(F.percentile(cents, F.lit(0.5)).alias("median"), F.percentile(cents, F.lit(0.9)).alias("p90"))


@query("a_fastest_task", f"WITH {EV} SELECT event_type, arg_min(event_id, (cents, event_id)) AS fastest, min(cents) AS cents FROM ev GROUP BY 1")
def a_fastest_task(spark, d):
    e = events(spark, d).withColumn("cents", F.floor(F.col("value") * 100 + 0.5).cast("long"))
    return e.groupBy("event_type").agg(F.min_by("event_id", F.struct("cents", "event_id")).alias("fastest"), F.min("cents").alias("cents"))


@query(
    "a_repeat_mean",
    f"""WITH {EV}, c AS (SELECT event_id % 20 AS run, worker, CAST(sum(cents) AS BIGINT) AS load FROM ev GROUP BY ALL), l AS (SELECT run, worker, load * CASE WHEN (worker * 7 + run * 5) % 24 < 3 THEN 5 ELSE 1 END AS t FROM c),
r AS (SELECT run, t, row_number() OVER (PARTITION BY run ORDER BY t, worker) AS n FROM l), k(scheme, needed, work) AS (VALUES ('single_fold', 19, 1), ('dual_fold', 13, 2), ('single_fold_x2', 10, 2))
SELECT scheme, count(*) AS runs, CAST(sum(t * work) AS BIGINT) AS total, CAST(avg(t * work) AS DOUBLE) AS mean FROM k JOIN r ON r.n = k.needed GROUP BY 1""",
)
def a_repeat_mean(spark, d):
    """Mean completion of twenty simulated runs by scheme: a run's workers take as long as their results of that run, three of
    them five times that, and the scheme waits for as many as it needs, each with as many products as it has."""
    run, worker = F.col("event_id") % 20, F.col("worker")
    slow = F.when((worker * 7 + run * 5) % 24 < 3, 5).otherwise(1)
    loads = events(spark, d).groupBy(run.alias("run"), "worker", slow.alias("slow")).agg(F.sum(F.floor(F.col("value") * 100 + 0.5).cast("long")).alias("t"))
    ranked = loads.select("run", (F.col("t") * F.col("slow")).alias("t"), F.row_number().over(Window.partitionBy("run").orderBy(F.col("t") * F.col("slow"), "worker")).alias("needed"))
    schemes = [(p.scheme, p.workers_needed, p.products * p.tasks_per_worker) for p in (code.single_fold(2, 2, 4), code.dual_fold(2, 2, 4), code.single_fold_x2(2, 2, 4))]
    needed = spark.createDataFrame(schemes, "scheme string, needed int, work int")
    done = ranked.join(F.broadcast(needed), "needed").select("scheme", (F.col("t") * F.col("work")).alias("t"))
    return done.groupBy("scheme").agg(F.count(F.lit(1)).alias("runs"), F.sum("t").alias("total"), F.avg("t").alias("mean"))


# --- Windows -------------------------------------------------------------------------------------------------------------


@query("n_arrival_rank", f"WITH {ARRIVALS} SELECT worker_id, CAST(row_number() OVER w AS INTEGER) AS n, CAST(rank() OVER w AS INTEGER) AS r, CAST(dense_rank() OVER (ORDER BY finish_at // 3600000000) AS INTEGER) AS hour_rank FROM arr WINDOW w AS (ORDER BY finish_at, worker_id)")
def n_arrival_rank(spark, d):
    w = Window.orderBy("finish_at", "worker_id")
    return arrivals(spark, d).select("worker_id", F.row_number().over(w).alias("n"), F.rank().over(w).alias("r"), F.dense_rank().over(Window.orderBy(F.floor(F.col("finish_at") / 3_600_000_000))).alias("hour_rank"))


@query("n_running_arrivals", f"WITH {EV}, f AS (SELECT *, CAST(row_number() OVER (PARTITION BY worker, event_type ORDER BY ts, event_id) = 1 AS BIGINT) AS is_first FROM ev) SELECT event_id, event_type, CAST(sum(is_first) OVER (PARTITION BY event_type ORDER BY ts, event_id ROWS UNBOUNDED PRECEDING) AS BIGINT) AS workers FROM f")
def n_running_arrivals(spark, d):
    """Running counts by type, in two steps, so that no type lands in one task: by hour within the type, then within the hour.

    What is added up over hours are counts by hour, as many rows as there are hours, whatever the number of results.
    """
    e = events(spark, d)
    first = e.groupBy("worker", "event_type").agg(F.min(F.struct("ts", "event_id")).alias("f")).select(F.col("f.event_id").alias("event_id"), F.lit(1).cast("long").alias("is_first"))
    hour = F.floor(F.col("ts") / 3_600_000_000)
    e = e.select("event_id", "event_type", "ts", hour.alias("hour")).join(F.broadcast(first), "event_id", "left").withColumn("is_first", F.coalesce("is_first", F.lit(0)).cast("long"))
    hours = e.groupBy("event_type", "hour").agg(F.sum("is_first").alias("n"))
    before = F.coalesce(F.sum("n").over(Window.partitionBy("event_type").orderBy("hour").rowsBetween(Window.unboundedPreceding, -1)), F.lit(0))
    hours = hours.select("event_type", "hour", before.alias("before"))
    within = F.sum("is_first").over(Window.partitionBy("event_type", "hour").orderBy("ts", "event_id").rowsBetween(Window.unboundedPreceding, 0))
    return e.withColumn("within", within).join(hours, ["event_type", "hour"]).select("event_id", "event_type", (F.col("before") + F.col("within")).alias("workers"))


@query("n_arrival_gap", f"WITH {EV} SELECT event_id, ts - lag(ts) OVER w AS before, lead(ts) OVER w - ts AS after FROM ev WINDOW w AS (PARTITION BY worker ORDER BY ts, event_id)")
def n_arrival_gap(spark, d):
    w = Window.partitionBy("worker").orderBy("ts", "event_id")
    return events(spark, d).select("event_id", (F.col("ts") - F.lag("ts").over(w)).alias("before"), (F.lead("ts").over(w) - F.col("ts")).alias("after"))


@query("n_rate_window", f"WITH {EV} SELECT event_id, count(*) OVER (PARTITION BY event_type ORDER BY ts RANGE BETWEEN 3600000000 PRECEDING AND CURRENT ROW) AS n FROM ev")
def n_rate_window(spark, d):
    """Results of a type within the hour before each one. Every hour's rows see those of the hour before as well, so a window
    is an hour's, not a type's."""
    e = events(spark, d).select("event_id", "event_type", "ts", F.floor(F.col("ts") / 3_600_000_000).alias("hour"))
    seen = e.withColumn("in_hour", F.explode(F.array("hour", F.col("hour") + 1)))
    w = Window.partitionBy("event_type", "in_hour").orderBy("ts").rangeBetween(-3_600_000_000, 0)
    return seen.withColumn("n", F.count(F.lit(1)).over(w)).filter("hour = in_hour").select("event_id", "n")


@query("n_kth_finish", f"WITH {EV} SELECT DISTINCT worker, nth_value(ts, 3) OVER w AS third, first_value(ts) OVER w AS first_ts, last_value(ts) OVER w AS last_ts FROM ev WINDOW w AS (PARTITION BY worker ORDER BY ts, event_id ROWS BETWEEN UNBOUNDED PRECEDING AND UNBOUNDED FOLLOWING)")
def n_kth_finish(spark, d):
    """Third, first and last result of each worker: each hour gives its first three and its last, and of those the worker's are taken."""
    e = events(spark, d).select("worker", "ts", "event_id", F.floor(F.col("ts") / 3_600_000_000).alias("hour"))
    order = Window.partitionBy("worker", "hour").orderBy("ts", "event_id")
    ends = e.withColumn("n", F.row_number().over(order)).withColumn("last", F.lead("ts").over(order).isNull()).filter("n <= 3 or last")
    rank = Window.partitionBy("worker").orderBy("ts", "event_id")
    ranked = ends.withColumn("rank", F.row_number().over(rank))
    return ranked.groupBy("worker").agg(F.max(F.when(F.col("rank") == 3, F.col("ts"))).alias("third"), F.min("ts").alias("first_ts"), F.max("ts").alias("last_ts"))


@query("n_latency_ntile", f"WITH {EV} SELECT event_id, CAST(ntile(4) OVER w AS INTEGER) AS quarter, CAST(percent_rank() OVER w AS DOUBLE) AS pr, CAST(cume_dist() OVER w AS DOUBLE) AS cd FROM ev WINDOW w AS (PARTITION BY worker ORDER BY cents, event_id)")
def n_latency_ntile(spark, d):
    e = events(spark, d).withColumn("cents", F.floor(F.col("value") * 100 + 0.5).cast("long"))
    w = Window.partitionBy("worker").orderBy("cents", "event_id")
    return e.select("event_id", F.ntile(4).over(w).alias("quarter"), F.percent_rank().over(w).alias("pr"), F.cume_dist().over(w).alias("cd"))


# --- Scalar functions ----------------------------------------------------------------------------------------------------


def powmod(base, exponent, q=Q0):
    """base ** exponent modulo q by repeated squaring over the exponent's bits."""
    start = F.struct(F.lit(1).cast("long").alias("r"), F.pmod(base.cast("long"), F.lit(q)).alias("b"))
    bits = F.sequence(F.lit(0), F.lit(31))
    step = lambda s, i: F.struct(F.when(F.shiftright(exponent.cast("long"), 0).bitwiseAND(F.element_at(F.array(*(F.lit(1 << k) for k in range(32))), i + 1)) != 0, F.pmod(s["r"] * s["b"], F.lit(q))).otherwise(s["r"]).alias("r"), F.pmod(s["b"] * s["b"], F.lit(q)).alias("b"))
    return F.aggregate(bits, start, step, lambda s: s["r"])


@query("f_powmod", f"WITH RECURSIVE p(u, e, v) AS (SELECT CAST(u AS BIGINT), CAST(0 AS BIGINT), CAST(1 AS BIGINT) FROM range(1, 25) r(u) UNION ALL SELECT u, e + 1, v * u % {Q0} FROM p WHERE e < 40), k AS (SELECT l_suppkey % 24 + 1 AS u, l_partkey % 41 AS e, count(*) AS n FROM lineitem GROUP BY ALL) SELECT u, e, v, CAST(1 AS BIGINT) AS check, n FROM p JOIN k USING (u, e)")
def f_powmod(spark, d):
    """Powers of lineitem's nodes, and that each times its inverse (by the exponent q - 2) is one."""
    grid = table(spark, d, "lineitem").groupBy((F.col("l_suppkey") % 24 + 1).alias("u"), (F.col("l_partkey") % 41).alias("e")).agg(F.count(F.lit(1)).alias("n"))
    v = grid.withColumn("v", powmod(F.col("u"), F.col("e")))
    return v.withColumn("check", F.pmod(F.col("v") * powmod(F.col("v"), F.lit(Q0 - 2)), F.lit(Q0)).cast("long"))


@query("f_thresholds", "SELECT CAST(xy AS BIGINT) AS xy, CAST(z AS BIGINT) AS z, CAST(xy*z + z - 1 AS BIGINT) AS single, CAST(xy*z + z - 1 - (z//2) * (xy//2 + 1) AS BIGINT) AS dual, n FROM (SELECT l_partkey % 9 * 2 + 2 AS xy, l_suppkey % 10 + 2 AS z, count(*) AS n FROM lineitem GROUP BY ALL)")
def f_thresholds(spark, d):
    g = table(spark, d, "lineitem").groupBy((F.col("l_partkey") % 9 * 2 + 2).alias("xy"), (F.col("l_suppkey") % 10 + 2).alias("z")).agg(F.count(F.lit(1)).alias("n"))
    k = lambda cut: planner.threshold_of(F.col("xy"), F.col("z"), cut).cast("long")
    return g.select("xy", "z", k(F.lit(0)).alias("single"), k(F.floor(F.col("z") / 2)).alias("dual"), "n")


QE = "q AS (SELECT vec_id, list_transform(embedding, lambda x: CAST(floor(CAST(x AS DOUBLE) * 10000 + 0.5) AS BIGINT)) AS v FROM embeddings)"


def quantised_vectors(spark, d):
    return table(spark, d, "embeddings").select("vec_id", F.transform("embedding", lambda x: F.floor(x.cast("double") * 10000 + 0.5).cast("long")).alias("v"))


@query("f_dot", f"WITH {QE} SELECT vec_id, CAST(list_sum(list_transform(v, lambda x: x * x)) AS BIGINT) AS square FROM q")
def f_dot(spark, d):
    return quantised_vectors(spark, d).select("vec_id", F.aggregate(F.zip_with("v", "v", lambda x, y: x * y), F.lit(0).cast("long"), lambda a, x: a + x).alias("square"))


@query("f_axpy", f"WITH {QE} SELECT vec_id, CAST(list_sum(list_transform(v, lambda x, i: 3 * x + (i - 1))) AS BIGINT) AS total FROM q")
def f_axpy(spark, d):
    line = F.sequence(F.lit(0), F.lit(63))
    return quantised_vectors(spark, d).select("vec_id", F.aggregate(F.zip_with("v", line, lambda x, i: 3 * x + i), F.lit(0).cast("long"), lambda a, x: a + x).alias("total"))


@query("f_slice", f"WITH {QE} SELECT vec_id, v[1] AS first_value, CAST(list_max(v[9:16]) AS BIGINT) AS top, CAST(list_min(v[9:16]) AS BIGINT) AS low FROM q")
def f_slice(spark, d):
    part = F.slice("v", 9, 8)
    return quantised_vectors(spark, d).select("vec_id", F.get("v", F.lit(0)).alias("first_value"), F.array_max(part).alias("top"), F.element_at(F.array_sort(part), 1).alias("low"))


@query("f_map_poly_mult", f"WITH {dual_plan_sql(2, 2, 4)}, {block_items_sql(2, 2, 4)} SELECT s.product AS product, s.exponent + t.exponent AS exponent, CAST(sum(s.n * t.n) AS BIGINT) AS coefficient FROM held s JOIN held t USING (product) WHERE s.side = 'a' AND t.side = 'b' GROUP BY ALL")
def f_map_poly_mult(spark, d):
    """Block polynomials of both sides of a plan as maps from exponent to number of lineitem's rows in the blocks, multiplied as maps, for each product."""
    plan = code.dual_fold(2, 2, 4).frame(spark).join(block_items(spark, d, 2, 2, 4), ["side", "block_row", "block_col"], "left")
    rows = plan.groupBy("product", "side", "exponent").agg(F.sum(F.coalesce("n", F.lit(0))).alias("n"))
    side = lambda s: F.map_from_entries(F.collect_list(F.when(F.col("side") == s, F.struct("exponent", "n")))).alias(s)
    maps = rows.groupBy("product").agg(side("a"), side("b"))
    moved = lambda term: F.map_from_entries(F.transform(F.map_entries("a"), lambda x: F.struct((x["key"] + term["key"]).alias("key"), (x["value"] * term["value"]).alias("value"))))
    zero = F.expr("cast(map() as map<int, bigint>)")
    total = F.aggregate(F.map_entries("b"), zero, lambda acc, term: F.map_zip_with(acc, moved(term), lambda k, x, y: F.coalesce(x, F.lit(0)) + F.coalesce(y, F.lit(0))))
    return maps.select("product", F.explode(total).alias("exponent", "coefficient"))


@query("f_complex_mul", f'WITH {W} SELECT "row", col, val * 3 - col * 4 AS re, val * 4 + col * 3 AS im FROM a')
def f_complex_mul(spark, d):
    z = F.struct(F.col("val").alias("re"), F.col("col").alias("im"))
    w = F.struct(F.lit(3).alias("re"), F.lit(4).alias("im"))
    return a_cells(spark, d).select("row", "col", z.alias("z"), w.alias("w")).select("row", "col", (F.col("z.re") * F.col("w.re") - F.col("z.im") * F.col("w.im")).alias("re"), (F.col("z.re") * F.col("w.im") + F.col("z.im") * F.col("w.re")).alias("im"))


@query("f_labels", "SELECT p_partkey, concat_ws('-', lower(p_brand), lpad(CAST(p_size AS VARCHAR), 3, '0')) AS label, CAST(regexp_extract(p_brand, '([0-9]+)', 1) AS INTEGER) AS brand, CAST(length(p_name) AS INTEGER) AS n, substring(p_type, 1, 3) AS head FROM part")
def f_labels(spark, d):
    p = table(spark, d, "part")
    return p.select("p_partkey", F.concat_ws("-", F.lower("p_brand"), F.lpad(F.col("p_size").cast("string"), 3, "0")).alias("label"), F.regexp_extract("p_brand", "([0-9]+)", 1).cast("int").alias("brand"), F.length("p_name").alias("n"), F.substring("p_type", 1, 3).alias("head"))


@query("f_terms", "SELECT doc_id, CAST(len(string_split(text, ' ')) AS INTEGER) AS words, CAST(length(text) AS INTEGER) AS n, CAST(strpos(text, '.') AS INTEGER) AS stop FROM documents")
def f_terms(spark, d):
    return table(spark, d, "documents").select("doc_id", F.size(F.split("text", " ", -1)).alias("words"), F.length("text").alias("n"), F.instr("text", ".").alias("stop"))


@query("f_latency_hours", "SELECT event_id, CAST(date_diff('hour', TIMESTAMP '2024-01-01', date_trunc('hour', ts)) AS BIGINT) AS hours, CAST(dayofweek(ts) AS INTEGER) + 1 AS weekday, epoch_us(ts + INTERVAL 90 MINUTE) AS due FROM events")
def f_latency_hours(spark, d):
    ts = F.col("ts").cast("timestamp_ntz")
    e = table(spark, d, "events").withColumn("t", ts)
    return e.select("event_id", F.expr("timestampdiff(HOUR, TIMESTAMP_NTZ'2024-01-01 00:00:00', date_trunc('HOUR', t))").alias("hours"), F.dayofweek("t").alias("weekday"), F.expr("timestampdiff(MICROSECOND, TIMESTAMP_NTZ'1970-01-01 00:00:00', t + INTERVAL 90 MINUTE)").alias("due"))


@query("f_props_k", "SELECT event_id, CAST(json_extract(props, '$.k') AS BIGINT) AS k FROM events")
def f_props_k(spark, d):
    return table(spark, d, "events").select("event_id", F.from_json("props", "k bigint")["k"].alias("k"))


@query("f_horner", "SELECT u, CAST(((5 * u + 3) * u + 2) * u + 7 AS BIGINT) AS value, n FROM (SELECT CAST(l_quantity AS BIGINT) AS u, count(*) AS n FROM lineitem GROUP BY 1)")
def f_horner(spark, d):
    coefficients = F.array(*map(F.lit, (5, 3, 2, 7)))
    u = table(spark, d, "lineitem").groupBy(F.col("l_quantity").cast("long").alias("u")).agg(F.count(F.lit(1)).alias("n"))
    return u.select("u", F.aggregate(coefficients, F.lit(0).cast("long"), lambda s, c: s * F.col("u") + c).alias("value"), "n")


@query("f_decimal_sum", f"WITH {W} SELECT CAST(CAST(sum(CAST(val AS HUGEINT) * 4000000000) AS HUGEINT) AS VARCHAR) AS total FROM a")
def f_decimal_sum(spark, d):
    return a_cells(spark, d).agg(F.sum(F.col("val").cast("decimal(19,0)") * F.lit(4_000_000_000).cast("decimal(10,0)")).cast("decimal(38,0)").cast("string").alias("total"))


@query("f_coalesce", f'WITH {W} SELECT "row", col, coalesce(nullif(val % 2, 0), -1) AS odd, greatest("row", col) AS far, CASE WHEN nullif(val % 3, 0) IS NOT NULL THEN 1 ELSE 0 END AS third FROM a')
def f_coalesce(spark, d):
    return a_cells(spark, d).select("row", "col", F.coalesce(F.nullif(F.col("val") % 2, F.lit(0)), F.lit(-1)).alias("odd"), F.greatest("row", "col").alias("far"), F.nvl2(F.nullif(F.col("val") % 3, F.lit(0)), F.lit(1), F.lit(0)).alias("third"))


@query("f_placement")
def f_placement(spark, d):
    """Workers by hash, which is Spark's own."""
    return a_cells(spark, d).groupBy(F.pmod(F.xxhash64("row", "col"), F.lit(24)).alias("worker")).agg(F.count(F.lit(1)).alias("n"))


# --- Kernels in SQL ------------------------------------------------------------------------------------------------------


TILES = f'{W}, t AS (SELECT CAST("row" // 20 AS INTEGER) AS tr, CAST(col // 20 AS INTEGER) AS tc, "row" % 20 AS r, col % 20 AS c, val FROM a)'


@query("u_tile_matmul", f"WITH {TILES} SELECT x.tr AS tr, x.tc AS tc, CAST(sum(x.val * y.val) AS BIGINT) AS total, CAST(sum(CASE WHEN x.r = 3 AND y.c = 7 THEN x.val * y.val ELSE 0 END) AS BIGINT) AS one FROM t x JOIN t y ON x.tr = y.tr AND x.tc = y.tc AND x.c = y.r GROUP BY ALL")
def u_tile_matmul(spark, d):
    """The square of every tile of a matrix: its sum, and the entry in row 3 and column 7."""
    from tessera.functions.tables import register

    register(spark)
    tiles = to_tiles(pair(spark, d, "w12")[0], 20).select("tr", "tc", F.transform("vals", lambda v: v.cast("double")).alias("vals"))
    squares = tiles.withColumn("t", F.expr("tile_matmul(vals, vals, 20, 20, 20)"))
    return squares.select("tr", "tc", F.aggregate("t", F.lit(0.0), lambda a, x: a + x).cast("long").alias("total"), F.get("t", F.lit(67)).cast("long").alias("one"))


@query("u_decode_stripe", f"WITH {TILES} SELECT tr, tc, CAST(sum(CASE WHEN r < 10 THEN val ELSE 0 END) AS BIGINT) AS first_half, CAST(sum(CASE WHEN r >= 10 THEN val ELSE 0 END) AS BIGINT) AS second_half FROM t GROUP BY ALL")
def u_decode_stripe(spark, d):
    """Both halves of every tile from two results, their sum and the first plus twice the second, by the weights that undo them."""
    from tessera.functions.tables import register

    register(spark)
    half = lambda n: F.transform(F.slice("vals", n * 200 + 1, 200), lambda v: v.cast("double"))
    coded = F.concat(F.zip_with(half(0), half(1), lambda x, y: x + y), F.zip_with(half(0), half(1), lambda x, y: x + 2 * y))
    tiles = to_tiles(pair(spark, d, "w12")[0], 20).select("tr", "tc", coded.alias("stripe"))
    back = tiles.withColumn("t", F.expr("decode_stripe(stripe, array(2D, 2D, -1D, -1D, 1D))"))
    total = lambda n: F.aggregate(F.slice("t", n * 200 + 1, 200), F.lit(0.0), lambda a, x: a + x).cast("long")
    return back.select("tr", "tc", total(0).alias("first_half"), total(1).alias("second_half"))


@query("u_coded_multiply", f"WITH {W} {PRODUCT}")
def u_coded_multiply(spark, d):
    """The coded product as a table function in SQL, with two of fourteen tasks lost."""
    from tessera.functions.tables import register_product

    for name, m in zip(("coded_left", "coded_right"), pair(spark, d, "w12"), strict=True):
        m.cells.createOrReplaceTempView(name)
    register_product(spark, "coded_multiply", "coded_left", "coded_right", (60, 60, 60), "dual_fold", (2, 2, 3), 14, (0, 4))
    return spark.sql("SELECT * FROM coded_multiply()")


@query("u_tile_sum", f'WITH {W} SELECT CAST("row" // 20 AS INTEGER) AS bi, CAST(sum(val) AS BIGINT) AS total, CAST(sum(col) AS BIGINT) AS cols FROM a GROUP BY 1')
def u_tile_sum(spark, d):
    from tessera.functions.tables import register

    register(spark)
    blocked_ = a_cells(spark, d).select(F.floor(F.col("row") / 20).cast("int").alias("bi"), F.array(F.col("val").cast("double"), F.col("col").cast("double")).alias("t"))
    summed = blocked_.groupBy("bi").agg(F.expr("tile_sum(t)").alias("t"))
    return summed.select("bi", F.get("t", F.lit(0)).cast("long").alias("total"), F.get("t", F.lit(1)).cast("long").alias("cols"))
