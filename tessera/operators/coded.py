"""Coded multiplication on cells: split, encode, multiply, decode, as one declarative plan.

Weights are literals or broadcast (their size is the plan's, whatever the matrices'); cells shuffle once to lie beside those
of the same place in other blocks, coded operands once to meet on the inner index, results once for the sums of tasks and
once for those of the decoded product.
"""

from __future__ import annotations

import functools
import json
import math
import operator
from dataclasses import dataclass

from pyspark.sql import Column, DataFrame, SparkSession
from pyspark.sql import functions as F

from tessera.functions.field import coefficients, decode_weights, nodes, primes_for, task_count
from tessera.plans.code import CodePlan, GridSpec
from tessera.plans.verify import NotEnoughResults, check_plan
from tessera.sources.matrix import MatrixFrame


@dataclass(frozen=True)
class JobReport:
    scheme: str
    threshold: int
    tasks: int
    used: tuple[int, ...]
    moduli: tuple[int, ...]


def block_shape(a: MatrixFrame, b: MatrixFrame, grid: GridSpec) -> tuple[int, int]:
    """Rows and columns of the product's blocks."""
    return a.padded(grid.x, grid.z).rows // grid.x, b.padded(grid.z, grid.y).cols // grid.y


def split_blocks(m: MatrixFrame, grid: GridSpec, side: str) -> DataFrame:
    """Block ids and places within the block; a shape that the grid doesn't divide is padded with zeros."""
    parts = (grid.x, grid.z) if side == "a" else (grid.z, grid.y)
    cells, m = m.valid, m.padded(*parts)
    h, w = m.rows // parts[0], m.cols // parts[1]
    names = ("bi", "bl", "r", "k") if side == "a" else ("bl", "bj", "k", "c")
    block = lambda c, n: F.floor(F.col(c) / n).cast("int")
    return cells.select(block("row", h).alias(names[0]), block("col", w).alias(names[1]), (F.col("row") % h).alias(names[2]), (F.col("col") % w).alias(names[3]), "val")


def block_multiply(a: MatrixFrame, b: MatrixFrame, grid: GridSpec) -> MatrixFrame:
    """The block identity without a code: partial sums of each inner slice, then their sum."""
    left, right = split_blocks(a, grid, "a"), split_blocks(b, grid, "b")
    h, w = block_shape(a, b, grid)
    parts = left.join(right.withColumnRenamed("val", "val_b"), ["bl", "k"]).groupBy("bi", "bj", "r", "c").agg(F.sum(F.col("val") * F.col("val_b")).alias("val"))
    return MatrixFrame(parts.select((F.col("bi") * h + F.col("r")).alias("row"), (F.col("bj") * w + F.col("c")).alias("col"), "val").filter("val <> 0"), a.rows, b.cols)


def direct(a: MatrixFrame, b: MatrixFrame) -> MatrixFrame:
    """The product by one join and one sum: what every code must equal."""
    left = a.valid.select("row", F.col("col").alias("k"), F.col("val").alias("va"))
    right = b.valid.select(F.col("row").alias("k"), "col", F.col("val").alias("vb"))
    return MatrixFrame(left.join(right, "k").groupBy("row", "col").agg(F.sum(F.col("va") * F.col("vb")).alias("val")).filter("val <> 0"), a.rows, b.cols)


def product_bound(a: MatrixFrame, b: MatrixFrame) -> int:
    """No entry of the product is larger. One pass: inner length times both largest entries; a second one, with the largest
    row sum of A instead, only if the first bound asks for more than one prime."""
    tops = dict(map(tuple, a.cells.select(F.lit("a").alias("side"), "val").unionAll(b.cells.select(F.lit("b"), "val")).groupBy("side").agg(F.max(F.abs(F.col("val").cast("decimal(20,0)")))).collect()))
    top_a, top_b = (int(tops.get(side) or 0) for side in "ab")
    bound = a.cols * top_a * top_b
    if len(primes_for(min(bound, 1 << 62))) == 1:
        return bound
    rows = a.cells.groupBy("row").agg(F.sum(F.abs(F.col("val").cast("decimal(38,0)"))).alias("s")).agg(F.max("s")).first()[0]
    return min(bound, int(rows or 0) * top_b)


def by_prime(moduli: tuple[int, ...]) -> Column:
    return F.element_at(F.array(*(F.lit(q).cast("long") for q in moduli)), F.col("prime") + 1)


def encode(m: MatrixFrame, plan: CodePlan, tasks: list[int], points: list, side: str, moduli: tuple[int, ...]) -> DataFrame:
    """Coded operands of the given tasks: (task, prime, product, r, k, val) or (task, prime, product, k, c, val).

    The matrix shuffles once, so that the values of all its blocks at one place lie side by side; every coded value of the
    place is then a sum over them. Weights are a literal of the plan's size, whatever the matrix's.
    """
    g = plan.grid
    parts = (g.x, g.z) if side == "a" else (g.z, g.y)
    names = ("bi", "bl", "r", "k") if side == "a" else ("bl", "bj", "k", "c")
    block, blocks = F.col(names[0]) * parts[1] + F.col(names[1]), range(parts[0] * parts[1])
    places = split_blocks(m, g, side).groupBy(*names[2:]).agg(*(F.coalesce(F.sum(F.when(block == b, F.col("val"))), F.lit(0)).alias(f"v{b}") for b in blocks))
    coded = []
    for n, q in enumerate(moduli):
        weights: dict[tuple[int, int], list[int]] = {}
        for t, p, i, k, w in coefficients(plan, side, tasks, points, q):
            row = weights.setdefault((t, p), [0] * len(blocks))
            row[i * parts[1] + k] = (row[i * parts[1] + k] + int(w)) % q
        table = json.dumps([{"task": t, "product": p} | {f"w{b}": v for b, v in enumerate(w)} for (t, p), w in weights.items()])
        fields = ", ".join(f"w{b}: bigint" for b in blocks)
        rows = places.select(*names[2:], *(F.pmod(F.col(f"v{b}").cast("long"), F.lit(q)).alias(f"v{b}") for b in blocks))
        rows = rows.select("*", F.explode(F.from_json(F.lit(table), f"array<struct<task: int, product: int, {fields}>>")).alias("code"))
        # Two products of residues fit into a bigint.
        terms = [F.col(f"v{b}") * F.col(f"code.w{b}") for b in blocks]
        pairs = [F.pmod(functools.reduce(operator.add, terms[b : b + 2]), F.lit(q)) for b in range(0, len(terms), 2)]
        value = F.pmod(functools.reduce(operator.add, pairs), F.lit(q))
        coded.append(rows.select("code.task", F.lit(n).alias("prime"), "code.product", *names[2:], value.alias("val")).filter("val <> 0"))
    return functools.reduce(DataFrame.unionAll, coded)


def column_parts(spark: SparkSession, keys: int, width: int) -> int:
    """In how many ranges of columns a task's right operand is cut, so that the keys on which operands meet are many enough."""
    wanted = 4 * int(spark.conf.get("spark.sql.shuffle.partitions"))
    return max(1, min(width, -(-wanted // max(1, keys))))


def run_tasks(coded_a: DataFrame, coded_b: DataFrame, moduli: tuple[int, ...], parts: int = 1) -> DataFrame:
    """Results (task, prime, r, c, val). Both products of a task add up in the same sum, so one result is sent.

    With few inner places, a key is the outer product of a long column and a long row; ``parts`` ranges of B's columns then
    make as many keys of it, for which A's cells are copied.
    """
    q, on = by_prime(moduli), ["task", "prime", "product", "k"]
    if parts > 1:
        coded_a = coded_a.withColumn("part", F.explode(F.sequence(F.lit(0), F.lit(parts - 1))))
        coded_b = coded_b.withColumn("part", F.pmod(F.col("c"), F.lit(parts)).cast("int"))
        on = [*on, "part"]
    joined = coded_a.join(coded_b.withColumnRenamed("val", "val_b"), on)
    return joined.groupBy("task", "prime", "r", "c").agg(F.sum(F.pmod(F.col("val") * F.col("val_b"), q)).alias("val")).select("task", "prime", "r", "c", F.pmod("val", q).alias("val"))


def decode(results: DataFrame, plan: CodePlan, tasks: list[int], points: list, moduli: tuple[int, ...], height: int, width: int) -> DataFrame:
    """Cells of the product from the results of the given tasks; only the rows of wanted blocks of the inverse are used."""
    spark = results.sparkSession
    rows = [(n, *w) for n, q in enumerate(moduli) for w in decode_weights(plan, tasks, points, q)]
    weights = spark.createDataFrame([(n, t, i, j, int(w)) for n, t, i, j, w in rows], "prime int, task int, i int, j int, weight bigint")
    q = by_prime(moduli)
    joined = results.join(F.broadcast(weights), ["prime", "task"]).withColumn("term", F.pmod(F.col("val") * F.col("weight"), q))
    place = [(F.col("i") * height + F.col("r")).alias("row"), (F.col("j") * width + F.col("c")).alias("col")]
    sums = joined.groupBy(*place).agg(*(F.coalesce(F.sum(F.when(F.col("prime") == n, F.col("term"))), F.lit(0)).alias(f"s{n}") for n in range(len(moduli))))
    return sums.select("row", "col", lifted([F.pmod(f"s{n}", F.lit(q)) for n, q in enumerate(moduli)], moduli).alias("val")).filter("val <> 0")


def lifted(residues: list[Column], moduli: tuple[int, ...]) -> Column:
    """The integer of least absolute value with the given residues: a bigint for one or two primes, else of 38 digits.

    The mixed digits are found one after the other, each modulo its own prime, so that no product leaves a bigint.
    """
    digits: list[Column] = []
    for n, q in enumerate(moduli):
        rest, held = residues[n].cast("long"), 1
        for digit, p in zip(digits, moduli, strict=False):
            rest = F.pmod(rest - F.pmod(digit * F.lit(held % q).cast("long"), F.lit(q)), F.lit(q))
            held *= p
        digits.append(F.pmod(rest * F.lit(pow(held, -1, q)).cast("long"), F.lit(q)) if n else rest)
    product, kind = math.prod(moduli), "long" if len(moduli) < 3 else "decimal(38,0)"
    whole = lambda v: F.lit(str(v)).cast(kind)
    value, held = digits[0].cast(kind), 1
    for digit, p in zip(digits[1:], moduli, strict=False):
        held *= p
        value = (value + (digit.cast(kind) * whole(held)).cast(kind)).cast(kind)
    return F.when(value > whole(product // 2), (value - whole(product)).cast(kind)).otherwise(value)


def arrived_tasks(plan: CodePlan, n: int | None, lost: tuple[int, ...] = (), lost_workers: tuple[int, ...] = (), order: list[int] | None = None) -> tuple[int, list[int]]:
    """How many tasks there are, and those that are computed: all that arrive of the first workers that are enough together.

    Worker w has tasks w * per .. w * per + per - 1. ``order`` names tasks; a worker comes where its first task does.
    """
    total, per = task_count(plan, n), plan.tasks_per_worker
    known = [t for t in (order if order is not None else range(total)) if t not in set(lost) and t // per not in set(lost_workers)]
    if plan.kind != "polynomial":
        return total, known
    if len(known) < plan.threshold:
        raise NotEnoughResults(f"{len(known)} of {plan.threshold} results")
    workers = list(dict.fromkeys(t // per for t in known[: plan.threshold]))
    return total, [t for w in workers for t in known if t // per == w]


def coded_multiply(a: MatrixFrame, b: MatrixFrame, plan: CodePlan, n: int | None = None, lost: tuple[int, ...] = (), order: list[int] | None = None, bound: int | None = None, lost_workers: tuple[int, ...] = ()) -> tuple[MatrixFrame, JobReport]:
    """The exact product from the first results that arrive.

    ``n`` counts workers; ``lost`` tasks and all tasks of ``lost_workers`` never arrive, and the others do in ``order`` (of
    tasks; else by number). Only as many workers as the plan needs are waited for, and all that they send is computed, so
    both results of a worker that has two. Too few raise NotEnoughResults before any work is done. Values are bigint, and of
    38 digits where an entry could reach 2 ** 61.
    """
    if a.cols != b.rows:
        raise ValueError("inner dimensions differ")
    if not (checked := check_plan(plan)).ok:
        raise ValueError("; ".join(checked.problems))
    total, arrived = arrived_tasks(plan, n, lost, lost_workers, order)
    used = arrived[: plan.threshold] if plan.kind == "polynomial" else arrived
    points = nodes(total, "exact")
    moduli = primes_for(product_bound(a, b) if bound is None else bound)
    decode_weights(plan, used, points, moduli[0])
    height, width = block_shape(a, b, plan.grid)
    inner = a.padded(plan.grid.x, plan.grid.z).cols // plan.grid.z
    parts = column_parts(a.cells.sparkSession, len(arrived) * len(moduli) * plan.products * inner, width)
    results = run_tasks(encode(a, plan, arrived, points, "a", moduli), encode(b, plan, arrived, points, "b", moduli), moduli, parts)
    out = decode(results, plan, used, points, moduli, height, width)
    return MatrixFrame(out, a.rows, b.cols), JobReport(plan.scheme, plan.threshold, total, tuple(used), moduli)


def max_abs_error(c: MatrixFrame, d: MatrixFrame) -> DataFrame:
    """One row: largest difference, and how many places differ."""
    both = c.cells.select("row", "col", F.col("val").alias("x")).join(d.cells.select("row", "col", F.col("val").alias("y")), ["row", "col"], "full_outer")
    gap = F.abs(F.coalesce("x", F.lit(0)) - F.coalesce("y", F.lit(0)))
    return both.agg(F.coalesce(F.max(gap), F.lit(0)).alias("max_abs_error"), F.coalesce(F.sum((gap > 0).cast("long")), F.lit(0)).alias("n_different"))
