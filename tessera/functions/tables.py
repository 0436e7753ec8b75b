"""Functions for SQL: plans as table functions, and kernels on tiles."""

import numpy as np
import pandas as pd
from pyspark.sql import SparkSession
from pyspark.sql import functions as F

from tessera.functions.field import coefficients, decode_weights, nodes, primes, task_count
from tessera.operators.coded import arrived_tasks
from tessera.plans.code import plan_by_name, target_choices


class CodePlanRows:
    def eval(self, scheme: str, x: int, y: int, z: int, cut: int = -1):
        plan = plan_by_name(scheme, x, y, z, None if cut < 0 else cut)
        for p, i, k, e in plan.a_terms:
            yield p, "a", i, k, e
        for p, k, j, e in plan.b_terms:
            yield p, "b", k, j, e


class CodeWeights:
    """The weight of every block in the coded operands of n tasks, modulo a prime, the first if none is named; nodes are 1 to n."""

    def eval(self, side: str, scheme: str, x: int, y: int, z: int, n: int, prime: int = 0):
        plan = plan_by_name(scheme, x, y, z)
        total = task_count(plan, n)
        yield from coefficients(plan, side, list(range(total)), nodes(total, "exact"), primes(prime + 1)[prime])


class DecodeWeights:
    """The weight of every task's result in every output block, from the first of n tasks that aren't among the lost ones."""

    def eval(self, scheme: str, x: int, y: int, z: int, n: int, lost: list, prime: int = 0):
        plan = plan_by_name(scheme, x, y, z)
        total, arrived = arrived_tasks(plan, n, tuple(lost or ()))
        used = arrived[: plan.threshold] if plan.kind == "polynomial" else arrived
        for t, i, j, w in decode_weights(plan, used, nodes(total, "exact"), primes(prime + 1)[prime]):
            yield t, i, j, int(w)


#: A task's result in SQL: views of A and B, the grid and both matrices' shape as numbers, the scheme and lost tasks as literals.
#: Every prime has its own residues; ``top`` is a number that no entry exceeds.
MULTIPLY = """
WITH wa AS ({wa}), wb AS ({wb}), wd AS ({wd}),
ca AS (SELECT /*+ broadcast(wa) */ prime, q, task, product, row % {h} AS r, col % {d} AS k, pmod(sum(pmod(pmod(val, q) * weight, q)), q) AS va FROM {a} JOIN wa ON floor(row / {h}) = block_row AND floor(col / {d}) = block_col GROUP BY prime, q, task, product, row % {h}, col % {d}),
cb AS (SELECT /*+ broadcast(wb) */ prime, task, product, row % {d} AS k, col % {w} AS c, pmod(sum(pmod(pmod(val, q) * weight, q)), q) AS vb FROM {b} JOIN wb ON floor(row / {d}) = block_row AND floor(col / {w}) = block_col GROUP BY prime, q, task, product, row % {d}, col % {w}),
res AS (SELECT prime, task, r, c, pmod(sum(pmod(va * vb, q)), q) AS v FROM ca JOIN cb USING (prime, task, product, k) GROUP BY prime, q, task, r, c),
terms AS (SELECT /*+ broadcast(wd) */ i * {h} + r AS row, j * {w} + c AS col, prime, pmod(v * weight, q) AS term FROM res JOIN wd USING (prime, task)),
out AS (SELECT row, col, {sums} FROM terms GROUP BY row, col),
high AS (SELECT coalesce(max(s), 0) AS s FROM (SELECT sum(abs(CAST(val AS DECIMAL(38,0)))) AS s FROM {a} GROUP BY row)), wide AS (SELECT coalesce(max(abs(CAST(val AS DECIMAL(20,0)))), 0) AS v FROM {b})
SELECT row, col, CASE WHEN CAST((SELECT s FROM high) AS DOUBLE) * CAST((SELECT v FROM wide) AS DOUBLE) >= {most} THEN raise_error('entries of the product may be too large') ELSE val END AS val FROM (SELECT row, col, CASE WHEN whole > {half} THEN whole - {product} ELSE whole END AS val FROM (SELECT row, col, {whole} AS whole FROM (SELECT row, col, {digits} FROM out))) WHERE val <> 0"""
#: Two primes tell apart what stays below 2 ** 61, and their digits are put together in a bigint.
SQL_PRIMES = 2


def multiply_sql(a: str, b: str, shape: tuple[int, int, int], scheme: str, grid: tuple[int, int, int], n: int, lost: tuple[int, ...] = ()) -> str:
    """SQL of the coded product of two views of cells; ``shape`` is rows of A, inner, columns of B.

    Entries must stay below 2 ** 61. Where the largest row sum of A times the largest value of B doesn't, the query fails.
    """
    x, y, z = grid
    h, d, w = (-(-size // parts) for size, parts in zip(shape, (x, z, y), strict=True))
    moduli = primes(SQL_PRIMES)
    first, second = moduli
    call, gone = f"'{scheme}', {x}, {y}, {z}, {n}", f"array({', '.join(map(str, lost))})" if lost else "cast(array() as array<int>)"
    each = lambda f: " UNION ALL ".join(f"SELECT {p} AS prime, {q}L AS q, * FROM {f(p)}" for p, q in enumerate(moduli))
    weights = {"wa": each(lambda p: f"code_weights('a', {call}, {p})"), "wb": each(lambda p: f"code_weights('b', {call}, {p})"), "wd": each(lambda p: f"decode_weights({call}, {gone}, {p})")}
    sums = ", ".join(f"pmod(coalesce(sum(CASE WHEN prime = {p} THEN term END), 0L), {q}L) AS s{p}" for p, q in enumerate(moduli))
    digits = f"s0 AS low, pmod(pmod(s1 - s0, {second}L) * {pow(first, -1, second)}L, {second}L) AS up"
    product = first * second
    return MULTIPLY.format(**weights, a=a, b=b, h=h, d=d, w=w, sums=sums, digits=digits, whole=f"low + up * {first}L", half=f"{product // 2}L", product=f"{product}L", most=f"{float(1 << 61)!r}D")


def register_product(spark: SparkSession, name: str, *args, **kwargs) -> None:
    """The coded product as a table function without arguments: SELECT * FROM name(); arguments as of ``multiply_sql``."""
    register(spark)
    spark.sql(f"CREATE OR REPLACE TEMPORARY FUNCTION {name}() RETURNS TABLE(row BIGINT, col BIGINT, val BIGINT) RETURN {multiply_sql(*args, **kwargs)}")


class TargetChoices:
    def eval(self, z: int):
        yield from target_choices(z)


def tile_matmul(a: pd.Series, b: pd.Series, rows: pd.Series, inner: pd.Series, cols: pd.Series) -> pd.Series:
    """Product of two tiles in row-major order."""
    return pd.Series([(np.reshape(x, (r, k)) @ np.reshape(y, (k, c))).ravel() for x, y, r, k, c in zip(a, b, rows, inner, cols, strict=True)])


def tile_sum(v: pd.Series) -> list:
    """Sum of tiles, element by element."""
    return np.sum(np.stack(v.to_list()), axis=0).tolist()


def decode_stripe(stripe: pd.Series, weights: pd.Series) -> pd.Series:
    """Blocks (flat, one after the other) from the k results of a place (flat) and k with the decoding weights (flat, blocks by results)."""
    out = []
    for s, w in zip(stripe, weights, strict=True):
        s, w = np.asarray(s), np.asarray(w)
        # The first number tells how many results there are.
        k = int(w[0])
        out.append((w[1:].reshape(-1, k) @ s.reshape(k, -1)).ravel())
    return pd.Series(out)


def register(spark: SparkSession) -> None:
    """code_plan, target_choices, code_weights, decode_weights, tile_matmul, tile_sum and decode_stripe by these names in SQL."""
    spark.udtf.register("code_weights", F.udtf(CodeWeights, returnType="task int, product int, block_row int, block_col int, weight bigint"))
    spark.udtf.register("decode_weights", F.udtf(DecodeWeights, returnType="task int, i int, j int, weight bigint"))
    spark.udtf.register("code_plan", F.udtf(CodePlanRows, returnType="product int, side string, block_row int, block_col int, exponent int"))
    spark.udtf.register("target_choices", F.udtf(TargetChoices, returnType="low int, high int"))
    for f in (tile_matmul, tile_sum, decode_stripe):
        spark.udf.register(f.__name__, F.pandas_udf(f, "array<double>"))
