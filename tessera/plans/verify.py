"""Symbolic checks of code plans, before any matrix is touched."""

from __future__ import annotations

from collections import Counter, defaultdict
from dataclasses import dataclass

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from tessera.plans.code import CodePlan


class NotEnoughResults(ValueError):
    """The arrived results don't determine the product."""


@dataclass(frozen=True)
class CheckResult:
    ok: bool
    problems: tuple[str, ...]
    threshold: int


def expansion(plan: CodePlan) -> dict[int, Counter]:
    """For each exponent, the elementary block products ((i, l), (l', j)) that its coefficient adds up."""
    sums: dict[int, Counter] = defaultdict(Counter)
    for pa, i, k, ea in plan.a_terms:
        for pb, m, j, eb in plan.b_terms:
            if pa == pb:
                sums[ea + eb][(i, k), (m, j)] += 1
    return sums


def expand_plan(spark: SparkSession, plan: CodePlan) -> DataFrame:
    """The same as a table: exponent, blocks of both sides, multiplicity."""
    rows = plan.frame(spark)
    a = rows.filter("side = 'a'").select("product", F.col("block_row").alias("a_row"), F.col("block_col").alias("a_col"), F.col("exponent").alias("ea"))
    b = rows.filter("side = 'b'").select("product", F.col("block_row").alias("b_row"), F.col("block_col").alias("b_col"), F.col("exponent").alias("eb"))
    return a.join(b, "product").groupBy((F.col("ea") + F.col("eb")).alias("exponent"), "a_row", "a_col", "b_row", "b_col").agg(F.count(F.lit(1)).alias("mult"))


def check_plan(plan: CodePlan) -> CheckResult:
    """Whether every block of the product is one coefficient without noise, and the support is gapless."""
    problems = []
    if plan.kind == "generator":
        n = len(plan.support)
        known = {(i, k, j) for (t, i, k, _) in plan.a_rows for (u, m, j, _) in plan.b_rows if t == u and m == k}
        if len(known) != n or len(set(plan.targets) | set(plan.parts)) != plan.grid.blocks:
            problems.append("parts are missing")
        return CheckResult(not problems, tuple(problems), plan.threshold)
    sums, g = expansion(plan), plan.grid
    for (i, j), e in plan.targets.items():
        if sums[e] != Counter({((i, k), (k, j)): 1 for k in range(g.z)}):
            problems.append(f"the coefficient of exponent {e} isn't block ({i}, {j})")
    if len(plan.targets) != g.blocks or len(set(plan.targets.values())) != g.blocks:
        problems.append("targets coincide")
    if sorted(sums) != list(range(len(sums))) or tuple(sorted(sums)) != plan.support:
        problems.append("the exponents have gaps")
    return CheckResult(not problems, tuple(problems), len(sums))


def noise_sharing(plan: CodePlan) -> dict[int, int]:
    """For each exponent that isn't a target, of how many pairs of coded factors noise meets there."""
    wanted = set(plan.targets.values())
    pairs: dict[int, set] = defaultdict(set)
    g = plan.grid
    for pa, i, k, ea in plan.a_terms:
        for pb, m, j, eb in plan.b_terms:
            if pa == pb and ea + eb not in wanted:
                home_i = i if plan.cut is None or k < plan.cut else g.x - 1 - i
                home_j = j if plan.cut is None or m < plan.cut else g.y - 1 - j
                pairs[ea + eb].add((home_i, home_j))
    return {e: len(p) for e, p in pairs.items()}
