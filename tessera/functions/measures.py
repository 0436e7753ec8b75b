"""Cost and accuracy measures of plans and of jobs that have run."""

from __future__ import annotations

import time
from dataclasses import dataclass, field

from tessera.plans.code import CodePlan


def threshold(plan: CodePlan) -> int:
    return plan.threshold


def threshold_printed(plan: CodePlan) -> int:
    return plan.threshold if plan.printed is None else plan.printed


def saving(fewer: CodePlan, more: CodePlan) -> float:
    """Share of tasks that the first plan does without."""
    return 1 - fewer.threshold / more.threshold


def tolerable(plan: CodePlan, n: int) -> int:
    """Workers of n that may be missing."""
    return n - plan.workers_needed


def upload_elements(plan: CodePlan, shape: tuple[int, int, int]) -> int:
    """Elements of all results that decoding takes; a worker of two tasks sends two."""
    X, Y, _ = shape
    return plan.workers_needed * plan.tasks_per_worker * (X * Y // plan.grid.blocks)


def task_flops(plan: CodePlan, shape: tuple[int, int, int]) -> int:
    X, Y, Z = shape
    return plan.products * plan.tasks_per_worker * 2 * (X * Y * Z // (plan.grid.blocks * plan.grid.z))


def decode_flops(plan: CodePlan, shape: tuple[int, int, int]) -> int:
    """Multiply-adds of the wanted rows of the inverse with the results, and of solving for them."""
    X, Y, _ = shape
    return plan.threshold * X * Y + plan.threshold**3 // 3


def overhead(plan: CodePlan, n: int) -> float:
    """Tasks for each task of the uncoded split."""
    return n * plan.tasks_per_worker / (plan.grid.blocks * plan.grid.z)


def encode_elements(plan: CodePlan, shape: tuple[int, int, int], n: int) -> int:
    """Multiply-adds of building all coded operands."""
    X, Y, Z = shape
    g = plan.grid
    return n * (len(plan.a_terms) * (X * Z // (g.x * g.z)) + len(plan.b_terms) * (Z * Y // (g.z * g.y)))


@dataclass
class Stopwatch:
    """Wall seconds by stage; decode is what comes after the last result that was waited for."""

    seconds: dict[str, float] = field(default_factory=dict)

    def time(self, stage: str, action):
        began = time.perf_counter()
        try:
            return action()
        finally:
            self.seconds[stage] = self.seconds.get(stage, 0.0) + time.perf_counter() - began

    @property
    def job_time(self) -> float:
        return sum(self.seconds.values())

    @property
    def decode_time(self) -> float:
        return self.seconds.get("decode", 0.0)
