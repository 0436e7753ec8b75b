"""Numbers that codes are evaluated in: integers modulo primes (exact), the unit circle (complex), Chebyshev nodes (real)."""

from __future__ import annotations

import math
from functools import lru_cache

import numpy as np

from tessera.plans.code import CodePlan
from tessera.plans.verify import NotEnoughResults

#: Products of two residues stay below 2 ** 62, so that a bigint holds them; four primes reach what 38 digits hold.
LARGEST = (1 << 31) - 1
MOST_PRIMES = 4
#: Products of halves of residues (16 bits each) that a double sums without rounding.
EXACT_TERMS = 1 << 20
#: Products of a half and a whole residue, both about zero, that a double sums without rounding.
SHORT_TERMS = 1 << 7


@lru_cache
def primes(count: int) -> tuple[int, ...]:
    """The largest primes below 2 ** 31."""
    found, q = [], LARGEST
    while len(found) < count:
        if all(pow(b, q - 1, q) == 1 for b in (2, 3, 5, 7)) and all(q % d for d in range(3, 1000, 2)):
            found.append(q)
        q -= 2
    return tuple(found)


def primes_for(bound: int) -> tuple[int, ...]:
    """As many primes as it takes to tell apart all integers of absolute value up to ``bound``."""
    for count in range(1, MOST_PRIMES + 1):
        if 2 * bound < math.prod(primes(count)):
            return primes(count)
    raise OverflowError("the product doesn't fit into 38 digits")


def mod_matmul(x: np.ndarray, y: np.ndarray, q: int) -> np.ndarray:
    """x @ y modulo q for residues below 2 ** 31, as four products of 16-bit halves in doubles, none of which is rounded."""
    out = np.zeros((x.shape[0], y.shape[1]), np.int64)
    for at in range(0, x.shape[1], EXACT_TERMS):
        (x1, x0), (y1, y0) = (((v >> 16).astype(float), (v & 0xFFFF).astype(float)) for v in (x[:, at : at + EXACT_TERMS].astype(np.int64), y[at : at + EXACT_TERMS].astype(np.int64)))
        high, mid, low = (x1 @ y1).astype(np.int64) % q, (x1 @ y0 + x0 @ y1).astype(np.int64) % q, (x0 @ y0).astype(np.int64)
        out = (out + ((high << 16) + mid) % q * (1 << 16) + low) % q
    return out


def centred(v: np.ndarray, q: int) -> np.ndarray:
    """Whole numbers in doubles, up to 2 ** 52.5, modulo q and about zero, in place; from large ones up to two beyond q / 2."""
    times = v * (1.0 / q)
    np.rint(times, out=times)
    times *= q
    v -= times
    return v


def halves(x: np.ndarray, q: int) -> np.ndarray:
    """High and low 16-bit halves of residues about zero, one above the other, as ``short_matmul`` takes its left factor."""
    x = centred(x.astype(float), q)
    high = np.rint(x / (1 << 16))
    return np.concatenate([high, x - high * (1 << 16)])


def short_matmul(x: np.ndarray, y: np.ndarray, q: int) -> np.ndarray:
    """x @ y modulo q for ``halves`` of x and a centred y of at most SHORT_TERMS rows: one product of doubles, result centred."""
    both = x @ y
    out, low = np.split(both, 2)
    centred(out, q)
    out *= 1 << 16
    out += low
    return centred(out, q)


def nodes(n: int, domain: str) -> list:
    """Distinct evaluation points of n tasks."""
    if domain == "exact":
        return list(range(1, n + 1))
    if domain == "complex":
        return list(np.exp(2j * np.pi * np.arange(n) / n))
    if domain == "real":
        return list(np.cos((2 * np.arange(n) + 1) * np.pi / (2 * n)))
    raise ValueError(f"no domain {domain!r}")


def task_count(plan: CodePlan, n: int | None) -> int:
    if plan.kind == "generator":
        return plan.n_tasks
    n = (plan.workers_needed if n is None else n) * plan.tasks_per_worker
    if n < plan.threshold:
        raise NotEnoughResults(f"{plan.scheme} needs {plan.threshold} tasks")
    return n


def coefficients(plan: CodePlan, side: str, tasks: list[int], points: list, q: int | None = None) -> list[tuple]:
    """(task, product, block_row, block_col, weight) of the blocks that each task combines on one side."""
    if plan.kind == "generator":
        wanted = set(tasks)
        return [(t, 0, i, k, w) for t, i, k, w in (plan.a_rows if side == "a" else plan.b_rows) if t in wanted]
    terms = plan.a_terms if side == "a" else plan.b_terms
    raised = (lambda u, e: pow(int(u), e, q)) if q else (lambda u, e: u**e)
    return [(t, p, i, k, raised(points[t], e)) for t in tasks for p, i, k, e in terms]


def system(plan: CodePlan, tasks: list[int], points: list, q: int | None = None) -> tuple[list[list], dict[tuple[int, int], list]]:
    """Rows of the equations of the given tasks, and for each output block the wanted combination of unknowns."""
    if plan.kind == "generator":
        at = {u: k for k, u in enumerate(plan.support)}
        rows = {t: [0] * len(at) for t in tasks}
        for t, u, w in plan.combos:
            if t in rows:
                rows[t][at[u]] = w
        wanted = {ij: [int(u in set(parts)) for u in plan.support] for ij, parts in plan.parts.items()}
        return [rows[t] for t in tasks], wanted
    rows = [[pow(int(points[t]), e, q) if q else points[t] ** e for e in plan.support] for t in tasks]
    return rows, {ij: [int(e == target) for e in plan.support] for ij, target in plan.targets.items()}


def solve_modular(rows: list[list[int]], wanted: dict, q: int) -> dict:
    """For each wanted vector v the weights w of the rows with w * rows = v, modulo q."""
    n, m, keys = len(rows), len(rows[0]) if rows else 0, list(wanted)
    # One equation for each unknown, one variable for each row, one right side for each wanted vector.
    table = [[rows[t][u] % q for t in range(n)] + [wanted[k][u] % q for k in keys] for u in range(m)]
    pivots, at = [], 0
    for t in range(n):
        found = next((r for r in range(at, m) if table[r][t]), None)
        if found is None:
            continue
        table[at], table[found] = table[found], table[at]
        inverse = pow(table[at][t], -1, q)
        table[at] = [x * inverse % q for x in table[at]]
        for r in range(m):
            if r != at and (f := table[r][t]):
                table[r] = [(x - f * y) % q for x, y in zip(table[r], table[at], strict=True)]
        pivots.append(t)
        at += 1
    if any(any(table[r][n:]) for r in range(at, m)) or (m and not n):
        raise NotEnoughResults("the arrived results don't determine every block")
    out = {}
    for c, k in enumerate(keys):
        weights = [0] * n
        for r, t in enumerate(pivots):
            weights[t] = table[r][n + c]
        out[k] = weights
    return out


def decode_weights(plan: CodePlan, tasks: list[int], points: list, q: int | None = None) -> list[tuple]:
    """(task, i, j, weight) by which the results of the given tasks add up to each output block; zeros are left out."""
    rows, wanted = system(plan, tasks, points, q)
    if plan.kind == "polynomial" and len(tasks) < plan.threshold:
        raise NotEnoughResults(f"{len(tasks)} of {plan.threshold} results")
    if q:
        found = solve_modular(rows, wanted, q)
    else:
        matrix, keys = np.array(rows), list(wanted)
        target = np.array([wanted[k] for k in keys]).T
        solved = np.linalg.lstsq(matrix.T, target, rcond=None)[0]
        if not np.allclose(matrix.T @ solved, target, atol=1e-6):
            raise NotEnoughResults("the arrived results don't determine every block")
        found = {k: solved[:, c] for c, k in enumerate(keys)}
    return [(t, *k, w) for k, ws in found.items() for t, w in zip(tasks, ws, strict=True) if w]


def condition(plan: CodePlan, tasks: list[int], n: int, domain: str) -> float:
    """Condition number of the system of the arrived tasks; integer nodes count as doubles."""
    points = nodes(n, domain)
    return float(np.linalg.cond(np.array([[complex(points[t]) ** e for e in plan.support] for t in tasks])))


def check_nodes(points: list) -> None:
    if len({complex(p) for p in points}) < len(points):
        raise ValueError("nodes must be distinct")
