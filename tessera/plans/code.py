"""Code plans: which blocks a task combines, with which weights, and where the product's blocks come out.

A plan cuts A (rows by inner) into x by z blocks and B (inner by columns) into z by y. A polynomial plan gives every block
an exponent; a task evaluates both block polynomials at its own node and multiplies, so the product's block (i, j) is one
coefficient, its target. A generator plan lists the weight of every block in every task instead. Plans are small local
tables; everything that works on matrices takes any of them.
"""

from __future__ import annotations

from dataclasses import dataclass, field

from pyspark.sql import DataFrame, SparkSession

PLAN_ROW = "product int, side string, block_row int, block_col int, exponent int"


@dataclass(frozen=True)
class GridSpec:
    """Parts of A's rows (x), B's columns (y) and the inner dimension (z)."""

    x: int
    y: int
    z: int

    def __post_init__(self):
        if min(self.x, self.y, self.z) < 1:
            raise ValueError("every dimension has at least one part")

    @property
    def blocks(self) -> int:
        return self.x * self.y


@dataclass(frozen=True)
class CodePlan:
    """One code. a_terms: (product, i, l, exponent); b_terms: (product, l, j, exponent); targets: (i, j) -> exponent.

    In a generator plan, exponents number the unknowns: targets[i, j] is the unknown of a block (or of a part of it, if
    ``parts`` lists several), and a_rows and b_rows hold each task's weights of blocks as (task, i, l, weight) and
    (task, l, j, weight); combos holds the unknowns that a task's result adds up, as (task, unknown, weight).
    """

    scheme: str
    grid: GridSpec
    products: int = 1
    a_terms: tuple[tuple[int, int, int, int], ...] = ()
    b_terms: tuple[tuple[int, int, int, int], ...] = ()
    targets: dict[tuple[int, int], int] = field(default_factory=dict)
    support: tuple[int, ...] = ()
    printed: int | None = None
    cut: int | None = None
    tasks_per_worker: int = 1
    kind: str = "polynomial"
    n_tasks: int | None = None
    a_rows: tuple[tuple[int, int, int, int], ...] = ()
    b_rows: tuple[tuple[int, int, int, int], ...] = ()
    combos: tuple[tuple[int, int, int], ...] = ()
    parts: dict[tuple[int, int], tuple[int, ...]] = field(default_factory=dict)
    guaranteed: int | None = None

    @property
    def threshold(self) -> int:
        """Results of tasks that are enough whichever they are."""
        return self.guaranteed if self.guaranteed is not None else len(self.support)

    @property
    def workers_needed(self) -> int:
        return -(-self.threshold // self.tasks_per_worker)

    def frame(self, spark: SparkSession) -> DataFrame:
        rows = [(p, "a", i, k, e) for p, i, k, e in self.a_terms] + [(p, "b", k, j, e) for p, k, j, e in self.b_terms]
        return spark.createDataFrame(rows, PLAN_ROW)


def grid_of(x: int, y: int, z: int) -> tuple[GridSpec, list[tuple[int, int]]]:
    g = GridSpec(x, y, z)
    return g, [(i, j) for i in range(x) for j in range(y)]


def folded_once(scheme: str, x: int, y: int, z: int, pitch: int, **more) -> CodePlan:
    """A's slices ascend and B's descend, so that exponent z - 1 of a pair collects its block; pairs lie ``pitch`` apart."""
    g, pairs = grid_of(x, y, z)
    a = tuple((0, i, k, pitch * y * i + k) for i in range(x) for k in range(z))
    b = tuple((0, k, j, pitch * j + z - 1 - k) for k in range(z) for j in range(y))
    targets = {(i, j): pitch * (i * y + j) + z - 1 for i, j in pairs}
    return CodePlan(scheme, g, 1, a, b, targets, tuple(range(pitch * (x * y - 1) + 2 * z - 1)), **more)


def spread_code(x: int, y: int, z: int) -> CodePlan:
    """No two exponents coincide."""
    return folded_once("spread_code", x, y, z, 2 * z - 1)


def single_fold(x: int, y: int, z: int) -> CodePlan:
    """Only the exponents of wanted blocks are kept apart; those of noise overlap in pairs."""
    return folded_once("single_fold", x, y, z, z)


def single_fold_x2(x: int, y: int, z: int) -> CodePlan:
    """Two tasks of single_fold on every worker, both of which are sent."""
    return folded_once("single_fold_x2", x, y, z, z, tasks_per_worker=2)


def grid_code(x: int, y: int) -> CodePlan:
    return folded_once("grid_code", x, y, 1, 1)


def row_code(x: int) -> CodePlan:
    return folded_once("row_code", x, 1, 1, 1)


def best_cuts(z: int) -> list[int]:
    """Cuts of the least threshold: the middle one, or both next to it."""
    return sorted({z // 2, (z + 1) // 2}) if z > 1 else []


def dual_fold(x: int, y: int, z: int, cut: int | None = None, split: str = "auto", shift: int | None = None, pad: bool = False) -> CodePlan:
    """Two products a task. Slices below ``cut`` stay at home, the others come from the mirrored block; the second product's
    exponents run backwards over the first's, so that both halves of a block's sum meet, and the noise of four pairs.

    A cut of 0 or z leaves nothing to fold, and the plan is that of single_fold. With ``pad``, an odd number of output blocks
    is made even by one more part of A's rows, for which operands are padded with zeros. ``shift`` is for tests of other choices.
    """
    x += pad and x * y % 2
    g, pairs = grid_of(x, y, z)
    cut = (best_cuts(z) or [0])[0] if cut is None else cut
    if not 0 <= cut <= z:
        raise ValueError("the cut lies between 0 and z")
    if cut in (0, z):
        return single_fold(x, y, z)
    if x * y % 2:
        raise ValueError("dual_fold needs an even number of output blocks; pad=True adds a part of rows")
    if split == "auto":
        split = "rows" if x % 2 == 0 else "columns"
    if (x if split == "rows" else y) % 2:
        raise ValueError("only an even number of parts can be split")
    pitch = max(2 * z - cut, z + cut)
    shift = z + 2 * cut - 2 if shift is None else shift
    rank = (lambda i, j: i * y + j) if split == "rows" else (lambda i, j: j * x + i)
    first = (lambda i, j: i < x // 2) if split == "rows" else (lambda i, j: j < y // 2)
    # Exponents of the factors: rank is linear in i and j, so each side carries its share.
    row_step, col_step = (y, 1) if split == "rows" else (1, x)
    a, b, targets = [], [], {}
    for product in (0, 1):
        inner = (lambda i, j, p=product: first(i, j) != bool(p))
        home_rows = range(x) if split == "columns" else [i for i in range(x) if inner(i, 0)]
        home_cols = range(y) if split == "rows" else [j for j in range(y) if inner(0, j)]
        sign = -1 if product else 1
        # The second product starts from the far end: rank counts back from the last block, and slices count down.
        base = pitch * (x * y - 1) + shift if product else 0
        for i in home_rows:
            for k in range(z):
                a.append((product, i if k < cut else x - 1 - i, k, base + sign * (pitch * row_step * i + k)))
        for j in home_cols:
            for k in range(z):
                inner_exponent = cut - 1 - k if k < cut else cut - 1 + z - k
                b.append((product, k, j if k < cut else y - 1 - j, sign * (pitch * col_step * j + inner_exponent)))
    for i, j in pairs:
        targets[i, j] = pitch * rank(i, j) + cut - 1 if first(i, j) else pitch * (x * y - 1 - rank(i, j)) + z + cut - 1
    degrees = sorted({ea + eb for pa, _, _, ea in a for pb, _, _, eb in b if pa == pb})
    low = min(0, degrees[0])
    a = tuple((p, i, k, e - low) for p, i, k, e in a)
    support = tuple(e - low for e in degrees)
    gap = abs(z - 2 * cut)
    return CodePlan("dual_fold", g, 2, a, tuple(b), {k: e - low for k, e in targets.items()}, support, printed=len(support) - gap, cut=cut)


def uncoded(x: int, y: int, z: int) -> CodePlan:
    """Every elementary product is a task of its own, and all are needed."""
    return copies("uncoded", x, y, z, 0)


def replicated(x: int, y: int, z: int, r: int) -> CodePlan:
    """Every elementary product on r + 1 nodes; any r of them may fail."""
    return copies("replicated", x, y, z, r)


def copies(scheme: str, x: int, y: int, z: int, r: int) -> CodePlan:
    g, _ = grid_of(x, y, z)
    units = [(i, j, k) for i in range(x) for j in range(y) for k in range(z)]
    n = len(units) * (r + 1)
    unit = lambda t: units[t % len(units)]
    parts = {(i, j): tuple((i * y + j) * z + k for k in range(z)) for i in range(x) for j in range(y)}
    return CodePlan(
        scheme, g, 1, kind="generator", n_tasks=n, guaranteed=len(units) * (r + 1) - r, parts=parts, support=tuple(range(len(units))),
        a_rows=tuple((t, unit(t)[0], unit(t)[2], 1) for t in range(n)), b_rows=tuple((t, unit(t)[2], unit(t)[1], 1) for t in range(n)), combos=tuple((t, t % len(units), 1) for t in range(n)),
    )


def grid_parity(x: int, y: int) -> CodePlan:
    """The plain block products, and one more task on the sums of all rows' and all columns' parts; any one may be missing."""
    g, pairs = grid_of(x, y, 1)
    n = x * y
    a = [(i * y + j, i, 0, 1) for i, j in pairs] + [(n, i, 0, 1) for i in range(x)]
    b = [(i * y + j, 0, j, 1) for i, j in pairs] + [(n, 0, j, 1) for j in range(y)]
    combos = [(i * y + j, i * y + j, 1) for i, j in pairs] + [(n, u, 1) for u in range(n)]
    return CodePlan("grid_parity", g, 1, kind="generator", n_tasks=n + 1, guaranteed=n, a_rows=tuple(a), b_rows=tuple(b), combos=tuple(combos), parts={(i, j): (i * y + j,) for i, j in pairs}, support=tuple(range(n)))


def row_parity(x: int) -> CodePlan:
    """A's row parts times the whole of B, and one task on their sum."""
    plan = grid_parity(x, 1)
    return CodePlan(**{**plan.__dict__, "scheme": "row_parity"})


def target_choices(z: int) -> list[tuple[int, int | None]]:
    """Exponents of a pair's product that can hold its block: z of them, t and t + z together, and z - 1 alone."""
    return [(t, t + z if t + z <= 2 * z - 2 else None) for t in range(z)]


def plan_by_name(scheme: str, x: int, y: int, z: int, cut: int | None = None, r: int = 1) -> CodePlan:
    makers = {
        "spread_code": lambda: spread_code(x, y, z),
        "single_fold": lambda: single_fold(x, y, z),
        "single_fold_x2": lambda: single_fold_x2(x, y, z),
        "dual_fold": lambda: dual_fold(x, y, z, cut),
        "grid_code": lambda: grid_code(x, y),
        "row_code": lambda: row_code(x),
        "uncoded": lambda: uncoded(x, y, z),
        "replicated": lambda: replicated(x, y, z, r),
        "grid_parity": lambda: grid_parity(x, y),
        "row_parity": lambda: row_parity(x),
    }
    if scheme not in makers:
        raise ValueError(f"no scheme {scheme!r}; there are {', '.join(makers)}")
    return makers[scheme]()
