"""Coded multiplication on dense tiles, for data that doesn't fit as cells.

A factor is cut into tiles; tiles that share a place within the grid's blocks lie side by side after one shuffle, a stripe,
and a stripe gives the coded tiles of all tasks by one small matrix product. A task's operands meet by groups of output
tiles and of inner tiles, each of bounded size, so that neither a long row of tiles nor a long inner dimension lands in one
place; partial results are added a bounded number at a time. Decoding is again one small product for each place, from its
own first results, so a lost executor costs its places only.

Three domains: ``exact`` (whole numbers, residues modulo as many primes as the product needs, multiplied as 16-bit halves in
doubles without rounding), ``complex`` (doubles, nodes on the unit circle) and ``real`` (doubles, few results only).
"""

from __future__ import annotations

import math
from collections.abc import Callable, Iterable, Iterator
from dataclasses import dataclass, replace

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from tessera.functions.field import SHORT_TERMS, centred, coefficients, decode_weights, halves, mod_matmul, nodes, primes_for, short_matmul, task_count
from tessera.operators.coded import JobReport, arrived_tasks, product_bound
from tessera.plans.code import CodePlan, GridSpec
from tessera.plans.verify import NotEnoughResults, check_plan
from tessera.sources.matrix import MatrixFrame

#: Rows and columns of a tile, at most.
EDGE = 256
#: Output tiles of a group in both directions, and inner tiles of both products.
GROUP = 4
#: Partial results that are added at a time.
FAN_IN = 32
#: Bytes of coded operands that a task holds of one side at a time where results are decoded at once, and groups to aim at.
HELD, GROUPS = 96 << 20, 48
#: Rows of a tile that are multiplied and decoded at a time there, so that their results stay in a core's cache.
PIECE = 128
CODED = "task int, prime int, product int, pr int, pc int, vals binary"
RESULT = "task int, prime int, pr int, pc int, vals binary"


@dataclass(frozen=True)
class TileFrame:
    """A matrix as tiles (tr, tc, vals) of height by width values in row-major order, zero beyond its edges; absent tiles are zero.

    ``vals`` is an array of doubles, or of bigint for exact products. A tile that is there twice counts twice. ``made``, if
    there is one, maps tiles where they are made, see ``mapped``.
    """

    tiles: DataFrame
    rows: int
    cols: int
    height: int
    width: int
    made: Callable | None = None

    @classmethod
    def of(cls, m: MatrixFrame, height: int, width: int | None = None) -> TileFrame:
        return cls(to_tiles(m, height, width), m.rows, m.cols, height, width or height)

    def matrix(self) -> MatrixFrame:
        """Nonzero cells."""
        return to_cells(self.tiles, self.rows, self.cols, self.height, self.width)

    def mapped(self, use: Callable[[Iterable[tuple]], Iterator[pa.RecordBatch]], schema: str) -> DataFrame:
        """What ``use`` makes of (tr, tc, values) of tiles that lie together, one batch at least; a product's needn't leave the task."""
        height, width, rows, cols = self.height, self.width, self.rows, self.cols

        def inside(tiles: Iterable[tuple]) -> Iterator[pa.RecordBatch]:
            return use((tr, tc, v) for tr, tc, v in tiles if tr * height < rows and tc * width < cols)

        def read(batches):
            for batch in batches:
                for tr, tc, vals in zip(*(batch.column(c) for c in ("tr", "tc", "vals")), strict=True):
                    yield tr.as_py(), tc.as_py(), vals.values.to_numpy().reshape(height, width)

        if self.made:
            return self.made(inside, schema)
        return self.tiles.select("tr", "tc", "vals").mapInArrow(lambda batches: inside(read(batches)), schema)


@dataclass(frozen=True)
class Tiling:
    """Edges of tiles (rows of A, inner, columns of B), and how many tiles a block has along each."""

    edges: tuple[int, int, int]
    counts: tuple[int, int, int]

    @classmethod
    def of(cls, a: MatrixFrame | TileFrame, b: MatrixFrame | TileFrame, grid: GridSpec, edge: int = EDGE) -> Tiling:
        """Tiles as they are, or else edges that divide blocks of matrices of cells as evenly as whole tiles can."""
        if isinstance(a, TileFrame) != isinstance(b, TileFrame):
            raise ValueError("both factors are tiles or both are cells")
        edges = []
        for size, parts, own in ((a.rows, grid.x, getattr(a, "height", 0)), (a.cols, grid.z, getattr(a, "width", 0)), (b.cols, grid.y, getattr(b, "width", 0))):
            block = max(1, -(-size // parts))
            edges.append(own or -(-block // -(-block // edge)))
        if isinstance(b, TileFrame) and b.height != edges[1]:
            raise ValueError("inner edges of tiles differ")
        counts = tuple(max(1, -(-size // (parts * e))) for size, parts, e in zip((a.rows, a.cols, b.cols), (grid.x, grid.z, grid.y), edges, strict=True))
        return cls(tuple(edges), counts)

    def side(self, side: str) -> tuple[tuple[int, int], tuple[int, int]]:
        """Edges and counts of one factor."""
        at = slice(0, 2) if side == "a" else slice(1, 3)
        return self.edges[at], self.counts[at]


def to_tiles(m: MatrixFrame, height: int, width: int | None = None) -> DataFrame:
    """Dense tiles (tr, tc, vals); places without a cell are zero, and tiles without cells are left out."""
    width = width or height
    whole = m.cells.schema["val"].dataType.simpleString() == "bigint"
    kind, dtype, arrow = ("bigint", np.int64, pa.int64()) if whole else ("double", float, pa.float64())

    def build(key: tuple, table: pa.Table) -> pa.Table:
        t = np.zeros(height * width, dtype)
        np.add.at(t, table["at"].to_numpy(), table["val"].to_numpy())
        return pa.table([*(pa.array([k.as_py()], pa.int32()) for k in key), pa.array([t], pa.list_(arrow))], names=["tr", "tc", "vals"])

    tile = lambda c, n: F.floor(F.col(c) / n).cast("int")
    at = (F.col("row") % height * width + F.col("col") % width).cast("int")
    keyed = m.valid.select(tile("row", height).alias("tr"), tile("col", width).alias("tc"), at.alias("at"), F.col("val").cast(kind).alias("val"))
    return keyed.groupBy("tr", "tc").applyInArrow(build, f"tr int, tc int, vals array<{kind}>")


def to_cells(tiles: DataFrame, rows: int, cols: int, height: int, width: int | None = None) -> MatrixFrame:
    """Nonzero cells of tiles; what lies beyond the matrix is left out."""
    width = width or height
    flat = tiles.select("tr", "tc", F.posexplode("vals").alias("at", "val")).filter("val <> 0")
    row, col = F.col("tr").cast("long") * height + F.floor(F.col("at") / width), F.col("tc").cast("long") * width + F.col("at") % width
    cells = flat.select(row.cast("long").alias("row"), col.cast("long").alias("col"), "val")
    return MatrixFrame(cells.filter((F.col("row") < rows) & (F.col("col") < cols)), rows, cols)


def stripe_rows(m: MatrixFrame | TileFrame, grid: GridSpec, side: str, tiling: Tiling) -> DataFrame:
    """(pr, pc, block, at, vals): of each place within the blocks the tiles of all blocks, or single cells with their offset."""
    parts = grid.z if side == "a" else grid.y
    (h, w), (down, across) = tiling.side(side)
    if isinstance(m, TileFrame):
        tr, tc = F.col("tr"), F.col("tc")
        rows, more = m.tiles, [F.lit(0).alias("at"), F.col("vals")]
    else:
        tr, tc = F.floor(F.col("row") / h).cast("int"), F.floor(F.col("col") / w).cast("int")
        rows, more = m.valid, [(F.col("row") % h * w + F.col("col") % w).cast("int").alias("at"), F.col("val").alias("vals")]
    block = F.floor(tr / down).cast("int") * parts + F.floor(tc / across).cast("int")
    return rows.select((tr % down).cast("int").alias("pr"), (tc % across).cast("int").alias("pc"), block.cast("int").alias("block"), *more)


def encode_stripes(m: MatrixFrame | TileFrame, plan: CodePlan, tasks: list[int], side: str, tiling: Tiling, domain: str = "complex", n: int | None = None, moduli: tuple[int, ...] = ()) -> DataFrame:
    """Coded tiles (task, prime, product, pr, pc, vals) of all tasks from each stripe: doubles, complex numbers, or residues of 32 bits.

    One shuffle of the matrix, not of its copies. A product all of whose blocks are zero in a stripe has no tile there, for
    any task.
    """
    g = plan.grid
    blocks = g.x * g.z if side == "a" else g.z * g.y
    parts = g.z if side == "a" else g.y
    (h, w), _ = tiling.side(side)
    points = nodes(task_count(plan, n), domain)
    dtype = {"exact": np.int64, "complex": complex, "real": float}[domain]
    weights: dict[tuple[int, int, int], np.ndarray] = {}
    for prime, q in enumerate(moduli or (None,)):
        for t, p, i, k, v in coefficients(plan, side, tasks, points, q):
            row = weights.setdefault((prime, p, t), np.zeros(blocks, dtype))
            row[i * parts + k] = (row[i * parts + k] + v) % q if q else row[i * parts + k] + v
    products = {p: np.array([t for pr, x, t in weights if (pr, x) == (0, p)]) for _, p, _ in weights}
    matrix = {(prime, p): np.array([weights[prime, p, t] for t in ts]) for p, ts in products.items() for prime in range(len(moduli or (None,)))}

    def code(key: tuple, table: pa.Table) -> pa.Table:
        stripe = np.zeros((blocks, h * w), np.int64 if domain == "exact" else float)
        block, vals = table["block"].to_numpy(), table["vals"].combine_chunks()
        if pa.types.is_list(vals.type):
            tile = vals.flatten().to_numpy(zero_copy_only=False).reshape(-1, h * w)
            np.add.at(stripe, block, tile)
        else:
            np.add.at(stripe, (block, table["at"].to_numpy()), vals.to_numpy(zero_copy_only=False))
        held = np.flatnonzero(stripe.any(axis=1))
        out = {name: [] for name in ("task", "prime", "product", "vals")}
        for (prime, p), weight in matrix.items():
            # Blocks that are zero here are left out of the sum.
            if not weight[:, held].any():
                continue
            coded = mod_matmul(weight[:, held], stripe[held] % moduli[prime], moduli[prime]).astype("<u4") if domain == "exact" else weight[:, held] @ stripe[held]
            for t, row in zip(products[p].tolist(), coded, strict=True):
                for name, value in zip(out, (t, prime, p, row.tobytes()), strict=True):
                    out[name].append(value)
        size = len(out["task"])
        places = [pa.array([k.as_py()] * size, pa.int32()) for k in key]
        return pa.table([*(pa.array(out[c], pa.int32()) for c in ("task", "prime", "product")), *places, pa.array(out["vals"], pa.binary())], names=["task", "prime", "product", "pr", "pc", "vals"])

    return stripe_rows(m, g, side, tiling).groupBy("pr", "pc").applyInArrow(code, CODED)


def kernels(domain: str, moduli: tuple[int, ...]):
    """(type of stored values, product, sum) of tiles; product and sum take the prime's number."""
    if domain != "exact":
        kind = complex if domain == "complex" else float
        return kind, lambda x, y, prime: x @ y, lambda x, y, prime: x + y
    return np.dtype("<u4"), lambda x, y, prime: mod_matmul(x, y, moduli[prime]), lambda x, y, prime: (x.astype(np.int64) + y) % moduli[prime]


def multiply_tiles(coded_a: DataFrame, coded_b: DataFrame, tiling: Tiling, domain: str = "complex", moduli: tuple[int, ...] = (), group: int = GROUP) -> DataFrame:
    """Results (task, prime, pr, pc, vals): one product for each group of output tiles and of inner tiles, both products of a task at once.

    A task copies A's tiles for each group of columns and B's for each group of rows; partial results of its inner groups
    are added in rounds.
    """
    (height, inner, width), (down, steps, across) = tiling.edges, tiling.counts
    rows, cols, inners = -(-down // group), -(-across // group), -(-steps // group)
    kind, times, plus = kernels(domain, moduli)
    group_of = lambda c: F.floor(F.col(c) / group).cast("int")
    spread = lambda n: F.explode(F.sequence(F.lit(0), F.lit(n - 1)))
    left = coded_a.select("*", group_of("pr").alias("gr"), group_of("pc").alias("gz")).withColumn("gc", spread(cols))
    right = coded_b.select("*", group_of("pr").alias("gz"), group_of("pc").alias("gc")).withColumn("gr", spread(rows))
    keys = ["task", "prime", "gr", "gc", "gz"]
    names = ["task", "prime", "gz", "pr", "pc", "vals"]

    def held(table: pa.Table, inner_at: str, outer_at: str) -> tuple[list, list]:
        return list(zip(table["product"].to_pylist(), table[inner_at].to_pylist(), strict=True)), table[outer_at].to_pylist()

    def meet(key: tuple, a: pa.Table, b: pa.Table) -> pa.Table:
        task, prime, _, _, gz = (k.as_py() for k in key)
        (a_in, a_out), (b_in, b_out) = held(a, "pc", "pr"), held(b, "pr", "pc")
        shared = {k: i for i, k in enumerate(sorted(set(a_in) & set(b_in)))}
        tr, tc = ({p: i for i, p in enumerate(sorted({o for o, k in zip(outs, ins, strict=True) if k in shared}))} for outs, ins in ((a_out, a_in), (b_out, b_in)))
        work = np.int64 if domain == "exact" else kind
        x, y = np.zeros((len(tr), height, len(shared), inner), work), np.zeros((len(shared), inner, len(tc), width), work)
        for k, o, v in zip(a_in, a_out, a["vals"], strict=True):
            if k in shared:
                x[tr[o], :, shared[k], :] = np.frombuffer(v.as_buffer(), kind).reshape(height, inner)
        for k, o, v in zip(b_in, b_out, b["vals"], strict=True):
            if k in shared:
                y[shared[k], :, tc[o], :] = np.frombuffer(v.as_buffer(), kind).reshape(inner, width)
        out = times(x.reshape(len(tr) * height, -1), y.reshape(-1, len(tc) * width), prime).reshape(len(tr), height, len(tc), width) if shared else np.zeros((0, 0, 0, 0))
        found = [(r, c, np.ascontiguousarray(out[i, :, j, :]).astype(kind).tobytes()) for r, i in tr.items() for c, j in tc.items()]
        fixed = [pa.array([v] * len(found), pa.int32()) for v in (task, prime, gz)]
        return pa.table([*fixed, *(pa.array([f[k] for f in found], pa.int32()) for k in (0, 1)), pa.array([f[2] for f in found], pa.binary())], names=names)

    parts = left.groupBy(*keys).cogroup(right.groupBy(*keys)).applyInArrow(meet, "task int, prime int, gz int, pr int, pc int, vals binary")

    def add(key: tuple, table: pa.Table) -> pa.Table:
        total, prime = None, key[1].as_py()
        for v in table["vals"]:
            tile = np.frombuffer(v.as_buffer(), kind)
            total = tile if total is None else plus(total, tile, prime)
        return pa.table([*(pa.array([k.as_py()], pa.int32()) for k in key), pa.array([np.ascontiguousarray(total).astype(kind).tobytes()], pa.binary())], names=["task", "prime", "pr", "pc", "gz", "vals"])

    while inners > 1:
        inners = -(-inners // FAN_IN)
        parts = parts.withColumn("gz", F.floor(F.col("gz") / FAN_IN).cast("int")).groupBy("task", "prime", "pr", "pc", "gz").applyInArrow(add, "task int, prime int, pr int, pc int, gz int, vals binary")
    return parts.select("task", "prime", "pr", "pc", "vals")


def decode_stripes(results: DataFrame, plan: CodePlan, tasks: list[int], tiling: Tiling, domain: str = "complex", n: int | None = None, moduli: tuple[int, ...] = ()) -> TileFrame:
    """Tiles of the product, of whole blocks. Every place decodes from its own first results, in the order of ``tasks``.

    A place without any result is zero; one with some but too few raises NotEnoughResults. Plans without polynomials decode
    from all the given tasks, of which those without a tile at a place are zero there.
    """
    points, g = nodes(task_count(plan, n), domain), plan.grid
    kind, _, _ = kernels(domain, moduli)
    (height, _, width), (down, _, across) = tiling.edges, tiling.counts
    rank = {t: k for k, t in enumerate(tasks)}
    known: dict[tuple, tuple[list, np.ndarray]] = {}

    def weights(chosen: tuple[int, ...], prime: int) -> tuple[list, np.ndarray]:
        if (chosen, prime) not in known:
            if len(known) > 256:
                known.clear()
            keys = sorted(plan.targets or plan.parts)
            w = np.zeros((len(keys), len(chosen)), np.int64 if domain == "exact" else complex)
            at, of = {k: i for i, k in enumerate(keys)}, {t: i for i, t in enumerate(chosen)}
            for t, i, j, v in decode_weights(plan, list(chosen), points, moduli[prime] if domain == "exact" else None):
                w[at[i, j], of[t]] = v
            known[chosen, prime] = keys, w
        return known[chosen, prime]

    whole = "bigint" if domain == "exact" else "double"
    value = pa.list_(pa.int64() if domain == "exact" else pa.float64())

    def solve(key: tuple, table: pa.Table) -> pa.Table:
        there = {(t, p): v for t, p, v in zip(table["task"].to_pylist(), table["prime"].to_pylist(), table["vals"], strict=True) if t in rank}
        chosen = sorted({t for t, _ in there}, key=rank.__getitem__) if plan.kind == "polynomial" else tasks
        if plan.kind == "polynomial":
            if len(chosen) < plan.threshold:
                raise NotEnoughResults(f"{len(chosen)} of {plan.threshold} results")
            chosen = chosen[: plan.threshold]
        residues = []
        for prime in range(len(moduli) or 1):
            keys, w = weights(tuple(chosen), prime)
            got = np.zeros((len(chosen), height * width), np.int64 if domain == "exact" else complex)
            for k, t in enumerate(chosen):
                if (t, prime) in there:
                    got[k] = np.frombuffer(there[t, prime].as_buffer(), kind)
            residues.append(mod_matmul(w, got, moduli[prime]) if domain == "exact" else (w @ got).real)
        out = whole_numbers(residues, moduli) if domain == "exact" else residues[0]
        pr, pc = (k.as_py() for k in key)
        places = [pa.array([i * down + pr for i, _ in keys], pa.int32()), pa.array([j * across + pc for _, j in keys], pa.int32())]
        return pa.table([*places, pa.array(list(out), value)], names=["tr", "tc", "vals"])

    tiles = results.groupBy("pr", "pc").applyInArrow(solve, f"tr int, tc int, vals array<{whole}>")
    return TileFrame(tiles, g.x * down * height, g.y * across * width, height, width)


def product_at_once(coded_a: DataFrame, coded_b: DataFrame, plan: CodePlan, tasks: list[int], tiling: Tiling, n: int | None, moduli: tuple[int, ...], use: Callable, schema: str) -> DataFrame:
    """What ``use`` makes of the tiles of an exact product with a short inner dimension, group by group of output tiles.

    As ``multiply_tiles`` and ``decode_stripes``, but the results of all given tasks meet where they are made: operands
    are copied for each group, and the product itself is neither shuffled nor stored. Groups grow with the matrices, up to
    what a task may hold of the operands.
    """
    (height, inner, width), (down, steps, across) = tiling.edges, tiling.counts
    points = nodes(task_count(plan, n), "exact")
    # Of a tile's residues 4 bytes come, and twice 8 are made.
    most = HELD // (len(tasks) * len(moduli) * 2 * steps * inner * max(height, width) * 20)
    group = max(1, min(most, max(GROUP, math.isqrt(down * across // GROUPS))))
    rows, cols = -(-down // group), -(-across // group)
    group_of = lambda c: F.floor(F.col(c) / group).cast("int")
    spread = lambda n: F.explode(F.sequence(F.lit(0), F.lit(n - 1)))
    left = coded_a.withColumn("gr", group_of("pr")).withColumn("gc", spread(cols))
    right = coded_b.withColumn("gc", group_of("pc")).withColumn("gr", spread(rows))

    def operands(table: pa.Table, inner_at: str, outer_at: str, slots: dict, shape: tuple[int, int]) -> dict[int, tuple[np.ndarray, set]]:
        """Residues (task and prime, slot, tile) of each outer place, and the slots that it has."""
        out: dict[int, tuple[np.ndarray, set]] = {}
        at = {t: i for i, t in enumerate(tasks)}
        for t, prime, p, k, o, v in zip(*(table[c].to_pylist() for c in ("task", "prime", "product", inner_at, outer_at)), table["vals"], strict=True):
            if o not in out:
                out[o] = np.zeros((len(tasks) * len(moduli), len(slots), *shape), "<u4"), set()
            out[o][0][at[t] * len(moduli) + prime, slots[p, k]] = np.frombuffer(v.as_buffer(), "<u4").reshape(shape)
            out[o][1].add((p, k))
        return out

    def tiles(a: pa.Table, b: pa.Table) -> Iterator[tuple[int, int, np.ndarray]]:
        slots = {k: i for i, k in enumerate(sorted({*zip(a["product"].to_pylist(), a["pc"].to_pylist(), strict=True)} & {*zip(b["product"].to_pylist(), b["pr"].to_pylist(), strict=True)}))}
        if not slots:
            return
        shared = lambda t, at: t.filter(pa.array([k in slots for k in zip(t["product"].to_pylist(), t[at].to_pylist(), strict=True)], pa.bool_()))
        short, many, jobs = len(slots) * inner <= SHORT_TERMS, len(moduli), len(tasks) * len(moduli)
        ready_left = halves if short else lambda x, q: x.astype(np.int64)
        ready_right = (lambda y, q: centred(y.astype(float), q)) if short else lambda y, q: y.astype(np.int64)
        times = short_matmul if short else lambda x, y, q: centred(mod_matmul(x, y, q).astype(float), q)
        # Rows of A by slots and inner places; slots and inner places by columns of B.
        pieces = [slice(at, at + PIECE) for at in range(0, height, PIECE)]
        x = {o: ([[ready_left(v[s, :, piece].transpose(1, 0, 2).reshape(-1, len(slots) * inner), moduli[s % many]) for s in range(jobs)] for piece in pieces], held) for o, (v, held) in operands(shared(a, "pc"), "pc", "pr", slots, (height, inner)).items()}
        y = {o: ([ready_right(v[s].reshape(-1, width), moduli[s % many]) for s in range(jobs)], held) for o, (v, held) in operands(shared(b, "pr"), "pr", "pc", slots, (inner, width)).items()}
        chosen = tasks[: plan.threshold]
        keys = sorted(plan.targets)
        weights = []
        for q in moduli:
            w = np.zeros((len(keys), len(chosen)), np.int64)
            for t, i, j, v in decode_weights(plan, chosen, points, q):
                w[keys.index((i, j)), chosen.index(t)] = v
            weights.append(halves(w, q))

        def solved(xs: list[np.ndarray], ys: list[np.ndarray]) -> np.ndarray:
            """Rows of the output blocks, from the results of all tasks for these rows."""
            results = [[times(xs[t * many + prime], ys[t * many + prime], q) for t in range(len(tasks))] for prime, q in enumerate(moduli)]
            found = [centred(short_matmul(w, np.reshape(r[: len(chosen)], (len(chosen), -1)), q), q) for r, w, q in zip(results, weights, moduli, strict=True)]
            out = found[0].astype(np.int64) if many == 1 else whole_numbers([f.astype(np.int64) % q for f, q in zip(found, moduli, strict=True)], moduli)
            return out.reshape(len(keys), -1, width)

        for pr, (xs, x_held) in sorted(x.items()):
            for pc, (ys, y_held) in sorted(y.items()):
                if x_held.isdisjoint(y_held):
                    continue
                for (i, j), tile in zip(keys, np.concatenate([solved(piece, ys) for piece in xs], axis=1), strict=True):
                    yield i * down + pr, j * across + pc, tile

    def meet(a: pa.Table, b: pa.Table) -> pa.Table:
        return pa.Table.from_batches(use(tiles(a, b)))

    return left.groupBy("gr", "gc").cogroup(right.groupBy("gr", "gc")).applyInArrow(meet, schema)


def whole_numbers(residues: list[np.ndarray], moduli: tuple[int, ...]) -> np.ndarray:
    """The whole numbers of least absolute value with the given residues; they fit into 64 bits by the bound that chose the primes."""
    digits, product = [], 1
    for n, q in enumerate(moduli):
        rest, held = residues[n], 1
        for digit, p in zip(digits, moduli, strict=False):
            rest = (rest - digit * (held % q)) % q
            held *= p
        digits.append(rest * pow(held, -1, q) % q if n else rest)
        product *= q
    # Which half a number lies in shows in its digits from the last on; what follows may wrap, since only 64 bits count.
    half, negative, decided = product // 2, np.zeros(residues[0].shape, bool), np.zeros(residues[0].shape, bool)
    for n in range(len(moduli) - 1, -1, -1):
        limit = half // math.prod(moduli[:n]) % moduli[n]
        negative |= ~decided & (digits[n] > limit)
        decided |= digits[n] != limit
    total, held = np.zeros(residues[0].shape, np.uint64), 1
    for digit, p in zip(digits, moduli, strict=True):
        total += digit.astype(np.uint64) * np.uint64(held % (1 << 64))
        held *= p
    total = np.where(negative, total - np.uint64(product % (1 << 64)), total)
    return total.view(np.int64)


def coded_multiply_tiles(a: MatrixFrame | TileFrame, b: MatrixFrame | TileFrame, plan: CodePlan, edge: int = EDGE, n: int | None = None, lost: tuple[int, ...] = (), domain: str = "complex", bound: int | None = None, lost_workers: tuple[int, ...] = ()) -> MatrixFrame:
    """Nonzero cells of the product; see ``tiles_product``."""
    return tiles_product(a, b, plan, edge, n, lost, domain, bound, lost_workers)[0].matrix()


def tiles_product(a: MatrixFrame | TileFrame, b: MatrixFrame | TileFrame, plan: CodePlan, edge: int = EDGE, n: int | None = None, lost: tuple[int, ...] = (), domain: str = "complex", bound: int | None = None, lost_workers: tuple[int, ...] = ()) -> tuple[TileFrame, JobReport]:
    """The product as tiles, from factors of either kind. Doubles by default; ``exact`` takes whole numbers and gives bigint.

    Losses are as in ``coded_multiply``. An exact product must fit into a bigint; a bound of it is found where none is given.
    """
    if a.cols != b.rows:
        raise ValueError("inner dimensions differ")
    if not (checked := check_plan(plan)).ok:
        raise ValueError("; ".join(checked.problems))
    if domain == "real" and plan.threshold > 12:
        raise ValueError("real nodes lose all digits beyond a dozen results; use the complex domain")
    total, arrived = arrived_tasks(plan, n, lost, lost_workers)
    tiling, moduli = Tiling.of(a, b, plan.grid, edge), exact_moduli(a, b, domain, bound)
    coded = [encode_stripes(m, plan, arrived, side, tiling, domain, n, moduli) for m, side in ((a, "a"), (b, "b"))]
    out = decode_stripes(multiply_tiles(*coded, tiling, domain, moduli), plan, arrived, tiling, domain, n, moduli)
    used = arrived[: plan.threshold] if plan.kind == "polynomial" else arrived
    if domain == "exact" and plan.kind == "polynomial" and tiling.counts[1] <= GROUP and plan.threshold <= SHORT_TERMS:
        out = replace(out, made=lambda use, schema: product_at_once(*coded, plan, arrived, tiling, n, moduli, use, schema))
    return trimmed(out, a.rows, b.cols), JobReport(plan.scheme, plan.threshold, total, tuple(used), moduli)


def exact_moduli(a, b, domain: str, bound: int | None) -> tuple[int, ...]:
    if domain != "exact":
        return ()
    if bound is None:
        bound = product_bound(*(m.matrix() if isinstance(m, TileFrame) else m for m in (a, b)))
    if bound >= 1 << 63:
        raise OverflowError("the product doesn't fit into a bigint; coded_multiply gives 38 digits")
    return primes_for(bound)


def trimmed(t: TileFrame, rows: int, cols: int) -> TileFrame:
    """The same tiles as a matrix of fewer rows and columns; tiles wholly beyond it are dropped, and they are zero."""
    inside = (F.col("tr") * t.height < rows) & (F.col("tc") * t.width < cols)
    return TileFrame(t.tiles.filter(inside), rows, cols, t.height, t.width, t.made)


def marks(ids: DataFrame, edge: int) -> tuple[np.ndarray, np.ndarray]:
    """Which tiles of ``edge`` rows have rows, in order, and which rows each has, at a bit a row."""

    def pack(key: tuple, table: pa.Table) -> pa.Table:
        bits = np.zeros(edge, bool)
        bits[table["at"].to_numpy()] = True
        return pa.table([pa.array([key[0].as_py()], pa.int32()), pa.array([np.packbits(bits).tobytes()], pa.binary())], names=["tile", "bits"])

    placed = ids.select(F.floor(F.col("row") / edge).cast("int").alias("tile"), (F.col("row") % edge).cast("int").alias("at"))
    found = placed.groupBy("tile").applyInArrow(pack, "tile int, bits binary").toArrow().sort_by("tile")
    bits = np.frombuffer(b"".join(v.as_py() for v in found["bits"]), np.uint8)
    return found["tile"].to_numpy(), bits.reshape(-1, -(-edge // 8))


def best_of_rows(t: TileFrame, row_ids: DataFrame, col_ids: DataFrame, k: int, step: int = 1) -> DataFrame:
    """(id, other, score, rank): the k largest entries of each row, of equal ones those of smaller columns, zeros included.

    ``row_ids`` (row) and ``col_ids`` (row) name the rows and columns that exist; a row stands for the id ``step`` times as
    large, and its entry in the column of that id doesn't count. Tiles that lie together give one list of k for each of their
    rows, so that what is shuffled for the ranks isn't the product; which rows exist is broadcast, at a bit each.
    """
    height, width = t.height, t.width
    spark = row_ids.sparkSession.sparkContext
    row_marks, col_marks = spark.broadcast(marks(row_ids, height)), spark.broadcast(marks(col_ids, width))
    low, none = np.iinfo(np.int64).min, np.iinfo(np.int64).max

    def there(marked, tile: int, edge: int) -> np.ndarray:
        tiles, bits = marked.value
        at = np.searchsorted(tiles, tile)
        return np.flatnonzero(np.unpackbits(bits[at], count=edge)) if at < len(tiles) and tiles[at] == tile else np.zeros(0, np.int64)

    def first(scores: np.ndarray, others: np.ndarray) -> tuple[np.ndarray, np.ndarray]:
        """The k best of each row, in order."""
        order = np.lexsort((others, ~scores), axis=1)[:, :k]
        return np.take_along_axis(scores, order, 1), np.take_along_axis(others, order, 1)

    def best(tiles: Iterable[tuple]) -> Iterator[pa.RecordBatch]:
        kept: dict[int, tuple] = {}

        def given() -> pa.RecordBatch:
            lists = {"tr": (pa.int32(), list(kept)), "seen": (pa.list_(pa.int32()), [v[3] for v in kept.values()])}
            lists |= {c: (pa.binary(), [v[n].tobytes() for v in kept.values()]) for n, c in ((2, "others"), (1, "scores"))}
            return pa.RecordBatch.from_arrays([pa.array(v, kind) for kind, v in lists.values()], names=list(lists))

        for tr, tc, tile in tiles:
            if tr not in kept:
                if len(kept) * height * k * 16 >= HELD:
                    yield given()
                    kept.clear()
                rows = there(row_marks, tr, height)
                kept[tr] = rows, np.full((len(rows), k), low), np.full((len(rows), k), none), []
            rows, scores, others, seen = kept[tr]
            seen.append(tc)
            cols = there(col_marks, tc, width)
            if not len(rows) or not len(cols):
                continue
            v = tile[np.ix_(rows, cols)] if len(rows) < height or len(cols) < width else tile.copy()
            own = (tr * height + rows) * step - tc * width
            at = np.minimum(np.searchsorted(cols, own), len(cols) - 1)
            same = np.flatnonzero(cols[at] == own)
            v[same, at[same]] = low
            # The largest of each row, and of equal ones the first, again and again while there is one that is kept.
            more, every = [], np.arange(len(rows))
            for _ in range(min(k, len(cols))):
                c = np.argmax(v, axis=1)
                top = v[every, c]
                if not ((top >= scores[:, -1]) & (top > low)).any():
                    break
                more.append((top, np.where(top > low, tc * width + cols[c], none)))
                v[every, c] = low
            if more:
                r = np.flatnonzero(more[0][0] >= scores[:, -1])
                scores[r], others[r] = first(*(np.column_stack([old[r], *(m[n][r] for m in more)]) for n, old in enumerate((scores, others))))
        yield given()

    def ranked(key: tuple, table: pa.Table) -> pa.Table:
        tr = key[0].as_py()
        rows = there(row_marks, tr, height)
        ids = (tr * height + rows) * step
        lists = table.filter(table["scores"].is_valid())
        read = lambda c: [np.frombuffer(v.as_buffer(), np.int64).reshape(len(rows), k) for v in lists[c]]
        # Tiles that nobody has seen are zero, and no more than k of their first columns count, beside the row's own.
        tiles, zeros = col_marks.value[0], []
        for tc in tiles[~np.isin(tiles, [c for v in lists["seen"].to_pylist() for c in v])]:
            zeros.extend(int(tc) * width + there(col_marks, tc, width))
            if len(zeros) > k:
                break
        zero = np.tile(np.array(zeros[: k + 1], np.int64), (len(rows), 1))
        own = zero == ids[:, None]
        scores, others = first(np.column_stack([*read("scores"), np.where(own, low, 0)]), np.column_stack([*read("others"), np.where(own, none, zero)]))
        r, place = np.nonzero(scores > low)
        return pa.table([pa.array(ids[r], pa.int64()), pa.array(others[r, place], pa.int64()), pa.array(scores[r, place], pa.int64()), pa.array(place + 1, pa.int32())], names=["id", "other", "score", "rank"])

    found = t.mapped(best, "tr int, seen array<int>, others binary, scores binary")
    every = row_ids.select(F.floor(F.col("row") / height).cast("int").alias("tr")).distinct().select("tr", *(F.lit(None).cast(kind).alias(c) for c, kind in (("seen", "array<int>"), ("others", "binary"), ("scores", "binary"))))
    return found.unionByName(every).groupBy("tr").applyInArrow(ranked, "id bigint, other bigint, score bigint, rank int")
