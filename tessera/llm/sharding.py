"""Sharding by a consistent-hash ring with virtual nodes and bounded loads.

The ring is cut into a fixed number of arcs. A text's hash names its arc, so equal texts meet in one arc, and counts and
bytes by arc (a bounded table) are all that the driver sees. It places arcs, the heavy ones first: each goes clockwise
from its place on the ring to the first shard that it fits into. An arc larger than half a shard is split by document, so
that a group of copies of any size spreads. Slots come from running counts of arcs and a rank within small cells of them.
"""

from __future__ import annotations

import bisect
import hashlib
import math

from pyspark.sql import DataFrame
from pyspark.sql import functions as F
from pyspark.sql.window import Window

#: Arcs of the ring: what the driver collects and broadcasts is in proportion to it, whatever the input's size.
ARC_BITS = 14
ARCS = 1 << ARC_BITS
VIRTUAL_NODES = 64
#: How far above the mean a shard may fill.
SLACK = 0.005
#: Rows of a cell that is ranked in one task, at least; cells grow beyond that only with the corpus / ARCS.
CELL_ROWS = 1_000


def ring(n_shards: int, virtual_nodes: int = VIRTUAL_NODES) -> list[tuple[int, int]]:
    """(arc, shard) of every virtual node, clockwise."""
    place = lambda s, v: int.from_bytes(hashlib.blake2b(f"{s}:{v}".encode(), digest_size=8).digest(), "big")
    return sorted((place(s, v) >> (64 - ARC_BITS), s) for s in range(n_shards) for v in range(virtual_nodes))


def clockwise(nodes: list[tuple[int, int]], n_shards: int) -> list[list[int]]:
    """For each virtual node, all shards in the order in which they follow on the ring."""
    orders = []
    for k in range(len(nodes)):
        seen: dict[int, None] = {}
        for step in range(len(nodes)):
            seen.setdefault(nodes[(k + step) % len(nodes)][1])
            if len(seen) == n_shards:
                break
        orders.append(list(seen))
    return orders


def place(units: list[tuple[int, int, int]], n_shards: int, slack: float = SLACK, virtual_nodes: int = VIRTUAL_NODES) -> tuple[dict[tuple[int, int], int], list[int]]:
    """Shard of each unit (arc, sub, bytes), and the shards' loads. Without room anywhere, the least loaded shard takes it."""
    nodes = ring(n_shards, virtual_nodes)
    orders, starts = clockwise(nodes, n_shards), [a for a, _ in nodes]
    room = (1 + slack) * sum(u[2] for u in units) / n_shards
    loads, shard_of = [0] * n_shards, {}
    for arc, sub, size in sorted(units, key=lambda u: (-u[2], u[0], u[1])):
        at = (arc + 7919 * sub) % ARCS
        order = orders[bisect.bisect_left(starts, at) % len(nodes)]
        shard = next((s for s in order if loads[s] + size <= room), None)
        if shard is None:
            shard = min(order, key=lambda s: loads[s])
        loads[shard] += size
        shard_of[arc, sub] = shard
    return shard_of, loads


def bounded_ring_shards(docs: DataFrame, n_shards: int = 8, slack: float = SLACK, virtual_nodes: int = VIRTUAL_NODES) -> DataFrame:
    """doc_id, size, text_crc32, law, shard, slot and grown_shard of every row.

    Law ``bytes``: sizes near equal (within ``slack`` above the mean, if no single text is larger than that leaves room
    for). Equal texts share a shard unless they fill more than half of one. A null text counts as the empty one; repeated rows get slots of their own; an empty table gives an empty result; other columns aren't read.
    """
    spark = docs.sparkSession
    if n_shards < 1:
        raise ValueError("at least one shard")
    text = F.coalesce("text", F.lit(""))
    rows = docs.select("doc_id", (F.octet_length(text) + 1).cast("long").alias("size"), F.crc32(text.cast("binary")).alias("text_crc32"), F.xxhash64(text).alias("hash"))
    rows = rows.withColumn("arc", F.shiftrightunsigned("hash", 64 - ARC_BITS).cast("int"))
    totals = [F.count(F.lit(1)).alias("rows"), F.sum("size").alias("bytes")]
    by_arc = {r.arc: (r.rows, r.bytes) for r in rows.groupBy("arc").agg(*totals).collect()}
    all_rows, all_bytes = (sum(v[k] for v in by_arc.values()) for k in (0, 1))
    cell_rows, half = max(CELL_ROWS, 4 * all_rows / ARCS), all_bytes / n_shards / 2
    subs = {a: max(math.ceil(n / cell_rows), math.ceil(16 * b / half) if b > half else 1) for a, (n, b) in by_arc.items()}
    split = [(a, n) for a, n in subs.items() if n > 1]
    rows = rows.join(F.broadcast(spark.createDataFrame(split, "arc int, subs int")), "arc", "left") if split else rows.withColumn("subs", F.lit(1))
    rows = rows.withColumn("sub", F.pmod(F.xxhash64("doc_id"), F.coalesce("subs", F.lit(1))).cast("int"))
    cells = {(a, 0): v for a, v in by_arc.items() if subs[a] == 1}
    if split:
        cells |= {(r.arc, r.sub): (r.rows, r.bytes) for r in rows.filter(F.col("subs") > 1).groupBy("arc", "sub").agg(*totals).collect()}
    apart = {a for a, (_, b) in by_arc.items() if b > half}
    units = [(a, 0, b) for a, (_, b) in by_arc.items() if a not in apart] + [(a, s, b) for (a, s), (_, b) in cells.items() if a in apart]
    shard_of, _ = place(units, n_shards, slack, virtual_nodes)
    bases, placed = [0] * n_shards, []
    for (a, s), (n, _) in sorted(cells.items()):
        shard = shard_of[a, s if a in apart else 0]
        placed.append((a, s, shard, bases[shard]))
        bases[shard] += n
    where = F.broadcast(spark.createDataFrame(placed, "arc int, sub int, shard int, base long"))
    # Rows that tie on all of these are equal in every column that comes out.
    rank = F.row_number().over(Window.partitionBy("arc", "sub").orderBy("doc_id", "size", "text_crc32", "hash"))
    return rows.join(where, ["arc", "sub"]).select(
        "doc_id", "size", "text_crc32", F.lit("bytes").alias("law"), "shard", (F.col("base") + rank - 1).alias("slot"), F.lit(None).cast("int").alias("grown_shard")
    )
