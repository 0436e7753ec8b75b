import zlib
from collections import defaultdict

from tessera.llm.sharding import ARCS, bounded_ring_shards, place


def shards(spark, rows, n=8, **kw):
    docs = spark.createDataFrame(rows, "doc_id bigint, text string").selectExpr("*", "1 as shard", "'x' as law")
    return bounded_ring_shards(docs, n, **kw).collect()


def check(got, rows, n):
    assert sorted((r.doc_id or -1, r.size, r.text_crc32) for r in got) == sorted((i or -1, len((t or "").encode()) + 1, zlib.crc32((t or "").encode())) for i, t in rows)
    slots = defaultdict(list)
    for r in got:
        slots[r.shard].append(r.slot)
    assert set(slots) <= set(range(n)) and all(sorted(v) == list(range(len(v))) for v in slots.values())


def test_sizes_are_near_equal_and_slots_gapless(spark):
    rows = [(i, f"text {i} " * (i % 50)) for i in range(4000)]
    got = shards(spark, rows)
    check(got, rows, 8)
    loads = defaultdict(int)
    for r in got:
        loads[r.shard] += r.size
    mean = sum(loads.values()) / 8
    assert max(loads.values()) <= 1.006 * mean and min(loads.values()) >= 0.96 * mean


def test_copies_share_a_shard_unless_they_fill_it(spark):
    rows = [(i, f"text {i // 3}") for i in range(3000)]
    by_text = defaultdict(set)
    texts = dict(rows)
    for r in shards(spark, rows):
        by_text[texts[r.doc_id]].add(r.shard)
    assert all(len(v) == 1 for v in by_text.values())
    hot = [(i, "the same text" if i % 3 == 0 else f"text number {i}") for i in range(6000)]
    got = shards(spark, hot)
    check(got, hot, 8)
    loads = defaultdict(int)
    for r in got:
        loads[r.shard] += r.size
    assert max(loads.values()) <= 1.03 * sum(loads.values()) / 8


def test_edges(spark):
    rows = [(1, None), (1, None), (2, ""), (None, "é"), (3, "x" * 100_000)]
    check(shards(spark, rows), rows, 8)
    check(shards(spark, rows, 1), rows, 1)
    assert shards(spark, []) == []


def test_more_shards_move_little():
    units = [(a, 0, 100 + a % 7) for a in range(ARCS)]
    before, after = place(units, 8)[0], place(units, 9)[0]
    moved = sum(before[k] != after[k] for k in before) / len(before)
    assert moved < 0.5


def test_against_a_walk_of_the_ring():
    """Every unit, the heaviest first, goes from its arc clockwise, node by node, to the first shard that it fits into."""
    import hashlib
    import random

    rng = random.Random(2)
    units = [(rng.randrange(ARCS), rng.randrange(3), rng.randrange(1, 4000)) for _ in range(3000)] + [(5, k, 90_000) for k in range(16)]
    units = list({u[:2]: u for u in units}.values())
    n, slack = 6, 0.01
    nodes = []
    for s in range(n):
        for v in range(64):
            nodes.append((int.from_bytes(hashlib.blake2b(f"{s}:{v}".encode(), digest_size=8).digest(), "big") * ARCS // (1 << 64), s))
    nodes.sort()
    loads, where, room = [0] * n, {}, (1 + slack) * sum(u[2] for u in units) / n
    for arc, sub, size in sorted(units, key=lambda u: (-u[2], u[0], u[1])):
        at = (arc + 7919 * sub) % ARCS
        walk = [s for a, s in nodes if a >= at] + [s for a, s in nodes if a < at]
        shard = next((s for s in walk if loads[s] + size <= room), None)
        if shard is None:
            shard = min(dict.fromkeys(walk), key=lambda s: loads[s])
        loads[shard] += size
        where[arc, sub] = shard
    assert place(units, n, slack) == (where, loads)


def test_nulls_are_empty_texts_and_ties_have_one_order(spark):
    rows = [(i, None if i % 2 else "") for i in range(300)] + [(7, f"same id {k % 5}") for k in range(4000)]
    got = [shards(spark, list(r), 4) for r in (rows, rows[::-1])]
    check(got[0], rows, 4)
    assert len({r.shard for r in got[0] if r.size == 1}) == 1
    key = lambda found: sorted((r.doc_id, r.size, r.text_crc32, r.shard, r.slot) for r in found)
    assert key(got[0]) == key(got[1])
