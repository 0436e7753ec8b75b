"""Near-duplicate documents by an LSH forest over MinHash signatures of word shingles.

Documents with equal word sequences are one from the start. Each tree sorts all others by a signature of its own; the
neighbours that share the longest prefix are candidates, so that in crowded regions only deep agreement counts and in
sparse ones a shallow prefix is enough. The sort is a range partitioning, which splits any region, and rows at the ends of
partitions meet in a second, small step. A sketch of all hashes drops candidates that can't reach the threshold, full sets
of shingles confirm the rest, and confirmed links become components. Members of crowds, where a row has more equals than
neighbours, are at last joined exactly with those of other components, on their rarest shingles.
"""

from __future__ import annotations

import bisect
import hashlib
from collections.abc import Iterator

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F
from pyspark.sql.window import Window

from tessera.llm.common import materialize, text_chunks
from tessera.llm.components import components

SHINGLE = 5
TREES, DEPTH = 16, 6
#: A document's candidates in a tree: so many next ones in its order, if their prefixes agree in one hash at least.
NEIGHBOURS = 4
#: Likely sources of each crowd that all its members are compared with.
HUBS = 3
THRESHOLD = 0.85
#: Parts among which the members of a crowd are dealt when its size and its hubs come to them.
SALTS = 16
#: Members of a crowd's shingle that a task joins with all others, about.
SALT_ROWS = 1000
#: One byte of each of the trees' hashes; a pair at the threshold falls below this share of equal bytes once in 10^7.
SKETCH_SHARE = 0.65
SPACE = np.zeros(256, bool)
SPACE[[0x20, *range(0x09, 0x0E)]] = True
ODD = np.uint64(0x9E3779B97F4A7C15)


def mix(x: np.ndarray) -> np.ndarray:
    """A bijection of 64-bit numbers that spreads all bits."""
    x = (x ^ (x >> np.uint64(30))) * np.uint64(0xBF58476D1CE4E5B9)
    x = (x ^ (x >> np.uint64(27))) * np.uint64(0x94D049BB133111EB)
    return x ^ (x >> np.uint64(31))


def powers(n: int, base: int) -> np.ndarray:
    """base ** 0 .. base ** (n - 1) modulo 2 ** 64."""
    out = np.ones(n, np.uint64)
    out[1:] = base
    return np.multiply.accumulate(out)


P = 0x5851F42D4C957F2D
P_INVERSE = pow(P, -1, 1 << 64)


def shingles(texts: list[str | None]) -> tuple[np.ndarray, np.ndarray, np.ndarray]:
    """Distinct shingle hashes of all texts, sorted within each; how many each text has; a 64-bit hash of its word sequence.

    A-Z count as lower case, words are what lies between ASCII white space, and a text of fewer words than a shingle has
    one shingle, of all of them.
    """
    parts = [(t or "").encode() + b" " for t in texts]
    data = np.frombuffer(b"".join(parts), np.uint8)
    data = np.where((data >= 65) & (data <= 90), data + 32, data).astype(np.uint8)
    space = SPACE[data]
    begins = np.flatnonzero(~space & np.concatenate([[True], space[:-1]])) if len(data) else np.zeros(0, np.int64)
    ends = np.flatnonzero(space & np.concatenate([[False], ~space[:-1]])) if len(data) else np.zeros(0, np.int64)
    sums = np.concatenate([np.zeros(1, np.uint64), np.cumsum((data.astype(np.uint64) + np.uint64(1)) * powers(len(data), P))])
    words = mix((sums[ends] - sums[begins]) * powers(len(data) + 1, P_INVERSE)[begins] + (ends - begins).astype(np.uint64) * ODD)
    stops = np.cumsum([len(p) for p in parts])
    counts = np.diff(np.concatenate([[0], np.searchsorted(begins, stops)]))
    offset = np.concatenate([[0], np.cumsum(counts)])
    owner = np.repeat(np.arange(len(texts)), counts)
    place = np.arange(len(words)) - offset[:-1][owner]
    whole = np.zeros(len(texts), np.uint64)
    np.add.at(whole, owner, mix(words + place.astype(np.uint64) * ODD))
    whole = mix(whole + counts.astype(np.uint64))
    # A shingle starts at a word that has enough others after it, or at the first word of a short text.
    width = np.minimum(counts, SHINGLE)
    starts = np.flatnonzero(place + width[owner] <= counts[owner])
    value = width[owner[starts]].astype(np.uint64)
    for k in range(SHINGLE):
        at = np.minimum(starts + k, len(words) - 1)
        value = np.where(k < width[owner[starts]], mix(value * ODD + words[at]), value)
    holder = owner[starts]
    order = np.lexsort((value, holder))
    value, holder = value[order], holder[order]
    if len(value):
        fresh = np.concatenate([[True], (value[1:] != value[:-1]) | (holder[1:] != holder[:-1])])
        value, holder = value[fresh], holder[fresh]
    return value, np.bincount(holder, minlength=len(texts)), whole


def signatures(value: np.ndarray, sizes: np.ndarray, trees: int, depth: int) -> np.ndarray:
    """(texts, trees * depth) MinHashes of the texts with shingles, in 32 bits."""
    held = np.flatnonzero(sizes)
    starts = np.concatenate([[0], np.cumsum(sizes[held])[:-1]])
    rng = np.random.default_rng(20)
    out = np.empty((len(held), trees * depth), np.uint32)
    high = (value >> np.uint64(32)).astype(np.uint32) ^ value.astype(np.uint32)
    for k in range(trees * depth):
        a, b = rng.integers(1, 1 << 32, 2, np.uint64) | np.uint64(1)
        h = high * np.uint32(a) + np.uint32(b)
        h ^= h >> np.uint32(15)
        h *= np.uint32(rng.integers(1, 1 << 32) | 1)
        h ^= h >> np.uint32(13)
        out[:, k] = np.minimum.reduceat(h, starts)
    return out


def sequence_digests(texts: list[str | None]) -> pa.Array:
    """128 bits of each text's word sequence, A-Z as lower case, by which equal sequences are told."""
    return pa.array([hashlib.blake2b(b" ".join((t or "").encode().lower().split()), digest_size=16).digest() for t in texts], pa.binary())


def prefixes(batches: Iterator[pa.RecordBatch], trees: int, depth: int) -> Iterator[pa.RecordBatch]:
    """id, number of shingles, digest of the word sequence, sketch and prefix of each tree (big-endian bytes)."""
    for batch in text_chunks(batches):
        texts = batch.column("text").to_pylist()
        value, sizes, _ = shingles(texts)
        sig = np.zeros((len(sizes), trees * depth), np.uint32)
        if len(value):
            sig[sizes > 0] = signatures(value, sizes, trees, depth)
        sketch = (sig & 255).astype(np.uint8)
        order = sig.astype(">u4").reshape(len(sizes), trees, depth)
        yield pa.RecordBatch.from_arrays(
            [batch.column("id"), pa.array(sizes, pa.int64()), sequence_digests(texts), pa.array([r.tobytes() for r in sketch], pa.binary()), pa.array([[x.tobytes() for x in r] for r in order], pa.list_(pa.binary()))],
            names=["id", "n_shingles", "whole", "sketch", "prefixes"],
        )


def shared(a: bytes, b: bytes) -> int:
    """How many leading hashes two prefixes share."""
    n = 0
    while n < len(a) and a[n : n + 4] == b[n : n + 4]:
        n += 4
    return n // 4


def neighbours(rows: list[tuple[int, bytes, int]], since: int = 0) -> Iterator[tuple[int, int]]:
    """Pairs of each row from ``since`` on with up to NEIGHBOURS rows before it in the same tree that share a prefix."""
    for i in range(since, len(rows)):
        tree, prefix, node = rows[i]
        for j in range(i - 1, max(-1, i - 1 - NEIGHBOURS), -1):
            if rows[j][0] != tree or not shared(prefix, rows[j][1]):
                break
            if rows[j][2] != node:
                yield min(node, rows[j][2]), max(node, rows[j][2])


class Runs:
    """Rows (tree, prefix, node, many) of a sorted partition that may be of crowds: those of runs of one prefix that are longer than
    a row has neighbours, and those of runs that touch an end of the partition, since they may go on beyond it."""

    def __init__(self):
        self.key, self.size, self.held, self.at_start, self.out = None, 0, [], True, []

    def add(self, rows: list[tuple[int, bytes, int, int]]) -> None:
        """Rows of one run, or more of the run that was last."""
        if self.key != rows[0][:2]:
            self.at_start = self.key is None
            self.key, self.size, self.held = rows[0][:2], 0, []
        self.size += len(rows)
        if self.at_start or self.size > NEIGHBOURS + 1:
            self.out += self.held + rows
            self.held = []
        else:
            self.held += rows

    def feed(self, rows: list[tuple[int, bytes, int, int]]) -> None:
        key = np.frombuffer(b"".join(r[1] for r in rows), np.uint8).reshape(len(rows), -1)
        tree = np.array([r[0] for r in rows])
        starts = np.concatenate([[0], np.flatnonzero((key[1:] != key[:-1]).any(1) | (tree[1:] != tree[:-1])) + 1, [len(rows)]])
        self.add(rows[: starts[1]])
        inner = starts[1:-1]
        for j in np.flatnonzero(np.diff(inner) > NEIGHBOURS + 1).tolist():
            self.out += rows[inner[j] : inner[j + 1]]
        if len(starts) > 2:
            self.add(rows[starts[-2] :])


def sorted_pairs(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
    """Candidate pairs of a sorted partition (side null), its first and last rows for the seams (side -1 and 1, node and order as a
    and b), and rows that may be of crowds (side 2, node and number of copies as a and b)."""
    from pyspark import TaskContext

    part, first, held, runs = TaskContext.get().partitionId(), [], [], Runs()
    names = ["a", "b", "part", "side", "tree", "prefix"]
    kinds = [pa.int64(), pa.int64(), pa.int32(), pa.int32(), pa.int32(), pa.binary()]

    def batch_of(rows: list[tuple]) -> pa.RecordBatch:
        return pa.RecordBatch.from_arrays([pa.array(c, k) for c, k in zip(zip(*rows, strict=True), kinds, strict=True)], names=names)

    for batch in batches:
        rows = list(zip(*(batch.column(c).to_pylist() for c in ("tree", "prefix", "node", "many")), strict=True))
        if not rows:
            continue
        runs.feed(rows)
        new = [r[:3] for r in rows]
        first += new[: NEIGHBOURS - len(first)] if len(first) < NEIGHBOURS else []
        pairs = set(neighbours(held + new, len(held)))
        held = (held + new)[-NEIGHBOURS:]
        if pairs:
            a, b = zip(*pairs, strict=True)
            yield pa.RecordBatch.from_arrays([pa.array(a, kinds[0]), pa.array(b, kinds[1]), *(pa.nulls(len(a), k) for k in kinds[2:])], names=names)
        if runs.out:
            yield batch_of([(n, m, part, 2, t, p) for t, p, n, m in runs.out])
            runs.out = []
    last = [(n, m, part, 2, t, p) for t, p, n, m in runs.held]
    last += [(n, i, part - 1, -1, t, p) for i, (t, p, n) in enumerate(first)] + [(n, i - len(held), part, 1, t, p) for i, (t, p, n) in enumerate(held)]
    if last:
        yield batch_of(last)


def seam_pairs(group):
    """Candidate pairs across one seam: last rows of a partition, then first rows of the next."""
    import pandas as pd

    before = group[group.side == 1].sort_values("b")
    after = group[group.side == -1].sort_values("b")
    rows = [(r.tree, r.prefix, r.a) for r in [*before.itertuples(), *after.itertuples()]]
    return pd.DataFrame(sorted(set(neighbours(rows, len(before)))), columns=["a", "b"]).astype("int64")


def crowd_members(rows: DataFrame) -> DataFrame:
    """tree, prefix, salt, node and weight (copies of all members) of the members of crowds, among rows that may be of crowds.

    More documents with one prefix than a row has neighbours are a crowd, and order within it says nothing.
    """
    crowds = rows.groupBy("tree", "prefix").agg(F.count(F.lit(1)).alias("size"), F.sum("many").alias("weight")).filter(F.col("size") > NEIGHBOURS + 1)
    salt = F.pmod(F.xxhash64("node"), F.lit(SALTS)).cast("int").alias("salt")
    return materialize(rows.select("*", salt).join(salted(crowds), ["tree", "prefix", "salt"]).select("tree", "prefix", "salt", "node", "weight"))


def salted(df: DataFrame) -> DataFrame:
    return df.withColumn("salt", F.explode(F.sequence(F.lit(0), F.lit(SALTS - 1))))


def hub_pairs(inside: DataFrame) -> DataFrame:
    """Pairs of every member of a crowd with the crowd's hubs.

    Near copies of one source agree with the source more than with each other, so those whose prefixes are the most common
    over all trees are the likely sources: HUBS of each crowd, found by grouped maxima, are paired with all its members.
    """
    known = inside.groupBy("node").agg(F.sum("weight").alias("common"))
    part = F.pmod(F.xxhash64(F.lit(1), "node"), F.lit(HUBS))
    # The best of each salt first, so that a crowd's maximum is never found in one task.
    best = lambda df, *by: df.groupBy("tree", "prefix", "part", *by).agg(F.max(F.struct("common", F.col("least").alias("least"))).alias("m"))
    hubs = best(inside.join(known, "node").select("*", part.alias("part"), (-F.col("node")).alias("least")), "salt")
    hubs = best(hubs.select("tree", "prefix", "part", "m.common", "m.least")).select("tree", "prefix", (-F.col("m.least")).alias("hub"))
    pairs = inside.join(salted(hubs), ["tree", "prefix", "salt"]).filter("node <> hub")
    return pairs.select(F.least("node", "hub").alias("a"), F.greatest("node", "hub").alias("b"))


def candidates(nodes: DataFrame) -> tuple[DataFrame, DataFrame]:
    """Distinct pairs (a < b) of ids that are neighbours in a tree or member and hub of a crowd, and the members of crowds;
    ``nodes`` has id, many (its copies) and prefixes."""
    rows = nodes.select(F.col("id").alias("node"), "many", F.posexplode("prefixes").alias("tree", "prefix"))
    n = max(1, int(rows.sparkSession.conf.get("spark.sql.shuffle.partitions")))
    ordered = rows.repartitionByRange(n, "tree", "prefix", "node").sortWithinPartitions("tree", "prefix", "node")
    found = materialize(ordered.mapInArrow(sorted_pairs, "a bigint, b bigint, part int, side int, tree int, prefix binary"))
    # A seam joins what ends one range with what begins the next that isn't empty; there are as many as ranges at most.
    ends = sorted(r.part for r in found.filter("side = 1").select("part").distinct().collect())
    before = {p: ends[bisect.bisect_right(ends, p) - 1] for p in range(-1, n) if bisect.bisect_right(ends, p)}
    seam = found.sparkSession.createDataFrame(list(before.items()), "part int, seam int")
    seams = found.filter("side in (-1, 1)").join(F.broadcast(seam), "part").select("a", "b", F.col("seam").alias("part"), "side", "tree", "prefix").groupBy("part").applyInPandas(seam_pairs, "a bigint, b bigint")
    inside = crowd_members(found.filter("side = 2").select("tree", "prefix", F.col("a").alias("node"), F.col("b").alias("many")))
    return found.filter("side is null").select("a", "b").unionAll(seams).unionAll(hub_pairs(inside)).distinct(), inside


def same_share(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
    """Pairs whose sketches agree in enough bytes."""
    for batch in batches:
        if batch.num_rows:
            x, y = (np.frombuffer(b"".join(batch.column(c).to_pylist()), np.uint8).reshape(batch.num_rows, -1) for c in ("x", "y"))
            keep = pa.array((x == y).mean(1) >= SKETCH_SHARE)
            yield pa.RecordBatch.from_arrays([batch.column("a").filter(keep), batch.column("b").filter(keep)], names=["a", "b"])


def confirmed(batches: Iterator[pa.RecordBatch], numerator: int, denominator: int) -> Iterator[pa.RecordBatch]:
    """Pairs whose full sets reach the threshold; s and t are their texts."""
    for batch in text_chunks(batches, "s"):
        sets = []
        for side in ("s", "t"):
            value, sizes, _ = shingles(batch.column(side).to_pylist())
            sets.append(np.split(value, np.cumsum(sizes)[:-1]))
        keep = []
        for x, y in zip(*sets, strict=True):
            common = len(np.intersect1d(x, y, assume_unique=True))
            keep.append(denominator * common >= numerator * (len(x) + len(y) - common) and common > 0)
        mask = pa.array(keep)
        yield pa.RecordBatch.from_arrays([batch.column("a").filter(mask), batch.column("b").filter(mask)], names=["a", "b"])


def shingle_sets(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
    for batch in text_chunks(batches):
        texts = batch.column("text").to_pylist()
        value, sizes, _ = shingles(texts)
        stops = np.concatenate([[0], np.cumsum(sizes)])
        lists = pa.ListArray.from_arrays(pa.array(stops, pa.int32()), pa.array(value.view(np.int64)))
        yield pa.RecordBatch.from_arrays([batch.column("id"), sequence_digests(texts), pa.array(sizes, pa.int64()), lists], names=["id", "whole", "size", "shingles"])


def crowd_pairs(texts: DataFrame, members: DataFrame, links: DataFrame, percent: int) -> DataFrame:
    """All pairs of crowd members in different components of ``links`` that can reach the threshold; ``texts`` has id and text.

    Two sets that reach it share one of so many rarest shingles of each, and the place of the first shared one bounds how
    much they can share at most. Shingles that no other member has come first and join nothing, so only their number counts.
    Shingles of very many members are joined in parts.
    """
    sets = texts.join(members, "id", "left_semi").mapInArrow(shingle_sets, "id bigint, whole binary, size bigint, shingles array<bigint>")
    sets = materialize(sets.filter("size > 0").dropDuplicates(["id", "whole"]).select(F.xxhash64("id", "whole").alias("doc"), "id", "size", "shingles"))
    single = sets.select("doc", "size", F.explode("shingles").alias("shingle"))
    held = single.groupBy("shingle").agg(F.count(F.lit(1)).alias("held")).filter("held > 1")
    doc = Window.partitionBy("doc")
    place = F.col("size") - F.count(F.lit(1)).over(doc) + F.row_number().over(doc.orderBy("held", "shingle"))
    rarest = single.join(held, "shingle").withColumn("place", place).filter(F.col("place") <= F.col("size") - F.floor((percent * F.col("size") + 99) / 100) + 1)
    owners = sets.select("doc", "id").join(components(links).withColumnRenamed("node", "id"), "id", "left").select("doc", "id", F.coalesce("component", "id").alias("component"))
    rarest = materialize(rarest.join(owners, "doc").select("id", "component", "size", "shingle", "place", F.ceil(F.col("held") / SALT_ROWS).cast("int").alias("parts")))
    x = rarest.withColumn("part", F.pmod(F.xxhash64("id"), F.col("parts")).cast("int")).alias("x")
    y = rarest.withColumn("part", F.explode(F.sequence(F.lit(0), F.col("parts") - 1))).alias("y")
    most = F.least(F.col("x.size") - F.col("x.place"), F.col("y.size") - F.col("y.place")) + 1
    sizes = F.col("x.size") + F.col("y.size")
    on = (F.col("x.shingle") == F.col("y.shingle")) & (F.col("x.part") == F.col("y.part")) & (F.col("x.id") < F.col("y.id")) & (F.col("x.component") != F.col("y.component"))
    return x.join(y, on & ((100 + percent) * most >= percent * sizes)).select(F.col("x.id").alias("a"), F.col("y.id").alias("b")).distinct()


def near_duplicates(docs: DataFrame, id_col: str = "doc_id", text_col: str = "text", percent: int = 85, trees: int = TREES, depth: int = DEPTH) -> DataFrame:
    """id, n_shingles, component_id and kept of every row.

    Links hold where 100 * intersection >= ``percent`` * union of the shingle sets. Null, empty and blank texts have no
    shingles and link with nothing. Ids are longs; rows that repeat an id share its component; a null id stays alone, with
    a null component. Other columns aren't read.
    """
    rows = docs.select(F.col(id_col).cast("long").alias("id"), F.col(text_col).alias("text"))
    known = materialize(rows.mapInArrow(lambda b: prefixes(b, trees, depth), "id bigint, n_shingles bigint, whole binary, sketch binary, prefixes array<binary>"))
    # Equal word sequences first: each is represented by its least id.
    real = known.filter("n_shingles > 0 and id is not null")
    firsts = real.groupBy("whole", "n_shingles").agg(F.min("id").alias("first"), F.count(F.lit(1)).alias("many"))
    # Copies of one text may be a third of all rows, so their first one comes to each part of them.
    repeated = firsts.filter("many > 1").withColumn("salt", F.explode(F.sequence(F.lit(0), F.lit(SALTS - 1))))
    salted = real.select("id", "whole", "n_shingles", F.pmod(F.xxhash64("id"), F.lit(SALTS)).cast("int").alias("salt"))
    copies = salted.join(repeated, ["whole", "n_shingles", "salt"]).filter("id <> first").select(F.col("first").alias("a"), F.col("id").alias("b"))
    one = firsts.select(F.col("first").alias("id"), "whole", "n_shingles", "many").join(real, ["id", "whole", "n_shingles"]).dropDuplicates(["id", "whole", "n_shingles"])
    one = materialize(one.select("id", "many", "sketch", "prefixes"))
    sketch = one.select("id", "sketch")

    def likely(pairs: DataFrame) -> DataFrame:
        pairs = pairs.join(sketch.select(F.col("id").alias("a"), F.col("sketch").alias("x")), "a").join(sketch.select(F.col("id").alias("b"), F.col("sketch").alias("y")), "b")
        return materialize(pairs.select("a", "b", "x", "y").mapInArrow(same_share, "a bigint, b bigint"))

    def linked(pairs: DataFrame) -> DataFrame:
        both = pairs.join(texts.select(F.col("id").alias("a"), F.col("text").alias("s")), "a").join(texts.select(F.col("id").alias("b"), F.col("text").alias("t")), "b")
        return materialize(both.select("a", "b", "s", "t").mapInArrow(lambda b: confirmed(b, percent, 100), "a bigint, b bigint"))

    pairs, inside = candidates(one)
    pairs, crowded = likely(pairs), inside.select(F.col("node").alias("id")).distinct()
    # Texts move once, and only those of candidates and of crowds.
    needed = pairs.select(F.col("a").alias("id")).unionAll(pairs.select(F.col("b").alias("id"))).unionAll(crowded).distinct()
    texts = materialize(rows.join(needed, "id", "left_semi"))
    links = linked(pairs)
    links = links.unionAll(linked(likely(crowd_pairs(texts, crowded, links, percent))))
    members = components(links.unionAll(copies))
    out = known.select("id", "n_shingles").join(members.withColumnRenamed("node", "id"), "id", "left")
    component = F.coalesce("component", "id")
    return out.select(F.col("id").alias(id_col), "n_shingles", component.alias("component_id"), component.eqNullSafe(F.col("id")).alias("kept"))
