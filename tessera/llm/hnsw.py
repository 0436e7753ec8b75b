"""Near-duplicate vectors by hierarchical navigable small-world graphs, one for each shard.

A graph is built in batches: a batch searches the graph so far, its rows also see each other, and neighbours are chosen so
that no two lie closer to each other than to the row. Every pair of shards meets once, the vectors of one as queries of the
other, and every vector queries its own: a shard's graph comes to a task first, then the queries of a group stream past it in blocks, so graphs travel once for as many queries as twice a shard holds. A
search walks down the layers with a beam, then follows links from every hit to further hits; a query that meets a crowd is
compared with the whole shard instead. Sampled queries of a block are compared with a full scan, and the beam is doubled
until they agree; queries inside crowds and others are judged apart, each by its own recall, self-hits left out. Where the
widest beam fails, or too few sampled queries link with anything to tell, the block is scanned against the shard in full.
Cosines are checked in double precision; hits are counted query by query, never listed, and each block returns a spanning
forest of its links for the components.
"""

from __future__ import annotations

import math
import pickle
from collections.abc import Iterator

import numpy as np
import pandas as pd
import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from tessera.llm.common import materialize
from tessera.llm.components import components

LINKS, LINKS_BASE = 16, 32
BUILD_BEAM = 48
FIRST_BEAM, LAST_BEAM = 16, 128
BATCH = 1024
#: Vectors of a shard, about; more shards are used beyond that, and MIN_SHARDS in any case.
SHARD_ROWS, MIN_SHARDS = 250_000, 4
#: Vectors of a block of queries, and groups of queries, in shards.
BLOCK_ROWS, GROUP_SHARDS = 8192, 2
#: Bytes of a graph that travel in a row.
CHUNK_BYTES = 8_000_000
#: Queries times vectors that a search marks as seen at a time, which bounds its memory.
SEEN_CELLS = 32_000_000
#: Queries of each shard and block that a full scan audits at first, and the mean recall of a query that they must reach.
AUDIT_ROWS, AUDIT_RECALL = 512, 0.99
#: A query with more links than CROWD is judged among those of crowds; of the others so many with links are needed to judge.
CROWD, EVIDENCE = 64, 20
#: A query with more hits than this share of a shard is scanned, which is faster than to follow their links.
SCAN_SHARE = 1 / 256
#: Rows whose links a step of a beam follows, pairs that are multiplied at a time, and what single precision may be off by.
STEP, PAIRS, SLACK = 4, 16384, 1e-5
#: Products that a scan holds at a time.
SCAN_CELLS = 8_000_000


def dots(x: np.ndarray, ids: np.ndarray, q: np.ndarray) -> np.ndarray:
    """(rows, k) products of q's rows with the rows of x that ids names; -2 for id -1."""
    s = np.matmul(x[ids], q[:, :, None])[:, :, 0]
    s[ids < 0] = -2
    return s


def pairs(x: np.ndarray, ids: np.ndarray, q: np.ndarray, rows: np.ndarray) -> np.ndarray:
    """Products of x's rows with q's, one for each pair."""
    return np.concatenate([np.einsum("ij,ij->i", q[rows[at : at + PAIRS]], x[ids[at : at + PAIRS]]) for at in range(0, max(1, len(ids)), PAIRS)])


class Graph:
    """Layers of fixed-width neighbour tables over unit vectors; -1 fills a row."""

    def __init__(self, x: np.ndarray, seed: int = 1):
        self.x = np.ascontiguousarray(x)
        self.way = self.x.astype(np.float32)
        n = len(x)
        level = np.minimum((-np.log(1 - np.random.default_rng(seed).random(n)) / math.log(16)).astype(int), 4)
        self.layers: list[tuple[np.ndarray, np.ndarray]] = []
        for at in range(level.max() if n else 0, -1, -1):
            self.build(np.flatnonzero(level >= at), LINKS if at else LINKS_BASE)

    def build(self, members: np.ndarray, width: int) -> None:
        table = np.full((len(self.x), width), -1, np.int32)
        self.layers.append((members, table))
        placed = 0
        while placed < len(members):
            new = members[placed : placed + min(BATCH, max(64, placed))]
            q = self.way[new]
            inner = q @ q.T
            np.fill_diagonal(inner, -2)
            k = min(BUILD_BEAM, len(new))
            mine = np.argpartition(-inner, k - 1, axis=1)[:, :k]
            ids, sims = new[mine], np.take_along_axis(inner, mine, 1)
            if placed:
                enter = self.descend(q, len(self.layers) - 1, members[:placed])
                found, fsims = self.beam(q, enter, BUILD_BEAM, table)
                ids, sims = np.hstack([ids, found]), np.hstack([sims, fsims])
            ids[sims <= -1.5] = -1
            chosen = self.diverse(ids, sims, width // 2)
            table[new, : width // 2] = chosen
            self.link_back(new, chosen, table, width)
            placed += len(new)

    def diverse(self, ids: np.ndarray, sims: np.ndarray, width: int) -> np.ndarray:
        """Of each row's candidates, nearest first, those that lie nearer to the row than to any chosen before; then the nearest of the rest."""
        order = np.argsort(-sims, axis=1, kind="stable")
        ids, sims = np.take_along_axis(ids, order, 1), np.take_along_axis(sims, order, 1)
        v = self.way[ids]
        between = np.matmul(v, v.transpose(0, 2, 1))
        rows, k = ids.shape
        nearest, count, rank = np.full((rows, k), -2.0, np.float32), np.zeros(rows, int), np.full((rows, k), k * 2.0)
        # Of equal candidates the first one counts.
        by_id = np.argsort(ids, axis=1, kind="stable")
        told = np.take_along_axis(ids, by_id, 1)
        new = told >= 0
        new[:, 1:] &= told[:, 1:] != told[:, :-1]
        first = np.empty_like(new)
        np.put_along_axis(first, by_id, new, 1)
        for c in range(k):
            fresh = first[:, c]
            good = fresh & (nearest[:, c] <= sims[:, c]) & (count < width)
            rank[good, c] = c
            rank[fresh & ~good, c] = k + c
            count += good
            np.maximum(nearest, between[:, :, c], out=nearest, where=good[:, None])
        pick = np.argsort(rank, axis=1, kind="stable")[:, :width]
        out = np.where(np.take_along_axis(rank, pick, 1) < 2 * k, np.take_along_axis(ids, pick, 1), -1)
        return np.pad(out, ((0, 0), (0, max(0, width - out.shape[1]))), constant_values=-1).astype(np.int32)

    def link_back(self, new: np.ndarray, chosen: np.ndarray, table: np.ndarray, width: int) -> None:
        """The reverse of new links; a full row is chosen anew from its old and new links."""
        source, target = np.repeat(new, chosen.shape[1]), chosen.ravel()
        source, target = source[target >= 0], target[target >= 0]
        order = np.argsort(target, kind="stable")
        source, target = source[order], target[order]
        rows, starts, counts = np.unique(target, return_index=True, return_counts=True)
        # A row takes its nearest new links if very many come at once, so that memory stays in proportion to the batch.
        rank = np.arange(len(target)) - np.repeat(starts, counts)
        most = min(counts.max(initial=0), 4 * width)
        if counts.max(initial=0) > most:
            sims = np.einsum("ij,ij->i", self.way[source], self.way[target])
            order = np.lexsort((-sims, target))
            source, target = source[order], target[order]
        incoming = np.full((len(rows), most), -1, np.int32)
        keep = rank < most
        incoming[np.repeat(np.arange(len(rows)), counts)[keep], rank[keep]] = source[keep]
        for at in range(0, len(rows), 1024):
            some = rows[at : at + 1024]
            ids = np.hstack([table[some], incoming[at : at + 1024]])
            table[some] = self.diverse(ids, dots(self.way, ids, self.way[some]), width)

    def descend(self, q: np.ndarray, below: int, fallback: np.ndarray | None = None) -> np.ndarray:
        """An entry to layer ``below`` for each query, by greedy steps on those above."""
        if not below:
            members = self.layers[0][0] if fallback is None else fallback
            return np.full(len(q), members[0])
        at = np.full(len(q), self.layers[0][0][0])
        for _, table in self.layers[:below]:
            ids, _ = self.beam(q, at, 1, table)
            at = ids[:, 0]
        return at

    def beam(self, q: np.ndarray, enter: np.ndarray, width: int, table: np.ndarray) -> tuple[np.ndarray, np.ndarray]:
        """The best ``width`` rows that a beam search meets for each query, with their products; id -1 and -2 where fewer.

        A step follows the links of the best STEP rows at once. Products are of single precision here.
        """
        n, q, several = len(q), q.astype(np.float32, copy=False), min(STEP, width)
        seen = np.zeros((n, (len(self.x) + 7) // 8), np.uint8)
        ids, sims, done = np.full((n, width), -1, np.int64), np.full((n, width), -2, np.float32), np.ones((n, width), bool)
        ids[:, 0], sims[:, 0], done[:, 0] = enter, np.einsum("ij,ij->i", q, self.way[enter]), False
        row = np.arange(n)
        seen[row, enter >> 3] |= (1 << (enter & 7)).astype(np.uint8)
        active = row
        while len(active):
            open_sims = np.where(done[active], np.float32(-3), sims[active])
            best = np.argpartition(-open_sims, several - 1, axis=1)[:, :several]
            live = np.take_along_axis(open_sims, best, 1) > -1.9
            some = live.any(1)
            active, best, live = active[some], best[some], live[some]
            if not len(active):
                break
            at = active[:, None]
            done[at, best] |= live
            near = np.where(live[:, :, None], table[ids[at, best]], -1).reshape(len(active), -1).astype(np.int64)
            known = (seen[at, near >> 3] >> (near & 7).astype(np.uint8)) & 1
            near[known.astype(bool)] = -1
            if several > 1:
                # A row that several lead to comes once.
                near.sort(axis=1)
                near[:, 1:][near[:, 1:] == near[:, :-1]] = -1
            r, c = np.nonzero(near >= 0)
            fresh = near[r, c]
            np.bitwise_or.at(seen, (active[r], fresh >> 3), (1 << (fresh & 7)).astype(np.uint8))
            s = np.full(near.shape, -2, np.float32)
            s[r, c] = pairs(self.way, fresh, q, active[r])
            all_ids, all_sims, all_done = np.hstack([ids[active], near]), np.hstack([sims[active], s]), np.hstack([done[active], near < 0])
            top = np.argpartition(-all_sims, width - 1, axis=1)[:, :width]
            ids[active], sims[active], done[active] = (np.take_along_axis(a, top, 1) for a in (all_ids, all_sims, all_done))
        return ids, sims

    def within(self, q: np.ndarray, least: float, width: int) -> np.ndarray:
        """(queries, rows) whether a row was found with a product of ``least`` or more; of few queries at a time."""
        enter = self.descend(q, len(self.layers) - 1)
        _, table = self.layers[-1]
        ids, sims = self.beam(q, enter, width, table)
        near = np.zeros((len(q), len(self.x)), bool)
        seen = np.zeros_like(near)
        r, c = np.nonzero(ids >= 0)
        seen[r, ids[r, c]] = True
        r, c = np.nonzero(sims >= least - SLACK)
        rows, at = r, ids[r, c]
        hit = pairs(self.x, at, q, rows) >= least
        rows, at = rows[hit], at[hit]
        near[rows, at] = True
        many, found = max(CROWD, int(SCAN_SHARE * len(self.x))), np.bincount(rows, minlength=len(q))
        while len(rows):
            fresh_r, fresh_a = [], []
            for i in range(0, len(rows), 65536):
                to = table[at[i : i + 65536]]
                r, to = np.repeat(rows[i : i + 65536], to.shape[1]), to.ravel().astype(np.int64)
                ok = to >= 0
                r, to = r[ok], to[ok]
                ok = ~seen[r, to]
                pair = np.unique(r[ok] * len(self.x) + to[ok])
                r, to = pair // len(self.x), pair % len(self.x)
                seen[r, to] = True
                hit = pairs(self.x, to, q, r) >= least
                fresh_r.append(r[hit])
                fresh_a.append(to[hit])
            rows, at = np.concatenate(fresh_r), np.concatenate(fresh_a)
            near[rows, at] = True
            found += np.bincount(rows, minlength=len(q))
            crowded = np.flatnonzero(found > many)
            if len(crowded):
                near[crowded] = self.scan(q[crowded], least)
                found[crowded] = -len(self.x)
                follow = found[rows] >= 0
                rows, at = rows[follow], at[follow]
        return near

    def scan(self, q: np.ndarray, least: float) -> np.ndarray:
        """(queries, rows) whether the product reaches ``least``, by all products; of few queries at a time."""
        return q @ self.x.T >= least

    def pack(self, ids: np.ndarray, weights: np.ndarray, keys: np.ndarray) -> list[bytes]:
        """The graph with its rows' ids, weights and keys, in pieces."""
        whole = pickle.dumps((self.x, self.layers, ids, weights, keys), protocol=5)
        return [whole[i : i + CHUNK_BYTES] for i in range(0, len(whole), CHUNK_BYTES)]

    @classmethod
    def unpack(cls, parts: list[bytes]) -> tuple[Graph, np.ndarray, np.ndarray, np.ndarray]:
        g = cls.__new__(cls)
        g.x, g.layers, ids, weights, keys = pickle.loads(b"".join(parts))
        g.way = g.x.astype(np.float32)
        return g, ids, weights, keys


class Tally:
    """Hits of a block's queries as they are found: how much each counts, and which rows and queries hang together."""

    def __init__(self, n_queries: int, weights: np.ndarray, back: np.ndarray | None = None):
        self.n, self.weights, self.n_rows = np.zeros(n_queries, np.int64), weights, len(weights)
        #: For how many a query counts with the rows that it hits, and what they have been given so.
        self.back, self.given = back, np.zeros(len(weights), np.int64)
        #: Rows of the shard first, then queries; a label is a smaller node of the same component, or the node itself.
        self.label = np.arange(len(weights) + n_queries)

    def roots(self, nodes: np.ndarray) -> np.ndarray:
        at = self.label[nodes]
        while not np.array_equal(up := self.label[at], at):
            at = up
        return at

    def add(self, query: int, rows: np.ndarray) -> None:
        self.n[query] = self.weights[rows].sum()
        if self.back is not None:
            self.given[rows] += self.back[query]
        if len(rows):
            nodes = np.append(rows, self.n_rows + query)
            roots = self.roots(nodes)
            low = roots.min()
            self.label[roots] = low
            self.label[nodes] = low

    def links(self, ids: np.ndarray, queries: np.ndarray) -> tuple[np.ndarray, np.ndarray]:
        """A spanning forest as pairs of ids."""
        nodes = np.arange(len(self.label))
        roots = self.roots(nodes)
        away = roots != nodes
        names = np.concatenate([ids, queries])
        return names[nodes[away]], names[roots[away]]


def sampled_truth(graph: Graph, q: np.ndarray, least: float, own: np.ndarray) -> tuple[np.ndarray, np.ndarray] | None:
    """Sampled queries and their (queries, rows) hits without the own ones; None if no sample short of all tells enough."""
    size = min(AUDIT_ROWS, len(q))
    while True:
        sample = np.unique(np.linspace(0, len(q) - 1, size).astype(int))
        if len(sample) == len(q):
            return None
        step = max(1, SCAN_CELLS // max(1, len(graph.x)))
        truth = np.concatenate([graph.scan(q[sample[at : at + step]], least) for at in range(0, len(sample), step)])
        mine = own[sample] >= 0
        truth[np.flatnonzero(mine), own[sample][mine]] = False
        links = truth.sum(1)
        if ((links > 0) & (links <= CROWD)).sum() >= EVIDENCE:
            return sample, truth
        size = min(4 * size, len(q))


def search_block(graph: Graph, q: np.ndarray, least: float, own: np.ndarray | None = None, weights: np.ndarray | None = None, back: np.ndarray | None = None) -> tuple[Tally, int, float]:
    """The tally of a block's hits, the width of the beam (0 for a full scan), and the recall that its audit found.

    ``own`` is each query's own row, or -1: a hit in any case, and never judged. ``weights`` say for how many each row counts,
    and ``back`` for how many a query does with the rows that it hits.
    """
    own = np.full(len(q), -1) if own is None else own
    tally = Tally(len(q), np.ones(len(graph.x), np.int64) if weights is None else weights, back)
    audit, width, recall = sampled_truth(graph, q, least, own), 0, 1.0
    step = max(1, min(1024, SEEN_CELLS // max(1, len(graph.x))))
    if audit is not None:
        sample, truth = audit
        links, width = truth.sum(1), FIRST_BEAM
        groups = [g for g in ((links > 0) & (links <= CROWD), links > CROWD) if g.any()]
        while True:
            got = np.concatenate([(graph.within(q[sample[at : at + step]], least, width) & truth[at : at + step]).sum(1) for at in range(0, len(sample), step)]) / np.maximum(links, 1)
            recall = min(float(got[g].mean()) for g in groups)
            if recall >= AUDIT_RECALL:
                # One step beyond what the sample needed, since it is small.
                width = min(2 * width, LAST_BEAM)
                break
            if width >= LAST_BEAM:
                width, recall = 0, 1.0
                break
            width *= 2
    if not width:
        step = max(1, min(1024, SCAN_CELLS // max(1, len(graph.x))))
    for at in range(0, len(q), step):
        some = q[at : at + step]
        near = graph.within(some, least, width) if width else graph.scan(some, least)
        mine = np.flatnonzero(own[at : at + step] >= 0)
        near[mine, own[at : at + step][mine]] = True
        for k in range(len(some)):
            tally.add(at + k, np.flatnonzero(near[k]))
    return tally, width, recall


def embedding_links(vectors: DataFrame, id_col: str = "vec_id", vec_col: str = "embedding", least: float = 0.9) -> DataFrame:
    """id, n_links, component_id, kept and audit_recall of every row.

    ``audit_recall`` is the least recall that the audits of the row's searches found, 1 for full scans, and null for a row
    that links with nothing by its kind.

    Rows link if their cosine is ``least`` or more. A vector that is null, empty or zero, or holds a null or a value that
    isn't finite, links with nothing, and neither does a row of null id; vectors of another length than most have a graph
    of their own. Rows of equal vectors are searched for once and count with their number. Ids are longs.
    """
    spark = vectors.sparkSession
    rows = vectors.select(F.col(id_col).cast("long").alias("id"), F.col(vec_col).cast("array<double>").alias("v"))
    good = F.col("v").isNotNull() & F.forall("v", lambda x: x.isNotNull() & ~F.isnan(x) & (F.abs(x) < float("inf"))) & F.exists("v", lambda x: x != 0)
    rows = materialize(rows.withColumn("good", F.coalesce(good, F.lit(False)) & F.col("id").isNotNull()))
    # The least id stands for equal vectors.
    groups = rows.filter("good").groupBy("v").agg(F.min("id").alias("id"), F.count(F.lit(1)).alias("many"))
    groups = materialize(groups.select("*", F.size("v").alias("dim"), F.xxhash64("v").alias("key")))
    sizes = groups.groupBy("dim").count().orderBy("dim").collect()
    hits = None
    for dim, count in [(r.dim, r["count"]) for r in sizes]:
        found = search_all(groups.filter(F.col("dim") == dim), dim, count, least)
        hits = found if hits is None else hits.unionAll(found)
    if hits is None:
        hits = spark.createDataFrame([], "id bigint, key bigint, n bigint, other bigint, recall double")
    hits = materialize(hits)
    links = hits.filter("other is not null").select(F.col("id").alias("a"), F.col("other").alias("b"))
    counts = hits.filter("n is not null").groupBy(F.col("id").alias("first"), "key").agg(F.greatest(F.sum("n") - 1, F.lit(0)).alias("n_links"), F.min("recall").alias("audit_recall"))
    members = components(links).withColumnRenamed("node", "first")
    firsts = groups.select(F.col("id").alias("first"), "key", "v").join(counts, ["first", "key"], "left").join(members, "first", "left")
    firsts = firsts.select("v", F.lit(True).alias("good"), "first", "n_links", "audit_recall", F.coalesce("component", "first").alias("component"))
    out = rows.join(firsts, ["v", "good"], "left")
    component = F.coalesce("component", "id")
    return out.select(F.col("id").alias(id_col), F.coalesce("n_links", F.lit(0)).cast("long").alias("n_links"), component.alias("component_id"), component.eqNullSafe(F.col("id")).alias("kept"), "audit_recall")


def unit(v: np.ndarray) -> np.ndarray:
    v = v / np.abs(v).max(1, keepdims=True)
    return v / np.sqrt(np.einsum("ij,ij->i", v, v))[:, None]


def asked(rows: DataFrame, shards: int) -> DataFrame:
    """Each row of a ``shard`` as often as there are shards that it asks, with a ``step`` from its own to that one.

    Shards lie in a circle, and a row asks those within half of it; of two that lie opposite each other the first half asks.
    """
    reach = F.when(F.lit(shards % 2 == 0) & (F.col("shard") >= shards // 2), shards // 2 - 1).otherwise(shards // 2)
    return rows.withColumn("step", F.explode(F.sequence(F.lit(0), reach)))


def search_all(groups: DataFrame, dim: int, count: int, least: float) -> DataFrame:
    """Of each vector and shard the number of rows found (n) and the audit's recall, and links of a spanning forest (other).

    Of two shards the vectors of one query the other, and a hit counts with both of its vectors, so that queries travel to
    their own shard and to half of the others. Graphs travel once for each group of queries, of GROUP_SHARDS times a shard's
    rows at most, so they add a bounded share to that.
    """
    shards = max(MIN_SHARDS, math.ceil(count / SHARD_ROWS))
    parts = max(1, math.ceil(count / max(BLOCK_ROWS, GROUP_SHARDS * count / shards)))
    # By hash, so that a group is a sample of all, and so are the first blocks of a group.
    groups = groups.select("id", "key", "many", "v", F.pmod(F.xxhash64("id"), F.lit(shards)).cast("int").alias("shard"), F.pmod(F.xxhash64(F.lit(1), "id"), F.lit(parts)).cast("int").alias("part"))

    def build(pdf: pd.DataFrame) -> pd.DataFrame:
        pdf = pdf.sort_values("id", kind="stable")
        packed = Graph(unit(np.array(pdf.v.to_list()).reshape(-1, dim))).pack(pdf.id.to_numpy(np.int64), pdf.many.to_numpy(np.int64), pdf.key.to_numpy(np.int64))
        return pd.DataFrame({"shard": int(pdf.shard.iloc[0]), "place": range(len(packed)), "bytes": packed})

    graphs = materialize(groups.groupBy("shard").applyInPandas(build, "shard int, place int, bytes binary"))
    none = lambda kind: F.lit(None).cast(kind)
    pieces = graphs.select("shard", F.explode(F.sequence(F.lit(0), F.lit(parts - 1))).alias("part"), "place", F.lit(0).cast("long").alias("rank"), none("long").alias("id"), none("long").alias("key"), none("long").alias("many"), none("array<double>").alias("v"), "bytes")
    after = F.lit(2**31 - 1).alias("place")
    steps = asked(groups, shards)
    # In its own shard a vector is asked for by itself.
    back = F.when(F.col("step") == 0, F.lit(0)).otherwise(F.col("many")).cast("long")
    queries = steps.select(((F.col("shard") + F.col("step")) % shards).cast("int").alias("shard"), "part", after, F.xxhash64(F.lit(2), "id").alias("rank"), "id", "key", back.alias("many"), "v", none("binary").alias("bytes"))
    order = ["shard", "part", "place", "rank", "id", "key"]
    dealt = pieces.unionAll(queries).repartition(4 * shards * parts, "shard", "part").sortWithinPartitions(*order)
    return dealt.select("shard", "part", "id", "key", "many", "v", "bytes").mapInArrow(lambda batches: searched(batches, dim, least), "id bigint, key bigint, n bigint, other bigint, recall double")


def searched(batches: Iterator[pa.RecordBatch], dim: int, least: float) -> Iterator[pa.RecordBatch]:
    """Pieces of a graph, then its queries, for one shard and group after the other."""
    kinds = pa.schema([("id", pa.int64()), ("key", pa.int64()), ("n", pa.int64()), ("other", pa.int64()), ("recall", pa.float64())])
    at, parts, index, held = None, [], None, []

    def block(ids: np.ndarray, names: np.ndarray, back: np.ndarray, v: np.ndarray) -> Iterator[pa.RecordBatch]:
        graph, rows, weights, keys = index
        # Rows of a shard are sorted by id; of those with a query's id its own is the one with its vector, which its product tells.
        own = np.minimum(np.searchsorted(rows, ids), len(rows) - 1)
        q = unit(v)
        own = np.where((rows[own] == ids) & (np.einsum("ij,ij->i", q, graph.x[own]) > 1 - 1e-9), own, -1)
        tally, _, recall = search_block(graph, q, least, own, weights, back)
        hit = np.flatnonzero(tally.given)
        for i, k, n in ((ids, names, tally.n), (rows[hit], keys[hit], tally.given[hit])):
            yield pa.RecordBatch.from_arrays([pa.array(i), pa.array(k), pa.array(n), pa.nulls(len(i), pa.int64()), pa.array(np.full(len(i), recall))], schema=kinds)
        node, other = tally.links(rows, ids)
        yield pa.RecordBatch.from_arrays([pa.array(node), pa.nulls(len(node), pa.int64()), pa.nulls(len(node), pa.int64()), pa.array(other), pa.nulls(len(node), pa.float64())], schema=kinds)

    def blocks(all_of_it: bool) -> Iterator[pa.RecordBatch]:
        nonlocal held
        while held and (all_of_it or sum(len(h[0]) for h in held) >= 2 * BLOCK_ROWS):
            whole = [np.concatenate(h) for h in zip(*held, strict=True)]
            # What would be less than a block at the end goes with the block before it.
            n = len(whole[0]) if all_of_it and len(whole[0]) < 2 * BLOCK_ROWS else BLOCK_ROWS
            yield from block(*(h[:n] for h in whole))
            held = [tuple(h[n:] for h in whole)] if len(whole[0]) > n else []

    for batch in batches:
        keys = np.stack([batch.column("shard").to_numpy(), batch.column("part").to_numpy()], 1)
        starts = np.concatenate([[0], np.flatnonzero((keys[1:] != keys[:-1]).any(1)) + 1, [len(keys)]])
        for lo, hi in zip(starts[:-1].tolist(), starts[1:].tolist(), strict=True):
            if hi == lo:
                continue
            if at != tuple(keys[lo]):
                if index:
                    yield from blocks(True)
                at, parts, index, held = tuple(keys[lo]), [], None, []
            some = batch.slice(lo, hi - lo)
            n_pieces = hi - lo - some.column("bytes").null_count
            parts += some.column("bytes").slice(0, n_pieces).to_pylist()
            if n_pieces == hi - lo or not parts and index is None:
                continue
            if index is None:
                index, parts = Graph.unpack(parts), []
            own = some.slice(n_pieces)
            held.append((own.column("id").to_numpy(), own.column("key").to_numpy(), own.column("many").to_numpy(), own.column("v").flatten().to_numpy(zero_copy_only=False).reshape(-1, dim)))
            yield from blocks(False)
    if index:
        yield from blocks(True)
