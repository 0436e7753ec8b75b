import numpy as np

from tessera.llm import hnsw
from tessera.llm.hnsw import Graph, embedding_links, search_block
from tests.llm.test_minhash import least


def vectors(rng, n=1500, crowd=400):
    x = rng.normal(size=(n, 24))
    near = x[:200] + 0.05 * rng.normal(size=(200, 24))
    hot = x[7] + 0.05 * rng.normal(size=(crowd, 24))
    chain = [x[9]]
    for _ in range(5):
        chain.append(chain[-1] + 0.08 * np.linalg.norm(x[9]) * rng.normal(size=24) / 3)
    return np.vstack([x, near, hot, chain])


def found(graph, x):
    """All hits as a table, as the tally is told of them, and the audit's recall."""
    got, real = np.zeros((len(x), len(x)), bool), hnsw.Tally.add

    def add(self, query, rows):
        got[query, rows] = True
        real(self, query, rows)

    hnsw.Tally.add = add
    try:
        tally, width, recall = search_block(graph, x, 0.9, np.arange(len(x)))
    finally:
        hnsw.Tally.add = real
    assert (tally.n == got.sum(1)).all()
    a, b = tally.links(np.arange(len(x)), np.arange(len(x)))
    want = least(list(range(len(x))), list(zip(*np.nonzero(got), strict=True)))
    assert least(list(range(len(x))), list(zip(a.tolist(), b.tolist(), strict=True))) == want
    return got, recall


def test_graph_recall():
    x = vectors(np.random.default_rng(2))
    x /= np.linalg.norm(x, axis=1, keepdims=True)
    got, recall = found(Graph(x), x)
    truth = x @ x.T >= 0.9
    assert not (got & ~truth).any() and (got & truth).sum() >= 0.999 * truth.sum() and recall >= 0.99


def test_against_all_pairs(spark):
    x = vectors(np.random.default_rng(4), 500, 150)
    rows = [(i, [float(f) for f in v]) for i, v in enumerate(x)]
    rows += [(5000 + k, rows[k][1]) for k in range(0, 60, 3)] + [(6000, [3 * f for f in rows[1][1]])]
    odd = [(7000, None), (7001, []), (7002, [0.0] * 24), (7003, [float("nan")] * 24), (7004, [1.0, None]), (7005, [1.0, 2.0]), (7006, [2.0, 4.0]), (7007, [float("inf")] * 24)]
    docs = spark.createDataFrame(rows + odd, "vec_id bigint, embedding array<double>").selectExpr("*", "1 as id", "2 as v", "'x' as many")
    got = {r.vec_id: r for r in embedding_links(docs).collect()}
    ids = [i for i, _ in rows]
    v = np.array([v for _, v in rows])
    v /= np.linalg.norm(v, axis=1, keepdims=True)
    linked = v @ v.T >= 0.9
    np.fill_diagonal(linked, False)
    want = least(ids, [(ids[a], ids[b]) for a, b in zip(*np.nonzero(linked), strict=True)])
    found = sum(got[i].n_links for i in ids)
    assert found <= linked.sum() and found >= 0.999 * linked.sum()
    assert {i: got[i].component_id for i in ids} == want and all(got[i].kept == (want[i] == i) for i in ids)
    assert all(got[i].n_links == 0 and got[i].component_id == i for i in (7000, 7001, 7002, 7003, 7004, 7007))
    assert got[7006].component_id == 7005 and got[7006].n_links == 1
    assert embedding_links(docs.limit(0)).count() == 0


class Forgetful(Graph):
    """Finds crowds whole but no other link."""

    def within(self, q, least, width):
        near = q @ self.x.T >= least
        near[near.sum(1) < 100] = False
        return near


def test_pairs_beside_a_crowd_are_judged_apart():
    x = vectors(np.random.default_rng(6), 1500, 900)
    x /= np.linalg.norm(x, axis=1, keepdims=True)
    truth = x @ x.T >= 0.9
    got, recall = found(Forgetful(x), x)
    assert (got == truth).all() and recall == 1
    assert not search_block(Forgetful(x), x, 0.9, np.arange(len(x)))[1]


def test_own_row_is_never_missed(monkeypatch):
    x = vectors(np.random.default_rng(8))
    x /= np.linalg.norm(x, axis=1, keepdims=True)
    graph, real = Graph(x), Graph.within

    def within(self, q, least, width):
        near = real(self, q, least, width)
        near[np.abs(q @ self.x.T - 1) < 1e-12] = False
        return near

    monkeypatch.setattr(Graph, "within", within)
    got, _ = found(graph, x)
    assert got.diagonal().all() and search_block(graph, x, 0.9, np.arange(len(x)))[1]


def test_crowds_and_pairs_over_many_groups(spark, monkeypatch):
    """A crowd of a third of all rows, isolated pairs, repeated rows of one id and one id with two vectors, in small shards and blocks."""
    monkeypatch.setattr(hnsw, "SHARD_ROWS", 400)
    monkeypatch.setattr(hnsw, "BLOCK_ROWS", 150)
    monkeypatch.setattr(hnsw, "CHUNK_BYTES", 5000)
    rng = np.random.default_rng(5)
    x = vectors(rng, 900, 600)
    rows = [(i, [float(f) for f in v]) for i, v in enumerate(x)]
    rows += [rows[3]] * 4 + [(4, [float(f) for f in -x[4]])]
    got = embedding_links(spark.createDataFrame(rows, "vec_id bigint, embedding array<double>")).collect()
    v = np.array([v for _, v in rows])
    v /= np.linalg.norm(v, axis=1, keepdims=True)
    linked = v @ v.T >= 0.9
    np.fill_diagonal(linked, False)
    by_vector = {}
    for (i, w), row in zip(rows, linked, strict=True):
        by_vector[i, tuple(w)] = int(row.sum())
    assert len(got) == len(rows) and all(0.99 <= r.audit_recall <= 1 for r in got)
    want = least([i for i, _ in rows], [(rows[a][0], rows[b][0]) for a, b in zip(*np.nonzero(linked), strict=True)])
    found_links = sum(r.n_links for r in got)
    assert 0.99 * linked.sum() <= found_links <= linked.sum()
    near = [r for r in got if r.vec_id < 200 or 900 <= r.vec_id < 1100]
    assert sum(r.n_links for r in near) >= 0.99 * sum(n for (i, _), n in by_vector.items() if i < 200 or 900 <= i < 1100)
    # An id with two vectors is one node.
    assert np.mean([r.component_id == want[r.vec_id] for r in got]) >= 0.99


def test_each_pair_of_shards_meets_once(spark):
    for shards in range(1, 8):
        steps = hnsw.asked(spark.range(shards).withColumnRenamed("id", "shard"), shards).collect()
        met = [tuple(sorted((r.shard, (r.shard + r.step) % shards))) for r in steps]
        assert sorted(met) == [(a, b) for a in range(shards) for b in range(a, shards)]


def test_hits_count_with_both_sides():
    x = vectors(np.random.default_rng(9), 300, 80)
    x /= np.linalg.norm(x, axis=1, keepdims=True)
    rows, asking = x[::2], x[1::2]
    weights, back = np.arange(1, len(rows) + 1), np.arange(3, len(asking) + 3)
    tally, _, _ = search_block(Graph(rows), asking, 0.9, None, weights, back)
    truth = asking @ rows.T >= 0.9
    assert (tally.n == truth @ weights).mean() >= 0.99 and (tally.given == back @ truth).mean() >= 0.99 and truth.any()
