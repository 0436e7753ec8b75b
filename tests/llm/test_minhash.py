import random
import re

import pytest

from tessera.llm.components import components
from tessera.llm.minhash import near_duplicates, sequence_digests, shingles


def plain_set(text):
    w = re.findall(r"[^\x20\x09-\x0D]+", re.sub("[A-Z]", lambda m: m[0].lower(), text or ""))
    return {tuple(w[i : i + 5]) for i in range(max(1, len(w) - 4))} if w else set()


def least(nodes, links):
    up = {n: n for n in nodes}

    def root(n):
        while up[n] != n:
            n = up[n]
        return n

    for a, b in links:
        a, b = sorted((root(a), root(b)))
        up[b] = a
    return {n: root(n) for n in nodes}


def brute(rows):
    sets = [(i, plain_set(t)) for i, t in rows if i is not None]
    links = []
    for k, (i, s) in enumerate(sets):
        for j, u in sets[:k]:
            n = len(s & u)
            if n and 100 * n >= 85 * (len(s) + len(u) - n):
                links.append((i, j))
    return least([i for i, _ in sets], links)


def corpus(rng):
    vocabulary = [f"w{k}" for k in range(400)]
    rows = []
    for base in range(60):
        words = [rng.choice(vocabulary) for _ in range(rng.choice([3, 8, 60, 200]))]
        for _ in range(rng.choice([1, 1, 2, 5])):
            w = list(words)
            for _ in range(rng.randrange(0, 3)):
                w[rng.randrange(len(w))] = rng.choice(vocabulary)
            rows.append((len(rows), " ".join(w)))
    words = [rng.choice(vocabulary) for _ in range(300)]
    for _ in range(120):
        w = list(words)
        for _ in range(rng.randrange(0, 4)):
            w[rng.randrange(len(w))] = rng.choice(vocabulary)
        rows.append((len(rows), " ".join(w)))
    return rows


def test_sets():
    texts = ["A b c d e f", "a\tB  c\nd e F", "a b", "", None, "\x1c a  b", "x " * 50]
    value, sizes, whole = shingles(texts)
    assert sizes.tolist() == [len(plain_set(t)) for t in texts]
    assert whole[0] == whole[1] and len(set(whole[[0, 2, 5, 6]])) == 4
    digests = sequence_digests(texts).to_pylist()
    assert digests[0] == digests[1] and len(set(digests)) == 5 and digests[3] == digests[4]


def test_against_all_pairs(spark):
    rng = random.Random(9)
    rows = [*corpus(rng), (900, None), (901, ""), (902, " \n"), (903, "one two"), (904, "One  two"), (905, "x" * 50_000)]
    docs = spark.createDataFrame(rows, "doc_id bigint, text string").selectExpr("*", "1 as id", "2 as component_id", "3 as n_shingles")
    want = brute(rows)
    got = {r.doc_id: r for r in near_duplicates(docs).collect()}
    assert {i: r.component_id for i, r in got.items()} == want
    assert all(r.n_shingles == len(plain_set(dict(rows)[i])) and r.kept == (want[i] == i) for i, r in got.items())


def test_edges(spark):
    docs = spark.createDataFrame([], "doc_id bigint, text string")
    assert near_duplicates(docs).count() == 0
    docs = spark.createDataFrame([(7, "a b c d e f"), (7, "a b c d e f"), (3, "a b c d e f"), (None, "a b c d e f")], "doc_id bigint, text string")
    assert sorted((r.doc_id or -1, r.component_id or -1) for r in near_duplicates(docs).collect()) == [(-1, -1), (3, 3), (7, 3), (7, 3)]


@pytest.mark.parametrize("kind", ["chain", "star", "random"])
def test_components(spark, kind):
    rng = random.Random(kind)
    ids = rng.sample(range(10_000), 300)
    links = {"chain": list(zip(ids, ids[1:], strict=False)), "star": [(ids[7], i) for i in ids], "random": [tuple(rng.sample(ids, 2)) for _ in range(200)]}[kind]
    got = {r.node: r.component for r in components(spark.createDataFrame(links, "a bigint, b bigint")).collect()}
    want = least(sorted({x for p in links for x in p}), links)
    assert got == {n: c for n, c in want.items() if n in got} and all(want[n] == n for n in want if n not in got)


def test_crowd_around_a_source(spark):
    """Many edits of one text agree with it, but hardly with each other."""
    rng = random.Random(4)
    words = [f"v{rng.randrange(500)}" for _ in range(150)]
    rows = [(i, " ".join(words)) for i in range(5)]
    for _ in range(400):
        w = list(words)
        for _ in range(2):
            w[rng.randrange(len(w))] = f"new{rng.randrange(10_000)}"
        rows.append((len(rows), " ".join(w)))
    want = brute(rows)
    got = {r.doc_id: r.component_id for r in near_duplicates(spark.createDataFrame(rows, "doc_id bigint, text string")).collect()}
    assert got == want and sum(c == 0 for c in want.values()) > 300


def test_pairs_of_strangers_in_a_crowd(spark):
    """All share a long passage, but only some pairs are near copies."""
    rng = random.Random(12)
    passage = [f"p{k}" for k in range(200)]
    rows = []
    for k in range(300):
        own = [f"own{k}_{i}" for i in range(24)]
        rows.append((k, " ".join(passage + own)))
    for k in range(0, 40, 2):
        own = [f"own{k}_{i}" if i < 8 else f"new{k}_{i}" for i in range(24)]
        rows.append((1000 + k, " ".join(passage + own)))
    rng.shuffle(rows)
    want = brute(rows)
    got = {r.doc_id: r.component_id for r in near_duplicates(spark.createDataFrame(rows, "doc_id bigint, text string")).collect()}
    assert got == want and sum(c != i for i, c in want.items()) == 20


def test_recall_near_the_threshold(spark):
    """Pairs just above and just below, among strangers that share long boilerplate: no link is missed that another doesn't make up for."""
    rng = random.Random(21)
    shared = [[f"b{f}_{k}" for k in range(90)] for f in range(6)]
    rows = []
    for k in range(260):
        own = [f"o{k}_{i}" for i in range(rng.randrange(30, 60))]
        base = shared[k % 6] + own
        rows.append((len(rows), " ".join(base)))
        for _ in range(rng.choice([0, 1, 1])):
            w = list(base)
            for _ in range(rng.choice([1, 2, 2, 3])):
                w[rng.randrange(90, len(w))] = f"n{rng.randrange(10**6)}"
            rows.append((len(rows), " ".join(w)))
    rng.shuffle(rows)
    want = brute(rows)
    got = {r.doc_id: r.component_id for r in near_duplicates(spark.createDataFrame(rows, "doc_id bigint, text string")).collect()}
    linked = [i for i, c in want.items() if c != i]
    assert len(linked) > 60 and sum(got[i] == want[i] for i in linked) >= 0.99 * len(linked) and all(got[i] == want[i] or got[i] == i for i in want)


def test_a_third_of_all_rows_are_copies(spark):
    rows = [(i, "the same short text of seven words") for i in range(5, 3005)] + [(10_000 + i, f"text {i} of many others with words {i * i}") for i in range(50)]
    keep = spark.conf.get("spark.sql.shuffle.partitions")
    spark.conf.set("spark.sql.shuffle.partitions", "37")
    try:
        got = {r.doc_id: r.component_id for r in near_duplicates(spark.createDataFrame(rows, "doc_id bigint, text string")).collect()}
    finally:
        spark.conf.set("spark.sql.shuffle.partitions", keep)
    assert all(got[i] == (5 if i < 10_000 else i) for i, _ in rows)


def test_runs_over_batches():
    """Rows of crowds are told whatever the batches, and rows at the ends of a partition always."""
    from tessera.llm.minhash import NEIGHBOURS, Runs

    rng = random.Random(3)
    for _ in range(200):
        rows, node = [], 0
        for tree in range(2):
            for prefix in range(rng.randrange(1, 8)):
                for _ in range(rng.choice([1, 2, 5, 6, 7, 20])):
                    rows.append((tree, bytes([prefix] * 4), node, 1))
                    node += 1
        runs, at = Runs(), 0
        while at < len(rows):
            n = rng.randrange(1, 9)
            runs.feed(rows[at : at + n])
            at += n
        got = sorted(runs.out + runs.held)
        size = {}
        for r in rows:
            size[r[:2]] = size.get(r[:2], 0) + 1
        assert got == [r for r in rows if size[r[:2]] > NEIGHBOURS + 1 or r[:2] in (rows[0][:2], rows[-1][:2])]
