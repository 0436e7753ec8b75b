import random

import numpy as np

from tessera.llm.decontamination import GAP, MATCH, OTHER, Items, align, contaminated, item_blocks, without_contaminated, words_of


def plain_score(a, b):
    best, table = 0, [[0] * (len(b) + 1) for _ in range(len(a) + 1)]
    for i, x in enumerate(a):
        for j, y in enumerate(b):
            table[i + 1][j + 1] = max(0, table[i][j] + (MATCH if x == y else OTHER), table[i][j + 1] + GAP, table[i + 1][j] + GAP)
            best = max(best, table[i + 1][j + 1])
    return best


def test_alignment():
    rng = random.Random(1)
    for _ in range(200):
        a, b = (np.array([rng.randrange(4) for _ in range(rng.randrange(1, 15))]) for _ in range(2))
        score, begin, end = align(a, b)
        assert score == plain_score(a, b) and plain_score(a, b[begin:end]) == score


def corpus(rng):
    vocabulary = [f"w{k}" for k in range(300)]
    items = [[rng.choice(vocabulary) for _ in range(rng.randrange(12, 50))] for _ in range(40)] + [["only", "two"], ["single"]]
    docs, leaks = [], set()
    for i in range(300):
        w = [rng.choice(vocabulary) for _ in range(rng.randrange(20, 200))]
        if i % 5 == 0:
            k = rng.randrange(len(items))
            copy = [x for x in items[k] if len(items[k]) < 3 or rng.random() > 0.04]
            copy = [x if len(items[k]) < 3 or rng.random() > 0.08 else rng.choice(vocabulary) for x in copy]
            at = rng.randrange(len(w))
            w[at:at] = copy
        docs.append((i, " ".join(w)))
    for i, t in docs:
        for k, item in enumerate(items):
            if plain_score(item, words_of(t)) >= MATCH * len(item) * 0.5:
                leaks.add((i, k))
    return docs, [(k, " ".join(w)) for k, w in enumerate(items)], leaks


def test_against_all_alignments(spark):
    docs, items, leaks = corpus(random.Random(2))
    rows = [*docs, (900, None), (901, ""), (902, "x " * 50_000)]
    d = spark.createDataFrame(rows, "doc_id bigint, text string").selectExpr("*", "1 as item_id", "2 as score")
    b = spark.createDataFrame([*items, (100, None), (101, ""), (102, "?!")], "item_id bigint, text string").selectExpr("*", "1 as doc_id")
    got = {(r.doc_id, r.item_id): r.score for r in contaminated(d, b).collect()}
    # Only copies so changed that no three words in a row are left may be missed.
    words = {**{i: words_of(t) for i, t in docs}}
    three = lambda w: set(zip(w, w[1:], w[2:], strict=False)) if len(w) > 2 else {tuple(w)}
    assert set(got) <= leaks and all(not three(words[i]) & three(items[k][1].split()) for i, k in leaks - set(got)) and len(got) >= 0.97 * len(leaks)
    clean = without_contaminated(d, b)
    assert clean.schema == d.schema and {r.doc_id for r in clean.collect()} == {i for i, _ in rows} - {i for i, _ in got}
    assert contaminated(d.limit(0), b).count() == 0 and contaminated(d, b.limit(0)).count() == 0 and without_contaminated(d, b.limit(0)).count() == len(rows)


def test_blocks(spark):
    b = spark.createDataFrame([(k, f"item number {k} of many") for k in range(50)], "item_id bigint, text string")
    parts = list(item_blocks(b, 40))
    assert len(parts) > 3 and sorted(t for p in parts for _, t in p) == sorted(f"item number {k} of many" for k in range(50))


def test_every_copy_that_scores_is_found(spark):
    """However an item was edited, and however many documents hold the same half of it."""
    item = [f"i{k}" for k in range(50)]
    changed = lambda step: " ".join(f"new{k}" if k % step == step - 1 else w for k, w in enumerate(item))
    rows = [(1, changed(4)), (2, changed(3)), (3, " ".join(f"{w} more" for w in item)), (4, " ".join(reversed(item))), (5, "x " * 3000 + changed(4) + " y" * 3000)]
    rows += [(100 + k, f"d{k} " + " ".join(item[20:46])) for k in range(300)] + [(900 + k, " ".join(item)) for k in range(5)]
    docs = spark.createDataFrame(rows, "doc_id bigint, text string")
    b = spark.createDataFrame([(1, " ".join(item))], "item_id bigint, text string")
    want = {i: plain_score(item, t.split()) / 100 for i, t in rows if plain_score(item, t.split()) >= 50}
    assert {r.doc_id: r.score for r in contaminated(docs, b).collect()} == want and {1, 2, 3, 5, 100, 399, 904} <= set(want) and 4 not in want
    assert {r.doc_id for r in without_contaminated(docs, b).collect()} == {4}


def test_bound_skips_no_alignment():
    rng = random.Random(5)
    for _ in range(60):
        items = [(k, " ".join(rng.choice("abcdefgh") for _ in range(rng.randrange(4, 24)))) for k in range(6)]
        index = Items(items)
        text = " ".join(rng.choice("abcdefghij") for _ in range(rng.randrange(0, 200)))
        want = {k: plain_score(t.split(), text.split()) / (MATCH * len(t.split())) for k, t in items}
        assert {m[0]: m[1] for m in index.matches(text)} == {k: v for k, v in want.items() if v >= 0.5}


def test_scripts_and_copies_of_items(spark):
    """Items of other scripts fill blocks by what they hold, and copies of an item are one query with rows of their own."""
    rng = random.Random(6)
    letters = "абвгдежзиклмнопрст"
    word = lambda: "".join(rng.choice(letters) for _ in range(rng.randrange(2, 9)))
    items = [(k, " ".join(word() for _ in range(rng.randrange(10, 40)))) for k in range(40)]
    copies = [(1000 + k, items[7][1]) for k in range(500)] + [(None, items[7][1])]
    b = spark.createDataFrame(items + copies, "item_id bigint, text string")
    blocks = list(item_blocks(b, 600))
    assert len(blocks) > 8 and sorted(t for block in blocks for _, t in block) == sorted({t for _, t in items}) and max(sum(len(t) for _, t in block) for block in blocks) < 6000
    docs = [(i, " ".join([word(), items[i][1].upper(), word()])) for i in range(10)] + [(50, word())]
    got = [(r.doc_id, r.item_id) for r in contaminated(spark.createDataFrame(docs, "doc_id bigint, text string"), b).collect()]
    assert sorted(got, key=str) == sorted([(i, i) for i in range(10)] + [(7, i) for i, _ in copies], key=str)
    assert [r.doc_id for r in without_contaminated(spark.createDataFrame(docs, "doc_id bigint, text string"), b).collect()] == [50]
