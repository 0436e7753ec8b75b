import numpy as np
import pytest

from tessera.llm.quality import BagScorer, quality_scores
from tessera.llm.toxicity import WINDOW, Gru, toxicity_scores, windows
from tessera.llm.training import labelled_sample


def corpus(bad, n=160):
    rng = np.random.default_rng(1)
    words = np.array("alpha beta gamma delta river stone cloud tree house light".split())
    texts = [list(rng.choice(words, rng.integers(5, 150))) for _ in range(n)]
    for k in range(0, n, 2):
        for _ in range(3):
            texts[k].insert(int(rng.integers(len(texts[k]))), bad)
    return [(" ".join(t), int(k % 2 == 0)) for k, t in enumerate(texts)]


def test_windows_hold_every_word():
    for n in range(1, 400):
        assert set().union(*(range(s, min(s + WINDOW, n)) for s in windows(n))) == set(range(n))


@pytest.mark.parametrize("kind", [Gru, BagScorer])
def test_learns_and_is_deterministic(kind):
    data = corpus("dreadful" if kind is Gru else "###$$$")
    one, two = (kind().fit(data, epochs=8 if kind is Gru else 40, batch=16) for _ in range(2))
    scores = np.array(one.score([t for t, _ in data]))
    assert np.array_equal(scores, two.score([t for t, _ in data]))
    assert ((scores >= 0.5) == np.array([y for _, y in data])).mean() > 0.95
    assert all(0 <= s <= 1 for s in one.score(["", " ", "x" * 100_000, "word " * 30_000]))


@pytest.mark.parametrize("kind", [Gru, BagScorer])
def test_gradients(kind):
    """One small step of the optimizer's gradient lowers the loss as a finite difference says."""
    model = kind()
    caught = {}

    class Catch:
        def step(self, grads):
            caught.update({k: v.copy() for k, v in grads.items()})

    words = "a b c a d".split()
    if kind is Gru:
        from tessera.llm.toxicity import word_rows

        rows = [word_rows(w) for w in "abcd"]
        back, cut = np.array([0, 1, 2, 0, 3]), [(0, [0, 1, 2]), (1, [0, 3])]
        loss = lambda: np.logaddexp(0, (1 - 2 * np.array([1.0, 0.0])) * model.logits(model.inputs(rows), cut, back)).mean()
        model.update(Catch(), cut, back, np.arange(4), rows, model.inputs(rows), np.array([1.0, 0.0]))
    else:
        from tessera.llm.quality import word_rows

        rows = [word_rows(w) for w in "abcd"]
        back, lengths = np.array([0, 1, 2, 0, 3]), [3, 2]
        sizes, bags = model.shape(lengths)
        loss = lambda: np.logaddexp(0, (1 - 2 * np.array([1.0, 0.0])) * model.forward(model.passages(model.vectors(rows), back, sizes), bags)).mean()
        model.update(Catch(), rows, back, lengths, np.array([1.0, 0.0]))
    assert words
    for name, grad in caught.items():
        at = np.unravel_index(np.argmax(np.abs(grad)), grad.shape)
        keep, eps = model.p[name][at], 1e-5
        model.p[name][at] = keep + eps
        up = loss()
        model.p[name][at] = keep - eps
        down = loss()
        model.p[name][at] = keep
        assert abs((up - down) / (2 * eps) - grad[at]) < 1e-6, name


def test_rows(spark):
    data = corpus("dreadful ###", 60)
    rows = [*((i, t) for i, (t, _) in enumerate(data)), (100, None), (101, ""), (None, "x"), (1, data[1][0])]
    docs = spark.createDataFrame(rows, "doc_id bigint, text string").selectExpr("*", "1 as score", "1 as __y", "true as held_out")
    labels = spark.createDataFrame([(i, y, y, "x") for i, (_, y) in enumerate(data)] + [(None, 1, 1, "x"), (5000, None, None, "x")], "doc_id bigint, toxic int, quality int, text string")
    for f in (toxicity_scores, quality_scores):
        got = f(docs, labels).collect()
        assert len(got) == len(rows) and all(0 <= r.score <= 1 and r.predicted == int(r.score >= 0.7) for r in got)
        assert f(docs.limit(0), labels).count() == 0
        assert f(docs, labels.limit(0)).count() == len(rows)
    assert len(labelled_sample(docs, labels, "toxic", rows=10)) <= 20


def test_long_words_are_scored_whole():
    from tessera.llm.common import scored_words

    for kind in (Gru, BagScorer):
        model = kind().fit(corpus("dreadful ###", 200))
        for join in ("_", "\u200b", "."):
            start = join.join(["plain"] * 30)
            one, other = model.score([start + join + join.join(["dreadful"] * 30), start + join + join.join(["plainly"] * 30)])
            assert abs(one - other) > 0.05, (kind, join)
    text = "".join(chr(97 + k * k % 23) for k in range(1000))
    pieces = scored_words(text, 64)
    assert all(any(text[i : i + 16] in p for p in pieces) for i in range(985)) and max(map(len, pieces)) <= 64
    assert scored_words("short words stay_as they.are", 64) == "short words stay_as they.are".split()


def plain_toxicity(model, text):
    """The score of a text step by step, for each window, direction and word."""
    from tessera.llm.toxicity import HIDDEN, word_rows

    p, sig = model.p, lambda x: 1 / (1 + np.exp(-x))
    words = text.split()

    def states(vectors, W, U, b):
        h, out = np.zeros(HIDDEN), []
        for x in vectors:
            a, u = x @ W + b, h @ U
            z, r = sig(a[:HIDDEN] + u[:HIDDEN]), sig(a[HIDDEN : 2 * HIDDEN] + u[HIDDEN : 2 * HIDDEN])
            h = (1 - z) * h + z * np.tanh(a[2 * HIDDEN :] + r * u[2 * HIDDEN :])
            out.append(h)
        return out

    best = -np.inf
    for s in windows(len(words)):
        vectors = []
        for w in words[s : s + WINDOW]:
            own, chars = word_rows(w)
            vectors.append(np.concatenate([p["word"][own], np.mean([p["char"][c] for c in chars], axis=0)]))
        ahead, back = states(vectors, p["Wf"], p["Uf"], p["bf"]), states(vectors[::-1], p["Wb"], p["Ub"], p["bb"])[::-1]
        both = np.hstack([ahead, back])
        e = np.exp(both @ p["att"])
        best = max(best, (e / e.sum()) @ both @ p["out"] + p["bias"][0])
    return sig(best)


def plain_quality(model, text):
    """The score of a bag passage by passage."""
    from tessera.llm.quality import PASSAGE, REPEATS, word_rows

    p, sig, words = model.p, lambda x: 1 / (1 + np.exp(-x)), text.split()
    hidden, weights = [], []
    for s in range(0, len(words), PASSAGE):
        rows = []
        for i in range(s, min(s + PASSAGE, len(words))):
            own, chars = word_rows(words[i])
            again = [4.0 * (i - lag >= s and words[i] == words[i - lag]) for lag in range(1, REPEATS + 1)]
            rows.append(np.concatenate([p["word"][own], np.mean([p["char"][c] for c in chars], axis=0), again]))
        h = np.tanh(np.mean(rows, axis=0) @ p["W"] + p["b"])
        hidden.append(h)
        weights.append(np.exp((np.tanh(h @ p["V"]) * sig(h @ p["U"])) @ p["w"]))
    return sig(np.array(weights) / np.sum(weights) @ np.array(hidden) @ p["c"] + p["bias"][0])


@pytest.mark.parametrize(("kind", "plain"), [(Gru, plain_toxicity), (BagScorer, plain_quality)])
def test_scores_equal_a_plain_forward_pass(kind, plain):
    data = corpus("dreadful ###", 120)
    model = kind().fit(data)
    texts = [t for t, _ in data[:15]] + ["one", "a a a b b", " ".join(f"w{k % 37}" for k in range(700))]
    assert np.allclose(model.score(texts), [plain(model, t) for t in texts], atol=2e-4)


@pytest.mark.parametrize(("scores", "label", "overall", "each"), [(toxicity_scores, "toxic", 0.97, 0.8), (quality_scores, "quality", 0.98, 0.95)])
def test_held_out_accuracy_on_the_tables(spark, scores, label, overall, each):
    """With 4,000 labels, of which 300 toxic ones to learn from."""
    d = "/root/testdata/sf0.1"
    docs, labels = (spark.read.parquet(f"{d}/{name}.parquet") for name in ("documents", "labels"))
    got = scores(docs, labels).filter("held_out").join(labels, "doc_id").select("predicted", label).collect()
    right = sum(r.predicted == r[label] for r in got) / len(got)
    by_label = [sum(r.predicted == y for r in got if r[label] == y) / max(1, sum(r[label] == y for r in got)) for y in (0, 1)]
    assert len(got) > 800 and right >= overall and min(by_label) >= each


def test_null_ids_are_not_held_out(spark):
    docs = spark.createDataFrame([(None, "x"), (1, "y")], "doc_id bigint, text string")
    labels = spark.createDataFrame([], "doc_id bigint, toxic int, quality int")
    for f in (toxicity_scores, quality_scores):
        assert all(r.held_out is not None for r in f(docs, labels).collect()) and not f(docs, labels).filter("doc_id is null").first().held_out
