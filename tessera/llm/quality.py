"""Quality by attention-based multiple-instance learning, in numpy.

A document is a bag of passages. Every passage is encoded from the vectors of its words and their character trigrams;
gated attention learns from document labels which passages matter, and the weighted mean of them is scored.
"""

from __future__ import annotations

import zlib

import numpy as np
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from tessera.llm.common import scored_words
from tessera.llm.training import LEAST_STEPS, Adam, fold, labelled_sample, score_batches, sigmoid

PASSAGE = 64
WORD_ROWS, CHAR_ROWS, WIDTH, HIDDEN, GATE = 1 << 14, 1 << 12, 8, 16, 8
#: Passage inputs besides the words' vectors: the share of words that equal the one so many words before.
REPEATS = 2
#: Distinct words whose vectors are kept; beyond it the memory starts anew.
MEMORY = 150_000
THRESHOLD = 0.7
#: Characters of a word; longer ones are cut into pieces, which are words of their own.
LONGEST = 48


def word_rows(word: str) -> tuple[int, list[int]]:
    padded = f"^{word.lower()}$"
    return zlib.crc32(word.lower().encode()) % WORD_ROWS, [zlib.crc32(padded[i : i + 3].encode()) % CHAR_ROWS for i in range(max(1, len(padded) - 2))]


def sums(values: np.ndarray, sizes: np.ndarray) -> np.ndarray:
    """Sum of each consecutive group of rows; every size is at least 1."""
    return np.add.reduceat(values, np.concatenate([[0], np.cumsum(sizes)[:-1]]), axis=0)


class BagScorer:
    def __init__(self, seed: int = 5):
        r = np.random.default_rng(seed)
        n = lambda *s: r.normal(0, 1, s)
        d = 2 * WIDTH + REPEATS
        self.p = {"word": 0.1 * n(WORD_ROWS, WIDTH), "char": 0.5 * n(CHAR_ROWS, WIDTH), "W": n(d, HIDDEN) / np.sqrt(d), "b": np.zeros(HIDDEN), "V": n(HIDDEN, GATE) / 4, "U": n(HIDDEN, GATE) / 4, "w": 0.1 * n(GATE), "c": n(HIDDEN) / 4, "bias": np.array([1.5])}

    def vectors(self, rows: list[tuple[int, list[int]]]) -> np.ndarray:
        flat, sizes = np.concatenate([np.asarray(c) for _, c in rows]), np.array([len(c) for _, c in rows])
        return np.hstack([self.p["word"][[w for w, _ in rows]], sums(self.p["char"][flat], sizes) / sizes[:, None]])

    def forward(self, means: np.ndarray, bags: np.ndarray, keep: dict | None = None) -> np.ndarray:
        """Logit of each bag; means: a row for each passage, bags: how many passages each bag has."""
        p = self.p
        h = np.tanh(means @ p["W"] + p["b"])
        t, s = np.tanh(h @ p["V"]), sigmoid(h @ p["U"])
        e = np.exp(np.clip((t * s) @ p["w"], -30, 30))
        alpha = e / np.repeat(sums(e, bags), bags)
        pooled = sums(alpha[:, None] * h, bags)
        if keep is not None:
            keep.update(h=h, t=t, s=s, alpha=alpha, pooled=pooled)
        return pooled @ p["c"] + p["bias"][0]

    def fit(self, sample: list[tuple[str, int]], epochs: int = 10, batch: int = 32, rate: float = 0.01, seed: int = 7) -> BagScorer:
        rng, adam = np.random.default_rng(seed), Adam(self.p, rate)
        vocabulary: dict[str, int] = {}
        docs = [([vocabulary.setdefault(w, len(vocabulary)) for w in scored_words(t, LONGEST)], y) for t, y in sample]
        docs = [(np.array(w), y) for w, y in docs if w]
        if len({y for _, y in docs}) < 2:
            self.p["bias"][0] = 30.0 * (2 * np.mean([y for _, y in sample]) - 1) if sample else 30.0
            self.p["c"][:] = 0
            return self.single()
        rows = [word_rows(w) for w in vocabulary]
        epochs = max(epochs, -(-LEAST_STEPS // -(-len(docs) // batch)))
        for epoch in range(epochs):
            adam.rate = rate * (1 - epoch / epochs)
            order = rng.permutation(len(docs))
            for at in range(0, len(order), batch):
                some = [docs[i] for i in order[at : at + batch]]
                ids, back = np.unique(np.concatenate([w for w, _ in some]), return_inverse=True)
                self.update(adam, [rows[i] for i in ids], back, [len(w) for w, _ in some], np.array([y for _, y in some], float))
        return self.single()

    def single(self) -> BagScorer:
        self.p = {k: v.astype(np.float32) for k, v in self.p.items()}
        return self

    @staticmethod
    def passages(x: np.ndarray, back: np.ndarray, sizes: np.ndarray) -> np.ndarray:
        """Inputs of each passage: the mean of its words' vectors, and how often words come again."""
        owner = np.repeat(np.arange(len(sizes)), sizes)
        again = np.zeros((len(back), REPEATS), x.dtype)
        for lag in range(1, REPEATS + 1):
            again[lag:, lag - 1] = (back[lag:] == back[:-lag]) & (owner[lag:] == owner[:-lag])
        return sums(np.hstack([x[back], 4 * again]), sizes) / sizes[:, None].astype(x.dtype)

    @staticmethod
    def shape(lengths: list[int]) -> tuple[np.ndarray, np.ndarray]:
        """Words of each passage, passages of each bag."""
        bags = np.array([-(-n // PASSAGE) for n in lengths])
        sizes = np.full(bags.sum(), PASSAGE)
        sizes[np.cumsum(bags) - 1] = [n - PASSAGE * (b - 1) for n, b in zip(lengths, bags, strict=True)]
        return sizes, bags

    def update(self, adam: Adam, rows: list, back: np.ndarray, lengths: list[int], y: np.ndarray) -> None:
        p, keep = self.p, {}
        sizes, bags = self.shape(lengths)
        x = self.vectors(rows)
        means = self.passages(x, back, sizes)
        d = (sigmoid(self.forward(means, bags, keep)) - y) / len(y)
        h, t, s, alpha = keep["h"], keep["t"], keep["s"], keep["alpha"]
        g = {"bias": np.array([d.sum()]), "c": keep["pooled"].T @ d}
        dp = np.repeat(d, bags)[:, None] * p["c"]
        da = alpha * (dp * h).sum(1)
        de = da - alpha * np.repeat(sums(da, bags), bags)
        g["w"] = (t * s).T @ de
        dg = de[:, None] * p["w"]
        dt, ds = dg * s * (1 - t * t), dg * t * s * (1 - s)
        g["V"], g["U"] = h.T @ dt, h.T @ ds
        dh = (alpha[:, None] * dp + dt @ p["V"].T + ds @ p["U"].T) * (1 - h * h)
        g["W"], g["b"] = means.T @ dh, dh.sum(0)
        dx = np.zeros_like(x)
        np.add.at(dx, back, np.repeat(dh @ p["W"][: 2 * WIDTH].T / sizes[:, None], sizes, axis=0))
        g["word"], g["char"] = np.zeros_like(p["word"]), np.zeros_like(p["char"])
        np.add.at(g["word"], [w for w, _ in rows], dx[:, :WIDTH])
        n = np.array([len(c) for _, c in rows])
        np.add.at(g["char"], np.concatenate([c for _, c in rows]), np.repeat(dx[:, WIDTH:] / n[:, None], n, axis=0))
        adam.step(g)

    def score(self, texts: list[str]) -> list[float]:
        """Probability of each text; one without words scores the bias alone."""
        memory, table = self.__dict__.setdefault("memory", {}), self.__dict__.get("table", np.zeros((0, 2 * WIDTH), np.float32))
        if len(memory) > MEMORY:
            memory.clear()
            table = table[:0]
        split = [scored_words(t, LONGEST) for t in texts]
        fresh = [w for w in dict.fromkeys(w for ws in split for w in ws) if w not in memory]
        if fresh:
            memory.update(zip(fresh, range(len(memory), len(memory) + len(fresh)), strict=True))
            table = np.vstack([table, *(self.vectors([word_rows(w) for w in fresh[i : i + 8192]]) for i in range(0, len(fresh), 8192))])
        self.table = table
        scores = np.full(len(texts), float(self.p["bias"][0]))
        some = [k for k, ws in enumerate(split) if ws]
        if some:
            back = np.concatenate([np.fromiter(map(memory.__getitem__, split[k]), np.int64, len(split[k])) for k in some])
            sizes, bags = self.shape([len(split[k]) for k in some])
            scores[some] = self.forward(self.passages(table, back, sizes), bags)
        return sigmoid(scores).tolist()


def fit_quality(docs: DataFrame, labels: DataFrame, usable=None) -> BagScorer:
    return BagScorer().fit(labelled_sample(docs, labels, "quality", usable))


def score_quality(docs: DataFrame, model: BagScorer) -> DataFrame:
    """doc_id and score of every row. Null and empty texts get the score of a text without words; repeated rows stay."""
    return score_batches(docs, model)


def quality_scores(docs: DataFrame, labels: DataFrame) -> DataFrame:
    """doc_id, held_out, score, predicted; fitted on labelled rows outside the held-out quarter only. A null id isn't held out."""
    scored = score_quality(docs, fit_quality(docs, labels, fold(4) != 2))
    return scored.select("doc_id", F.coalesce(fold(4) == 2, F.lit(False)).alias("held_out"), "score", (F.col("score") >= THRESHOLD).cast("int").alias("predicted"))
