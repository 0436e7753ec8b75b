"""Toxicity by a bidirectional gated recurrent network with attention pooling, in numpy.

A word's input is its own vector and the mean of the vectors of its character trigrams. Texts are cut into overlapping
windows that together hold every word; both directions run over all windows of a batch at once, attention pools the
states, and a text's score is that of its worst window. In training, too, a text is as toxic as its worst window.
"""

from __future__ import annotations

import re
import zlib

import numpy as np
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from tessera.llm.common import scored_words
from tessera.llm.training import LEAST_STEPS, Adam, fold, labelled_sample, score_batches, sigmoid

WINDOW, STRIDE = 64, 48
WORD_ROWS, CHAR_ROWS, WIDTH, HIDDEN = 1 << 14, 1 << 12, 8, 8
#: Documents of the sample that a word or trigram must stand in for a vector of its own.
LEAST_DOCS = 3
#: Inputs of a batch of distinct words that are kept; beyond it the memory starts anew.
MEMORY = 120_000
THRESHOLD = 0.7
#: Characters of a word; longer ones are cut into pieces, which are words of their own.
LONGEST = 64
STRIP = re.compile(r"^\W+|\W+$")


def windows(n: int) -> list[int]:
    """Starts of the windows over n words; the last reaches the end."""
    return [0] if n <= WINDOW else [*range(0, n - WINDOW, STRIDE), n - WINDOW]


def word_rows(word: str) -> tuple[int, list[int]]:
    """Rows of the word's own vector and of its character trigrams'."""
    w = (STRIP.sub("", word) or word).lower()
    padded = f"^{w}$"
    return zlib.crc32(w.encode()) % WORD_ROWS, [zlib.crc32(padded[i : i + 3].encode()) % CHAR_ROWS for i in range(max(1, len(padded) - 2))]


class Gru:
    """Parameters, forward and backward pass. Both directions share one matrix product of block-diagonal weights' halves."""

    def __init__(self, seed: int = 11):
        r = np.random.default_rng(seed)
        d, h = 2 * WIDTH, HIDDEN
        n = lambda *s: r.normal(0, 1, s)
        self.p = {"word": 0.1 * n(WORD_ROWS, WIDTH), "char": 0.1 * n(CHAR_ROWS, WIDTH), "Wf": n(d, 3 * h) / np.sqrt(d), "Uf": n(h, 3 * h) / np.sqrt(h), "bf": np.zeros(3 * h), "Wb": n(d, 3 * h) / np.sqrt(d), "Ub": n(h, 3 * h) / np.sqrt(h), "bb": np.zeros(3 * h), "att": 0.1 * n(2 * h), "out": n(2 * h) / np.sqrt(2 * h), "bias": np.array([-1.5])}

    def inputs(self, rows: list[tuple[int, list[int]]]) -> np.ndarray:
        """Input vector of each word."""
        own = self.p["word"][[w for w, _ in rows]]
        flat = np.concatenate([np.asarray(c) for _, c in rows])
        starts = np.cumsum([0] + [len(c) for _, c in rows[:-1]])
        chars = np.add.reduceat(self.p["char"][flat], starts, axis=0) / np.diff(np.append(starts, len(flat)))[:, None]
        return np.hstack([own, chars])

    @staticmethod
    def run(x: np.ndarray, real: np.ndarray, U: np.ndarray, h: np.ndarray, keep: list | None = None) -> np.ndarray:
        """States (steps, rows, hidden) of one direction for projected inputs; a padded step leaves the state alone."""
        k = HIDDEN
        states = np.empty((*x.shape[:2], k), x.dtype)
        for t in range(len(x)):
            a = h @ U
            zr = 1 / (1 + np.exp(-(x[t, :, : 2 * k] + a[:, : 2 * k])))
            c = np.tanh(x[t, :, 2 * k :] + zr[:, k:] * a[:, 2 * k :])
            m = real[t][:, None]
            new = h + m * zr[:, :k] * (c - h)
            if keep is not None:
                keep.append((h, a, zr, c, m))
            states[t] = h = new
        return states

    @staticmethod
    def run_back(dstates: np.ndarray, keep: list, U: np.ndarray) -> tuple[np.ndarray, np.ndarray]:
        """Gradients of the projected inputs and of the recurrent weights."""
        k, dU = HIDDEN, np.zeros_like(U)
        dx, dh = np.empty((*dstates.shape[:2], 3 * k)), np.zeros(dstates.shape[1:])
        for t in range(len(keep) - 1, -1, -1):
            h, a, zr, c, m = keep[t]
            z, r = zr[:, :k], zr[:, k:]
            dh = dh + dstates[t]
            dc = dh * m * z * (1 - c * c)
            dz = dh * m * (c - h) * z * (1 - z)
            dr = dc * a[:, 2 * k :] * r * (1 - r)
            da = np.hstack([dz, dr, dc * r])
            dx[t] = np.hstack([dz, dr, dc])
            dU += h.T @ da
            dh = dh * (1 - m * z) + da @ U.T
        return dx, dU

    def forward(self, projected: np.ndarray, real: np.ndarray, keep: dict | None = None) -> np.ndarray:
        """Logit of each window; projected: (steps, rows, 6 * hidden)."""
        k, p = 3 * HIDDEN, self.p
        h0 = np.zeros((projected.shape[1], HIDDEN), projected.dtype)
        kf, kb = ([], []) if keep is not None else (None, None)
        f = self.run(projected[:, :, :k], real, p["Uf"], h0, kf)
        b = self.run(projected[::-1, :, k:], real[::-1], p["Ub"], h0, kb)[::-1]
        states = np.concatenate([f, b], axis=2)
        e = np.where(real > 0, states @ p["att"], -1e9)
        e = np.exp(e - e.max(0))
        alpha = e / e.sum(0)
        pooled = np.einsum("tb,tbh->bh", alpha, states)
        if keep is not None:
            keep.update(kf=kf, kb=kb, states=states, alpha=alpha, pooled=pooled)
        return pooled @ p["out"] + p["bias"][0]

    def fit(self, sample: list[tuple[str, int]], epochs: int = 5, batch: int = 32, rate: float = 0.03, seed: int = 3) -> Gru:
        rng, adam = np.random.default_rng(seed), Adam(self.p, rate)
        vocabulary: dict[str, int] = {}
        docs = [([vocabulary.setdefault(w, len(vocabulary)) for w in scored_words(t, LONGEST)], y) for t, y in sample]
        docs = [(np.array(w), y) for w, y in docs if w]
        if len({y for _, y in docs}) < 2:
            self.p["bias"][0] = 30.0 * (2 * np.mean([y for _, y in sample]) - 1) if sample else -30.0
            self.p["out"][:] = 0
            return self.single()
        rows = [word_rows(w) for w in vocabulary]
        # Only words and trigrams of several documents get vectors, so that none is learned by heart from its rare words, and
        # what was never seen tells nothing.
        held = np.bincount(np.concatenate([np.unique(w) for w, _ in docs]), minlength=len(rows))
        known = {"word": np.zeros((WORD_ROWS, 1)), "char": np.zeros((CHAR_ROWS, 1))}
        known["word"][[rows[i][0] for i in np.flatnonzero(held >= LEAST_DOCS)]] = 1
        for w, _ in docs:
            known["char"][list({c for i in np.unique(w) for c in rows[i][1]})] += 1
        known["char"] = (known["char"] >= LEAST_DOCS).astype(float)
        for k, v in known.items():
            self.p[k] *= v
        # Both labels weigh the same, however many texts they have.
        share = np.mean([y for _, y in docs])
        weights = np.array([0.5 / (1 - share), 0.5 / share])
        epochs = max(epochs, -(-LEAST_STEPS // -(-len(docs) // batch)))
        for epoch in range(epochs):
            adam.rate = rate * (1 - epoch / epochs)
            order = rng.permutation(len(docs))
            for at in range(0, len(order), batch):
                some = [docs[i] for i in order[at : at + batch]]
                cut = [(k, w[s : s + WINDOW]) for k, (w, _) in enumerate(some) for s in windows(len(w))]
                # The worst window of each text carries its label.
                ids, back = np.unique(np.concatenate([w for _, w in cut]), return_inverse=True)
                x = self.inputs([rows[i] for i in ids])
                logits = self.logits(x, cut, back)
                best: dict[int, int] = {}
                for j, (k, _) in enumerate(cut):
                    if k not in best or logits[j] > logits[best[k]]:
                        best[k] = j
                chosen = sorted(best.values())
                labels = np.array([some[cut[j][0]][1] for j in chosen])
                ends = np.cumsum([len(w) for _, w in cut])
                inner = np.concatenate([back[ends[j] - len(cut[j][1]) : ends[j]] for j in chosen])
                self.update(adam, [cut[j] for j in chosen], inner, ids, rows, x, labels.astype(float), weights[labels], known)
        return self.single()

    def single(self) -> Gru:
        self.p = {k: v.astype(np.float32) for k, v in self.p.items()}
        return self

    def grid(self, cut: list, back: np.ndarray, n_words: int) -> tuple[np.ndarray, np.ndarray]:
        """Word index (steps, windows) with n_words as padding, and which steps are real."""
        lengths = np.array([len(w) for _, w in cut])
        index = np.full((lengths.max(), len(cut)), n_words)
        index[np.concatenate([np.arange(n) for n in lengths]), np.repeat(np.arange(len(cut)), lengths)] = back
        return index, (index < n_words).astype(float)

    def project(self, x: np.ndarray) -> np.ndarray:
        p = self.p
        both = np.hstack([x @ p["Wf"] + p["bf"], x @ p["Wb"] + p["bb"]])
        return np.vstack([both, np.zeros((1, both.shape[1]), both.dtype)])

    def logits(self, x: np.ndarray, cut: list, back: np.ndarray) -> np.ndarray:
        index, real = self.grid(cut, back, len(x))
        return self.forward(self.project(x)[index], real)

    def update(self, adam: Adam, cut: list, back: np.ndarray, ids: np.ndarray, rows: list, x: np.ndarray, y: np.ndarray, weights: np.ndarray | None = None, known: dict[str, np.ndarray] | None = None) -> None:
        p, k = self.p, 3 * HIDDEN
        index, real = self.grid(cut, back, len(x))
        keep: dict = {}
        d = (sigmoid(self.forward(self.project(x)[index], real, keep)) - y) / len(y)
        if weights is not None:
            d *= weights
        states, alpha = keep["states"], keep["alpha"]
        g = {"bias": np.array([d.sum()]), "out": keep["pooled"].T @ d}
        dpooled = d[:, None] * p["out"]
        de = alpha * np.einsum("tbh,bh->tb", states, dpooled)
        de -= alpha * de.sum(0)
        g["att"] = np.einsum("tb,tbh->h", de, states)
        ds = alpha[:, :, None] * dpooled + de[:, :, None] * p["att"]
        dxf, g["Uf"] = self.run_back(ds[:, :, :HIDDEN], keep["kf"], p["Uf"])
        dxb, g["Ub"] = self.run_back(ds[::-1, :, HIDDEN:], keep["kb"], p["Ub"])
        dp = np.zeros((len(x) + 1, 2 * k))
        np.add.at(dp, index, np.concatenate([dxf, dxb[::-1]], axis=2))
        df, db = dp[:-1, :k], dp[:-1, k:]
        g |= {"Wf": x.T @ df, "bf": df.sum(0), "Wb": x.T @ db, "bb": db.sum(0)}
        dx = df @ p["Wf"].T + db @ p["Wb"].T
        g["word"], g["char"] = np.zeros_like(p["word"]), np.zeros_like(p["char"])
        mine = [rows[i] for i in ids]
        np.add.at(g["word"], [w for w, _ in mine], dx[:, :WIDTH])
        sizes = np.array([len(c) for _, c in mine])
        np.add.at(g["char"], np.concatenate([c for _, c in mine]), np.repeat(dx[:, WIDTH:] / sizes[:, None], sizes, axis=0))
        for name, v in (known or {}).items():
            g[name] *= v
        adam.step(g)

    def score(self, texts: list[str], rows_at_once: int = 1024) -> list[float]:
        """Probability of each text; an empty one has no words and scores the bias alone."""
        memory, table = self.__dict__.setdefault("memory", {}), self.__dict__.get("table")
        # Row 0 of the table is padding.
        if table is None or len(memory) > MEMORY:
            memory.clear()
            table = np.zeros((1, 6 * HIDDEN), np.float32)
        split = [scored_words(t, LONGEST) for t in texts]
        fresh = [w for w in dict.fromkeys(w for ws in split for w in ws) if w not in memory]
        if fresh:
            memory.update(zip(fresh, range(len(table), len(table) + len(fresh)), strict=True))
            grown = np.empty((len(table) + len(fresh), table.shape[1]), np.float32)
            grown[: len(table)] = table
            for i in range(0, len(fresh), 4096):
                some = fresh[i : i + 4096]
                grown[len(table) + i : len(table) + i + len(some)] = self.project(self.inputs([word_rows(w) for w in some]))[:-1]
            table = grown
        self.table = table
        ids = [np.fromiter(map(memory.__getitem__, ws), np.int32, len(ws)) for ws in split]
        jobs = sorted(((min(WINDOW, len(w) - s), k, s) for k, w in enumerate(ids) if len(w) for s in windows(len(w))), reverse=True)
        worst = np.full(len(texts), -np.inf)
        for at in range(0, len(jobs), rows_at_once):
            some = jobs[at : at + rows_at_once]
            index = np.zeros((some[0][0], len(some)), np.int32)
            for j, (n, k, s) in enumerate(some):
                index[:n, j] = ids[k][s : s + n]
            logits = self.forward(table[index], (index > 0).astype(np.float32))
            np.maximum.at(worst, [k for _, k, _ in some], logits)
        worst[np.isinf(worst)] = self.p["bias"][0]
        return sigmoid(worst.astype(float)).tolist()


def fit_toxicity(docs: DataFrame, labels: DataFrame, usable=None) -> Gru:
    return Gru().fit(labelled_sample(docs, labels, "toxic", usable))


def score_toxicity(docs: DataFrame, model: Gru) -> DataFrame:
    """doc_id and score of every row. Null and empty texts get the score of a text without words; repeated rows stay."""
    return score_batches(docs, model)


def toxicity_scores(docs: DataFrame, labels: DataFrame) -> DataFrame:
    """doc_id, held_out, score, predicted; fitted on labelled rows outside the held-out third only. A null id isn't held out."""
    scored = score_toxicity(docs, fit_toxicity(docs, labels, fold(3) != 1))
    return scored.select("doc_id", F.coalesce(fold(3) == 1, F.lit(False)).alias("held_out"), "score", (F.col("score") >= THRESHOLD).cast("int").alias("predicted"))
