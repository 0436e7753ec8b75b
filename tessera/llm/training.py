"""Labelled samples and the optimizer that the trained scorers share."""

from __future__ import annotations

import numpy as np
from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

#: Labelled documents that a scorer is fitted on, at most: of each label half as many, those of lowest hash. Nothing else is bounded.
FIT_ROWS = 2000
#: Bytes of a text that a scorer is fitted on, at most, so that the sample's size is bounded; of longer ones nothing is learned.
FIT_BYTES = 64_000
#: Bytes of text that a scorer holds at a time.
SCORE_CHARS = 1_000_000
#: Steps of the optimizer, at least, for samples so small that the usual rounds over them are fewer.
LEAST_STEPS = 315


def fold(modulus: int, id_col: str = "doc_id") -> Column:
    return F.crc32(F.col(id_col).cast("string").cast("binary")) % modulus


def labelled_sample(docs: DataFrame, labels: DataFrame, label: str, usable: Column | None = None, rows: int = FIT_ROWS) -> list[tuple[str, int]]:
    """(text, label) of at most ``rows`` labelled documents, by hash of the id; the ids travel to the texts, not the texts to them."""
    picked = labels.filter(F.col(label).isin(0, 1) & F.col("doc_id").isNotNull())
    picked = picked.filter(usable) if usable is not None else picked
    lowest = lambda y: picked.filter(F.col(label) == y).select("doc_id", F.col(label).alias("__y")).orderBy(F.xxhash64("doc_id"), "doc_id").limit(rows // 2)
    picked = lowest(0).unionAll(lowest(1))
    found = docs.select("doc_id", "text").filter(F.coalesce(F.octet_length("text"), F.lit(0)) <= FIT_BYTES).join(F.broadcast(picked), "doc_id").select("doc_id", "__y", F.coalesce("text", F.lit("")).alias("text")).collect()
    return [(r.text, r["__y"]) for r in sorted(found, key=lambda r: (r.doc_id, r.text))][: 2 * rows]


class Adam:
    def __init__(self, params: dict[str, np.ndarray], rate: float = 0.01):
        self.params, self.rate, self.t = params, rate, 0
        self.m = {k: np.zeros_like(v) for k, v in params.items()}
        self.v = {k: np.zeros_like(v) for k, v in params.items()}

    def step(self, grads: dict[str, np.ndarray]) -> None:
        self.t += 1
        for k, g in grads.items():
            self.m[k] += 0.1 * (g - self.m[k])
            self.v[k] += 0.001 * (g * g - self.v[k])
            self.params[k] -= self.rate * (self.m[k] / (1 - 0.9**self.t)) / (np.sqrt(self.v[k] / (1 - 0.999**self.t)) + 1e-8)


def sigmoid(x: np.ndarray) -> np.ndarray:
    return 1 / (1 + np.exp(-np.clip(x, -30, 30)))


def score_batches(docs: DataFrame, model, id_col: str = "doc_id", text_col: str = "text") -> DataFrame:
    """Id and score of every row; the model, of fixed size, is broadcast."""
    import pyarrow as pa

    from tessera.llm.common import text_chunks

    held = docs.sparkSession.sparkContext.broadcast(model)
    kind = docs.schema[id_col].dataType.simpleString()

    def run(batches):
        for batch in text_chunks(batches, limit=SCORE_CHARS):
            scores = held.value.score([t or "" for t in batch.column("text").to_pylist()])
            yield pa.RecordBatch.from_arrays([batch.column("id"), pa.array(scores, pa.float64())], names=[id_col, "score"])

    return docs.select(F.col(id_col).alias("id"), F.col(text_col).alias("text")).mapInArrow(run, f"`{id_col}` {kind}, score double")


def keep_below(docs: DataFrame, model, threshold: float, text_col: str = "text") -> DataFrame:
    """The rows of ``docs``, all columns, whose text scores below the threshold."""
    import pyarrow as pa

    from tessera.llm.common import text_chunks

    held = docs.sparkSession.sparkContext.broadcast(model)

    def run(batches):
        for batch in text_chunks(batches, text_col, SCORE_CHARS):
            scores = held.value.score([t or "" for t in batch.column(text_col).to_pylist()])
            yield batch.filter(pa.array([s < threshold for s in scores], pa.bool_()))

    return docs.mapInArrow(run, docs.schema)
