"""What several operators share: reading tables, cutting lineage, Arrow batches of text."""

from __future__ import annotations

import re
import tempfile
from collections.abc import Iterator

import pyarrow as pa
import pyarrow.compute
from pyspark.sql import DataFrame, SparkSession

#: Characters of text that a Python worker handles at a time; a longer text is a batch of its own.
BATCH_CHARS = 4_000_000
#: Letters that two pieces of a word without other signs share.
OVERLAP = 16
PIECE = re.compile(r"[^\W_]+|[\W_]+")


def table(spark: SparkSession, sf_dir: str, name: str) -> DataFrame:
    return spark.read.parquet(f"{sf_dir}/{name}.parquet")


def shared_checkpoints(spark: SparkSession) -> None:
    """Make sure that there is a checkpoint folder: the cluster's own, or a temporary one in local mode only."""
    sc = spark.sparkContext
    if sc.getCheckpointDir() is not None:
        return
    if named := spark.conf.get("spark.checkpoint.dir", None):
        sc.setCheckpointDir(named)
    elif sc.master.startswith("local[") or sc.master == "local":
        sc.setCheckpointDir(tempfile.mkdtemp(prefix="checkpoints-"))
    else:
        raise RuntimeError("spark.checkpoint.dir must name a folder that all executors share")


def materialize(df: DataFrame) -> DataFrame:
    """Compute once and cut the lineage; the copy lies in the shared checkpoint folder."""
    shared_checkpoints(df.sparkSession)
    return df.checkpoint(eager=True)


def text_chunks(batches: Iterator[pa.RecordBatch], column: str = "text", limit: int = BATCH_CHARS) -> Iterator[pa.RecordBatch]:
    """The same rows in order, in slices of about ``limit`` bytes of text; no text is cut."""
    for batch in batches:
        if not batch.num_rows:
            continue
        lengths = pa.compute.fill_null(pa.compute.binary_length(batch.column(column)), 0).to_pylist()
        start = held = 0
        for i, n in enumerate(lengths):
            if i > start and held + n > limit:
                yield batch.slice(start, i - start)
                start, held = i, 0
            held += n
        yield batch.slice(start)


def scored_words(text: str, limit: int) -> list[str]:
    """The words of a text; one of more than ``limit`` characters as its letters and signs in turn, long ones in overlapping pieces."""
    words = text.split()
    if max(map(len, words), default=0) <= limit:
        return words
    out = []
    for w in words:
        for part in [w] if len(w) <= limit else PIECE.findall(w):
            out += [part[i : i + limit] for i in range(0, max(1, len(part) - OVERLAP), limit - OVERLAP)]
    return out
