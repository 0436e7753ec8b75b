"""A corpus from raw documents to tokens: five stages, each of which works on all that the one before has kept."""

from __future__ import annotations

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from tessera.llm.bpe import bpe_encode
from tessera.llm.common import materialize, table
from tessera.llm.decontamination import without_contaminated
from tessera.llm.minhash import near_duplicates
from tessera.llm.pii import find_pii, redacted
from tessera.llm.toxicity import THRESHOLD, fit_toxicity
from tessera.llm.training import keep_below


def toxicity(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """Rejects documents that score as toxic."""
    return keep_below(docs, fit_toxicity(docs, table(spark, sf_dir, "labels")), THRESHOLD)


def near_dedup(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """Keeps the document of least id of each group of near copies, and documents without an id."""
    kept = near_duplicates(docs).filter("kept").select("doc_id").distinct()
    one = docs.join(kept, "doc_id", "left_semi").dropDuplicates(["doc_id", "text"])
    return one.unionByName(docs.filter("doc_id is null")).select(docs.columns)


def decontamination(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """Drops documents that hold a benchmark item or most of one."""
    return without_contaminated(docs, table(spark, sf_dir, "benchmark"))


def pii(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """Puts the kind in the place of each piece of personal data; a null text stays null."""
    others = [c for c in docs.columns if c not in ("doc_id", "text")]
    marked = docs.withColumn("__null", F.col("text").isNull())
    found = find_pii(marked, keep=(*others, "__null"))
    out = found.withColumn("text", F.when(~F.col("__null"), redacted(F.col("found_text"), F.col("spans"))))
    if "n_chars" in docs.columns:
        out = out.withColumn("n_chars", F.when(F.size("spans") > 0, F.length("text").cast(docs.schema["n_chars"].dataType)).otherwise(F.col("n_chars")))
    return out.select(docs.columns)


def tokens(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """Token ids of every text, with digests of them and of what they decode to."""
    from tessera import _tokenizer_assets

    return bpe_encode(docs, _tokenizer_assets.path("byte_bpe_50k.json")).drop("decoded")


STAGES = [("toxicity", toxicity), ("minhash", near_dedup), ("decontamination", decontamination), ("pii", pii), ("bpe", tokens)]

#: SQL can't express the trained scorer; tests hold the stages against plain versions.
ORACLE_SQL = None


def run(spark: SparkSession, sf_dir: str) -> DataFrame:
    docs = table(spark, sf_dir, "documents")
    for _, stage in STAGES[:-1]:
        docs = materialize(stage(spark, docs, sf_dir))
    return STAGES[-1][1](spark, docs, sf_dir)
