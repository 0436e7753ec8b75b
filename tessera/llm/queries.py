"""The queries of this subpackage: each applies one operator to its whole table."""

from __future__ import annotations

from pyspark.sql import DataFrame, SparkSession

from tessera.llm.bpe import bpe_encode
from tessera.llm.common import table
from tessera.llm.decontamination import contaminated
from tessera.llm.hnsw import embedding_links
from tessera.llm.html_text import extract_text
from tessera.llm.licenses import license_oracle, scan_licenses
from tessera.llm.minhash import near_duplicates
from tessera.llm.pii import pii_digest
from tessera.llm.quality import quality_scores
from tessera.llm.sharding import bounded_ring_shards
from tessera.llm.toxicity import toxicity_scores


def op1_quality(spark: SparkSession, sf_dir: str) -> DataFrame:
    return quality_scores(table(spark, sf_dir, "documents"), table(spark, sf_dir, "labels"))


def op2_ring_shards(spark: SparkSession, sf_dir: str) -> DataFrame:
    return bounded_ring_shards(table(spark, sf_dir, "documents"), 8)


def op3_licenses(spark: SparkSession, sf_dir: str) -> DataFrame:
    return scan_licenses(table(spark, sf_dir, "documents")).drop("places")


def op4_hnsw(spark: SparkSession, sf_dir: str) -> DataFrame:
    return embedding_links(table(spark, sf_dir, "embeddings"))


def op5_html_text(spark: SparkSession, sf_dir: str) -> DataFrame:
    return extract_text(table(spark, sf_dir, "pages"))


def op6_minhash(spark: SparkSession, sf_dir: str) -> DataFrame:
    return near_duplicates(table(spark, sf_dir, "documents"))


def op7_pii(spark: SparkSession, sf_dir: str) -> DataFrame:
    return pii_digest(table(spark, sf_dir, "documents"))


def op8_decontamination(spark: SparkSession, sf_dir: str) -> DataFrame:
    return contaminated(table(spark, sf_dir, "documents"), table(spark, sf_dir, "benchmark"))


def op9_toxicity(spark: SparkSession, sf_dir: str) -> DataFrame:
    return toxicity_scores(table(spark, sf_dir, "documents"), table(spark, sf_dir, "labels"))


def op10_bpe(spark: SparkSession, sf_dir: str) -> DataFrame:
    from tessera import _tokenizer_assets

    coded = bpe_encode(table(spark, sf_dir, "documents"), _tokenizer_assets.path("byte_bpe_50k.json"), keep_ids=False)
    return coded.select("doc_id", "n_tokens", "ids_sha256", "decoded_sha256")


QUERIES = {"op1_quality": op1_quality, "op2_ring_shards": op2_ring_shards, "op3_licenses": op3_licenses, "op4_hnsw": op4_hnsw, "op5_html_text": op5_html_text, "op6_minhash": op6_minhash, "op7_pii": op7_pii, "op8_decontamination": op8_decontamination, "op9_toxicity": op9_toxicity, "op10_bpe": op10_bpe}
ORACLES: dict[str, str] = {"op3_licenses": license_oracle()}
