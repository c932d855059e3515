"""Registered queries of the corpus operators: thin calls with production parameters."""

from __future__ import annotations

from motif_engine import _tokenizer_assets
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from motif_engine.llm import bpe, cross_polytope, html_text, license_scan, minhash, packing, quality, sorted_projection, substring, toxicity
from motif_engine.llm.oracle import ORACLE_SQL  # noqa: F401 - registered by the entry module


def _table(spark: SparkSession, sf_dir: str, name: str) -> DataFrame:
    return spark.read.parquet(f"{sf_dir}/{name}.parquet")


def op1_html_text(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Main text of every page."""
    return html_text.extract(_table(spark, sf_dir, "pages"))


def op2_packing(spark: SparkSession, sf_dir: str) -> DataFrame:
    """All documents packed into windows of 1024 ids."""
    return packing.pack(_table(spark, sf_dir, "documents"), _tokenizer_assets.path("byte_bpe_50k.json"))


def op3_quality(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Quality scores of all documents by co-trained views."""
    docs = _table(spark, sf_dir, "documents")
    return quality.score(docs, quality.fit(docs, _table(spark, sf_dir, "labels")))


def op4_embedding_dedup(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Groups of near-duplicate vectors and their numbers of links."""
    return sorted_projection.near_duplicates(_table(spark, sf_dir, "embeddings"))


def op5_license_scan(spark: SparkSession, sf_dir: str) -> DataFrame:
    """License phrases and templates in every document."""
    return license_scan.scan(_table(spark, sf_dir, "documents"))


def op7_ann(spark: SparkSession, sf_dir: str) -> DataFrame:
    """The 20 nearest vectors of every twentieth one."""
    return cross_polytope.neighbours(_table(spark, sf_dir, "embeddings"), F.col("vec_id") % 20 == 0)


def op6_substring(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Words of every document that repeat a window of a smaller one."""
    return substring.remove_repeats(_table(spark, sf_dir, "documents"))


def op8_minhash(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Groups of near-duplicate documents."""
    return minhash.near_duplicates(_table(spark, sf_dir, "documents"))


def op9_toxicity(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Expected severity of all documents."""
    docs = _table(spark, sf_dir, "documents")
    return toxicity.score(docs, toxicity.fit(docs, _table(spark, sf_dir, "labels")))


def op10_bpe(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Ids of every document and back."""
    return bpe.round_trip(_table(spark, sf_dir, "documents"),
                          _tokenizer_assets.path("byte_bpe_50k.tiktoken"), _tokenizer_assets.PATTERN)


QUERIES = {"op1_html_text": op1_html_text, "op2_packing": op2_packing, "op3_quality": op3_quality, "op4_embedding_dedup": op4_embedding_dedup,
           "op5_license_scan": op5_license_scan, "op7_ann": op7_ann, "op6_substring": op6_substring, "op8_minhash": op8_minhash, "op9_toxicity": op9_toxicity, "op10_bpe": op10_bpe}
