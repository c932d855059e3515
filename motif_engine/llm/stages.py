"""Stages of the corpus pipeline: ``(spark, docs, sf_dir)`` to the rows and columns of documents that remain."""

from __future__ import annotations

from motif_engine import _tokenizer_assets
from pyspark.sql import DataFrame, SparkSession

from motif_engine.llm import minhash, packing, substring, toxicity
from motif_engine.llm import quality as co_training


def quality(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """Documents that the quality classifier does not reject."""
    return co_training.keep(docs, co_training.fit(docs, spark.read.parquet(f"{sf_dir}/labels.parquet")))


def toxic(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """Documents that are not toxic."""
    return toxicity.keep(docs, toxicity.fit(docs, spark.read.parquet(f"{sf_dir}/labels.parquet")))


def near_duplicates(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """One document of each group linked at a similarity of 0.8 of five-word shingles; rows without an id stay."""
    found = minhash.near_duplicates(docs, width=5, percent=80)
    gone = found.where("not kept").select("doc_id")
    return docs.join(gone, "doc_id", "left_anti").select(*docs.columns)


def substrings(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """Documents without the words that repeat a passage of an earlier one."""
    return substring.cleaned(docs)


def packed(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """Pieces of the remaining documents in windows of 1024 ids."""
    return packing.pack(docs, _tokenizer_assets.path("byte_bpe_50k.json"))
