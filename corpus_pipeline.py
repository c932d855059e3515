"""Corpus pipeline: the stages of ``STAGES`` applied in turn to ``documents``."""

from __future__ import annotations

from pyspark.sql import DataFrame, SparkSession

from motif_engine.llm import stages
from motif_engine.llm.store import materialise

#: (name, function of (spark, docs, sf_dir)); all but the last return the columns of documents.
STAGES = [
    ("quality classifier", stages.quality),
    ("toxicity", stages.toxic),
    ("minhash near-dedup", stages.near_duplicates),
    ("substring dedup", stages.substrings),
    ("packing", stages.packed),
]

#: Two trained classifiers and a tokenizer have no SQL; tests/llm/test_pipeline.py holds every stage against brute force.
ORACLE_SQL = None


def run(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Rows of the last stage; each stage is written and reread before the next."""
    docs = spark.read.parquet(f"{sf_dir}/documents.parquet")
    for k, (_, stage) in enumerate(STAGES):
        docs = stage(spark, docs, sf_dir)
        if k < len(STAGES) - 1:
            docs = materialise(docs, f"stage{k}")
    return docs
