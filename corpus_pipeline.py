"""From raw documents to packed training sequences: quality, toxicity, near duplicates, packing."""

from __future__ import annotations

from pyspark.sql import DataFrame, SparkSession

from windowed_entailment.llm.common import checkpoint
from windowed_entailment.llm.neardup import keep_one_of_each
from windowed_entailment.llm.packing import pack_stage
from windowed_entailment.llm.quality import keep_good
from windowed_entailment.llm.toxicity import keep_harmless

STAGES = [
    ("quality", keep_good),
    ("toxicity", keep_harmless),
    ("near_duplicates", keep_one_of_each),
    ("packing", pack_stage),
]

# The classifiers are trained models, which SQL cannot express; a test compares the near-duplicate stage with brute force.
ORACLE_SQL = None


def run(spark: SparkSession, sf_dir: str) -> DataFrame:
    """All stages over documents; each stage's rows are written to the shared checkpoint folder and read by the next."""
    docs = spark.read.parquet(f"{sf_dir}/documents.parquet")
    for i, (_, stage) in enumerate(STAGES):
        docs = stage(spark, docs, sf_dir)
        if i < len(STAGES) - 1:
            docs = checkpoint(docs)
    return docs
