"""Documents to packed training sequences: toxicity, near duplicates, secrets, mixing, packing."""

from __future__ import annotations

from pyspark.sql import DataFrame, SparkSession

from distindex.llm import stages
from distindex.llm.common import save

STAGES = [
    ("toxicity", stages.toxicity),
    ("simhash_near_dedup", stages.near_dedup),
    ("secret_scan", stages.secrets),
    ("source_mixing", stages.mixing),
    ("packing", stages.packing),
]

# A trained classifier and 64-bit XXH64 fingerprints have no SQL form; tests use brute force.
ORACLE_SQL = None


def run(spark: SparkSession, sf_dir: str) -> DataFrame:
    """All stages in order; each reads what the one before wrote to the shared folder."""
    docs = spark.read.parquet(f"{sf_dir}/documents.parquet")
    for name, stage in STAGES[:-1]:
        docs = save(stage(spark, docs, sf_dir), f"stage-{name}")
    return STAGES[-1][1](spark, docs, sf_dir)
