"""A corpus pipeline of five stages: what each keeps is written and read again as the next one's input.

The last stage returns pieces of packed sequences; the others return the columns of documents.
"""

from __future__ import annotations

from pyspark.sql import DataFrame, SparkSession

from lexiforge.llm import stages

STAGES = [
    ("toxicity", stages.toxicity_stage),
    ("exact_dedup", stages.exact_dedup_stage),
    ("near_dedup", stages.near_copies_stage),
    ("mixing", stages.mixing_stage),
    ("packing", stages.packing_stage),
]

#: A trained model, fingerprints of another hash and balanced samples have no SQL; tests compare the stages
#: with brute-force versions.
ORACLE_SQL = None


def run(spark: SparkSession, sf_dir: str) -> DataFrame:
    return stages.chained(spark, sf_dir, STAGES)
