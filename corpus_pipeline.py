"""A corpus pipeline: quality classifier, language identification, near-duplicates, mixing, packing."""

from __future__ import annotations

from pyspark.sql import DataFrame, SparkSession

from revnear.llm import langid, mixing, packing, quality, simhash
from revnear.plans.shared import materialise

STAGES = [
    ("quality", quality.stage),
    ("language", langid.stage),
    ("near_duplicates", simhash.stage),
    ("mixing", mixing.stage),
    ("packing", packing.stage),
]

#: No SQL: the learned stages can't be expressed in it. tests/llm compares each stage with a plain computation.
ORACLE_SQL = None


def run(spark: SparkSession, sf_dir: str) -> DataFrame:
    """The stages in order, each written to the shared folder and read again for the next."""
    docs = spark.read.parquet(f"{sf_dir}/documents.parquet")
    for name, stage in STAGES[:-1]:
        docs = materialise(stage(spark, docs, sf_dir), name)
    return STAGES[-1][1](spark, docs, sf_dir)
