"""A corpus pipeline of the operators in routed_sketch.llm: STAGES, run() and ORACLE_SQL."""

from __future__ import annotations

from pyspark.sql import DataFrame, SparkSession

from routed_sketch.llm import stages
from routed_sketch.llm.common import new_path

STAGES = stages.STAGES
#: Language identification and packing are learned or ordered choices that SQL can't state.
ORACLE_SQL = None


def run(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Apply the stages to documents, each written as Parquet and read again for the next."""
    docs = spark.read.parquet(f"{sf_dir}/documents.parquet")
    for name, stage in STAGES[:-1]:
        path = new_path(spark, f"stage-{name}")
        stage(spark, docs, sf_dir).write.parquet(path)
        docs = spark.read.parquet(path)
    return STAGES[-1][1](spark, docs, sf_dir)
