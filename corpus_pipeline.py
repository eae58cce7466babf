"""The corpus pipeline: five stages, each written and read again before the next."""

from __future__ import annotations

from pyspark.sql import DataFrame, SparkSession

from gridpulse.llm import decontaminate, lattice, repetition, secrets, setsketch
from gridpulse.llm.scratch import written

#: Name and function of each stage; a function takes the session, the documents so far and the folder of the tables.
STAGES = [
    ("quality_rules", repetition.stage),
    ("near_duplicates", setsketch.stage),
    ("decontamination", decontaminate.stage),
    ("secret_scan", secrets.stage),
    ("piece_encoding", lattice.stage),
]

#: Suffix arrays, string tiling and sampling have no SQL; tests hold the result against a brute-force version.
ORACLE_SQL = None


def run(spark: SparkSession, sf_dir: str) -> DataFrame:
    """All stages over ``documents``."""
    docs = spark.read.parquet(f"{sf_dir}/documents.parquet")
    for name, stage in STAGES[:-1]:
        docs = written(stage(spark, docs, sf_dir), name)
    return STAGES[-1][1](spark, docs, sf_dir)
