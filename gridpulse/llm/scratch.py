"""Intermediate tables in the folder that all executors share.

The folder is the one named by ``spark.checkpoint.dir``.  A session without
that setting gets a temporary folder if it runs on one machine, and an error
on a cluster, whose executors would not see it.  A lost executor costs a
re-read, not a recomputation.
"""

from __future__ import annotations

import uuid

from pyspark.sql import DataFrame, SparkSession

from gridpulse.sources.shared import folder


def place(spark: SparkSession, name: str) -> str:
    return f"{folder(spark)}/{name}-{uuid.uuid4().hex}"


def written(df: DataFrame, name: str) -> DataFrame:
    """``df`` as a table in the shared folder, read back."""
    spark = df.sparkSession
    path = place(spark, name)
    df.write.option("compression", "zstd").parquet(path)
    return spark.read.schema(df.schema).parquet(path)
