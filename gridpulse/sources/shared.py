"""The folder that the driver and all executors see.

It is the one named by ``spark.checkpoint.dir``.  Only a session on one machine
may do without that setting, and gets a temporary folder of its own; on a
cluster such a folder would be another one on every machine.
"""

from __future__ import annotations

import tempfile

from pyspark.sql import SparkSession


def folder(spark: SparkSession) -> str:
    named = spark.conf.get("spark.checkpoint.dir", None)
    if named:
        return named.rstrip("/")
    context = spark.sparkContext
    if not context.master.startswith("local"):
        raise ValueError("spark.checkpoint.dir has to name a folder that all executors share")
    if not context.getCheckpointDir():
        context.setCheckpointDir(tempfile.mkdtemp(prefix="gridpulse-"))
    return context.getCheckpointDir().rstrip("/")
