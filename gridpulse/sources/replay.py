"""A dense trace for benchmarks: one reading a second and plug, in plateaus with bursts, made anew from hashes."""

from __future__ import annotations

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from gridpulse.model import ADDRESS, SECOND, keyed


def dense(spark: SparkSession, plugs: int, seconds: int, start_us: int = 1_704_067_200 * SECOND, partitions: int | None = None) -> DataFrame:
    """Readings of ``plugs`` plugs over ``seconds`` seconds, in time order of ``event_id``."""
    rows = spark.range(0, plugs * seconds, 1, partitions or spark.sparkContext.defaultParallelism)
    plug, second = F.col("id") % plugs, F.expr(f"id div {plugs}")
    level = F.pmod(F.xxhash64(plug, F.expr(f"id div {plugs} div 600")), F.lit(20_000))  # a plateau of ten minutes
    burst = F.when(F.pmod(F.xxhash64(plug, second, F.lit(1)), F.lit(50)) == 0, F.pmod(F.xxhash64(second, plug), F.lit(3_000))).otherwise(0)
    noise = F.pmod(F.xxhash64(second, F.lit(2), plug), F.lit(40))
    made = rows.select(F.col("id").alias("event_id"), (F.lit(start_us) + second * SECOND).alias("t_us"), plug.alias("plug_key"), (level + burst + noise).cast("bigint").alias("v"))
    return keyed(made).select(*ADDRESS)
