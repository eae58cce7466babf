"""How the parts are put together: one filtered table for independent queries, and state that can be dealt anew."""

from __future__ import annotations

from pyspark.sql import DataFrame, SparkSession

from gridpulse.model import DILATED, Profile
from gridpulse.operators import forecast, shed
from gridpulse.sources import sinks
from gridpulse.streaming import drivers


def filtered(spark: SparkSession, fed: DataFrame, profile: Profile = DILATED) -> tuple[DataFrame, DataFrame]:
    """Loads and heartbeats that the filter lets through, from a table that it writes once.

    The queries that read it are independent of each other: each is dealt,
    sized and restarted on its own.
    """
    path = drivers.place(spark, "filtered")
    made = shed.pipeline(fed, profile.theta, beat_us=profile.hb_us)
    sinks.parquet(made, path, ("kind",))
    back = spark.read.schema(made.schema).parquet(path)
    return shed.readings_of(back), shed.beats_of(back)


def from_slices(spark: SparkSession, path: str, partitions: int, profile: Profile = DILATED, levels: str = "plug") -> DataFrame:
    """Forecasts from slices that an earlier run has written, dealt to any number of partitions.

    A running stream keeps the partitions of its state for good; slices are all
    that the forecast has to remember, so a query is scaled out by going on
    from them.
    """
    slices = spark.read.parquet(path).repartition(partitions, "house_id")
    leveled = {"plug": forecast.plug_level, "house": forecast.house_level, "both": forecast.both_levels}[levels](slices)
    return forecast.on_close(forecast.rollup(leveled, profile.ladder), profile)
