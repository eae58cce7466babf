"""The engine from SQL: views of readings, slices, forecasts and shares, and the functions of ``udfs``."""

from __future__ import annotations

from pyspark.sql import DataFrame, SparkSession

from gridpulse.functions import udfs
from gridpulse.model import DILATED, Profile
from gridpulse.operators import forecast, outlier


def register(spark: SparkSession, readings: DataFrame, profile: Profile = DILATED, prefix: str = "") -> None:
    """Make views ``readings``, ``slices``, ``windows``, ``v_forecast`` and ``v_share``; nothing runs yet."""
    udfs.register(spark)
    slices = forecast.slices(readings, profile)
    windows = forecast.rollup(forecast.both_levels(slices), profile.ladder)
    views = {
        "readings": readings,
        "slices": slices,
        "windows": windows,
        "v_forecast": forecast.on_close(windows, profile),
        "v_share": outlier.with_percent(outlier.house_share(readings, profile)),
    }
    for name, df in views.items():
        df.createOrReplaceTempView(prefix + name)
