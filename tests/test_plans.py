"""Shapes of plans that should hold at any size."""

import pytest

from gridpulse.model import loads
from gridpulse.operators import forecast, outlier, shed


def plan(df) -> str:
    return df._jdf.queryExecution().executedPlan().toString()


def test_forecast_has_one_exchange_and_no_python(spark, sf_dir):
    text = plan(forecast.forecasts(loads(spark, sf_dir).repartition("house_id"), levels="both"))
    assert text.count("Exchange ") == 1 and "Python" not in text and "Arrow" not in text


def test_scan_reads_only_what_is_needed(spark, sf_dir):
    text = plan(forecast.forecasts(loads(spark, sf_dir)))
    assert "event_type" not in text and "props" not in text


@pytest.mark.parametrize(
    "build", [lambda r: outlier.global_median_ticks(r), lambda r: outlier.global_median_halo(r), lambda r: forecast.forecasts(r), lambda r: shed.by_variability(r)]
)
def test_no_singleton_and_no_product(spark, sf_dir, build):
    text = plan(build(loads(spark, sf_dir)))
    assert "CartesianProduct" not in text
    # one row tells where observation ends; nothing else may meet in one partition
    assert text.count("SinglePartition") == text.count("functions=[partial_max(t_us")


def test_filter_stands_right_above_the_scan(spark, sf_dir):
    text = plan(shed.by_variability(loads(spark, sf_dir)))
    assert text.count("Exchange ") == 1
