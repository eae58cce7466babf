"""Every smart-meter query and its DuckDB twin, by name."""

from __future__ import annotations

from collections.abc import Callable

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from gridpulse.model import DAILY, DAY, DILATED, FIRST_DAY, HOUR, LINE_ORDER, Profile, gapped, line_loads, loads, repeated, works
from gridpulse.operators import correction, forecast, measures, outlier, shed
from gridpulse.plans import deploy, oracles, supporting

Query = Callable[[SparkSession, str], DataFrame]
P = DILATED
READING = ["event_id", "plug_key", "t_us", "v"]
THETAS = (0, 500, 1000, 2000, 5000)


def on_loads(f: Callable[[DataFrame], DataFrame], *columns: str) -> Query:
    """A query over the load readings of the events table."""
    return on_table(loads, f, *columns)


def on_table(source: Query, f: Callable[[DataFrame], DataFrame], *columns: str) -> Query:
    """A query over one source.  In its result -1 stands for a missing whole number, none of which is negative."""

    def query(spark: SparkSession, sf_dir: str) -> DataFrame:
        out = f(source(spark, sf_dir))
        out = out.select(*columns) if columns else out
        return out.fillna(-1, [c for c in ("median2", "leave_us") if c in out.columns])

    return query


def ticked(df: DataFrame, profile: Profile = P) -> DataFrame:
    return df.withColumn("tick_us", F.col("tick") * profile.hb_us).drop("tick")


def _thetas(readings: DataFrame) -> DataFrame:
    return readings.select("plug_key").distinct().select("plug_key", (300 + 100 * (F.col("plug_key") % 8)).alias("theta"))


def _fed(readings: DataFrame) -> DataFrame:
    """Faulty loads, and the work readings that come with them."""
    both = readings.join(works(readings).select("event_id", "work"), "event_id")
    fed = repeated(both).select("event_id", "t_us", "house_id", "household_id", "plug_key", F.explode(F.array(F.struct(F.lit("load").alias("kind"), F.col("v").alias("v")), F.struct(F.lit("work").alias("kind"), F.col("work").alias("v")))).alias("r"))
    return fed.select("event_id", "t_us", "house_id", "household_id", "plug_key", "r.kind", "r.v")


def _filtered(readings: DataFrame, beat_us: int | None = None) -> DataFrame:
    return shed.pipeline(_fed(readings), P.theta, beat_us=beat_us)


def _gap_slices(readings: DataFrame) -> DataFrame:
    return forecast.slices(gapped(readings), P, works(readings))


def _corrected(readings: DataFrame) -> DataFrame:
    fixed = correction.corrected(_gap_slices(readings), P)
    return forecast.on_close(forecast.rollup(forecast.plug_level(fixed), (1,)), Profile(ladder=(1,)))


def _corrected_all(readings: DataFrame) -> DataFrame:
    """All sizes, plugs and houses."""
    fixed = correction.corrected(_gap_slices(readings), P)
    return forecast.on_close(forecast.rollup(forecast.both_levels(fixed), P.ladder), P)


def _shed_bins(levels: str, days: int | None = 4) -> Callable[[DataFrame], DataFrame]:
    """Of the first ``days`` days, or of the whole table; ``n_lost`` counts windows that shedding leaves without a forecast."""

    def f(readings: DataFrame) -> DataFrame:
        first = readings.where(F.col("t_us") < (FIRST_DAY + days) * DAY) if days else readings
        errors = measures.shed_errors(first, THETAS, Profile(ladder=(1,)), levels)
        return errors.groupBy("theta", F.expr("win_id div 6").alias("bin")).agg(*measures.milli_percentiles(F.col("err4")), F.count("*").alias("n_windows"), F.count_if(F.col("err4").isNull()).alias("n_lost")).fillna(-1, ["p10", "p50", "p90"])

    return f


def _shed_sizes(readings: DataFrame) -> DataFrame:
    errors = measures.shed_errors(readings, THETAS, P, "plug")
    return errors.groupBy("size", "theta").agg(*measures.milli_percentiles(F.col("err4"), (0.5, 0.9)), F.count("*").alias("n_windows"), F.count_if(F.col("err4").isNull()).alias("n_lost"))


def _suppressed(spark: SparkSession, sf_dir: str) -> DataFrame:
    rows = shed.drop_same_stamp(line_loads(spark, sf_dir), LINE_ORDER).withColumn("event_id", F.lit(0).cast("bigint"))
    sent = outlier.plug_updates(rows, DAILY).groupBy("win").agg(F.count("*").alias("n_sent"))
    return outlier.each_window(rows, DAILY).groupBy("win").agg(F.count("*").alias("n_all")).join(sent, "win")


def _updates(readings: DataFrame) -> DataFrame:
    return outlier.plug_updates(readings).select("plug_key", "win", "t_us", "median2", F.size("entered").cast("long").alias("n_entered"), F.size("left").cast("long").alias("n_left"))


def _swing(readings: DataFrame) -> DataFrame:
    return measures.activity(readings).agg(F.min("n").alias("min_n"), F.max("n").alias("max_n"), (F.max("n").cast("double") / F.min("n")).alias("max_min_ratio"))


def _heartbeat(levels: str) -> Callable[[DataFrame], DataFrame]:
    return lambda readings: forecast.on_heartbeat(readings, shed.heartbeats(readings, P.hb_us), P, levels=levels).drop("house_id")


def _windows(readings: DataFrame) -> DataFrame:
    return forecast.rollup(forecast.plug_level(forecast.slices(readings)), P.ladder)


def _from_filter(readings: DataFrame) -> DataFrame:
    """Heartbeats that come out of the filter's own scan."""
    return shed.beats_of(_filtered(readings, P.hb_us))


def _two_queries(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Both queries over one table that the filter has written once: how many forecasts, on the filter's heartbeats, and how many shares by level."""
    readings, beats = deploy.filtered(spark, _fed(loads(spark, sf_dir)), P)
    forecasts = forecast.on_heartbeat(readings, beats, P, levels="both").groupBy("level").agg(F.count("*").alias("n"))
    shares = outlier.share_on_update(readings, P).groupBy(F.concat(F.lit("share_"), "win").alias("level")).agg(F.count("*").alias("n"))
    return forecasts.unionByName(shares)


def _moments(readings: DataFrame) -> DataFrame:
    found = outlier.global_median_moments(readings)
    return found.where(F.expr(f"t_us >= chunk * {P.win_short_us}")).select("win", "t_us", "median2", "n_live")


FC = forecast.FORECAST
SHARE = ["win", "tick_us", "house_id", "n_above", "n_plugs"]
ONE = Profile(ladder=(1,))

QUERIES: dict[str, Query] = {
    "measurement_view": on_loads(lambda r: r),
    "plug_index_bijection": on_loads(lambda r: r.select("plug_key", "house_id", "household_id", "plug_id").distinct()),
    "work_counter": on_loads(works, "plug_key", "t_us", "work"),
    # the filter
    "stale_removed": on_loads(lambda r: shed.drop_stale(repeated(r)), "plug_key", "event_id"),
    "same_stamp_removed": lambda s, d: shed.drop_same_stamp(line_loads(s, d), LINE_ORDER).select("plug_key", "t_us", "v"),
    **{f"shed_{w}w": on_loads(lambda r, w=w: shed.by_variability(r, 100 * w), *READING) for w in (5, 10, 20, 50)},
    "shed_5w_gt": on_loads(lambda r: shed.by_variability(r, 500, "gt"), *READING),
    "shed_5w_lag": on_loads(lambda r: shed.by_step(r, 500), *READING),
    "shed_per_plug_theta": on_loads(lambda r: shed.by_variability(shed.with_theta(r, _thetas(r)), "theta"), *READING, "theta"),
    "shed_ratio_by_house": on_loads(lambda r: measures.counters(r, shed.by_variability(r, 500), ["house_id"])),
    "work_follow": on_loads(lambda r: shed.follow(works(r), shed.by_variability(r, 500)), "event_id", "plug_key", "t_us", "work"),
    "heartbeat_grid": on_loads(lambda r: shed.heartbeats(r, P.hb_us)),
    "heartbeat_chain": on_loads(lambda r: shed.heartbeats(r, P.hb_us, "chain")),
    "heartbeat_fixed": on_loads(lambda r: shed.heartbeats(r, P.hb_us, "fixed")),
    "heartbeat_by_house": on_loads(lambda r: shed.heartbeats(r, P.hb_us, "chain", "house")),
    "filter_pipeline": on_loads(_filtered, "event_id", "kind", "v"),
    "filter_heartbeats": on_loads(_from_filter),
    "two_queries": _two_queries,
    # forecasts
    "slice_stats": on_loads(lambda r: forecast.slices(r, P, works(r)), "plug_key", "slice_id", "n_load", "sum_v", "avg_fp", "first_work", "last_work"),
    "window_ladder": on_loads(lambda r: forecast.rollup(forecast.plug_level(forecast.slices(r)), P.ladder).withColumnRenamed("key", "plug_key"), "plug_key", "size", "win_id", "avg_fp", "n_slices"),
    "window_ladder_weighted": on_loads(lambda r: forecast.rollup(forecast.plug_level(forecast.slices(r)), P.ladder, "reading").withColumnRenamed("key", "plug_key"), "plug_key", "size", "win_id", "avg_fp", "n_slices"),
    "house_slices": on_loads(lambda r: forecast.house_slices(forecast.slices(r))),
    "house_slices_mean": on_loads(lambda r: forecast.house_slices(forecast.slices(r), "mean_reading")),
    "history_median": on_loads(lambda r: forecast.history(forecast.rollup(forecast.plug_level(forecast.slices(r)), P.ladder)).withColumnRenamed("key", "plug_key"), "plug_key", "size", "win_id", "median2", "n_hist"),
    "history_running": on_loads(lambda r: forecast.history(_windows(r), impl="running").withColumnRenamed("key", "plug_key"), "plug_key", "size", "win_id", "median2", "n_hist"),
    "history_10_days": on_loads(lambda r: forecast.history(_windows(r), max_periods=10).withColumnRenamed("key", "plug_key"), "plug_key", "size", "win_id", "median2", "n_hist"),
    "history_selfjoin": on_loads(lambda r: forecast.history_selfjoin(forecast.rollup(forecast.plug_level(forecast.slices(r)), P.ladder)).withColumnRenamed("key", "plug_key"), "plug_key", "size", "win_id", "median2", "n_hist"),
    "forecast_plug_1": on_loads(lambda r: forecast.forecasts(r, ONE), *FC),
    "forecast_plug_all": on_loads(forecast.forecasts, *FC),
    "forecast_house_all": on_loads(lambda r: forecast.forecasts(r, P, "house"), *FC),
    "forecast_persistence": on_loads(lambda r: forecast.forecasts(r, P, alpha=1.0), *FC),
    "forecast_history_only": on_loads(lambda r: forecast.forecasts(r, P, alpha=0.0), *FC),
    "forecast_no_cold_start": on_loads(lambda r: forecast.on_close(_windows(r), P, on_empty="null").where("forecast is not null"), *FC),
    "forecast_heartbeat": on_loads(_heartbeat("plug")),
    "forecast_heartbeat_both": on_loads(_heartbeat("both")),
    "forecast_after_shed": on_loads(lambda r: forecast.forecasts(shed.by_variability(r, 500), ONE), *FC),
    "forecast_suppliers": on_table(line_loads, lambda r: forecast.forecasts(r, DAILY), *FC),
    "short_runs": on_loads(lambda r: correction.short_runs(_gap_slices(r))),
    "corrected_slices": on_loads(lambda r: correction.corrected(_gap_slices(r)), "plug_key", "slice_id", "avg_fp", "corrected"),
    "corrected_slices_bracket": on_loads(lambda r: correction.corrected(_gap_slices(r), P, "bracket"), "plug_key", "slice_id", "avg_fp", "corrected"),
    "forecast_corrected": on_loads(_corrected, *FC),
    "forecast_corrected_all": on_loads(_corrected_all, *FC),
    "correction_thresholds": on_loads(lambda r: correction.thresholds(r, Profile(slice_us=12 * HOUR, ladder=(1,))), "plug_key", "n_load", "threshold"),
    "forecast_causal": on_loads(lambda r: correction.causal_forecasts(_gap_slices(r), ONE), *FC, "visible_from_us"),
    "forecast_causal_all": on_loads(lambda r: correction.causal_forecasts(_gap_slices(r), P, levels="both"), *FC, "visible_from_us"),
    # outliers
    "evict_time_event": on_loads(outlier.live, "event_id", "win", "enter_us", "leave_us"),
    "evict_time_arrival": on_loads(lambda r: outlier.live(r, P, "arrival"), "event_id", "win", "enter_us", "leave_us"),
    "plug_median": on_loads(outlier.plug_medians, "plug_key", "win", "t_us", "median2", "n_live"),
    "plug_median_resorted": on_loads(lambda r: outlier.plug_medians(r, P, "frame"), "plug_key", "win", "t_us", "median2", "n_live"),
    "plug_median_arrival": on_loads(outlier.plug_medians_arrival, "plug_key", "win", "t_us", "median2", "n_live"),
    "plug_median_indexed": on_loads(lambda r: outlier.plug_medians(r, P, "indexed", "skip"), "plug_key", "win", "t_us", "median2", "n_live"),
    "plug_updates": on_loads(_updates),
    "updates_suppressed": _suppressed,
    "global_median_singleton": on_loads(outlier.global_median_singleton),
    "global_median_updates": on_loads(outlier.global_median_updates),
    "global_median_moments": on_loads(_moments),
    "global_median_halo": on_loads(outlier.global_median_halo),
    "global_median_histogram": on_loads(lambda r: ticked(outlier.global_median_ticks(r))),
    "global_median_arrival": on_loads(lambda r: ticked(outlier.global_median_ticks(r, P, "arrival"))),
    "global_median_sketch": on_loads(lambda r: ticked(outlier.sketch_error(r)), "win", "tick_us", "median", "rank_err"),
    "plug_flags": on_loads(lambda r: ticked(outlier.flags(outlier.plug_states(r), outlier.global_median_ticks(r))), "win", "tick_us", "plug_key", "above"),
    "house_share": on_loads(lambda r: ticked(outlier.house_share(r)), *SHARE),
    "house_share_full": on_loads(lambda r: ticked(outlier.house_share(r, recheck="full")), *SHARE),
    "house_share_arrival": on_loads(lambda r: ticked(outlier.house_share(r, P, "arrival")), *SHARE),
    "house_share_registered": on_loads(lambda r: ticked(outlier.house_share(r, denominator="registered")), *SHARE),
    "house_share_changes": on_loads(lambda r: ticked(outlier.on_change(outlier.house_share(r))), *SHARE),
    "share_on_update": on_loads(outlier.share_on_update),
    "recheck_counters": on_loads(outlier.recheck_counters),
    "nation_share": lambda s, d: ticked(outlier.house_share(line_loads(s, d).withColumn("event_id", F.lit(0).cast("bigint")), DAILY), DAILY).select(*SHARE),
    # measures
    "activity_profile": on_loads(measures.activity),
    "activity_swing": on_loads(_swing),
    "required_rate": on_loads(measures.required_rate),
    "shed_error_plug": on_loads(_shed_bins("plug")),
    "shed_error_house": on_loads(_shed_bins("house")),
    "shed_error_plug_all": on_loads(_shed_bins("plug", None)),
    "shed_error_house_all": on_loads(_shed_bins("house", None)),
    "shed_error_by_size": on_loads(_shed_sizes),
    "forecast_error": on_loads(lambda r: measures.forecast_error(forecast.forecasts(r, P, "both")).groupBy("level", "size").agg(*measures.milli_percentiles(F.col("err4")))),
    "state_rows": on_loads(lambda r: forecast.state_size(forecast.slices(r))),
    **supporting.QUERIES,
}

ORACLES: dict[str, str] = {**oracles.ORACLES, **supporting.ORACLES}
