"""Short-term load forecasts from slices.

Readings are reduced to slices, the smallest windows, once; every window size
of the ladder, both levels and the history come from slices.  All steps carry
``house_id`` in their keys, so one exchange by house serves them all; roles
and levels are made by exploding rows, for a union would lose the partitioning.
"""

from __future__ import annotations

from collections import deque
from collections.abc import Iterator

import pyarrow as pa
from pyspark.sql import Column, DataFrame, Window
from pyspark.sql import functions as F
from pyspark.sql import types as T

from gridpulse.model import DILATED, FP, Profile
from gridpulse.operators.rankindex import SortedListIndex
from gridpulse.operators.sized import small


def slices(readings: DataFrame, profile: Profile = DILATED, work: DataFrame | None = None) -> DataFrame:
    """``house_id, plug_key, slice_id, n_load, sum_v, avg_fp`` and, with work readings, the first and last of them in a slice."""
    slot = F.expr(f"t_us div {profile.slice_us}").alias("slice_id")
    if work is None:
        sums = readings.groupBy("house_id", "plug_key", slot).agg(F.count("*").alias("n_load"), F.sum("v").alias("sum_v"))
        return sums.withColumn("avg_fp", F.expr("(sum_v * 1000) div n_load"))
    both = readings.select("house_id", "plug_key", "t_us", "event_id", "v", F.lit(None).cast("bigint").alias("work")).unionByName(
        work.select("house_id", "plug_key", "t_us", "event_id", F.lit(None).cast("bigint").alias("v"), "work")
    )
    at = F.when(F.col("work").isNotNull(), F.struct("t_us", "event_id"))
    found = both.groupBy("house_id", "plug_key", slot).agg(
        F.count("v").alias("n_load"), F.sum("v").alias("sum_v"), F.min_by("work", at).alias("first_work"), F.max_by("work", at).alias("last_work"), F.min(at)["t_us"].alias("first_work_us"), F.max(at)["t_us"].alias("last_work_us")
    )
    return found.withColumn("avg_fp", F.expr("(sum_v * 1000) div n_load"))


def house_slices(plug_slices: DataFrame, how: str = "sum") -> DataFrame:
    """``house_id, slice_id, load_fp, n_plugs``: the sum of the plugs' averages, or with 'mean_reading' the mean of their readings."""
    load = {"sum": F.sum("avg_fp"), "mean_reading": F.expr("(sum(sum_v) * 1000) div sum(n_load)")}[how]
    return plug_slices.groupBy("house_id", "slice_id").agg(load.cast("bigint").alias("load_fp"), F.count("*").alias("n_plugs"))


def both_levels(plug_slices: DataFrame) -> DataFrame:
    """``house_id, level, key, slice_id, avg_fp`` of plugs and houses in one pass."""
    rows = plug_slices.withColumn("_house", F.explode(F.array(F.lit(False), F.lit(True))))
    level = F.when(F.col("_house"), F.lit("house")).otherwise(F.lit("plug"))
    key = F.when(F.col("_house"), F.col("house_id").cast("bigint")).otherwise(F.col("plug_key").cast("bigint"))
    return rows.withColumns({"level": level, "key": key}).groupBy("house_id", "level", "key", "slice_id").agg(F.sum("avg_fp").alias("avg_fp"))


def plug_level(plug_slices: DataFrame) -> DataFrame:
    return plug_slices.select("house_id", F.lit("plug").alias("level"), F.col("plug_key").cast("bigint").alias("key"), *[c for c in plug_slices.columns if c not in ("house_id", "plug_key")])


def house_level(plug_slices: DataFrame, how: str = "sum") -> DataFrame:
    return house_slices(plug_slices, how).select("house_id", F.lit("house").alias("level"), F.col("house_id").cast("bigint").alias("key"), "slice_id", F.col("load_fp").alias("avg_fp"))


def rollup(leveled: DataFrame, ladder: tuple[int, ...], weight: str = "slice") -> DataFrame:
    """``house_id, level, key, size, win_id, avg_fp, n_slices``: mean of slices, or with 'reading' mean of readings."""
    sizes = leveled.withColumn("size", F.explode(F.array(*[F.lit(int(s)) for s in ladder])))
    mean = {"slice": F.expr("sum(avg_fp) div count(1)"), "reading": F.expr("(sum(sum_v) * 1000) div sum(n_load)")}[weight]
    return sizes.groupBy("house_id", "level", "key", "size", F.expr("slice_id div size").alias("win_id")).agg(mean.cast("bigint").alias("avg_fp"), F.count("*").alias("n_slices"))


def _slots(profile: Profile) -> Column:
    """Windows of the row's size in a period."""
    return F.element_at(F.create_map(*[F.lit(int(x)) for s in profile.ladder for x in (s, profile.slots(s))]), F.col("size")).cast("bigint")


def _ahead(column: str, k: str = "_k") -> tuple[Column, Column]:
    return F.expr(f"{column} % {k}"), F.expr(f"{column} div {k}")


SLOT = ["house_id", "level", "key", "size", "_slot"]


def history(windows: DataFrame, profile: Profile = DILATED, max_periods: int | None = None, impl: str = "frame", still_open: bool = False) -> DataFrame:
    """``windows`` with ``median2`` and ``n_hist``: twice the median, and the number, of averages at the target's time of day on earlier days.

    Each row plays two roles, as history in its own slot and as a probe in
    the slot of its target, two windows ahead; one ordered pass over both
    gives every probe the days before its target's, at most ``max_periods`` of
    them.  For windows that are ``still_open``, which are their target's day before
    if two make a day, that day does not count.  'frame' is a window function, which sorts the days anew for each
    probe; 'running' keeps them by rank in one scan, for years of days.
    """
    rows = windows.withColumn("_k", _slots(profile)).withColumn("_probe", F.explode(F.array(F.lit(False), F.lit(True))))
    at = F.when(F.col("_probe"), F.col("win_id") + 2).otherwise(F.col("win_id"))
    rows = rows.withColumn("_at", at).withColumn("_slot", _ahead("_at")[0]).withColumn("_day", _ahead("_at")[1])
    if still_open:
        rows = rows.withColumn("_day", F.when(F.col("_probe") & (F.col("_k") == 2), F.col("_day") - 1).otherwise(F.col("_day")))
    if impl == "running":
        return _running(rows, windows, max_periods)
    first = Window.unboundedPreceding if max_periods is None else -max_periods
    earlier = Window.partitionBy(*SLOT).orderBy("_day").rangeBetween(first, -1)
    value = F.when(~F.col("_probe"), F.col("avg_fp"))
    rows = rows.withColumn("median2", (2 * F.percentile(value, F.lit(0.5)).over(earlier)).cast("bigint")).withColumn("n_hist", F.count(value).over(earlier))
    return rows.where("_probe").drop("_k", "_probe", "_at", "_slot", "_day")


def _running(rows: DataFrame, windows: DataFrame, max_periods: int | None) -> DataFrame:
    names = windows.columns
    schema = T.StructType([*windows.schema.fields, T.StructField("median2", T.LongType()), T.StructField("n_hist", T.LongType())])

    def scan(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        now, held, days = None, SortedListIndex(), deque()
        for batch in batches:
            probes, medians, counts = [], [], []
            for i, (*key, day, probe, value) in enumerate(zip(*(batch.column(c).to_pylist() for c in (*SLOT, "_day", "_probe", "avg_fp")))):
                if key != now:
                    now, held, days = key, SortedListIndex(), deque()
                if probe:
                    while max_periods is not None and days and days[0][0] < day - max_periods:
                        held.remove(days.popleft()[1])
                    probes.append(i)
                    medians.append(held.median2())
                    counts.append(len(held))
                else:
                    held.add(value)
                    days.append((day, value))
            told = batch.select(names).take(pa.array(probes, pa.int64()))
            yield pa.RecordBatch.from_arrays([*told.columns, pa.array(medians, pa.int64()), pa.array(counts, pa.int64())], [*names, "median2", "n_hist"])

    # probes of a day come before that day's average
    return rows.repartition("house_id", "key", "size", "_slot").sortWithinPartitions(*SLOT, "_day", F.desc("_probe")).mapInArrow(scan, schema)


def history_selfjoin(windows: DataFrame, profile: Profile = DILATED) -> DataFrame:
    """As ``history``, by joining each window with all earlier days: the reference form, quadratic in days."""
    rows = windows.withColumn("_k", _slots(profile))
    past = rows.select("house_id", "level", "key", "size", _ahead("win_id")[0].alias("_slot"), _ahead("win_id")[1].alias("_past"), F.col("avg_fp").alias("_value"))
    probe = rows.withColumn("_at", F.col("win_id") + 2).withColumn("_slot", _ahead("_at")[0]).withColumn("_day", _ahead("_at")[1])
    keys = ["house_id", "level", "key", "size", "_slot"]
    joined = probe.join(past, keys, "left").withColumn("_value", F.when(F.col("_past") < F.col("_day"), F.col("_value")))
    return joined.groupBy(*windows.columns).agg((2 * F.percentile("_value", F.lit(0.5))).cast("bigint").alias("median2"), F.count("_value").alias("n_hist"))


def predict(found: DataFrame, alpha: float = 0.5, on_empty: str = "current") -> DataFrame:
    """``forecast`` in watts for the window after next: ``alpha`` of the current average, the rest of the history's median.

    Without history the current average stands alone, or with ``on_empty='null'`` nothing.
    """
    current, past = F.col("cur_fp").cast("double"), F.col("median2") / F.lit(2.0)
    if alpha == 0.5:
        mixed = (2 * F.col("cur_fp") + F.col("median2")) / F.lit(4.0 * FP)
    else:
        mixed = (alpha * current + (1 - alpha) * past) / F.lit(float(FP))
    alone = current / F.lit(float(FP)) if on_empty == "current" else F.lit(None).cast("double")
    return found.withColumn("forecast", F.when(F.col("n_hist") > 0, mixed).otherwise(alone))


FORECAST = ["level", "key", "size", "win_id", "target_win_id", "cur_fp", "median2", "n_hist", "forecast"]


def on_close(windows: DataFrame, profile: Profile = DILATED, alpha: float = 0.5, on_empty: str = "current") -> DataFrame:
    """A forecast for each closed window, with its ``house_id``."""
    found = history(windows, profile).withColumnRenamed("avg_fp", "cur_fp").withColumn("target_win_id", F.col("win_id") + 2)
    return predict(found, alpha, on_empty).select("house_id", *FORECAST)


def forecasts(readings: DataFrame, profile: Profile = DILATED, levels: str = "plug", alpha: float = 0.5) -> DataFrame:
    """Forecasts of 'plug', 'house' or 'both' levels straight from readings."""
    s = slices(readings, profile)
    leveled = {"plug": plug_level, "house": house_level, "both": both_levels}[levels](s)
    return on_close(rollup(leveled, profile.ladder), profile, alpha)


def on_heartbeat(readings: DataFrame, beats: DataFrame, profile: Profile = DILATED, alpha: float = 0.5, levels: str = "plug") -> DataFrame:
    """A forecast at each heartbeat for each plug, house or 'both' with a reading in the window that is open: the running average so far.

    ``beats`` is a grid of heartbeats, one an interval, so their number is
    bounded by time.  Readings are summed up to the next heartbeat, the sums
    run along the window, and what stands is told at each heartbeat until the
    next sum.  A house's running average is the sum of its plugs'.  No history
    but that of closed windows counts.
    """
    own = ["house_id", "plug_key", "size", "win_id"]
    beats = small(beats.select(F.col("seq").alias("_b"), "hb_us"))
    span = f"(size * {profile.slice_us})"
    # an interval's heartbeat is its first reading; all others wait for the next interval's
    rows = readings.withColumn("_b", F.expr(f"t_us div {profile.hb_us}")).join(beats, "_b").withColumn("_at", F.when(F.col("t_us") <= F.col("hb_us"), F.col("_b")).otherwise(F.col("_b") + 1))
    rows = rows.withColumn("size", F.explode(F.array(*[F.lit(int(s)) for s in profile.ladder]))).withColumn("win_id", F.expr(f"t_us div {span}"))
    sums = rows.groupBy(*own, "_at").agg(F.sum("v").alias("s"), F.count("*").alias("n"))
    along = Window.partitionBy(*own).orderBy("_at")
    so_far = along.rowsBetween(Window.unboundedPreceding, 0)
    until = F.least(F.coalesce(F.lead("_at").over(along) - 1, F.col("_last")), F.col("_last"))
    running = sums.withColumn("_last", F.expr(f"((win_id + 1) * {span} - 1) div {profile.hb_us}"))
    running = running.withColumn("_s", F.sum("s").over(so_far)).withColumn("_n", F.sum("n").over(so_far)).withColumn("_until", until).where("_at <= _until")
    told = running.select(*own, F.explode(F.sequence("_at", "_until")).alias("_b"), F.expr("(_s * 1000) div _n").alias("cur_fp")).join(beats, "_b").where(f"hb_us div {span} = win_id")
    roles = {"plug": [False], "house": [True], "both": [False, True]}[levels]
    told = told.withColumn("_house", F.explode(F.array(*map(F.lit, roles))))
    told = told.withColumn("level", F.when(F.col("_house"), F.lit("house")).otherwise(F.lit("plug"))).withColumn("key", F.when(F.col("_house"), F.col("house_id").cast("bigint")).otherwise(F.col("plug_key").cast("bigint")))
    told = told.groupBy("house_id", "level", "key", "size", "win_id", F.col("hb_us").alias("issued_us")).agg(F.sum("cur_fp").alias("cur_fp"))
    closed = rollup({"plug": plug_level, "house": house_level, "both": both_levels}[levels](slices(readings, profile)), profile.ladder)
    found = told.join(history(closed, profile, still_open=True).select("house_id", "level", "key", "size", "win_id", "median2", "n_hist"), ["house_id", "level", "key", "size", "win_id"])
    return predict(found.withColumn("target_win_id", F.col("win_id") + 2), alpha).select("house_id", "issued_us", *FORECAST)


def state_size(plug_slices: DataFrame) -> DataFrame:
    """``level, rows, bytes_est`` of the averages that stand for all history."""
    leveled = both_levels(plug_slices)
    return leveled.groupBy("level").agg(F.count("*").alias("rows"), (8 * F.count("*")).alias("bytes_est"))
