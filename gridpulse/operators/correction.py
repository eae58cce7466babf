"""Averages of slices with missing loads, from the work counter.

A run is a maximal stretch of slices with too few loads between two sufficient
ones (or before a plug's first, or after its last).  The latest slice with a
work reading whose predecessor is in the run triggers a correction: all slices
of the run before it get the average that the work done meanwhile tells.  Runs
without a later work reading stay as they are, and no grid of slices is built.
"""

from __future__ import annotations

from collections.abc import Iterator

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame, Window
from pyspark.sql import functions as F

from gridpulse.model import DILATED, SECOND, Profile
from gridpulse.operators.forecast import FORECAST, predict
from gridpulse.operators.rankindex import median2_of_stretches

#: Hundredths of a watt, in thousandths, that a kilowatt hour a second is.
UNIT = 3_600_000 * 100 * 1000


def threshold(rate: float, slice_us: int, share: float) -> int:
    """Least loads of a slice: a share of what the expected rate per second would give."""
    return max(1, round(rate * slice_us / SECOND * share))


def thresholds(readings: DataFrame, profile: Profile = DILATED, share: float = 0.5) -> DataFrame:
    """``house_id, plug_key, n_load, threshold``: ``threshold`` for each plug from the rate of its own readings, as of a whole number of microseconds."""
    per = readings.groupBy("house_id", "plug_key").agg(F.count("*").alias("n_load"), F.min("t_us").alias("a"), F.max("t_us").alias("b")).where("a < b")
    expected = F.floor(F.col("n_load").cast("decimal(19,0)") * int(profile.slice_us * share * 1000) / (F.col("b") - F.col("a")) / 1000)
    return per.select("house_id", "plug_key", "n_load", F.greatest(F.lit(1).cast("bigint"), expected.cast("bigint")).alias("threshold"))


def runs(slices: DataFrame, profile: Profile = DILATED) -> DataFrame:
    """One row a run with what is known about its ends; ``p`` and ``q`` are the sufficient slices around it."""
    by = Window.partitionBy("house_id", "plug_key").orderBy("slice_id")
    before, own = by.rowsBetween(Window.unboundedPreceding, -1), by.rowsBetween(Window.unboundedPreceding, 0)
    enough = F.col("n_load") >= profile.corr_min_loads
    rows = slices.withColumn("_enough", enough)
    rows = rows.withColumn("p", F.max(F.when(F.col("_enough"), F.col("slice_id"))).over(before))
    has_work = F.col("first_work").isNotNull()
    # work readings of the slices up to p bound a run from before
    rows = rows.withColumn("_w0", F.last(F.when(has_work, F.struct("last_work", "last_work_us")), ignorenulls=True).over(own))
    rows = rows.withColumn("_wp", F.last(F.when(F.col("_enough"), F.col("_w0")), ignorenulls=True).over(before))
    start = F.coalesce(F.col("p") + 1, F.min("slice_id").over(Window.partitionBy("house_id", "plug_key")))
    rows = rows.withColumn("run_start", start)
    trigger = has_work & (F.col("slice_id") > F.col("run_start"))
    inside = has_work & ~F.col("_enough")
    found = rows.groupBy("house_id", "plug_key", "p", "run_start").agg(
        F.max(F.when(F.col("_enough"), F.col("slice_id"))).alias("q"),
        F.max(F.when(trigger, F.struct("slice_id", "first_work", "first_work_us"))).alias("t"),
        F.min(F.when(inside, F.struct("slice_id", "first_work"))).alias("f"),
        F.first("_wp", ignorenulls=True).alias("w0"),
    )
    return found


def short_runs(slices: DataFrame, profile: Profile = DILATED) -> DataFrame:
    """``plug_key, run_start, run_end, n_slices`` of the runs that a sufficient slice ends."""
    found = runs(slices, profile).where("q is not null and q > run_start")
    return found.select("plug_key", "run_start", (F.col("q") - 1).alias("run_end"), (F.col("q") - F.col("run_start")).alias("n_slices"))


def corrected(slices: DataFrame, profile: Profile = DILATED, basis: str = "slice_start") -> DataFrame:
    """``house_id, plug_key, slice_id, avg_fp, corrected, visible_from_us`` of all slices with an average; see ``corrected_runs``."""
    fixed = corrected_runs(slices, profile, basis).select("house_id", "plug_key", F.explode(F.sequence("run_start", "run_end")).alias("slice_id"), "avg_fp", F.lit(True).alias("corrected"), "visible_from_us")
    raw = slices.where("n_load > 0").select("house_id", "plug_key", "slice_id", "avg_fp", F.lit(False).alias("corrected"), ((F.col("slice_id") + 1) * profile.slice_us).alias("visible_from_us"))
    if profile.corr_min_loads > 1:  # else a run has no loads of its own
        raw = raw.join(fixed.select("house_id", "plug_key", "slice_id"), ["house_id", "plug_key", "slice_id"], "left_anti")
    return raw.unionByName(fixed)


def corrected_runs(slices: DataFrame, profile: Profile = DILATED, basis: str = "slice_start") -> DataFrame:
    """``house_id, plug_key, run_start, run_end, avg_fp, visible_from_us``: the slices, both ends included, that a correction gives one average.

    'slice_start' counts from the run's first slice with work to the trigger,
    whole slices; where the run has none, and with 'bracket' always, the last
    reading before the run and the trigger's, with their real times, count.
    """
    seconds = profile.slice_us // SECOND
    found = runs(slices, profile).where("t is not null")
    found = found.withColumn("run_end", F.col("t.slice_id") - 1).where("run_end >= run_start")
    # integers of 38 digits hold these products
    by_slice = F.expr(f"cast((cast(t.first_work - f.first_work as decimal(38,0)) * {UNIT}) div ((t.slice_id - f.slice_id) * {seconds}) as bigint)")
    by_time = F.expr(f"cast((cast((t.first_work - w0.last_work) as decimal(19,0)) * cast({UNIT * SECOND} as decimal(19,0))) div cast(t.first_work_us - w0.last_work_us as decimal(19,0)) as bigint)")
    usable = (F.col("f.slice_id") <= F.col("run_end")) if basis == "slice_start" else F.lit(False)
    average = F.when(F.coalesce(usable, F.lit(False)), by_slice).when(F.col("w0").isNotNull() & (F.col("t.first_work_us") > F.col("w0.last_work_us")), by_time)
    found = found.withColumn("avg_fp", average).where("avg_fp is not null")
    return found.select("house_id", "plug_key", "run_start", "run_end", "avg_fp", F.col("t.first_work_us").alias("visible_from_us"))


def _summed(keys: list[np.ndarray], *values: np.ndarray) -> tuple[np.ndarray, ...]:
    """Keys in order, the first the foremost, each once, and the sums of the values."""
    order = np.lexsort(keys[::-1])
    keys = [k[order] for k in keys]
    first = np.flatnonzero(np.append(True, np.logical_or.reduce([np.diff(k) != 0 for k in keys])))
    return *(k[first] for k in keys), *(np.add.reduceat(v[order], first) for v in values)


def _begins(*keys: np.ndarray) -> np.ndarray:
    """Whether a row of ordered keys is the first of its own."""
    return np.append(True, np.logical_or.reduce([np.diff(k) != 0 for k in keys]))


def _along(total: np.ndarray, begins: np.ndarray) -> np.ndarray:
    """Running sums that begin anew."""
    sums, first = np.cumsum(total), np.flatnonzero(begins)
    return sums - np.repeat((sums - total)[first], np.diff(np.append(first, len(total))))


def _issued(key: np.ndarray, slice_id: np.ndarray, average: np.ndarray, seen: np.ndarray, size: int, profile: Profile) -> tuple[np.ndarray, ...]:
    """``key, win_id, cur_fp, visible_from_us, median2, n_hist`` of each window of a size that can be seen when it closes.

    A window has a version from each moment on at which another of its slices
    can be seen; a slice counts once, when anything of it is first seen.  In
    its slot of the day a version comes, and the one before it goes; a probe's
    median is that of what has come and not gone by its window's close.
    """
    key, slice_id, seen, average = _summed([key, slice_id, seen], average)
    win, seen_key, fresh = slice_id // size, seen, _begins(key, slice_id).astype(np.int64)
    key, win, seen, total, n = _summed([key, win, seen_key], average, fresh)
    begins = _begins(key, win)
    total, n = _along(total, begins), _along(n, begins)
    value = np.sign(total) * (np.abs(total) // n)
    k, close = profile.slots(size), (win + 1) * size * profile.slice_us
    # a probe is the last version that is seen by the close
    before = np.flatnonzero((seen <= close) & np.append(begins[1:] | (seen[1:] > close[1:]), True))
    again = np.flatnonzero(~begins)
    owner, slot = np.concatenate((key, key[again])), np.concatenate((win, win[again])) % k
    at, moved = np.concatenate((seen, seen[again])), np.concatenate((value, value[again - 1]))
    sign = np.repeat([1, -1], [len(key), len(again)])
    order = np.lexsort((at, slot, owner))
    owner, slot, at, moved, sign = (x[order] for x in (owner, slot, at, moved, sign))
    # where a probe's slot begins, and how far it has come by the close: probes among the moves, after those of their moment
    asked = key[before], (win[before] + 2) % k, close[before]
    mixed = np.lexsort((np.repeat([0, 1], [len(at), len(before)]), np.concatenate((at, asked[2])), np.concatenate((slot, asked[1])), np.concatenate((owner, asked[0]))))
    passed = np.cumsum(mixed < len(at))
    high = np.empty(len(before), np.int64)
    high[mixed[mixed >= len(at)] - len(at)] = passed[mixed >= len(at)]
    starts = _begins(owner, slot)
    group = np.concatenate(([0], np.flatnonzero(starts)[np.cumsum(starts) - 1]))[high]
    mine = (high > 0) & (owner[high - 1] == asked[0]) & (slot[high - 1] == asked[1])
    low = np.where(mine, group, high)
    counted = np.concatenate(([0], np.cumsum(sign)))
    n_hist = counted[high] - counted[low]
    return key[before], win[before], value[before], close[before], median2_of_stretches(moved, sign, low, high, n_hist), n_hist


#: Slices, corrected ones among them, of houses that a scan looks at together.
TOGETHER = 200_000


def causal_forecasts(slices: DataFrame, profile: Profile = DILATED, basis: str = "slice_start", levels: str = "plug") -> DataFrame:
    """Forecasts at the close of each window, from no more than can be seen by then, now and in history.

    Columns of a forecast, and ``visible_from_us``, when it is issued.  A slice
    is seen when it ends, a corrected one when its run's trigger comes; a
    house's slice is the sum of what can be seen of its plugs.  Runs, not their
    slices, are dealt by house, and one scan does all sizes and levels of whole
    houses, some at a time, so nothing but its result is larger than the slices.
    """
    roles = {"plug": ["plug"], "house": ["house"], "both": ["plug", "house"]}[levels]
    own = ["house_id", "plug_key", "run_start", "run_end", "avg_fp", "visible_from_us"]
    if profile.corr_min_loads > 1:
        rows = corrected(slices, profile, basis).select("house_id", "plug_key", F.col("slice_id").alias("run_start"), F.col("slice_id").alias("run_end"), "avg_fp", "visible_from_us")
    else:
        raw = slices.where("n_load > 0").select("house_id", "plug_key", F.col("slice_id").alias("run_start"), F.col("slice_id").alias("run_end"), "avg_fp", ((F.col("slice_id") + 1) * profile.slice_us).alias("visible_from_us"))
        rows = raw.unionByName(corrected_runs(slices, profile, basis))
    rows = rows.select(*[F.col(c).cast("bigint").alias(c) for c in own])
    names = ["house_id", "level", "key", "size", "win_id", "cur_fp", "visible_from_us", "median2", "n_hist"]

    def scan(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        parts, waiting = [], 0

        def work(whole: bool) -> Iterator[pa.RecordBatch]:
            nonlocal parts, waiting
            columns = [np.concatenate([p[i] for p in parts]) for i in range(len(own))]
            end = len(columns[0]) if whole else int(np.searchsorted(columns[0], columns[0][-1]))
            parts = [[c[end:] for c in columns]]
            waiting = int((parts[0][3] - parts[0][2] + 1).sum())
            if not end:
                return
            house, plug, first, last, average, seen = (c[:end] for c in columns)
            n = last - first + 1
            of = np.repeat(np.arange(end), n)
            slice_id = np.arange(len(of)) - np.repeat(np.cumsum(n) - n, n) + first[of]
            # plugs by number, for a plug's key may be known in several houses
            homes, plugs = _summed([house, plug])
            begins = _begins(*(c[(order := np.lexsort((plug, house)))] for c in (house, plug)))
            number = np.empty(end, np.int64)
            number[order] = np.cumsum(begins) - 1
            for level in roles:
                for size in profile.ladder:
                    key, win, cur, close, medians, n_hist = _issued((number if level == "plug" else house)[of], slice_id, average[of], seen[of], size, profile)
                    home, key = (homes[key], plugs[key]) if level == "plug" else (key, key)
                    none = np.zeros(len(key), np.int64)
                    yield pa.RecordBatch.from_arrays([pa.array(home.astype(np.int32)), pa.array([level]).take(pa.array(none)), pa.array(key), pa.array((none + size).astype(np.int32)), pa.array(win), pa.array(cur), pa.array(close), pa.array(medians, mask=n_hist == 0), pa.array(n_hist)], names)

        for batch in batches:
            parts.append([batch.column(c).to_numpy() for c in own])
            waiting += int((parts[-1][3] - parts[-1][2] + 1).sum())
            if waiting >= TOGETHER and parts[0][0][0] != parts[-1][0][-1]:
                yield from work(False)
        if parts and waiting:
            yield from work(True)

    ordered = rows.repartition("house_id").sortWithinPartitions("house_id")
    told = ordered.mapInArrow(scan, "house_id int, level string, key bigint, size int, win_id bigint, cur_fp bigint, visible_from_us bigint, median2 bigint, n_hist bigint")
    return predict(told.withColumn("target_win_id", F.col("win_id") + 2)).select("house_id", *FORECAST, "visible_from_us")
