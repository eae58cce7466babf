"""Scans and comparisons against plain loops, in one batch and in many."""

import random
import tracemalloc

import numpy as np
import pytest
from pyspark.sql import functions as F

from gridpulse.model import DILATED, HOUR, PAPER, Profile, gapped, loads, works
from gridpulse.operators import correction, forecast, measures, outlier, rankindex, shed
from gridpulse.sources import replay


def _kept(rows, theta, strict):
    out, last = [], {}
    for i, (key, v) in enumerate(rows):
        change = None if key not in last else abs(v - last[key])
        if change is None or (change > theta if strict else change >= theta):
            out.append(i)
            last[key] = v
    return out


@pytest.mark.parametrize("strict", [False, True])
def test_kept_changes_equal_a_loop(strict):
    rng = random.Random(1)
    for _ in range(200):
        n, wide = rng.randint(0, 60), rng.choice([2, 8, 40])
        keys = sorted(rng.randrange(3) for _ in range(n))
        rows = [(k, rng.randrange(wide)) for k in keys]
        theta = rng.choice([0, 1, 3, 7])
        got, carry, at = [], (None, 0), 0
        while at < n:  # batches of any size
            stop = min(n, at + rng.randint(1, 25))
            part = rows[at:stop]
            keep, carry = shed.kept_changes(np.array([k for k, _ in part]), np.array([v for _, v in part]), np.full(len(part), theta), strict, carry)
            got += (np.flatnonzero(keep) + at).tolist()
            at = stop
        assert got == _kept(rows, theta, strict)


def test_long_plateaus_are_searched_in_steps():
    value = np.array([100] * 5000 + [106] + [100] * 3000 + [90])
    keep, carry = shed.kept_changes(np.zeros(len(value), int), value, np.full(len(value), 5), False, (None, 0))
    assert np.flatnonzero(keep).tolist() == [0, 5000, 5001, 8001] and carry == (0, 90)


def test_newer_equals_a_loop():
    rng = random.Random(2)
    for _ in range(200):
        n = rng.randint(0, 50)
        keys = sorted(rng.randrange(4) for _ in range(n))
        rows = [(k, rng.randrange(12)) for k in keys]
        want, newest = [], {}
        for i, (k, t) in enumerate(rows):
            if k not in newest or t > newest[k]:
                want.append(i)
                newest[k] = t
        got, carry, at = [], (None, 0), 0
        while at < n:
            stop = min(n, at + rng.randint(1, 15))
            fresh, carry = shed._newer(np.array([k for k, _ in rows[at:stop]]), np.array([t for _, t in rows[at:stop]]), carry)
            got += (np.flatnonzero(fresh) + at).tolist()
            at = stop
        assert got == want


def test_turns_equal_a_loop():
    rng = random.Random(3)
    for _ in range(200):
        times = np.array(sorted(rng.sample(range(30), rng.randint(1, 12))))
        medians = np.array([rng.randrange(10) for _ in times])
        begin = np.array([rng.randint(int(times[0]), 30) for _ in range(4)])
        stop = begin + np.array([rng.randint(1, 12) for _ in range(4)])
        own = np.array([rng.randrange(10) for _ in range(4)])
        where, moment, change = outlier._turns(begin, stop, own, times, medians)
        for i in range(4):
            above = [int(own[i] > medians[np.searchsorted(times, t, side="right") - 1]) for t in range(begin[i], stop[i])]
            want = {int(begin[i]): above[0]} | {int(begin[i]) + k: above[k] - above[k - 1] for k in range(1, len(above)) if above[k] != above[k - 1]}
            assert {int(t): int(c) for w, t, c in zip(where, moment, change) if w == i} == want


@pytest.mark.parametrize("eviction", ["event_time", "arrival"])
def test_shares_chunk_by_chunk_equal_those_of_the_scan(spark, sf_dir, monkeypatch, eviction):
    rows = loads(spark, sf_dir)
    all_ = lambda: sorted(map(tuple, outlier.house_share(rows, DILATED, eviction).collect()))
    whole = all_()
    monkeypatch.setattr(outlier, "series_of", lambda medians: None)
    monkeypatch.setattr(outlier, "CHUNK_TICKS", 7)
    monkeypatch.setattr(outlier, "TASK_PLUGS", 4)
    monkeypatch.setattr(outlier, "AT_ONCE", 50)
    assert all_() == whole


@pytest.mark.parametrize("chunk", [HOUR, 90 * HOUR])
def test_shares_on_update_do_not_depend_on_chunks(spark, sf_dir, chunk):
    rows = loads(spark, sf_dir)
    assert sorted(map(tuple, outlier.share_on_update(rows, DILATED, chunk).collect())) == sorted(map(tuple, outlier.share_on_update(rows).collect()))


@pytest.mark.parametrize("index", ["sorted", "skip", "fenwick", "heaps"])
def test_plug_medians_by_every_index_in_small_batches(spark, sf_dir, index):
    rows = loads(spark, sf_dir)
    key = "spark.sql.execution.arrow.maxRecordsPerBatch"
    before = spark.conf.get(key)
    spark.conf.set(key, "7")
    try:
        got = sorted(map(tuple, outlier.plug_medians(rows, DILATED, "indexed", index).collect()))
    finally:
        spark.conf.set(key, before)
    assert got == sorted(map(tuple, outlier.plug_medians(rows, DILATED, "frame").collect()))


def test_original_settings_on_a_dense_trace(spark):
    """An hour and a half of a reading a second: windows of an hour and a day, minute slices, heartbeats of 30 s."""
    rows = replay.dense(spark, 10, 5400)
    selective, full = (sorted(map(tuple, outlier.house_share(rows, PAPER, recheck=r).collect())) for r in ("selective", "full"))
    assert selective == full and len(selective) > 600
    assert forecast.forecasts(rows, PAPER, "both").where("level = 'house' and size = 1").count() == 2 * 90


def test_filter_s_heartbeats_are_the_grid_s(spark, sf_dir):
    fed = loads(spark, sf_dir).withColumn("kind", F.lit("load"))
    made = shed.pipeline(fed, 500, beat_us=DILATED.hb_us)
    key = lambda df: sorted((r["seq"], r["hb_us"]) for r in df.collect())
    assert key(shed.beats_of(made)) == key(shed.heartbeats(fed, DILATED.hb_us))
    assert shed.readings_of(made).count() == shed.by_variability(fed, 500).count()


def test_thresholds_follow_rates(spark):
    rows = replay.dense(spark, 2, 600)
    one = Profile(slice_us=60_000_000, ladder=(1,))
    assert {r["threshold"] for r in correction.thresholds(rows, one, 0.5).collect()} == {30}
    assert correction.threshold(1.0, one.slice_us, 0.5) == 30 and correction.threshold(1e-6, one.slice_us, 0.5) == 1


def test_core_time_is_told_in_parts(spark, sf_dir):
    before = measures.stage_totals(spark)
    loads(spark, sf_dir).groupBy("plug_key").count().collect()
    parts = measures.bottleneck(before, measures.stage_totals(spark), 8.0)
    assert set(parts) == {"jvm_cpu", "garbage", "shuffle", "python_or_io", "idle"} and all(v >= 0 for v in parts.values())


@pytest.mark.parametrize("weighted", [False, True])
def test_ranks_of_stretches_equal_sorting(weighted):
    rng = random.Random(4)
    for _ in range(200):
        values = np.array([rng.choice([3, 5, 8, 1000, -7]) for _ in range(rng.randint(1, 40))])
        weights = np.array([rng.randint(1, 3) for _ in values]) if weighted else None
        low = np.array([rng.randint(0, len(values)) for _ in range(6)])
        high = np.array([rng.randint(int(a), len(values)) for a in low])
        parts = [sorted(x for i in range(a, b) for x in [int(values[i])] * (int(weights[i]) if weighted else 1)) for a, b in zip(low, high)]
        got = rankindex.median2_of_stretches(values, weights, low, high, np.array([len(p) for p in parts]))
        assert got.tolist() == [p[(len(p) - 1) // 2] + p[len(p) // 2] if p else 0 for p in parts]


def test_global_medians_in_small_steps_equal_frames(spark, sf_dir, monkeypatch):
    """Equal stamps, also where a step ends; the rows come in batches of seven."""
    rows = loads(spark, sf_dir).withColumn("t_us", F.expr(f"t_us - t_us % {6 * HOUR}"))
    want = sorted(map(tuple, outlier._framed(rows.select("t_us", "v"), DILATED, []).select("win", "t_us", "median2", "n_live").collect()))
    key = "spark.sql.execution.arrow.maxRecordsPerBatch"
    before = spark.conf.get(key)
    monkeypatch.setattr(outlier, "HELD", 11)
    spark.conf.set(key, "7")
    try:
        for f in (outlier.global_median_singleton, outlier.global_median_halo):
            assert sorted(map(tuple, f(rows).collect())) == want
    finally:
        spark.conf.set(key, before)


@pytest.mark.parametrize("f", [outlier.global_median_singleton, outlier.global_median_halo])
def test_global_medians_do_not_sort_windows_anew(spark, sf_dir, f):
    """No frame, which would sort all that is live for each reading."""
    plan = f(loads(spark, sf_dir))._jdf.queryExecution().toString()
    assert "MapInArrow" in plan and "percentile" not in plan


def test_turns_cost_as_much_as_there_are_turns():
    """Stretches that see 100,000 moments each are not paired with them."""
    rng = np.random.default_rng(5)
    times, medians = np.arange(100_000), 1000 + rng.integers(0, 3, 100_000)
    begin, own = np.zeros(300, np.int64), rng.choice([500, 2000], 300)
    own[7] = 1001
    tracemalloc.start()
    where, moment, change = outlier._turns(begin, begin + 100_000, own, times, medians)
    peak = tracemalloc.get_traced_memory()[1]
    tracemalloc.stop()
    assert peak < 50_000_000
    turned = np.flatnonzero(np.diff((medians < 1001).astype(int))) + 1
    assert moment[where == 7].tolist() == [0, *turned.tolist()] and np.bincount(where, minlength=300)[:7].tolist() == [1] * 7


def test_moments_in_small_steps_equal_an_index(spark, sf_dir, monkeypatch):
    moves = outlier.moves_of(outlier.live(loads(spark, sf_dir), DILATED, "arrival"), ["win"])
    want = sorted(map(tuple, outlier.medians_of_moves(moves, ["win"]).collect()))
    monkeypatch.setattr(outlier, "HELD", 11)
    assert sorted(map(tuple, outlier.medians_at_moments(moves, ["win"]).collect())) == want


def _gapped(readings):
    return forecast.slices(gapped(readings), DILATED, works(readings))


def test_causal_forecasts_of_some_houses_at_a_time(spark, sf_dir, monkeypatch):
    """In small batches, with a plug's key that is known in several houses, which are independent of each other."""
    rows = loads(spark, sf_dir).where("plug_key < 10")
    more = _gapped(rows).unionByName(_gapped(rows).withColumn("house_id", F.col("house_id") + 7))
    want = sorted(map(tuple, correction.causal_forecasts(_gapped(rows), DILATED, levels="both").drop("house_id").collect()), key=repr)
    house = [w for w in want if w[0] == "plug"]
    key = "spark.sql.execution.arrow.maxRecordsPerBatch"
    before = spark.conf.get(key)
    monkeypatch.setattr(correction, "TOGETHER", 50)
    spark.conf.set(key, "7")
    try:
        assert sorted(map(tuple, correction.causal_forecasts(_gapped(rows), DILATED, levels="both").drop("house_id").collect()), key=repr) == want
        assert sorted(map(tuple, correction.causal_forecasts(more, DILATED).drop("house_id").collect()), key=repr) == sorted(house * 2, key=repr)
    finally:
        spark.conf.set(key, before)


def test_causal_forecasts_deal_runs_not_slices(spark, sf_dir):
    """Slices of runs, their sizes, levels and roles are made inside the scan, so none of them is shuffled."""
    assert "Generate" not in correction.causal_forecasts(_gapped(loads(spark, sf_dir)), DILATED, levels="both")._jdf.queryExecution().toString()
