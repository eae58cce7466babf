"""Small inputs with results worked out by hand."""

import random

import pytest
from pyspark.sql import functions as F

from gridpulse.model import DAY, HOUR, SECOND, Profile
from gridpulse.operators import correction, forecast, measures, outlier, rankindex, shed


def readings(spark, rows, unit=SECOND):
    """Rows of house, plug, time in units and watts, in order of arrival."""
    data = [(i, t * unit, h, 0, p, p, round(w * 100)) for i, (h, p, t, w) in enumerate(rows)]
    return spark.createDataFrame(data, "event_id bigint, t_us bigint, house_id int, household_id int, plug_id int, plug_key bigint, v bigint")


def watts(df):
    return [r["v"] / 100 for r in df.orderBy("t_us", "event_id").collect()]


def test_stale(spark):
    df = readings(spark, [(0, 0, t, 1) for t in (1, 2, 2, 1, 3)])
    assert [r["t_us"] // SECOND for r in shed.drop_stale(df).orderBy("event_id").collect()] == [1, 2, 3]


@pytest.mark.parametrize(
    "values, boundary, kept, by_lag",
    [([10, 12, 16, 18, 25], "ge", [10, 16, 25], [10, 25]), ([10, 15], "ge", [10, 15], [10, 15]), ([10, 15], "gt", [10], [10]), ([10, 13, 16, 19, 22], "ge", [10, 16, 22], [10])],
)
def test_shedding(spark, values, boundary, kept, by_lag):
    df = readings(spark, [(0, 0, t, w) for t, w in enumerate(values)])
    assert watts(shed.by_variability(df, 500, boundary)) == kept
    assert watts(shed.by_step(df, 500, boundary)) == by_lag


def test_work_follows_load(spark):
    df = readings(spark, [(0, 0, t, w) for t, w in enumerate([10, 12, 16, 18, 25], 1)])
    work = df.withColumn("work", F.lit(0))
    assert sorted(r["t_us"] // SECOND for r in shed.follow(work, shed.by_variability(df, 500)).collect()) == [1, 3, 5]


def test_shedding_carries_over_batches_and_keeps_all_at_zero(spark):
    rng = random.Random(1)
    df = readings(spark, [(p // 5, p, t, rng.randint(0, 40)) for t in range(60) for p in range(7)])
    want, ref = set(), {}
    for r in df.orderBy("plug_key", "t_us").collect():
        if r["plug_key"] not in ref or abs(r["v"] - ref[r["plug_key"]]) >= 500:
            ref[r["plug_key"]] = r["v"]
            want.add(r["event_id"])
    before = spark.conf.get("spark.sql.execution.arrow.maxRecordsPerBatch")
    spark.conf.set("spark.sql.execution.arrow.maxRecordsPerBatch", "37")
    try:
        for grain in ("plug", "household", "house"):
            assert {r["event_id"] for r in shed.by_variability(df, 500, grain=grain).collect()} == want
        assert shed.by_variability(df, 0).count() == df.count()
    finally:
        spark.conf.set("spark.sql.execution.arrow.maxRecordsPerBatch", before)


def test_heartbeats(spark):
    df = readings(spark, [(0, 0, t, 1) for t in (0, 29, 35, 64, 66)])
    beats = lambda mode: [r["hb_us"] // SECOND for r in shed.heartbeats(df, 30 * SECOND, mode).orderBy("hb_us").collect()]
    assert (beats("chain"), beats("grid"), beats("fixed")) == ([0, 35, 66], [0, 35, 64], [35, 64])


MINUTE = Profile(60 * SECOND, (1, 2), DAY, 30 * SECOND, HOUR, DAY)


def test_slices_rollup_and_houses(spark):
    s = forecast.slices(readings(spark, [(0, 0, 5, 10), (0, 0, 30, 20), (0, 0, 70, 60)]), MINUTE)
    assert sorted((r["slice_id"], r["n_load"], r["avg_fp"]) for r in s.collect()) == [(0, 2, 1_500_000), (1, 1, 6_000_000)]
    for weight, want in (("slice", 3_750_000), ("reading", 3_000_000)):
        assert [r["avg_fp"] for r in forecast.rollup(forecast.plug_level(s), (2,), weight).collect()] == [want]
    two = forecast.slices(readings(spark, [(0, 0, 5, 15), (0, 1, 6, 60)]), MINUTE)
    assert [r["load_fp"] for r in forecast.house_slices(two).collect()] == [7_500_000]


QUARTER = Profile(6 * HOUR, (1,), DAY, 6 * HOUR, DAY, 7 * DAY)


def _forecast(spark, rows, win, alpha=0.5):
    """Rows of window number and watts."""
    df = readings(spark, [(0, 0, w * 6, v) for w, v in rows], HOUR)
    found = {r["win_id"]: r for r in forecast.forecasts(df, QUARTER, alpha=alpha).collect()}
    return found[win]


def test_forecast(spark):
    past = [(2, 10), (6, 30), (10, 20)]
    for rows in ([*past, (12, 40), (14, 99)], [*past, (12, 40)]):  # with and without readings at the target
        r = _forecast(spark, rows, 12)
        assert (r["target_win_id"], r["median2"], r["n_hist"], r["forecast"]) == (14, 4_000_000, 3, 30.0)
    assert _forecast(spark, [*past, (12, 40)], 12, 1.0)["forecast"] == 40.0
    assert _forecast(spark, [*past, (12, 40)], 12, 0.0)["forecast"] == 20.0
    wrapped = _forecast(spark, [(1, 8), (5, 12), (9, 50), (11, 40)], 11)
    assert (wrapped["target_win_id"], wrapped["median2"]) == (13, 2_400_000)
    cold = _forecast(spark, [(0, 40)], 0)
    assert (cold["forecast"], cold["n_hist"]) == (40.0, 0)


def test_profile_wants_two_windows_a_period():
    with pytest.raises(ValueError):
        Profile(ladder=(24,))


HOURLY = Profile()


def _corrected(spark, load_hours, works):
    loads = readings(spark, [(0, 0, h, 50) for h in load_hours], HOUR)
    work = spark.createDataFrame([(100 + i, h * HOUR, 0, 0, w) for i, (h, w) in enumerate(works)], "event_id bigint, t_us bigint, house_id int, plug_key bigint, work bigint")
    return {r["slice_id"]: r for r in correction.corrected(forecast.slices(loads, HOURLY, work)).collect() if r["corrected"]}


def test_correction(spark):
    got = _corrected(spark, [3, 7], [(4, 10), (7, 11)])
    assert sorted(got) == [4, 5, 6]
    assert {r["avg_fp"] for r in got.values()} == {33_333_333} and {r["visible_from_us"] for r in got.values()} == {7 * HOUR}
    assert _corrected(spark, [3], [(4, 10)]) == {}


def test_eviction(spark):
    minute = Profile(60 * SECOND, (1,), DAY, 30 * SECOND, 60 * SECOND, 120 * SECOND)
    two = readings(spark, [(0, 0, 0, 1), (0, 0, 100, 9)])
    leaves = lambda df, mode: sorted((r["enter_us"] // SECOND, r["leave_us"] and r["leave_us"] // SECOND) for r in outlier.live(df, minute, mode).where("win = 'short'").collect())
    assert leaves(two, "event_time") == [(0, 60), (100, 160)]
    assert leaves(two, "arrival") == [(0, 100), (100, None)]
    edge = readings(spark, [(0, 0, 0, 1), (0, 0, 60, 3)])
    assert leaves(edge, "arrival")[0] == (0, 60)
    medians = {r["t_us"] // SECOND: r["median2"] for r in outlier.plug_medians(edge, minute).where("win = 'short'").collect()}
    assert medians == {0: 200, 60: 600}


def test_suppression(spark):
    minute = Profile(60 * SECOND, (1,), DAY, 30 * SECOND, 60 * SECOND, 120 * SECOND)
    df = readings(spark, [(0, 0, 0, 5), (0, 0, 30, 7), (0, 0, 60, 5)])
    sent = lambda s: sorted(r["t_us"] // SECOND for r in outlier.plug_updates(df, minute, s).where("win = 'short'").collect())
    assert sent(True) == [0, 30] and sent(False) == [0, 30, 60]


def test_share_is_strict_and_told_on_change(spark):
    states = spark.createDataFrame([(1, 1, "short", 0, 1, 1000), (1, 2, "short", 0, 1, 3000), (2, 3, "short", 0, 1, 4000), (3, 4, "short", 0, 1, 2000)], "house_id int, plug_key bigint, win string, k bigint, until bigint, median2 bigint")
    medians = spark.createDataFrame([("short", 0, 2000, 4)], "win string, tick bigint, median2 bigint, n_live bigint")
    above = {r["plug_key"]: r["above"] for r in outlier.flags(states, medians).collect()}
    assert above == {1: False, 2: True, 3: True, 4: False}
    rows = spark.createDataFrame([("short", t, 1, a, n) for t, (a, n) in enumerate([(1, 2), (2, 4), (3, 4), (3, 4)])], "win string, tick bigint, house_id int, n_above bigint, n_plugs bigint")
    assert [(r["n_above"], r["n_plugs"]) for r in outlier.on_change(rows).orderBy("tick").collect()] == [(1, 2), (3, 4)]


def test_selective_equals_full(spark):
    rng = random.Random(2)
    df = readings(spark, [(p // 3, p, t, rng.randint(1, 60)) for t in range(0, 40) for p in range(9) if rng.random() < 0.3], 5 * HOUR)
    rows = lambda r: sorted(tuple(x) for x in outlier.house_share(df, recheck=r).collect())
    assert rows("selective") == rows("full")


@pytest.mark.parametrize("kind", list(rankindex.INDEXES))
def test_rank_indexes(kind):
    rng = random.Random(3)
    for _ in range(30):
        values = [rng.randint(0, 12) for _ in range(60)]
        index, held = rankindex.INDEXES[kind](values), []
        for v in values:
            if held and rng.random() < 0.45:
                gone = held.pop(rng.randrange(len(held)))
                index.remove(gone)
            else:
                held.append(v)
                index.add(v)
            want = sorted(held)
            assert index.median2() == (want[(len(want) - 1) // 2] + want[len(want) // 2] if want else None)
            assert len(index) == len(want)
            if want and kind != "heaps":
                assert [index.kth(k) for k in range(len(want))] == want


def test_measures():
    assert measures.percentiles([0, 3], (0.5, 0.9)) == pytest.approx([1.5, 2.7])
    assert measures.speedup_rt(30 * 86_400, 4 * 3600) == 180
    assert measures.relative({1: 10.0, 2: 15.0}) == {1: 1.0, 2: 1.5}
    assert measures.throughput([{"numInputRows": 0, "processedRowsPerSecond": 0.0}, {"numInputRows": 5, "processedRowsPerSecond": 7.0}]) == [7.0, 7.0, 7.0]


def test_empty_input(spark):
    none = readings(spark, [(0, 0, 0, 1)]).where("false")
    assert forecast.forecasts(none).count() == 0
    assert outlier.house_share(none).count() == 0
    assert shed.by_variability(none).count() == 0
    assert shed.heartbeats(none, 10, "chain").count() == 0


def test_threshold_from_error_budget(spark):
    rng = random.Random(5)
    df = readings(spark, [(0, p, t, 10 + rng.randint(0, 3)) for t in range(50) for p in range(3)])
    worst = lambda base, thin: base.agg(F.max("v").alias("a")).crossJoin(thin.agg(F.max("v").alias("b"))).select((F.abs(F.col("a") - F.col("b")) / 100).alias("e"))
    assert shed.tune(df, 10.0, (100, 500), worst, SECOND, share=1.0) == 500
    assert shed.tune(df, -1.0, (100, 500), worst, SECOND, share=1.0) == 0
    assert shed.from_queries(df, [(10.0, worst), (-1.0, worst)], (100, 500), SECOND) == 0


def test_asof_and_range_joins(spark):
    left = spark.createDataFrame([(1, 5), (1, 10), (2, 1)], "k int, t bigint")
    right = spark.createDataFrame([(1, 5, 7), (1, 9, None), (2, 3, 4)], "k int, s bigint, x int")
    from gridpulse.operators.asof import asof, in_range

    got = {(r["k"], r["t"]): r["x"] for r in asof(left, right, ["k"], "t", "s", ["x"]).collect()}
    assert got == {(1, 5): 7, (1, 10): None, (2, 1): None}
    spans = spark.createDataFrame([(0, 10), (4, 6), (6, 6)], "a bigint, b bigint")
    points = spark.createDataFrame([(0,), (5,), (6,), (10,)], "p bigint")
    assert sorted((r["p"], r["a"]) for r in in_range(points, spans, "p", "a", "b", 4).collect()) == [(0, 0), (5, 0), (5, 4), (6, 0)]
