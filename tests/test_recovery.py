"""A stream that is stopped and started again gives what an unbroken one gives, and slices can be dealt anew."""

import time

import numpy as np
import pandas as pd
import pytest
from pyspark.sql import functions as F

from gridpulse.model import DILATED, Profile, loads
from gridpulse.operators import forecast, outlier, rankindex, shed
from gridpulse.plans import deploy
from gridpulse.sources import sinks
from gridpulse.streaming import drivers, processors


def halves(rows):
    half = rows.agg({"t_us": "avg"}).first()[0]
    return rows.where(rows.t_us < half), rows.where(rows.t_us >= half)


def in_two_runs(spark, rows, tmp_path, build):
    """What a query writes that is stopped after the older half of its input."""
    drivers.configure(spark)
    for part in halves(rows):
        part.repartition(1).write.mode("append").parquet(str(tmp_path / "in"))
        out = build(spark.readStream.schema(rows.schema).parquet(str(tmp_path / "in")))
        drivers.start(out, str(tmp_path / "out"), str(tmp_path / "checkpoint")).awaitTermination()
    return spark.read.parquet(str(tmp_path / "out"))


def rows_of(df, *columns):
    return sorted(map(str, df.select(*columns).collect()))


def test_restart_of_the_gate(spark, sf_dir, tmp_path):
    rows = loads(spark, sf_dir)
    got = in_two_runs(spark, rows, tmp_path, lambda r: drivers.stateful(r, "plug_key", processors.VariabilityGate()))
    assert rows_of(got, "event_id") == rows_of(shed.by_variability(rows), "event_id")


def test_restart_of_forecasts(spark, sf_dir, tmp_path):
    rows = loads(spark, sf_dir)
    got = in_two_runs(spark, rows, tmp_path, lambda r: drivers.stateful(r, "plug_key", processors.ForecastProcessor()))
    want = forecast.forecasts(rows)
    last = want.groupBy("key", "size").agg(F.max("win_id").alias("last"))
    want = want.join(last, ["key", "size"]).where("win_id < last")
    columns = ["key", "size", "win_id", "cur_fp", "median2", "n_hist"]
    assert rows_of(got, *columns) == rows_of(want, *columns)


def test_restart_of_forecasts_on_heartbeats(spark, sf_dir, tmp_path):
    rows = loads(spark, sf_dir).where("house_id < 2")
    got = in_two_runs(spark, drivers.with_beats(rows), tmp_path, lambda r: drivers.stateful(r, "house_id", processors.HouseForecastProcessor()))
    want = forecast.on_heartbeat(rows, shed.heartbeats(rows, DILATED.hb_us), levels="both")
    columns = ["issued_us", "level", "key", "size", "win_id", "cur_fp", "median2", "n_hist"]
    assert rows_of(got, *columns) == rows_of(want, *columns)


@pytest.mark.parametrize("held", ["values", "buckets"])
def test_restart_of_shares(spark, sf_dir, tmp_path, held):
    rows = loads(spark, sf_dir)
    got = in_two_runs(spark, rows, tmp_path, lambda r: drivers.share_stream(r, held=held))
    columns = ["win", "t_us", "house_id", "n_above", "n_plugs"]
    assert rows_of(got, *columns) == rows_of(outlier.share_on_update(rows), *columns)


@pytest.mark.parametrize("partitions", [1, 7])
def test_forecasts_go_on_from_slices_with_other_partitions(spark, sf_dir, tmp_path, partitions):
    rows = loads(spark, sf_dir)
    for part in halves(rows.withColumn("t_us", F.expr(f"t_us - t_us % {DILATED.slice_us}"))):  # a slice is in one of them
        sinks.parquet(forecast.slices(part), str(tmp_path / "slices"), mode="append")
    got = deploy.from_slices(spark, str(tmp_path / "slices"), partitions, DILATED, "both")
    columns = ["level", "key", "size", "win_id", "cur_fp", "median2", "n_hist"]
    assert rows_of(got, *columns) == rows_of(forecast.forecasts(rows, levels="both"), *columns)


def test_history_of_bounded_periods(spark, sf_dir, tmp_path):
    rows = loads(spark, sf_dir).where("house_id = 0")
    one = Profile(ladder=(4,))
    got = in_two_runs(spark, drivers.with_beats(rows, one), tmp_path, lambda r: drivers.stateful(r, "house_id", processors.HouseForecastProcessor(one, max_periods=3)))
    assert got.agg(F.max("n_hist")).first()[0] == 3


@pytest.mark.parametrize("plain", [0, 30, 10**9])
def test_turns_by_searches_and_moment_by_moment(plain):
    rng = np.random.default_rng(10)
    times, medians = np.arange(200) * 3, rng.integers(0, 10, 200)
    steps = rankindex.Steps(times, medians)
    steps.PLAIN = plain
    begin = rng.integers(0, 590, 50)
    stop, own = begin + rng.integers(1, 200, 50), rng.integers(-1, 11, 50)
    where, moments, changes = steps.turns(begin, stop, own)
    for i in range(50):
        above = [(int(begin[i]), own[i] > medians[begin[i] // 3])]
        for t, m in zip(times, medians):
            if begin[i] < t < stop[i] and (own[i] > m) != above[-1][1]:
                above.append((int(t), own[i] > m))
        want = [(above[0][0], int(above[0][1]))] + [(t, 1 if x else -1) for t, x in above[1:]]
        assert list(zip(moments[where == i].tolist(), changes[where == i].tolist())) == want


@pytest.mark.parametrize("held", ["values", "buckets"])
def test_shares_of_plugs_that_report_at_once(spark, sf_dir, tmp_path, held):
    """Readings of many plugs with one stamp are one moment."""
    rows = loads(spark, sf_dir)
    shifted = lambda by: rows.withColumns({"event_id": F.col("event_id") + by * 10**9, "plug_key": F.col("plug_key") + by * 1000, "house_id": (F.col("house_id") + by * 200).cast("int"), "v": F.col("v") + 37 * by})
    rows = rows.unionByName(shifted(1)).unionByName(shifted(2))
    got = in_two_runs(spark, rows, tmp_path, lambda r: drivers.share_stream(r, held=held))
    columns = ["win", "t_us", "house_id", "n_above", "n_plugs"]
    assert rows_of(got, *columns) == rows_of(outlier.share_on_update(rows), *columns)


def test_share_of_a_batch_looks_at_plugs_that_the_median_passes():
    """A batch of many updates among many plugs, each of which moves the global median a little, takes seconds."""
    class State(dict):
        iterator = dict.items
        getValue, updateValue, containsKey = dict.__getitem__, dict.__setitem__, dict.__contains__

    class Handle:
        def getMapState(self, *_):
            return State()

    n, plugs = 40_000, 10_000
    rng = np.random.default_rng(6)
    plug, v = rng.permutation(n) % plugs, rng.integers(0, 20_000, n)
    rows = pd.DataFrame({"house_id": plug // 5, "plug_key": plug, "t_us": np.arange(n), "median2": 2 * v, "entered": [[x] for x in v], "gone": [[]] * n})
    told = []
    for held, step in (("values", 500_000), ("buckets", 4_000)):
        one = processors.GlobalShareProcessor(held, step)
        one.init(Handle())
        began = time.process_time()
        parts = [p for part in (rows[:15_000], rows[15_000:]) for p in one.handleInputRows(("w",), iter([part]), None)]
        assert time.process_time() - began < 30
        told.append(pd.concat(parts).reset_index(drop=True))
    assert told[0].equals(told[1]) and len(told[0]) > n // 2
    last = rows.drop_duplicates("plug_key", keep="last")
    above = (last["median2"] > 2 * np.median(v)).groupby(last["house_id"]).sum()
    got = told[0].drop_duplicates("house_id", keep="last").set_index("house_id")
    assert (got["n_above"] / got["n_plugs"]).sort_index().tolist() == (above / 5).sort_index().tolist()


class Counted(dict):
    """A state in memory that counts how often it is asked or told, which a stream does through a socket."""

    calls = 0

    def _called(name):
        def f(self, *args):
            Counted.calls += 1
            return getattr(dict, name)(self, *args)

        return f

    getValue, updateValue, containsKey, iterator = map(_called, ("__getitem__", "__setitem__", "__contains__", "items"))

    def get(self):
        return self.getValue("v") if dict.__contains__(self, "v") else None

    def update(self, value):
        self.updateValue("v", value)

    def exists(self):
        return self.containsKey("v")

    def removeKey(self, key):
        Counted.calls += 1
        del self[key]


class CountedList(list):
    def get(self):
        Counted.calls += 1
        return iter(self[:])

    def appendValue(self, value):
        Counted.calls += 1
        self.append(value)

    def clear(self):
        Counted.calls += 1
        super().clear()


class CountedHandle:
    getMapState = getValueState = lambda self, *_: Counted()
    getListState = lambda self, *_: CountedList()


@pytest.mark.parametrize("fold", [512, 100_000, 30])
def test_forecasts_ask_for_a_plug_s_state_once_a_batch(fold):
    """In one batch and in several, with few calls beside those for slots when what has closed is folded into them."""
    rng = np.random.default_rng(7)
    rows = pd.DataFrame({"event_id": np.arange(600), "t_us": np.sort(rng.integers(0, 20 * 24 * 3_600_000_000, 600)), "v": rng.integers(0, 5000, 600)})
    told = []
    for cuts in ([0, 600], [0, 200, 210, 600], [*range(0, 600, 5), 600]):
        one = processors.ForecastProcessor(fold=fold)
        one.init(CountedHandle())
        Counted.calls = 0
        parts = [p for a, b in zip(cuts, cuts[1:]) for p in one.handleInputRows((1,), iter([rows[a:b]]), None)]
        if fold == 100_000:  # get and update, read the list and add to it
            assert Counted.calls <= 4 * (len(cuts) - 1)
        told.append(pd.concat(parts).reset_index(drop=True))
    assert told[0].equals(told[1]) and told[0].equals(told[2]) and len(told[0]) > 600


def plain_updates(batches, width):
    """Updates of plugs by a queue each, as a plain loop makes them: house, plug, stamp, median, and what the window gains and loses."""
    live, last, out = {}, {}, []
    for rows in batches:
        for _, house, plug, t, v in sorted(map(tuple, rows[["event_id", "house_id", "plug_key", "t_us", "v"]].to_numpy().tolist()), key=lambda x: (x[2], x[3], x[0])):
            queue = live.setdefault(plug, [])
            gone = []
            while queue and queue[0][0] + width <= t:
                gone.append(queue.pop(0)[1])
            queue.append((t, v))
            moves = sorted([(v, 1)] + [(x, -1) for x in gone])
            net = {x: sum(d for y, d in moves if y == x) for x, _ in moves}
            net = {x: d for x, d in net.items() if d}
            middle = round(2 * np.median([x for _, x in queue]))
            if net or middle != last.get(plug):
                out.append((house, plug, t, middle, tuple(sorted(net.items()))))
            last[plug] = middle
    return out


@pytest.mark.parametrize("cuts", [[0, 900], [0, 300, 310, 313, 900]])
@pytest.mark.parametrize("piece", [20_000, 7])
def test_plug_windows_of_a_block_against_a_plain_loop(cuts, piece):
    """All plugs of a block at once, in few rows and few calls of the state; batches bring readings older than those before."""
    rng = np.random.default_rng(8)
    plugs = np.array([-64, -3, 0, 1, 7, 8, 9, 2**40, 2**40 + 1, 2**62])
    rows = pd.DataFrame({"event_id": rng.permutation(900), "plug_key": rng.choice(plugs, 900), "t_us": rng.integers(0, 300, 900) * 10, "v": rng.integers(0, 12, 900)})
    rows["house_id"] = (rows["plug_key"] // 5 % 1000).astype(np.int32)
    batches = [rows[a:b] for a, b in zip(cuts, cuts[1:])]
    profile = Profile(win_short_us=200, win_long_us=1500)
    one = processors.PlugWindowProcessor(profile, piece)
    one.init(CountedHandle())
    Counted.calls = 0
    found = [list(one.handleInputRows((0,), iter([b[:100], b[100:]]), None)) for b in batches]
    assert Counted.calls <= sum(2 + max(3 * b["plug_key"].nunique(), 8) for b in batches)
    packed = pd.concat([f for part in found for f in part])
    assert piece < 100 or len(packed) == 2 * len(batches)
    for win, width in profile.windows.items():
        got = []
        for x in processors.unpacked(packed[packed["win"] == win]):
            for k, update in enumerate(zip(*x[:4])):
                mine = x[4] == k
                got.append((*update, tuple(zip(x[5][mine], x[6][mine]))))
        assert got == plain_updates(batches, width) and len(got) > 500


def test_shares_from_packed_updates_and_from_single_ones():
    """The global operator takes both, in any order of rows, and in batches of any size."""
    rng = np.random.default_rng(9)
    n, plugs = 3000, 90
    rows = pd.DataFrame({"event_id": np.arange(n), "plug_key": rng.integers(0, plugs, n), "t_us": np.sort(rng.integers(0, 2000, n)), "v": rng.integers(0, 5000, n)})
    rows["house_id"] = rows["plug_key"] // 5
    profile = Profile(win_short_us=100, win_long_us=400)
    told = []
    for cuts, step in (([0, n], 500_000), ([0, n], 50), ([0, 1000, 1010, n], 200)):
        # of one stamp in two batches the second would be a moment of its own
        cuts = [int(np.searchsorted(rows["t_us"], rows["t_us"][c])) if 0 < c < n else c for c in cuts]
        blocks = {b: processors.PlugWindowProcessor(profile, 40) for b in range(2)}
        shares = {"packed": processors.GlobalShareProcessor("buckets", step), "single": processors.GlobalShareProcessor("values", step)}
        for x in (*blocks.values(), *shares.values()):
            x.init(CountedHandle())
        parts = {"packed": [], "single": []}
        for a, b in zip(cuts, cuts[1:]):
            batch = rows[a:b]
            packed = [f for block, x in blocks.items() for f in x.handleInputRows((block,), iter([batch[batch["plug_key"] // 64 == block]]), None)]
            packed = pd.concat(packed).query("win == 'long'").sample(frac=1, random_state=1)
            single = []
            for x in processors.unpacked(packed):
                for k, (house, plug, t, middle) in enumerate(zip(*x[:4])):
                    moves = [(v, d) for i, v, d in zip(*x[4:]) if i == k]
                    single.append((house, plug, t, middle, [v for v, d in moves for _ in range(d)], [v for v, d in moves for _ in range(-d)]))
            single = pd.DataFrame(single, columns=["house_id", "plug_key", "t_us", "median2", "entered", "gone"])
            for kind, fed in (("packed", packed), ("single", single)):
                parts[kind] += shares[kind].handleInputRows(("long",), iter([fed]), None)
        told += [pd.concat(p).reset_index(drop=True) for p in parts.values()]
    assert len(told[0]) > 800 and all(told[0].equals(x) for x in told[1:])
