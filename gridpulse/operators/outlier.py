"""Houses by the share of their plugs whose median load exceeds the median of all readings.

A reading is live in a window from its stamp until it leaves; both ends are
known in closed form, so windows are tables of intervals.  The global median
comes from a histogram of values over time (or from overlapping chunks of
time), not from one operator that sees everything; what travels from plugs to
houses is only the moments at which a comparison flips.

Medians are doubled, so that they are whole.  A tick k is the instant
``k * hb_us``; a reading is live at a tick if it has entered by then and not
yet left.  Shares come in two grains, at ticks, or at every update of a plug;
both compare stretches of a plug's median with stretches of the global one.
"""

from __future__ import annotations

from collections.abc import Iterator

import numpy as np
import pyarrow as pa
from pyspark.sql import Column, DataFrame, Window
from pyspark.sql import functions as F

from gridpulse.model import DILATED, Profile
from gridpulse.operators.asof import asof
from gridpulse.operators.rankindex import INDEXES, RankWindow, Steps, median2_of_stretches, medians_after, netted

PLUG = ["house_id", "plug_key"]


def _middle(value: str | Column, frame: Window) -> Column:
    return (2 * F.percentile(value, F.lit(0.5)).over(frame)).cast("bigint")


def each_window(df: DataFrame, profile: Profile) -> DataFrame:
    """Every row once for each of both windows, with ``win`` and its width ``_w``."""
    return df.withColumn("_win", F.explode(F.array(*[F.struct(F.lit(n).alias("win"), F.lit(w).cast("bigint").alias("_w")) for n, w in profile.windows.items()]))).select(*df.columns, "_win.win", "_win._w")


def live(readings: DataFrame, profile: Profile = DILATED, eviction: str = "event_time") -> DataFrame:
    """``event_id, house_id, plug_key, v, win, enter_us, leave_us``.

    'event_time': a reading leaves a window's width after its stamp.
    'arrival': it leaves when its plug's first reading at or after that moment
    arrives, or never (null).
    """
    if eviction == "event_time":
        rows = each_window(readings, profile)
        return rows.select("event_id", *PLUG, "v", "win", F.col("t_us").alias("enter_us"), (F.col("t_us") + F.col("_w")).alias("leave_us"))
    by = Window.partitionBy(*PLUG).orderBy("t_us")
    ends = {n: F.min("t_us").over(by.rangeBetween(w, Window.unboundedFollowing)) for n, w in profile.windows.items()}
    rows = readings.withColumns({f"_{n}": c for n, c in ends.items()})
    spans = F.explode(F.array(*[F.struct(F.lit(n).alias("win"), F.col(f"_{n}").alias("leave_us")) for n in ends]))
    return rows.withColumn("_s", spans).select("event_id", *PLUG, "v", "_s.win", F.col("t_us").alias("enter_us"), "_s.leave_us")


def plug_medians(readings: DataFrame, profile: Profile = DILATED, impl: str = "indexed", index: str = "sorted") -> DataFrame:
    """``house_id, plug_key, win, t_us, median2, n_live`` at each reading of a plug.

    At its own readings a plug's window is the same for both evictions.
    'indexed' keeps an index by rank through one ordered scan and holds no more
    than a window's readings and a batch; 'frame' sorts the window anew for
    each reading, the baseline.  Readings with one stamp are one moment.
    """
    if impl == "frame":
        return _framed(readings.select(*PLUG, "t_us", "v"), profile, PLUG).select(*PLUG, "win", "t_us", "median2", "n_live")

    def scan(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        now, moment, rows, windows = None, None, 0, {}

        def told(out: list[list]) -> None:
            for name, window in windows.items():
                row = (*now, name, moment, window.index.median2(), len(window.index))
                for column, value in zip(out, row):
                    column.extend([value] * rows)

        for batch in batches:
            out: list[list] = [[] for _ in range(6)]
            keys = list(zip(batch.column("house_id").to_pylist(), batch.column("plug_key").to_pylist()))
            times, values = batch.column("t_us").to_pylist(), batch.column("v").to_pylist()
            at = 0
            while at < len(keys):
                stop = at + 1
                while stop < len(keys) and keys[stop] == keys[at]:
                    stop += 1
                if keys[at] != now:
                    if rows:
                        told(out)
                    now, moment, rows = keys[at], None, 0
                    windows = {name: RankWindow(width, INDEXES[index](values[at:stop])) for name, width in profile.windows.items()}
                elif index == "fenwick":  # it needs the values that will come
                    for window in windows.values():
                        window.reindex(INDEXES[index]([*window.values, *values[at:stop]]))
                for t, v in zip(times[at:stop], values[at:stop]):
                    if t != moment:
                        if rows:
                            told(out)
                        moment, rows = t, 0
                    for window in windows.values():
                        window.push(t, v)
                    rows += 1
                at = stop
            yield _medians_batch(out)
        if rows:
            out = [[] for _ in range(6)]
            told(out)
            yield _medians_batch(out)

    rows = readings.select(F.col("house_id").cast("int").alias("house_id"), F.col("plug_key").cast("bigint").alias("plug_key"), "t_us", "v", "event_id")
    return rows.repartition(*PLUG).sortWithinPartitions(*PLUG, "t_us", "event_id").mapInArrow(scan, "house_id int, plug_key bigint, win string, t_us bigint, median2 bigint, n_live bigint")


def _medians_batch(columns: list[list]) -> pa.RecordBatch:
    kinds = [pa.int32(), pa.int64(), pa.string(), pa.int64(), pa.int64(), pa.int64()]
    return pa.RecordBatch.from_arrays([pa.array(c, k) for c, k in zip(columns, kinds)], [*PLUG, "win", "t_us", "median2", "n_live"])


def moves_of(spans: DataFrame, keys: list[str], idle: bool = False) -> DataFrame:
    """``keys, t_us, v, d``: how many more of a value are live from a moment on, where that changes, or with ``idle`` at all moments."""
    ends = F.explode(F.array(F.struct(F.col("enter_us").alias("t_us"), F.lit(1).alias("d")), F.struct(F.col("leave_us").alias("t_us"), F.lit(-1).alias("d")))).alias("m")
    moves = spans.select(*keys, ends, "v").select(*keys, "m.t_us", "v", "m.d").where("t_us is not null")
    return moves.groupBy(*keys, "t_us", "v").agg(F.sum("d").alias("d")).where("d <> 0" if not idle else "true")


def medians_of_moves(moves: DataFrame, keys: list[str], index: str = "sorted") -> DataFrame:
    """``keys, t_us, median2, n_live`` after each moment with moves, the median null where nothing is live; one ordered scan for each key."""
    kinds = [*(moves.schema[k].dataType.simpleString() for k in keys), "bigint", "bigint", "bigint"]
    schema = ", ".join(f"{c} {k}" for c, k in zip((*keys, "t_us", "median2", "n_live"), kinds))
    arrow = [{"string": pa.string(), "int": pa.int32()}.get(k, pa.int64()) for k in kinds]

    def scan(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        now, moment, held = None, None, None
        for batch in batches:
            out: list[list] = [[] for _ in kinds]
            for *key, t, v, d in zip(*(batch.column(c).to_pylist() for c in (*keys, "t_us", "v", "d"))):
                if key != now or t != moment:
                    if moment is not None:
                        for column, value in zip(out, (*now, moment, held.median2(), len(held))):
                            column.append(value)
                    if key != now:
                        now, held = key, INDEXES[index]()
                    moment = t
                for _ in range(abs(d)):
                    (held.add if d > 0 else held.remove)(v)
            yield pa.RecordBatch.from_arrays([pa.array(c, k) for c, k in zip(out, arrow)], [*keys, "t_us", "median2", "n_live"])
        if moment is not None:
            yield pa.RecordBatch.from_arrays([pa.array([c], k) for c, k in zip((*now, moment, held.median2(), len(held)), arrow)], [*keys, "t_us", "median2", "n_live"])

    # what comes at a moment is there before anything goes
    return moves.repartition(*keys).sortWithinPartitions(*keys, "t_us", F.desc("d")).mapInArrow(scan, schema)


def medians_at_moments(moves: DataFrame, keys: list[str]) -> DataFrame:
    """As ``medians_of_moves``, for keys with many moves: ranks are looked up for many moments at once.

    A task holds how often each value is live, and the moves that wait.
    """
    names = [*keys, "t_us", "median2", "n_live"]
    kinds = [*(moves.schema[k].dataType.simpleString() for k in keys), "bigint", "bigint", "bigint"]
    arrow = [{"string": pa.string(), "int": pa.int32()}.get(k, pa.int64()) for k in kinds]
    none = np.zeros(0, np.int64)

    def scan(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        now, held, parts, waiting = None, (none, none), [], 0

        def work(whole: bool) -> pa.RecordBatch:
            nonlocal held, parts, waiting
            t, v, d = (np.concatenate([p[i] for p in parts]) for i in range(3))
            end = len(t) if whole else int(np.searchsorted(t, t[-1]))
            moments, medians, n, held = medians_after(held, t[:end], v[:end], d[:end])
            parts, waiting = [(t[end:], v[end:], d[end:])], len(t) - end
            owners = [pa.array([x], k).take(pa.array(np.zeros(len(moments), np.int64))) for x, k in zip(now, arrow)]
            return pa.RecordBatch.from_arrays([*owners, pa.array(moments), pa.array(medians, mask=n == 0), pa.array(n)], names)

        for batch in batches:
            if not batch.num_rows:
                continue
            codes = [batch.column(k).dictionary_encode().indices.to_numpy() for k in keys]
            cuts = np.flatnonzero(np.logical_or.reduce([np.diff(c) != 0 for c in codes])) + 1
            columns = [batch.column(c).to_numpy().astype(np.int64) for c in ("t_us", "v", "d")]
            for begin, stop in zip([0, *cuts.tolist()], [*cuts.tolist(), batch.num_rows]):
                key = [batch.column(k)[begin].as_py() for k in keys]
                if key != now:
                    if parts:
                        yield work(True)
                    now, held, parts, waiting = key, (none, none), [], 0
                parts.append(tuple(c[begin:stop] for c in columns))
                waiting += stop - begin
                if waiting >= max(HELD, len(held[0])):
                    yield work(False)
        if parts:
            yield work(True)

    schema = ", ".join(f"{c} {k}" for c, k in zip(names, kinds))
    return moves.repartition(*keys).sortWithinPartitions(*keys, "t_us").mapInArrow(scan, schema)


def plug_medians_arrival(readings: DataFrame, profile: Profile = DILATED) -> DataFrame:
    """As ``plug_medians``, from the intervals in which readings are live if only a plug's own readings evict, one row for each moment."""
    return medians_of_moves(moves_of(live(readings, profile, "arrival"), [*PLUG, "win"], idle=True), [*PLUG, "win"]).join(readings.select(*PLUG, "t_us"), [*PLUG, "t_us"]).select(*PLUG, "win", "t_us", "median2", "n_live")


def plug_updates(readings: DataFrame, profile: Profile = DILATED, suppress: bool = True) -> DataFrame:
    """``house_id, plug_key, win, t_us, median2, entered, left``: what a plug tells when a reading changes its window.

    Equal values that enter and leave at once cancel; with nothing left to
    tell, and the median as before, nothing is sent.
    """
    net = moves_of(live(readings, profile, "arrival"), [*PLUG, "win"])
    taken = lambda sign: F.flatten(F.collect_list(F.when(F.col("d") * sign > 0, F.array_repeat("v", F.abs("d").cast("int")))))
    # equal values that come and go leave no trace there, but the median of the moment is told from the readings
    told = net.groupBy(*PLUG, "win", "t_us").agg(F.array_sort(taken(1)).alias("entered"), F.array_sort(taken(-1)).alias("left"))
    medians = plug_medians(readings, profile).select(*PLUG, "win", "t_us", "median2").distinct()
    by = Window.partitionBy(*PLUG, "win").orderBy("t_us")
    none = F.array().cast("array<bigint>")
    joined = medians.withColumn("_before", F.lag("median2").over(by)).join(told, [*PLUG, "win", "t_us"], "left").withColumn("entered", F.coalesce("entered", none)).withColumn("left", F.coalesce("left", none))
    if suppress:
        joined = joined.where(F.col("_before").isNull() | (F.col("_before") != F.col("median2")) | (F.size("entered") > 0) | (F.size("left") > 0))
    return joined.select(*PLUG, "win", "t_us", "median2", "entered", "left")


# ---- the median over all plugs


def global_median_singleton(readings: DataFrame, profile: Profile = DILATED) -> DataFrame:
    """``win, t_us, median2, n_live`` at every reading, in one task: the baseline that the others are held against."""
    rows = readings.select("t_us", "v").repartition(1).sortWithinPartitions("t_us")
    return rows.mapInArrow(_sliding(profile, []), SLIDING)


SLIDING = "win string, t_us bigint, median2 bigint, n_live bigint"


def _sliding(profile: Profile, keys: list[str], name: str | None = None, chunk_us: int = 0):
    """A scan of rows ``keys, t_us, v`` in order: median and number of the readings live at each reading, by key.

    It holds what is live and about as many readings that wait, whose ranks are
    looked up at once; readings with one stamp are one moment.  With a ``name``,
    that window alone, and ``chunk`` is the key: readings before its beginning
    are live, but nothing is told of them.
    """
    windows = profile.windows if name is None else {name: profile.windows[name]}
    widest = max(windows.values())

    def scan(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        key, t, v, done = None, [], [], 0  # done: readings at the beginning that have been told of, or need not be
        waiting = 0

        def work(whole: bool) -> Iterator[pa.RecordBatch]:
            """Tell of the moments that are complete, and let go of what no later one needs."""
            nonlocal t, v, done, waiting
            times, values = np.concatenate(t), np.concatenate(v)
            end = len(times) if whole else int(np.searchsorted(times, times[-1]))
            first = max(done, int(np.searchsorted(times, key[0] * chunk_us))) if keys else done
            moments, n = np.unique(times[first:end], return_counts=True)
            for window, width in windows.items() if len(moments) else []:
                low, high = np.searchsorted(times, moments - width, side="right"), np.searchsorted(times, moments, side="right")
                medians = median2_of_stretches(values, None, low, high, high - low)
                yield pa.RecordBatch.from_arrays([pa.array([window]).take(pa.array(np.zeros(int(n.sum()), np.int64))), *(pa.array(np.repeat(c, n)) for c in (moments, medians, high - low))], ["win", "t_us", "median2", "n_live"])
            needed = int(np.searchsorted(times, times[-1] - widest, side="right"))
            t, v, done, waiting = [times[needed:]], [values[needed:]], end - needed, len(times) - end

        for batch in batches:
            owners = batch.column(keys[0]).to_numpy() if keys else np.zeros(batch.num_rows, np.int64)
            times, values = batch.column("t_us").to_numpy(), batch.column("v").to_numpy()
            cuts = np.flatnonzero(np.diff(owners)) + 1
            for begin, stop in zip([0, *cuts.tolist()], [*cuts.tolist(), len(owners)]):
                if begin == stop:
                    continue
                if key != (int(owners[begin]),):
                    if t:
                        yield from work(True)
                    key, t, v, done, waiting = (int(owners[begin]),), [], [], 0, 0
                t.append(times[begin:stop])
                v.append(values[begin:stop])
                waiting += stop - begin
                if waiting >= max(HELD, done):
                    yield from work(False)
        if t:
            yield from work(True)

    return scan


def _framed(rows: DataFrame, profile: Profile, keys: list[str]) -> DataFrame:
    """Median and number of live readings at each reading, by range frames."""
    by = Window.partitionBy(*keys).orderBy("t_us")
    frames = {n: by.rangeBetween(-(w - 1), 0) for n, w in profile.windows.items()}
    found = rows.withColumns({f"_{n}": F.struct(F.lit(n).alias("win"), _middle("v", f).alias("median2"), F.count("v").over(f).alias("n_live")) for n, f in frames.items()})
    found = found.withColumn("_m", F.explode(F.array(*[f"_{n}" for n in frames])))
    return found.select(*[c for c in rows.columns if c != "v"], "_m.win", "_m.median2", "_m.n_live")


def global_median_halo(readings: DataFrame, profile: Profile = DILATED, chunks: int = 1) -> DataFrame:
    """As the singleton, in chunks of time of ``chunks`` window widths, each with a copy of what is live from before."""
    out = None
    for name, width in profile.windows.items():
        c = width * chunks
        rows = readings.select(F.explode(F.sequence(F.expr(f"t_us div {c}"), F.expr(f"(t_us + {width} - 1) div {c}"))).alias("chunk"), "t_us", "v")
        one = rows.repartition("chunk").sortWithinPartitions("chunk", "t_us").mapInArrow(_sliding(profile, ["chunk"], name, c), SLIDING)
        out = one if out is None else out.unionByName(one)
    return out


def global_median_updates(readings: DataFrame, profile: Profile = DILATED, index: str = "skip") -> DataFrame:
    """``win, t_us, median2, n_live`` after each update that plugs send: one instance for each window, a skip list with its pointer at the median."""
    sent = plug_updates(readings, profile)
    both = F.explode(F.concat(_signed("entered", 1), _signed("left", -1))).alias("m")
    moves = sent.select("win", "t_us", both).groupBy("win", "t_us", F.col("m.v").alias("v")).agg(F.sum("m.d").alias("d")).where("d <> 0")
    return medians_of_moves(moves, ["win"], index)


def _signed(values: str, d: int) -> Column:
    return F.transform(values, lambda v: F.struct(v.alias("v"), F.lit(d).alias("d")))


def global_median_moments(readings: DataFrame, profile: Profile = DILATED, eviction: str = "arrival", chunk_us: int | None = None) -> DataFrame:
    """``win, chunk, t_us, median2, n_live`` at each moment at which what is live changes, exact, in chunks of time in parallel.

    A chunk begins with counts of the values that are live from before, as of
    the microsecond before it; that row is told, too.
    """
    chunk = chunk_us or profile.win_short_us
    spans = live(readings, profile, eviction)
    end = readings.agg(F.expr(f"max(t_us) div {chunk}").alias("_last"))
    moves = moves_of(spans, ["win"]).withColumn("chunk", F.expr(f"t_us div {chunk}")).crossJoin(F.broadcast(end)).where("chunk <= _last").select("win", "chunk", "t_us", "v", "d")  # one row
    first, last = F.expr(f"enter_us div {chunk}") + 1, F.least(F.coalesce(F.expr(f"leave_us div {chunk}"), F.col("_last")), F.col("_last"))
    over = spans.crossJoin(F.broadcast(end)).withColumn("_a", first).withColumn("_b", last).where("_a <= _b")
    kept = over.select("win", "v", F.explode(F.sequence("_a", "_b")).alias("chunk")).groupBy("win", "chunk", "v").agg(F.count("*").alias("d"))
    begun = kept.select("win", "chunk", (F.col("chunk") * chunk - 1).alias("t_us"), "v", "d")
    return medians_at_moments(moves.unionByName(begun), ["win", "chunk"])


def _ceil_tick(t: str, hb: int) -> Column:
    return F.expr(f"({t} + {hb - 1}) div {hb}")


def ticks(spans: DataFrame, profile: Profile) -> DataFrame:
    """``k_in, k_out``: the ticks at which a span is live; one that never ends has no ``k_out``."""
    return spans.withColumn("k_in", _ceil_tick("enter_us", profile.hb_us)).withColumn("k_out", _ceil_tick("leave_us", profile.hb_us))


def _levels(spans: DataFrame, keys: list[str], last: DataFrame) -> DataFrame:
    """Counts over time of spans by ``keys``: rows ``keys, k, until, n`` with n > 0 from tick k on and before ``until``."""
    moves = spans.select(*keys, F.explode(F.array(F.struct(F.col("k_in").alias("k"), F.lit(1).alias("d")), F.struct(F.col("k_out").alias("k"), F.lit(-1).alias("d")))).alias("m")).select(*keys, "m.k", "m.d").where("k is not null")
    net = moves.groupBy(*keys, "k").agg(F.sum("d").alias("d"))
    by = Window.partitionBy(*keys).orderBy("k")
    steps = net.withColumn("n", F.sum("d").over(by.rowsBetween(Window.unboundedPreceding, 0))).withColumn("until", F.lead("k").over(by))
    steps = steps.where("n > 0").crossJoin(F.broadcast(last))  # one row
    return steps.select(*keys, "k", F.least(F.coalesce("until", F.col("_end")), F.col("_end")).alias("until"), "n").where("k < until")


def last_tick(readings: DataFrame, profile: Profile) -> DataFrame:
    """One row: the tick at which observation ends, one past the last that is told of."""
    return readings.agg((F.expr(f"max(t_us) div {profile.hb_us}") + 1).alias("_end"))


#: Hundredths of a watt in a coarse bucket.
COARSE = 1000
#: Ticks that are looked up together in a bucket.
BLOCK = 64


def global_median_ticks(readings: DataFrame, profile: Profile = DILATED, eviction: str = "event_time", coarse: int = COARSE) -> DataFrame:
    """``win, tick, median2, n_live`` at every tick with live readings, exact, without a task that sees all.

    Entering and leaving readings change a histogram of coarse buckets; its
    running counts tell in which buckets the middle ranks lie at a tick, and
    the same over the values of those buckets alone tells which they are.
    """
    end = last_tick(readings, profile)
    spans = ticks(live(readings, profile, eviction), profile).withColumn("b", F.expr(f"v div {coarse}"))
    cells = _levels(spans, ["win", "b"], end).select("win", "b", F.explode(F.sequence("k", F.col("until") - 1)).alias("tick"), "n")
    up_to = Window.partitionBy("win", "tick").orderBy("b").rowsBetween(Window.unboundedPreceding, 0)
    all_ = Window.partitionBy("win", "tick")
    placed = cells.withColumn("upto", F.sum("n").over(up_to)).withColumn("n_live", F.sum("n").over(all_))
    ranks = F.array(F.expr("(n_live + 1) div 2"), F.expr("(n_live + 2) div 2"))
    wanted = placed.withColumn("rank", F.explode(ranks)).where("rank <= upto and rank > upto - n").select("win", "tick", "b", "n_live", (F.col("rank") - (F.col("upto") - F.col("n"))).alias("rank"), F.col("rank").alias("whole"))
    values = _levels(spans, ["win", "b", "v"], end)
    # each wanted tick looks only into its own bucket, and there into stretches that touch its block of ticks: most medians lie in
    # the same few buckets, so a bucket alone would be one task for all of time
    asked = wanted.select("win", "b", "tick").distinct().withColumn("block", F.expr(f"tick div {BLOCK}"))
    touched = values.withColumn("block", F.explode(F.sequence(F.expr(f"k div {BLOCK}"), F.expr(f"(until - 1) div {BLOCK}"))))
    fine = asked.join(touched, ["win", "b", "block"]).where("k <= tick and tick < until")
    below = Window.partitionBy("win", "b", "tick").orderBy("v").rowsBetween(Window.unboundedPreceding, 0)
    fine = fine.withColumn("upto", F.sum("n").over(below)).select("win", "b", "tick", "v", "n", "upto")
    found = wanted.join(fine, ["win", "b", "tick"]).where("rank <= upto and rank > upto - n")
    # both middle ranks may be one value
    return found.groupBy("win", "tick").agg(F.sum("v").alias("median2"), F.max("n_live").alias("n_live"))


def global_median_sketch(readings: DataFrame, profile: Profile = DILATED) -> DataFrame:
    """``win, tick, median``: approximate, from quantile sketches of the readings between ticks, merged over each window."""
    between = readings.groupBy(_ceil_tick("t_us", profile.hb_us).alias("k")).agg(F.expr("kll_sketch_agg_bigint(v)").alias("s"))
    end = last_tick(readings, profile)
    wide = each_window(between, profile).crossJoin(F.broadcast(end))
    over = wide.select("win", "s", F.explode(F.sequence(F.col("k"), F.expr(f"k + _w div {profile.hb_us} - 1"))).alias("tick"), "_end").where("tick < _end")
    return over.groupBy("win", "tick").agg(F.expr("kll_merge_agg_bigint(s)").alias("s")).select("win", "tick", F.expr("kll_sketch_get_quantile_bigint(s, 0.5D)").alias("median"))


def sketch_error(readings: DataFrame, profile: Profile = DILATED) -> DataFrame:
    """``win, tick, median, rank_err``: the sketches' medians, and how far from the middle rank they are among what is live.

    The exact ranks come from counts of values over time, looked up at the one
    value of each tick.
    """
    found = global_median_sketch(readings, profile)
    end = last_tick(readings, profile)
    spans = ticks(live(readings, profile), profile).withColumn("b", F.expr(f"v div {COARSE}"))
    cells = _levels(spans, ["win", "b"], end).select("win", "b", F.explode(F.sequence("k", F.col("until") - 1)).alias("tick"), "n")
    asked = found.withColumn("mb", F.floor(F.col("median") / COARSE)).withColumn("block", F.expr(f"tick div {BLOCK}"))
    coarse = cells.join(asked.select("win", "tick", "mb"), ["win", "tick"]).groupBy("win", "tick").agg(F.sum("n").alias("whole"), F.sum(F.when(F.col("b") < F.col("mb"), F.col("n")).otherwise(0)).alias("under"))
    values = _levels(spans, ["win", "b", "v"], end).withColumn("block", F.explode(F.sequence(F.expr(f"k div {BLOCK}"), F.expr(f"(until - 1) div {BLOCK}"))))
    fine = asked.withColumnRenamed("mb", "b").join(values, ["win", "b", "block"]).where("k <= tick and tick < until")
    fine = fine.groupBy("win", "tick").agg(F.sum(F.when(F.col("v") < F.col("median"), F.col("n")).otherwise(0)).alias("below"), F.sum(F.when(F.col("v") <= F.col("median"), F.col("n")).otherwise(0)).alias("upto"))
    ranks = found.join(coarse, ["win", "tick"]).join(fine, ["win", "tick"], "left")
    low, high = (F.col("under") + F.coalesce(c, F.lit(0)) for c in ("below", "upto"))
    off = F.greatest(F.lit(0.0), low / F.col("whole") - 0.5, F.lit(0.5) - high / F.col("whole"))
    return ranks.select("win", "tick", "median", off.alias("rank_err"))


# ---- plugs above it, and houses


#: Readings of a plug that a scan holds at least before it lets go of those that no window needs any more.
HELD = 200_000


def _states_of(t: np.ndarray, v: np.ndarray, width: int, hb: int, first: int, last: int, arrival: bool) -> tuple[np.ndarray, np.ndarray]:
    """Ticks from ``first`` to ``last`` at which the window's content differs from the tick before, and twice its median (-1: empty).

    ``t`` is sorted.  A window is a stretch of the readings, so two searches
    tell what is in it at every tick.
    """
    ticks = np.arange(first, last + 1, dtype=np.int64)
    high = np.searchsorted(t, ticks * hb, side="right")
    if arrival:  # what is live is as of the plug's last reading
        now = np.where(high > 0, t[np.maximum(high, 1) - 1], 0)
        low = np.where(high > 0, np.searchsorted(t, now - width, side="right"), 0)
    else:
        low = np.searchsorted(t, ticks * hb - width, side="right")
    turned = np.concatenate(([True], (np.diff(low) != 0) | (np.diff(high) != 0))) if len(ticks) else np.zeros(0, bool)
    out = np.full(len(ticks), -1, np.int64)
    for i in np.flatnonzero(turned & (high > low)).tolist():
        part = v[low[i] : high[i]]
        a, b = (len(part) - 1) // 2, len(part) // 2
        part = np.partition(part, (a, b)) if a != b else np.partition(part, a)
        out[i] = part[a] + part[b]
    return ticks[turned], out[turned]


def _by_plug(readings: DataFrame, profile: Profile, eviction: str, schema: pa.Schema, told_of, upto: int | None = None) -> DataFrame:
    """One ordered scan per plug; ``told_of(key, found, carry)`` makes a batch of the states found of its windows, ``win, k, median2`` with -1 for empty.

    ``carry`` is a dictionary of the plug's own.  States go to tick ``upto``, or to
    the tick at which the widest window is empty.  A median is worked out once
    for a tick at which readings have entered or left, not for every reading.
    """
    windows, hb, arrival = profile.windows, profile.hb_us, eviction == "arrival"
    widest = max(windows.values())

    def scan(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        key, t, v, told, carry = None, [], [], None, {}  # told: the last tick that has been worked out

        def work(end: int) -> pa.RecordBatch:
            nonlocal told
            times, values = np.concatenate(t), np.concatenate(v)
            start = -(-int(times[0]) // hb) if told is None else told + 1
            found = [(name, start, end, *_states_of(times, values, width, hb, start, end, arrival)) for name, width in windows.items()]
            told = max(end, start - 1)
            return told_of(key, found, carry)

        def closed() -> pa.RecordBatch:
            return work(upto if upto is not None else -(-(int(t[-1][-1]) + (0 if arrival else widest)) // hb))

        for batch in batches:
            keys = list(zip(batch.column("house_id").to_pylist(), batch.column("plug_key").to_pylist()))
            times, values = batch.column("t_us").to_numpy(), batch.column("v").to_numpy()
            at = 0
            while at < len(keys):
                stop = at + 1
                while stop < len(keys) and keys[stop] == keys[at]:
                    stop += 1
                if keys[at] != key:
                    if t:
                        yield closed()
                    key, t, v, told, carry = keys[at], [], [], None, {}
                t.append(times[at:stop])
                v.append(values[at:stop])
                at = stop
            if sum(map(len, t)) >= HELD:
                yield work((int(t[-1][-1]) - 1) // hb)
                whole, held = np.concatenate(t), np.concatenate(v)
                # a window as of an earlier reading may reach back twice its width
                needed = np.searchsorted(whole, whole[-1] - 2 * widest - hb) if not arrival else np.searchsorted(whole, whole[np.searchsorted(whole, (told + 1) * hb) - 1] - widest)
                t, v = [whole[needed:]], [held[needed:]]
        if t:
            yield closed()

    rows = readings.select(F.col("house_id").cast("int").alias("house_id"), F.col("plug_key").cast("bigint").alias("plug_key"), "t_us", "v")
    ddl = ", ".join(f"{f.name} {({pa.int32(): 'int', pa.string(): 'string'}).get(f.type, 'bigint')}" for f in schema)
    return rows.repartition(*PLUG).sortWithinPartitions(*PLUG, "t_us").mapInArrow(scan, ddl)


def plug_states(readings: DataFrame, profile: Profile = DILATED, eviction: str = "event_time") -> DataFrame:
    """``house_id, plug_key, win, k, until, median2``: a plug's median from tick k on and before ``until``, null while its window is empty."""
    schema = pa.schema([("house_id", pa.int32()), ("plug_key", pa.int64()), ("win", pa.string()), ("k", pa.int64()), ("median2", pa.int64())])

    def told_of(key: tuple, found: list, carry: dict) -> pa.RecordBatch:
        n = sum(len(k) for *_, k, _ in found)
        names = [name for name, _, _, k, _ in found for _ in range(len(k))]
        medians = np.concatenate([m for *_, m in found])
        return pa.RecordBatch.from_arrays([pa.array([key[0]] * n, pa.int32()), pa.array([key[1]] * n, pa.int64()), pa.array(names, pa.string()), pa.array(np.concatenate([k for *_, k, _ in found])), pa.array(medians, mask=medians < 0)], schema=schema)

    found = _by_plug(readings, profile, eviction, schema, told_of)
    along = Window.partitionBy(*PLUG, "win").orderBy("k")
    end = last_tick(readings, profile)
    stretches = found.withColumn("until", F.lead("k").over(along)).crossJoin(F.broadcast(end)).withColumn("until", F.least(F.coalesce("until", "_end"), "_end"))
    return stretches.where("k < until").drop("_end")


#: Ticks whose medians every executor may hold, some eight bytes each; more are compared chunk by chunk.
SERIES = 2_000_000


def scanned_flips(readings: DataFrame, profile: Profile, eviction: str, series: dict[str, tuple[int, np.ndarray]]) -> DataFrame:
    """``win, house_id, k, d_above, d_plugs`` straight from the scan of the plugs, by the medians at all ticks.

    ``series`` has, for each window, the first tick and the median of each from there on.
    """
    known = readings.sparkSession.sparkContext.broadcast(series)
    schema = pa.schema([("win", pa.string()), ("house_id", pa.int32()), ("k", pa.int64()), ("d_above", pa.int64()), ("d_plugs", pa.int64())])
    last = max(first + len(g) - 1 for first, g in series.values())

    def told_of(key: tuple, found: list, carry: dict) -> pa.RecordBatch:
        parts = []
        for name, start, end, k, m in found:
            first, medians = known.value[name]
            ticks = np.arange(start, min(end, first + len(medians) - 1) + 1)
            if not len(ticks):
                continue
            own = m[np.searchsorted(k, ticks, side="right") - 1]
            live = own >= 0
            above = live & (own > medians[ticks - first])
            before = carry.get(name, (0, 0))
            carry[name] = int(above[-1]), int(live[-1])
            d_above, d_plugs = (np.diff(x.astype(np.int64), prepend=b) for x, b in zip((above, live), before))
            turned = (d_above != 0) | (d_plugs != 0)
            parts.append((name, ticks[turned], d_above[turned], d_plugs[turned]))
        n = [len(p[1]) for p in parts]
        columns = [np.concatenate([np.zeros(0, np.int64), *(p[i] for p in parts)]) for i in (1, 2, 3)]
        return pa.RecordBatch.from_arrays([pa.array([p[0] for p, c in zip(parts, n) for _ in range(c)], pa.string()), pa.array([key[0]] * sum(n), pa.int32()), *map(pa.array, columns)], schema=schema)

    told = _by_plug(readings, profile, eviction, schema, told_of, last)
    return told.groupBy("win", "house_id", "k").agg(F.sum("d_above").alias("d_above"), F.sum("d_plugs").alias("d_plugs")).where("d_above <> 0 or d_plugs <> 0")


def series_of(medians: DataFrame, most: int = SERIES) -> dict[str, tuple[int, np.ndarray]] | None:
    """The medians of all ticks by window, or nothing if there are more than ``most``; a tick without any gets one that nothing exceeds."""
    found = medians.select("win", "tick", "median2").limit(most + 1).toArrow()
    if found.num_rows > most:
        return None
    win, tick, value = (found.column(c).to_numpy() for c in ("win", "tick", "median2"))
    out = {}
    for name in sorted(set(win.tolist())):
        t, m = tick[win == name], value[win == name]
        g = np.full(int(t.max() - t.min()) + 1, np.iinfo(np.int64).max)
        g[t - t.min()] = m
        out[name] = int(t.min()), g
    return out


def flags(states: DataFrame, medians: DataFrame) -> DataFrame:
    """``win, tick, house_id, plug_key, above`` for each plug with live readings at each tick; strictly above only."""
    rows = states.where("median2 is not null").select(*PLUG, "win", F.col("median2").alias("own2"), F.explode(F.sequence("k", F.col("until") - 1)).alias("tick"))
    return rows.join(medians.select("win", "tick", "median2"), ["win", "tick"]).select("win", "tick", *PLUG, (F.col("own2") > F.col("median2")).alias("above"))


#: Ticks of a chunk in which stretches are compared, plugs and stretches of a task at most, and stretches of a step of it.
CHUNK_TICKS, TASK_PLUGS, TASK_STRETCHES, AT_ONCE = 4096, 200_000, 500_000, 250_000


def _turns(begin: np.ndarray, stop: np.ndarray, own: np.ndarray, times: np.ndarray, medians: np.ndarray) -> tuple[np.ndarray, np.ndarray, np.ndarray]:
    return Steps(times, medians).turns(begin, stop, own)


def flips(states: DataFrame, medians: DataFrame, chunk: int, salts: int = 1) -> DataFrame:
    """``win, house_id, k, d_above, d_plugs``: how a house's numbers change at a moment.

    ``states`` are stretches ``win, house_id, plug_key, k, until, own2`` (from k
    on and before ``until``), ``medians`` rows ``win, chunk, k, median2`` that hold
    from k on, with one at or before the beginning of each chunk that has any
    stretch.  Stretches are cut at chunks; a chunk's plugs are dealt to
    ``salts`` tasks, each with the chunk's medians.  Only turns are told, net of
    each other, so an unchanged comparison tells nothing.
    """
    cut = states.withColumn("chunk", F.explode(F.sequence(F.expr(f"k div {chunk}"), F.expr(f"(until - 1) div {chunk}"))))
    cut = cut.select("win", "chunk", F.pmod(F.xxhash64("plug_key"), F.lit(salts)).alias("salt"), "house_id", F.greatest("k", F.col("chunk") * chunk).alias("k"), F.least("until", (F.col("chunk") + 1) * chunk).alias("until"), "own2")
    series = medians.select("win", "chunk", F.explode(F.sequence(F.lit(0).cast("bigint"), F.lit(salts - 1).cast("bigint"))).alias("salt"), "k", "median2")

    def compare(own: pa.Table, known: pa.Table) -> pa.Table:
        names = ["win", "house_id", "k", "d_above", "d_plugs"]
        kinds = [pa.string(), pa.int32(), pa.int64(), pa.int64(), pa.int64()]
        if not own.num_rows:
            return pa.Table.from_arrays([pa.array([], k) for k in kinds], names)
        order = np.argsort(known.column("k").to_numpy(), kind="stable")
        times, values = known.column("k").to_numpy()[order], known.column("median2").to_numpy()[order]
        house, begin, stop, median = (own.column(c).to_numpy() for c in ("house_id", "k", "until", "own2"))
        series, parts = Steps(times, values), []
        for a in range(0, len(begin), AT_ONCE):
            b = min(a + AT_ONCE, len(begin))
            where, moment, change = series.turns(begin[a:b], stop[a:b], median[a:b])
            last = np.bincount(where, change, b - a).astype(np.int64)  # what holds at the end
            ones, none = np.ones(b - a, np.int64), np.zeros(len(where), np.int64)
            parts.append(netted(np.concatenate([house[a:b], house[a:b][where], house[a:b]]), np.concatenate([begin[a:b], moment, stop[a:b]]), np.concatenate([0 * ones, change, -last]), np.concatenate([ones, none, -ones])))
        houses, moments, above, plugs = netted(*(np.concatenate(x) for x in zip(*parts)))
        return pa.Table.from_arrays([pa.array([own.column("win")[0].as_py()] * len(houses), pa.string()), *map(pa.array, (houses, moments, above, plugs))], names)

    by = ["win", "chunk", "salt"]
    told = cut.groupBy(*by).cogroup(series.groupBy(*by)).applyInArrow(compare, "win string, house_id int, k bigint, d_above bigint, d_plugs bigint")
    return told.groupBy("win", "house_id", "k").agg(F.sum("d_above").alias("d_above"), F.sum("d_plugs").alias("d_plugs")).where("d_above <> 0 or d_plugs <> 0")


def salts_of(readings: DataFrame, chunk_us: int) -> int:
    """Tasks to which a chunk's plugs are dealt: each gets at most ``TASK_PLUGS``, and about ``TASK_STRETCHES``."""
    n = readings.agg(F.count("*").alias("n"), F.count_distinct(*PLUG).alias("plugs"), F.expr(f"max(t_us) div {chunk_us} - min(t_us) div {chunk_us} + 1").alias("chunks")).first()
    return max(1, -(-n["plugs"] // TASK_PLUGS), -(-(n["plugs"] + n["n"] // (n["chunks"] or 1)) // TASK_STRETCHES))


def _summed(turned: DataFrame) -> DataFrame:
    """``win, house_id, k, until, n_above, n_plugs`` of stretches in which a house's numbers stay."""
    by = Window.partitionBy("win", "house_id").orderBy("k")
    sums = by.rowsBetween(Window.unboundedPreceding, 0)
    return turned.select("win", "house_id", "k", F.lead("k").over(by).alias("until"), F.sum("d_above").over(sums).alias("n_above"), F.sum("d_plugs").over(sums).alias("n_plugs")).where("n_plugs > 0")


def house_share(readings: DataFrame, profile: Profile = DILATED, eviction: str = "event_time", recheck: str = "selective", denominator: str = "live") -> DataFrame:
    """``win, tick, house_id, n_above, n_plugs`` at each tick at which a house has plugs with live readings.

    'selective' adds up flips, which the scan of the plugs tells if it can
    hold the medians of all ticks, else a comparison chunk by chunk; 'full'
    compares every plug at every tick.  All give the same.  With ``denominator='registered'`` all plugs of a house count.
    """
    medians = global_median_ticks(readings, profile, eviction)
    states = plug_states(readings, profile, eviction)
    if recheck == "full":
        shares = flags(states, medians).groupBy("win", "tick", "house_id").agg(F.sum(F.col("above").cast("int")).alias("n_above"), F.count("*").alias("n_plugs"))
    else:
        known = series_of(medians)
        if known:
            turned, end = scanned_flips(readings, profile, eviction, known), max(first + len(g) for first, g in known.values())
        else:
            own = states.where("median2 is not null").withColumnRenamed("median2", "own2")
            series = medians.select("win", F.expr(f"tick div {CHUNK_TICKS}").alias("chunk"), F.col("tick").alias("k"), "median2")
            # after the last flip no plug is left, for stretches end with observation
            turned, end = flips(own, series, CHUNK_TICKS, salts_of(readings, CHUNK_TICKS * profile.hb_us)), 0
        shares = _summed(turned).withColumn("until", F.coalesce("until", F.lit(end).cast("bigint"))).where("k < until").select("win", "house_id", F.explode(F.sequence("k", F.col("until") - 1)).alias("tick"), "n_above", "n_plugs")
    if denominator == "registered":
        known = readings.select("house_id", "plug_key").distinct().groupBy("house_id").agg(F.count("*").alias("n_plugs"))
        shares = shares.drop("n_plugs").join(known, "house_id")
    return shares.select("win", "tick", "house_id", "n_above", "n_plugs")


def share_on_update(readings: DataFrame, profile: Profile = DILATED, chunk_us: int | None = None) -> DataFrame:
    """``win, t_us, house_id, n_above, n_plugs`` whenever an update of some plug changes a house's share; readings leave as their plug reports.

    A plug's median stands until its next reading, the global median until the
    next moment at which anything comes or goes.
    """
    chunk = chunk_us or profile.win_short_us
    medians = global_median_moments(readings, profile, "arrival", chunk).select("win", "chunk", F.col("t_us").alias("k"), "median2")
    own = plug_medians(readings, profile).select(*PLUG, "win", F.col("t_us").alias("k"), F.col("median2").alias("own2")).distinct()
    end = readings.agg((F.expr(f"max(t_us) div {chunk}") + 1).alias("_end"))
    states = own.withColumn("until", F.lead("k").over(Window.partitionBy(*PLUG, "win").orderBy("k"))).crossJoin(F.broadcast(end))  # one row
    states = states.withColumn("until", F.coalesce("until", F.col("_end") * chunk))
    steps = _summed(flips(states, medians, chunk, salts_of(readings, chunk)))
    return on_change(steps.where(F.col("until").isNotNull()).withColumnRenamed("k", "t_us"), "t_us").select("win", "t_us", "house_id", "n_above", "n_plugs")


def on_change(shares: DataFrame, time: str = "tick") -> DataFrame:
    """Only rows whose share differs from the house's row before, compared without division."""
    by = Window.partitionBy("win", "house_id").orderBy(time)
    a, n = F.lag("n_above").over(by), F.lag("n_plugs").over(by)
    return shares.withColumn("_a", a).withColumn("_n", n).where("_n is null or n_above * _n <> _a * n_plugs").drop("_a", "_n")


def with_percent(shares: DataFrame) -> DataFrame:
    return shares.withColumn("pct", 100.0 * F.col("n_above") / F.col("n_plugs"))


def recheck_counters(readings: DataFrame, profile: Profile = DILATED) -> DataFrame:
    """``win, n_full, n_selective``: houses looked at over all ticks, if always all, or all only when the global median changed."""
    medians = global_median_ticks(readings, profile)
    by = Window.partitionBy("win").orderBy("tick")
    seen = medians.select("win", "tick", (~F.lag("median2").over(by).eqNullSafe(F.col("median2"))).alias("turned"))
    houses = readings.agg(F.count_distinct("house_id").alias("h"))
    moved = plug_states(readings, profile).select("win", F.col("k").alias("tick"), "house_id").distinct().groupBy("win", "tick").agg(F.count("*").alias("own"))
    rows = seen.join(moved, ["win", "tick"], "left").crossJoin(F.broadcast(houses))
    return rows.groupBy("win").agg(F.sum("h").alias("n_full"), F.sum(F.when(F.col("turned"), F.col("h")).otherwise(F.coalesce("own", F.lit(0)))).cast("bigint").alias("n_selective"))


def medians_at_ticks(readings: DataFrame, profile: Profile = DILATED) -> DataFrame:
    """``win, tick, house_id, plug_key, median2`` of each plug's last reading up to a tick, both windows, for plugs that have reported."""
    end = last_tick(readings, profile)
    first = readings.groupBy(*PLUG).agg(F.min("t_us").alias("_first"))
    asks = first.crossJoin(F.broadcast(end)).select(*PLUG, F.explode(F.sequence(_ceil_tick("_first", profile.hb_us), F.col("_end") - 1)).alias("tick")).where("tick is not null")
    asks = each_window(asks, profile).drop("_w").withColumn("_at", F.col("tick") * profile.hb_us)
    return asof(asks, plug_medians(readings, profile), [*PLUG, "win"], "_at", "t_us", ["median2"]).drop("_at")
