"""The filter before all queries: stale readings, small changes, heartbeats.

Whatever depends on the last reading let through is one ordered scan per plug
with a constant carry: rows are dealt by plug (or a coarser grain), sorted in
their partition and passed through Arrow batches, the carry living across
them.  No group is ever gathered.
"""

from __future__ import annotations

from collections.abc import Callable, Iterator

import numpy as np
import pyarrow as pa
import pyarrow.compute as pc
from pyspark.sql import Column, DataFrame, Window
from pyspark.sql import functions as F
from pyspark.sql import types as T

from gridpulse.operators import partitioning


def drop_stale(df: DataFrame, keys: tuple[str, ...] = ("house_id", "plug_key"), arrival: str = "event_id") -> DataFrame:
    """Readings newer than all that arrived before them, of the same plug (and kind, if there is one)."""
    kinds = [*keys, *(["kind"] if "kind" in df.columns else [])]
    before = Window.partitionBy(*kinds).orderBy(arrival).rowsBetween(Window.unboundedPreceding, -1)
    newest = F.max("t_us").over(before)
    return df.withColumn("_newest", newest).where("_newest is null or t_us > _newest").drop("_newest")


def drop_same_stamp(df: DataFrame, order: list[str], keys: tuple[str, ...] = ("house_id", "plug_key")) -> DataFrame:
    """The first of all readings of a plug with one stamp, whatever the order of arrival."""
    first = Window.partitionBy(*keys, "t_us").orderBy(*order)
    return df.withColumn("_n", F.row_number().over(first)).where("_n = 1").drop("_n")


#: Readings ahead that are compared with every reading at once, and those of a step of a longer search.
NEAR, FAR = 4, 256


def _next_change(value: np.ndarray, theta: np.ndarray, strict: bool, ref: int, at: int, stop: int) -> int:
    """The first reading from ``at`` on, before ``stop``, that differs enough from ``ref``; ``stop`` if none does."""
    width = FAR
    while at < stop:
        end = min(at + width, stop)
        change = np.abs(value[at:end] - ref)
        hit = change > theta[at:end] if strict else change >= theta[at:end]
        first = int(hit.argmax())
        if hit[first]:
            return at + first
        at, width = end, 2 * width
    return stop


def kept_changes(key: np.ndarray, value: np.ndarray, theta: np.ndarray, strict: bool, carry: tuple) -> tuple[np.ndarray, tuple]:
    """Which readings differ enough from the last one kept of the same key; ``carry`` is key and value kept last.

    Which reading follows a kept one depends on that alone, so near ones are
    looked up for all readings at once, and only the kept ones are visited.
    """
    n = len(key)
    keep = np.zeros(n, bool)
    if not n:
        return keep, carry
    starts = np.concatenate(([0], np.flatnonzero(np.diff(key)) + 1))
    stops = np.append(starts[1:], n)
    stop_of = np.repeat(stops, stops - starts)
    follow = np.full(n, -1, np.int64)
    for d in range(1, min(NEAR, n - 1) + 1):
        change = np.abs(value[d:] - value[:-d])
        hit = (follow[:-d] < 0) & (np.arange(d, n) < stop_of[:-d]) & ((change > theta[d:]) if strict else (change >= theta[d:]))
        follow[:-d][hit] = np.arange(d, n)[hit]
    follow = follow.tolist()
    last, ref = carry
    for a, b in zip(starts.tolist(), stops.tolist()):
        at = _next_change(value, theta, strict, ref, a, b) if key[a] == last else a
        kept = []
        while at < b:
            kept.append(at)
            after = follow[at]
            at = after if after >= 0 else _next_change(value, theta, strict, value[at], at + NEAR + 1, b)
        if kept:
            keep[kept] = True
            last, ref = int(key[a]), int(value[kept[-1]])
    return keep, (last, ref)


def by_variability(df: DataFrame, theta: int | str = 500, boundary: str = "ge", grain: str = "plug") -> DataFrame:
    """Loads that change by ``theta`` (a number or a column) or more since the last load kept; the first of a plug is kept.

    ``boundary='gt'`` wants the change to be greater than ``theta``.
    """
    strict = {"ge": False, "gt": True}[boundary]

    def scan(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        carry = (None, 0)
        for batch in batches:
            column = batch.column(theta).to_numpy() if isinstance(theta, str) else np.full(batch.num_rows, theta)
            keep, carry = kept_changes(batch.column("plug_key").to_numpy(), batch.column("v").to_numpy(), column, strict, carry)
            yield batch.filter(pa.array(keep))

    return partitioning.by(df, grain).sortWithinPartitions("plug_key", "t_us", "event_id").mapInArrow(scan, df.schema)


def by_step(df: DataFrame, theta: int = 500, boundary: str = "ge") -> DataFrame:
    """As ``by_variability``, but against the reading before, kept or not; native."""
    before = F.lag("v").over(Window.partitionBy("house_id", "plug_key").orderBy("t_us", "event_id"))
    change = F.abs(F.col("v") - before)
    return df.withColumn("_c", change).where(F.col("_c").isNull() | (F.col("_c") >= theta if boundary == "ge" else F.col("_c") > theta)).drop("_c")


def with_theta(df: DataFrame, thetas: DataFrame) -> DataFrame:
    """Each plug's own threshold, from a table of ``plug_key, theta`` with a row for each plug."""
    return df.join(thetas, "plug_key")


def follow(work: DataFrame, kept: DataFrame) -> DataFrame:
    """Work readings whose plug has a kept load of the same stamp."""
    return work.join(kept.select("house_id", "plug_key", "t_us"), ["house_id", "plug_key", "t_us"], "left_semi")


def _newer(key: np.ndarray, t: np.ndarray, carry: tuple) -> tuple[np.ndarray, tuple]:
    """Which readings are newer than all before them of the same key; ``carry`` is the last key and its newest stamp."""
    if not len(key):
        return np.zeros(0, bool), carry
    starts = np.concatenate(([0], np.flatnonzero(np.diff(key)) + 1))
    # stamps of a later key are lifted above those of the keys before it, so one running maximum serves all
    floor = np.full(len(starts), t.min() - 1)
    if key[0] == carry[0]:
        floor[0] = min(floor[0], carry[1])
    lift = int(t.max()) - int(floor.min()) + 1
    which = np.repeat(np.arange(len(starts)), np.diff(np.append(starts, len(key))))
    lifted = t - floor.min() + which * lift
    before = np.concatenate(([-1], np.maximum.accumulate(lifted)[:-1]))
    before[starts] = -1
    if key[0] == carry[0]:
        head = which == 0
        before[head] = np.maximum(before[head], carry[1] - floor.min())
    newest = int(t[which == which[-1]].max())
    if key[-1] == carry[0]:
        newest = max(newest, carry[1])
    return lifted > before, (int(key[-1]), newest)


def pipeline(df: DataFrame, theta: int = 500, boundary: str = "ge", grain: str = "plug", beat_us: int | None = None) -> DataFrame:
    """Stale readings, small changes and their work readings go, in one scan behind one exchange.

    ``df`` has ``kind`` ('load' or 'work') besides the columns of a reading, in
    order of ``event_id``.  With ``beat_us`` the scan makes heartbeats, too: rows of
    kind 'beat' with the interval in ``v`` and the stamp of its first reading, stale
    ones aside, that a task has seen.  ``readings_of`` and ``beats_of`` tell the two
    apart.
    """
    strict = boundary == "gt"
    columns = df.columns

    def scan(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        load_carry, work_carry, ref_carry, passed = (None, 0), (None, 0), (None, 0), (None, None)
        beats: dict[int, int] = {}
        empty = None
        for batch in batches:
            empty = batch.slice(0, 0)
            key, t, v = (batch.column(c).to_numpy() for c in ("plug_key", "t_us", "v"))
            load = pc.equal(batch.column("kind"), "load").to_numpy(zero_copy_only=False)
            at, work = np.flatnonzero(load), np.flatnonzero(~load)
            fresh, load_carry = _newer(key[at], t[at], load_carry)
            at = at[fresh]
            fresh, work_carry = _newer(key[work], t[work], work_carry)
            work = work[fresh]
            kept, ref_carry = kept_changes(key[at], v[at], np.full(len(at), theta), strict, ref_carry)
            kept = at[kept]
            keep = np.zeros(len(key), bool)
            keep[kept] = True
            # a work reading goes on if the load let through last, of the same plug, has its stamp
            before = np.searchsorted(kept, work) - 1
            known = before >= 0
            own = kept[np.maximum(before, 0)] if len(kept) else np.zeros(len(work), np.int64)
            same = known & (key[own] == key[work]) & (t[own] == t[work]) if len(kept) else np.zeros(len(work), bool)
            same |= ~known & (key[work] == passed[0]) & (t[work] == passed[1]) if passed[0] is not None else False
            keep[work[same]] = True
            if len(kept):
                passed = int(key[kept[-1]]), int(t[kept[-1]])
            if beat_us:
                seen = np.sort(t[np.concatenate((at, work))])
                first = np.flatnonzero(np.diff(seen // beat_us, prepend=-1))
                for interval, stamp in zip((seen[first] // beat_us).tolist(), seen[first].tolist()):
                    beats[interval] = min(stamp, beats.get(interval, stamp))
            yield pa.RecordBatch.from_arrays(batch.filter(pa.array(keep)).columns, names=columns)
        if beats:
            made = {"t_us": list(beats.values()), "v": list(beats), "kind": ["beat"] * len(beats)}
            yield pa.RecordBatch.from_arrays([pa.array(made.get(f.name, [None] * len(beats)), f.type) for f in empty.schema], names=columns)

    rows = partitioning.by(df, grain).sortWithinPartitions("plug_key", "event_id", "kind")
    return rows.mapInArrow(scan, T.StructType([T.StructField(f.name, f.dataType) for f in df.schema]))


def readings_of(filtered: DataFrame, kind: str = "load") -> DataFrame:
    return filtered.where(F.col("kind") == kind)


def beats_of(filtered: DataFrame) -> DataFrame:
    """``seq, hb_us`` of the heartbeats that the filter's tasks made: the first reading of each interval of the clock."""
    return filtered.where("kind = 'beat'").groupBy(F.col("v").alias("seq")).agg(F.min("t_us").alias("hb_us"))


def _chained(times: list[int], every: int, fixed: bool, last: int | None) -> tuple[list[int], int | None]:
    out = []
    for t in times:
        if last is None:
            last = t
            if not fixed:
                out.append(t)
        elif t > last + every:
            out.append(t)
            last = last + every if fixed else t
    return out, last


def heartbeats(df: DataFrame, every: int, mode: str = "grid", scope: str = "global") -> DataFrame:
    """``seq, hb_us`` (and ``house_id`` for scope 'house') of the heartbeats that readings trigger.

    'chain': a reading later than the last heartbeat by more than the interval
    is the next one, the first reading being the first.  'fixed': the last
    heartbeat moves on by one interval each time, from the first reading on.
    'grid': the first reading of each interval of the clock; it needs no order
    and is numbered by the interval.
    """
    keys = ["house_id"] if scope == "house" else []
    if mode == "grid":
        return df.groupBy(*keys, F.expr(f"t_us div {every}").alias("seq")).agg(F.min("t_us").alias("hb_us")).select(*keys, "seq", "hb_us")
    fixed = {"chain": False, "fixed": True}[mode]
    times = df.select(*keys, "t_us").distinct()
    # one chain is a sequence by definition; it runs over distinct stamps only
    times = times.repartition(*keys) if keys else times.repartition(1)

    def scan(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        house, last, seq = None, None, 0
        for batch in batches:
            own = batch.column("house_id").to_numpy() if keys else np.zeros(batch.num_rows, np.int64)
            t = batch.column("t_us").to_numpy()
            cuts = [0, *(np.flatnonzero(np.diff(own)) + 1).tolist(), len(t)]
            found: list[list] = [[], [], []]
            for a, b in zip(cuts, cuts[1:]):
                if b > a and own[a] != house:
                    house, last, seq = own[a], None, 0
                out, last = _chained(t[a:b].tolist(), every, fixed, last)
                found[0] += [int(house)] * len(out) if b > a else []
                found[1] += range(seq, seq + len(out))
                found[2] += out
                seq += len(out)
            arrays = [pa.array(found[0], pa.int32()), pa.array(found[1], pa.int64()), pa.array(found[2], pa.int64())]
            yield pa.RecordBatch.from_arrays(arrays[0 if keys else 1 :], ["house_id", "seq", "hb_us"][0 if keys else 1 :])

    return times.sortWithinPartitions(*keys, "t_us").mapInArrow(scan, ("house_id int, " if keys else "") + "seq bigint, hb_us bigint")


def tune(df: DataFrame, budget: float, thetas: tuple[int, ...], error: Callable[[DataFrame, DataFrame], Column], probe_us: int, share: float = 0.1) -> int:
    """The largest threshold whose median error stays within ``budget`` on a sample of time intervals.

    ``error`` gives a table with one number, the median error of shed against
    unshed readings.
    """
    buckets = F.pmod(F.xxhash64(F.expr(f"t_us div {probe_us}")), F.lit(1000)) < int(share * 1000)
    probe = df.where(buckets)
    best = 0
    for theta in sorted(thetas):
        got = error(probe, by_variability(probe, theta)).first()[0]
        if got is None or got <= budget:
            best = theta
    return best


def from_queries(df: DataFrame, queries: list[tuple[float, Callable]], thetas: tuple[int, ...], probe_us: int) -> int:
    """The coarsest threshold that every running query's error budget allows."""
    return min((tune(df, budget, thetas, error, probe_us) for budget, error in queries), default=0)
