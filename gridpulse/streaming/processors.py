"""Stateful operators for streams of readings.

Rows of a batch are put in order before they touch state; across batches the
order is that of arrival.  State is small values per plug, or, for the global
operator, counts per value; a batch's updates are looked at together.
"""

from __future__ import annotations

import json
from collections.abc import Iterator
from statistics import median

import numpy as np
import pandas as pd
from pyspark.sql.streaming import StatefulProcessor, StatefulProcessorHandle

from gridpulse.model import DILATED, FP, Profile
from gridpulse.operators.rankindex import Steps, median2_of_stretches, medians_after, netted, order_of, spread


def _ordered(rows: Iterator[pd.DataFrame], by: list[str]) -> pd.DataFrame:
    parts = [r for r in rows if len(r)]
    return pd.concat(parts).sort_values(by, kind="stable") if parts else pd.DataFrame()


class StaleGuard(StatefulProcessor):
    """Passes readings newer than all before them, in order of arrival."""

    OUT = "event_id bigint, plug_key bigint, t_us bigint, v bigint"

    def init(self, handle: StatefulProcessorHandle) -> None:
        self.newest = handle.getValueState("newest", "t bigint")

    def handleInputRows(self, key, rows, timerValues) -> Iterator[pd.DataFrame]:
        df = _ordered(rows, ["event_id"])
        newest = self.newest.get()[0] if self.newest.exists() else None
        keep = []
        for t in df["t_us"].tolist() if len(df) else []:
            keep.append(newest is None or t > newest)
            newest = t if keep[-1] else newest
        if newest is not None:
            self.newest.update((newest,))
        if any(keep):
            yield df.loc[keep, ["event_id", "plug_key", "t_us", "v"]]

    def close(self) -> None:
        pass


class VariabilityGate(StatefulProcessor):
    """Passes loads that differ enough from the last one passed."""

    OUT = StaleGuard.OUT

    def __init__(self, theta: int = DILATED.theta, strict: bool = False):
        self.theta, self.strict = theta, strict

    def init(self, handle: StatefulProcessorHandle) -> None:
        self.ref = handle.getValueState("ref", "v bigint")

    def handleInputRows(self, key, rows, timerValues) -> Iterator[pd.DataFrame]:
        df = _ordered(rows, ["t_us", "event_id"])
        ref = self.ref.get()[0] if self.ref.exists() else None
        keep = []
        for v in df["v"].tolist() if len(df) else []:
            change = None if ref is None else abs(v - ref)
            keep.append(change is None or (change > self.theta if self.strict else change >= self.theta))
            ref = v if keep[-1] else ref
        if ref is not None:
            self.ref.update((ref,))
        if any(keep):
            yield df.loc[keep, ["event_id", "plug_key", "t_us", "v"]]

    def close(self) -> None:
        pass


class ForecastProcessor(StatefulProcessor):
    """Forecasts of a plug when its windows close, which its next reading beyond them tells.

    State: sum and count of the open slice with the averages of each size's
    open window, and per size and slot of the period the averages of past days.
    What closes is put on a list, one entry a batch, and from there into its
    slots, when more than ``fold`` averages are on it.  So a batch makes a few
    calls, and those for the slots that it needs; all slots are read together
    if it needs ``MANY``.
    """

    OUT = "level string, key bigint, size int, win_id bigint, target_win_id bigint, cur_fp bigint, median2 bigint, n_hist bigint, forecast double"
    MANY = 8

    def __init__(self, profile: Profile = DILATED, fold: int = 512):
        self.profile, self.fold = profile, fold

    def init(self, handle: StatefulProcessorHandle) -> None:
        self.open = handle.getValueState("open", "slice bigint, total bigint, n bigint, listed bigint, folded boolean, sizes array<int>, wins array<bigint>, totals array<bigint>, counts array<bigint>")
        self.past = handle.getMapState("past", "size int, slot bigint", "days array<bigint>, averages array<bigint>")
        self.list = handle.getListState("list", "sizes array<int>, slots array<bigint>, days array<bigint>, averages array<bigint>")

    def _load(self, listed: int, folded: bool) -> None:
        """What is on the list; ``whole`` tells that no slot has more than what has been read."""
        self.read, self.whole, self.closed, self.on_list = {}, not folded, [], {}
        for entry in self.list.get() if listed else []:
            for size, slot, day, average in zip(*entry):
                self.on_list.setdefault((size, slot), []).append((day, average))

    def _days(self, at: tuple[int, int]) -> tuple[list[int], list[int]]:
        if at not in self.read:
            if not self.whole and len(self.read) >= self.MANY:
                for k, x in self.past.iterator():
                    if tuple(k) not in self.read:
                        self._place(tuple(k), x)
                self.whole = True
            if at not in self.read:
                self._place(at, self.past.getValue(at) if not self.whole and self.past.containsKey(at) else ([], []))
        return self.read[at]

    def _place(self, at: tuple[int, int], found: tuple) -> None:
        """Days of a slot, those on the list after those in it."""
        days, averages = map(list, found)
        listed = self.on_list.get(at, [])
        self.read[at] = days + [d for d, _ in listed], averages + [a for _, a in listed]

    def _save(self, listed: int, folded: bool) -> tuple[int, bool]:
        n = listed + len(self.closed)
        if n <= self.fold:
            if self.closed:
                self.list.appendValue(tuple(map(list, zip(*self.closed))))
            return n, folded
        for at in {*self.on_list, *((size, slot) for size, slot, *_ in self.closed)}:
            self.past.updateValue(at, self._days(at))
        if listed:
            self.list.clear()
        return 0, True

    def _close_window(self, key: int, size: int, win: int, average: int) -> tuple:
        k = self.profile.slots(size)
        days, averages = self._days((size, win % k))
        days.append(win // k)
        averages.append(average)
        self.closed.append((size, win % k, win // k, average))
        values = [a for d, a in zip(*self._days((size, (win + 2) % k))) if d < (win + 2) // k]
        if not values:
            return "plug", key, size, win, win + 2, average, None, 0, average / FP
        middle = int(2 * median(values))
        return "plug", key, size, win, win + 2, average, middle, len(values), (2 * average + middle) / (4.0 * FP)

    def _close_slice(self, key: int, state: tuple, windows: dict[int, tuple], opening: int) -> Iterator[tuple]:
        """Put a slice into its windows; those that the opening slice lies beyond are closed."""
        slice_id, total, n = state
        average = total * 1000 // n
        for size in self.profile.ladder:
            win, held, count = windows.pop(size, (slice_id // size, 0, 0))
            if opening // size == win:
                windows[size] = win, held + average, count + 1
            else:
                yield self._close_window(key, size, win, (held + average) // (count + 1))

    def handleInputRows(self, key, rows, timerValues) -> Iterator[pd.DataFrame]:
        df = _ordered(rows, ["t_us", "event_id"])
        if not len(df):
            return
        out, held = [], self.open.get()
        state, kept = (tuple(held[:3]), tuple(held[3:5])) if held else (None, (0, False))
        windows = {s: tuple(w) for s, *w in zip(*held[5:])} if held else {}
        self._load(*kept)
        for t, v in zip(df["t_us"].tolist(), df["v"].tolist()):
            slice_id = t // self.profile.slice_us
            if state is not None and state[0] != slice_id:
                out += self._close_slice(key[0], state, windows, slice_id)
                state = None
            state = (slice_id, state[1] + v, state[2] + 1) if state else (slice_id, v, 1)
        kept = self._save(*kept)
        self.open.update((*state, *kept, list(windows), *([w[i] for w in windows.values()] for i in range(3))))
        if out:
            found = pd.DataFrame(out, columns=[c.split()[0] for c in self.OUT.split(", ")])
            yield found.astype({"median2": "Int64"})

    def close(self) -> None:
        pass


def unpacked(rows: pd.DataFrame) -> Iterator[list[np.ndarray]]:
    """The arrays of each row of packed updates."""
    for packed in rows[[c.split()[0] for c in PlugWindowProcessor.OUT.split(", ")[1:]]].itertuples(index=False):
        yield [np.frombuffer(x, np.int64) for x in packed]


class PlugWindowProcessor(StatefulProcessor):
    """The windows of the plugs of a block: their readings in, their updates out, unless nothing changed.

    A batch's readings of all plugs of the block are worked on at once, and a row
    that comes out packs up to ``piece`` updates into arrays (bytes of whole numbers,
    for Spark copies lists number by number): its first four have one entry an update; the others have one for each value that ``of`` one of them, by
    its place in the row, enters or leaves the window ``by`` so many.
    State: the live readings of a plug, and where each window begins among them.
    """

    OUT = "win string, houses binary, plugs binary, stamps binary, medians binary, of binary, vals binary, by binary"
    MANY = 8

    def __init__(self, profile: Profile = DILATED, piece: int = 20_000):
        self.profile, self.piece = profile, piece

    def init(self, handle: StatefulProcessorHandle) -> None:
        self.live = handle.getMapState("live", "plug bigint", "times binary, vals binary, starts array<bigint>")

    def _held(self, plugs: list[int]) -> list[tuple[np.ndarray, np.ndarray, np.ndarray]]:
        """Stamps and loads of each plug, and the starts of its windows."""
        if len(plugs) < self.MANY:
            found = {p: self.live.getValue((p,)) for p in plugs if self.live.containsKey((p,))}
        else:
            found = {k[0]: x for k, x in self.live.iterator()}
        new = (b"", b"", [0] * len(self.profile.windows))
        return [(np.frombuffer(t, np.int64), np.frombuffer(v, np.int64), np.array(list(s), np.int64)) for t, v, s in (found.get(p, new) for p in plugs)]

    def handleInputRows(self, key, rows, timerValues) -> Iterator[pd.DataFrame]:
        df = _ordered(rows, ["plug_key", "t_us", "event_id"])
        if not len(df):
            return
        house, plug, t, v = (df[c].to_numpy().astype(np.int64) for c in ("house_id", "plug_key", "t_us", "v"))
        plugs, first = np.unique(plug, return_index=True)
        held = self._held(plugs.tolist())
        # the readings of each plug, those that are live before the new ones
        n_held, n_new = np.array([len(x) for x, *_ in held]), np.diff(np.append(first, len(plug)))
        size = n_held + n_new
        base = np.cumsum(size) - size
        old, new = spread(base, n_held), spread(base + n_held, n_new)
        times, values = np.empty((2, len(old) + len(new)), np.int64)
        times[old], values[old] = (np.concatenate([x[i] for x in held]) for i in range(2))
        times[new], values[new] = t, v
        starts = np.array([x for *_, x in held])
        stamps, codes = np.unique(times, return_inverse=True)
        rank, span = np.repeat(np.arange(len(plugs)), size), len(stamps) + 2
        out = []
        for w, (win, width) in enumerate(self.profile.windows.items()):
            start = base + starts[:, w]
            # readings leave from the front of a plug's line, so one leaves when the newest stamp up to it has passed
            line = np.maximum.accumulate(rank * span + np.where(np.arange(len(times)) < np.repeat(start, size), 0, codes + 1))
            front = np.searchsorted(line, rank[new] * span + np.searchsorted(stamps, t - width, side="right") + 1)
            was = np.append(0, front[:-1])
            was[first] = start
            gone = spread(was, front - was)
            each = np.arange(len(new))
            # the same value may come and go
            of, moved, by = netted(np.concatenate((each, np.repeat(each, front - was))), np.concatenate((v, values[gone])), np.append(np.ones(len(new), np.int64), np.full(len(gone), -1)))
            told, at = np.unique(of, return_inverse=True)
            medians = median2_of_stretches(values, None, front[told], new[told] + 1, new[told] + 1 - front[told])
            # updates of a plug with one stamp stay in one row, for the last of them counts
            ends = np.flatnonzero(np.append((np.diff(plug[told]) != 0) | (np.diff(t[told]) != 0), len(told) > 0)) + 1
            a = 0
            while a < len(told):
                b = int(ends[np.searchsorted(ends, min(a + self.piece, len(told)))])
                one, part = told[a:b], slice(*np.searchsorted(at, [a, b]))
                out.append((win, *(x.tobytes() for x in (house[one], plug[one], t[one], medians[a:b], at[part] - a, moved[part], by[part]))))
                a = b
            starts[:, w] = front[first + n_new - 1] - base
        cut = starts.min(axis=1)
        for p, a, b, s in zip(plugs.tolist(), base + cut, base + size, starts - cut[:, None]):
            self.live.updateValue((p,), (times[a:b].tobytes(), values[a:b].tobytes(), s.tolist()))
        if out:
            yield pd.DataFrame(out, columns=[c.split()[0] for c in self.OUT.split(", ")])

    def close(self) -> None:
        pass


class HouseForecastProcessor(StatefulProcessor):
    """Forecasts of a house and its plugs at each heartbeat; readings and heartbeats come in one stream, by house.

    Time moves on with every row, so slices and windows of all plugs of the
    house close together, and what is open is told as it stands at a heartbeat.
    State: the open slice and windows of each plug and of the house, and by
    rank the averages of each slot of the period, of ``max_periods`` if given.
    """

    OUT = "issued_us bigint, " + ForecastProcessor.OUT

    def __init__(self, profile: Profile = DILATED, max_periods: int | None = None):
        self.profile, self.max_periods = profile, max_periods

    def init(self, handle: StatefulProcessorHandle) -> None:
        self.open = handle.getValueState("open", "state string")
        self.past = handle.getMapState("past", "level string, key bigint, size int, slot bigint", "averages array<bigint>")

    def _days(self, at: tuple) -> list[int]:
        if at not in self.read:
            self.read[at] = list(self.past.getValue(at)[0]) if self.past.containsKey(at) else []
        return self.read[at]

    def _close_slice(self, state: dict, house: int, opening: int) -> None:
        """Put the open slice into its windows, and the windows that the opening slice lies beyond into history."""
        total, known = 0, False
        for plug in state["plugs"].values():
            if plug["n"]:
                average = plug["sum"] * 1000 // plug["n"]
                total, known = total + average, True
                for window in plug["windows"].values():
                    window["sum"] += average
                    window["n"] += 1
            plug["sum"] = plug["n"] = 0
        if known:
            for window in state["windows"].values():
                window["sum"] += total
                window["n"] += 1
        for size in self.profile.ladder:
            win = state["slice"] // size
            if opening // size == win:
                continue
            k = self.profile.slots(size)
            for level, key, held in [("house", house, state), *(("plug", int(p), plug) for p, plug in state["plugs"].items())]:
                window = held["windows"].pop(str(size), None)
                if window and window["n"]:
                    days = self._days((level, key, size, win % k))
                    days.append(window["sum"] // window["n"])
                    if self.max_periods is not None:
                        del days[: -self.max_periods]
                    self.touched.add((level, key, size, win % k))

    def _told(self, state: dict, house: int, beat: int) -> Iterator[tuple]:
        for size in self.profile.ladder:
            win, k = state["slice"] // size, self.profile.slots(size)
            averages = {int(p): plug["windows"][str(size)] for p, plug in state["plugs"].items() if str(size) in plug["windows"]}
            averages = {p: w["read"] * 1000 // w["readings"] for p, w in averages.items() if w["readings"]}
            rows = [("plug", p, a) for p, a in averages.items()] + ([("house", house, sum(averages.values()))] if averages else [])
            for level, key, average in rows:
                days = self._days((level, key, size, (win + 2) % k))
                if days:
                    middle = int(2 * median(days))
                    yield beat, level, key, size, win, win + 2, average, middle, len(days), (2 * average + middle) / (4.0 * FP)
                else:
                    yield beat, level, key, size, win, win + 2, average, None, 0, average / FP

    def handleInputRows(self, key, rows, timerValues) -> Iterator[pd.DataFrame]:
        df = _ordered(rows, ["t_us", "event_id"])
        if not len(df):
            return
        # of one stamp, readings come before the heartbeat
        df = df.assign(_beat=(df["kind"] == "beat")).sort_values(["t_us", "_beat", "event_id"], kind="stable")
        self.read, self.touched = {}, set()
        house, out = int(key[0]), []
        state = json.loads(self.open.get()[0]) if self.open.exists() else {"slice": None, "plugs": {}, "windows": {}}
        for t, beat, plug, v in zip(df["t_us"].tolist(), df["_beat"].tolist(), df["plug_key"].tolist(), df["v"].tolist()):
            now = t // self.profile.slice_us
            if state["slice"] is not None and now > state["slice"]:
                self._close_slice(state, house, now)
            state["slice"] = now if state["slice"] is None else max(now, state["slice"])
            if beat:
                out += self._told(state, house, t)
                continue
            own = state["plugs"].setdefault(str(int(plug)), {"sum": 0, "n": 0, "windows": {}})
            own["sum"] += int(v)
            own["n"] += 1
            for size in self.profile.ladder:
                window = own["windows"].setdefault(str(size), {"sum": 0, "n": 0, "read": 0, "readings": 0})
                window["read"] += int(v)
                window["readings"] += 1
                state["windows"].setdefault(str(size), {"sum": 0, "n": 0})
        self.open.update((json.dumps(state),))
        for at in self.touched:
            self.past.updateValue(at, (self.read[at],))
        if out:
            yield pd.DataFrame(out, columns=[c.split()[0] for c in self.OUT.split(", ")]).astype({"median2": "Int64"})

    def close(self) -> None:
        pass


class _Values:
    """The multiset of a window as counts by value in the state."""

    def __init__(self, handle: StatefulProcessorHandle):
        self.state = handle.getMapState("counts", "v bigint", "n bigint")

    def load(self) -> None:
        self.counts = {k[0]: v[0] for k, v in self.state.iterator()}
        self.touched: set[int] = set()

    def after(self, t: np.ndarray, v: np.ndarray, d: np.ndarray) -> tuple[np.ndarray, np.ndarray]:
        """Twice the median and the number of elements after each moment of moves, which are made."""
        held = np.fromiter(self.counts, np.int64, len(self.counts)), np.fromiter(self.counts.values(), np.int64, len(self.counts))
        _, medians, n, (values, counts) = medians_after(held, t, v, d)
        self.counts = dict(zip(values.tolist(), counts.tolist()))
        self.touched.update(np.unique(v).tolist())
        return medians, n

    def save(self) -> None:
        for v in self.touched:
            if v in self.counts:
                self.state.updateValue((v,), (self.counts[v],))
            elif self.state.containsKey((v,)):
                self.state.removeKey((v,))


class _Buckets:
    """The same in buckets of values: a batch reads their sizes, and the values of the buckets that it touches or a median lies in."""

    WIDTH = 1000

    def __init__(self, handle: StatefulProcessorHandle):
        self.sizes_state = handle.getMapState("sizes", "b bigint", "n bigint")
        self.cells_state = handle.getMapState("cells", "b bigint", "vals array<bigint>, counts array<bigint>")

    def load(self) -> None:
        self.sizes = {k[0]: v[0] for k, v in self.sizes_state.iterator()}
        self.cells: dict[int, tuple[np.ndarray, np.ndarray]] = {}
        self.touched: set[int] = set()

    def _read(self, buckets: set[int]) -> None:
        for b in buckets - self.cells.keys():
            found = self.cells_state.getValue((b,)) if b in self.sizes else ([], [])
            self.cells[b] = tuple(np.array(list(x), np.int64) for x in found)

    def after(self, t: np.ndarray, v: np.ndarray, d: np.ndarray) -> tuple[np.ndarray, np.ndarray]:
        moved = set(np.unique(v // self.WIDTH).tolist())
        self._read(moved)
        while True:
            # a bucket that has not been read stands as a lump at its place; if a median lies there, it is read
            rest = [b for b in self.sizes if b not in self.cells]
            known = list(self.cells.values())
            held = tuple(np.concatenate([np.array(x, np.int64), *(c[i] for c in known)]) for i, x in enumerate(([b * self.WIDTH for b in rest], [self.sizes[b] for b in rest])))
            _, middle, n, (values, counts) = medians_after(held, t, v, d, both=True)
            wanted = set(np.unique(middle // self.WIDTH).tolist()) & set(rest)
            if not wanted:
                break
            self._read(wanted)
        where = values // self.WIDTH
        for b in moved:
            self.cells[b] = values[where == b], counts[where == b]
            self.sizes[b] = int(self.cells[b][1].sum())
            if not self.sizes[b]:
                del self.sizes[b]
        self.touched |= moved
        return middle.sum(axis=0), n

    def save(self) -> None:
        for b in self.touched:
            if b in self.sizes:
                self.sizes_state.updateValue((b,), (self.sizes[b],))
                self.cells_state.updateValue((b,), tuple(x.tolist() for x in self.cells[b]))
            elif self.sizes_state.containsKey((b,)):
                self.sizes_state.removeKey((b,))
                self.cells_state.removeKey((b,))


class GlobalShareProcessor(StatefulProcessor):
    """One window over all plugs: keeps the multiset that updates patch, and tells a house's share when it changes.

    Updates of a batch with one stamp are one moment.  If the global median
    stays, only the updating plug's house is looked at, else the houses of the
    plugs whose medians it passes.  Of a batch, ``step`` updates are worked on
    at once.  ``held`` is 'values' (counts of each) or 'buckets'.
    """

    OUT = "win string, t_us bigint, house_id int, n_above bigint, n_plugs bigint"
    #: Houses whose state is kept together.
    BLOCK = 64

    def __init__(self, held: str = "values", step: int = 500_000):
        self.kind, self.step = held, step

    def init(self, handle: StatefulProcessorHandle) -> None:
        self.held = {"values": _Values, "buckets": _Buckets}[self.kind](handle)
        self.plugs = handle.getMapState("plugs", "block bigint", "houses binary, plugs binary, medians binary")
        self.shares = handle.getMapState("shares", "block bigint", "houses binary, above binary, n binary")

    @staticmethod
    def _all(state) -> list[np.ndarray]:
        """The columns of all blocks of houses."""
        found = [[np.frombuffer(x, np.int64) for x in held] for _, held in state.iterator()]
        return [np.concatenate([np.zeros(0, np.int64), *(x[i] for x in found)]) for i in range(3)]

    def _keep(self, state, columns: list[np.ndarray], houses: np.ndarray) -> None:
        """Blocks with any of ``houses``, for a call of the state takes longer than a block."""
        blocks = columns[0] // self.BLOCK
        some = np.flatnonzero(np.isin(blocks, houses // self.BLOCK))
        some = some[np.argsort(blocks[some], kind="stable")]
        for at in np.split(some, np.flatnonzero(np.diff(blocks[some])) + 1) if len(some) else []:
            state.updateValue((int(blocks[at[0]]),), tuple(x[at].tobytes() for x in columns))

    @staticmethod
    def _columns(rows: Iterator[pd.DataFrame]) -> tuple[list[np.ndarray], np.ndarray, np.ndarray, np.ndarray]:
        """House, plug, stamp and median of each update, in order of stamps, and update, value and sign of each move."""
        updates, moves, n = [], [], 0
        for r in rows:
            if "entered" in r:  # an update a row
                updates.append([r[c].to_numpy().astype(np.int64) for c in ("house_id", "plug_key", "t_us", "median2")])
                for column, sign in (("entered", 1), ("gone", -1)):
                    lists = r[column].tolist()
                    of = np.repeat(np.arange(n, n + len(r)), np.fromiter(map(len, lists), np.int64, len(r)))
                    values = np.concatenate([np.zeros(0, np.int64), *lists]).astype(np.int64)
                    moves.append((of, values, np.full(len(of), sign)))
                n += len(r)
                continue
            for packed in unpacked(r):
                updates.append(packed[:4])
                moves.append((packed[4] + n, *packed[5:]))
                n += len(packed[0])
        if not n:
            return [np.zeros(0, np.int64)] * 4, *[np.zeros(0, np.int64)] * 3
        updates = [np.concatenate(c) for c in zip(*updates)]
        order = order_of(updates[2], updates[1])
        of, v, d = (np.concatenate(c) for c in zip(*moves))
        if (np.diff(of) < 0).any():
            along = np.argsort(of, kind="stable")
            of, v, d = of[along], v[along], d[along]
        many = np.bincount(of, minlength=n)
        along = spread((np.cumsum(many) - many)[order], many[order])  # the moves of an update stay together
        return [c[order] for c in updates], np.repeat(np.arange(n), many[order]), v[along], d[along]

    def handleInputRows(self, key, rows, timerValues) -> Iterator[pd.DataFrame]:
        (house, plug, t, own), of, v, d = self._columns(rows)
        if not len(t):
            return
        self.held.load()
        state = self._all(self.plugs)  # house, plug and median of all plugs; the shares of houses as they stand
        shares = {h: (a, n) for h, a, n in zip(*(x.tolist() for x in self._all(self.shares)))}
        before = self.held.after(*np.zeros((3, 1), np.int64))[0] if len(state[0]) else None  # by a move of nothing
        moments = np.cumsum(np.append(0, np.diff(t) != 0))
        told: set[int] = set()
        begin = 0
        while begin < len(t):
            stop = min(begin + self.step, len(t))
            stop = int(np.searchsorted(moments, moments[stop - 1], side="right"))  # whole moments
            part = slice(*np.searchsorted(of, [begin, stop]))
            state, before, out = self._step(state, before, shares, told, [c[begin:stop] for c in (house, plug, t, own)], moments[begin:stop] - moments[begin], of[part] - begin, v[part], d[part])
            begin = stop
            if len(out):
                out.insert(0, "win", key[0])
                yield out
        self.held.save()
        self._keep(self.plugs, state, house)
        self._keep(self.shares, list(np.array([(h, a, n) for h, (a, n) in shares.items()], np.int64).T), np.array(list(told), np.int64))

    def _step(self, state: list[np.ndarray], before, shares: dict, told: set, updates: list[np.ndarray], moment: np.ndarray, of: np.ndarray, v: np.ndarray, d: np.ndarray):
        """State and median after some updates, and the shares that they change; moments are counted from 1, 0 being what was before."""
        house, plug, t, own = updates
        last = int(moment[-1]) + 1
        stamps = t[np.append(np.flatnonzero(np.diff(moment)), len(t) - 1)]
        # a move of nothing at each moment, for one may have updates without moves
        at = np.concatenate((np.arange(last), moment[of]))
        order = np.argsort(at, kind="stable")
        filler = np.full(last, v[0] if len(v) else 0)
        medians, _ = self.held.after(at[order], np.concatenate((filler, v))[order], np.concatenate((np.zeros(last, np.int64), d))[order])
        series = np.concatenate((medians[:1] if before is None else before, medians))
        # stretches in which a plug's median stays; of updates of a plug in one moment, the last counts
        h, p, m, k = (np.concatenate(x) for x in ((state[0], house), (state[1], plug), (state[2], own), (np.zeros(len(state[0]), np.int64), moment + 1)))
        order = order_of(p, k)
        h, p, m, k = h[order], p[order], m[order], k[order]
        keep = np.append((np.diff(p) != 0) | (np.diff(k) != 0), True)
        h, p, m, k = h[keep], p[keep], m[keep], k[keep]
        final = np.append(np.diff(p) != 0, True)
        until = np.where(final, last + 1, np.append(k[1:], last + 1))
        parts = []
        steady = Steps(np.arange(last + 1), series)
        for a in range(0, len(h), self.step):
            one = slice(a, a + self.step)
            where, turned, change = steady.turns(k[one], until[one], m[one])
            held = np.bincount(where, change, len(h[one])).astype(np.int64)
            ends = np.flatnonzero(~final[one])  # where another stretch of the plug follows
            fresh = np.append(True, np.diff(p) != 0)[one].astype(np.int64)
            ones = [np.concatenate((h[one], h[one][where], h[one][ends])), np.concatenate((k[one], turned, until[one][ends])), np.concatenate((0 * fresh, change, -held[ends])), np.concatenate((fresh, np.zeros(len(where) + len(ends), np.int64)))]
            parts.append(netted(*ones))
        of_house, when, above, plugs = netted(*(np.concatenate(x) for x in zip(*parts)))
        # what stands after each moment with changes, house by house
        first = np.append(True, np.diff(of_house) != 0) if len(of_house) else np.zeros(0, bool)
        above, plugs = (np.cumsum(x) - np.repeat((np.cumsum(x) - x)[first], np.diff(np.append(np.flatnonzero(first), len(x)))) for x in (above, plugs))
        # against the row before, or what is known of the house; what stands before the first moment is not told
        begin = np.flatnonzero(first)
        known = [shares.get(x, (0, 0)) for x in of_house[begin].tolist()]
        was = [np.append(0, x[:-1])[: len(x)] for x in (above, plugs)]
        for i in range(2):
            was[i][begin] = [x[i] for x in known]
        new = (was[1] == 0) | (was[0] * plugs != above * was[1])
        later = np.append(begin[1:], len(of_house)) - 1
        for x, w, a, n in zip(of_house[later].tolist(), when[later].tolist(), above[later].tolist(), plugs[later].tolist()):
            if w:
                shares[x] = (a, n)
                told.add(x)
        new = np.flatnonzero(new & (when > 0))
        new = new[order_of(when[new], of_house[new])]
        found = pd.DataFrame({"t_us": stamps[when[new] - 1], "house_id": of_house[new], "n_above": above[new], "n_plugs": plugs[new]})
        return [h[final], p[final], m[final]], series[-1:], found

    def close(self) -> None:
        pass
