"""Ordered multisets with access by rank, for sliding medians, in four forms.

Each holds integers and offers ``add``, ``remove``, ``kth`` (from 0),
``median2`` (twice the median) and ``len``.  ``SkipIndex`` is a probabilistic
skip list whose links know how many elements they skip, with a pointer kept
at the median; ``FenwickIndex`` counts over the distinct values of a
partition; ``SortedListIndex`` is the plain baseline; ``TwoHeap`` deletes
lazily and knows the median alone.

Where all that comes and goes is known beforehand, ``kth_of_stretches`` answers
many ranks at once, digit by digit, without any index that is kept up to date.
"""

from __future__ import annotations

import heapq
import random
from bisect import bisect_left, insort
from collections import Counter, deque

import numpy as np


class _Median:
    def median2(self) -> int | None:
        n = len(self)
        return self.kth((n - 1) // 2) + self.kth(n // 2) if n else None


class SortedListIndex(_Median):
    def __init__(self, values: list[int] | None = None):
        self.items: list[int] = []

    def __len__(self) -> int:
        return len(self.items)

    def add(self, v: int) -> None:
        insort(self.items, v)

    def remove(self, v: int) -> None:
        self.items.pop(bisect_left(self.items, v))

    def kth(self, k: int) -> int:
        return self.items[k]


class FenwickIndex(_Median):
    """Needs the values that will occur."""

    def __init__(self, values: list[int]):
        self.values = sorted(set(values))
        self.tree = [0] * (len(self.values) + 1)
        self.top = 1 << max(len(self.values).bit_length() - 1, 0)
        self.n = 0

    def __len__(self) -> int:
        return self.n

    def _change(self, v: int, by: int) -> None:
        i = bisect_left(self.values, v) + 1
        while i < len(self.tree):
            self.tree[i] += by
            i += i & -i
        self.n += by

    def add(self, v: int) -> None:
        self._change(v, 1)

    def remove(self, v: int) -> None:
        self._change(v, -1)

    def kth(self, k: int) -> int:
        at, step = 0, self.top
        while step:
            if at + step < len(self.tree) and self.tree[at + step] <= k:
                at += step
                k -= self.tree[at]
            step >>= 1
        return self.values[at]


class _Node:
    __slots__ = ("value", "next", "width", "before")

    def __init__(self, value, height: int):
        self.value, self.next, self.width, self.before = value, [None] * height, [1] * height, None


class SkipIndex(_Median):
    """Links of a level skip a known number of elements; the median's node is kept, so reading it costs nothing."""

    LEVELS = 24

    def __init__(self, values: list[int] | None = None, seed: int = 0):
        self.rng = random.Random(seed)
        self.head = _Node(None, self.LEVELS)
        self.n = 0
        self.low: _Node | None = None  # the lower middle element

    def __len__(self) -> int:
        return self.n

    def _path(self, v: int) -> tuple[list[_Node], list[int]]:
        """The last node before ``v`` on each level and its rank, the head being 0."""
        nodes, ranks, at, rank = [self.head] * self.LEVELS, [0] * self.LEVELS, self.head, 0
        for level in reversed(range(self.LEVELS)):
            while at.next[level] is not None and at.next[level].value < v:
                rank += at.width[level]
                at = at.next[level]
            nodes[level], ranks[level] = at, rank
        return nodes, ranks

    def add(self, v: int) -> None:
        nodes, ranks = self._path(v)
        height = 1
        while height < self.LEVELS and self.rng.random() < 0.5:
            height += 1
        new = _Node(v, height)
        for level in range(self.LEVELS):
            before = nodes[level]
            if level < height:
                new.next[level], before.next[level] = before.next[level], new
                gap = ranks[0] - ranks[level]
                new.width[level], before.width[level] = before.width[level] - gap, gap + 1
            else:
                before.width[level] += 1
        new.before = nodes[0]
        if new.next[0] is not None:
            new.next[0].before = new
        self.n += 1
        # the new element stands before all equal ones, so it precedes the middle if it is not greater
        if self.low is None:
            self.low = new
        elif v <= self.low.value and self.n % 2 == 0:
            self.low = self.low.before
        elif v > self.low.value and self.n % 2 == 1:
            self.low = self.low.next[0]

    def remove(self, v: int) -> None:
        nodes, _ = self._path(v)
        gone = nodes[0].next[0]
        if gone is None or gone.value != v:
            raise KeyError(v)
        # the first of equal elements goes; it is the middle itself or before it if not greater
        ahead = self.low is not gone and v <= self.low.value
        if self.low is gone:
            self.low = gone.next[0] if self.n % 2 == 0 else gone.before
        elif ahead and self.n % 2 == 0:
            self.low = self.low.next[0]
        elif not ahead and self.n % 2 == 1:
            self.low = self.low.before
        for level in range(self.LEVELS):
            before = nodes[level]
            if before.next[level] is gone:
                before.next[level] = gone.next[level]
                before.width[level] += gone.width[level] - 1
            else:
                before.width[level] -= 1
        if gone.next[0] is not None:
            gone.next[0].before = gone.before
        self.n -= 1
        if not self.n:
            self.low = None

    def kth(self, k: int) -> int:
        at, left = self.head, k + 1
        for level in reversed(range(self.LEVELS)):
            while at.next[level] is not None and at.width[level] <= left:
                left -= at.width[level]
                at = at.next[level]
        return at.value

    def median2(self) -> int | None:
        if not self.n:
            return None
        return 2 * self.low.value if self.n % 2 else self.low.value + self.low.next[0].value


class TwoHeap(_Median):
    def __init__(self, values: list[int] | None = None):
        self.low: list[int] = []
        self.high: list[int] = []
        self.gone: Counter = Counter()
        self.size = [0, 0]

    def __len__(self) -> int:
        return sum(self.size)

    def _settle(self) -> None:
        for heap, sign in ((self.low, -1), (self.high, 1)):
            while heap and self.gone[(sign, sign * heap[0])]:
                self.gone[(sign, sign * heapq.heappop(heap))] -= 1

    def _even(self) -> None:
        self._settle()
        while self.size[0] > self.size[1] + 1:
            heapq.heappush(self.high, -heapq.heappop(self.low))
            self.size[0] -= 1
            self.size[1] += 1
            self._settle()
        while self.size[1] > self.size[0]:
            heapq.heappush(self.low, -heapq.heappop(self.high))
            self.size[1] -= 1
            self.size[0] += 1
            self._settle()

    def add(self, v: int) -> None:
        self._settle()
        if self.low and v <= -self.low[0] or not self.low and not (self.high and v >= self.high[0]):
            heapq.heappush(self.low, -v)
            self.size[0] += 1
        else:
            heapq.heappush(self.high, v)
            self.size[1] += 1
        self._even()

    def remove(self, v: int) -> None:
        self._settle()
        side = 0 if self.low and v <= -self.low[0] else 1
        self.gone[(-1 if side == 0 else 1, v)] += 1
        self.size[side] -= 1
        self._even()

    def median2(self) -> int | None:
        self._settle()
        if not len(self):
            return None
        return -2 * self.low[0] if self.size[0] > self.size[1] else self.high[0] - self.low[0]


INDEXES = {"skip": SkipIndex, "fenwick": FenwickIndex, "sorted": SortedListIndex, "heaps": TwoHeap}


class RankWindow:
    """A sliding window of readings: two queues tell what leaves, an index gives the median."""

    def __init__(self, width: int, index) -> None:
        self.width, self.index = width, index
        self.times: deque[int] = deque()
        self.values: deque[int] = deque()

    def push(self, t: int, v: int) -> list[int]:
        """Take a reading and return the values that it makes leave."""
        left = self.evict(t)
        self.times.append(t)
        self.values.append(v)
        self.index.add(v)
        return left

    def reindex(self, index) -> None:
        """Go on with another index, which gets what is live."""
        self.index = index
        for v in self.values:
            index.add(v)

    def evict(self, t: int) -> list[int]:
        left = []
        while self.times and self.times[0] + self.width <= t:
            self.times.popleft()
            left.append(self.values.popleft())
            self.index.remove(left[-1])
        return left


def kth_of_stretches(codes: np.ndarray, weights: np.ndarray | None, low: np.ndarray, high: np.ndarray, k: np.ndarray) -> np.ndarray:
    """The code of rank ``k`` (from 0) in each stretch ``codes[low:high]``, each code counting as often as its weight says.

    A code may come with a negative weight, as long as none counts less than
    nothing in a stretch.  Codes are dealt by one binary digit after another,
    the highest first, and stretches follow, so a pass is a few lookups.
    """
    out = np.zeros(len(k), np.int64)
    for bit in reversed(range(int(codes.max()).bit_length() if len(codes) else 0)):
        zero = (codes >> bit) & 1 == 0
        before = np.concatenate(([0], np.cumsum(zero)))
        low0, high0 = before[low], before[high]
        if weights is None:
            under = high0 - low0
        else:
            counted = np.concatenate(([0], np.cumsum(np.where(zero, weights, 0))))
            under = counted[high] - counted[low]
        upper = k >= under
        k = np.where(upper, k - under, k)
        out |= upper.astype(np.int64) << bit
        low, high = np.where(upper, before[-1] + low - low0, low0), np.where(upper, before[-1] + high - high0, high0)
        order = np.concatenate((np.flatnonzero(zero), np.flatnonzero(~zero)))
        codes, weights = codes[order], None if weights is None else weights[order]
    return out


def median2_of_stretches(values: np.ndarray, weights: np.ndarray | None, low: np.ndarray, high: np.ndarray, n: np.ndarray) -> np.ndarray:
    """Twice the median of each stretch, which has ``n`` elements by weight; 0 where it is empty."""
    return middles_of_stretches(values, weights, low, high, n).sum(axis=0)


def middles_of_stretches(values: np.ndarray, weights: np.ndarray | None, low: np.ndarray, high: np.ndarray, n: np.ndarray) -> np.ndarray:
    """The lower and the upper middle element of each stretch, in two rows."""
    out = np.zeros((2, len(n)), np.int64)
    some = np.flatnonzero(n > 0)
    if not len(some):
        return out
    distinct, codes = np.unique(values, return_inverse=True)
    low, high, n = low[some], high[some], n[some]
    even = np.flatnonzero(n % 2 == 0)
    asked = np.concatenate((np.arange(len(n)), even))
    found = distinct[kth_of_stretches(codes, weights, low[asked], high[asked], np.concatenate(((n - 1) // 2, n[even] // 2)))]
    upper = found[: len(n)].copy()
    upper[even] = found[len(n) :]
    out[:, some] = found[: len(n)], upper
    return out


def medians_after(held: tuple[np.ndarray, np.ndarray], t: np.ndarray, v: np.ndarray, d: np.ndarray, both: bool = False) -> tuple[np.ndarray, np.ndarray, np.ndarray, tuple[np.ndarray, np.ndarray]]:
    """Each moment of moves in order of time, twice the median (0 if empty) and the number of elements after it, and what is held in the end.

    ``held`` are distinct values and how often each is there before; ``d`` tells
    how many more of ``v`` there are from ``t`` on.  With ``both``, the two middle
    elements instead, in two rows.
    """
    values, weights = np.concatenate((held[0], v)), np.concatenate((held[1], d))
    ends = np.append(np.flatnonzero(np.diff(t)) + 1, len(t)) if len(t) else np.zeros(0, np.int64)
    upto = ends + len(held[0])
    n = np.concatenate(([0], np.cumsum(weights)))[upto]
    medians = middles_of_stretches(values, weights, np.zeros(len(upto), np.int64), upto, n)
    medians = medians if both else medians.sum(axis=0)
    distinct, codes = np.unique(values, return_inverse=True)
    counts = np.bincount(codes, weights, len(distinct)).astype(np.int64)
    return t[ends - 1], medians, n, (distinct[counts > 0], counts[counts > 0])


def spread(begin: np.ndarray, n: np.ndarray) -> np.ndarray:
    """The places of runs that begin somewhere and are so long, one run after another."""
    return np.repeat(begin - (np.cumsum(n) - n), n) + np.arange(int(n.sum()))


class Next:
    """Where a series exceeds a value for the first time from a place on, for many places at once, by maxima of ever longer blocks."""

    def __init__(self, series: np.ndarray):
        self.n = len(series)
        depth = max(self.n - 1, 0).bit_length()
        least = np.iinfo(np.int64).min
        level = np.full(1 << depth, least, np.int64)
        level[: self.n] = series
        self.levels = [level]
        while len(level) > 1:
            level = level.reshape(-1, 2).max(axis=1)
            self.levels.append(level)

    def above(self, place: np.ndarray, x: np.ndarray, stop: np.ndarray) -> np.ndarray:
        """The first place at or after ``place`` and before ``stop`` at which the series exceeds ``x``, else ``stop``."""
        out = stop.copy()
        # up: a block that begins at the place either has it, or is passed; the rest of its parent is looked at then
        at, who, height = place.copy(), np.flatnonzero(place < stop), 0
        found: list[list[np.ndarray]] = [[] for _ in self.levels]
        at = at[who]
        while len(who):
            level = self.levels[height]
            hit = np.zeros(len(who), bool)
            odd = (at & 1 == 1) if height + 1 < len(self.levels) else np.ones(len(who), bool)
            hit[odd] = level[at[odd]] > x[who[odd]]
            if hit.any():
                found[height].append(np.stack((who[hit], at[hit])))
            at = np.where(odd, at + 1, at)
            left = ~hit & ((at << height) < stop[who])
            if height + 1 == len(self.levels):
                break
            who, at, height = who[left], at[left] >> 1, height + 1
        # down: the left half if it has one
        down = np.zeros((2, 0), np.int64)
        for height in reversed(range(len(self.levels))):
            if down.shape[1]:
                half = down[1] << 1
                down = np.stack((down[0], np.where(self.levels[height][half] > x[down[0]], half, half + 1)))
            down = np.concatenate([down, *found[height]], axis=1)
        out[down[0]] = np.minimum(down[1], stop[down[0]])
        return out


class Steps:
    """Medians that hold from each of ``times`` on, and where they next exceed a value, or do no more."""

    #: So many moments are compared one by one, for that takes less than a few more searches.
    PLAIN = 1 << 21

    def __init__(self, times: np.ndarray, medians: np.ndarray):
        self.times, self.medians, self.over, self.under = times, medians, Next(medians), Next(-medians)

    def turns(self, begin: np.ndarray, stop: np.ndarray, own: np.ndarray) -> tuple[np.ndarray, np.ndarray, np.ndarray]:
        """Stretch, moment and change of each turn of ``own > median`` inside stretches, by moment for each; a stretch's first turn is its state at its beginning.

        From turn to turn, each found by a search for the next one, so stretches cost
        as much as they have turns, however many moments they see; the last few are
        gone through moment by moment.
        """
        low, end = np.searchsorted(self.times, begin, side="right") - 1, np.searchsorted(self.times, stop)
        above = own > self.medians[low]
        where, moments, changes = [np.arange(len(begin))], [begin], [above.astype(np.int64)]
        at, who = low + 1, np.arange(len(begin))
        while len(who):
            rest = np.maximum(end[who] - at, 0)
            if int(rest.sum()) <= self.PLAIN:
                places, of = spread(at, rest), np.repeat(np.arange(len(who)), rest)
                side = own[who][of] > self.medians[places]
                was = np.append(False, side[:-1])[: len(side)]
                was[(np.cumsum(rest) - rest)[rest > 0]] = above[rest > 0]
                turn = np.flatnonzero(side != was)
                where.append(who[of[turn]])
                moments.append(self.times[places[turn]])
                changes.append(np.where(side[turn], 1, -1))
                break
            place = np.empty(len(who), np.int64)
            for side, series, sign in ((above, self.over, 1), (~above, self.under, -1)):
                # above until the median is at least its own; not above until the median is less than that
                mine = np.flatnonzero(side)
                x = own[who[mine]] - 1 if sign > 0 else -own[who[mine]]
                place[mine] = series.above(at[mine], x, end[who[mine]])
            more = place < end[who]
            who, at, above = who[more], place[more], ~above[more]
            where.append(who)
            moments.append(self.times[at])
            changes.append(np.where(above, 1, -1))
            at = at + 1
        where, moments, changes = (np.concatenate(x) for x in (where, moments, changes))
        order = np.argsort(where, kind="stable")
        return where[order], moments[order], changes[order]


def order_of(first: np.ndarray, second: np.ndarray) -> np.ndarray:
    """The order by ``first``, then ``second``, then place: one sort of numbers made of both, if they fit, for two sorts take three times as long."""
    if not len(first):
        return np.zeros(0, np.int64)
    low, span = int(second.min()), int(second.max()) - int(second.min()) + 1
    least = int(first.min())
    if (int(first.max()) - least + 1) * span >= 1 << 63:
        return np.lexsort((second, first))
    return np.argsort((first.astype(np.int64) - least) * span + (second.astype(np.int64) - low), kind="stable")


def netted(group: np.ndarray, moment: np.ndarray, *changes: np.ndarray) -> tuple[np.ndarray, ...]:
    """``group, moment`` and the sums of changes of each, in order, without those that change nothing."""
    order = order_of(group, moment)
    group, moment = group[order], moment[order]
    first = np.flatnonzero(np.append(True, (np.diff(group) != 0) | (np.diff(moment) != 0))) if len(group) else np.zeros(0, np.int64)
    sums = [np.add.reduceat(c[order], first) if len(first) else c for c in changes]
    real = np.logical_or.reduce([c != 0 for c in sums])
    return group[first][real], moment[first][real], *(c[real] for c in sums)
