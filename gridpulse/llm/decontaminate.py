"""Test passages in documents, by greedy string tiling.

Both sides are sequences of normalised tokens: lower case, outer punctuation
gone, tokens of punctuation alone dropped.  Runs of ``min_tile`` tokens that a
document shares with a test item are seeds, found by an equi-join of hashes.
Where the seeds of an item could cover enough of it, tiles are laid: the
longest unmarked match is marked first, again and again, matches being found
by Karp-Rabin hashes of a window that shrinks.  A document is contaminated by
an item whose share of tokens under tiles reaches ``min_coverage``; the order
of the tiles does not matter, so reordered passages count as well.

One piece of the test set, at most ``max_piece_bytes`` of text (or one longer
item), goes to every executor.  A larger set is taken piece by piece, each
against all documents; what is found is written before the next piece is read,
so that neither the driver nor an executor ever has two of them.  A seed that
many items have costs a text as many look-ups as there are such items, in
parts of bounded size.  Texts and items whose tokens repeat so often that
windows match all over are compared token by token, which takes no more than
the product of their lengths.

Null texts and items have no tokens and match nothing; items shorter than a
tile match when the whole item occurs and has ``min_item`` tokens or more.
Repeated rows are judged alike, repeated items are items of their own.  Of
equally long matches the one at the smaller place in the item, then in the
text, is laid first.  An empty table of documents gives an empty result, an
empty test set matches nothing.  Columns named like a result are replaced by
it, but not by the stage, which returns the columns that it got.
"""

from __future__ import annotations

from collections.abc import Iterator
from dataclasses import dataclass

import numpy as np
import pyarrow as pa
import pyarrow.compute as pc
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from gridpulse.llm.scratch import written
from gridpulse.llm.text import as_before, gram_hashes, hashes, numbered, owner, slices, small_batches, table, widened, with_results, words

PUNCTUATION = "!\"#$%&'()*+,-./:;<=>?@[\\]^_`{|}~¡«·»¿–—‘’“”„…"


#: Base of the running hash, odd, and its inverse modulo 2^64.
RADIX = np.uint64(0x9E3779B97F4A7C15)
INVERSE = np.uint64(pow(0x9E3779B97F4A7C15, -1, 1 << 64))


@dataclass(frozen=True)
class Tiling:
    min_tile: int = 5
    min_coverage: float = 0.5
    min_item: int = 5
    first_window: int = 20
    max_piece_bytes: int = 32 << 20


def tokens(texts: pa.Array) -> tuple[pa.Array, np.ndarray, np.ndarray]:
    """Distinct tokens, codes and offsets, as ``words`` gives them for words."""
    names, codes, offsets = words(texts)
    clean = pc.utf8_trim(pc.utf8_lower(names), PUNCTUATION).dictionary_encode()
    codes = clean.indices.to_numpy(zero_copy_only=False).astype(np.int64)[codes] if len(names) else codes
    blank = pc.index(clean.dictionary, pa.scalar("", clean.dictionary.type)).as_py() if len(clean.dictionary) else -1
    if blank >= 0:
        real = codes != blank
        offsets = np.concatenate(([0], np.cumsum(real)))[offsets]
        codes = codes[real]
    return clean.dictionary, codes, offsets


class Index:
    """Seeds of one piece of the test set."""

    def __init__(self, ids: list, texts: list, how: Tiling):
        names, codes, offsets = tokens(pa.array(texts, pa.string()))
        hashed = hashes(names)[codes]
        self.ids, self.items = ids, [hashed[a:b] for a, b in zip(offsets[:-1], offsets[1:])]
        keys, item, place = [], [], []
        for k, words_ in enumerate(self.items):
            n = min(how.min_tile, len(words_)) if len(words_) >= how.min_item else 0
            if n:
                h = gram_hashes(words_, n) ^ np.uint64(n)
                keys.append(h)
                item.append(np.full(len(h), k))
                place.append(np.arange(len(h)))
        self.sizes = sorted({min(how.min_tile, len(w)) for w in self.items if len(w) >= how.min_item})
        found = np.concatenate([*keys, np.zeros(0, np.uint64)])
        order = np.argsort(found, kind="stable")
        self.keys, first, self.posts = np.unique(found[order], return_index=True, return_counts=True)
        self.first = first.astype(np.int64)  # of the places of a key
        self.item = np.concatenate([*item, np.zeros(0, np.int64)]).astype(np.int64)[order]
        self.place = np.concatenate([*place, np.zeros(0, np.int64)]).astype(np.int64)[order]
        number = np.empty(len(order), np.int64)
        number[order] = np.repeat(np.arange(len(self.keys)), self.posts)
        self.own_keys = dict(zip([int(x[0]) for x in item if len(x)], np.split(number, np.cumsum([len(x) for x in keys])[:-1]) if keys else []))

    def hits(self, hashed: np.ndarray, offsets: np.ndarray, n: int) -> tuple[np.ndarray, np.ndarray]:
        """Positions of runs of n tokens that some item has, and the numbers of their keys."""
        end = np.repeat(offsets[1:], np.diff(offsets))
        h = gram_hashes(hashed, n) ^ np.uint64(n)
        at = np.flatnonzero(np.arange(len(h)) + n <= end[: len(h)])
        if not len(self.keys):
            return at[:0], at[:0]
        key = np.minimum(np.searchsorted(self.keys, h[at]), len(self.keys) - 1)
        real = self.keys[key] == h[at]
        return at[real], key[real]


#: Places of items that are looked at together, unless a single text shares more.
POSTINGS = 2_000_000


def likely(index: Index, text: np.ndarray, key: np.ndarray, n: int, share: float) -> Iterator[tuple[int, int]]:
    """Texts and items of which the seeds could cover ``share``, from the texts and keys of seeds of n tokens."""
    pairs = np.unique(text * len(index.keys) + key)
    text, key = np.divmod(pairs, max(len(index.keys), 1))
    posts = index.posts[key]
    part = (np.cumsum(posts) - posts) // POSTINGS
    last = np.concatenate((np.flatnonzero(np.diff(text)), [len(text) - 1])) if len(text) else np.zeros(0, np.int64)
    part = np.repeat(part[last], np.diff(np.concatenate(([-1], last))))  # a text is in one part
    sizes = np.array([len(x) for x in index.items], np.int64)
    for p in np.unique(part).tolist():
        mine = part == p
        t, k, m = text[mine], key[mine], posts[mine]
        post = np.repeat(index.first[k] - (np.cumsum(m) - m), m) + np.arange(int(m.sum()))
        item, place, t = index.item[post], index.place[post], np.repeat(t, m)
        order = np.lexsort((place, item, t))
        item, place, t = item[order], place[order], t[order]
        fresh = np.concatenate(([True], (np.diff(t) != 0) | (np.diff(item) != 0)))
        # what a seed adds to the cover of those before it
        adds = np.where(fresh, n, np.minimum(n, np.diff(place, prepend=0)))
        start = np.flatnonzero(fresh)
        enough = np.add.reduceat(adds, start) >= share * sizes[item[start]]
        yield from zip(t[start[enough]].tolist(), item[start[enough]].tolist())


def windows(x: np.ndarray, free: np.ndarray, size: int) -> tuple[np.ndarray, np.ndarray]:
    """Positions of unmarked windows of ``size`` tokens and their running Karp-Rabin hashes."""
    if len(x) < size:
        return np.zeros(0, np.int64), np.zeros(0, np.uint64)
    with np.errstate(over="ignore"):
        steps = len(x) - size + 1
        power = np.cumprod(np.concatenate((np.ones(1, np.uint64), np.full(len(x), RADIX))))
        back = np.cumprod(np.concatenate((np.ones(1, np.uint64), np.full(steps, INVERSE))))[:steps]
        # a window's hash is the difference of the running sums at its ends, scaled back by its place
        running = np.concatenate((np.zeros(1, np.uint64), np.cumsum(x * power[: len(x)])))
        h = (running[size:] - running[:-size]) * back
    blocked = np.concatenate(([0], np.cumsum(~free)))
    at = np.flatnonzero(blocked[size:] == blocked[:-size])
    return at, h[at]


#: Pairs of equal windows for each token of both sides from which on these are compared token by token.
CROWDED = 8


def longest_matches(a: np.ndarray, b: np.ndarray, free_a: np.ndarray, free_b: np.ndarray, size: int) -> list[tuple[int, int, int]] | None:
    """Unmarked matches of ``size`` tokens or more, as long as they get: length, place in a, place in b; None if there are too many pairs to look at."""
    at_a, hash_a = windows(a, free_a, size)
    at_b, hash_b = windows(b, free_b, size)
    if not len(at_a) or not len(at_b):
        return []
    order = np.argsort(hash_a, kind="stable")
    at_a, hash_a = at_a[order], hash_a[order]
    low, high = np.searchsorted(hash_a, hash_b), np.searchsorted(hash_a, hash_b, side="right")
    if (high - low).sum() > CROWDED * (len(a) + len(at_b)):
        return None
    found = []
    for k in np.flatnonzero(high > low):
        y = int(at_b[k])
        for x in at_a[low[k] : high[k]].tolist():
            if x and y and free_a[x - 1] and free_b[y - 1] and a[x - 1] == b[y - 1]:
                continue  # part of a match that begins earlier
            most = min(len(a) - x, len(b) - y)
            same = (a[x : x + most] == b[y : y + most]) & free_a[x : x + most] & free_b[y : y + most]
            n = most if same.all() else int(same.argmin())
            if n >= size:
                found.append((n, x, y))
    return found


def longest_by_rows(a: np.ndarray, b: np.ndarray, free_a: np.ndarray, free_b: np.ndarray, least: int) -> list[tuple[int, int, int]]:
    """The longest unmarked matches, if of ``least`` tokens or more, from the lengths of matches that end at each pair of places."""
    best, ends = least, []
    ending = np.zeros(len(a), np.int64)
    for y in range(len(b)):
        if not free_b[y]:
            ending[:] = 0
            continue
        grown = np.zeros(len(a), np.int64)
        grown[1:] = ending[:-1]
        ending = np.where((a == b[y]) & free_a, grown + 1, 0)
        top = int(ending.max())
        if top > best:
            best, ends = top, []
        if top == best:
            ends += [(best, int(x) - best + 1, y - best + 1) for x in np.flatnonzero(ending == best)]
    return ends


def tiles(item: np.ndarray, text: np.ndarray, least: int, first: int = 20, free: np.ndarray | None = None) -> list[tuple[int, int, int]]:
    """Greedy tiles between ``item`` and ``text``: length, place in the item, place in the text.

    ``free`` marks the places of ``text`` that may be used.  Ties go to the
    smaller place in the item, then in the text.
    """
    free_a, free_b = np.ones(len(item), bool), np.ones(len(text), bool) if free is None else free.copy()
    size, done = max(first, least), []

    def mark(found: list, longest: int) -> None:
        for n, x, y in sorted(found, key=lambda m: m[1:]):
            if n == longest and free_a[x : x + n].all() and free_b[y : y + n].all():
                free_a[x : x + n] = free_b[y : y + n] = False
                done.append((n, x, y))

    while True:
        found = longest_matches(item, text, free_a, free_b, size)
        if found is None:
            while found := longest_by_rows(item, text, free_a, free_b, least):
                mark(found, found[0][0])
            return done
        longest = max((n for n, _, _ in found), default=0)
        if longest > 2 * size:
            size = longest
            continue
        mark(found, longest)
        if longest > size:
            continue  # shorter ones may have lost a part to those just marked
        if size == least:
            return done
        size = max(least, size // 2)


def covered(index: Index, hashed: np.ndarray, offsets: np.ndarray, how: Tiling) -> Iterator[tuple[int, int, int, list]]:
    """Text, item, covered tokens and tiles of each item that is covered enough."""
    whose = owner(offsets)
    for n in index.sizes:
        at, key = index.hits(hashed, offsets, n)
        text = whose[at]
        for t, k in sorted(likely(index, text, key, n, how.min_coverage)):
            words_, (start, end) = index.items[k], offsets[t : t + 2]
            a, b = np.searchsorted(text, [t, t + 1])
            mine = at[a:b][np.isin(key[a:b], index.own_keys[k])] - start
            usable = np.zeros(end - start + 1, np.int64)
            usable[mine] += 1
            np.add.at(usable, mine + n, -1)
            usable = np.cumsum(usable)[:-1] > 0
            # tiles lie in stretches of seeds; what is between them may go but for one place that keeps them apart
            near = np.flatnonzero(usable | np.concatenate(([False], usable[:-1])))
            laid = [(m, x, int(near[y])) for m, x, y in tiles(words_, hashed[start:end][near], n, how.first_window, usable[near])]
            total = sum(m for m, _, _ in laid)
            if total >= how.min_coverage * len(words_):
                yield t, k, total, laid


MATCHES = "array<struct<item_id:bigint,covered:bigint,tokens:bigint,tiles:array<struct<length:bigint,item_start:bigint,text_start:bigint>>>>"


def pieces(benchmark: DataFrame, item_id: str, text: str, most: int) -> Iterator[list]:
    """The test set in pieces of bounded size, by id, one after the other."""
    sizes = benchmark.select(F.col(item_id).cast("long").alias("id"), F.coalesce(F.col(text), F.lit("")).alias("text"))
    total = sizes.agg(F.coalesce(F.sum(F.octet_length("text") + 16), F.lit(0))).first()[0]
    n = max(1, -(-total // most))
    for k in range(n):
        part = sizes if n == 1 else sizes.where(F.pmod(F.xxhash64("id", "text"), F.lit(n)) == k)
        yield part.collect()


def found_in(docs: DataFrame, text: str, benchmark: DataFrame, how: Tiling, item_id: str, item_text: str) -> DataFrame:
    """The columns of ``docs`` by number, and ``matches``."""
    small_batches(docs.sparkSession)
    rows, (own,) = numbered(docs, text)
    kind = pa.list_(pa.struct([("item_id", pa.int64()), ("covered", pa.int64()), ("tokens", pa.int64()), ("tiles", pa.list_(pa.struct([("length", pa.int64()), ("item_start", pa.int64()), ("text_start", pa.int64())])))]))
    schema = widened(rows, f"matches {MATCHES}")
    ready = None
    for items in pieces(*numbered_pair(benchmark, item_id, item_text), how.max_piece_bytes):
        if ready is not None:  # the piece before has to be done with
            rows = written(rows, "contamination")
            ready.destroy()
        index = Index([r["id"] for r in items], [r["text"] for r in items], how)
        ready = docs.sparkSession.sparkContext.broadcast(index)
        del index, items

        def scan(batches: Iterator[pa.RecordBatch], ready=ready) -> Iterator[pa.RecordBatch]:
            index = ready.value
            for piece in slices(batches, own):
                names, codes, offsets = tokens(piece.column(own))
                hashed = hashes(names)[codes]
                found: list[list] = [[] for _ in range(piece.num_rows)]
                if "matches" in piece.schema.names:
                    found = [list(x or []) for x in piece.column("matches").to_pylist()]
                for t, k, total, laid in covered(index, hashed, offsets, how):
                    found[t].append({"item_id": index.ids[k], "covered": total, "tokens": len(index.items[k]), "tiles": [{"length": n, "item_start": x, "text_start": y} for n, x, y in sorted(laid, key=lambda m: m[2])]})
                before = [c for c in piece.schema.names if c != "matches"]
                yield pa.RecordBatch.from_arrays([*(piece.column(c) for c in before), pa.array(found, kind)], [*before, "matches"])

        rows = rows.mapInArrow(scan, schema)
    return rows


def numbered_pair(benchmark: DataFrame, item_id: str, item_text: str) -> tuple[DataFrame, str, str]:
    rows, (a, b) = numbered(benchmark, item_id, item_text)
    return rows, a, b


def contamination(docs: DataFrame, benchmark: DataFrame, text: str = "text", how: Tiling = Tiling(), item_id: str = "item_id", item_text: str = "text") -> DataFrame:
    """``docs`` with ``matches``, the test items that tiles cover."""
    return with_results(found_in(docs, text, benchmark, how, item_id, item_text), docs.columns, ["matches"])


def query(spark, sf_dir: str) -> DataFrame:
    found = contamination(table(spark, sf_dir, "documents").select("doc_id", "text"), table(spark, sf_dir, "benchmark"))
    ids = F.array_sort(F.transform("matches", lambda m: m["item_id"]))
    return found.select("doc_id", F.size("matches").cast("long").alias("n_items"), ids.alias("item_ids"), F.coalesce(F.array_max(F.transform("matches", lambda m: m["covered"] / m["tokens"])), F.lit(0.0)).alias("coverage"), (F.size("matches") == 0).alias("kept"))


def stage(spark, docs: DataFrame, sf_dir: str) -> DataFrame:
    """Contaminated documents go."""
    found = found_in(docs, "text", table(spark, sf_dir, "benchmark"), Tiling(), "item_id", "text")
    return as_before(found.where(F.size("matches") == 0), docs.columns)
