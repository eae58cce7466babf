"""Quality rules on repetition inside one text, by suffix arrays.

A text is a sequence of words.  Every pair of neighbours in its suffix array
shares a longest common prefix; an interval of neighbours with a common prefix
of at least ``min_words`` is a maximal repeated substring.  The spans of all
occurrences are united; a text is rejected when the united spans cover too
large a share of it or when its longest repeat is too long.

Only suffixes whose first ``min_words`` words occur twice can lie in such an
interval, so the array is built over those suffixes alone: the others are
singletons and their prefixes are shorter.  Construction is by prefix
doubling over all texts of a slice at once, ranks being kept apart by text.

Nulls and texts without words have no repeats.  Repeated rows are judged
alike, and an empty table gives an empty result.  A text of any length is
judged whole: ranks and common prefixes take a number of steps that grows with
the logarithm of its longest repeat.  Extra columns pass through; those named
like a result, in any case, are replaced by it, but not by the stage, which
returns the columns that it got.
"""

from __future__ import annotations

from collections.abc import Iterator
from dataclasses import dataclass

import numpy as np
import pyarrow as pa
import pyarrow.compute as pc
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from gridpulse.llm.text import as_before, numbered, owner, slices, small_batches, table, widened, with_results, words


@dataclass(frozen=True)
class Rules:
    min_words: int = 12  # shortest repeated substring that counts
    max_covered: float = 0.35  # share of the words inside such substrings
    max_repeat: int = 100  # words of the longest one
    base_min_words: int = 50
    base_gram: int = 3
    base_max_percent: int = 50


RESULT = "n_words long, word_chars long, n_symbols long, n_dup_lines long, n_repeat_words long, covered_words long, longest_repeat long, repeats array<struct<start:long,end:long>>, base_failed boolean, kept boolean"


def repeated_grams(codes: np.ndarray, offsets: np.ndarray, n: int) -> np.ndarray:
    """Positions whose n words occur at another position of the same text."""
    last = np.repeat(offsets[1:], np.diff(offsets))
    at = np.flatnonzero(np.arange(len(codes)) + n <= last)
    if not len(at):
        return at
    rank, text = codes, owner(offsets)[at]
    # the words of a window as one number: pairs of words, then pairs of pairs
    have, ranks = 1, {1: rank}
    while have * 2 <= n:
        ranks[have * 2] = paired(ranks[have], have)
        have *= 2
    left, key, done = n, None, 0
    for size in sorted(ranks, reverse=True):
        while left >= size:
            part = ranks[size][at + done]
            key = part if key is None else dense(key, part)
            done, left = done + size, left - size
    key = dense(text, key)
    count = np.bincount(key)
    return at[count[key] > 1]


def dense(a: np.ndarray, b: np.ndarray) -> np.ndarray:
    """A number for each distinct pair, in the order of the pairs."""
    width = int(b.max()) + 1 if len(b) else 1
    if len(a) and (int(a.max()) + 1) * width >= 1 << 63:  # too large for one number; as places among the distinct ones they fit
        a, b = (np.unique(x, return_inverse=True)[1] for x in (a, b))
        width = int(b.max()) + 1
    both = a.astype(np.int64) * width + b
    return np.unique(both, return_inverse=True)[1]


def paired(rank: np.ndarray, step: int) -> np.ndarray:
    after = np.zeros(len(rank), np.int64)
    after[:-step or None] = rank[step:] + 1 if step < len(rank) else 0
    return dense(rank, after)


def suffix_intervals(codes: np.ndarray, offsets: np.ndarray, n: int) -> tuple[np.ndarray, np.ndarray]:
    """Start and longest repeated length for each position that begins a repeat of n words or more.

    The length of a position is the larger of its common prefixes with both
    neighbours in the suffix array of its own text.
    """
    at = repeated_grams(codes, offsets, n)
    if not len(at):
        return at, at
    end = np.repeat(offsets[1:], np.diff(offsets))
    text = owner(offsets)
    near = np.zeros(len(codes) + 1, np.int64)
    near[at] += 1
    np.add.at(near, at + n, -1)
    live = np.flatnonzero(np.cumsum(near)[:-1] > 0)
    order, levels = suffix_order(dense(text, codes), live, end, int(np.diff(offsets).max()))
    order = order[np.isin(order, at, assume_unique=True)]
    lcp = common_prefixes(levels, live, len(codes), order)
    length = np.zeros(len(order), np.int64)
    np.maximum(length[1:], lcp, out=length[1:])
    np.maximum(length[:-1], lcp, out=length[:-1])
    real = length >= n
    return order[real], length[real]


def suffix_order(rank: np.ndarray, live: np.ndarray, end: np.ndarray, longest: int) -> tuple[np.ndarray, list[np.ndarray]]:
    """Live suffixes in order, and their ranks by the first 1, 2, 4, ... words.

    What stands behind a text's end differs from all words.  No suffix has more
    than ``longest`` words.
    """
    step, levels = 1, [rank[live]]
    while True:
        follow = np.where(live + step < end[live], rank[np.minimum(live + step, len(rank) - 1)] + 1, 0)
        got = dense(rank[live], follow)
        levels.append(got)
        # ranks of all live suffixes stay comparable, for suffixes are only told apart further
        rank = rank.copy()
        rank[live] = got + int(rank.max()) + 1
        step *= 2
        if np.bincount(got).max() == 1 or step > longest:
            return live[np.argsort(got, kind="stable")], levels


def common_prefixes(levels: list[np.ndarray], live: np.ndarray, n: int, order: np.ndarray) -> np.ndarray:
    """Common prefix of each suffix with the next in the array, from the ranks by the first 1, 2, 4, ... words.

    Every position inside a repeat is live, so a match ends where one is not.
    """
    place = np.full(n + 1, -1, np.int64)
    place[live] = np.arange(len(live))
    a, b = order[:-1], order[1:]
    got = np.zeros(len(a), np.int64)
    for k in range(len(levels) - 1, -1, -1):
        x, y = place[np.minimum(a + got, n)], place[np.minimum(b + got, n)]
        same = (x >= 0) & (y >= 0)
        same[same] = levels[k][x[same]] == levels[k][y[same]]
        got[same] += 1 << k
    return got


def united(start: np.ndarray, length: np.ndarray) -> tuple[np.ndarray, np.ndarray]:
    """Spans merged where they overlap or touch."""
    order = np.argsort(start, kind="stable")
    a, b = start[order], (start + length)[order]
    if not len(a):
        return a, b
    reach = np.maximum.accumulate(b)
    fresh = np.concatenate(([True], a[1:] > reach[:-1]))
    first = np.flatnonzero(fresh)
    return a[first], reach[np.concatenate((first[1:] - 1, [len(a) - 1]))]


def _summed(values: np.ndarray, offsets: np.ndarray) -> np.ndarray:
    total = np.concatenate(([0], np.cumsum(values)))
    return total[offsets[1:]] - total[offsets[:-1]]


def _duplicate_lines(text: str | None) -> int:
    if not text or "\n" not in text:
        return 0
    lines = [x for x in text.split("\n") if x.strip(" \t\n\x0b\x0c\r")]
    return len(lines) - len(set(lines))


def judge(batch: pa.RecordBatch, text: str, rules: Rules) -> list[pa.Array]:
    texts = batch.column(text)
    names, codes, offsets = words(texts)
    n_words = np.diff(offsets)
    n = len(n_words)
    lengths = pc.utf8_length(names).to_numpy(zero_copy_only=False).astype(np.int64)
    word_chars = _summed(lengths[codes], offsets)
    symbols = pc.fill_null(pc.count_substring_regex(texts, r"[#*$%&|<>]"), 0)
    lines = [_duplicate_lines(x) for x in texts.to_pylist()]

    covered = np.zeros(len(codes) + 1, np.int64)
    at = repeated_grams(codes, offsets, rules.base_gram)
    for i in range(rules.base_gram):
        covered[at + i] = 1
    n_repeat = _summed(covered[:-1], offsets)

    start, length = suffix_intervals(codes, offsets, rules.min_words)
    a, b = united_by_text(start, length, offsets)
    which = np.searchsorted(offsets, a, side="right") - 1
    cover = np.bincount(which, b - a, minlength=n).astype(np.int64) if len(a) else np.zeros(n, np.int64)
    longest = np.zeros(n, np.int64)
    np.maximum.at(longest, np.searchsorted(offsets, start, side="right") - 1, length)

    base = (n_words < rules.base_min_words) | (100 * n_repeat > rules.base_max_percent * n_words)
    kept = ~base & (cover <= rules.max_covered * n_words) & (longest <= rules.max_repeat)
    spans = pa.ListArray.from_arrays(
        pa.array(np.concatenate(([0], np.cumsum(np.bincount(which, minlength=n)))).astype(np.int32)),
        pa.StructArray.from_arrays([pa.array(a - offsets[which]), pa.array(b - offsets[which])], names=["start", "end"]),
    )
    return [pa.array(n_words), pa.array(word_chars), pc.cast(symbols, pa.int64()), pa.array(lines, pa.int64()), pa.array(n_repeat), pa.array(cover), pa.array(longest), spans, pa.array(base), pa.array(kept)]


def united_by_text(start: np.ndarray, length: np.ndarray, offsets: np.ndarray) -> tuple[np.ndarray, np.ndarray]:
    """As ``united``; spans of different texts never touch, for a gap is put between texts."""
    which = np.searchsorted(offsets, start, side="right") - 1
    a, b = united(start + which, length)
    if not len(a):
        return a, b
    shift = np.searchsorted(offsets + np.arange(len(offsets)), a, side="right") - 1
    return a - shift, b - shift


RESULTS = [x.split()[0] for x in RESULT.replace("array<struct<start:long,end:long>>", "spans").split(", ")]


def judged(docs: DataFrame, text: str, rules: Rules) -> DataFrame:
    """The columns of ``docs`` by number, and those of ``RESULT``."""
    small_batches(docs.sparkSession)
    rows, (own,) = numbered(docs, text)

    def scan(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for piece in slices(batches, own):
            yield pa.RecordBatch.from_arrays([*piece.columns, *judge(piece, own, rules)], [*piece.schema.names, *RESULTS])

    return rows.mapInArrow(scan, widened(rows, RESULT))


def repetition(docs: DataFrame, text: str = "text", rules: Rules = Rules()) -> DataFrame:
    """``docs`` with the columns of ``RESULT``; same-named columns of the input are replaced.

    ``repeats`` lists the united spans in words, end exclusive.
    """
    return with_results(judged(docs, text, rules), docs.columns, RESULTS)


def query(spark, sf_dir: str) -> DataFrame:
    found = repetition(table(spark, sf_dir, "documents").select("doc_id", "text"))
    return found.select("doc_id", "n_words", "word_chars", "n_symbols", "n_dup_lines", "n_repeat_words", "base_failed", "kept", "covered_words")


def stage(spark, docs: DataFrame, sf_dir: str) -> DataFrame:
    """Only documents that pass stay."""
    return as_before(judged(docs, "text", Rules()).where("kept"), docs.columns)


_R = Rules()

#: The covered share and the length limit, told by windows of a fixed number of words and without a suffix array.
ORACLE = rf"""
WITH w AS (
  SELECT doc_id, coalesce(text, '') AS t,
         list_filter(regexp_split_to_array(coalesce(text, ''), '[\x20\x09-\x0D]+'), lambda x: x <> '') AS ws
  FROM documents),
p AS (SELECT doc_id, ws, unnest(range(1, len(ws) + 1)) AS i FROM w),
g AS (
  SELECT doc_id, i, len(ws) AS n,
         CASE WHEN i + {_R.base_gram - 1} <= len(ws) THEN list_slice(ws, i, i + {_R.base_gram - 1}) END AS short,
         CASE WHEN i + {_R.min_words - 1} <= len(ws) THEN md5(array_to_string(list_slice(ws, i, i + {_R.min_words - 1}), ' ')) END AS long,
         CASE WHEN i + {_R.max_repeat} <= len(ws) THEN md5(array_to_string(list_slice(ws, i, i + {_R.max_repeat}), ' ')) END AS most
  FROM p),
c AS (
  SELECT doc_id, i,
         short IS NOT NULL AND count(*) OVER (PARTITION BY doc_id, short) > 1 AS s,
         long IS NOT NULL AND count(*) OVER (PARTITION BY doc_id, long) > 1 AS l,
         most IS NOT NULL AND count(*) OVER (PARTITION BY doc_id, most) > 1 AS m
  FROM g),
v AS (
  SELECT doc_id, m,
         max(s::INT) OVER (PARTITION BY doc_id ORDER BY i ROWS BETWEEN {_R.base_gram - 1} PRECEDING AND CURRENT ROW) AS s,
         max(l::INT) OVER (PARTITION BY doc_id ORDER BY i ROWS BETWEEN {_R.min_words - 1} PRECEDING AND CURRENT ROW) AS l
  FROM c),
r AS (SELECT doc_id, sum(s)::BIGINT AS n_repeat_words, sum(l)::BIGINT AS covered_words, max(m::INT) AS too_long FROM v GROUP BY doc_id),
b AS (
  SELECT w.doc_id, len(ws)::BIGINT AS n_words,
         coalesce(list_sum(list_transform(ws, lambda x: length(x))), 0)::BIGINT AS word_chars,
         length(regexp_replace(t, '[^#*$%&|<>]', '', 'g'))::BIGINT AS n_symbols,
         (len(list_filter(string_split(t, chr(10)), lambda x: regexp_matches(x, '[^\x20\x09-\x0D]')))
          - len(list_distinct(list_filter(string_split(t, chr(10)), lambda x: regexp_matches(x, '[^\x20\x09-\x0D]')))))::BIGINT AS n_dup_lines,
         coalesce(n_repeat_words, 0) AS n_repeat_words, coalesce(covered_words, 0) AS covered_words, coalesce(too_long, 0) AS too_long
  FROM w LEFT JOIN r USING (doc_id))
SELECT doc_id, n_words, word_chars, n_symbols, n_dup_lines, n_repeat_words,
       n_words < {_R.base_min_words} OR 100 * n_repeat_words > {_R.base_max_percent} * n_words AS base_failed,
       NOT (n_words < {_R.base_min_words} OR 100 * n_repeat_words > {_R.base_max_percent} * n_words)
       AND covered_words <= {_R.max_covered} * n_words AND too_long = 0 AS kept,
       covered_words
FROM b"""
