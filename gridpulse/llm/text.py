"""Words of whole texts, many documents at a time, as Arrow and numpy arrays.

A word is a maximal run of characters other than space and U+0009 to U+000D.
Work is cut into slices of bounded bytes, so that memory follows the longest
single text and not the number of rows in an Arrow batch.
"""

from __future__ import annotations

import ctypes
from collections.abc import Iterator

import numpy as np
import pandas as pd
import pyarrow as pa
import pyarrow.compute as pc
from pyspark.sql import Column, DataFrame, SparkSession
from pyspark.sql import functions as F
from pyspark.sql.types import StructType

#: Bytes of text that one slice holds, unless a single text is longer.
SLICE_BYTES = 2 << 20
#: Rows of one Arrow batch between the JVM and a Python worker.
BATCH_ROWS = 500

SPACES = " \t-\r"


def table(spark: SparkSession, sf_dir: str, name: str) -> DataFrame:
    return spark.read.parquet(f"{sf_dir}/{name}.parquet")


def small_batches(spark: SparkSession) -> None:
    """Bound the rows of an Arrow batch, so that long texts fit in a worker."""
    key = "spark.sql.execution.arrow.maxRecordsPerBatch"
    if int(spark.conf.get(key)) > BATCH_ROWS or int(spark.conf.get(key)) <= 0:
        spark.conf.set(key, str(BATCH_ROWS))


def numbered(docs: DataFrame, *names: str) -> tuple[DataFrame, list[str]]:
    """``docs`` with its columns named ``_0``, ``_1``, ..., and the new names of the columns ``names``.

    So nothing that an operator adds can clash with a column, whatever its
    name; ``docs.columns`` brings the old names back through ``toDF``.
    """
    new = [f"_{i}" for i in range(len(docs.columns))]
    return docs.toDF(*new), [new[place_of(docs.columns, n)] for n in names]


def place_of(columns: list[str], name: str) -> int:
    """Where a column is, by its very name or else by its name in another case."""
    for same in (lambda c: c == name, lambda c: c.lower() == name.lower()):
        found = [i for i, c in enumerate(columns) if same(c)]
        if found:
            return found[0]
    raise ValueError(f"no column {name} in {columns}")


def widened(docs: DataFrame, more: str) -> StructType:
    """The schema of ``docs`` with further columns."""
    return StructType([*docs.schema.fields, *StructType.fromDDL(more).fields])


def with_results(rows: DataFrame, columns: list[str], results: list[str]) -> DataFrame:
    """Numbered ``rows`` under their old names, but for those named like a result in any case, and the results."""
    taken = {r.lower() for r in results}
    kept = [i for i, c in enumerate(columns) if c.lower() not in taken]
    return rows.select(*[f"_{i}" for i in kept], *results).toDF(*[columns[i] for i in kept], *results)


def as_before(rows: DataFrame, columns: list[str]) -> DataFrame:
    """Numbered ``rows`` under their old names, without results."""
    return rows.select(*[f"_{i}" for i in range(len(columns))]).toDF(*columns)


#: Elements that a running sum adds up before it starts another part.
PART = 64


def bound(value: Column, use) -> Column:
    """``use(value)`` with the value worked out once, however often it is referred to."""
    return F.get(F.transform(F.array(value), lambda x: use(x)), F.lit(0))


def in_parts(xs: Column) -> Column:
    """An array as an array of parts of ``PART`` elements."""
    first = F.filter(F.sequence(F.lit(0), F.greatest(F.size(xs) - 1, F.lit(0)).cast("int")), lambda i: i % PART == 0)
    return F.transform(first, lambda i: F.slice(xs, i + 1, PART))


def running(numbers: Column, add) -> Column:
    """What the numbers before each one give by ``add``, beginning with 0, in two levels, so that no long array is copied for each element."""
    none = F.array().cast("array<bigint>")

    def along(xs: Column, first: Column) -> Column:
        start = F.struct(first.cast("bigint").alias("at"), none.alias("out"))
        step = lambda s, x: F.struct(add(s["at"], x).cast("bigint").alias("at"), F.concat(s["out"], F.array(s["at"])).alias("out"))
        return F.aggregate(xs, start, step)["out"]

    def of(parts: Column) -> Column:
        wholes = F.transform(parts, lambda p: F.aggregate(p, F.lit(0).cast("bigint"), lambda a, x: add(a, x).cast("bigint")))
        return F.flatten(F.zip_with(parts, along(wholes, F.lit(0)), along))

    return F.when(F.size(numbers) > 0, bound(numbers, lambda xs: bound(in_parts(xs), of))).otherwise(none)


def running_sums(sizes: Column) -> Column:
    return running(sizes, lambda a, x: a + x)


def slices(batches: Iterator[pa.RecordBatch], text: str = "text", most: int = SLICE_BYTES) -> Iterator[pa.RecordBatch]:
    """The rows of the batches in order, in pieces of about ``most`` bytes of text."""
    held: list[pa.RecordBatch] = []
    total = 0
    for batch in batches:
        if not batch.num_rows:
            continue
        size = pc.fill_null(pc.binary_length(batch.column(text)), 0).to_numpy(zero_copy_only=False).astype(np.int64)
        bucket = (np.cumsum(size) + total) // most
        edges = [0, *(np.flatnonzero(np.diff(bucket)) + 1).tolist(), batch.num_rows]
        for a, b in zip(edges, edges[1:]):
            part = int(size[a:b].sum())
            if held and total + part > most:
                yield pa.concat_batches(held)
                held, total = [], 0
                give_back()
            held.append(batch.slice(a, b - a))
            total += part
        total = max(total, 1)
    if held:
        yield pa.concat_batches(held)
        held = []
    give_back()


def give_back() -> None:
    """Return freed memory to the system, so that a worker does not keep its highest level."""
    pa.default_memory_pool().release_unused()
    try:
        ctypes.CDLL(None).malloc_trim(0)
    except AttributeError:  # another C library
        pass


def words(texts: pa.Array, lower: bool = False) -> tuple[pa.Array, np.ndarray, np.ndarray]:
    """Distinct words, the code of each word in reading order, and the n + 1 offsets of the texts."""
    texts = pc.fill_null(pc.cast(texts, pa.large_string()), "")
    if lower:
        texts = pc.ascii_lower(texts)
    cut = pc.ascii_split_whitespace(texts)
    offsets = cut.offsets.to_numpy(zero_copy_only=False).astype(np.int64)
    flat = cut.values.slice(offsets[0], offsets[-1] - offsets[0])
    offsets = offsets - offsets[0]
    coded = flat.dictionary_encode()
    codes, names = coded.indices.to_numpy(zero_copy_only=False).astype(np.int64), coded.dictionary
    blank = pc.index(names, pa.scalar("", names.type)).as_py() if len(names) else -1
    if blank >= 0:
        real = codes != blank
        offsets = np.concatenate(([0], np.cumsum(real)))[offsets]
        codes = codes[real]
    return names, codes, offsets


def hashes(names: pa.Array) -> np.ndarray:
    """A stable 64-bit hash of each string."""
    if not len(names):
        return np.zeros(0, np.uint64)
    return mix(pd.util.hash_array(np.asarray(names.to_pylist(), dtype=object), categorize=False))


def mix(x: np.ndarray) -> np.ndarray:
    """A bijection of 64-bit integers that spreads each bit over the word."""
    with np.errstate(over="ignore"):
        x = (x ^ (x >> np.uint64(30))) * np.uint64(0xBF58476D1CE4E5B9)
        x = (x ^ (x >> np.uint64(27))) * np.uint64(0x94D049BB133111EB)
        return x ^ (x >> np.uint64(31))


def gram_hashes(word: np.ndarray, n: int) -> np.ndarray:
    """Hash of the n words from each position on; shorter input gives none."""
    if len(word) < n:
        return np.zeros(0, np.uint64)
    with np.errstate(over="ignore"):
        h = np.zeros(len(word) - n + 1, np.uint64)
        for i in range(n):
            h = (h + word[i : len(word) - n + 1 + i]) * np.uint64(0x9E3779B97F4A7C15)
            h ^= h >> np.uint64(29)
    return mix(h)


def owner(offsets: np.ndarray) -> np.ndarray:
    """The text that each word belongs to."""
    return np.repeat(np.arange(len(offsets) - 1), np.diff(offsets))
