"""Token counts of documents in flat token files without an index, by a scan for separators.

A flat file is a run of token ids of fixed width; an end-of-document id
follows each document, and nothing says where.  Blocks are searched at once
with vectorised comparisons.  A document may cross blocks, so a prefix scan
over blocks carries how many tokens and separators lie before each of them
and where the last separator was.  The scan has two levels, blocks within
stretches of ``STRETCH`` and stretches within files, so that no task follows
a long file alone.

``flatten`` makes such files from documents: blocks of tokens as rows, and
beside them a list of each file's documents in order, without any lengths.
``blocks_of`` cuts raw files of any size: those that fit in a row are read by
Spark, larger ones in ranges.  Tokens after a file's last separator form an
unfinished document and are not counted.  Null and empty texts are documents
with no tokens; repeated rows are documents of their own, a text of any length
goes over as many blocks as it needs, and an empty table or file gives no
documents.  Extra columns are ignored, whatever their names.
"""

from __future__ import annotations

from collections.abc import Iterator
from urllib.parse import quote

import numpy as np
import pyarrow as pa
from pyspark import TaskContext
from pyspark.sql import DataFrame, Window
from pyspark.sql import functions as F

from gridpulse.llm import bytepair
from gridpulse.llm.scratch import written
from gridpulse.llm.text import numbered, slices, small_batches, table

BLOCK_TOKENS = 1 << 16
STRETCH = 4096
FLAT = "file long, block long, data binary, first long, doc_ids array<long>"


def flatten(docs: DataFrame, end: int, path: str, width: int = 2, block_tokens: int = BLOCK_TOKENS, doc_id: str = "doc_id", text: str = "text") -> DataFrame:
    """Rows of ``FLAT``: blocks of little-endian ids, and rows without data that list documents from the ``first`` on.

    ``end`` must be an id that no text is encoded to.
    """
    small_batches(docs.sparkSession)
    kind = f"<u{width}"

    def rows(file: int, data: list, firsts: list, ids: list, at: int) -> pa.RecordBatch:
        n, m = len(data), len(ids)
        return pa.RecordBatch.from_arrays(
            [pa.array([file] * (n + m), pa.int64()), pa.array([*range(at, at + n), *[None] * m], pa.int64()), pa.array([*data, *[None] * m], pa.binary()), pa.array([*[None] * n, *firsts], pa.int64()), pa.array([*[None] * n, *ids], pa.list_(pa.int64()))],
            ["file", "block", "data", "first", "doc_ids"],
        )

    def scan(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        encode, file = bytepair.encoder(path, special_as_text=True).encode, TaskContext.get().partitionId()
        rest, block, seen = np.zeros(0, kind), 0, 0
        for piece in slices(batches, "text", bytepair.SLICE):
            ids, offsets = encode(piece.column("text"))
            tokens = np.insert(ids, offsets[1:], end).astype(kind)
            rest = np.concatenate((rest, tokens))
            full = len(rest) // block_tokens
            data = [rest[i * block_tokens : (i + 1) * block_tokens].tobytes() for i in range(full)]
            yield rows(file, data, [seen], [piece.column("doc_id").to_pylist()], block)
            rest, block, seen = rest[full * block_tokens :], block + full, seen + piece.num_rows
        if len(rest):
            yield rows(file, [rest.tobytes()], [], [], block)

    numbers, own = numbered(docs, doc_id, text)
    return numbers.select(F.col(own[0]).cast("long").alias("doc_id"), F.col(own[1]).alias("text")).mapInArrow(scan, FLAT)


#: Bytes from which on a file is read in ranges.
RANGED = 1 << 30


def blocks_of(spark, path: str, width: int = 2, block_tokens: int = BLOCK_TOKENS, ranged: int = RANGED) -> DataFrame:
    """``file, block, data`` of raw token files; ``file`` is a hash of the path.

    Files of less than ``ranged`` bytes come as rows from any store that Spark
    reads.  Of larger ones Spark lists the sizes and deals out the blocks, and
    each task reads its own through Arrow's file systems (local, HDFS, S3, GCS).
    """
    step = width * block_tokens
    files = spark.read.format("binaryFile").load(path).where("length > 0")
    parts = F.explode(F.sequence(F.lit(0).cast("long"), F.floor((F.col("length") - 1) / step).cast("long"))).alias("block")
    small = files.where(F.col("length") < ranged).select(F.xxhash64("path").alias("file"), "content", parts)
    small = small.select("file", "block", F.expr(f"substring(content, cast(block * {step} + 1 as int), {step})").alias("data"))
    # content is not selected here, so it is not read
    large = files.where(F.col("length") >= ranged).select("path", F.xxhash64("path").alias("file"), parts)

    def read(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        from pyarrow import fs

        opened: tuple = (None, None)
        for batch in batches:
            for path, file, block in zip(*(batch.column(c).to_pylist() for c in ("path", "file", "block"))):
                if opened[0] != path:
                    scheme, rest = path.split(":", 1)
                    rest = rest if rest.startswith("//") else f"//{rest}"
                    store, place = fs.FileSystem.from_uri(f"{scheme}:{quote(rest, safe='/:@')}")
                    opened = path, store.open_input_file(place)
                data = opened[1].read_at(step, block * step)
                yield pa.RecordBatch.from_arrays([pa.array([file], pa.int64()), pa.array([block], pa.int64()), pa.array([data], pa.binary())], ["file", "block", "data"])

    # neighbouring blocks go to one task, so that a file is opened once in it
    dealt = large.withColumn("turn", F.floor(F.col("block") / STRETCH)).repartition("path", "turn").sortWithinPartitions("path", "block").select("path", "file", "block")
    return small.unionByName(dealt.mapInArrow(read, "file long, block long, data binary"))


def separators(blocks: DataFrame, end: int, width: int = 2) -> DataFrame:
    """For each block: its tokens, separators, the first and last one's place, and the lengths between them."""

    def scan(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in batches:
            tokens, seps, first, last, inner = [], [], [], [], []
            for data in batch.column("data"):
                x = np.frombuffer(data.as_buffer(), f"<u{width}")
                at = np.flatnonzero(x == end)
                tokens.append(len(x))
                seps.append(len(at))
                first.append(int(at[0]) if len(at) else None)
                last.append(int(at[-1]) if len(at) else None)
                inner.append((np.diff(at) - 1).tolist())
            yield pa.RecordBatch.from_arrays(
                [batch.column("file"), batch.column("block"), *(pa.array(x, pa.int64()) for x in (tokens, seps, first, last)), pa.array(inner, pa.list_(pa.int64()))],
                ["file", "block", "n_tokens", "n_seps", "first", "last", "inner"],
            )

    return blocks.select("file", "block", "data").mapInArrow(scan, "file long, block long, n_tokens long, n_seps long, first long, last long, inner array<long>")


def lengths(found: DataFrame, stretch: int = STRETCH) -> DataFrame:
    """``file, ordinal, n_tokens`` of each finished document, from the rows of ``separators``."""
    found = found.withColumn("stretch", F.floor(F.col("block") / stretch))
    before = Window.partitionBy("file", "stretch").orderBy("block").rowsBetween(Window.unboundedPreceding, -1)
    local = found.withColumn("at", F.coalesce(F.sum("n_tokens").over(before), F.lit(0))).withColumn("ordinal", F.coalesce(F.sum("n_seps").over(before), F.lit(0)))
    local = local.withColumn("since", F.max(F.col("at") + F.col("last")).over(before))
    whole = found.groupBy("file", "stretch").agg(F.sum("n_tokens").alias("t"), F.sum("n_seps").alias("s"))
    ends = local.where("last is not null").groupBy("file", "stretch").agg(F.max(F.col("at") + F.col("last")).alias("l"))
    whole = whole.join(ends, ["file", "stretch"], "left")
    earlier = Window.partitionBy("file").orderBy("stretch").rowsBetween(Window.unboundedPreceding, -1)
    base = whole.withColumn("t0", F.coalesce(F.sum("t").over(earlier), F.lit(0))).withColumn("s0", F.coalesce(F.sum("s").over(earlier), F.lit(0)))
    base = base.withColumn("l0", F.coalesce(F.max(F.col("t0") + F.col("l")).over(earlier), F.lit(-1))).select("file", "stretch", "t0", "s0", "l0")
    joined = local.where("n_seps > 0").join(base, ["file", "stretch"])
    opening = F.col("t0") + F.col("at") + F.col("first") - F.coalesce(F.col("t0") + F.col("since"), F.col("l0")) - 1
    all_ = F.concat(F.array(opening), F.col("inner"))
    return joined.select("file", (F.col("s0") + F.col("ordinal")).alias("base"), F.posexplode(all_).alias("k", "n_tokens")).select("file", (F.col("base") + F.col("k")).alias("ordinal"), "n_tokens")


def token_counts(flat: DataFrame, end: int, width: int = 2) -> DataFrame:
    """``doc_id, n_tokens`` of the documents of flat files with their lists."""
    counted = lengths(separators(flat.where("data is not null"), end, width))
    listed = flat.where("doc_ids is not null").select("file", "first", F.posexplode("doc_ids").alias("k", "doc_id")).select("file", (F.col("first") + F.col("k")).alias("ordinal"), "doc_id")
    return listed.join(counted, ["file", "ordinal"]).select("doc_id", "n_tokens")


#: Fixed: the end-of-text id of the vocabulary.
END = 50_256


def query(spark, sf_dir: str) -> DataFrame:
    flat = written(flatten(table(spark, sf_dir, "documents"), END, bytepair.vocabulary()), "flat")
    return token_counts(flat, END)
