"""Token ids in compressed files that answer rank, select, count and locate: a wavelet matrix per shard.

Bit-planes from the highest bit down; below each plane the tokens are parted
stably by that bit.  Going down one finds tokens, their ranks or their places;
going up from the last plane restores all tokens at once.  Places and counts
are asked for many at a time.

File format of a shard, little-endian: the magic ``WMX2``, the number of
tokens (8 bytes), levels (4), documents (8), the writing task and its shard's
number (8 each), the bytes of three zstd frames (8 each) and the frames: the
documents' ids (8 bytes each), which of them are null (1 byte each) and their
numbers of tokens (8 each).  Then for each level its zeros (8), the bytes of
the plane's and the directory's zstd frames (4 each) and the two frames.  The
plane holds bits from the highest of each byte on; the directory has the ones
before every 512th bit, as 4-byte integers.

Documents go in ascending order of id (nulls first, ties by text), id 0 behind
each.  A shard holds whole documents and about ``SHARD_TOKENS`` tokens, more
only if one document is longer.  Null texts are empty documents of one token;
repeated rows are documents of their own; an empty table gives no shards.
Extra columns are ignored.
"""

from __future__ import annotations

import struct
import zlib
from collections.abc import Iterator

import numpy as np
import pyarrow as pa
from pyspark import TaskContext
from pyspark.sql import DataFrame, Window
from pyspark.sql import functions as F

from gridpulse.llm import bytepair
from gridpulse.llm.scratch import place
from gridpulse.llm.text import numbered, slices, small_batches, table

SHARD_TOKENS = 1 << 18
STEP = 512
MAGIC = b"WMX2"
#: Magic, tokens, levels, documents, task, shard, bytes of the three frames of documents.
HEADER = "<4sQIQQQQQQ"


class WaveletMatrix:
    def __init__(self, n: int, planes: list[np.ndarray], zeros: list[int], directories: list[np.ndarray]):
        self.n, self.planes, self.zeros, self.directories = n, planes, zeros, directories
        self.cache: dict[int, tuple[np.ndarray, np.ndarray]] = {}

    @classmethod
    def build(cls, tokens: np.ndarray, levels: int) -> WaveletMatrix:
        now, planes, zeros, directories = tokens.astype(np.uint16 if levels <= 16 else np.uint32), [], [], []
        for level in reversed(range(levels)):
            bit = (now & now.dtype.type(1 << level)) != 0
            plane = np.packbits(bit)
            planes.append(plane)
            zero = now[np.flatnonzero(~bit)]  # places are gathered without a branch for each bit
            zeros.append(len(zero))
            now = np.concatenate((zero, now[np.flatnonzero(bit)]))
            directories.append(_directory(plane, len(tokens)))
        return cls(len(tokens), planes, zeros, directories)

    def tokens(self) -> np.ndarray:
        """All tokens in order."""
        levels = len(self.planes)
        now = np.zeros(self.n, np.uint16 if levels <= 16 else np.uint32)
        for level, (plane, zeros) in enumerate(zip(reversed(self.planes), reversed(self.zeros))):
            bit = np.unpackbits(plane, count=self.n).view(bool)
            up = np.empty_like(now)
            up[np.flatnonzero(~bit)] = now[:zeros]
            up[np.flatnonzero(bit)] = now[zeros:] | now.dtype.type(1 << level)
            now = up
        return now

    def _words(self, level: int) -> tuple[np.ndarray, np.ndarray]:
        """A plane as 64-bit words, its first bit the highest, and the ones before each word."""
        if level not in self.cache:
            whole = np.zeros(len(self.directories[level]) * (STEP // 8), np.uint8)
            whole[: len(self.planes[level])] = self.planes[level]
            words = whole.view(">u8").astype(np.uint64)
            ones = np.bitwise_count(words).reshape(-1, STEP // 64).astype(np.int64)
            before = self.directories[level].astype(np.int64)[:, None] + np.cumsum(ones, 1) - ones
            self.cache[level] = words, before.reshape(-1)
        return self.cache[level]

    def _ones(self, level: int, i: np.ndarray) -> np.ndarray:
        """Ones among the first i bits of a plane."""
        words, before = self._words(level)
        word, rest = i >> 6, (i & 63).astype(np.uint64)
        part = np.where(rest > 0, words[word] >> ((np.uint64(64) - rest) & np.uint64(63)), np.uint64(0))
        return before[word] + np.bitwise_count(part).astype(np.int64)

    def _select(self, level: int, bit: int, k: np.ndarray) -> np.ndarray:
        """Places of the k-th (from 0) bits of a kind in a plane."""
        words, before = self._words(level)
        seen = before if bit else np.arange(len(before)) * 64 - before
        word = np.searchsorted(seen, k, side="right") - 1
        bits = np.unpackbits(words[word].astype(">u8").view(np.uint8)).reshape(-1, 64)
        counted = np.cumsum(bits == bit, axis=1, dtype=np.uint8)
        return word * 64 + (counted > (k - seen[word])[:, None]).argmax(1)

    def access(self, i: np.ndarray | int) -> np.ndarray | int:
        """The tokens at places i."""
        at = np.atleast_1d(np.asarray(i, np.int64))
        value = np.zeros(len(at), np.int64)
        for level in range(len(self.planes)):
            words, _ = self._words(level)
            bit = (words[at >> 6] >> (np.uint64(63) - (at & 63).astype(np.uint64))) & np.uint64(1) != 0
            ones = self._ones(level, at)
            at = np.where(bit, self.zeros[level] + ones, at - ones)
            value = value << 1 | bit
        return value if np.ndim(i) else int(value[0])

    def _mapped(self, token: int, at: np.ndarray) -> np.ndarray:
        """Where places lie below the last plane, as far as they are followed by a token's bits."""
        for level in range(len(self.planes)):
            ones = self._ones(level, at)
            at = self.zeros[level] + ones if token >> (len(self.planes) - 1 - level) & 1 else at - ones
        return at

    def rank(self, token: int, i: np.ndarray | int) -> np.ndarray | int:
        """Occurrences of a token before places i."""
        at = np.atleast_1d(np.asarray(i, np.int64))
        if token >> len(self.planes):
            out = np.zeros(len(at), np.int64)
        else:
            ends = self._mapped(token, np.concatenate(([0], at)))
            out = ends[1:] - ends[0]
        return out if np.ndim(i) else int(out[0])

    def count(self, token: int) -> int:
        return self.rank(token, self.n)

    def select(self, token: int, k: np.ndarray | int) -> np.ndarray | int:
        """Places of the k-th (from 0) occurrences of a token."""
        wanted = np.atleast_1d(np.asarray(k, np.int64))
        a, b = self._mapped(token, np.array([0, self.n])).tolist() if not token >> len(self.planes) else (0, 0)
        if len(wanted) and not (0 <= wanted.min() and wanted.max() < b - a):
            raise IndexError(k)
        at = a + wanted
        for level in reversed(range(len(self.planes))) if len(wanted) else ():
            bit = token >> (len(self.planes) - 1 - level) & 1
            at = self._select(level, bit, at - self.zeros[level] if bit else at)
        return at if np.ndim(k) else int(at[0])

    def locate(self, token: int) -> np.ndarray:
        """All places of a token."""
        return self.select(token, np.arange(self.count(token)))

    def levels_to_bytes(self) -> bytes:
        import zstandard

        pack = zstandard.ZstdCompressor(level=1).compress
        out = []
        for plane, zeros, directory in zip(self.planes, self.zeros, self.directories):
            a, b = pack(plane.tobytes()), pack(directory.astype("<u4").tobytes())
            out += [struct.pack("<QII", zeros, len(a), len(b)), a, b]
        return b"".join(out)

    @classmethod
    def levels_from_bytes(cls, data: bytes, at: int, n: int, levels: int) -> WaveletMatrix:
        import zstandard

        unpack = zstandard.ZstdDecompressor().decompress
        planes, zeros, directories = [], [], []
        for _ in range(levels):
            z, a, b = struct.unpack_from("<QII", data, at)
            at += 16
            planes.append(np.frombuffer(unpack(data[at : at + a]), np.uint8))
            directories.append(np.frombuffer(unpack(data[at + a : at + a + b]), "<u4"))
            zeros.append(z)
            at += a + b
        return cls(n, planes, zeros, directories)


class Shard:
    """The file of a shard: its documents' ids (null: None) and sizes, and the matrix of their tokens."""

    def __init__(self, matrix: WaveletMatrix, doc_ids: list, sizes: np.ndarray, part: int = 0, seq: int = 0):
        self.matrix, self.doc_ids, self.sizes, self.part, self.seq = matrix, doc_ids, np.asarray(sizes, np.int64), part, seq

    def to_bytes(self) -> bytes:
        import zstandard

        pack = zstandard.ZstdCompressor(level=1).compress
        null = np.array([d is None for d in self.doc_ids], np.uint8)
        ids = np.array([d or 0 for d in self.doc_ids], "<i8")
        frames = [pack(x.tobytes()) for x in (ids, null, self.sizes.astype("<i8"))]
        m = self.matrix
        return b"".join([struct.pack(HEADER, MAGIC, m.n, len(m.planes), len(self.doc_ids), self.part, self.seq, *map(len, frames)), *frames, m.levels_to_bytes()])

    @classmethod
    def from_bytes(cls, data: bytes) -> Shard:
        import zstandard

        unpack = zstandard.ZstdDecompressor().decompress
        if data[:4] != MAGIC:
            raise ValueError("not a shard")
        _, n, levels, docs, part, seq, *lengths = struct.unpack_from(HEADER, data)
        at, tables = struct.calcsize(HEADER), []
        for length, kind in zip(lengths, ("<i8", np.uint8, "<i8")):
            tables.append(np.frombuffer(unpack(data[at : at + length]), kind) if docs else np.zeros(0, kind))
            at += length
        ids = [None if null else d for d, null in zip(tables[0].tolist(), tables[1].tolist())]
        return cls(WaveletMatrix.levels_from_bytes(data, at, n, levels), ids, tables[2].astype(np.int64), part, seq)

    def document(self, k: int) -> np.ndarray:
        """The tokens of the k-th document, by access alone."""
        start = int(self.sizes[:k].sum())
        return self.matrix.access(np.arange(start, start + int(self.sizes[k])))


def _directory(plane: np.ndarray, n: int) -> np.ndarray:
    """Ones before every ``STEP``-th bit."""
    whole = np.zeros((n // STEP + 1) * (STEP // 8), np.uint8)
    whole[: len(plane)] = plane
    ones = np.bitwise_count(whole.view(np.uint64)).reshape(-1, STEP // 64).sum(1, dtype=np.int64)
    return np.concatenate(([0], np.cumsum(ones)[:-1])).astype(np.uint32)


SHARD = "file binary"


def write(docs: DataFrame, folder: str, path: str, levels: int = 16, end: int = 0, shard_tokens: int = SHARD_TOKENS, doc_id: str = "doc_id", text: str = "text") -> None:
    """Encode documents and write their shards to ``folder``, one row a shard with nothing but its ``file``."""
    small_batches(docs.sparkSession)

    def shard(part: int, seq: int, ids: list, sizes: list, tokens: list) -> pa.RecordBatch:
        made = Shard(WaveletMatrix.build(np.concatenate(tokens), levels), ids, np.concatenate(sizes), part, seq)
        return pa.RecordBatch.from_arrays([pa.array([made.to_bytes()], pa.binary())], ["file"])

    def scan(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        encode, part = bytepair.encoder(path).encode, TaskContext.get().partitionId()
        ids, sizes, tokens, held, seq = [], [], [], 0, 0
        for piece in slices(batches, "text", bytepair.SLICE):
            got, offsets = encode(piece.column("text"))
            size = np.diff(offsets) + 1
            flat = np.insert(got, offsets[1:], end).astype(np.uint16 if levels <= 16 else np.uint32)
            doc_ids, ends = piece.column("doc_id").to_pylist(), np.cumsum(size)
            at = 0
            while at < len(size):  # a shard ends with the document that fills it
                done = int(ends[at - 1]) if at else 0
                stop = min(int(np.searchsorted(ends, done + shard_tokens - held)) + 1, len(size))
                ids += doc_ids[at:stop]
                sizes.append(size[at:stop])
                tokens.append(flat[done : ends[stop - 1]])
                held, at = held + int(ends[stop - 1]) - done, stop
                if held >= shard_tokens:
                    yield shard(part, seq, ids, sizes, tokens)
                    ids, sizes, tokens, held, seq = [], [], [], 0, seq + 1
        if held:
            yield shard(part, seq, ids, sizes, tokens)

    rows, own = numbered(docs, doc_id, text)
    rows = rows.select(F.col(own[0]).cast("long").alias("doc_id"), F.col(own[1]).alias("text"))
    rows.repartitionByRange("doc_id").sortWithinPartitions("doc_id", "text").mapInArrow(scan, SHARD).write.option("compression", "none").parquet(folder)


def read(spark, folder: str) -> DataFrame:
    return spark.read.schema(SHARD).parquet(folder)


def headers(shards: DataFrame) -> DataFrame:
    """``part, seq, n_tokens`` of each shard, from the first bytes of its file."""

    def scan(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in batches:
            found = [struct.unpack(HEADER, b) for b in batch.column("head").to_pylist()]
            yield pa.RecordBatch.from_arrays([pa.array([h[i] for h in found], pa.int64()) for i in (4, 5, 1)], ["part", "seq", "n_tokens"])

    return shards.select(F.substring("file", 1, struct.calcsize(HEADER)).alias("head")).mapInArrow(scan, "part long, seq long, n_tokens long")


def documents(shards: DataFrame, end: int = 0) -> DataFrame:
    """``doc_id, start, n_tokens, ids_crc32, n_end_ids`` of each document, all from the files alone.

    ``n_end_ids`` counts the end id inside the document, the one behind it
    included, by the matrix's rank.
    """

    def scan(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in batches:
            for file in batch.column("file"):
                own = Shard.from_bytes(file.as_py())
                tokens = own.matrix.tokens()
                offsets = np.concatenate(([0], np.cumsum(own.sizes)))
                raw = memoryview(tokens.astype("<u4").tobytes())
                crc = [zlib.crc32(raw[4 * a : 4 * b]) for a, b in zip(offsets[:-1].tolist(), offsets[1:].tolist())]
                n = len(own.doc_ids)
                yield pa.RecordBatch.from_arrays(
                    [pa.array(np.full(n, own.part)), pa.array(np.full(n, own.seq)), pa.array(own.doc_ids, pa.int64()), pa.array(offsets[:-1]), pa.array(own.sizes), pa.array(crc, pa.int64()), pa.array(np.diff(own.matrix.rank(end, offsets)))],
                    ["part", "seq", "doc_id", "at", "n_tokens", "ids_crc32", "n_end_ids"],
                )

    rows = shards.select("file").mapInArrow(scan, "part long, seq long, doc_id long, at long, n_tokens long, ids_crc32 long, n_end_ids long")
    heads = headers(shards)
    inside = Window.partitionBy("part").orderBy("seq").rowsBetween(Window.unboundedPreceding, -1)
    before = Window.orderBy("part").rowsBetween(Window.unboundedPreceding, -1)  # one row a writing task
    parts = heads.groupBy("part").agg(F.sum("n_tokens").alias("n")).select("part", F.coalesce(F.sum("n").over(before), F.lit(0)).alias("base"))
    bases = heads.select("part", "seq", F.coalesce(F.sum("n_tokens").over(inside), F.lit(0)).alias("within")).join(parts, "part")
    return rows.join(bases, ["part", "seq"]).select("doc_id", (F.col("base") + F.col("within") + F.col("at")).alias("start"), "n_tokens", "ids_crc32", "n_end_ids")


def occurrences(shards: DataFrame, token: int) -> DataFrame:
    """``doc_id, position``: each place of a token in each document, found by select alone, no other token being decoded."""

    def scan(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in batches:
            for file in batch.column("file"):
                own = Shard.from_bytes(file.as_py())
                at, ends = own.matrix.locate(token), np.cumsum(own.sizes)
                doc = np.searchsorted(ends, at, side="right")
                yield pa.RecordBatch.from_arrays([pa.array([own.doc_ids[d] for d in doc.tolist()], pa.int64()), pa.array(at - (ends - own.sizes)[doc])], ["doc_id", "position"])

    return shards.select("file").mapInArrow(scan, "doc_id long, position long")


def query(spark, sf_dir: str) -> DataFrame:
    folder = place(spark, "wavelet")
    write(table(spark, sf_dir, "documents"), folder, bytepair.vocabulary())
    return documents(read(spark, folder))
