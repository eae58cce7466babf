"""Documents scored by the cross-entropy difference of two matched n-gram models.

Target and background are bigram models over one vocabulary, smoothed alike.
The background is every document, the target those that labels call good.
The shared vocabulary is every word of the corpus, so no two words are one
symbol.  A document's score is the mean, over its words, of target loss less
background loss, in bits: the lower, the more it resembles the target.

The counts of words and pairs of words are tables that grow with the corpus
and are never gathered.  Texts are coded in chunks; a chunk sends each of its
distinct words and pairs once, dealt by hash to buckets, so that a common pair
is one entry a chunk.  A bucket adds the counts of all chunks up and answers
each chunk with the totals, by which the chunk's texts are scored.  Words and
pairs are known by 63 bits of a hash.

Texts without words have null scores.  Without a target document the target
model is its prior.  A document counts as target once if any of its labels is
good; repeated rows count as often as they occur, and rows without an id are
background only.  An empty table gives an empty result, a very long text is a
chunk of its own, and extra columns are ignored, whatever their names.
"""

from __future__ import annotations

from collections.abc import Iterator
from dataclasses import dataclass

import numpy as np
import pyarrow as pa
import pyarrow.compute as pc
from pyspark import TaskContext
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from gridpulse.llm.scratch import written
from gridpulse.llm.text import give_back, hashes, mix, numbered, slices, small_batches, table, words


@dataclass(frozen=True)
class Model:
    vocabulary: int | None = None  # only the most frequent words and one symbol for all others; None is every word
    prior: float = 20.0  # weight of the unigram estimate in that of a word after another


#: Broadcast at most so many ids of target documents; more are joined by a shuffle.
MAX_BROADCAST_IDS = 500_000
#: Bytes of text of a chunk, unless a single text is longer, and words of the corpus a bucket.
CHUNK_BYTES = 12 << 20
BUCKET_WORDS = 4_000_000

#: Hashes of what stands before a text, and of words outside a bounded vocabulary.
BEGIN, OTHER = np.uint64(0x5851F42D4C957F2D), np.uint64(0x14057B7EF767814F)
#: The bit of a key that tells words from pairs and contexts.
WORD = np.uint64(1 << 63)


def marked(docs: DataFrame, labels: DataFrame) -> DataFrame:
    """``doc_id, text, target`` of all rows of ``docs``."""
    good = labels.where("quality = 1 and doc_id is not null").select(F.col("doc_id").cast("long").alias("doc_id")).distinct().withColumn("target", F.lit(True))
    few = good.count() <= MAX_BROADCAST_IDS
    rows, own = numbered(docs, "doc_id", "text")
    rows = rows.select(F.col(own[0]).cast("long").alias("doc_id"), F.col(own[1]).alias("text"))
    return rows.join(F.broadcast(good) if few else good, "doc_id", "left").select("doc_id", "text", F.coalesce("target", F.lit(False)).alias("target"))


def word_counts(rows: DataFrame) -> DataFrame:
    """``word, n, n_target``, summed in each task before the shuffle."""

    def scan(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for piece in slices(batches):
            names, codes, offsets = words(piece.column("text"))
            target = np.repeat(piece.column("target").to_numpy(zero_copy_only=False), np.diff(offsets))
            yield pa.RecordBatch.from_arrays(
                [pc.cast(names, pa.string()), pa.array(np.bincount(codes, minlength=len(names))), pa.array(np.bincount(codes[target], minlength=len(names)))], ["word", "n", "n_target"]
            )

    return rows.mapInArrow(scan, "word string, n long, n_target long").groupBy("word").agg(F.sum("n").alias("n"), F.sum("n_target").alias("n_target"))


def frequent(counts: DataFrame, most: int) -> list[str]:
    """The most frequent words, ties by the word; their number bounds what is gathered."""
    return [r["word"] for r in counts.orderBy(F.desc("n"), "word").limit(most).collect()]


def packed(x: np.ndarray) -> bytes:
    """An array of numbers, its bytes by place, compressed."""
    planes = np.ascontiguousarray(x.view(np.uint8).reshape(len(x), x.itemsize).T)
    return len(x).to_bytes(8, "little") + bytes(x.dtype.str, "ascii") + pa.compress(planes.tobytes(), codec="zstd", asbytes=True)


def unpacked(b: bytes) -> np.ndarray:
    n, kind = int.from_bytes(b[:8], "little"), np.dtype(b[8:11].decode())
    planes = np.frombuffer(pa.decompress(b[11:], n * kind.itemsize, codec="zstd", asbytes=True), np.uint8)
    return np.ascontiguousarray(planes.reshape(kind.itemsize, n).T).reshape(-1).view(kind)


def narrow(n: np.ndarray) -> np.ndarray:
    """Counts in the smallest type that holds them."""
    most = int(n.max(initial=0))
    return n.astype(np.uint16 if most < 1 << 16 else np.uint32 if most < 1 << 32 else np.uint64)


CODED = "chunk long, n_words long, n_target long, doc_ids array<long>, sizes array<long>, target array<boolean>, names binary, codes binary"


def coded(rows: DataFrame, vocabulary: list[str] | None) -> DataFrame:
    """Chunks of texts: the hashes of their words, and the texts as places among these."""

    def scan(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        number = None if vocabulary is None else {w: k for k, w in enumerate(vocabulary, 1)}
        known = None if vocabulary is None else np.concatenate(([OTHER], hashes(pa.array(vocabulary, pa.string()))))
        chunk = TaskContext.get().partitionId() << 32
        for piece in slices(batches, most=CHUNK_BYTES):
            names, codes, offsets = words(piece.column("text"))
            if number is not None:
                codes, own = np.array([number.get(w, 0) for w in names.to_pylist()], np.int64)[codes] if len(names) else codes, known
            else:
                n = np.bincount(codes, minlength=len(names))
                often = np.argsort(-n, kind="stable")[: np.count_nonzero(n)]  # small codes for frequent words, none for the empty string
                place = np.zeros(len(names), np.int64)
                place[often] = np.arange(len(often))
                codes, own = place[codes], hashes(names)[often]
            size = np.diff(offsets)
            target = piece.column("target").to_numpy(zero_copy_only=False).astype(bool)
            yield pa.RecordBatch.from_arrays(
                [
                    pa.array([chunk], pa.int64()),
                    pa.array([int(size.sum())], pa.int64()),
                    pa.array([int(size[target].sum())], pa.int64()),
                    *(pa.ListArray.from_arrays(pa.array([0, len(x)], pa.int32()), x) for x in (piece.column("doc_id"), pa.array(size), pa.array(target))),
                    pa.array([packed(own)], pa.binary()),
                    pa.array([packed(codes.astype("<u4"))], pa.binary()),
                ],
                ["chunk", "n_words", "n_target", "doc_ids", "sizes", "target", "names", "codes"],
            )
            chunk += 1

    return rows.mapInArrow(scan, CODED)


class Chunk:
    """A chunk's texts and the keys of what is counted of them: its pairs, its words, and its words as contexts, the last of which is the beginning."""

    def __init__(self, row: dict):
        own, self.codes = unpacked(row["names"]), unpacked(row["codes"]).astype(np.int64)
        self.doc_ids, self.size, self.target = row["doc_ids"], np.array(row["sizes"], np.int64), np.array(row["target"], bool)
        self.offsets = np.concatenate(([0], np.cumsum(self.size)))
        self.begin = len(own)
        self.previous = np.concatenate(([self.begin], self.codes[:-1])) if len(self.codes) else self.codes
        self.previous[self.offsets[:-1][self.size > 0]] = self.begin
        before = np.concatenate((own, [BEGIN]))
        with np.errstate(over="ignore"):
            pairs = mix(mix(before + np.uint64(1))[self.previous] * np.uint64(0x9E3779B97F4A7C15) + own[self.codes])
        pairs, self.pair = np.unique(pairs & ~WORD, return_inverse=True)
        self.n_pairs = len(pairs)
        self.keys = np.concatenate((pairs, mix(own) | WORD, mix(before ^ OTHER) & ~WORD))

    def counts(self, of: np.ndarray | None = None) -> np.ndarray:
        """How often each key occurs, or occurs where ``of`` holds."""
        pair, word, before = (x if of is None else x[of] for x in (self.pair, self.codes, self.previous))
        return np.concatenate([np.bincount(x, minlength=n) for x, n in ((pair, self.n_pairs), (word, self.begin), (before, self.begin + 1))])

    def dealt(self, buckets: int) -> tuple[np.ndarray, np.ndarray]:
        """The places of the keys by bucket, and where each bucket begins."""
        bucket = (self.keys % np.uint64(buckets)).astype(np.int64)
        return np.argsort(bucket, kind="stable"), np.concatenate(([0], np.cumsum(np.bincount(bucket, minlength=buckets))))

    def bits(self, n: np.ndarray, total: int, width: int, prior: float) -> np.ndarray:
        """Mean loss of each text's words by the counts of the keys in the whole model."""
        single = (n[self.n_pairs :][self.codes] + 1.0) / (total + width)
        loss = n[self.pair] + prior * single
        loss /= n[self.n_pairs + self.begin :][self.previous] + prior
        return mean_of(-np.log2(loss, out=loss), self.offsets)


def entries(chunks: DataFrame, buckets: int) -> DataFrame:
    """``bucket, chunk, keys, n, n_target``: what each chunk has of each bucket."""

    def scan(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in batches:
            for k in range(batch.num_rows):
                row = batch.slice(k, 1).to_pylist()[0]
                own = Chunk(row)
                order, edges = own.dealt(buckets)
                target = np.repeat(own.target, own.size)
                columns = own.keys[order], own.counts()[order], own.counts(target)[order]
                del own
                for b in np.flatnonzero(np.diff(edges)).tolist():
                    keys, n, n_target = (x[edges[b] : edges[b + 1]] for x in columns)
                    yield pa.RecordBatch.from_arrays(
                        [pa.array([b], pa.int64()), pa.array([row["chunk"]], pa.int64()), *(pa.array([packed(x)], pa.binary()) for x in (keys, narrow(n), narrow(n_target)))], ["bucket", "chunk", "keys", "n", "n_target"]
                    )
                del columns
                give_back()

    return chunks.mapInArrow(scan, "bucket long, chunk long, keys binary, n binary, n_target binary")


def totals(sent: DataFrame) -> DataFrame:
    """``chunk, bucket, n_distinct, n, n_target``: the counts in the whole corpus of a chunk's keys, in their order; ``n_distinct`` adds up to the distinct words."""

    def add(found: pa.Table) -> pa.Table:
        keys = [unpacked(b) for b in found.column("keys").to_pylist()]
        cuts = np.cumsum([len(k) for k in keys])[:-1]
        distinct, place = np.unique(np.concatenate(keys), return_inverse=True)
        out = []
        for name in ("n", "n_target"):
            own = np.concatenate([unpacked(b).astype(np.float64) for b in found.column(name).to_pylist()])
            whole = np.bincount(place, own, len(distinct)).astype(np.int64)
            out.append(pa.array([packed(narrow(x)) for x in np.split(whole[place], cuts)], pa.binary()))
        n = [0] * len(keys)
        n[0] = int((distinct >= WORD).sum())
        return pa.Table.from_arrays([found.column("chunk"), found.column("bucket"), pa.array(n, pa.int64()), *out], ["chunk", "bucket", "n_distinct", "n", "n_target"])

    return sent.groupBy("bucket").applyInArrow(add, "chunk long, bucket long, n_distinct long, n binary, n_target binary")


def scores(docs: DataFrame, labels: DataFrame, model: Model = Model()) -> DataFrame:
    """``doc_id, n_words, target_bits, background_bits, difference`` of each row of ``docs``."""
    small_batches(docs.sparkSession)
    rows = marked(docs, labels)
    vocabulary = None if model.vocabulary is None else frequent(word_counts(rows), model.vocabulary)
    chunks = written(coded(rows, vocabulary), "crossentropy-chunks")
    whole = chunks.agg(F.coalesce(F.sum("n_words"), F.lit(0)), F.coalesce(F.sum("n_target"), F.lit(0))).collect()[0]
    buckets = max(1, -(-whole[0] // BUCKET_WORDS))
    answers = written(totals(entries(chunks, buckets)), "crossentropy-totals")
    distinct = answers.agg(F.coalesce(F.sum("n_distinct"), F.lit(0))).collect()[0][0] if vocabulary is None else len(vocabulary)
    width, prior = distinct + 1, model.prior

    def score(texts: pa.Table, found: pa.Table) -> pa.Table:
        out = []
        counted = dict(zip(found.column("bucket").to_pylist(), zip(found.column("n").to_pylist(), found.column("n_target").to_pylist())))
        own = Chunk(texts.to_pylist()[0])
        order, edges = own.dealt(buckets)
        for side, total in ((1, whole[1]), (0, whole[0])):
            n = np.zeros(len(order))
            for b, blobs in counted.items():
                n[order[edges[b] : edges[b + 1]]] = unpacked(blobs[side])
            out.append(own.bits(n, total, width, prior))
        none = own.size == 0
        return pa.Table.from_arrays([pa.array(own.doc_ids, pa.int64()), pa.array(own.size), *(pa.array(x, mask=none) for x in (*out, out[0] - out[1]))], ["doc_id", "n_words", "target_bits", "background_bits", "difference"])

    return chunks.groupBy("chunk").cogroup(answers.groupBy("chunk")).applyInArrow(score, "doc_id long, n_words long, target_bits double, background_bits double, difference double")


def mean_of(values: np.ndarray, offsets: np.ndarray) -> np.ndarray:
    """Mean of each text's values, the same whatever stands beside the text."""
    size = np.diff(offsets)
    out = np.full(len(size), np.nan)
    full = size > 0
    if full.any():
        out[full] = np.add.reduceat(values, offsets[:-1][full]) / size[full]
    return out


def query(spark, sf_dir: str) -> DataFrame:
    return scores(table(spark, sf_dir, "documents"), table(spark, sf_dir, "labels"))
