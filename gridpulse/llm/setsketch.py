"""Near-duplicate documents by SetSketch registers.

A document is the set of its word shingles.  Register i of a sketch belongs to
an exponential variate for each shingle; the register keeps the smallest, as
the truncated logarithm ``floor(1 - log_b x)`` between 0 and q + 1.  Registers
of a union are the larger of both, so sketches merge; equal registers are the
more likely the more two sets have in common, so bands of registers are keys
of candidate buckets.

1. Documents with equal sets form a class, which one document represents.
2. Every pair of a small bucket is a candidate.  In a larger one each member
   is paired with a few hubs, by a different order in each bucket.
3. The order of two sketches' registers gives the likelihood of their
   similarity, which is maximised jointly; clearly dissimilar candidates go.
4. The rest are verified on full sets, and links make components.
5. Where members of a larger bucket still are in several components, those
   outside the bucket's main one are paired with more hubs, of that one.  What
   is left outside is joined exactly with the members of all such buckets: shingles in order of rarity, only the first ones of a set
   being looked up, and only where place and size leave room for a link.

Nothing here gathers a bucket in one task or emits all pairs of a group.
"""

from __future__ import annotations

import hashlib
import math
from collections.abc import Iterator
from dataclasses import dataclass

import numpy as np
import pyarrow as pa
from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

from gridpulse.llm.components import components
from gridpulse.llm.scratch import written
from gridpulse.llm.text import as_before, gram_hashes, hashes, mix, numbered, slices, small_batches, table, words


@dataclass(frozen=True)
class Sketching:
    shingle_words: int = 5
    percent: int = 80  # least similarity of a link, 100 * intersection / union
    bands: int = 24
    rows: int = 4  # registers of a band
    base: float = 1.001
    rate: float = 20.0
    q: int = 65_534
    slack: float = 0.2  # about five standard deviations of the estimate
    small_bucket: int = 6
    hubs: int = 1
    more_hubs: int = 2  # of a bucket's main component, for members outside of it

    @property
    def registers(self) -> int:
        return self.bands * self.rows


#: Broadcast at most so many ids; more are joined by a shuffle.
MAX_BROADCAST_IDS = 500_000


def shingle_sets(texts: pa.Array, n: int) -> list[np.ndarray]:
    """Sorted distinct shingle hashes of each text; a shorter text is one shingle, an empty one none."""
    names, codes, offsets = words(texts, lower=True)
    word = hashes(names)[codes]
    found = []
    for a, b in zip(offsets[:-1].tolist(), offsets[1:].tolist()):
        size = min(n, b - a)
        found.append(np.unique(gram_hashes(word[a:b], size) ^ np.uint64(size)) if size else np.zeros(0, np.uint64))
    return found


def multipliers(m: int) -> tuple[np.ndarray, np.ndarray]:
    seed = mix(np.arange(1, 2 * m + 1, dtype=np.uint64) * np.uint64(0x9E3779B97F4A7C15))
    return seed[:m] | np.uint64(1), seed[m:]


def sketch(elements: np.ndarray, how: Sketching) -> np.ndarray:
    """The registers of a set, as unsigned 16-bit integers."""
    mul, add = multipliers(how.registers)
    least = np.full(how.registers, np.iinfo(np.uint64).max, np.uint64)
    with np.errstate(over="ignore"):
        for i in range(0, len(elements), 2048):
            x = elements[None, i : i + 2048] * mul[:, None] + add[:, None]
            x ^= x >> np.uint64(32)
            x *= np.uint64(0xD6E8FEB86659FD93)
            np.minimum(least, x.min(axis=1), out=least)
    return registers(least, how)


def registers(least: np.ndarray, how: Sketching) -> np.ndarray:
    """Truncated logarithms of the smallest exponential variates, from the smallest hashes."""
    x = -np.log1p(-(least.astype(np.float64) + 0.5) / 2.0**64) / how.rate
    return np.clip(np.floor(1 - np.log(np.maximum(x, 1e-300)) / np.log(how.base)), 0, how.q + 1).astype(np.uint16)


def merged(a: np.ndarray, b: np.ndarray) -> np.ndarray:
    """The sketch of the union."""
    return np.maximum(a, b)


def similarity(greater: np.ndarray, less: np.ndarray, equal: np.ndarray, n_a: np.ndarray, n_b: np.ndarray, base: float) -> np.ndarray:
    """Most likely similarity, from how many registers of a are greater than, less than and equal to those of b."""
    u, v = n_a / (n_a + n_b), n_b / (n_a + n_b)

    def p(x: np.ndarray) -> np.ndarray:
        return -np.log1p(-np.clip(x, 0, 1) * (base - 1) / base) / np.log(base)

    def likelihood(j: np.ndarray) -> np.ndarray:
        up, down = np.maximum(p(u - v * j), 1e-12), np.maximum(p(v - u * j), 1e-12)
        return greater * np.log(up) + less * np.log(down) + equal * np.log(np.maximum(1 - up - down, 1e-12))

    low, high = np.zeros_like(u), np.minimum(u / v, v / u)
    for _ in range(30):  # the likelihood has one peak
        third = (high - low) / 3
        left = likelihood(low + third) < likelihood(high - third)
        low, high = np.where(left, low + third, low), np.where(left, high, high - third)
    return (low + high) / 2


def sketches(docs: DataFrame, how: Sketching, doc_id: str = "doc_id", text: str = "text") -> DataFrame:
    """``doc_id, n_shingles, same, sketch``; equal sets have equal ``same``, empty ones null."""
    small_batches(docs.sparkSession)

    def scan(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for piece in slices(batches, "text"):
            sets = shingle_sets(piece.column("text"), how.shingle_words)
            yield pa.RecordBatch.from_arrays(
                [
                    piece.column("doc_id"),
                    pa.array([len(s) for s in sets], pa.int64()),
                    pa.array([digest(s) for s in sets], pa.binary()),
                    pa.array([sketch(s, how).tobytes() if len(s) else None for s in sets], pa.binary()),
                ],
                ["doc_id", "n_shingles", "same", "sketch"],
            )

    return docs.select(F.col(doc_id).cast("long").alias("doc_id"), F.col(text).alias("text")).mapInArrow(scan, "doc_id long, n_shingles long, same binary, sketch binary")


def digest(elements: np.ndarray) -> bytes | None:
    """What equal sets have in common; nothing for empty ones."""
    return hashlib.blake2b(elements.tobytes(), digest_size=16).digest() if len(elements) else None


def full_sets(docs: DataFrame, how: Sketching) -> DataFrame:
    """``rep, set`` of rows ``doc_id, same, text`` whose text has the set of ``same``, each id once in a task."""
    small_batches(docs.sparkSession)

    def scan(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        seen = set()
        for piece in slices(batches, "text"):
            found = []
            for rep, same, own in zip(piece.column("doc_id").to_pylist(), piece.column("same").to_pylist(), shingle_sets(piece.column("text"), how.shingle_words)):
                if rep not in seen and digest(own) == same:
                    seen.add(rep)
                    found.append((rep, own))
            offsets = np.concatenate(([0], np.cumsum([len(s) for _, s in found]))).astype(np.int32)
            flat = pa.array(np.concatenate([*(s for _, s in found), np.zeros(0, np.uint64)]).view(np.int64))
            yield pa.RecordBatch.from_arrays([pa.array([r for r, _ in found], pa.int64()), pa.ListArray.from_arrays(pa.array(offsets), flat)], ["rep", "set"])

    return docs.select("doc_id", "same", "text").mapInArrow(scan, "rep long, set array<long>")


def buckets(classes: DataFrame, how: Sketching) -> tuple[DataFrame, DataFrame]:
    """Members of buckets with two classes or more, and how many each bucket has."""
    width = 2 * how.rows
    keys = F.array(*[F.xxhash64(F.lit(i), F.substring("sketch", width * i + 1, width)) for i in range(how.bands)])
    rows = classes.select("rep", F.explode(keys).alias("key"))
    # an order that all buckets share makes them agree on hubs, so that few pairs come up; the other orders are each bucket's own
    order = [F.xxhash64("rep"), *(F.xxhash64(F.lit(k), "key", "rep") for k in range(1, how.hubs))]
    hubs = [F.min(F.struct(o, "rep"))["rep"].alias(f"hub{k}") for k, o in enumerate(order)]
    shared = written(rows.groupBy("key").agg(F.count("*").alias("n"), *hubs).where("n > 1"), "buckets")
    return written(rows.join(shared, "key"), "members"), shared


def candidates(members: DataFrame, how: Sketching) -> DataFrame:
    """Distinct pairs a < b of classes to look at first."""
    small = members.where(F.col("n") <= how.small_bucket).select("key", "rep")
    pairs = small.join(small.withColumnRenamed("rep", "other"), "key").where("rep < other").select(F.col("rep").alias("a"), F.col("other").alias("b"))
    large = members.where(F.col("n") > how.small_bucket).select("rep", F.explode(F.array(*[f"hub{k}" for k in range(how.hubs)])).alias("hub")).where("rep <> hub")
    return pairs.unionByName(large.select(F.least("rep", "hub").alias("a"), F.greatest("rep", "hub").alias("b"))).distinct()


def likely(pairs: DataFrame, classes: DataFrame, how: Sketching) -> DataFrame:
    """``a, b, j``: pairs whose sketches do not rule a link out, and their estimated similarity."""

    def scan(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for b in batches:
            if b.num_rows:
                x, y = (np.frombuffer(b"".join(b.column(c).to_pylist()), np.uint16).reshape(b.num_rows, -1) for c in ("sa", "sb"))
                greater, less = (x > y).sum(1), (x < y).sum(1)
                n_a, n_b = (b.column(c).to_numpy().astype(np.float64) for c in ("na", "nb"))
                j = similarity(greater, less, how.registers - greater - less, n_a, n_b, how.base)
                found = pa.RecordBatch.from_arrays([b.column("a"), b.column("b"), pa.array(j)], ["a", "b", "j"])
                yield found.filter(pa.array(j >= how.percent / 100 - how.slack))

    side = lambda c: classes.select(F.col("rep").alias(c), F.col("n_shingles").alias(f"n{c}"), F.col("sketch").alias(f"s{c}"))
    joined = pairs.join(side("a"), "a").join(side("b"), "b").where(100 * F.least("na", "nb") >= how.percent * F.greatest("na", "nb"))
    return joined.select("a", "b", "na", "nb", "sa", "sb").mapInArrow(scan, "a long, b long, j double")


def confirmed(pairs: DataFrame, sets: DataFrame, how: Sketching) -> DataFrame:
    """Pairs that are links by their full sets."""
    both = pairs.join(sets.select(F.col("rep").alias("a"), F.col("set").alias("x")), "a").join(sets.select(F.col("rep").alias("b"), F.col("set").alias("y")), "b")
    shared = F.size(F.array_intersect("x", "y"))
    return both.where(100 * shared >= how.percent * (F.size("x") + F.size("y") - shared)).select("a", "b")


#: Set sizes are in classes, each wider by this factor than the one before.
SIZE_CLASS = 1.05


def size_class(size) -> Column:
    return F.floor(F.log(size.cast("double")) / math.log(SIZE_CLASS)).cast("int")


def named(members: DataFrame, labels: DataFrame, how: Sketching) -> DataFrame:
    """``key, rep, label, main``: members of larger buckets that have several components, and the bucket's main one."""
    large = members.where(F.col("n") > how.small_bucket).select("key", "rep")
    known = written(large.join(labels, large["rep"] == labels["node"], "left").select("key", "rep", F.coalesce("component", "rep").alias("label")), "named")
    per = known.groupBy("key", "label").agg(F.count("*").alias("n"))
    open_ = per.groupBy("key").agg(F.max(F.struct("n", "label"))["label"].alias("main"), F.max("n").alias("most"), F.sum("n").alias("n")).where("most < n")
    return written(known.join(open_.select("key", "main"), "key"), "open")


def hub_pairs(found: DataFrame, how: Sketching) -> DataFrame:
    """Strays paired with members of the main component that come first in some orders, a bucket's own."""
    order = [F.xxhash64(F.lit(how.hubs + k), "key", "rep") for k in range(how.more_hubs)]
    hubs = found.where("label = main").groupBy("key").agg(F.array_distinct(F.array(*[F.min(F.struct(o, "rep"))["rep"] for o in order])).alias("hubs"))
    strays = found.where("label <> main").join(hubs, "key").select("rep", F.explode("hubs").alias("hub"))
    return strays.select(F.least("rep", "hub").alias("a"), F.greatest("rep", "hub").alias("b")).distinct()


def open_members(found: DataFrame) -> DataFrame:
    """``rep, label, stray`` of all members; strays are outside of some bucket's main component."""
    return found.groupBy("rep", "label").agg(F.max(F.col("label") != F.col("main")).alias("stray"))


def stray_pairs(found: DataFrame, sets: DataFrame, how: Sketching) -> DataFrame:
    """Distinct pairs a < b of a stray and a member of another component that can be links, by a join of rare shingles.

    A link's sets of m and n shingles share t / (1 + t) * (m + n) or more.  If
    their first common shingle, in an order that holds for all sets, stands at
    a place, at most the rest of the set from there on is shared.
    """
    t = how.percent / 100
    own = sets.join(found.select("rep"), "rep", "left_semi")
    elements = own.select("rep", F.explode("set").alias("e"))
    known = elements.groupBy("e").agg(F.count("*").alias("df"))
    ordered = elements.join(known, "e").groupBy("rep").agg(F.array_sort(F.collect_list(F.struct("df", "e"))).alias("xs"), F.count("*").alias("size"))
    first = ordered.withColumn("xs", F.slice("xs", F.lit(1), (F.col("size") - F.ceil(F.col("size") * t) + 1).cast("int")))
    posts = first.select("rep", "size", F.posexplode("xs").alias("i", "x")).where("x.df > 1").select("rep", "size", "i", F.col("x.e").alias("e"))
    posts = written(posts.join(found, "rep"), "posts")
    # a partner is no larger than what is left from the place on allows
    most = F.least(F.col("size") / t, (F.col("size") - F.col("i")) * ((1 + t) / t) - F.col("size"))
    classes = F.when(most >= F.col("size") * t, F.sequence(size_class(F.col("size") * t), size_class(most)))
    left = posts.where("stray").select("rep", "label", "size", "i", "e", F.explode(classes).alias("c"))
    right = posts.select(F.col("rep").alias("other"), F.col("label").alias("their"), F.col("size").alias("m"), F.col("i").alias("j"), "e", size_class(F.col("size")).alias("c"))
    room = F.least(F.col("size") - F.col("i"), F.col("m") - F.col("j")) >= F.ceil((F.col("size") + F.col("m")) * (t / (1 + t)) - 1e-6)
    joined = left.join(right, ["e", "c"]).where((F.col("label") != F.col("their")) & room)
    return joined.select(F.least("rep", "other").alias("a"), F.greatest("rep", "other").alias("b")).distinct()


def shared_ids(rows: DataFrame, classes: DataFrame) -> DataFrame:
    """Links between a class and the ids of its rows that have other texts, too."""
    several = rows.where("same is not null and doc_id is not null").groupBy("doc_id").agg(F.min("same").alias("x"), F.max("same").alias("y")).where("x <> y").select("doc_id")
    return rows.join(several, "doc_id").select("doc_id", "same").distinct().join(classes, "same").select(F.col("rep").alias("a"), F.col("doc_id").alias("b"))


def near_duplicates(docs: DataFrame, how: Sketching = Sketching(), doc_id: str = "doc_id", text: str = "text") -> DataFrame:
    """One row for each row of ``docs``: ``doc_id, n_shingles, class_id, component_id, kept``.

    ``class_id`` is the smallest id with an equal set, ``component_id`` the
    smallest that links reach.  Empty and null texts stand alone.  All rows of
    an id are in one component, whatever their texts.  A row without an id
    has no component of its own: it is linked with nothing, never ``kept`` and
    none else's reason to go.  An empty table gives an empty result; extra
    columns are ignored, whatever their names.
    """
    numbers, own = numbered(docs, doc_id, text)
    docs = numbers.select(F.col(own[0]).cast("long").alias("doc_id"), F.col(own[1]).alias("text"))
    rows = written(sketches(docs, how), "sketches")
    classes = written(rows.where("same is not null and doc_id is not null").groupBy("same").agg(F.min("doc_id").alias("rep"), F.max("n_shingles").alias("n_shingles"), F.max("sketch").alias("sketch")), "classes")
    members, _ = buckets(classes, how)
    pairs = written(likely(candidates(members, how), classes, how), "pairs")
    large = members.where(F.col("n") > how.small_bucket)
    wanted = pairs.select(F.col("a").alias("rep")).union(pairs.select("b")).union(large.select("rep")).distinct()
    ids = written(classes.join(wanted, "rep", "left_semi").select(F.col("rep").alias("doc_id"), "same"), "ids")
    few = ids.count() <= MAX_BROADCAST_IDS
    sets = written(full_sets(docs.join(F.broadcast(ids) if few else ids, "doc_id"), how), "sets")
    if sets.count() > ids.count():  # repeated rows in several tasks
        sets = written(sets.dropDuplicates(["rep"]), "sets")
    edges = written(confirmed(pairs, sets, how).unionByName(shared_ids(rows, classes)), "links")
    labels = written(components(edges), "labels")
    found = named(members, labels, how)
    if not found.isEmpty():
        more = written(confirmed(likely(hub_pairs(found, how), classes, how), sets, how), "links")
        if not more.isEmpty():
            edges = edges.unionByName(more)
            labels = written(components(edges), "labels")
            found = named(members, labels, how)
        found = written(open_members(found), "strays")
        if not found.isEmpty():
            rest = written(confirmed(stray_pairs(found, sets, how), sets, how), "links")
            if not rest.isEmpty():
                labels = written(components(edges.unionByName(rest)), "labels")
    reps = classes.select("same", "rep").join(labels, classes["rep"] == labels["node"], "left").select("same", "rep", F.coalesce("component", "rep").alias("component"))
    out = rows.select("doc_id", "n_shingles", "same").join(reps, "same", "left")
    component = F.when(F.col("doc_id").isNotNull(), F.coalesce("component", "doc_id"))
    return out.select("doc_id", "n_shingles", F.when(F.col("doc_id").isNotNull(), F.coalesce("rep", "doc_id")).alias("class_id"), component.alias("component_id"), F.coalesce(F.col("doc_id") == component, F.lit(False)).alias("kept"))


def query(spark, sf_dir: str) -> DataFrame:
    return near_duplicates(table(spark, sf_dir, "documents"), Sketching(shingle_words=4)).select("doc_id", "n_shingles", "component_id", "kept")


def stage(spark, docs: DataFrame, sf_dir: str) -> DataFrame:
    """One document of each group stays, the one with the smallest id, and so does every row without an id."""
    gone = near_duplicates(docs).where("doc_id is not null and not kept").select("doc_id").distinct()
    rows, (own,) = numbered(docs, "doc_id")
    return as_before(rows.join(gone, F.col(own).cast("long") == F.col("doc_id"), "left_anti"), docs.columns)


ORACLE = r"""
WITH RECURSIVE w AS (
  SELECT doc_id, list_filter(regexp_split_to_array(translate(coalesce(text, ''), 'ABCDEFGHIJKLMNOPQRSTUVWXYZ', 'abcdefghijklmnopqrstuvwxyz'), '[\x20\x09-\x0D]+'), lambda x: x <> '') AS ws
  FROM documents),
g AS (
  SELECT DISTINCT doc_id, CASE WHEN len(ws) < 4 THEN array_to_string(ws, ' ') ELSE array_to_string(list_slice(ws, i, i + 3), ' ') END AS s
  FROM (SELECT doc_id, ws, unnest(range(1, greatest(len(ws) - 3, 1) + 1)) AS i FROM w WHERE len(ws) > 0)),
n AS (SELECT doc_id, count(*) AS n FROM g GROUP BY doc_id),
common AS (
  SELECT x.doc_id AS a, y.doc_id AS b, count(*) AS c
  FROM g x JOIN g y ON x.s = y.s AND x.doc_id < y.doc_id GROUP BY 1, 2),
link AS (
  SELECT a, b FROM common JOIN n p ON p.doc_id = a JOIN n q ON q.doc_id = b WHERE 100 * c >= 80 * (p.n + q.n - c)),
both_ways AS (SELECT a, b FROM link UNION ALL SELECT b, a FROM link),
reach AS (
  SELECT a, b FROM both_ways UNION SELECT r.a, e.b FROM reach r JOIN both_ways e ON r.b = e.a),
low AS (SELECT a, min(b) AS b FROM reach GROUP BY a)
SELECT w.doc_id, coalesce(n.n, 0)::BIGINT AS n_shingles, least(w.doc_id, coalesce(low.b, w.doc_id)) AS component_id,
       w.doc_id = least(w.doc_id, coalesce(low.b, w.doc_id)) AS kept
FROM w LEFT JOIN n USING (doc_id) LEFT JOIN low ON low.a = w.doc_id"""
