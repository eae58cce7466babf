"""Sampled SentencePiece segmentations, by forward filtering and backward sampling.

The lattice of a text has an edge for each piece at each place where its
characters stand.  Going forward, the log-sum of all paths to each place is
filtered; going backward from the end, each step samples an edge in proportion
to the paths through it.  Random numbers are hashes of a seed, the row's key,
the unit's place in the text and the step, so a row always gets the same
segmentation, however rows are batched or retried.

A piece may have spaces before its letters, or be a run of spaces, but none
behind a letter.  So texts are cut between a letter and a space into units, a
run of spaces staying with the letters behind it, and a unit that occurs often
is filtered once per slice; every occurrence is sampled on its own.  Only for a
model with pieces that cross such a place a text is one unit.  Very long units
are filtered edge by edge, so that their cost follows their length.

Pieces of a unigram model weigh what their scores say.  A byte-pair model has
ranks for scores; there the piece of rank r weighs 1 / (r + 1).  Characters
without a piece become byte pieces, and so does U+2581, which stands for a
space in pieces; hence decoding restores every text.  An empty or null text
has no pieces.  A null key counts as 0.  Repeated rows get equal pieces, rows
with equal texts and other keys need not.  An empty table gives an empty
result.  Columns of the input that are named like a result are replaced by it.
"""

from __future__ import annotations

import math
import re
import sys
import types
import zlib
from collections import Counter
from collections.abc import Iterator

import numpy as np
import pyarrow as pa
import pyarrow.compute as pc
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from gridpulse.llm.text import mix, numbered, slices, small_batches, table, widened, with_results

SPACE = "▁"
SLICE = 3 << 18
#: Characters from which on a unit counts as very long.
LONG = 256
#: Letters, by how often pieces have them, whose trie children have a table.
COMMON = 128


def model_path(name: str = "piece_bpe_32k.model") -> str:
    from gridpulse import _tokenizer_assets

    return _tokenizer_assets.path(name)


class Pieces:
    """The pieces of a model with their weights, as a trie over characters."""

    def __init__(self, path: str, temperature: float = 1.0):
        import sentencepiece

        model = sentencepiece.SentencePieceProcessor(model_file=path)
        n = model.get_piece_size()
        texts = [model.id_to_piece(i) for i in range(n)]
        score = np.array([model.get_score(i) for i in range(n)])
        self.byte_id = np.full(256, -1, np.int64)
        normal = []
        for i, text in enumerate(texts):
            if model.is_byte(i):
                self.byte_id[int(text[1:-1], 16)] = i
            elif not (model.is_control(i) or model.is_unknown(i) or model.is_unused(i) or (len(text) > 1 and text.strip(SPACE) and score[i] <= -1e8)):
                normal.append(i)
        if (self.byte_id < 0).any():
            raise ValueError("the model has no byte pieces, so texts could not be restored")
        own = np.maximum(score[normal], min(x for x in score[normal] if x > -1e8))
        ranked = len(own) > 1 and bool(np.all(own == np.round(own))) and float(own.max()) - float(own.min()) >= len(own) / 2
        log_weight = -np.log1p(own.max() - own) if ranked else own
        self.log_weight = np.full(n, -np.inf)
        self.log_weight[normal] = log_weight / temperature
        self.byte_weight = (float(log_weight.min()) - 5.0) / temperature
        self.size = n
        self.longest = max(len(texts[i]) for i in normal)
        self.crossing = any(SPACE in texts[i].lstrip(SPACE) for i in normal)

        letters = [c for c, _ in Counter(c for i in normal for c in texts[i]).most_common()]
        self.letters = len(letters) + 1
        self.letter = np.zeros(0x110000, np.int32)  # 0: in no piece
        self.letter[[ord(c) for c in letters]] = np.arange(1, len(letters) + 1)
        self.space = int(self.letter[ord(SPACE)])
        self.letter[ord(SPACE)] = 0  # inside a text it is not a space
        self.letter[ord(" ")] = self.space
        code = {c: k for k, c in enumerate(letters, 1)}
        children: dict[int, int] = {}
        ends = {}
        nodes = 1
        for i in normal:
            at = 0
            for c in texts[i]:
                key = at * self.letters + code[c]
                if key not in children:
                    children[key] = nodes
                    nodes += 1
                at = children[key]
            ends[at] = i
        self.keys = np.array(sorted(children), np.int64)
        self.child = np.array([children[k] for k in self.keys.tolist()], np.int64)
        # children by common letters are found by place, the rest by search
        self.near = np.full((nodes, COMMON), -1, np.int32)
        parent, letter = np.divmod(self.keys, self.letters)
        low = letter < COMMON
        self.near[parent[low], letter[low]] = self.child[low]
        self.end = np.full(nodes, -1, np.int64)
        self.end[list(ends)] = list(ends.values())

        raw = [bytes([int(t[1:-1], 16)]) if model.is_byte(i) else b"" if model.is_control(i) or model.is_unknown(i) else t.replace(SPACE, " ").encode() for i, t in enumerate(texts)]
        self.raw_size = np.array([len(b) for b in raw], np.int64)
        self.raw_start = np.cumsum(self.raw_size) - self.raw_size
        self.raw = np.frombuffer(b"".join(raw), np.uint8)

    def step(self, node: np.ndarray, letter: np.ndarray) -> np.ndarray:
        """The child of each node by a letter, or -1."""
        common = letter < COMMON
        found = self.near[node, np.where(common, letter, 0)]
        rest = np.flatnonzero(~common)
        if len(rest):
            key = node[rest] * self.letters + letter[rest]
            at = np.minimum(np.searchsorted(self.keys, key), len(self.keys) - 1)
            found[rest] = np.where(self.keys[at] == key, self.child[at], -1)
        return found


class Lattice:
    """The filtered lattices of some units; each begins with a space that is not in its text."""

    def __init__(self, pieces: Pieces, units: list[str]):
        self.pieces = pieces
        lengths = np.array([len(u) for u in units], np.int64) + 1
        self.base = np.cumsum(lengths + 1) - (lengths + 1)  # node before the first character
        self.last = self.base + lengths
        n = int(lengths.sum() + len(units))
        points = np.frombuffer("".join(units).encode("utf-32-le"), np.uint32)
        # per node, the character before it
        self.depth = np.arange(n) - np.repeat(self.base, lengths + 1)
        self.point = np.zeros(n, np.int64)
        self.point[self.depth > 1] = points
        self.point[self.depth == 1] = ord(" ")
        letter = pieces.letter[self.point]
        letter[self.depth == 1] = pieces.space
        letter[self.depth == 0] = 0
        most = min(pieces.longest, int(lengths.max()) if len(lengths) else 1)
        at = np.flatnonzero(self.depth > 0)
        state = np.zeros(len(at), np.int32)
        end = np.repeat(self.last, lengths + 1)
        edges = []
        for k in range(most):
            state = pieces.step(state, letter[at + k])
            live = state >= 0
            at, state = at[live], state[live]
            found = pieces.end[state]
            real = found >= 0
            edges.append((at[real] + k, found[real]))
            live = at + k < end[at]
            at, state = at[live], state[live]
            if not len(at):
                break
        most = max([k for k, (node, _) in enumerate(edges) if len(node)], default=0) + 1
        self.piece = np.full((n, most), -1, np.int32)
        weight = np.full((n, most), -np.inf, np.float32)
        for k, (node, found) in enumerate(edges[:most]):
            self.piece[node, k] = found
            weight[node, k] = pieces.log_weight[found]
        self.long = np.flatnonzero(lengths > LONG)
        self.lengths = lengths
        bare = np.flatnonzero((self.piece[:, 0] < 0) & (self.depth > 0))
        point = self.point[bare]
        self.piece[bare, 0] = pieces.size + point
        weight[bare, 0] = pieces.byte_weight * (1 + (point > 0x7F) + (point > 0x7FF) + (point > 0xFFFF))
        self._filter(weight)

    def _filter(self, weight: np.ndarray) -> None:
        """``cumulative``: for each node, the share of paths whose last piece has up to 1, 2, ... characters."""
        n, most = weight.shape
        total = np.zeros(n)
        self.cumulative = np.zeros((n, most), np.float32)
        for unit in self.long.tolist():
            a = int(self.base[unit])
            self._filter_long(a, a + int(self.lengths[unit]) + 1, weight)
        short = np.repeat(self.lengths <= LONG, self.lengths + 1)
        order = np.flatnonzero(short)
        order = order[np.argsort(self.depth[order], kind="stable")]
        cuts = np.searchsorted(self.depth[order], np.arange(1, int(self.depth[order].max()) + 2 if len(order) else 1))
        back = np.arange(1, most + 1)
        for d, (a, b) in enumerate(zip(cuts, cuts[1:]), 1):
            node = order[a:b]
            k = min(d, most)
            x = total[node[:, None] - back[None, :k]] + weight[node, :k]
            top = x.max(1)
            e = np.exp((x - top[:, None]).astype(np.float32))
            c = np.cumsum(e, 1)
            total[node] = top + np.log(c[:, -1])
            self.cumulative[node, :k] = c / c[:, -1:]
            self.cumulative[node, k:] = 1
            self.cumulative[node, k - 1] = 1

    def _filter_long(self, first: int, stop: int, weight: np.ndarray) -> None:
        """As ``_filter`` for the nodes of one unit, one after the other over the edges that there are."""
        own = weight[first:stop]
        node, back = np.nonzero(np.isfinite(own))
        edges = list(zip(node.tolist(), back.tolist(), own[node, back].tolist()))
        total, share, at = [0.0] * (stop - first), [], 0
        for d in range(1, stop - first):
            until = at
            while until < len(edges) and edges[until][0] == d:
                until += 1
            xs = [total[d - 1 - k] + w for _, k, w in edges[at:until]]
            top = max(xs)
            es = [math.exp(x - top) for x in xs]
            whole = math.fsum(es)
            total[d] = top + math.log(whole)
            share += [e / whole for e in es]
            at = until
        dense = np.zeros(own.shape)
        dense[node, back] = share
        self.cumulative[first:stop] = np.cumsum(dense, 1)
        last = np.zeros(stop - first, np.int64)
        np.maximum.at(last, node, back)
        self.cumulative[first:stop][np.arange(own.shape[1])[None, :] >= last[:, None]] = 1

    def sample(self, unit: np.ndarray, seed: np.ndarray) -> tuple[np.ndarray, np.ndarray]:
        """Piece numbers of all occurrences in a row, and how many each has.

        Numbers from ``size`` on stand for the bytes of a character.
        """
        node, live, steps = self.last[unit], np.arange(len(unit)), []
        step = 0
        while len(live):
            with np.errstate(over="ignore"):
                u = (mix(seed[live] + np.uint64(step) * np.uint64(0xD1B54A32D192ED03)) >> np.uint64(11)).astype(np.float64) * 2.0**-53
            k = (self.cumulative[node] <= u[:, None].astype(np.float32)).sum(1)
            k = np.minimum(k, self.cumulative.shape[1] - 1)
            # rounding may point past the last edge; the longest real one below is meant
            while (gone := self.piece[node, k] < 0).any():
                k = np.where(gone, k - 1, k)
            steps.append((live, self.piece[node, k]))
            node = node - k - 1
            more = node > self.base[unit[live]]
            node, live, step = node[more], live[more], step + 1
        count = np.zeros(len(unit), np.int64)
        for live, _ in steps:
            count[live] += 1
        ends = np.cumsum(count)
        out = np.zeros(int(ends[-1]) if len(ends) else 0, np.int64)
        for s, (live, piece) in enumerate(steps):
            out[ends[live] - 1 - s] = piece
        return out, count


UNIT = re.compile(r" +[^ ]*")


def units(pieces: Pieces, texts: pa.Array) -> tuple[pa.Array, np.ndarray]:
    """The units of all texts in a row, each without its first space, and the n + 1 offsets of the texts."""
    if pieces.crossing:
        return texts, np.arange(len(texts) + 1)
    cut = pc.split_pattern(texts, " ")
    offsets = cut.offsets.to_numpy(zero_copy_only=False).astype(np.int64)
    flat = cut.values
    # where spaces stand together, or first of all, they belong to what follows
    odd = pc.match_substring_regex(texts, "  |^ ").to_numpy(zero_copy_only=False)
    if not odd.any():
        return flat, offsets
    parts, size, done = [], np.diff(offsets), 0
    for k in np.flatnonzero(odd).tolist():
        own = [u[1:] for u in UNIT.findall(" " + texts[k].as_py())]
        parts += [flat.slice(offsets[done], offsets[k] - offsets[done]), pa.array(own, flat.type)]
        size[k], done = len(own), k + 1
    parts.append(flat.slice(offsets[done], offsets[-1] - offsets[done]))
    return pa.concat_arrays(parts), np.concatenate(([0], np.cumsum(size)))


def encode(pieces: Pieces, texts: pa.Array, keys: np.ndarray, seed: int = 0) -> tuple[np.ndarray, np.ndarray]:
    """Piece ids of all texts in a row and the n + 1 offsets of the texts."""
    texts = pc.fill_null(pc.cast(texts, pa.large_string()), "")
    blank = pc.equal(texts, "").to_numpy(zero_copy_only=False)
    flat, offsets = units(pieces, texts)
    coded = flat.dictionary_encode()
    codes = coded.indices.to_numpy(zero_copy_only=False).astype(np.int64)
    sizes = np.diff(offsets)
    text = np.repeat(np.arange(len(sizes)), sizes)
    within = np.arange(len(codes)) - offsets[:-1][text]
    real = ~blank[text]
    codes, text, within = codes[real], text[real], within[real]
    if not len(codes):
        return np.zeros(0, np.int64), np.zeros(len(sizes) + 1, np.int64)
    with np.errstate(over="ignore"):
        row = mix(keys.astype(np.uint64) ^ mix(np.array([seed], np.uint64)))
        seeds = mix(row[text] + within.astype(np.uint64) * np.uint64(0x9E3779B97F4A7C15))
    numbers, count = Lattice(pieces, coded.dictionary.to_pylist()).sample(codes, seeds)
    per = np.bincount(text, count, minlength=len(sizes)).astype(np.int64)
    odd = np.flatnonzero(numbers >= pieces.size)
    if len(odd):
        spelled = [chr(x).encode() for x in (numbers[odd] - pieces.size).tolist()]
        size = np.ones(len(numbers), np.int64)
        size[odd] = [len(b) for b in spelled]
        ends = np.cumsum(size)
        piece_text = np.repeat(np.arange(len(sizes)), per)
        out = np.repeat(numbers, size)
        at = np.repeat(ends[odd] - size[odd], size[odd]) + np.concatenate([np.arange(len(b)) for b in spelled])
        out[at] = pieces.byte_id[np.frombuffer(b"".join(spelled), np.uint8)]
        per = np.bincount(piece_text, size, minlength=len(sizes)).astype(np.int64)
        numbers = out
    return numbers, np.concatenate(([0], np.cumsum(per)))


def decode(pieces: Pieces, ids: np.ndarray, offsets: np.ndarray) -> list[bytes]:
    """The texts in UTF-8; the space before the first unit goes."""
    size = pieces.raw_size[ids]
    ends = np.cumsum(size)
    total = int(ends[-1]) if len(ends) else 0
    raw = pieces.raw[np.repeat(pieces.raw_start[ids] - (ends - size), size) + np.arange(total)].tobytes()
    cut = np.concatenate(([0], ends))[offsets].tolist()
    return [raw[a + 1 : b] for a, b in zip(cut, cut[1:])]


def pieces_of(path: str, temperature: float) -> Pieces:
    """The pieces in this worker process, read once.

    Functions of this package travel by value, so a global of this module would
    be a new one in each task; a module of the worker's own lasts.
    """
    kept = sys.modules.setdefault("_gridpulse_pieces", types.ModuleType("_gridpulse_pieces")).__dict__
    key = f"{path}|{temperature}"
    if key not in kept:
        kept[key] = Pieces(path, temperature)
    return kept[key]


def carried(docs: DataFrame, path: str, key: str, text: str, seed: int, temperature: float, keep_ids: bool) -> tuple[DataFrame, list[str]]:
    """The columns of ``docs`` by number and the results, and their names."""
    small_batches(docs.sparkSession)
    if key == text:
        raise ValueError("key and text are one column")
    rows, (own_key, own_text) = numbered(docs, key, text)
    more = "piece_ids array<int>, " * keep_ids + "n_pieces long, ids_crc32 long, lossless boolean"
    names = [x.split()[0] for x in more.split(", ")]

    def scan(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        pieces = pieces_of(path, temperature)
        for piece in slices(batches, own_text, SLICE):
            keys = pc.fill_null(pc.cast(piece.column(own_key), pa.int64()), 0).to_numpy(zero_copy_only=False).astype(np.int64)
            ids, offsets = encode(pieces, piece.column(own_text), keys, seed)
            back = decode(pieces, ids, offsets)
            same = [x == (t.encode() if t else b"") for x, t in zip(back, piece.column(own_text).to_pylist())]
            raw = memoryview(ids.astype("<i4").tobytes())
            crc = [zlib.crc32(raw[4 * a : 4 * b]) for a, b in zip(offsets[:-1].tolist(), offsets[1:].tolist())]
            own = [pa.ListArray.from_arrays(pa.array(offsets.astype(np.int32)), pa.array(ids.astype(np.int32)))] if keep_ids else []
            yield pa.RecordBatch.from_arrays([*piece.columns, *own, pa.array(np.diff(offsets)), pa.array(crc, pa.int64()), pa.array(same)], [*piece.schema.names, *names])

    return rows.mapInArrow(scan, widened(rows, more)), names


def segmented(docs: DataFrame, path: str, key: str = "doc_id", text: str = "text", seed: int = 0, temperature: float = 1.0, keep_ids: bool = True) -> DataFrame:
    """``docs`` with ``piece_ids`` (if wanted), ``n_pieces``, ``ids_crc32`` and ``lossless``.

    Ids are little-endian 4-byte integers in the checksum.  Decoding is done
    from the ids, and ``lossless`` tells whether it gives the text back.
    """
    rows, names = carried(docs, path, key, text, seed, temperature, keep_ids)
    return with_results(rows, docs.columns, names)


def query(spark, sf_dir: str) -> DataFrame:
    return segmented(table(spark, sf_dir, "documents").select("doc_id", "text"), model_path(), keep_ids=False).select("doc_id", "n_pieces", "ids_crc32", "lossless")


def stage(spark, docs: DataFrame, sf_dir: str) -> DataFrame:
    """Every document with its piece ids, the training-ready form: ``piece_ids``, ``n_pieces`` and ``lossless`` besides its columns."""
    rows, _ = carried(docs, model_path(), "doc_id", "text", 0, 1.0, True)
    return with_results(rows.drop("ids_crc32"), docs.columns, ["piece_ids", "n_pieces", "lossless"])
