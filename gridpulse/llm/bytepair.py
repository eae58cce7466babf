"""Byte-level BPE ids of many texts at a time, with the tokenizers library.

The vocabulary splits a text before it merges bytes, and a single space
between two other characters that are no white space always starts a new
part, whatever stands around it.  So a text may be cut there, equal pieces
need to be encoded once, and the ids of the text are those of its pieces.
Texts with other white space next to a space, or with a special token's
string, are encoded as they are.
"""

from __future__ import annotations

import os
import sys
import types
from itertools import repeat

import numpy as np
import pyarrow as pa
import pyarrow.compute as pc

#: Fixed: characters that any of the libraries at hand takes for white space, besides the space itself.
OTHER_SPACE = "\t\n\x0b\x0c\r\x1c\x1d\x1e\x1f\x85\xa0  -     　"
#: Bytes of text to encode at a time; fewer pieces are looked up when more of them are equal.
SLICE = 8 << 20
#: Pieces to encode in one call, whose answer is bulky.
AT_ONCE = 30_000
#: Pieces that a worker remembers; then it starts afresh.
REMEMBERED = 1_500_000


def vocabulary(name: str = "byte_bpe_50k.json") -> str:
    from gridpulse import _tokenizer_assets

    return _tokenizer_assets.path(name)


class Encoder:
    def __init__(self, path: str, special_as_text: bool = False):
        os.environ.setdefault("TOKENIZERS_PARALLELISM", "false")
        from tokenizers import Tokenizer

        self.tokenizer = Tokenizer.from_file(path)
        self.tokenizer.encode_special_tokens = special_as_text
        special = [t.content for t in self.tokenizer.get_added_tokens_decoder().values()]
        odd = [rf" [ {OTHER_SPACE}]|[{OTHER_SPACE}] |^ | $", *map(_quoted, special)]
        self.odd = "|".join(odd)
        size = self.tokenizer.get_vocab_size()
        self.opens = np.array([(self.tokenizer.id_to_token(i) or "").startswith("Ġ") for i in range(size)])
        self._forget()

    def _forget(self) -> None:
        self.known: dict[str, int] = {}
        self.ids = np.zeros(1 << 16, np.int32)
        self.start = np.zeros(1 << 14, np.int32)
        self.size = np.zeros(1 << 14, np.int32)
        self.used = 0
        self.seen = np.zeros(1 << 24, bool)  # by hash; only pieces that come again are worth remembering
        self._place(np.zeros(0, np.int32), np.zeros(1, np.int64), np.zeros(1, np.int64))
        self.known[""] = 0

    def _at_once(self, pieces: list[str]) -> tuple[np.ndarray, np.ndarray]:
        """The ids of pieces, each with a space before it, in a row, and how many each has; they are encoded as one text."""
        ids, sizes = [np.zeros(0, np.int32)], [np.zeros(0, np.int64)]
        for k in range(0, len(pieces), AT_ONCE):
            part = pieces[k : k + AT_ONCE]
            got = np.array(self.tokenizer.encode_batch_fast([" " + " ".join(part)], add_special_tokens=False)[0].ids, np.int32)
            first = np.flatnonzero(self.opens[got])
            assert len(first) == len(part)
            ids.append(got)
            sizes.append(np.diff(np.append(first, len(got))))
        return np.concatenate(ids), np.concatenate(sizes)

    def _learn(self, pieces: list[str], keep: np.ndarray) -> np.ndarray:
        """Numbers of pieces that are not known; those to ``keep`` are remembered, the rest until the next call."""
        ids, size = self._at_once(pieces)
        first = np.cumsum(size) - size
        order = np.concatenate((np.flatnonzero(keep), np.flatnonzero(~keep)))
        kept = int(keep.sum())
        # the kept ones come first, so that what is forgotten lies behind them
        of = np.repeat(first[order] - (np.cumsum(size[order]) - size[order]), size[order]) + np.arange(len(ids))
        n, used = len(self.known), self.used
        self._place(ids[of], np.cumsum(size[order]) - size[order], size[order])
        self.known.update(zip([pieces[k] for k in order[:kept].tolist()], range(n, n + kept)))
        self.used = used + int(size[order[:kept]].sum())
        number = np.empty(len(pieces), np.int64)
        number[order] = np.arange(n, n + len(pieces))
        return number

    def _place(self, ids: np.ndarray, first: np.ndarray, size: np.ndarray) -> None:
        """Put pieces behind those that are known."""
        n, m = len(self.known), len(first)
        while self.used + len(ids) > len(self.ids):
            self.ids = np.concatenate((self.ids, np.zeros_like(self.ids)))
        while n + m > len(self.start):
            self.start, self.size = (np.concatenate((x, np.zeros_like(x))) for x in (self.start, self.size))
        self.ids[self.used : self.used + len(ids)] = ids
        self.start[n : n + m] = first + self.used
        self.size[n : n + m] = size

    def encode(self, texts: pa.Array) -> tuple[np.ndarray, np.ndarray]:
        """The ids of all texts in a row and the n + 1 offsets of the texts; null is empty."""
        texts = pc.fill_null(pc.cast(texts, pa.large_string()), "")
        odd = pc.match_substring_regex(texts, self.odd).to_numpy(zero_copy_only=False)
        if not odd.any():
            return self._plain(texts)
        ids, sizes = [], np.zeros(len(texts), np.int64)
        plain_ids, plain = self._plain(texts.filter(pa.array(~odd)))
        sizes[~odd] = np.diff(plain)
        own = [np.array(e.ids, np.int32) for e in self.tokenizer.encode_batch_fast(texts.filter(pa.array(odd)).to_pylist(), add_special_tokens=False)]
        sizes[odd] = [len(x) for x in own]
        offsets = np.concatenate(([0], np.cumsum(sizes)))
        out = np.zeros(offsets[-1], np.int32)
        mine = np.repeat(~odd, sizes)
        out[mine] = plain_ids
        out[~mine] = np.concatenate([*own, np.zeros(0, np.int32)])
        return out, offsets

    def _plain(self, texts: pa.Array) -> tuple[np.ndarray, np.ndarray]:
        if len(self.known) > REMEMBERED:
            self._forget()
        cut = pc.split_pattern(texts, " ")
        offsets = cut.offsets.to_numpy(zero_copy_only=False).astype(np.int64)
        coded = cut.values.dictionary_encode()
        codes, names = coded.indices.to_numpy(zero_copy_only=False), coded.dictionary.to_pylist()
        known = self.known
        number = np.fromiter(map(known.get, names, repeat(-1)), np.int64, len(names))
        fresh = np.flatnonzero(number < 0)
        pieces = [names[k] for k in fresh.tolist()]
        spot = np.fromiter(map(hash, pieces), np.int64, len(pieces)) & (len(self.seen) - 1)
        # the first piece of a text has no space before it
        first = offsets[:-1]
        heads = self.tokenizer.encode_batch_fast([names[c] for c in codes[first].tolist()], add_special_tokens=False)
        number[fresh] = self._learn(pieces, self.seen[spot])
        self.seen[spot] = True
        start, size = self.start[number][codes], self.size[number][codes]
        own = [np.array(e.ids, np.int32) for e in heads]
        lengths = np.array([len(x) for x in own], np.int32)
        at = self.used + int(self.size[number[fresh]].sum())  # behind all that this slice needs
        extra = np.concatenate([*own, np.zeros(0, np.int32)])
        while at + len(extra) > len(self.ids):
            self.ids = np.concatenate((self.ids, np.zeros_like(self.ids)))
        self.ids[at : at + len(extra)] = extra
        start[first], size[first] = at + np.cumsum(lengths) - lengths, lengths
        ends = np.cumsum(size, dtype=np.int64)
        total = int(ends[-1]) if len(ends) else 0
        kind = np.int32 if total + len(self.ids) < 1 << 31 else np.int64  # half the memory to move
        place = np.repeat((start - (ends - size)).astype(kind), size)
        place += np.arange(total, dtype=kind)
        return self.ids[place], np.concatenate(([0], ends))[offsets]


def encoder(path: str, special_as_text: bool = False) -> Encoder:
    """The encoder of this worker process, which keeps what earlier tasks have encoded.

    Functions of this package travel by value, so a global of this module would
    be a new one in each task; a module of the worker's own lasts.
    """
    kept = sys.modules.setdefault("_gridpulse_encoders", types.ModuleType("_gridpulse_encoders")).__dict__
    key = f"{path}|{special_as_text}"
    if key not in kept:
        kept[key] = Encoder(path, special_as_text)
    return kept[key]


def _quoted(text: str) -> str:
    return "".join("\\" + c if not c.isalnum() and ord(c) < 128 else c for c in text)
