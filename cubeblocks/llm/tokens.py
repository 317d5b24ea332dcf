"""Encoding of whole texts with public tokenizer files, a distinct piece at a time.

A text is cut before runs of ASCII white space. A byte-level vocabulary never joins a character that is not white space with white space after it, so
the pieces can be encoded on their own; texts with other kinds of space or with the string of a special token go to the library whole. Pieces are
cut and hashed (64 bits) as arrays of bytes. A worker keeps the ids of the pieces it has met in a table of a fixed size, which starts anew when full.
"""

from __future__ import annotations

import itertools
import os
import re

import numpy as np

from .common import _IS_SEP, _POS, _TABLE, mix64

#: Worker memory for known pieces and their ids; beyond it the table starts anew.
KNOWN_PIECES = 1_500_000
KNOWN_IDS = 8_000_000
_SLOT_BITS = 22

# characters that some definition of white space holds besides the six ASCII ones, and the bytes that can begin one
_OTHER_SPACE = re.compile("[\\x1c-\\x1f\\x85\\xa0\\u1680\\u180e\\u2000-\\u200f\\u2028\\u2029\\u202f\\u205f\\u2060\\u3000\\ufeff]")
_SUSPECT = np.zeros(256, bool)
_SUSPECT[[0x1C, 0x1D, 0x1E, 0x1F, 0xC2, 0xE1, 0xE2, 0xE3, 0xEF]] = True


class _Table:
    """Open addressing from 64-bit hashes to numbers, many at a time."""

    def __init__(self):
        self.keys = np.zeros(1 << _SLOT_BITS, np.uint64)
        self.values = np.full(1 << _SLOT_BITS, -1, np.int32)

    def _slots(self, h: np.ndarray) -> np.ndarray:
        return (h >> np.uint64(64 - _SLOT_BITS)).astype(np.int64)

    def find(self, h: np.ndarray) -> np.ndarray:
        slot = self._slots(h)
        value = self.values[slot]
        open_ = np.flatnonzero((value >= 0) & (self.keys[slot] != h))
        slot = slot[open_]
        while len(open_):
            slot = slot + 1 & (1 << _SLOT_BITS) - 1
            value[open_] = found = self.values[slot]
            on = (found >= 0) & (self.keys[slot] != h[open_])
            open_, slot = open_[on], slot[on]
        return value

    def insert(self, h: np.ndarray, values: np.ndarray) -> None:
        """h: different hashes that are not in the table."""
        slot = self._slots(h)
        while len(h):
            free = np.flatnonzero(self.values[slot] < 0)
            at, first = np.unique(slot[free], return_index=True)
            won = free[first]
            self.keys[at], self.values[at] = h[won], values[won]
            lost = np.ones(len(h), bool)
            lost[won] = False
            h, values, slot = h[lost], values[lost], slot[lost] + 1 & (1 << _SLOT_BITS) - 1


class PieceEncoder:
    """ids of texts."""

    _open: dict[str, PieceEncoder] = {}

    def __init__(self, vocabulary: str):
        os.environ["TOKENIZERS_PARALLELISM"] = "false"
        from cubeblocks import _tokenizer_assets
        from tokenizers import Tokenizer

        self.tokenizer = Tokenizer.from_file(vocabulary if os.path.sep in vocabulary else _tokenizer_assets.path(vocabulary))
        self.tokenizer.no_truncation()
        self.tokenizer.no_padding()
        self.special = [t.content.encode() for t in self.tokenizer.get_added_tokens_decoder().values()]
        vocabulary_ = self.tokenizer.get_vocab(with_added_tokens=True)
        self.largest_id = max(vocabulary_.values())
        #: Bytes of each id (a byte-level vocabulary writes a byte as a character).
        self.lengths = np.zeros(self.largest_id + 1, np.int64)
        self.lengths[np.fromiter(vocabulary_.values(), np.int64, len(vocabulary_))] = np.fromiter(map(len, vocabulary_), np.int64, len(vocabulary_))
        self._clear()

    @classmethod
    def get(cls, vocabulary: str) -> PieceEncoder:
        """The worker's encoder for this vocabulary."""
        if vocabulary not in cls._open:
            cls._open[vocabulary] = cls(vocabulary)
        return cls._open[vocabulary]

    def _clear(self) -> None:
        self.table, self.known, self.used = _Table(), 0, 0
        self.flat = np.zeros(1 << 16, np.uint32)
        self.begin = np.zeros(1 << 12, np.int64)
        self.count = np.zeros(1 << 12, np.int64)

    def _encoded(self, texts: list[str]) -> list[list[int]]:
        encode = getattr(self.tokenizer, "encode_batch_fast", self.tokenizer.encode_batch)
        return [e.ids for e in encode(texts, add_special_tokens=False)]

    def _encoded_pieces(self, pieces: list[bytes], joinable: bool) -> tuple[np.ndarray, np.ndarray]:
        """ids of all pieces in a row and how many each has. Pieces that begin with white space and end without make a text together, whose cuts
        are found again by the ids' lengths in bytes."""
        if joinable:
            ids = np.asarray(self._encoded([b"".join(pieces).decode()])[0], np.uint32)
            ends, upto = np.cumsum(np.fromiter(map(len, pieces), np.int64, len(pieces))), np.cumsum(self.lengths[ids])
            at = np.searchsorted(upto, ends)
            if len(ids) and at[-1] < len(ids) and (upto[at] == ends).all():
                return ids, np.diff(at + 1, prepend=0)
        lists = self._encoded([p.decode() for p in pieces])
        sizes = np.fromiter(map(len, lists), np.int64, len(lists))
        return np.fromiter(itertools.chain.from_iterable(lists), np.uint32, int(sizes.sum())), sizes

    def _learn(self, hashes: np.ndarray, pieces: list[bytes], joinable: bool) -> None:
        for i in range(0, len(pieces), 8192):
            part = pieces[i : i + 8192]
            ids, sizes = self._encoded_pieces(part, joinable)
            at = self.known
            while self.used + len(ids) > len(self.flat):
                self.flat = np.concatenate([self.flat, np.zeros_like(self.flat)])
            while at + len(part) > len(self.begin):
                self.begin, self.count = (np.concatenate([x, np.zeros_like(x)]) for x in (self.begin, self.count))
            self.flat[self.used : self.used + len(ids)] = ids
            self.begin[at : at + len(part)] = self.used + np.cumsum(sizes) - sizes
            self.count[at : at + len(part)] = sizes
            self.used += len(ids)
            self.known += len(part)
            self.table.insert(hashes[i : i + 8192], np.arange(at, self.known, dtype=np.int32))

    def _whole_texts(self, b: np.ndarray, raw: bytes, bounds: np.ndarray) -> np.ndarray:
        """Numbers of the texts that must go to the library whole."""
        suspect = np.flatnonzero(_SUSPECT[b])
        texts = np.unique(np.searchsorted(bounds, suspect, side="right") - 1).tolist() if len(suspect) else []
        odd = {t for t in texts if _OTHER_SPACE.search(raw[bounds[t] : bounds[t + 1]].decode())}
        for s in self.special:
            i = raw.find(s)
            while i >= 0:
                t = int(np.searchsorted(bounds, i, side="right")) - 1
                if i + len(s) <= bounds[t + 1]:
                    odd.add(t)
                i = raw.find(s, i + 1)
        return np.array(sorted(odd), np.int64)

    def pieces(self, data: np.ndarray, offsets: np.ndarray) -> tuple[np.ndarray, np.ndarray]:
        """Piece numbers of consecutive texts (UTF-8 bytes and n+1 offsets) in a row, and n+1 offsets of the texts in them."""
        if self.known > KNOWN_PIECES or self.used > KNOWN_IDS:
            self._clear()
        b, bounds = data[offsets[0] : offsets[-1]], (offsets - offsets[0]).astype(np.int64)
        if not len(b):
            return np.zeros(0, np.int64), np.zeros(len(bounds), np.int64)
        raw = b.tobytes()
        sep = _IS_SEP[b]
        starts = sep.copy()
        starts[1:] &= ~sep[:-1]
        whole = self._whole_texts(b, raw, bounds)
        for t in whole.tolist():
            starts[bounds[t] : bounds[t + 1]] = False
        starts[bounds[:-1][np.diff(bounds) > 0]] = True
        first = np.flatnonzero(starts)
        lens = np.diff(np.append(first, len(b)))
        pos = np.arange(len(b), dtype=np.int32) - np.repeat(first.astype(np.int32), lens)
        part = _TABLE[((pos & (_POS - 1)) << 8) | b]
        far = np.flatnonzero(pos >= _POS)
        if len(far):
            part[far] = mix64(part[far] + (pos[far] // _POS).astype(np.uint64) * np.uint64(0xC2B2AE3D27D4EB4F))
        hashes = mix64(np.add.reduceat(part, first) + lens.astype(np.uint64) * np.uint64(0x165667B19E3779F9))
        at = self.table.find(hashes).astype(np.int64)
        new = np.flatnonzero(at < 0)
        if len(new):
            h, where = np.unique(hashes[new], return_index=True)
            a, n = first[new[where]], lens[new[where]]
            joinable = sep[a] & ~sep[a + n - 1] & ~np.isin(a, bounds[whole])
            for on, together in ((joinable, True), (~joinable, False)):
                self._learn(h[on], [raw[i:j] for i, j in zip(a[on].tolist(), (a + n)[on].tolist(), strict=True)], together)
            at[new] = self.table.find(hashes[new])
        return at, np.searchsorted(first, bounds)

    def ids(self, data: np.ndarray, offsets: np.ndarray) -> tuple[np.ndarray, np.ndarray]:
        """All ids (uint32) in a row, and n+1 offsets of the texts in them."""
        at, ends = self.pieces(data, offsets)
        n = self.count[at]
        cum = np.concatenate([[0], np.cumsum(n)])
        where = np.repeat(self.begin[at] - cum[:-1], n) + np.arange(cum[-1], dtype=np.int64)
        return self.flat[where], cum[ends]


def slices_of(texts: list[str], most: int = 1_000_000):
    """(first, texts) of consecutive texts of about `most` characters each."""
    first, size = 0, 0
    for i, t in enumerate(texts):
        if size and size + len(t) > most:
            yield first, texts[first:i]
            first, size = i, 0
        size += len(t)
    if first < len(texts):
        yield first, texts[first:]
