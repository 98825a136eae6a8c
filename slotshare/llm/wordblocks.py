"""Words and word shingles of Arrow text columns, computed on whole byte buffers.

A word is a maximal run of bytes other than space and the controls 0x09-0x0D, after lowering A-Z.
Both rules act on single bytes, so a batch of texts is handled as one byte buffer: word bounds,
64-bit word hashes and shingle hashes come from a few vector operations, with no Python loop over
words.  Buffers are cut into slices of bounded size (a longer text is a slice of its own).
"""

from __future__ import annotations

from collections.abc import Iterator
from dataclasses import dataclass

import numpy as np
import pyarrow as pa
import pyarrow.compute as pc

SLICE_BYTES = 1 << 18
SHINGLE = 5

_LOWER = np.arange(256, dtype=np.uint8)
_LOWER[65:91] += 32
_SPACE = np.zeros(256, dtype=bool)
_SPACE[[0x20, 0x09, 0x0A, 0x0B, 0x0C, 0x0D]] = True

_RNG = np.random.Generator(np.random.PCG64(20240131))


def _randoms(n: int) -> np.ndarray:
    return _RNG.integers(0, 1 << 63, n, dtype=np.uint64) * np.uint64(2) + np.uint64(1)


_BYTE_CODE = _randoms(256)
_PLACE = _randoms(16)
_BASE = int(_randoms(1)[0])
_INVERSE = pow(_BASE, -1, 1 << 64)
_powers: dict[str, np.ndarray] = {}


def _power_table(kind: str, base: int, n: int) -> np.ndarray:
    """base**0 .. base**(n-1) modulo 2**64, kept for the process and doubled when too short."""
    have = _powers.get(kind)
    if have is None or len(have) < n:
        size = max(n, SLICE_BYTES + 1)
        have = np.ones(1, dtype=np.uint64)
        while len(have) < size:
            have = np.concatenate([have, have * np.uint64(pow(base, len(have), 1 << 64))])
        have = have[:size].copy()
        if size <= 4 * SLICE_BYTES:
            _powers[kind] = have
    return have


def mix(h: np.ndarray) -> np.ndarray:
    """Spreads a 64-bit value over all its bits."""
    h = h ^ (h >> np.uint64(32))
    h = h * np.uint64(0xD6E8FEB86659FD93)
    h = h ^ (h >> np.uint64(29))
    h = h * np.uint64(0xA0761D6478BD642F)
    return h ^ (h >> np.uint64(32))


@dataclass
class TextSlice:
    """Some rows of a batch: raw bytes, and offsets of the texts in them."""

    first: int
    data: np.ndarray
    offsets: np.ndarray

    @property
    def rows(self) -> int:
        return len(self.offsets) - 1


@dataclass
class Words:
    """Words of a slice in order; those of row i are first[i]..first[i+1]."""

    starts: np.ndarray
    ends: np.ndarray
    hashes: np.ndarray
    first: np.ndarray
    lowered: np.ndarray
    sums: np.ndarray

    def row_of(self) -> np.ndarray:
        return np.repeat(np.arange(len(self.first) - 1), np.diff(self.first))

    def text(self, i: int) -> bytes:
        return self.lowered[self.starts[i] : self.ends[i]].tobytes()

    def hash_of(self, starts: np.ndarray, ends: np.ndarray) -> np.ndarray:
        """Hashes of byte ranges of the slice."""
        down = _power_table("down", _INVERSE, len(self.sums))
        return mix((self.sums[ends] - self.sums[starts]) * down[starts] + (ends - starts).astype(np.uint64))

    def with_tails_apart(self, tail: np.ndarray, never: np.ndarray) -> Words:
        """The same text with each word's end of ``tail`` bytes as a word of its own, where what
        stands before it ends with an ASCII letter and the word has no byte of ``never``."""
        starts, ends = self.starts, self.ends
        cut = ends.copy()
        live = np.arange(len(cut))
        while len(live):
            live = live[(cut[live] > starts[live]) & tail[self.lowered[np.maximum(cut[live] - 1, 0)]]]
            cut[live] -= 1
        last = self.lowered[np.maximum(cut - 1, 0)] if len(cut) else np.zeros(0, np.uint8)
        split = (cut < ends) & (cut > starts) & (last >= 97) & (last <= 122)
        if never[self.lowered].any():
            bad = np.concatenate([[0], np.cumsum(never[self.lowered])])
            split &= bad[ends] == bad[starts]
        at = np.flatnonzero(split)
        extra = np.concatenate([[0], np.cumsum(split)])
        new_ends = ends.copy()
        new_ends[at] = cut[at]
        starts, new_ends = np.insert(starts, at + 1, cut[at]), np.insert(new_ends, at + 1, ends[at])
        return Words(starts, new_ends, self.hash_of(starts, new_ends), self.first + extra[self.first], self.lowered, self.sums)


def text_slices(column: pa.Array, limit: int = SLICE_BYTES) -> Iterator[TextSlice]:
    """Cuts a string column (null: empty) into slices of at most ``limit`` bytes or one text."""
    if isinstance(column, pa.ChunkedArray):
        column = column.combine_chunks()
    column = pc.fill_null(column.cast(pa.large_string()), "")
    n = len(column)
    if not n:
        return
    _, offset_buffer, data_buffer = column.buffers()
    offsets = np.frombuffer(offset_buffer, dtype=np.int64)[column.offset : column.offset + n + 1]
    data = np.frombuffer(data_buffer, dtype=np.uint8) if data_buffer is not None else np.zeros(0, np.uint8)
    at = 0
    while at < n:
        stop = int(np.searchsorted(offsets, offsets[at] + limit, side="right")) - 1
        stop = min(n, max(stop, at + 1))
        yield TextSlice(at, data[offsets[at] : offsets[stop]], offsets[at : stop + 1] - offsets[at])
        at = stop


def words_of(piece: TextSlice, marks: np.ndarray | None = None) -> Words:
    """Words of a slice; no word crosses the end of its text.  Bytes of ``marks`` separate words
    too."""
    data, offsets = piece.data, piece.offsets
    lowered = _LOWER[data]
    inside = ~(_SPACE if marks is None else _SPACE | marks)[data]
    begins = inside.copy()
    begins[1:] &= ~inside[:-1]
    full = offsets[:-1][offsets[:-1] < offsets[1:]]
    begins[full] = inside[full]
    finish = inside.copy()
    finish[:-1] &= ~inside[1:]
    finish[offsets[1:][offsets[:-1] < offsets[1:]] - 1] = inside[offsets[1:][offsets[:-1] < offsets[1:]] - 1]
    starts = np.flatnonzero(begins)
    ends = np.flatnonzero(finish) + 1
    first = np.searchsorted(starts, offsets)
    n = len(data)
    sums = np.zeros(n + 1, dtype=np.uint64)
    np.cumsum(_BYTE_CODE[lowered] * _power_table("up", _BASE, n)[:n], out=sums[1:])
    words = Words(starts, ends, np.zeros(0, np.uint64), first, lowered, sums)
    words.hashes = words.hash_of(starts, ends)
    return words


def shingles_of(words: Words, size: int = SHINGLE) -> tuple[np.ndarray, np.ndarray]:
    """Hash of each run of ``size`` words, in text order, and where those of each row start.

    A row with fewer words has its whole sequence as one shingle; a row without words has none.
    """
    h, first = words.hashes, words.first
    count = np.diff(first)
    n_out = np.where(count >= size, count - size + 1, (count > 0).astype(np.int64))
    begin = np.zeros(len(n_out) + 1, dtype=np.int64)
    np.cumsum(n_out, out=begin[1:])
    total = int(begin[-1])
    if not total:
        return np.zeros(0, np.uint64), begin
    at = np.repeat(first[:-1] - begin[:-1], n_out) + np.arange(total)
    out = np.zeros(total, dtype=np.uint64)
    padded = np.concatenate([h, np.zeros(size, np.uint64)])
    for k in range(size):
        out += padded[at + k] * _PLACE[k]
    for row in np.flatnonzero((count > 0) & (count < size)):
        part = h[first[row] : first[row + 1]]
        out[begin[row]] = (part * _PLACE[: len(part)]).sum(dtype=np.uint64) + np.uint64(len(part))
    return mix(out), begin


def word_hashes(text: str) -> np.ndarray:
    """Hashes of the words of one text."""
    return words_of(next(text_slices(pa.array([text])))).hashes if text else np.zeros(0, np.uint64)
