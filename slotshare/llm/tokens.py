"""Token ids of whole texts with a public tokenizer file, by way of a dictionary of words.

For a tokenizer that never joins characters over white space, the ids of a text are those of its
words one after the other.  So each distinct word of a batch is encoded once by the library, a
per-process dictionary keeps what was seen, and texts are assembled by array indexing.
"""

from __future__ import annotations

import os
from collections.abc import Iterator
from functools import partial
from unicodedata import is_normalized

import numpy as np
import pyarrow as pa

from .wordblocks import Words, text_slices, words_of

END_OF_WORD = "</w>"
DICTIONARY_WORDS = 1_500_000
JOINED_WORDS = 400
_NOTHING = np.zeros(0, np.int32)
_TAIL, _NEVER = np.zeros(256, bool), np.zeros(256, bool)
_TAIL[list(b".,;:!?%&$#*|)]}\"-")] = True
_NEVER[list(b"<>")] = True


def default_vocabulary() -> str:
    from slotshare import _tokenizer_assets

    return _tokenizer_assets.path("word_bpe_49k.json")


_NFC = partial(is_normalized, "NFC")


class WordTokenizer:
    """Encodes columns of texts to id arrays, equal to encoding each whole text.

    ``path`` is a tokenizers file whose model marks word ends with ``</w>``, splits at white space
    and lowers letters.  A word's tail of ASCII marks after an ASCII letter is encoded apart: the
    pre-tokenizer separates the two anyway.
    """

    def __init__(self, path: str):
        os.environ.setdefault("TOKENIZERS_PARALLELISM", "false")
        os.environ.setdefault("RAYON_NUM_THREADS", "1")
        from tokenizers import Tokenizer

        self.library = Tokenizer.from_file(path)
        size = self.library.get_vocab_size()
        self.closes = np.zeros(size, dtype=bool)
        for token, i in self.library.get_vocab().items():
            self.closes[i] = token.endswith(END_OF_WORD)
        self.small = size <= 1 << 16
        self._forget()

    def _forget(self) -> None:
        self.hashes = np.zeros(0, np.uint64)
        self.lengths = np.zeros(0, np.int64)
        self.begins = np.zeros(0, np.int64)
        self.flat = np.zeros(0, np.int32)

    def _encode(self, pieces: list[bytes]) -> list[np.ndarray]:
        """Ids of each piece: pieces of letters only in joined strings, where each ends at the next
        closing token; others one by one."""
        out: list[np.ndarray] = [_NOTHING] * len(pieces)
        plain, rest, texts = [], [], [p.decode("utf-8", "replace") for p in pieces]
        for i, text in enumerate(texts):
            single = text.isascii() and text.isalpha() or text.isalpha() and text.lower().isalpha() and _NFC(text) and _NFC(text.lower())
            (plain if single else rest).append(i)
        for at in range(0, len(plain), JOINED_WORDS):
            part = plain[at : at + JOINED_WORDS]
            ids = np.array(self.library.encode(" ".join([texts[i] for i in part]), add_special_tokens=False).ids, dtype=np.int32)
            cuts = np.flatnonzero(self.closes[ids]) + 1
            if len(cuts) != len(part):
                rest.extend(part)
                continue
            begin = 0
            for i, stop in zip(part, cuts.tolist(), strict=True):
                out[i] = ids[begin:stop]
                begin = stop
        for at in range(0, len(rest), JOINED_WORDS):
            part = rest[at : at + JOINED_WORDS]
            for i, found in zip(part, self.library.encode_batch([texts[i] for i in part], add_special_tokens=False), strict=True):
                out[i] = np.array(found.ids, dtype=np.int32)
        return out

    def _lookup(self, unique: np.ndarray, words: Words, where: np.ndarray) -> np.ndarray:
        """Dictionary places of the words; unknown ones are encoded and added.  A full dictionary
        starts anew with the words at hand."""
        at = np.searchsorted(self.hashes, unique)
        known = at < len(self.hashes)
        known[known] = self.hashes[at[known]] == unique[known]
        if known.all():
            return at
        if len(self.hashes) + int((~known).sum()) > DICTIONARY_WORDS:
            self._forget()
            known[:] = False
        fresh = np.flatnonzero(~known)
        ids = self._encode([words.text(where[i]) for i in fresh])
        lengths = np.array([len(x) for x in ids], dtype=np.int64)
        begins = len(self.flat) + np.cumsum(lengths) - lengths
        self.flat = np.concatenate([self.flat, *ids])
        order = np.searchsorted(self.hashes, unique[fresh])
        self.hashes = np.insert(self.hashes, order, unique[fresh])
        self.lengths = np.insert(self.lengths, order, lengths)
        self.begins = np.insert(self.begins, order, begins)
        return np.searchsorted(self.hashes, unique)

    def encode(self, column: pa.Array, end: int | None = None) -> Iterator[tuple[int, np.ndarray, np.ndarray]]:
        """(first row, ids of some rows, offsets) for the rows of a column in order (null: empty);
        ``end`` is appended to each text."""
        for piece in text_slices(column, 1 << 20):
            words = words_of(piece).with_tails_apart(_TAIL, _NEVER)
            unique, where, inverse = np.unique(words.hashes, return_index=True, return_inverse=True)
            at = self._lookup(unique, words, where)
            length = self.lengths[at][inverse]
            begin = self.begins[at][inverse]
            if end is not None:  # the end id is a word of its own after the last word of each text
                if not len(self.flat) or self.flat[-1] != end:
                    self.flat = np.concatenate([self.flat, np.array([end], np.int32)])
                length = np.insert(length, words.first[1:], 1)
                begin = np.insert(begin, words.first[1:], len(self.flat) - 1)
                first = words.first + np.arange(len(words.first))
            else:
                first = words.first
            ends = np.concatenate([[0], np.cumsum(length)])
            total = int(ends[-1])
            ids = self.flat[np.repeat(begin - ends[:-1], length) + np.arange(total)] if total else np.zeros(0, np.int32)
            yield piece.first, ids, ends[first]


_kept: dict[str, WordTokenizer] = {}


def tokenizer(path: str) -> WordTokenizer:
    """The process's tokenizer for a file."""
    if path not in _kept:
        _kept[path] = WordTokenizer(path)
    return _kept[path]
