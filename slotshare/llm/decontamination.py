"""Benchmark decontamination by SimHash windows with an exact check.

Every window of a document that is as long as a benchmark item gets a 64-bit SimHash of its word
shingles.  Block tables over the items' fingerprints return all items within the Hamming radius of a
window: if blocks have tolerances that with one more each add up to more than the radius, two
fingerprints within it are within the tolerance of some block, so each table holds every value that
close.  What passes the radius is verified by the weighted Jaccard similarity of the two shingle bags.
A window that shares no shingle with any item has similarity 0, so fingerprints are only made around
shared shingles; that skips work and loses nothing, and it is what keeps the candidates few: at a radius
of 24 in 64 bits, the blocks alone let four of five random pairs pass.
"""

from __future__ import annotations

from dataclasses import dataclass
from functools import reduce

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F
from pyspark.sql import types as T

from .wordblocks import SHINGLE, shingles_of, text_slices, words_of
from .workspace import set_aside

RADIUS = 24
BLOCKS = 8
BLOCK_ITEMS = 20_000
#: Cells of a table of windows and items that are looked up at once.
CELLS = 1 << 22
#: Marks separate words here, so that a leak with other punctuation is the same word sequence.
_MARKS = np.zeros(256, dtype=bool)
_MARKS[list(range(33, 48)) + list(range(58, 65)) + list(range(91, 97)) + list(range(123, 127))] = True

FOUND = "doc_id long, item_id long, similarity double, first_word long, n_words long"


def bit_signs(hashes: np.ndarray) -> np.ndarray:
    """One row of 64 signs per hash."""
    bits = np.unpackbits(hashes.astype("<u8").view(np.uint8).reshape(-1, 8), axis=1, bitorder="little")
    return bits.astype(np.int32) * 2 - 1


def pack_signs(sums: np.ndarray) -> np.ndarray:
    """64-bit fingerprints of rows of sums; a zero sum sets the bit."""
    return np.packbits(sums >= 0, axis=1, bitorder="little").view("<u8").ravel()


@dataclass
class LengthClass:
    """Items of one length, in shingles, with their block tables."""

    shingles: int
    words: int
    items: list[int | None]
    prints: np.ndarray
    tables: np.ndarray
    bags: list[dict[int, int]]


def tolerances(radius: int = RADIUS, blocks: int = BLOCKS) -> list[int]:
    """Bits by which each block may differ; with one more each, they add up to one more than the radius."""
    return [(radius + 1) // blocks - 1 + (b < (radius + 1) % blocks) for b in range(blocks)]


def block_tables(prints: np.ndarray, radius: int = RADIUS, blocks: int = BLOCKS) -> np.ndarray:
    """tables[block, value, item]: is the item's block within the tolerance of the value?"""
    width = 64 // blocks
    values = np.arange(1 << width, dtype=np.uint64)
    tables = np.zeros((blocks, 1 << width, len(prints)), dtype=bool)
    for b, bits in enumerate(tolerances(radius, blocks)):
        own = (prints >> np.uint64(b * width)) & np.uint64((1 << width) - 1)
        tables[b] = np.bitwise_count(values[:, None] ^ own[None, :]) <= bits
    return tables


def near_pairs(windows: np.ndarray, of: LengthClass, radius: int = RADIUS) -> tuple[np.ndarray, np.ndarray]:
    """(window, item) pairs within the radius, by way of the block tables, some windows at a time."""
    width = 64 // len(of.tables)
    found = []
    step = max(1, CELLS // max(1, len(of.prints)))
    for begin in range(0, len(windows), step):
        part = windows[begin : begin + step]
        held = np.zeros((len(part), len(of.prints)), dtype=bool)
        for b, table in enumerate(of.tables):
            held |= table[((part >> np.uint64(b * width)) & np.uint64((1 << width) - 1)).astype(np.int64)]
        at, item = np.nonzero(held)
        near = np.bitwise_count(part[at] ^ of.prints[item]) <= radius
        found.append((at[near] + begin, item[near]))
    at, item = zip(*found, strict=True) if found else ([], [])
    return np.concatenate([np.zeros(0, np.int64), *at]), np.concatenate([np.zeros(0, np.int64), *item])


def bag_similarity(a: dict[int, int], b: dict[int, int]) -> float:
    """Sum of the smaller counts over the sum of the larger ones."""
    both = sum(min(n, b[s]) for s, n in a.items() if s in b)
    return both / (sum(a.values()) + sum(b.values()) - both)


def _bag(hashes: np.ndarray) -> dict[int, int]:
    values, counts = np.unique(hashes, return_counts=True)
    return dict(zip(values.tolist(), counts.tolist(), strict=True))


@dataclass
class Model:
    """``short``: for each word count below a shingle's, the sorted hashes of items of so many words, and
    the items."""

    known: np.ndarray
    sieve: np.ndarray
    classes: list[LengthClass]
    short: dict[int, tuple[np.ndarray, list[int | None]]]


def model_of(items: list[tuple[int, str]], radius: int = RADIUS, blocks: int = BLOCKS) -> Model:
    """Fingerprints of the items by length; items of fewer words than a shingle by their whole
    sequence."""
    by_length: dict[int, list[tuple[int, np.ndarray]]] = {}
    by_words: dict[int, list[tuple[int, int]]] = {}
    column = pa.array([text for _, text in items], pa.string())
    for piece in text_slices(column):
        words = words_of(piece, _MARKS)
        hashes, begin = shingles_of(words)
        for i in range(piece.rows):
            n, item = int(words.first[i + 1] - words.first[i]), items[piece.first + i][0]
            if n >= SHINGLE:
                by_length.setdefault(n - SHINGLE + 1, []).append((item, hashes[begin[i] : begin[i + 1]]))
            elif n:
                own, at = shingles_of(words, n)
                by_words.setdefault(n, []).append((int(own[at[i]]), item))
    known = np.unique(np.concatenate([np.zeros(0, np.uint64), *(h for own in by_length.values() for _, h in own)]))
    sieve = np.zeros(1 << 16, dtype=bool)
    sieve[(known >> np.uint64(48)).astype(np.int64)] = True
    classes = []
    for n, own in sorted(by_length.items()):
        prints = np.concatenate([pack_signs(bit_signs(h).sum(axis=0, keepdims=True)) for _, h in own])
        classes.append(LengthClass(n, n + SHINGLE - 1, [i for i, _ in own], prints, block_tables(prints, radius, blocks), [_bag(h) for _, h in own]))
    short = {}
    for n, own in sorted(by_words.items()):
        own.sort(key=lambda x: x[0])
        short[n] = np.array([h for h, _ in own], dtype=np.uint64), [i for _, i in own]
    return Model(known, sieve, classes, short)


def scan(hashes: np.ndarray, hits: np.ndarray, model: Model, percent: int, radius: int = RADIUS) -> dict[int, tuple[float, int, int]]:
    """Best window (similarity, first word, words) of one document for each item it contains;
    ``hits`` are the places of shingles that some item has."""
    best: dict[int, tuple[float, int, int]] = {}
    total = len(hashes)
    reach = max(c.shingles for c in model.classes)
    low, high = max(0, int(hits[0]) - reach + 1), min(total, int(hits[-1]) + reach)
    sums = np.zeros((high - low + 1, 64), dtype=np.int32)
    np.cumsum(bit_signs(hashes[low:high]), axis=0, out=sums[1:])
    for of in model.classes:
        m = min(of.shingles, total)
        if 100 * m < percent * of.shingles:
            continue
        near = np.zeros(total + 1, dtype=np.int32)  # starts of windows with a hit
        np.add.at(near, np.maximum(hits - m + 1, 0), 1)
        np.add.at(near, np.minimum(hits, total - m) + 1, -1)
        starts = np.flatnonzero(np.cumsum(near)[: total - m + 1] > 0)
        prints = pack_signs(sums[starts + m - low] - sums[starts - low])
        for w, k in zip(*near_pairs(prints, of, radius), strict=True):
            at = int(starts[w])
            value = bag_similarity(_bag(hashes[at : at + m]), of.bags[k])
            item = of.items[k]
            if 100 * value >= percent and (item not in best or value > best[item][0]):
                best[item] = (value, at, m + SHINGLE - 1)
    return best


def findings(column: pa.Array, model: Model, percent: int, radius: int = RADIUS):
    """(row, {item: best window}) for each row of a column with a benchmark item."""
    for piece in text_slices(column):
        words = words_of(piece, _MARKS)
        hashes, begin = shingles_of(words)
        found: dict[int, dict[int | None, tuple[float, int, int]]] = {}
        if model.classes:
            maybe = np.flatnonzero(model.sieve[(hashes >> np.uint64(48)).astype(np.int64)])
            at = np.searchsorted(model.known, hashes[maybe])
            at[at == len(model.known)] = 0
            hits = maybe[model.known[at] == hashes[maybe]]
            row = np.searchsorted(begin, hits, side="right") - 1
            for i in np.unique(row).tolist():
                found[i] = scan(hashes[begin[i] : begin[i + 1]], hits[row == i] - begin[i], model, percent, radius)
        for n, (keys, items) in model.short.items():
            own, start = shingles_of(words, n)
            low, high = np.searchsorted(keys, own), np.searchsorted(keys, own, side="right")
            hits = np.flatnonzero(high > low)
            for h, i in zip(hits.tolist(), (np.searchsorted(start, hits, side="right") - 1).tolist(), strict=True):
                if words.first[i + 1] - words.first[i] >= n:
                    for item in items[low[h] : high[h]]:
                        found.setdefault(i, {}).setdefault(item, (1.0, h - int(start[i]), n))
        yield from ((piece.first + i, of) for i, of in sorted(found.items()) if of)


def _scanner(sent, percent: int, radius: int):
    def run(batches):
        for batch in batches:
            rows = [(batch.column(0)[at].as_py(), item, *best) for at, found in findings(batch.column(1), sent.value, percent, radius) for item, best in sorted(found.items(), key=lambda x: (x[0] is None, x[0]))]
            columns = list(zip(*rows, strict=True)) if rows else [[], [], [], [], []]
            kinds = [pa.int64(), pa.int64(), pa.float64(), pa.int64(), pa.int64()]
            yield pa.RecordBatch.from_arrays([pa.array(c, k) for c, k in zip(columns, kinds, strict=True)], names=["doc_id", "item_id", "similarity", "first_word", "n_words"])

    return run


def _sieve(sent, percent: int, radius: int):
    def run(batches):
        for batch in batches:
            held = np.ones(batch.num_rows, dtype=bool)
            held[[at for at, _ in findings(batch.column(0), sent.value, percent, radius)]] = False
            yield pa.RecordBatch.from_arrays([batch.column(1)], names=["kept"]).filter(pa.array(held))

    return run


def _models(items: DataFrame, item_id: str, item_text: str, radius: int, block_items: int):
    """The items in blocks of a checked size: each one model, sent to all tasks."""
    asked = items.select(F.col(item_id).cast("long").alias("item_id"), F.col(item_text).alias("text")).where("text is not null")
    blocks = max(1, -(-asked.count() // block_items))
    for b in range(blocks):
        part = asked.where(F.pmod(F.xxhash64("item_id", "text"), F.lit(blocks)) == b) if blocks > 1 else asked
        yield items.sparkSession.sparkContext.broadcast(model_of([(r.item_id, r.text) for r in part.collect()], radius))


def contaminated(docs: DataFrame, items: DataFrame, id_col: str = "doc_id", text_col: str = "text", item_id: str = "item_id", item_text: str = "text", percent: int = 75, radius: int = RADIUS, block_items: int = BLOCK_ITEMS) -> DataFrame:
    """One row per document and item that it contains: the best window, the first of equals.

    ``items`` is a query set: it is counted, and used in blocks of at most about ``block_items``, each
    one pass over ``docs``; nothing is shuffled.  Documents shorter than an item are one window.
    Items of fewer than five words match where their whole sequence stands.  Null and empty texts and items
    contain and match nothing; repeated rows of either side give repeated findings, but repeated rows of an
    item count once a document.  A null id on either side is a null in the finding.  Other columns are not read; an empty table on either side
    gives an empty result.  At similarity 0.75 two
    fingerprints differ by about 11 bits (deviation 3), so the radius of 24 misses about one in
    10,000 of the weakest matches and none of the stronger ones.
    """
    texts = docs.select(F.col(id_col).cast("long").alias("doc_id"), F.col(text_col).alias("text"))
    return reduce(DataFrame.unionAll, [texts.mapInArrow(_scanner(sent, percent, radius), FOUND) for sent in _models(items, item_id, item_text, radius, block_items)])


def clean(docs: DataFrame, items: DataFrame, text_col: str = "text", item_id: str = "item_id", item_text: str = "text", percent: int = 75, radius: int = RADIUS, block_items: int = BLOCK_ITEMS) -> DataFrame:
    """The rows of ``docs`` that contain no item, with all columns: each row is judged by its own text,
    whatever its id.  Nothing is shuffled."""
    for sent in _models(items, item_id, item_text, radius, block_items):
        kept, back = set_aside(docs)
        rows = docs.select(F.col(text_col).cast("string").alias("text"), kept.alias("kept"))
        docs = rows.mapInArrow(_sieve(sent, percent, radius), T.StructType([rows.schema["kept"]])).select(*back)
    return docs
