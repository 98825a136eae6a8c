"""Cost-balanced packing of documents into training sequences.

A piece of n tokens costs ``linear * n + quadratic * n * n``: the matrix products and the attention
inside the piece.  Documents are cut at the capacity; what remains of them goes, longest first, to
the sequence of lowest cost that still has room for all of it, and is cut only where none has.
"""

from __future__ import annotations

import heapq

import numpy as np
import pyarrow as pa
from pyspark import TaskContext
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from .tokens import default_vocabulary, tokenizer

CAPACITY = 2048
WINDOW_DOCS = 4096
WINDOW_IDS = 1 << 22
#: Ids of a window that leave a task at once.
BATCH_IDS = 1 << 18
LINEAR, QUADRATIC = 1.0, 1.0 / 4096
PIECES = "doc_id long, start long, length long, doc_tokens long, sequence_id long, offset long, ids binary"


def capacities(total: int, capacity: int = CAPACITY) -> list[int]:
    """Room of the sequences for ``total`` tokens: full ones, then the rest as powers of two, which
    need no padding."""
    full, rest = divmod(total, capacity)
    return [capacity] * full + [1 << b for b in range(rest.bit_length() - 1, -1, -1) if rest >> b & 1]


def pack(lengths: np.ndarray, capacity: int = CAPACITY, linear: float = LINEAR, quadratic: float = QUADRATIC) -> list[tuple[int, int, int, int, int]]:
    """Pieces (document, start in it, length, sequence, offset in that) for documents of the given
    lengths.  Every token is in one piece and every sequence is full.  Equal costs go to the lower
    sequence, equal lengths to the earlier document."""
    pieces = []
    sequence = 0
    rest: list[tuple[int, int, int]] = []
    for doc, n in enumerate(lengths.tolist()):
        for k in range(n // capacity):
            pieces.append((doc, k * capacity, capacity, sequence, 0))
            sequence += 1
        if n % capacity:
            rest.append((-(n % capacity), doc, n - n % capacity))
    heapq.heapify(rest)
    room = np.array(capacities(-sum(r[0] for r in rest), capacity), dtype=np.int64)
    size, cost = room.copy(), np.zeros(len(room))
    while rest:
        n, doc, start = heapq.heappop(rest)
        n = -n
        fits = room >= n
        if fits.any():
            to = int(np.argmin(np.where(fits, cost, np.inf)))
            take = n
        else:
            to = int(np.lexsort((cost, -room))[0])
            take = int(room[to])
            heapq.heappush(rest, (take - n, doc, start + take))
        pieces.append((doc, start, take, sequence + to, int(size[to] - room[to])))
        room[to] -= take
        cost[to] += linear * take + quadratic * take * take
    return pieces


def _packer(path: str, end: int, capacity: int, linear: float, quadratic: float):
    def run(batches):
        coder = tokenizer(path)
        sequence = TaskContext.get().partitionId() << 36
        keys: list = []
        lengths: list[np.ndarray] = []
        held: list[np.ndarray] = []
        count = 0

        def window():
            nonlocal sequence, keys, lengths, held, count
            sizes, ids = np.concatenate(lengths), np.concatenate(held)
            held = []
            begins = np.cumsum(sizes) - sizes
            found = np.array(pack(sizes, capacity, linear, quadratic), dtype=np.int64)
            found = found[np.lexsort((found[:, 4], found[:, 3]))]
            names = pa.array(keys, pa.int64())
            base, sequence = sequence, sequence + int(found[:, 3].max()) + 1
            keys, lengths, held, count = [], [], [], 0
            # pieces leave in batches, as a window's ids take several times their bytes on their way out
            most = np.cumsum(found[:, 2]) // BATCH_IDS
            for part in np.split(found, np.flatnonzero(np.diff(most)) + 1):
                doc, start, length, seq, offset = part.T
                cuts = pa.array(np.concatenate([[0], np.cumsum(length)]).astype(np.int64) * 4)
                at = np.repeat(begins[doc] + start - (np.cumsum(length) - length), length) + np.arange(int(length.sum()))
                blobs = pa.LargeBinaryArray.from_buffers(pa.large_binary(), len(doc), [None, cuts.buffers()[1], pa.py_buffer(ids[at].astype("<u4").tobytes())]).cast(pa.binary())
                columns = [names.take(pa.array(doc)), *map(pa.array, (start, length, sizes[doc], seq + base, offset)), blobs]
                yield pa.RecordBatch.from_arrays(columns, names=["doc_id", "start", "length", "doc_tokens", "sequence_id", "offset", "ids"])

        for batch in batches:
            ids_of = batch.column(0).to_pylist()
            for first, ids, offsets in coder.encode(batch.column(1), end):
                lengths.append(np.diff(offsets))
                held.append(ids)
                keys.extend(ids_of[first : first + len(offsets) - 1])
                count += len(ids)
                if count >= WINDOW_IDS or len(keys) >= WINDOW_DOCS:
                    yield from window()
        if keys:
            yield from window()

    return run


def pack_documents(docs: DataFrame, id_col: str = "doc_id", text_col: str = "text", vocabulary: str | None = None, end: int = 1, capacity: int = CAPACITY, linear: float = LINEAR, quadratic: float = QUADRATIC) -> DataFrame:
    """Pieces of all documents, with their ids as little-endian unsigned 32-bit integers.

    Documents are packed in windows of bounded size within the partitions they are read in: no
    shuffle, no group that grows with the data, and at most one partly sized tail per window, which
    is laid out in powers of two, so no sequence has padding.  Null and empty texts are their end
    token.  Rows of equal or null id are documents of their own.  Other columns are not read; an
    empty table gives no piece.
    """
    texts = docs.select(F.col(id_col).cast("long").alias("doc_id"), F.col(text_col).alias("text"))
    return texts.mapInArrow(_packer(vocabulary or default_vocabulary(), end, capacity, linear, quadratic), PIECES)
