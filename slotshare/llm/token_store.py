"""Token-id shards with Elias-Fano document boundaries.

A store is a Parquet table with one row per shard, so any file system that Spark writes can hold it.
``payload`` is one self-contained shard: a header, the Elias-Fano codes of the document boundaries and
of the document ids, each with its select samples, then the concatenated token ids (two bytes each
where the vocabulary allows).  n values below U take about n * (2 + log2(U / n)) bits, plus half a bit
for the samples; no 64-bit table of offsets or ids exists anywhere.  Boundaries and ids are read by
``select``, which starts at the nearest sample.
"""

from __future__ import annotations

import struct
from dataclasses import dataclass

import numpy as np
import pyarrow as pa
from pyspark import TaskContext
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from .tokens import default_vocabulary, tokenizer

MAGIC = b"EFTS"
HEADER = struct.Struct("<4sBBxxQQq")  # magic, version, bytes an id, token ids, documents without id, least document id
CODE = struct.Struct("<BxxxxxxxQQ")  # low bits, values, bytes of the high part
SAMPLE = 64
SHARD_IDS = 1 << 20
SHARD_DOCS = 1 << 15
#: Document ids of a shard are less than this apart.
WIDEST = 1 << 62
STORE = "part int, before long, n_ids long, payload binary"


@dataclass
class EliasFano:
    """A sorted sequence of n values: the lower bits of each as they are, the upper ones in unary."""

    n: int
    low_bits: int
    low: np.ndarray
    high: np.ndarray
    samples: np.ndarray

    @classmethod
    def of(cls, values: np.ndarray) -> EliasFano:
        n, universe = len(values), int(values[-1]) + 1 if len(values) else 1
        low_bits = max(0, (universe // max(n, 1)).bit_length() - 1)
        parts = ((values[:, None] >> np.arange(low_bits)) & 1).astype(np.uint8)
        spots = (values >> low_bits) + np.arange(n)
        bits = np.zeros(int(spots[-1]) + 1 if n else 0, dtype=np.uint8)
        bits[spots] = 1
        return cls(n, low_bits, np.packbits(parts.ravel(), bitorder="little"), np.packbits(bits, bitorder="little"), spots[::SAMPLE].astype("<u4"))

    def select(self, i: int) -> int:
        """The i-th value: its unary one is found from the nearest sample, whole bytes at a time."""
        at, left = int(self.samples[i // SAMPLE]), i % SAMPLE
        if left:
            byte, skipped = (at + 1) >> 3, (at + 1) & 7
            ones = _ONES[self.high[byte] >> skipped << skipped & 255]
            word = int(self.high[byte]) >> skipped << skipped & 255
            while ones < left:
                left -= int(ones)
                byte += 1
                word = int(self.high[byte])
                ones = _ONES[word]
            for bit in range(8):
                left -= word >> bit & 1
                if not left:
                    at = byte * 8 + bit
                    break
        low = 0
        for k in range(self.low_bits):
            spot = i * self.low_bits + k
            low |= (int(self.low[spot >> 3]) >> (spot & 7) & 1) << k
        return ((at - i) << self.low_bits) | low

    def selected(self, at: np.ndarray) -> np.ndarray:
        """The values of many places: as ``select``, all of them a byte further at a time."""
        at = np.asarray(at, dtype=np.int64)
        left = at % SAMPLE
        spot = self.samples[at // SAMPLE].astype(np.int64) if len(at) else np.zeros(0, np.int64)
        byte, word = (spot + 1) >> 3, np.zeros(len(at), np.int64)
        live = np.flatnonzero(left)
        skipped = (spot[live] + 1) & 7
        word[live] = self.high[byte[live]].astype(np.int64) >> skipped << skipped & 255
        while len(live):
            ones = _ONES[word[live]]
            done = ones >= left[live]
            here = live[done]
            spot[here] = byte[here] * 8 + _PLACES[word[here], left[here] - 1]
            live = live[~done]
            left[live] -= ones[~done]
            byte[live] += 1
            word[live] = self.high[byte[live]]
        low = np.zeros(len(at), dtype=np.int64)
        for k in range(self.low_bits):
            bit = at * self.low_bits + k
            low |= (self.low[bit >> 3].astype(np.int64) >> (bit & 7) & 1) << k
        return ((spot - at) << self.low_bits) | low

    def tobytes(self) -> bytes:
        return b"".join([CODE.pack(self.low_bits, self.n, len(self.high)), self.samples.tobytes(), self.low.tobytes(), self.high.tobytes()])

    @classmethod
    def read(cls, payload: bytes, at: int) -> tuple[EliasFano, int]:
        """The code that begins at a place, and where it ends."""
        low_bits, n, high = CODE.unpack_from(payload, at)
        at += CODE.size
        samples = np.frombuffer(payload, "<u4", -(-n // SAMPLE), at)
        at += samples.nbytes
        low = np.frombuffer(payload, np.uint8, -(-n * low_bits // 8), at)
        at += low.nbytes
        return cls(n, low_bits, low, np.frombuffer(payload, np.uint8, high, at), samples), at + high


_ONES = np.array([bin(x).count("1") for x in range(256)], dtype=np.int64)
#: _PLACES[byte, i]: place of the byte's i-th one.
_PLACES = np.array([([k for k in range(8) if x >> k & 1] + [0] * 8)[:8] for x in range(256)], dtype=np.int64)


@dataclass
class Shard:
    """Documents of a shard in order: the first ``unnamed`` ones have no id."""

    stops: EliasFano
    names: EliasFano
    least: int
    unnamed: int
    ids: np.ndarray

    @property
    def size(self) -> int:
        return self.stops.n

    def bounds(self, at: np.ndarray) -> tuple[np.ndarray, np.ndarray]:
        """Where documents start and stop, in token ids."""
        at = np.asarray(at, dtype=np.int64)
        return np.where(at > 0, self.stops.selected(np.maximum(at - 1, 0)), 0), self.stops.selected(at)

    def doc_ids(self, at: np.ndarray) -> np.ma.MaskedArray:
        at = np.asarray(at, dtype=np.int64)
        named = at >= self.unnamed
        out = np.zeros(len(at), dtype=np.int64)
        out[named] = self.names.selected(at[named] - self.unnamed) + self.least
        return np.ma.array(out, mask=~named)


def shard_bytes(boundaries: np.ndarray, doc_ids: list[int | None], ids: np.ndarray, width: int) -> bytes:
    """One shard.  ``boundaries`` has the end of each document, in ids; document ids ascend, null ones
    come first, and span less than 2 ** 62."""
    named = np.array([i for i in doc_ids if i is not None], dtype=np.int64)
    least = int(named[0]) if len(named) else 0
    head = HEADER.pack(MAGIC, 2, width, len(ids), len(doc_ids) - len(named), least)
    return b"".join([head, EliasFano.of(boundaries.astype(np.int64)).tobytes(), EliasFano.of(named - least).tobytes(), ids.astype(f"<u{width}").tobytes()])


def read_shard(payload: bytes) -> Shard:
    magic, version, width, n_ids, unnamed, least = HEADER.unpack_from(payload)
    if magic != MAGIC or version != 2:
        raise ValueError("not a token shard")
    stops, at = EliasFano.read(payload, HEADER.size)
    names, at = EliasFano.read(payload, at)
    return Shard(stops, names, least, unnamed, np.frombuffer(payload, f"<u{width}", n_ids, at))


def _writer(path: str, end: int | None):
    def run(batches):
        coder = tokenizer(path)
        width = 2 if coder.small and (end or 0) < 1 << 16 else 4
        part, before = TaskContext.get().partitionId(), 0
        held, lengths, doc_ids, count = [], [], [], 0

        def add(ids, sizes, own):
            nonlocal count
            held.append(ids)
            lengths.extend(sizes)
            doc_ids.extend(own)
            count += len(ids)

        def shard():
            nonlocal before, held, lengths, doc_ids, count
            ids = np.concatenate(held) if held else np.zeros(0, np.int32)
            row = [pa.array([part], pa.int32()), pa.array([before], pa.int64()), pa.array([len(ids)], pa.int64()), pa.array([shard_bytes(np.cumsum(lengths), doc_ids, ids, width)], pa.binary())]
            before += len(ids)
            held, lengths, doc_ids, count = [], [], [], 0
            return pa.RecordBatch.from_arrays(row, names=["part", "before", "n_ids", "payload"])

        for batch in batches:
            keys = batch.column(0).to_pylist()
            for first, ids, offsets in coder.encode(batch.column(1), end):
                own, sizes, begin = keys[first : first + len(offsets) - 1], np.diff(offsets).tolist(), 0
                least = next((i for i in [*doc_ids, *own] if i is not None), None)
                for k, name in enumerate(own):
                    if name is not None and name - least >= WIDEST:  # too far from the shard's first id
                        add(ids[offsets[begin] : offsets[k]], sizes[begin:k], own[begin:k])
                        yield shard()
                        begin, least = k, name
                add(ids[offsets[begin] :], sizes[begin:], own[begin:])
                if count >= SHARD_IDS or len(doc_ids) >= SHARD_DOCS:
                    yield shard()
        if doc_ids:
            yield shard()

    return run


def write_store(docs: DataFrame, target: str, id_col: str = "doc_id", text_col: str = "text", vocabulary: str | None = None, end: int | None = 2) -> None:
    """Writes the ids of all texts (null: empty), each followed by ``end``, in ascending id order.

    Range partitioning gives the global order without a single sorted partition.  Rows of equal id are
    documents of their own, in the order of their texts' hashes; a null id comes first.  Other columns
    are not read; an empty table gives an empty store.
    """
    texts = docs.select(F.col(id_col).cast("long").alias("doc_id"), F.col(text_col).cast("string").alias("text"))
    order = ["doc_id", F.xxhash64("text")]
    ordered = texts.repartitionByRange(*order).sortWithinPartitions(*order)
    ordered.mapInArrow(_writer(vocabulary or default_vocabulary(), end), STORE).write.parquet(target)


def _reader(bases):
    def run(batches):
        base = bases.value
        for batch in batches:
            part, before, _, payload = (batch.column(i) for i in range(4))
            for i in range(batch.num_rows):
                shard = read_shard(payload[i].as_py())
                if not shard.size:
                    continue
                every = np.arange(shard.size)
                starts, stops = shard.bounds(every)
                names = shard.doc_ids(every)
                cuts = pa.array(np.append(starts, stops[-1]).astype(np.int64) * 4)
                blobs = pa.LargeBinaryArray.from_buffers(pa.large_binary(), shard.size, [None, cuts.buffers()[1], pa.py_buffer(shard.ids.astype("<u4").tobytes())]).cast(pa.binary())
                shift = base[part[i].as_py()] + before[i].as_py()
                out = [pa.array(names.data, mask=np.ma.getmaskarray(names)), pa.array(starts + shift), pa.array(stops - starts), blobs]
                yield pa.RecordBatch.from_arrays(out, names=["doc_id", "start", "n_tokens", "ids"])

    return run


def read_store(spark, target: str) -> DataFrame:
    """One row per document: ``doc_id``, ``start`` (ids of all documents before it), ``n_tokens``
    and ``ids`` (little-endian unsigned 32-bit), decoded from the shards."""
    store = spark.read.schema(STORE).parquet(target)
    # one row per written partition; their number does not depend on the documents
    parts = store.groupBy("part").agg(F.sum("n_ids").alias("n")).orderBy("part").collect()
    bases, total = {}, 0
    for part, n in parts:
        bases[part] = total
        total += n
    return store.mapInArrow(_reader(spark.sparkContext.broadcast(bases)), "doc_id long, start long, n_tokens long, ids binary")
