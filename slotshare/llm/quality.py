"""Quality scores by Bradley-Terry ranking of document pairs.

A document's strength is a linear function of statistics of its text.  From pairs of a better and a
worse document the weights follow by logistic loss on the difference of the two feature vectors.  A
quantile of the training strengths, at the share of worse documents, becomes the threshold: the
score is the logistic function of strength minus threshold.
"""

from __future__ import annotations

import math
from dataclasses import dataclass

import numpy as np
import pyarrow as pa
from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F
from pyspark.sql import types as T

from .wordblocks import text_slices, words_of
from .workspace import batches_of, removed, set_aside, written

#: Labelled documents that one task holds, and that are paired with one another.
PART, BATCH = 50_000, 10_000
PAIRS = 50_000
RIDGE = 3e-3

_KIND = np.zeros(256, dtype=np.int64)  # lower, upper, digit, plain mark, other mark, bar, line end, space, above ASCII
_KIND[:] = 7
_KIND[97:123] = 0
_KIND[65:91] = 1
_KIND[48:58] = 2
_KIND[33:127] = np.where(_KIND[33:127] == 7, 4, _KIND[33:127])
_KIND[list(b".,'-\"()")] = 3
_KIND[ord("|")] = 5
_KIND[10] = 6
_KIND[128:] = 8
KINDS = 9


def features(column: pa.Array) -> np.ndarray:
    """Text statistics, one row per text; whole texts count.  An empty text is all zeros."""
    rows = []
    for piece in text_slices(column):
        words = words_of(piece)
        kind = _KIND[piece.data]
        size = np.diff(piece.offsets)
        n = np.diff(words.first)
        per = np.maximum(n, 1)
        row_of_byte = np.repeat(np.arange(piece.rows), size)
        kinds = np.bincount(row_of_byte * KINDS + kind, minlength=piece.rows * KINDS).reshape(-1, KINDS)
        shares = kinds / np.maximum(size, 1)[:, None]
        letters = np.maximum(kinds[:, 0] + kinds[:, 1] + kinds[:, 8], 1)
        row = words.row_of()
        count = lambda mask: np.bincount(row[mask], minlength=piece.rows) / per
        length = words.ends - words.starts
        last = kind[words.ends - 1] if len(row) else np.zeros(0, np.int64)
        before = kind[np.maximum(words.ends - 2, 0)] if len(row) else last
        begin = kind[words.starts] if len(row) else last
        inner = kind[np.minimum(words.starts + 1, words.ends - 1)] if len(row) else last
        same = np.zeros(len(row), dtype=bool)
        same[1:] = (words.hashes[1:] == words.hashes[:-1]) & (row[1:] == row[:-1])
        order = np.lexsort((words.hashes, row))
        fresh = np.ones(len(row), dtype=bool)
        fresh[1:] = (words.hashes[order][1:] != words.hashes[order][:-1]) | (row[order][1:] != row[order][:-1])
        distinct = np.bincount(row[order][fresh], minlength=piece.rows)
        lines = kinds[:, 6] + 1
        rows.append(
            np.column_stack(
                [
                    shares,
                    kinds[:, 1] / letters,
                    np.log1p(n),
                    np.bincount(row, weights=length, minlength=piece.rows) / per / 10,
                    count(same),
                    distinct / per,
                    np.log1p(distinct) / np.maximum(np.log1p(n), 1),
                    count((last == 4) & (before == 4)),
                    count(last == 4),
                    count((begin == 1) & (inner == 1)),
                    count((begin > 1) & (begin < 6)),
                    count(length <= 1),
                    count(length > 20),
                    np.log1p(n / lines) / 5,
                    (kinds[:, 4] + kinds[:, 5]) / per,
                ]
            )
            * (size > 0)[:, None]
        )
    return np.concatenate(rows) if rows else np.zeros((0, WIDTH))


@dataclass
class Model:
    """Strength weights on standardised features, and the threshold."""

    mean: np.ndarray
    scale: np.ndarray
    weights: np.ndarray
    threshold: float

    def expand(self, x: np.ndarray) -> np.ndarray:
        z = np.clip((x - self.mean) / self.scale, -6, 6)
        return np.column_stack([z, z * z])

    def strength(self, x: np.ndarray) -> np.ndarray:
        return self.expand(x) @ self.weights

    def score(self, x: np.ndarray) -> np.ndarray:
        return 1 / (1 + np.exp(-np.clip(self.strength(x) - self.threshold, -700, 700)))


def fit(x: np.ndarray, better: np.ndarray, pairs: int = PAIRS, seed: int = 11) -> Model:
    """Bradley-Terry weights by Newton steps on random pairs of a better and a worse document.  With
    one kind of label only there is no pair: all strengths are 0, and scores 0.5."""
    mean = x.mean(axis=0) if len(x) else np.zeros(x.shape[1])
    scale = np.where((s := x.std(axis=0) if len(x) else np.ones(x.shape[1])) > 1e-9, s, 1)
    model = Model(mean, scale, np.zeros(2 * x.shape[1]), 0.0)
    good, bad = np.flatnonzero(better), np.flatnonzero(~better)
    if not len(good) or not len(bad):
        return model
    rng = np.random.Generator(np.random.PCG64(seed))
    z = model.expand(x)
    apart = z[rng.choice(good, pairs)] - z[rng.choice(bad, pairs)]
    model.weights = _newton(lambda w: _slopes(apart, w), model.weights)
    model.threshold = float(np.quantile(model.strength(x), len(bad) / len(x)))
    return model


def _slopes(apart: np.ndarray, w: np.ndarray) -> tuple[float, np.ndarray, np.ndarray]:
    """Number of pairs, slope and curvature of their log likelihood."""
    p = 1 / (1 + np.exp(-np.clip(apart @ w, -500, 500)))
    return len(apart), apart.T @ (1 - p), (apart * (p * (1 - p))[:, None]).T @ apart


def _newton(sums, w: np.ndarray) -> np.ndarray:
    for _ in range(15):
        n, slope, curve = sums(w)
        step = np.linalg.solve(curve / n + RIDGE * np.eye(len(w)), slope / n - RIDGE * w)
        w = w + step
        if np.abs(step).max() < 1e-8:
            break
    return w


def _blocks(batches):
    """Each batch as one row: its labels and features."""
    from pyspark import TaskContext

    for i, batch in enumerate(batches):
        if batch.num_rows:
            better = np.array(batch.column(0).to_pylist(), dtype=np.uint8).tobytes()
            yield pa.RecordBatch.from_arrays([pa.array([TaskContext.get().partitionId()], pa.int32()), pa.array([i], pa.int32()), pa.array([better], pa.binary()), pa.array([b"".join(batch.column(1).to_pylist())], pa.binary())], names=["part", "i", "better", "x"])


BLOCK = "part int, i int, better binary, x binary"


def _totals(blocks: DataFrame, count) -> list[np.ndarray]:
    """Sums over all blocks of what ``count`` gives for a block's features and labels, which has a fixed size;
    the driver adds them in the order of the blocks, so they are the same each time."""
    shapes = [np.shape(part) for part in count(np.zeros((1, WIDTH)), np.zeros(1, dtype=bool))]

    def run(batches):
        for batch in batches:
            for part, i, better, x in zip(*(batch.column(k).to_pylist() for k in range(4)), strict=True):
                sums = count(np.frombuffer(x, dtype="<f8").reshape(len(better), -1), np.frombuffer(better, dtype=np.uint8).astype(bool))
                flat = np.concatenate([np.asarray(v, dtype="<f8").ravel() for v in sums])
                yield pa.RecordBatch.from_arrays([pa.array([part], pa.int32()), pa.array([i], pa.int32()), pa.array([flat.tobytes()], pa.binary())], names=["part", "i", "sums"])

    total = None
    for r in sorted(blocks.mapInArrow(run, "part int, i int, sums binary").collect(), key=lambda r: (r.part, r.i)):
        now = np.frombuffer(bytes(r.sums), dtype="<f8")
        total = now if total is None else total + now
    if total is None:
        return []
    cuts = np.cumsum([math.prod(s) for s in shapes])[:-1]
    return [v.reshape(s) for v, s in zip(np.split(total, cuts), shapes, strict=True)]


#: Documents of one kind that each document of the other kind is compared with, within its batch.
RIVALS = 16
BINS = 4096
WIDTH = 23


def _pairs(model: Model):
    """Pairs of a batch: every better document with ``RIVALS`` worse ones and every worse with as many better
    ones, spread over the batch, whose order is by a hash of the ids."""

    def pairs(x: np.ndarray, better: np.ndarray) -> np.ndarray:
        good, bad = np.flatnonzero(better), np.flatnonzero(~better)
        if not len(good) or not len(bad):
            return np.zeros((0, 2 * x.shape[1]))
        n = max(len(good), len(bad)) * RIVALS
        at, turn = np.arange(n), np.arange(n) // max(len(good), len(bad))
        z = model.expand(x)
        return z[good[(at + turn * (len(good) < len(bad))) % len(good)]] - z[bad[(at + turn * (len(good) >= len(bad))) % len(bad)]]

    return pairs


def fit_all(blocks: DataFrame) -> Model:
    """``fit`` on all blocks, which stay where they are: the driver sees a sum of fixed size for each."""
    sums = _totals(blocks, lambda x, better: (len(x), better.sum(), x.sum(axis=0), (x * x).sum(axis=0)))
    model = Model(np.zeros(WIDTH), np.ones(WIDTH), np.zeros(2 * WIDTH), 0.0)
    if not sums:
        return model
    n, good = float(sums[0]), float(sums[1])
    model.mean = sums[2] / n
    around = _totals(blocks, lambda x, better, mean=model.mean: (((x - mean) ** 2).sum(axis=0),))[0]
    model.scale = np.where((s := np.sqrt(around / n)) > 1e-9, s, 1)
    if not good or good == n:
        return model
    pairs = _pairs(model)
    model.weights = _newton(lambda w: _totals(blocks, lambda x, better: _slopes(pairs(x, better), w)), model.weights)
    # the quantile at the share of worse documents, by bins that are cut finer and finer
    most = 36 * float(np.abs(model.weights).sum())  # no strength is larger: features end at 6, squares at 36
    low, high, below = -most - 1, most + 1, 0.0
    for _ in range(6):
        edges = np.linspace(low, high, BINS + 1)
        held = _totals(blocks, lambda x, better, edges=edges: (np.histogram(model.strength(x), edges)[0],))[0]
        at = min(int(np.searchsorted(below + np.cumsum(held), n - good, side="left")), BINS - 1)
        low, high, below = edges[at], edges[at + 1], below + float(held[:at].sum())
    model.threshold = float((low + high) / 2)
    return model


def _measure(batches):
    for batch in batches:
        x = np.ascontiguousarray(features(batch.column(0)), dtype="<f8")
        yield pa.RecordBatch.from_arrays([batch.column(1), pa.array([row.tobytes() for row in x], pa.binary())], names=["_id", "x"])


def _scorer(sent):
    def run(batches):
        for batch in batches:
            yield pa.RecordBatch.from_arrays([batch.column(1), pa.array(sent.value.score(features(batch.column(0))))], names=["kept", SCORE])

    return run


SCORE = "_quality_score"


def crc_rest(id_col: str | Column, modulus: int) -> Column:
    """Remainder of the CRC-32 of an id as text; null for a null id."""
    return F.crc32(F.col(id_col).cast("string").cast("binary")) % modulus if isinstance(id_col, str) else F.crc32(id_col.cast("string").cast("binary")) % modulus


def learn(docs: DataFrame, labels: DataFrame, id_col: str = "doc_id", text_col: str = "text", label_col: str = "quality", learnable: Column | None = None) -> Model:
    """Fits on all labelled documents.  A document with several labels counts with the largest; null labels
    and ids do not count."""
    marked = labels.select(F.col(id_col).alias("_id"), F.col(label_col).alias("_label")).where("_id is not null and _label is not null")
    if learnable is not None:
        marked = marked.where(learnable)
    marked = marked.groupBy("_id").agg((F.max("_label") > 0).alias("_better"))
    texts = docs.select(F.col(id_col).alias("_id"), F.col(text_col).alias("_text"))
    # texts stay where they are: their features, which are small, meet the labels, and are dealt by a hash of
    # the id and of themselves, so that every run makes the same batches
    schema = T.StructType([texts.schema["_id"], T.StructField("x", T.BinaryType())])
    known = texts.where("_id is not null").select("_text", "_id").mapInArrow(_measure, schema)
    rows = known.join(marked, "_id").select("_better", "x", F.xxhash64("_id").alias("h"))
    parts = max(1, -(-marked.count() // PART))
    dealt = rows.repartition(parts, "h").sortWithinPartitions("h", "x", "_better").select("_better", "x")
    with batches_of(docs.sparkSession, BATCH):
        blocks, at = written(dealt.mapInArrow(_blocks, BLOCK), "features")
    with batches_of(docs.sparkSession, 2):
        model = fit_all(blocks)
    removed(docs.sparkSession, at)
    return model


def scored(docs: DataFrame, model: Model, text_col: str = "text") -> DataFrame:
    """``docs`` with a score between 0 and 1 in the column ``_quality_score``; a null text scores as
    an empty one.  All rows and columns stay as they are, but for a column of that name, which is
    replaced; an empty table gives an empty result."""
    kept, back = set_aside(docs, SCORE)
    rows = docs.select(F.col(text_col).cast("string").alias("text"), kept.alias("kept"))
    schema = T.StructType([rows.schema["kept"], T.StructField(SCORE, T.DoubleType())])
    return rows.mapInArrow(_scorer(docs.sparkSession.sparkContext.broadcast(model)), schema).select(*back, SCORE)
