"""Nearest vectors by randomly rotated one-bit codes with error bounds.

A vector is centred, normalised and rotated; its code is the sign of each coordinate.  With o the
unit vector and x the code as a unit vector, <o, q> is estimated by <x, q> / <x, o> for a rotated
unit query q, and the error stays within sqrt((1 - f^2) / f^2) * eps / sqrt(D - 1), f = <x, o>, but
for a small probability set by eps.  <x, q> comes from bit counts of the packed code against the bit
planes of the query in four bits.  Vectors whose lower distance bound exceeds the k-th best exact
distance so far are skipped; all others are reranked with the original vectors in double precision.
"""

from __future__ import annotations

from functools import reduce

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F
from pyspark.sql.window import Window

from .workspace import written

EPS = 3.0
QUERY_BITS = 4
QUERY_BLOCK = 4096
CENTRE_SAMPLE = 10_000
CODED = "vec_id long, code binary, norm double, factor double, vector array<double>"


def rotation(dims: int, seed: int = 7) -> np.ndarray:
    """A random orthogonal matrix."""
    q, r = np.linalg.qr(np.random.Generator(np.random.PCG64(seed)).standard_normal((dims, dims)))
    return q * np.sign(np.diag(r))


def encode(vectors: np.ndarray, centre: np.ndarray, turn: np.ndarray) -> tuple[np.ndarray, np.ndarray, np.ndarray]:
    """Packed codes (64-bit words), distances to the centre and factors <x, o>."""
    apart = vectors - centre
    norm = np.linalg.norm(apart, axis=1)
    unit = (apart / np.where(norm > 0, norm, 1)[:, None]) @ turn
    dims = unit.shape[1]
    packed = np.packbits(unit >= 0, axis=1, bitorder="little")
    packed = np.pad(packed, ((0, 0), (0, -packed.shape[1] % 8)))
    return np.ascontiguousarray(packed).view("<u8"), norm, np.abs(unit).sum(axis=1) / np.sqrt(dims)


class Queries:
    """A block of queries, centred, rotated and cut into bit planes."""

    def __init__(self, ids: np.ndarray, vectors: np.ndarray, centre: np.ndarray, turn: np.ndarray):
        self.ids, self.vectors = ids, vectors
        apart = vectors - centre
        self.norm = np.linalg.norm(apart, axis=1)
        unit = (apart / np.where(self.norm > 0, self.norm, 1)[:, None]) @ turn
        self.dims = unit.shape[1]
        self.low = unit.min(axis=1)
        steps = (1 << QUERY_BITS) - 1
        self.step = np.maximum((unit.max(axis=1) - self.low) / steps, 1e-12)
        level = np.rint((unit - self.low[:, None]) / self.step[:, None]).astype(np.int64)
        self.total = unit.sum(axis=1)
        words = -(-self.dims // 64)
        self.planes = np.zeros((QUERY_BITS, len(ids), words), dtype=np.uint64)
        for b in range(QUERY_BITS):
            bits = np.packbits((level >> b & 1).astype(np.uint8), axis=1, bitorder="little")
            self.planes[b] = np.ascontiguousarray(np.pad(bits, ((0, 0), (0, words * 8 - bits.shape[1])))).view("<u8")

    def inner(self, q: int, codes: np.ndarray) -> np.ndarray:
        """<x, q> for all codes, from bit counts."""
        counted = np.zeros(len(codes), dtype=np.int64)
        for b in range(QUERY_BITS):
            counted += np.bitwise_count(codes & self.planes[b, q]).sum(axis=1).astype(np.int64) << b
        ones = np.bitwise_count(codes).sum(axis=1).astype(np.int64)
        on_ones = self.step[q] * counted + self.low[q] * ones
        return (2 * on_ones - self.total[q]) / np.sqrt(self.dims)


def _coder(sent):
    def run(batches):
        centre, turn = sent.value
        for batch in batches:
            vectors = batch.column(1).flatten().to_numpy(zero_copy_only=False).reshape(batch.num_rows, -1)
            codes, norm, factor = encode(vectors, centre, turn)
            yield pa.RecordBatch.from_arrays([batch.column(0), pa.array([c.tobytes() for c in codes], pa.binary()), pa.array(norm), pa.array(factor), batch.column(1)], names=["vec_id", "code", "norm", "factor", "vector"])

    return run


def exact(vectors: np.ndarray, query: np.ndarray) -> np.ndarray:
    return np.sqrt(((vectors - query) ** 2).sum(axis=1))


def _searcher(sent, k: int, eps: float):
    def run(batches):
        asked: Queries = sent.value
        kept = [(np.zeros(0, np.int64), np.zeros(0)) for _ in asked.ids]
        for batch in batches:
            ids = batch.column(0).to_numpy()
            codes = np.frombuffer(b"".join(batch.column(1).to_pylist()), "<u8").reshape(len(ids), -1)
            norm, factor = batch.column(2).to_numpy(), batch.column(3).to_numpy()
            vectors = batch.column(4).flatten().to_numpy(zero_copy_only=False).reshape(len(ids), -1)
            safe = np.where(factor > 0, factor, 1)
            spread = np.where(factor > 0, np.sqrt(np.maximum(0, 1 - factor**2)) / safe * eps / np.sqrt(max(1, asked.dims - 1)), 0)
            for q in range(len(asked.ids)):
                cosine = np.where(factor > 0, asked.inner(q, codes) / safe, 0)
                # the query's rounding moves <x, q> by half a step a coordinate, at random
                slack = spread + eps * asked.step[q] / (2 * np.sqrt(3)) / safe
                bound = norm**2 + asked.norm[q] ** 2 - 2 * norm * asked.norm[q] * np.minimum(1, cosine + slack)
                have_ids, have = kept[q]
                if len(have) < k:
                    first = np.argsort(bound, kind="stable")[: 2 * k]
                    first = first[ids[first] != asked.ids[q]]
                    limit = np.sort(np.concatenate([have, exact(vectors[first], asked.vectors[q])]))
                    limit = limit[k - 1] if len(limit) >= k else np.inf
                else:
                    limit = have.max()
                near = np.flatnonzero((bound <= limit * limit * (1 + 1e-9)) & (ids != asked.ids[q]))
                have_ids = np.concatenate([have_ids, ids[near]])
                have = np.concatenate([have, exact(vectors[near], asked.vectors[q])])
                best = np.lexsort((have_ids, have))[:k]
                kept[q] = (have_ids[best], have[best])
        sizes = [len(d) for _, d in kept]
        yield pa.RecordBatch.from_arrays([pa.array(np.repeat(asked.ids, sizes)), pa.array(np.concatenate([i for i, _ in kept])), pa.array(np.concatenate([d for _, d in kept]))], names=["query_id", "vec_id", "score"])

    return run


def usable(vectors: DataFrame, id_col: str, vector_col: str) -> DataFrame:
    """Rows (vec_id, vector in double) without null, zero and non-finite vectors."""
    v = F.col("vector")
    rows = vectors.select(F.col(id_col).cast("long").alias("vec_id"), F.col(vector_col).cast("array<double>").alias("vector"))
    fine = F.forall(v, lambda x: x.isNotNull() & ~F.isnan(x) & (F.abs(x) < float("inf")))
    return rows.where(v.isNotNull() & F.col("vec_id").isNotNull() & fine & F.exists(v, lambda x: x != 0))


def nearest(vectors: DataFrame, queries: DataFrame, id_col: str = "vec_id", vector_col: str = "embedding", k: int = 10, eps: float = EPS, query_block: int = QUERY_BLOCK) -> DataFrame:
    """The ``k`` nearest rows of ``vectors`` for each row of ``queries`` by Euclidean distance, as
    ``query_id``, ``rank`` (from 1), ``vec_id``, ``score``; ties go to the smaller id and a row is no
    neighbour of its own id.

    Vectors null, empty, all zero, or with null or non-finite components take no part; vectors of different
    lengths have no distance, so each length among the queries is a search of its own.  Repeated
    queries count once; repeated candidates each.  Other columns are not read; an empty table on either
    side gives an empty result.  The queries are a stated set, used in blocks of at most about
    ``query_block``; each block is one pass over the codes that keeps k rows a task, so the shuffle does
    not grow with the vectors' size.  The centre is the mean of a bounded sample: it affects speed, not
    results.
    """
    spark = vectors.sparkSession
    everything = usable(vectors, id_col, vector_col)
    wanted = usable(queries, id_col, vector_col).dropDuplicates(["vec_id"])
    out = "query_id long, vec_id long, score double"
    found = []
    for dims, n in wanted.groupBy(F.size("vector").alias("d")).count().orderBy("d").collect():
        rows = everything.where(F.size("vector") == dims)
        sample = rows.orderBy(F.xxhash64("vec_id"), "vec_id").limit(CENTRE_SAMPLE).collect()
        if not sample:
            continue
        centre, turn = np.mean([r.vector for r in sample], axis=0), rotation(dims)
        coded, _ = written(rows.mapInArrow(_coder(spark.sparkContext.broadcast((centre, turn))), CODED), "codes")
        asked = wanted.where(F.size("vector") == dims)
        blocks = max(1, -(-n // query_block))
        for b in range(blocks):
            part = asked.where(F.pmod(F.xxhash64("vec_id"), F.lit(blocks)) == b).collect()
            if part:
                block = Queries(np.array([r.vec_id for r in part]), np.array([r.vector for r in part]), centre, turn)
                found.append(coded.mapInArrow(_searcher(spark.sparkContext.broadcast(block), k, eps), out))
    if not found:
        return spark.createDataFrame([], "query_id long, rank int, vec_id long, score double")
    best = reduce(DataFrame.unionAll, found).withColumn("rank", F.row_number().over(Window.partitionBy("query_id").orderBy("score", "vec_id")))
    return best.where(F.col("rank") <= k).select("query_id", "rank", "vec_id", "score")
