"""Operator 7: nearest neighbours by score-aware anisotropic quantisation.

A unit vector is cut into pairs of dimensions, and each pair is replaced by one
of 16 centres, so a vector is a code of four bits a pair. Centres and codes
minimise a loss that penalises the part of the residual parallel to the vector
more than the part across it, since only the former biases large inner products.
A query makes a table of its products with all centres; two codes share a byte,
so a scan adds one table entry for each four dimensions. Every task keeps the
best candidates by these sums and reranks them by the exact cosine in double
precision; only the final few of each task and query are shuffled.
"""

from __future__ import annotations

from collections.abc import Iterator
from dataclasses import dataclass

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import Window as W
from pyspark.sql import functions as F

from tandem.llm.common import table
from tandem.sources.scratch import Scratch

#: Vectors that the centres are fitted to, at most; every row is indexed.
SAMPLE = 4096
CENTRES = 16
ROUNDS = 8
#: Inner products above this share of the norm are the ones that must be right.
THRESHOLD = 0.2
#: Candidates that a task reranks for each query.
RERANK = 256
QUERY_BLOCK = 2048
ROWS = 1024


def parallel_weight(dims: int, threshold: float = THRESHOLD) -> float:
    """Penalty of the parallel residual, relative to the orthogonal one."""
    return max(1.0, (dims - 1) * threshold**2 / (1 - threshold**2))


@dataclass
class Codebook:
    dims: int
    centres: np.ndarray  # (pairs, CENTRES, 2)
    weight: float

    @property
    def pairs(self) -> int:
        return len(self.centres)

    def split(self, x: np.ndarray) -> np.ndarray:
        """(rows, pairs, 2); an even number of pairs, zeros behind."""
        wide = np.zeros((len(x), 2 * self.pairs))
        wide[:, : x.shape[1]] = x
        return wide.reshape(len(x), self.pairs, 2)

    def encode(self, x: np.ndarray, sweeps: int = 2) -> np.ndarray:
        """Codes of unit vectors by coordinate descent on the anisotropic loss."""
        parts = self.split(x)
        codes = np.empty(parts.shape[:2], np.uint8)
        along = np.zeros(parts.shape[:2])  # each pair's share of the parallel residual
        for m in range(self.pairs):
            gap = parts[:, m, None, :] - self.centres[m]
            cost = (gap**2).sum(-1)
            codes[:, m] = cost.argmin(1)
            along[:, m] = (gap[np.arange(len(x)), codes[:, m]] * parts[:, m]).sum(-1)
        total = along.sum(1)
        for _ in range(sweeps):
            for m in range(self.pairs):
                gap = parts[:, m, None, :] - self.centres[m]
                own = (gap * parts[:, m, None, :]).sum(-1)
                cost = (gap**2).sum(-1) + (self.weight - 1) * ((total - along[:, m])[:, None] + own) ** 2
                codes[:, m] = cost.argmin(1)
                total = total - along[:, m]
                along[:, m] = own[np.arange(len(x)), codes[:, m]]
                total = total + along[:, m]
        return codes

    def tables(self, q: np.ndarray) -> np.ndarray:
        """(pairs / 2, 256, queries) products of queries with both centres of a byte."""
        product = np.einsum("qmd,mcd->mcq", self.split(q), self.centres)
        return (product[1::2, :, None, :] + product[0::2, None, :, :]).reshape(self.pairs // 2, 256, len(q)).astype(np.float32)


def pack_codes(codes: np.ndarray) -> np.ndarray:
    return codes[:, 0::2] | codes[:, 1::2] << 4


def scan(packed: np.ndarray, tables: np.ndarray) -> np.ndarray:
    """(rows, queries) approximate inner products."""
    total = tables[0][packed[:, 0]]
    for m in range(1, packed.shape[1]):
        total += tables[m][packed[:, m]]
    return total


def fit(x: np.ndarray) -> Codebook:
    """Centres by alternating codes and the least-squares centres of their loss."""
    dims = x.shape[1]
    pairs = -(-dims // 4) * 2
    rng = np.random.default_rng(3)
    book = Codebook(dims, np.zeros((pairs, CENTRES, 2)), parallel_weight(dims))
    if not len(x):
        return book
    parts = book.split(x)
    for m in range(pairs):
        book.centres[m] = parts[rng.choice(len(x), CENTRES, replace=len(x) < CENTRES), m]
    for r in range(ROUNDS):
        codes = book.encode(x, 0 if r < ROUNDS // 2 else 1)
        rows = np.arange(len(x))
        chosen = np.stack([book.centres[m][codes[:, m]] for m in range(pairs)], 1)
        along = ((parts - chosen) * parts).sum(-1)
        total = along.sum(1)
        extra = 0.0 if r < ROUNDS // 2 else book.weight - 1
        for m in range(pairs):
            p = parts[:, m]
            rest = total - along[:, m]
            for c in range(CENTRES):
                own = rows[codes[:, m] == c]
                if len(own):
                    v = p[own]
                    left = len(own) * np.eye(2) + extra * v.T @ v
                    right = (v * (1 + extra * (rest[own] + (v**2).sum(1)))[:, None]).sum(0)
                    book.centres[m, c] = np.linalg.solve(left, right)
    return book


def usable(vectors: DataFrame, id_col: str, vector_col: str) -> DataFrame:
    """(vec_id, v) of rows whose vector is finite, whole and not zero."""
    v = F.col(vector_col).cast("array<double>")
    rows = vectors.select(F.col(id_col).cast("long").alias("vec_id"), v.alias("v"))
    fine = F.forall("v", lambda x: x.isNotNull() & ~F.isnan(x) & (F.abs(x) < float("inf"))) & F.exists("v", lambda x: x != 0)
    return rows.filter(F.col("vec_id").isNotNull() & F.col("v").isNotNull() & F.coalesce(fine, F.lit(False)))


def _matrix(column: pa.Array, dims: int) -> np.ndarray:
    return column.flatten().to_numpy(zero_copy_only=False).reshape(-1, dims)


def _unit(x: np.ndarray) -> np.ndarray:
    largest = np.abs(x).max(1, keepdims=True)  # no overflow in the squares
    x = x / largest
    return x / np.sqrt((x**2).sum(1, keepdims=True))


class _Nearest:
    """The k best (score, id) of each query so far."""

    def __init__(self, k: int):
        self.k = k
        self.query, self.row, self.score = np.empty(0, np.int64), np.empty(0, np.int64), np.empty(0)

    def add(self, query: np.ndarray, row: np.ndarray, score: np.ndarray) -> None:
        query, row, score = np.append(self.query, query), np.append(self.row, row), np.append(self.score, score)
        order = np.lexsort((row, -score, query))
        query = query[order]
        place = np.arange(len(query)) - np.searchsorted(query, query)
        keep = order[place < self.k]
        self.query, self.row, self.score = query[place < self.k], row[keep], score[keep]


def _searcher(book: Codebook, ids: np.ndarray, queries: np.ndarray, k: int, rerank: int):
    """Best k of a task's rows for every query. A row is reranked if its sum is
    among the `rerank` best of the task's rows up to its block."""

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        unit = _unit(queries)
        tables = book.tables(unit)
        nearest = _Nearest(k)
        top = np.empty((0, len(ids)), np.float32)
        for batch in batches:
            for at in range(0, batch.num_rows, ROWS):
                part = batch.slice(at, ROWS)
                v = _unit(_matrix(part.column(1), book.dims))
                row = part.column(0).to_numpy()
                sums = scan(np.frombuffer(b"".join(part.column(2).to_pylist()), np.uint8).reshape(len(v), -1), tables)
                sums[row[:, None] == ids[None, :]] = -np.inf
                top = np.concatenate([top, sums])
                if len(top) > rerank:
                    top = np.partition(top, len(top) - rerank, axis=0)[len(top) - rerank :]
                r, q = np.nonzero((sums >= top.min(0)) & (sums > -np.inf))
                score = np.concatenate([np.empty(0), *((v[r[i : i + 65536]] * unit[q[i : i + 65536]]).sum(1) for i in range(0, len(r), 65536))])
                nearest.add(q, row[r], score)
        yield pa.RecordBatch.from_arrays([pa.array(ids[nearest.query], pa.int64()), pa.array(nearest.row, pa.int64()), pa.array(nearest.score, pa.float64())], names=["query_id", "vec_id", "score"])

    return run


def _encoder(book: Codebook):
    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in batches:
            for at in range(0, batch.num_rows, ROWS):
                part = batch.slice(at, ROWS)
                packed = pack_codes(book.encode(_unit(_matrix(part.column(1), book.dims))))
                yield pa.RecordBatch.from_arrays([part.column(0), part.column(1), pa.array([r.tobytes() for r in packed], pa.binary())], names=["vec_id", "v", "code"])

    return run


def search(vectors: DataFrame, every: int = 50, k: int = 5, id_col: str = "vec_id", vector_col: str = "embedding", rerank: int = RERANK) -> DataFrame:
    """query_id, rank, vec_id, score: the k nearest rows (largest cosine) of every
    row whose id is divisible by `every`, itself excluded; ties to the smaller id.

    Vectors that are null, zero, or hold null or non-finite components take no
    part, nor do those of another length than the commonest. A row that repeats,
    vector and all, counts once. An id with several vectors asks with the least of
    them in array order, is found by each of them, and never finds itself. Of equal
    vectors with different ids the k + 1 smallest ids are searched, which is all
    that can be returned; they are cut before they are shuffled, so that a common
    vector costs k + 1 rows a task. No usable vectors, no rows."""
    spark = vectors.sparkSession
    scratch = Scratch(spark, "ann")
    schema = "query_id long, rank int, vec_id long, score double"
    rows = usable(vectors, id_col, vector_col).withColumn("dims", F.size("v"))
    common = rows.groupBy("dims").agg(F.count(F.lit(1)).alias("n")).orderBy(F.desc("n"), "dims").first()
    if common is None:
        return spark.createDataFrame([], schema)
    dims = common["dims"]
    rows = rows.filter(F.col("dims") == dims).select("vec_id", "v")
    sample = rows.distinct().orderBy(F.xxhash64("vec_id"), "vec_id", "v").limit(SAMPLE).select("v").toArrow()
    book = fit(_unit(_matrix(sample.column(0).combine_chunks(), dims)))
    equal = W.partitionBy("v").orderBy("vec_id")
    distinct = rows.withColumn("r", F.dense_rank().over(equal)).filter(F.col("r") <= k + 1).select("vec_id", "v").distinct()
    index = scratch.keep(distinct.mapInArrow(_encoder(book), "vec_id long, v array<double>, code binary"))
    asked = scratch.keep(rows.filter(F.col("vec_id") % every == 0).groupBy("vec_id").agg(F.min("v").alias("v")))
    count = asked.count()
    blocks = max(1, -(-count // QUERY_BLOCK))
    parts = []
    for b in range(blocks):  # queries in blocks of bounded size; each block scans the codes once
        some = asked.filter(F.pmod(F.xxhash64("vec_id"), F.lit(blocks)) == b).orderBy("vec_id").toArrow()
        if not some.num_rows:
            continue
        ids, q = some.column("vec_id").to_numpy(), _matrix(some.column("v").combine_chunks(), dims)
        found = index.mapInArrow(_searcher(book, ids, q, k, rerank), "query_id long, vec_id long, score double")
        parts.append(scratch.keep(found) if blocks > 1 else found)
    if not parts:
        return spark.createDataFrame([], schema)
    found = parts[0]
    for p in parts[1:]:
        found = found.unionByName(p)
    rank = F.row_number().over(W.partitionBy("query_id").orderBy(F.desc("score"), "vec_id"))
    return found.withColumn("rank", rank).filter(F.col("rank") <= k).select("query_id", "rank", "vec_id", "score")


def op7_ann(spark: SparkSession, sf_dir: str) -> DataFrame:
    return search(table(spark, sf_dir, "embeddings"))
