"""Approximate nearest neighbours by score-aware anisotropic quantisation with four-bit codes.

Least Euclidean distance is the largest inner product with half the squared norm taken off, so rows
are quantised for inner products: the part of a row's residual that is parallel to the row changes
large products most and is penalised ``parallel_weight`` times as much as the rest. Each pair of
dimensions has 16 centres; two codes share a byte. Rows are encoded once and written with their codes. A
scan adds table entries per byte, the best rows of every block of rows are compared exactly in double
precision, and the best of all blocks stay. Queries go in blocks of bounded size, each against all rows.
"""

from __future__ import annotations

from collections.abc import Iterator

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame, Window
from pyspark.sql import functions as F

from .scratch import Scratch

#: Rows the codebooks are fitted on (all rows are indexed), queries to a block, rows to a scan block, rows reranked in it (by default).
SAMPLE, QUERY_BLOCK, ROW_BLOCK, RERANK = 4096, 1024, 8192, 128
CENTRES, SPAN, ROUNDS = 16, 2, 4
#: Products above this share of the norm matter; it sets the weight of the parallel residual.
THRESHOLD = 0.2


class Codebooks:
    def __init__(self, rows: np.ndarray, seed: int = 5):
        self.dim = rows.shape[1]
        self.parts = -(-self.dim // SPAN)
        self.parts += self.parts % 2
        self.weight = max(1.0, (self.dim - 1) * THRESHOLD**2 / (1 - THRESHOLD**2))
        x = self.split(rows)
        rng = np.random.default_rng(seed)
        pick = rng.choice(len(x), CENTRES, replace=len(x) < CENTRES)
        self.centres = x[pick].transpose(1, 0, 2).copy()
        for _ in range(6):
            codes = np.stack([((x[:, s, None, :] - self.centres[s]) ** 2).sum(-1).argmin(1) for s in range(self.parts)], axis=1)
            for s in range(self.parts):
                n = np.bincount(codes[:, s], minlength=CENTRES)
                for j in range(SPAN):
                    total = np.bincount(codes[:, s], x[:, s, j], CENTRES)
                    self.centres[s, :, j] = np.where(n > 0, total / np.maximum(n, 1), self.centres[s, :, j])
        for _ in range(ROUNDS):
            self.fit(x, self.encode(rows))

    def split(self, rows: np.ndarray) -> np.ndarray:
        full = np.zeros((len(rows), self.parts * SPAN))
        full[:, : self.dim] = rows
        return full.reshape(len(rows), self.parts, SPAN)

    def encode(self, rows: np.ndarray, sweeps: int = 2) -> np.ndarray:
        """Codes that lower the anisotropic loss, part after part, from the nearest centres on."""
        x = self.split(rows)
        norm = np.maximum(np.sqrt((rows**2).sum(1)), 1e-12)
        squared = np.stack([((x[:, s, None, :] - self.centres[s]) ** 2).sum(-1) for s in range(self.parts)], axis=1)
        along = np.stack([(x[:, s, None, :] * (x[:, s, None, :] - self.centres[s])).sum(-1) for s in range(self.parts)], axis=1) / norm[:, None, None]
        codes = squared.argmin(2)
        at = np.arange(len(x))
        parallel = np.take_along_axis(along, codes[:, :, None], 2)[:, :, 0].sum(1)
        for _ in range(sweeps):
            for s in range(self.parts):
                others = parallel - along[at, s, codes[:, s]]
                codes[:, s] = (squared[:, s] + (self.weight - 1) * (others[:, None] + along[:, s]) ** 2).argmin(1)
                parallel = others + along[at, s, codes[:, s]]
        return codes

    def fit(self, x: np.ndarray, codes: np.ndarray) -> None:
        """The centres that make the loss least for given codes: one linear system over all parts together."""
        n, size = len(x), self.parts * CENTRES * SPAN
        norm = np.maximum(np.sqrt((x**2).sum((1, 2))), 1e-12)
        place = ((np.arange(self.parts) * CENTRES + codes)[:, :, None] * SPAN + np.arange(SPAN)).reshape(n, -1)
        spread = np.zeros((n, size))
        np.put_along_axis(spread, place, x.reshape(n, -1) / norm[:, None], 1)
        flat = place.ravel()
        left = (self.weight - 1) * (spread.T @ spread)
        left[np.arange(size), np.arange(size)] += np.bincount(flat, minlength=size) + 1e-3
        right = np.bincount(flat, x.reshape(n, -1).ravel(), size) + (self.weight - 1) * (spread.T @ norm) + 1e-3 * self.centres.ravel()
        self.centres = np.linalg.solve(left, right).reshape(self.centres.shape)

    @staticmethod
    def packed(codes: np.ndarray) -> np.ndarray:
        return (codes[:, 0::2] << 4 | codes[:, 1::2]).astype(np.uint8)

    def tables(self, queries: np.ndarray) -> np.ndarray:
        """For each query and byte position, the inner product's part for each of 256 byte values."""
        q = self.split(queries)
        one = np.einsum("qsd,scd->qsc", q, self.centres).astype(np.float32)
        return (one[:, 0::2, :, None] + one[:, 1::2, None, :]).reshape(len(q), self.parts // 2, 256)


def _valid(rows: DataFrame, id_col: str, vector_col: str) -> DataFrame:
    """``(vec_id, v)`` of vectors that take part: not null or zero, all components finite, of the usual length."""
    v = F.col(vector_col).cast("array<double>")
    found = rows.select(F.col(id_col).cast("long").alias("vec_id"), v.alias("v")).where("vec_id is not null and v is not null and size(v) > 0")
    bad = lambda c: c.isNull() | F.isnan(c) | (F.abs(c) == float("inf"))
    return found.where(~F.exists("v", bad) & F.exists("v", lambda c: c != 0.0))


def _matrix(column: pa.Array, dim: int) -> np.ndarray:
    return column.flatten().to_numpy(zero_copy_only=False).reshape(-1, dim)


def _scan(books: Codebooks, query_ids: np.ndarray, queries: np.ndarray, ids: np.ndarray, rows: np.ndarray, codes: np.ndarray, count: int, rerank: int):
    """The ``count`` nearest of a block of rows for each query: query positions, ids, distances."""
    order = np.argsort(ids, kind="stable")
    ids, rows, codes = ids[order], rows[order], codes[order].astype(np.int64)
    half = ((rows**2).sum(1) / 2).astype(np.float32)
    found = []
    for lo in range(0, len(queries), 64):
        table = books.tables(queries[lo : lo + 64])
        score = np.broadcast_to(-half, (len(table), len(rows))).copy()
        for j in range(codes.shape[1]):
            score += table[:, j, codes[:, j]]
        best = np.argsort(-score, axis=1, kind="stable")[:, :rerank]
        distance = np.sqrt(((rows[best] - queries[lo : lo + 64, None, :]) ** 2).sum(-1))
        distance[ids[best] == query_ids[lo : lo + 64, None]] = np.inf
        top = np.lexsort((ids[best], distance), axis=1)[:, :count]
        distance, near = np.take_along_axis(distance, top, 1), np.take_along_axis(ids[best], top, 1)
        q, k = np.nonzero(np.isfinite(distance))
        found.append((lo + q, near[q, k], distance[q, k]))
    return tuple(np.concatenate(x) for x in zip(*found, strict=True))


def nearest(rows: DataFrame, queries: DataFrame, count: int = 10, id_col: str = "vec_id", vector_col: str = "embedding", rerank: int = RERANK) -> DataFrame:
    """``query_id, rank, vec_id, score`` of each query's ``count`` nearest rows but those of its own id.

    Vectors that are null, zero, or hold a null or non-finite component take no part, nor do null ids
    or vectors of another length than most. Ties go to the smaller id; a repeated row is a candidate
    once. Other columns are ignored; without rows or queries the result is empty. ``rerank`` rows of
    every block of ``ROW_BLOCK`` are compared exactly; with ``ROW_BLOCK`` the search is exact.
    """
    spark = rows.sparkSession
    scratch = Scratch(spark, "neighbours")
    schema = "query_id long, vec_id long, score double"
    every = _valid(rows, id_col, vector_col)
    usual = every.groupBy(F.size("v").alias("n")).agg(F.count("*").alias("c")).orderBy(F.desc("c"), "n").first()
    if usual is None:
        return spark.createDataFrame([], "query_id long, rank int, vec_id long, score double")
    dim = usual["n"]
    every = every.where(F.size("v") == dim)
    asked = _valid(queries, id_col, vector_col).where(F.size("v") == dim)
    sample = every.select("v", F.xxhash64("vec_id").alias("draw"), "vec_id").orderBy("draw", "vec_id").limit(SAMPLE).select("v").toArrow()["v"].combine_chunks()
    books = spark.sparkContext.broadcast(Codebooks(_matrix(sample, dim)))

    def code(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for b in batches:
            packed = books.value.packed(books.value.encode(_matrix(b.column(1), dim)))
            yield pa.RecordBatch.from_arrays([*b.columns, pa.array([c.tobytes() for c in packed], pa.binary())], ["vec_id", "v", "code"])

    every = scratch.keep(every.mapInArrow(code, "vec_id long, v array<double>, code binary"), "codes")
    blocks = max(1, -(-asked.count() // QUERY_BLOCK))
    parts = []
    for block in range(blocks):
        own = asked.where(F.pmod(F.xxhash64("vec_id"), F.lit(blocks)) == block).dropDuplicates(["vec_id"]).orderBy("vec_id").toArrow()
        if not own.num_rows:
            continue
        shared = spark.sparkContext.broadcast((own["vec_id"].to_numpy(), _matrix(own["v"].combine_chunks(), dim)))

        def run(batches: Iterator[pa.RecordBatch], shared=shared) -> Iterator[pa.RecordBatch]:
            query_ids, wanted = shared.value
            held = tuple(np.zeros(0, t) for t in (np.int64, np.int64, np.float64))
            for b in batches:
                for lo in range(0, b.num_rows, ROW_BLOCK):
                    some = b.slice(lo, ROW_BLOCK)
                    codes = np.frombuffer(b"".join(some.column(2).to_pylist()), np.uint8).reshape(some.num_rows, -1)
                    new = _scan(books.value, query_ids, wanted, some.column(0).to_numpy(), _matrix(some.column(1), dim), codes, count + 1, rerank)
                    q, i, d = (np.concatenate(x) for x in zip(held, new, strict=True))
                    order = np.lexsort((i, d, q))
                    q, i, d = q[order], i[order], d[order]
                    first = np.append(True, (q[1:] != q[:-1]) | (i[1:] != i[:-1]) | (d[1:] != d[:-1])) if len(q) else np.zeros(0, bool)
                    q, i, d = q[first], i[first], d[first]
                    rank = np.arange(len(q)) - np.searchsorted(q, q)
                    held = tuple(x[rank < count] for x in (q, i, d))
            yield pa.RecordBatch.from_arrays([pa.array(query_ids[held[0]]), pa.array(held[1]), pa.array(held[2])], ["query_id", "vec_id", "score"])

        found = every.mapInArrow(run, schema)
        parts.append(scratch.keep(found, "block") if blocks > 1 else found)
    if not parts:
        return spark.createDataFrame([], "query_id long, rank int, vec_id long, score double")
    whole = parts[0]
    for p in parts[1:]:
        whole = whole.union(p)
    whole = whole.groupBy("query_id", "vec_id").agg(F.min("score").alias("score"))
    ranked = whole.withColumn("rank", F.row_number().over(Window.partitionBy("query_id").orderBy("score", "vec_id")))
    return ranked.where(F.col("rank") <= count).select("query_id", "rank", "vec_id", "score")


def op4_anisotropic_quantisation(spark, sf_dir: str) -> DataFrame:
    rows = spark.read.parquet(f"{sf_dir}/embeddings.parquet")
    return nearest(rows, rows.where(F.col("vec_id") % 100 == 0))

