"""Maximum inner product search by score-aware quantisation.

Vectors are cut into subspaces of two numbers, each coded in four bits.  Codebooks and codes minimise an anisotropic loss: error
along the vector, which shifts inner products with queries near it, weighs more than error across it.  A query's tables of
16 products a subspace are summed over codes; the best by that estimate are ranked by their exact inner products.

Codebooks are fitted on a sample of at most ``fit_rows`` vectors (least hash first); every vector is indexed and scanned.  Queries
go out in blocks of ``block``, one broadcast at a time; a block's answers are stored before the next one starts, so neither the driver nor the
plan grows with the number of queries.  Each task gives one short list per query, so what is shuffled grows with queries and tasks, not
with pairs.

Cases: vectors that are null, zero, of another length than most, or hold nulls or non-finite numbers take no part; null ids neither;
rows that share an id are rows of their own, and none of them is a neighbour of that id; ties go to the smaller id; fewer candidates
than k give them all; no vectors give no rows.
"""

from __future__ import annotations

from collections.abc import Iterator

import numpy as np
import pyarrow as pa
import pyarrow.compute as pc
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from bandspark.llm.common import saved, table


class Codebook:
    def __init__(self, x: np.ndarray, sub: int = 2, threshold: float = 0.2, rounds: int = 8, seed: int = 5):
        d = x.shape[1]
        self.dim, self.sub = d, sub
        self.pad = -d % (2 * sub)
        x = self._cut(x)
        self.m = x.shape[1]
        t2 = threshold**2
        self.more = max(0.0, (d - 1) * t2 / (1 - t2) - 1)  # weight of parallel error beyond that of the rest
        rng = np.random.default_rng(seed)
        self.centres = np.stack([x[rng.integers(0, len(x), 16), k] + rng.normal(0, 1e-6, (16, sub)) for k in range(self.m)])
        for _ in range(rounds):
            codes = self._assign(x)
            self._move(x, codes)

    def _cut(self, x: np.ndarray) -> np.ndarray:
        if self.pad:
            x = np.hstack([x, np.zeros((len(x), self.pad))])
        return x.reshape(len(x), -1, self.sub)

    def _assign(self, x: np.ndarray, sweeps: int = 2) -> np.ndarray:
        """Codes by coordinate descent: each subspace in turn, given the parallel error of the others."""
        norm = np.maximum((x * x).sum((1, 2)), 1e-30)
        codes = np.zeros(x.shape[:2], np.uint8)
        for k in range(self.m):
            codes[:, k] = ((x[:, k, None] - self.centres[k]) ** 2).sum(2).argmin(1)
        along = np.zeros(len(x))
        for k in range(self.m):
            along += ((x[:, k] - self.centres[k][codes[:, k]]) * x[:, k]).sum(1)
        for _ in range(sweeps):
            for k in range(self.m):
                error = x[:, k, None] - self.centres[k]
                dot = (error * x[:, k, None]).sum(2)
                others = along - dot[np.arange(len(x)), codes[:, k]]
                loss = (error**2).sum(2) + self.more * (others[:, None] + dot) ** 2 / norm[:, None]
                codes[:, k] = loss.argmin(1)
                along = others + dot[np.arange(len(x)), codes[:, k]]
        return codes

    def _move(self, x: np.ndarray, codes: np.ndarray) -> None:
        norm = np.maximum((x * x).sum((1, 2)), 1e-30)
        along = sum(((x[:, k] - self.centres[k][codes[:, k]]) * x[:, k]).sum(1) for k in range(self.m))
        for k in range(self.m):
            y = x[:, k]
            others = along - ((y - self.centres[k][codes[:, k]]) * y).sum(1)
            w = self.more / norm
            for c in range(16):
                mine = codes[:, k] == c
                if not mine.any():
                    continue
                z, v = y[mine], w[mine]
                left = mine.sum() * np.eye(self.sub) + (v[:, None] * z).T @ z
                right = z.sum(0) + (v * (others[mine] + (z * z).sum(1))) @ z
                self.centres[k][c] = np.linalg.solve(left, right)

    def encode(self, x: np.ndarray) -> np.ndarray:
        """Two codes to a byte."""
        codes = self._assign(self._cut(x))
        return codes[:, ::2] | codes[:, 1::2] << 4

    def tables(self, q: np.ndarray) -> np.ndarray:
        """Per pair of subspaces and query, the estimate for each byte."""
        q = self._cut(q)
        one = np.einsum("qkd,kcd->kqc", q, self.centres).astype(np.float32)
        return (one[1::2][:, :, :, None] + one[::2][:, :, None, :]).reshape(self.m // 2, len(q), 256)


def _matrix(column, dim: int) -> tuple[np.ndarray, np.ndarray]:
    """Rows that take part, and their numbers."""
    if isinstance(column, pa.ChunkedArray):
        column = column.combine_chunks()
    size = pc.list_value_length(column).fill_null(-1).to_numpy(zero_copy_only=False)
    rows = np.flatnonzero(size == dim)
    flat = column.take(pa.array(rows)).flatten().cast(pa.float64()).fill_null(float("nan")).to_numpy(zero_copy_only=False) if len(rows) else np.zeros(0)
    x = flat.reshape(-1, dim)
    good = np.isfinite(x).all(1) & (x != 0).any(1)
    return rows[good], x[good]


OUT = "query_id long, rank int, vec_id long, score double"


def nearest(vectors: DataFrame, queries: DataFrame, k: int = 20, rerank: int = 300, fit_rows: int = 20_000, block: int = 4096, id_: str = "vec_id", vector: str = "embedding") -> DataFrame:
    """(query_id, rank, vec_id, score): for each row of queries the k largest inner products among vectors with another id."""
    spark = vectors.sparkSession
    data = vectors.select(F.col(id_).cast("long").alias("id"), F.col(vector).cast("array<double>").alias("v")).where("id IS NOT NULL AND v IS NOT NULL")
    asked = queries.select(F.col(id_).cast("long").alias("id"), F.col(vector).cast("array<double>").alias("v")).where("id IS NOT NULL AND v IS NOT NULL")
    most = data.groupBy(F.size("v").alias("n")).count().where("n > 0").orderBy(F.desc("count"), "n").first()
    if most is None:
        return spark.createDataFrame([], OUT)
    dim = most[0]
    sample = data.orderBy(F.xxhash64("id"), "id").limit(fit_rows).select("v").toArrow()
    _, x = _matrix(sample["v"], dim)
    if not len(x):
        return spark.createDataFrame([], OUT)
    book = Codebook(x)
    n_blocks = max(1, -(-asked.count() // block))
    part = F.pmod(F.xxhash64("id"), F.lit(n_blocks))
    stored = []
    for b in range(n_blocks):
        got = asked.where(part == b).toArrow()
        rows, q = _matrix(got["v"], dim)
        ids = got["id"].to_numpy()[rows]
        shared = spark.sparkContext.broadcast((book, ids, q))
        found = data.mapInArrow(_scan(shared, dim, k, rerank), "query int, ids array<long>, scores array<double>").groupBy("query").applyInArrow(_best(shared, k), OUT)
        if n_blocks == 1:
            return found
        stored.append(saved(found, "nearest").saved_at)
        shared.unpersist()
    return spark.read.schema(OUT).parquet(*stored)


def _scan(shared, dim: int, k: int, rerank: int):
    def scan(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        book, ids, q = shared.value
        if not len(ids):
            return
        tables = book.tables(q)
        best_id = [np.zeros(0, np.int64)] * len(ids)
        best = [np.zeros(0)] * len(ids)
        for batch in batches:
            rows, x = _matrix(batch["v"], dim)
            if not len(rows):
                continue
            own = batch["id"].to_numpy()[rows]
            codes = book.encode(x)
            keep = min(rerank, len(x))
            for a in range(0, len(ids), 128):
                z = slice(a, min(a + 128, len(ids)))
                estimate = np.zeros((z.stop - a, len(x)), np.float32)
                for s in range(codes.shape[1]):
                    estimate += tables[s, z].take(codes[:, s], axis=1)
                near = np.argpartition(estimate, len(x) - keep, axis=1)[:, len(x) - keep :] if keep < len(x) else np.broadcast_to(np.arange(len(x)), estimate.shape)
                for j in range(z.stop - a):
                    c = near[j]
                    c = c[own[c] != ids[a + j]]
                    score = np.append(best[a + j], np.cumsum(x[c] * q[a + j], axis=1)[:, -1])  # in order, as a plain sum would
                    name = np.append(best_id[a + j], own[c])
                    first = np.lexsort((name, -score))[:k]
                    best[a + j], best_id[a + j] = score[first], name[first]
        yield pa.RecordBatch.from_pydict({"query": pa.array(range(len(ids)), pa.int32()), "ids": pa.array([x.tolist() for x in best_id], pa.list_(pa.int64())), "scores": pa.array([x.tolist() for x in best], pa.list_(pa.float64()))})

    return scan


def _best(shared, k: int):
    def best(t: pa.Table) -> pa.Table:
        query = shared.value[1][t["query"][0].as_py()]
        name = np.concatenate([np.array(x, np.int64) for x in t["ids"].to_pylist()])
        score = np.concatenate([np.array(x, float) for x in t["scores"].to_pylist()])
        first = np.lexsort((name, -score))[:k]
        n = len(first)
        return pa.table({"query_id": np.full(n, query), "rank": np.arange(1, n + 1).astype(np.int32), "vec_id": name[first], "score": score[first]})

    return best


def nearest_exact(vectors: DataFrame, queries: DataFrame, k: int = 20, **options) -> DataFrame:
    """The same by ranking every candidate exactly: the way to measure recall."""
    return nearest(vectors, queries, k, rerank=1 << 30, **options)


def op10_ann(spark: SparkSession, sf_dir: str) -> DataFrame:
    vectors = table(spark, sf_dir, "embeddings")
    return nearest(vectors, vectors.where("vec_id % 20 = 0"))


QUERIES = {"op10_ann": op10_ann}
ORACLE = {
    "op10_ann": """
WITH v AS (
    SELECT vec_id, embedding::DOUBLE[] AS e FROM embeddings
    WHERE vec_id IS NOT NULL AND embedding IS NOT NULL AND len(list_filter(embedding, lambda x: x IS NULL OR NOT isfinite(x))) = 0 AND len(list_filter(embedding, lambda x: x <> 0)) > 0
), p AS (
    SELECT q.vec_id AS query_id, c.vec_id, list_inner_product(q.e, c.e) AS score FROM v q JOIN v c ON q.vec_id <> c.vec_id WHERE q.vec_id % 20 = 0
)
SELECT query_id, CAST(row_number() OVER (PARTITION BY query_id ORDER BY score DESC, vec_id) AS INTEGER) AS rank, vec_id, score FROM p
QUALIFY row_number() OVER (PARTITION BY query_id ORDER BY score DESC, vec_id) <= 20"""
}
