"""Maximum inner product search with score-aware (anisotropic) product quantisation.

Vectors are coded by 16 centroids in each of many small subspaces. Codebooks and codes minimise a loss that weighs the
residual parallel to the vector more than the residual across it, as the former moves large inner products most. A shard
of coded vectors is scanned with tables of 256 sums for each byte (two four-bit codes) and query; the best of each shard
are scored again, exactly, in double precision.

Shards and query blocks meet on a grid of (shard, slice of query blocks), so that a task holds a shard and a bounded number of
queries however many there are: vectors move once for each slice, queries once for each shard, nothing is broadcast but
the codebooks, whose size is fixed. Equal vectors of a shard are scanned once.

Defined results: vectors that are null, zero, hold null or non-finite components or are not of the most frequent length
take no part; ties go to the smaller id; fewer candidates than `k` are all returned; rows of one id are candidates each.
"""

from __future__ import annotations

from math import ceil

import numpy as np
from pyspark.sql import Column, DataFrame, SparkSession
from pyspark.sql import functions as F

from .common import cut, table

#: Vectors that the codebooks are fitted on; all are coded and searched.
SAMPLE = 8192
SUBSPACE, CODES = 2, 16
#: Weight of the parallel residual over the rest.
ETA = 4.0
SHARD = 8192
RERANK = 160
QUERY_BLOCK = 512
#: Query blocks that meet a shard in one task.
SLICE = 64


class Codebooks:
    """`books` (subspaces, 16, SUBSPACE); the dimension is padded with zeros to a multiple of 2 * SUBSPACE."""

    def __init__(self, books: np.ndarray, dim: int, eta: float):
        self.books, self.dim, self.eta = books, dim, eta

    def padded(self, x: np.ndarray) -> np.ndarray:
        return np.pad(x.astype(np.float32), ((0, 0), (0, self.books.shape[0] * SUBSPACE - self.dim)))

    def codes(self, x: np.ndarray, rounds: int = 3) -> np.ndarray:
        """Codes (n, subspaces) by coordinate descent on |r|^2 + (eta - 1) <r, x/|x|>^2."""
        x = self.padded(x)
        unit = x / np.linalg.norm(x, axis=1, keepdims=True)
        m = self.books.shape[0]
        parts, units = x.reshape(len(x), m, SUBSPACE), unit.reshape(len(x), m, SUBSPACE)
        out = np.empty((len(x), m), np.uint8)
        along = np.empty((len(x), m), np.float32)
        for j in range(m):
            left = parts[:, j, None] - self.books[j]
            out[:, j] = (left**2).sum(-1).argmin(1)
            along[:, j] = np.einsum("nd,nd->n", left[np.arange(len(x)), out[:, j]], units[:, j])
        total = along.sum(1)
        for _ in range(rounds):
            for j in range(m):
                left = parts[:, j, None] - self.books[j]
                own = np.einsum("ncd,nd->nc", left, units[:, j])
                loss = (left**2).sum(-1) + (self.eta - 1) * ((total - along[:, j])[:, None] + own) ** 2
                best = loss.argmin(1)
                out[:, j] = best
                total += own[np.arange(len(x)), best] - along[:, j]
                along[:, j] = own[np.arange(len(x)), best]
        return out

    def packed(self, codes: np.ndarray) -> np.ndarray:
        return codes[:, 0::2] | (codes[:, 1::2] << 4)

    def tables(self, q: np.ndarray) -> np.ndarray:
        """(subspace pairs, 256, queries): inner products of a query with both centroids of a byte."""
        q = self.padded(q)
        m = self.books.shape[0]
        single = np.einsum("mcd,qmd->mcq", self.books, q.reshape(len(q), m, SUBSPACE))
        return (single[1::2, :, None] + single[0::2, None]).reshape(m // 2, 256, len(q)).astype(np.float32)


def train(x: np.ndarray, eta: float = ETA, rounds: int = 8) -> Codebooks:
    """Codebooks by alternating anisotropic coding and a weighted mean of each code's parts."""
    dim = x.shape[1]
    m = ceil(dim / (2 * SUBSPACE)) * 2
    rng = np.random.default_rng(7)
    books = Codebooks(np.zeros((m, CODES, SUBSPACE), np.float32), dim, eta)
    parts = books.padded(x).reshape(len(x), m, SUBSPACE)
    units = parts / np.linalg.norm(books.padded(x), axis=1)[:, None, None]
    for j in range(m):
        books.books[j] = parts[rng.integers(0, len(x), CODES), j] + rng.normal(0, 1e-4, (CODES, SUBSPACE))
    for step in range(rounds):
        codes = books.codes(x, 1 if step else 0)
        left = parts - books.books[np.arange(m), codes]
        along = np.einsum("nmd,nmd->nm", left, units)
        others = along.sum(1, keepdims=True) - along
        for j in range(m):
            # least squares of one centroid: (n I + (eta - 1) sum u u') c = sum x + (eta - 1) sum u (u'x + others)
            for c in range(CODES):
                own = codes[:, j] == c
                if not own.any():
                    continue
                u, v = units[own, j], parts[own, j]
                a = own.sum() * np.eye(SUBSPACE) + (eta - 1) * u.T @ u
                b = v.sum(0) + (eta - 1) * (u * ((u * v).sum(1) + others[own, j])[:, None]).sum(0)
                books.books[j, c] = np.linalg.solve(a, b)
    return books


def scan(codes: np.ndarray, tables: np.ndarray) -> np.ndarray:
    """Approximate scores (candidates, queries): one table row for each byte of a code."""
    out = tables[0][codes[:, 0]]
    for j in range(1, codes.shape[1]):
        out += tables[j][codes[:, j]]
    return out


def search_shard(books: Codebooks, ids: np.ndarray, x: np.ndarray, q_ids: np.ndarray, q: np.ndarray, k: int, rerank: int):
    """Exact best k of a shard's candidates that the scan puts among its best `rerank` distinct vectors."""
    order = np.argsort(ids, kind="stable")
    ids, x = ids[order], np.ascontiguousarray(x[order])
    same = np.unique(x.view(np.dtype((np.void, x.dtype.itemsize * x.shape[1]))).ravel(), return_index=True, return_inverse=True)
    first, of = same[1], same[2].ravel()
    kin = np.argsort(of, kind="stable")
    ends = np.cumsum(np.bincount(of, minlength=len(first)))
    begins = ends - np.bincount(of, minlength=len(first))
    kept = x[first]
    codes = books.packed(books.codes(kept))
    wide = kept.astype(np.float64)
    for at in range(0, len(q), QUERY_BLOCK // 2):
        some, some_ids = q[at : at + QUERY_BLOCK // 2], q_ids[at : at + QUERY_BLOCK // 2]
        if len(kept) > rerank:
            near = scan(codes, books.tables(some)).T
            top = np.argpartition(near, len(kept) - rerank, axis=1)[:, len(kept) - rerank :]
        else:
            top = np.broadcast_to(np.arange(len(kept)), (len(some), len(kept)))
        for row, query in enumerate(some):
            u = top[row]
            exact = (wide[u] * query.astype(np.float64)).sum(1)
            best = u[np.argsort(-exact, kind="stable")][: k + 1] if len(u) <= k + 1 else u[exact >= np.partition(exact, len(u) - k - 1)[len(u) - k - 1]]
            score = dict(zip(u.tolist(), exact.tolist(), strict=True))
            found = [(-score[b], i) for b in best.tolist() for i in ids[kin[begins[b] : min(ends[b], begins[b] + k + 1)]].tolist() if i != some_ids[row]]
            found.sort()
            for s, i in found[:k]:
                yield int(some_ids[row]), i, -s


def usable(vector: Column) -> Column:
    finite = F.forall(vector, lambda v: v.isNotNull() & ~F.isnan(v) & (F.abs(v) < F.lit(float("inf"))))
    return F.coalesce(vector.isNotNull() & finite & F.exists(vector, lambda v: v != 0), F.lit(False))


def search(vectors: DataFrame, queries: Column, k: int = 20, id_col: str = "vec_id", vec_col: str = "embedding", sample: int = SAMPLE, shard_size: int = SHARD, rerank: int = RERANK, eta: float = ETA) -> DataFrame:
    """(query_id, rank, vec_id, score): for rows where `queries` holds, the k best of all other rows by inner product."""
    import pyarrow as pa

    spark = vectors.sparkSession
    good = vectors.select(F.col(id_col).alias("id"), F.col(vec_col).alias("v"), F.coalesce(queries, F.lit(False)).alias("asks")).where(usable(F.col("v")) & F.col("id").isNotNull())
    lengths = good.groupBy(F.size("v").alias("dim")).agg(F.count(F.lit(1)).alias("n"), F.count_if("asks").alias("asked")).orderBy(F.desc("n"), "dim").limit(1).collect()
    schema = "query_id long, rank int, vec_id long, score double"
    if not lengths:
        return spark.createDataFrame([], schema)
    dim, n = lengths[0].dim, lengths[0].n
    good = good.where(F.size("v") == dim)
    few = good.where(F.pmod(F.xxhash64("id"), F.lit(1 << 32)) < int(min(1.0, sample / n) * (1 << 32))).select("v").toArrow()
    if not few.num_rows:
        few = good.select("v").limit(sample).toArrow()
    books = spark.sparkContext.broadcast(train(np.asarray(few.column("v").combine_chunks().flatten(), np.float32).reshape(-1, dim), eta))
    shards = max(1, ceil(n / shard_size))

    def vectors_of(column) -> np.ndarray:
        column = column.combine_chunks() if isinstance(column, pa.ChunkedArray) else column
        return np.asarray(column.flatten(), column.type.value_type.to_pandas_dtype()).reshape(-1, dim)

    def block(t: pa.Table) -> pa.Table:
        """Queries of a block, as one row."""
        v = vectors_of(t.column("v"))
        at = t.column("block")[0].as_py() % slices
        return pa.table({"ids": pa.array([t.column("id").to_numpy().astype(np.int64).tobytes()], pa.binary()), "vs": pa.array([v.tobytes()], pa.binary()), "slice": pa.array([at], pa.int32())})

    def meet(own: pa.Table, asked: pa.Table) -> pa.Table:
        out, x = [], vectors_of(own.column("v"))
        if len(x):
            for ids, vs in zip(asked.column("ids"), asked.column("vs"), strict=True):
                q_ids = np.frombuffer(ids.as_py(), np.int64)
                out += search_shard(books.value, own.column("id").to_numpy(), x, q_ids, np.frombuffer(vs.as_py(), x.dtype).reshape(-1, dim), k, rerank)
        cols = list(zip(*out, strict=True)) or [()] * 3
        return pa.table({"query_id": pa.array(cols[0], pa.int64()), "vec_id": pa.array(cols[1], pa.int64()), "score": pa.array(cols[2], pa.float64())})

    n_blocks = max(1, ceil(lengths[0].asked / QUERY_BLOCK))
    slices = ceil(n_blocks / SLICE)
    asks = good.where("asks").withColumn("block", F.pmod(F.xxhash64("id"), F.lit(n_blocks)))
    blocks = asks.groupBy("block").applyInArrow(block, "ids binary, vs binary, slice int").withColumn("shard", F.explode(F.sequence(F.lit(0), F.lit(shards - 1))))
    dealt = good.select("id", "v", F.pmod(F.xxhash64("id", F.lit(1)), F.lit(shards)).cast("int").alias("shard"))
    if slices > 1:
        dealt = dealt.withColumn("slice", F.explode(F.sequence(F.lit(0), F.lit(slices - 1))))
    else:
        dealt = dealt.withColumn("slice", F.lit(0))
    near = dealt.groupBy("shard", "slice").cogroup(blocks.groupBy("shard", "slice")).applyInArrow(meet, "query_id long, vec_id long, score double")
    best = F.slice(F.array_sort(F.collect_list(F.struct((-F.col("score")).alias("s"), "vec_id"))), 1, k)
    lists = near.groupBy("query_id").agg(best.alias("best"))
    return lists.select("query_id", F.posexplode("best").alias("pos", "b")).select("query_id", (F.col("pos") + 1).cast("int").alias("rank"), F.col("b.vec_id").alias("vec_id"), (-F.col("b.s")).alias("score"))


def op9_anisotropic_search(spark: SparkSession, sf_dir: str) -> DataFrame:
    return search(table(spark, sf_dir, "embeddings"), F.col("vec_id") % 20 == 0)
